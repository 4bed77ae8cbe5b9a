"""Quality rules as learned decision lists, evaluated by Spark expressions only.

Statistics of a text are native expressions inside one row: no shuffle moves a text.  Sequential covering learns,
from a bounded sample of labelled statistics, an ordered list of threshold conjunctions that name bad texts; the list
becomes one CASE expression.

Defined results: null text counts as empty (no words, one line without a word); empty tables give empty tables; rows
that repeat are judged one by one; a text of any length is judged whole; columns beside ``id`` and ``text`` are dropped
by :func:`statistics` and kept by :func:`keep_good`, whose own columns are prefixed with ``_qr_``.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ecoroute.llm.common import SPACE_CLASS, SPACES, held, whole_text, word_array

SYMBOL_CLASS = r"[#*$%&|<>]"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_marks")
FEATURES = {
    "words": "cast({p}n_words as double)",
    "mean_word_chars": "{p}word_chars / greatest({p}n_words, 1)",
    "symbols_per_word": "{p}n_symbols / greatest({p}n_words, 1)",
    "dup_lines": "cast({p}n_dup_lines as double)",
    "repeat_share": "{p}n_repeat_words / greatest({p}n_words, 1)",
    "marks_per_word": "{p}n_marks / greatest({p}n_words, 1)",
}
#: At most so many labelled rows are learned from: those with the lowest hash of their id.
MAX_LABELLED = 8000


def statistics(docs: DataFrame, prefix: str = "") -> DataFrame:
    """All columns of ``docs`` with the counts of each text beside them, named ``prefix`` + count.

    Repeated three-word windows are found inside the row: each window's hash (upper 33 bits) and position (lower 31)
    share one long, a primitive sort brings equal hashes together, and only those candidates are compared as words.
    """
    p = prefix
    text = whole_text()
    df = docs.withColumn(f"{p}w", held(word_array(text))).withColumn(
        f"{p}l", held(F.filter(F.split(text, "\n", -1), lambda x: F.length(F.btrim(x, F.lit(SPACES))) > 0))
    )
    n = F.size(f"{p}w")
    df = df.withColumns(
        {
            f"{p}n_words": n.cast("long"),
            f"{p}word_chars": F.length(F.array_join(f"{p}w", "")).cast("long"),
            f"{p}n_symbols": F.regexp_count(text, F.lit(SYMBOL_CLASS)).cast("long"),
            f"{p}n_dup_lines": (F.size(f"{p}l") - F.size(F.array_distinct(f"{p}l"))).cast("long"),
            f"{p}n_marks": (F.length(text) - F.length(F.replace(text, F.lit("!"), F.lit("")))).cast("long"),
        }
    ).drop(f"{p}l")
    df = df.withColumn(
        f"{p}s",
        held(
            F.expr(
                f"if(size({p}w) < 3, cast(array() as array<bigint>), sort_array(transform(slice(arrays_zip({p}w, "
                f"slice({p}w, 2, size({p}w)), slice({p}w, 3, size({p}w))), 1, size({p}w) - 2), (x, i) -> "
                f"(xxhash64(x) & -2147483648L) | cast(i as bigint))))"
            )
        ),
    )
    # neighbours in sorted order with one hash; their words are compared, and in case of a collision all are grouped by words
    df = df.withColumn(
        f"{p}k",
        held(F.expr(f"filter(sequence(0, greatest(size({p}s) - 2, 0)), k -> shiftright(get({p}s, k) ^ get({p}s, k + 1), 31) = 0)")),
    )
    at = f"cast(get({p}s, {{k}}) & 2147483647L as int)"
    here, there = at.format(k="k"), at.format(k="k + 1")
    same = " and ".join(f"get({p}w, {here} + {j}) = get({p}w, {there} + {j})" for j in range(3))
    plain = f"array_union(transform({p}k, k -> {here}), transform({p}k, k -> {there}))"
    grouped = (
        f"array_sort(transform({plain}, q -> named_struct('g', concat_ws(' ', get({p}w, q), get({p}w, q + 1), get({p}w, q + 2)), 'at', q)))"
    )
    exact = f"aggregate({grouped}, named_struct('g', '', 'at', -1, 'all', cast(array() as array<int>)), (a, x) -> named_struct('g', x.g, 'at', x.at, 'all', if(a.g = x.g and a.at >= 0, concat(a.all, array(a.at, x.at)), a.all)), a -> array_distinct(a.all))"
    df = df.withColumn(f"{p}q", held(F.expr(f"if(forall({p}k, k -> {same}), {plain}, {exact})")))
    covered = F.expr(f"cast(size(array_union(array_union({p}q, transform({p}q, q -> q + 1)), transform({p}q, q -> q + 2))) as bigint)")
    return df.withColumn(f"{p}n_repeat_words", covered).drop(f"{p}w", f"{p}s", f"{p}k", f"{p}q")


def feature_columns(prefix: str = "") -> dict[str, Column]:
    return {k: F.expr(v.format(p=prefix)) for k, v in FEATURES.items()}


@dataclass(frozen=True)
class Rule:
    """A conjunction of (feature, '>' or '<=', threshold) that names bad texts."""

    parts: tuple[tuple[str, str, float], ...]
    precision: float
    covered: int

    def __str__(self) -> str:
        return " and ".join(f"{f} {op} {t:.6g}" for f, op, t in self.parts) + f"  [{self.covered}, {self.precision:.3f}]"

    def condition(self, columns: dict[str, Column]) -> Column:
        out = F.lit(True)
        for name, op, at in self.parts:
            out = out & (columns[name] > at if op == ">" else columns[name] <= at)
        return out

    def holds(self, row: dict[str, float]) -> bool:
        return all(row[f] > t if op == ">" else row[f] <= t for f, op, t in self.parts)


def labelled_statistics(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_LABELLED) -> list[dict]:
    """Statistics and label of a bounded sample of labelled rows (lowest id hashes first; at most ``max_rows``)."""
    chosen = (
        labels.where("doc_id is not null and quality in (0, 1)")
        .groupBy("doc_id")
        .agg(F.min("quality").alias("_qr_label"))
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(max_rows)
    )  # max_rows bounds what is broadcast
    joined = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").dropDuplicates(["doc_id"])
    stats = statistics(joined)
    rows = stats.select("doc_id", "_qr_label", *[c.alias(k) for k, c in feature_columns().items()]).collect()
    return sorted((r.asDict() for r in rows), key=lambda r: r["doc_id"])


def learn(rows: list[dict], min_precision: float = 0.95, min_covered: int = 5, max_rules: int = 16, cuts: int = 32) -> list[Rule]:
    """Sequential covering: grow a conjunction by information gain on two rows of three, prune it on the third, keep
    it while it is precise, remove what it covers, go on.  No bad or no good rows: no rules."""
    grow = [r for i, r in enumerate(rows) if i % 3]
    prune = [r for i, r in enumerate(rows) if i % 3 == 0]
    rules: list[Rule] = []
    bad = lambda rs: sum(1 for r in rs if r["_qr_label"] == 0)
    while len(rules) < max_rules and bad(grow) >= min_covered:
        parts, inside = [], grow
        while (p0 := bad(inside)) < len(inside) and len(parts) < 4:
            base, best = math.log2(p0 / len(inside)), (0.0, None, None)
            for name in FEATURES:
                values = sorted((r[name], r["_qr_label"] == 0) for r in inside)
                total, seen_bad = len(values), 0
                marks = set(range(total // cuts, total, max(1, total // cuts)))
                for k, (v, is_bad) in enumerate(values[:-1]):
                    seen_bad += is_bad
                    if v == values[k + 1][0] or not (k in marks or is_bad != values[k + 1][1]):
                        continue
                    at = (v + values[k + 1][0]) / 2
                    for op, p, n in (("<=", seen_bad, k + 1), (">", p0 - seen_bad, total - k - 1)):
                        if p >= min_covered and (gain := p * (math.log2(p / n) - base)) > best[0] + 1e-9:
                            best = (gain, (name, op, at), None)
            if best[1] is None:
                break
            parts.append(best[1])
            inside = [r for r in inside if Rule((best[1],), 0, 0).holds(r)]
        if not parts:
            break

        def worth(ps: list) -> float:
            hit = [r for r in prune if Rule(tuple(ps), 0, 0).holds(r)]
            return (2 * bad(hit) - len(hit)) / len(hit) if hit else -1.0

        while len(parts) > 1 and worth(parts[:-1]) >= worth(parts):
            parts = parts[:-1]
        made = Rule(tuple(parts), 0, 0)
        hit = [r for r in [*grow, *prune] if made.holds(r)]
        precision = bad(hit) / max(1, len(hit))
        if precision < min_precision or bad([r for r in grow if made.holds(r)]) < min_covered:
            break
        rules.append(Rule(made.parts, precision, len(hit)))
        grow = [r for r in grow if not made.holds(r)]
        prune = [r for r in prune if not made.holds(r)]
    return rules


def base_failed(prefix: str = "") -> Column:
    words, repeats = F.col(f"{prefix}n_words"), F.col(f"{prefix}n_repeat_words")
    return (words < 50) | (100 * repeats > 50 * words)


def verdict(rules: list[Rule], prefix: str = "") -> Column:
    """The list as one ordered conditional: base rules first, then each learned rule, else keep."""
    columns = feature_columns(prefix)
    out = F.when(base_failed(prefix), F.lit(False))
    for rule in rules:
        out = out.when(rule.condition(columns), F.lit(False))
    return out.otherwise(F.lit(True))


def keep_good(docs: DataFrame, rules: list[Rule]) -> DataFrame:
    """Rows of ``docs`` that the list keeps, columns unchanged."""
    return statistics(docs, "_qr_").where(verdict(rules, "_qr_")).select(*[F.col(f"`{c}`") for c in docs.columns])

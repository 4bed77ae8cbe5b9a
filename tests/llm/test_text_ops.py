"""The text operators against brute force on small tables with nulls, empty texts, repeats and clashing columns."""

from __future__ import annotations

import base64
import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

WS = " \t\n\x0b\f\r"
BENCH = "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu"


def make_docs():
    rng = random.Random(5)
    vocab = ["The", "of", "And", "straße", "éa", "x1", "Zq", "lo", "mi", "net", "ox", "pi"] + [f"w{i}" for i in range(60)]
    sentence = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    shared = sentence(20)
    rows = [(0, None), (1, ""), (2, "  \n\t "), (3, "one"), (4, "one"), (5, "a b"), (6, BENCH), (7, BENCH.upper().replace(" ", ", ")), (8, "short q"), (9, "ß" * 40)]
    for i in range(10, 60):
        rows.append((i, "\n".join(["Common  LINE " if i % 2 else " common  line"] * (i % 3 > 0) + [sentence(rng.randint(1, 40)) for _ in range(rng.randint(1, 4))])))
    for i in range(60, 75):
        rows.append((i, sentence(8) + " " + shared + "\n" + sentence(6)))
    for i in range(75, 80):
        rows.append((i, rows[20][1]))
    rows += [(80, "tok " * 400), (81, BENCH + " " + sentence(30) + " short Q " + BENCH), (82, sentence(3000)), (83, "<|endoftext|> hi<|endoftext|>")]
    return rows


@pytest.fixture(scope="module")
def rows():
    return make_docs()


@pytest.fixture(scope="module")
def docs(spark, rows):
    extra = [(i, t, "en", "s", len(t or ""), 1, "x") for i, t in rows]
    return spark.createDataFrame(extra, "doc_id long, text string, lang string, source string, n_chars int, n_words int, fp string").repartition(5).cache()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def lower(s):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in s)


def sha(s):
    return hashlib.sha256(s if isinstance(s, bytes) else s.encode()).hexdigest()


def test_line_dedup(spark, docs, rows, empty):
    from ecoroute.llm import line_dedup as o

    runs = o.LineRuns(spark, fanout=2)
    runs.load(docs, batches=3)
    assert len(runs.runs) < 3 and max(level for level, _ in runs.runs) >= 1
    got = {r["doc_id"]: r for r in o.strip(docs, runs.frequent(10)).collect()}
    key = lambda x: lower(x.strip(WS))
    df = collections.Counter(k for _, t in rows for k in {key(x) for x in (t or "").split("\n")} if k)
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if df[key(x)] < 10]
        assert (got[i]["_ld_n_lines"], got[i]["_ld_n_dropped"], got[i]["_ld_text"]) == (len(lines), len(lines) - len(kept), "\n".join(kept))
        assert got[i]["n_words"] == 1
    assert o.strip(empty, runs.frequent(10)).count() == 0


def test_a_batch_meets_the_runs_in_merge_joins(spark, docs):
    from ecoroute.llm import line_dedup as o

    runs = o.LineRuns(spark, min_docs=3, buckets=2)
    runs.load(docs, batches=6)
    assert sorted(level for level, _ in runs.runs) == [0, 0, 1]  # six batches, four of them compacted
    counts = o.cut(o.batch_counts(docs.where("doc_id % 2 = 0")), "batch")
    with runs._in_order():
        plan = runs.fresh(counts)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("SortMergeJoin") == 3 and plan.count("Bucketed: true") == 3
    one = plan[plan.rindex("SortMergeJoin") :]  # the innermost join: the batch is dealt and sorted, the run is only read
    assert plan.count("Sort [") == 1 and "Sort [" in one and "Python" not in plan and plan.count("Exchange") == 1
    for _, t in runs.runs:
        assert spark.table(t).count() == spark.table(t).select("h1", "h2").distinct().count()
    settled = {(r["h1"], r["h2"]) for _, t in runs.runs for r in spark.table(t).where("n_docs >= 3").collect()}
    batch = {(r["h1"], r["h2"]) for r in counts.collect()}
    assert settled & batch and {(r["h1"], r["h2"]) for r in runs.fresh(counts).collect()} == batch - settled
    with pytest.raises(ValueError):
        runs.frequent(4)


def test_line_runs_batch_after_batch(spark):
    from ecoroute.llm import line_dedup as o

    runs = o.LineRuns(spark, fanout=2)
    batch = lambda a, n: spark.createDataFrame([(a + k, "Same\nown" + str(a + k)) for k in range(n)], "doc_id long, text string")
    first = runs.take(batch(0, 3), 5)
    second = runs.take(batch(10, 3), 5)
    assert {r["_ld_n_dropped"] for r in first.collect()} == {0} and {r["_ld_text"] for r in second.collect()} == {"own10", "own11", "own12"}


def test_quality_statistics(docs, rows, empty):
    from ecoroute.llm import quality_rules as q

    got = {r["doc_id"]: r for r in q.statistics(docs, "_qr_").collect()}
    for i, t in rows:
        w = words(t)
        seen = collections.Counter(zip(w, w[1:], w[2:], strict=False))
        cover = {j for k in range(len(w) - 2) if seen[tuple(w[k : k + 3])] > 1 for j in (k, k + 1, k + 2)}
        lines = [x for x in (t or "").split("\n") if words(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(cover))
        assert tuple(got[i][f"_qr_{c}"] for c in q.COUNTS[:5]) == want, i
        assert got[i]["n_words"] == 1 and got[i]["fp"] == "x"
    assert q.statistics(empty).count() == 0


def test_decision_list_learns_thresholds():
    from ecoroute.llm import quality_rules as q

    rng = random.Random(1)
    data = []
    for i in range(600):
        bad = i % 7 == 0
        r = {f: rng.random() for f in q.FEATURES} | {"doc_id": i, "_qr_label": 0 if bad else 1}
        r["symbols_per_word"] = 2 + rng.random() if bad else rng.random()
        data.append(r)
    rules = q.learn(data)
    assert rules and all(any(x.holds(r) for x in rules) == (r["_qr_label"] == 0) for r in data)
    assert q.learn([r | {"_qr_label": 1} for r in data]) == [] and q.learn([]) == []


def test_quality_stage_keeps_columns(spark, docs, rows):
    from ecoroute.llm import quality_rules as q

    labels = spark.createDataFrame([(i, 1, 0) for i, _ in rows], "doc_id long, quality int, toxic int")
    kept = q.keep_good(docs, q.learn(q.labelled_statistics(docs, labels)))
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == {i for i, t in rows if len(words(t)) >= 50 and i != 80}


def test_classifier(spark):
    from ecoroute.llm import quality_classifier as o

    rng = random.Random(2)
    vocab = [f"word{i}" for i in range(80)]
    clean = lambda: " ".join(rng.choice(vocab) for _ in range(rng.randint(20, 60)))
    data = [(i, clean() if i % 3 else clean().upper().replace(" ", "!! "), int(i % 3 > 0)) for i in range(240)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in data] + [(900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in data if i < 160], "doc_id long, quality int")
    got = {r["doc_id"]: r["score"] for r in o.score(docs, o.fit(docs, labels)).collect()}
    assert all(0 <= s <= 1 for s in got.values()) and len(got) == 242
    assert sum((got[i] >= 0.5) == bool(y) for i, _, y in data if i >= 160) >= 78
    none = o.fit(docs, labels.where("false"))
    assert {r["score"] for r in o.score(docs, none).collect()} == {0.5}


def tok():
    from ecoroute import _tokenizer_assets as known

    return known


def test_token_counts(docs, rows, empty):
    from tokenizers import Tokenizer

    from ecoroute.llm import bpe

    t = Tokenizer.from_file(tok().path("byte_bpe_50k.json"))
    got = {r["doc_id"]: r for r in bpe.count_tokens(docs, tok().path("byte_bpe_50k.json"), tok().PATTERN).collect()}
    for i, text in rows:
        assert (got[i]["n_bytes"], got[i]["n_tokens"]) == (len((text or "").encode()), len(t.encode(text or "", add_special_tokens=False).ids))
    assert bpe.count_tokens(empty, tok().path("byte_bpe_50k.json"), tok().PATTERN).count() == 0


HARD = ["", " ", "a b   c\x1cd  e\n\n  x", "²½ Ⅷ 漢字 😀😀 é́ ​", "x" * 3000, " " * 500, "don't WE'LL I'm\r\n\t", " 　 \xa0\x85", "0 12 a1b2"]


def test_bpe_round_trip(docs, rows):
    import tiktoken

    from ecoroute.llm import bpe

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(tok().path("byte_bpe_50k.tiktoken"), "rb"))}
    e = tiktoken.Encoding("own", pat_str=tok().PATTERN, mergeable_ranks=ranks, special_tokens={})
    own = bpe.TwoTier(ranks, tok().PATTERN)
    assert sorted(own.hash.slot(k) for k in ranks) == list(range(len(ranks))) and own.hash.slot(b"no such token \xff") == -1
    for t in HARD:
        assert own.encode(t) == e.encode_ordinary(t) and own.decode(own.encode(t)) == t.encode()
    got = {r["doc_id"]: r for r in bpe.encode(docs, tok().path("byte_bpe_50k.tiktoken"), tok().PATTERN).collect()}
    for i, t in rows:
        ids = e.encode_ordinary(t or "")
        assert (got[i]["ids"], got[i]["ids_sha256"], got[i]["decoded_sha256"]) == (ids, sha(" ".join(map(str, ids))), sha(t or ""))


def fingerprint(t):
    w = lower(t or "").encode().split()
    sh = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
    hs = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def roots(nodes, pairs):
    up = {n: n for n in nodes}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in pairs:
        a, b = sorted((find(a), find(b)))
        up[b] = a
    return {n: find(n) for n in nodes}


def test_simhash_components(docs, rows, empty):
    from ecoroute.llm import simhash as o

    fps = {i: fingerprint(t) for i, t in rows}
    near = [(a, b) for a in fps for b in fps if a < b and (fps[a] ^ fps[b]).bit_count() <= 3]
    want = roots(fps, near)
    got = {r["doc_id"]: r for r in o.link(docs).collect()}
    assert {i: r["fp"] % (1 << 64) for i, r in got.items()} == fps
    assert {i: r["component_id"] for i, r in got.items()} == want
    assert o.link(empty).count() == 0


@pytest.mark.parametrize("chunk", [2, 512])
def test_trie_join_finds_every_near_pair(spark, chunk, monkeypatch):
    from ecoroute.llm import simhash as o
    from ecoroute.llm.graph import components

    rng = np.random.default_rng(4)
    centers = rng.integers(0, 1 << 63, 30, dtype=np.int64)
    values = {int(c) for c in centers} | {int(c) ^ (1 << int(rng.integers(0, 63))) ^ (1 << int(rng.integers(0, 63))) for c in centers for _ in range(8)}
    values |= {v - (1 << 63) for v in list(values)[:40]}
    monkeypatch.setattr(o, "LEAST_CHUNK", chunk)
    df = spark.createDataFrame([(v,) for v in values], "fp long")
    got = {r["node"]: r["root"] for r in components(o.near_links(df)).collect()}
    bits = lambda v: v % (1 << 64)
    want = roots(values, [(a, b) for a in values for b in values if a < b and (bits(a) ^ bits(b)).bit_count() <= 3])
    alone = collections.Counter(want.values())
    assert {v: got.get(v, v) for v in values} == want and set(got) == {v for v in values if alone[want[v]] > 1}


def test_trie_pairs_on_equal_values():
    from ecoroute.llm import simhash as o

    v = np.sort(np.array([5, 5, 5, 7, 1 << 40, (1 << 40) + 1, (1 << 63) + 3], np.uint64))
    i, j = o.trie_pairs(v, np.array([0]), np.array([len(v)]), 1)
    want = {(a, b) for a in range(7) for b in range(a + 1, 7) if int(v[a] ^ v[b]).bit_count() <= 1}
    assert set(zip(i.tolist(), j.tolist(), strict=True)) == want and len(i) == len(want)


def shingles(t, n=5):
    w = lower(t or "").encode().split()
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) > n else {tuple(w)} if w else set()


def similar(a, b):
    return len(a & b) >= 0.8 * len(a | b) if a or b else True


def test_keep_first_of_near_duplicates(spark):
    from ecoroute.llm import simhash as o

    rng = random.Random(9)
    texts = []
    for _ in range(12):
        base = [f"t{rng.randrange(3000)}" for _ in range(rng.randint(60, 300))]
        texts.append(" ".join(base))
        for _ in range(5):
            w = list(base)
            for _ in range(rng.randint(0, 4)):
                w[rng.randrange(len(w))] = f"u{rng.randrange(3000)}"
            texts.append(" ".join(w))
    texts += ["", None, "\n", "a", "a", "b c", texts[0].upper()]
    order = list(range(len(texts)))
    rng.shuffle(order)
    rows = list(zip(order, texts, strict=True))
    df = spark.createDataFrame([(i, t, "en", i) for i, t in rows] + [(order[0], texts[0], "en", order[0])], "doc_id long, text string, lang string, id long")
    sets = {i: shingles(t) for i, t in rows}
    want = roots(sets, [(a, b) for a in sets for b in sets if a < b and similar(sets[a], sets[b])])
    got = o.keep_first(df)
    assert got.columns == df.columns
    assert sorted(r["doc_id"] for r in got.collect()) == sorted(set(want.values()))
    assert o.keep_first(df.where("false")).count() == 0


def test_sharding(spark, docs, rows, empty):
    from ecoroute.llm import sharding as o

    many = spark.createDataFrame([(i, None if i % 50 == 0 else f"t{i}" if i % 3 else "hot") for i in range(2003)], "doc_id long, text string")
    got = o.shard_rows(many, 8).collect()
    by = collections.defaultdict(list)
    for r in got:
        by[r["shard"]].append(r["slot"])
    assert len(got) == 2003 and set(by) == set(range(8)) and {len(s) for s in by.values()} <= {250, 251}
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    hot = [r["shard"] for r in got if r["text_crc32"] == zlib.crc32(b"hot")]
    assert len(set(hot)) <= 5
    again = {r["doc_id"]: (r["shard"], r["slot"]) for r in o.shard_rows(many.repartition(7), 8).collect()}
    assert again == {r["doc_id"]: (r["shard"], r["slot"]) for r in got}
    keyed = o.shard_keys(many, 8).collect()
    assert len(keyed) == 2003 and all(r["grown_shard"] in (r["shard"], 8) for r in keyed) and any(r["grown_shard"] == 8 for r in keyed)
    sizes = {r["doc_id"]: (r["size"], r["text_crc32"]) for r in o.shard_rows(docs, 3).collect()}
    assert sizes == {i: (len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in rows}
    assert o.shard_rows(empty, 8).count() == 0
    assert o.place({0: 5, 1: 1}, [0, 1, 0], [3, 3]) == [(0, 0, 2, 0, 0), (0, 3, 4, 1, 0), (1, 0, 0, 1, 2)]


def test_lm_scores(docs, rows, empty):
    from ecoroute.llm import lm

    toks = lambda t: (t or "").encode().lower().split() + [b"\n"]
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i, _ in rows}
    train = [toks(t) for i, t in rows if not held[i]]
    c = collections.Counter(w for t in train for w in t)
    n, v = sum(c.values()), len(c)
    pairs = collections.Counter(p for t in train for p in zip([b"\n", *t[:-1]], t, strict=True))
    triples = collections.Counter(p for t in train for p in zip([b"\n", *t[:-2]], t[:-1], t[1:], strict=False))
    kinds, goes, goes_kinds = collections.Counter(a for a, _ in pairs), collections.Counter(), collections.Counter(p[:2] for p in triples)
    for p, k in triples.items():
        goes[p[:2]] += k
    model = lm.train(docs.where(lm.remainder(7) != 2))
    assert (model.n_tokens, model.n_words) == (n, v)
    got = {r["doc_id"]: r for r in lm.score(docs, model).collect()}

    def after(a, w):
        alone = (c[w] + 1) / (n + v + 1)
        return (max(pairs[a, w] - lm.DISCOUNT, 0) + lm.DISCOUNT * kinds[a] * alone) / c[a] if c[a] else alone

    def after_two(a, b, w):
        return (max(triples[a, b, w] - lm.DISCOUNT, 0) + lm.DISCOUNT * goes_kinds[a, b] * after(b, w)) / goes[a, b] if goes[a, b] else after(b, w)

    for i, t in rows:
        own = toks(t)
        total = math.log10(after(b"\n", own[0])) + sum(math.log10(after_two(*p)) for p in zip([b"\n", *own[:-2]], own[:-1], own[1:], strict=False))
        assert (got[i]["n_tokens"], got[i]["n_known"]) == (len(own), sum(c[w] > 0 for w in own))
        assert got[i]["base_score"] == pytest.approx(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in own))
        quantised = len(own) * 0.5 / lm._STEP  # half a step of a decade for each token
        assert got[i]["score"] == pytest.approx(total, rel=1e-3, abs=1e-3 + quantised)
    # after any two words, what all words and the unseen one get is 1
    trie, hashes = lm.Trie(model), np.array([xxhash.xxh64_intdigest(w) for w in c], np.uint64)
    often = [p for p, _ in pairs.most_common(5) if p[1] != b"\n"] + [(b"never seen", next(iter(c)))]
    for a, b in often:
        start = np.array([xxhash.xxh64_intdigest(a), xxhash.xxh64_intdigest(b)], np.uint64)
        share = 0.0
        for h in [*hashes, np.uint64(12345)]:
            words, places = np.unique(np.append(start, h), return_inverse=True)
            share += trie.probability(lm.Grams(words, places.astype(np.uint64), np.zeros(1, bool)))[1][0]
        assert share == pytest.approx(1, abs=2e-3)
    none = lm.train(empty)
    assert (none.n_tokens, none.n_words) == (0, 0) and lm.score(docs, none).agg(F.max("base_score")).first()[0] == 0
    assert lm.score(empty, model).count() == 0


def test_lm_counts_go_on_over_blocks(docs, monkeypatch):
    """A text longer than a block counts as a whole: the same scores, however the tokens are cut."""
    from ecoroute.llm import lm

    texts = [t for _, t in [(r["doc_id"], r["text"]) for r in docs.collect()]]
    h, sizes = lm.tokens_of(pa.array([(t or "").encode() for t in texts], pa.binary()))

    def gathered():
        pairs, triples = collections.Counter(), collections.Counter()
        for g in lm.blocks(h, sizes):
            w = g.words[g.places.astype(int)].tolist()
            pairs.update(zip(w[1:-1], w[2:], strict=True))
            triples.update(x for x, first in zip(zip(w[:-2], w[1:-1], w[2:], strict=True), g.first, strict=True) if not first)
        return pairs, triples

    whole = gathered()
    monkeypatch.setattr(lm, "BLOCK", 7)
    assert gathered() == whole
    for g in lm.blocks(h, sizes):
        for _, _, body in lm._message(g, 3):
            sent = lm.unpack(body)
            assert sent[3].sum() == len(sent[4]) and sent[6].sum() == len(sent[7])


def test_elias_fano():
    from ecoroute.llm.packing import EliasFano, pack, rises, unpack

    rng = np.random.default_rng(1)
    for n in (0, 1, 2, 50, 3000):
        v = np.unique(np.concatenate([rng.integers(0, 1 << 64, n, dtype=np.uint64), np.array([0, (1 << 64) - 1] if n == 50 else [], np.uint64)]))
        q = np.concatenate([v, v + np.uint64(1), rng.integers(0, 1 << 64, 100, dtype=np.uint64)])
        at = {int(x): k for k, x in enumerate(v)}
        assert EliasFano.of(EliasFano.arrays(v)).find(q).tolist() == [at.get(int(x), -1) for x in q]
        assert (np.cumsum(unpack(pack(rises(v)))[0], dtype=np.uint64) == v).all()
        pointers = np.sort(rng.integers(0, 40, n).astype(np.uint64))  # equal ones, few values
        for w in (v, pointers):
            assert (EliasFano.of(EliasFano.arrays(w)).value(np.arange(len(w))) == w).all()
        lo, hi = np.zeros(len(q), np.int64), np.full(len(q), len(v) // 2)
        inside = {int(x): k for k, x in enumerate(v[: len(v) // 2])}
        assert EliasFano.of(EliasFano.arrays(v)).successor(lo, hi, q).tolist() == [inside.get(int(x), -1) for x in q]


def test_successors_of_a_context():
    """Each parent's range, with hashed keys and with keys that crowd at one end, where guesses help least."""
    from ecoroute.llm.packing import EliasFano

    rng = np.random.default_rng(2)
    for crowded in (False, True):
        sizes = rng.integers(0, 200, 50)
        key = (np.arange(sizes.sum()) % 200 if crowded else rng.integers(0, 1 << 28, sizes.sum())).astype(np.uint64)
        parents = np.repeat(np.arange(50, dtype=np.uint64), sizes)
        v = np.unique((parents << np.uint64(28)) | key)
        edges = np.searchsorted((v >> np.uint64(28)).astype(np.int64), np.arange(51))
        q = np.concatenate([v, v ^ np.uint64(1), (rng.integers(0, 50, 500).astype(np.uint64) << np.uint64(28)) | rng.integers(0, 1 << 28, 500).astype(np.uint64)])
        own = (q >> np.uint64(28)).astype(np.int64)
        at = {int(x): k for k, x in enumerate(v)}
        got = EliasFano.of(EliasFano.arrays(v)).successor(edges[own], edges[own + 1], q, 28)
        assert got.tolist() == [at.get(int(x), -1) for x in q]


def test_substring_dedup(docs, rows, empty, monkeypatch):
    from ecoroute.llm import substring_dedup as o

    monkeypatch.setattr(o, "LEAST_CHUNK", 6000)
    monkeypatch.setattr(o, "LEAST_SHARD", 9000)
    monkeypatch.setattr(o, "MESSAGE", 1)
    first = {}
    for i, t in rows:
        w = words(t)
        for k in range(len(w) - 12):
            first[tuple(w[k : k + 13])] = min(i, first.get(tuple(w[k : k + 13]), i))
    got = {r["doc_id"]: r for r in o.strip_repeats(docs).collect()}
    total = 0
    for i, t in rows:
        w = words(t)
        gone = {k + j for k in range(len(w) - 12) if first[tuple(w[k : k + 13])] < i for j in range(13)}
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        total += len(gone)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"], got[i]["text"]) == (len(w), len(gone), sha(kept), kept)
    assert total > 200 and o.strip_repeats(empty).count() == 0


def test_sketch_never_misses_a_repeat():
    from ecoroute.llm import substring_dedup as o

    texts = [f"{i} a b c d e f" if i % 2 else f"{i} c d e f g {i}" for i in range(40)]
    chunks = [pa.table({"doc_id": list(range(k, 40, 4)), "text": [t.encode() for t in texts[k::4]], "chunk": [k] * 10}) for k in range(4)]
    sent = pa.concat_tables([o._sketch(c, 3, 1, 10) for c in chunks])
    told = o._merge(sent, 10)
    for k, c in enumerate(chunks):
        own = o.Chunk(c, 3)
        answers = o._answers(told.filter(pa.compute.equal(told.column("chunk"), k)), 1)
        flagged = set(own.repeated(answers, 1, 10).tolist())
        starts = collections.Counter()
        for d, t in enumerate(texts):
            w = t.split()
            starts.update({(tuple(w[i : i + 3])) for i in range(len(w) - 2)})
        flat = [w for ws in own.words for w in ws]
        must = {p for p, s in enumerate(own.start.tolist()) if starts[tuple(x.decode() for x in flat[s : s + 3])] > 1}
        assert must and must <= flagged


NORMAL = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


@pytest.mark.parametrize("block", [1 << 20, 40])
def test_decontamination(spark, docs, rows, empty, block, monkeypatch):
    from ecoroute.llm import decontaminate as o

    items = [(2, BENCH), (10, "Short-Q!"), (11, None), (12, "..."), (3, "never seen words at all here ok then go on"), (4, BENCH)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    plain = o.blocks_of
    monkeypatch.setattr(o, "blocks_of", lambda b, w: plain(b, w, block))
    grams = collections.defaultdict(set)
    for i, t in items:
        w = NORMAL.findall(lower(t or ""))
        for k in range(max(1, len(w) - 9) if w else 0):
            grams[tuple(w[k : k + 10])].add(str(i))
    got = {r["doc_id"]: r for r in o.scan(docs, bench).collect()}
    clean = {r["doc_id"]: r["text"] for r in o.remove_spans(docs, bench).collect()}
    hits = 0
    for i, t in rows:
        w, hit, seen = NORMAL.findall(lower(t or "")), set(), set()
        for n in {len(g) for g in grams}:
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in grams:
                    hit |= set(range(k, k + n))
                    seen |= grams[tuple(w[k : k + n])]
        hits += len(hit)
        assert (got[i]["_dc_words"], got[i]["_dc_n_hit"], got[i]["_dc_items"] or []) == (len(w), len(hit), sorted(seen)), i
        if hit:
            assert NORMAL.findall(lower(clean[i])) == [x for k, x in enumerate(w) if k not in hit]
        else:
            assert clean[i] == t
    assert hits > 30 and o.scan(empty, bench).count() == 0
    none = o.scan(docs, bench.where("false"))
    assert none.where("_dc_n_hit > 0").count() == 0

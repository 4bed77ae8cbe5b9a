"""The pipeline over a whole small table, stage by stage."""

from __future__ import annotations

import hashlib


def test_stages_chain_and_take_effect(spark, sf):
    import corpus_pipeline as p

    assert [n for n, _ in p.STAGES] and len(p.STAGES) == 5
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, counts = docs.columns, [docs.count()]
    for name, stage in p.STAGES[:-1]:
        docs = p.cut(stage(spark, docs, sf), "test")
        assert docs.columns == columns, name
        counts.append(docs.count())
    assert counts[1] < counts[0] and counts[2] == counts[1] and counts[3] <= counts[2] and counts[4] == counts[3]
    out = {r["doc_id"]: r for r in p.STAGES[-1][1](spark, docs, sf).collect()}
    assert {r["doc_id"]: hashlib.sha256((r["text"] or "").encode()).hexdigest() for r in docs.collect()} == {i: r["decoded_sha256"] for i, r in out.items()}


def test_queries_are_registered():
    import __spark_entry__ as e

    names = list(e.queries())
    assert all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)) and "pipeline" in names


def test_line_and_near_duplicate_stages_against_brute_force(spark, tmp_path):
    """Two stages in a row on planted lines and near copies: what is left equals a brute-force run, texts and ids."""
    import random

    import corpus_pipeline as p

    rng = random.Random(11)
    word = lambda: "".join(rng.choices("abcdefghijk", k=6))
    texts = []
    for _ in range(20):
        base = [word() for _ in range(rng.randint(60, 150))]
        for _ in range(4):
            own = [word() if rng.random() < 0.012 else w for w in base]
            texts.append("\n".join([" Shared   LINE " if rng.random() < 0.5 else "shared   line", " ".join(own), word()]))
    texts += ["Shared   line", None, "", "\n", texts[5], texts[5].upper()]
    kind = "doc_id long, text string, lang string, source string, n_chars int"
    docs = spark.createDataFrame([(k, t, "en", "x", len(t or "")) for k, t in enumerate(texts)], kind)

    key = lambda x: x.strip(" \t\n\x0b\f\r").lower()
    held = [{key(x) for x in (t or "").split("\n")} for t in texts]
    often = {k for ks in held for k in ks if k and sum(k in other for other in held) >= 10}
    left = ["\n".join(x for x in (t or "").split("\n") if key(x) not in often) for t in texts]
    assert often == {"shared   line"}

    sets = [set(zip(*[w[i:] for i in range(min(5, len(w)))], strict=False)) if (w := t.lower().split()) else set() for t in left]
    root = list(range(len(left)))
    for b in range(len(left)):
        for a in range(b):
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                low, high = sorted((root[a], root[b]))
                root = [low if r == high else r for r in root]

    lines = p.drop_lines(spark, docs, "")
    lines.write.parquet(str(tmp_path / "lines"))
    lines = spark.read.parquet(str(tmp_path / "lines"))
    assert {r["doc_id"]: (r["text"] or "", r["n_chars"]) for r in lines.collect()} == {k: (t, len(t)) for k, t in enumerate(left)}
    kept = p.keep_first(spark, lines, "").collect()
    assert {r["doc_id"] for r in kept} == set(root) and len(kept) == len(set(root)) < len(texts)

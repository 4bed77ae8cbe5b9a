"""Learned operators on held-out rows and hard tables; verdicts against plain evaluation; how far shards move."""

from __future__ import annotations

import random
import zlib

import numpy as np
import pytest

SF = "/root/testdata/sf0.01"


def area_under_curve(scores, wanted):
    """By ranks; tied scores share their mean rank."""
    scores, wanted = np.asarray(scores), np.asarray(wanted)
    _, place, times = np.unique(scores, return_inverse=True, return_counts=True)
    rank = (np.cumsum(times) - (times - 1) / 2)[place]
    ones = wanted.sum()
    return (rank[wanted == 1].sum() - ones * (ones + 1) / 2) / (ones * (len(wanted) - ones))


def test_classifier_on_held_out_rows(spark):
    from ecoroute.llm import queries

    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    rows = queries.op2_quality_classifier(spark, SF).collect()
    assert len(rows) == spark.read.parquet(f"{SF}/documents.parquet").count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    held = [(r["score"], labels[r["doc_id"]]) for r in rows if r["held_out"] and labels.get(r["doc_id"]) in (0, 1)]
    area = area_under_curve(*zip(*held, strict=True))
    print(area)
    assert area > 0.98


def test_classifier_on_hard_tables(spark):
    """A text beyond the sample's bytes is passed over, repeats and nulls count once, other columns may have any name."""
    from ecoroute.llm import quality_classifier as o

    rng = random.Random(3)
    clean = lambda n: " ".join(f"word{rng.randrange(60)}" for _ in range(n))
    rows = [(i, clean(40) if i % 3 else clean(40).upper().replace(" ", "## ")) for i in range(150)]
    rows += [(i, clean(60_000)) for i in range(1000, 1003)] + [(None, "nobody's text"), (7, rows[7][1]), (2000, None), (2001, "")]
    schema = "doc_id long, text string, label int, n int, h long, score double, quality int"
    docs = spark.createDataFrame([(i, t, 9, 9, 9, 9.0, 9) for i, t in rows], schema)
    labels = spark.createDataFrame([(i, int(i % 3 > 0) if i is not None and i < 150 else 1) for i, _ in rows] + [(3, None), (4, 5)], "doc_id long, quality int")
    got = o.score(docs, o.fit(docs, labels, max_bytes=200_000)).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 for r in got)
    right = sum((r["score"] >= 0.5) == (r["doc_id"] % 3 > 0) for r in got if r["doc_id"] is not None and r["doc_id"] < 150)
    assert right >= 145
    assert len({r["score"] for r in got if r["doc_id"] == 7}) == 1
    none = docs.where("false")
    assert o.score(none, o.fit(none, labels)).count() == 0
    named = docs.withColumn("doc_id", docs["doc_id"].cast("string"))
    texts = o.fit(named, labels.withColumn("doc_id", labels["doc_id"].cast("string")))
    assert o.score(named, texts).count() == len(rows)


def test_decision_list_as_columns(spark):
    """The conditional column gives what the rules give row by row; rules hold on rows they were not learned from.
    On half the labels of sf0.01 no rule is kept, so this takes the larger table."""
    from ecoroute.llm import quality_rules as q

    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    learned = labels.where("doc_id % 2 = 0")
    rules = q.learn(q.labelled_statistics(docs, learned))
    stats = q.statistics(docs)
    columns = [c.alias(f"f_{k}") for k, c in q.feature_columns().items()]
    rows = stats.select("doc_id", "n_words", "n_repeat_words", *columns, q.base_failed().alias("base_failed"), q.verdict(rules).alias("kept")).collect()
    truth = {r["doc_id"]: r["quality"] for r in labels.where("doc_id % 2 = 1").collect()}
    caught = lost = bad = good = 0
    for r in rows:
        failed = r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"]
        assert r["base_failed"] == failed
        if failed:
            assert not r["kept"]
            continue
        features = {k: r[f"f_{k}"] for k in q.FEATURES}
        assert r["kept"] == (not any(x.holds(features) for x in rules)), r["doc_id"]
        if truth.get(r["doc_id"]) == 0:
            bad, caught = bad + 1, caught + (not r["kept"])
        elif truth.get(r["doc_id"]) == 1:
            good, lost = good + 1, lost + (not r["kept"])
    print([str(x) for x in rules], f"caught {caught} of {bad}, lost {lost} of {good}")
    assert rules and bad and good
    assert caught >= 0.8 * bad and lost <= 0.02 * good


@pytest.fixture(scope="module")
def keys(spark):
    return spark.createDataFrame([(i, f"text {i}") for i in range(20_000)], "doc_id long, text string")


def test_one_more_shard_moves_few_rows(keys):
    """Law rows: less moves than the 8 of 9 rows that a modulus would move; law key: only rows that enter the new shard."""
    from ecoroute.llm import sharding as o

    moved = o.moved_share(o.shard_rows(keys, 8), o.shard_rows(keys, 9)).first()
    print(moved)
    assert moved["n_rows"] == 20_000 and 1 / 9 - 1e-3 <= moved["moved_share"] < 0.5
    rows = o.shard_keys(keys, 8)
    entered = rows.where("grown_shard <> shard")
    assert entered.where("grown_shard <> 8").count() == 0
    assert entered.count() / 20_000 == pytest.approx(1 / 9, abs=0.06)


def test_shards_of_hard_tables(spark, keys):
    from ecoroute.llm import sharding as o

    rows = [(None, "a"), (None, None), (5, "a"), (5, "a"), (6, ""), (7, "x" * 300_000)]
    schema = "doc_id long, text string, shard int, size int, arc int, rank long, low long, top int, text_crc32 string"
    docs = spark.createDataFrame([(i, t, 9, 9, 9, 9, 9, 9, "x") for i, t in rows], schema)
    got = o.shard_rows(docs, 4).collect()
    assert len(got) == 6 and sorted(r["size"] for r in got) == [1, 1, 2, 2, 2, 300_001]
    assert sorted(sum(r["shard"] == s for r in got) for s in range(4)) == [1, 1, 2, 2]
    keyed = o.shard_keys(docs, 4)
    assert keyed.count() == 6 and len({r["shard"] for r in keyed.where("doc_id = 5").collect()}) == 1
    assert o.shard_keys(keys.where("false"), 4).count() == 0

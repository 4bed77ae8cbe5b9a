"""SimHash stage: a family of false neighbours that hides a few true pairs."""

from __future__ import annotations

import random

import pytest


def _family(n: int, planted: int) -> list[str]:
    """Texts at a similarity of about 0.75; the last ``planted`` share more of the tail of as many first ones (about 0.82)."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choices("abcdefghijklmnop", k=7))
    head = [word() for _ in range(304)]
    tails = [[word() for _ in range(50)] for _ in range(n)]
    for k in range(planted):
        tails[n - 1 - k][:15] = tails[k][:15]
    return [" ".join(head + t) for t in tails]


@pytest.mark.parametrize("full", [2048, 64])
def test_true_pairs_in_a_dense_family(spark, monkeypatch, full):
    from ecoroute.llm import simhash as o

    monkeypatch.setattr(o, "FULL_CHUNK", full)
    n, planted = 300, 12
    texts = _family(n, planted)
    sets = [{" ".join(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, texts)]
    later = {b for b in range(n) for a in range(b) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    assert later == set(range(n - planted, n))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r["doc_id"] for r in o.keep_first(docs).collect()} == set(range(n)) - later


def _copies(n: int, rate: float, seed: int, words: int = 300) -> list[str]:
    """A text and n - 1 copies of it, each with that share of its words replaced."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choices("abcdefghijklmnop", k=7))
    first = [word() for _ in range(words)]
    return [" ".join(first)] + [" ".join(word() if rng.random() < rate else w for w in first) for _ in range(n - 1)]


def _later(texts: list[str]) -> set[int]:
    """Positions of texts that are not the first of their component of pairs at 0.8 or more."""
    sets = [{" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in map(str.split, texts)]
    root = list(range(len(texts)))

    def find(x: int) -> int:
        while root[x] != x:
            x = root[x]
        return x

    for b in range(len(texts)):
        for a in range(b):
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {x for x in range(len(texts)) if find(x) != x}


@pytest.mark.parametrize("crowd", [1024, 20])
def test_groups_of_near_copies_against_brute_force(spark, monkeypatch, crowd):
    from ecoroute.llm import simhash as o

    monkeypatch.setattr(o, "CROWD", crowd)
    texts, at = [], []
    for n, rate, seed, words in ((150, 0.02, 1, 300), (150, 0.03, 2, 300), (300, 0.025, 3, 200), (500, 0.02, 4, 120), (60, 0.02, 5, 30)):
        own = _copies(n, rate, seed, words)
        at += [len(texts) + x for x in sorted(_later(own))]
        texts += own
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    gone = set(range(len(texts))) - {r["doc_id"] for r in o.keep_first(docs).collect()}
    assert not gone - set(at)
    assert len(gone) >= 0.995 * len(at)


def test_link_with_a_crowded_block(spark, monkeypatch):
    """Fingerprints that agree in one block in masses: cut again, then dealt, without losing a link."""
    import numpy as np

    from ecoroute.llm import simhash as o

    monkeypatch.setattr(o, "LEAST_CHUNK", 8)
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**48, 400, dtype=np.uint64) << np.uint64(16)
    flips = (base[:200] ^ (np.uint64(1) << rng.integers(16, 64, 200).astype(np.uint64))) ^ (np.uint64(1) << rng.integers(16, 64, 200).astype(np.uint64))
    spread_out = rng.integers(0, 2**63, 600, dtype=np.uint64)
    fps = np.unique(np.concatenate([base, flips, spread_out])).view(np.int64)
    found = o.near_links(spark.createDataFrame([(int(x),) for x in fps], "fp long")).collect()
    near = np.bitwise_count(fps.view(np.uint64)[:, None] ^ fps.view(np.uint64)) <= 3
    i, j = np.nonzero(np.triu(near, 1))
    want = o.spanning(len(fps), i, j)
    at = {int(x): k for k, x in enumerate(fps)}
    assert all(near[at[r["a"]], at[r["b"]]] or want[at[r["a"]]] == want[at[r["b"]]] for r in found)
    got = o.spanning(len(fps), np.array([at[r["a"]] for r in found]), np.array([at[r["b"]] for r in found]))
    assert (got == want).all()

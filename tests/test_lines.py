"""Hand fixtures, closed forms and lemmas of the line model."""

from __future__ import annotations

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from ecoroute.operators import lines, search

R1 = np.array([[3, 1, 4], [4, 3, 5], [5, 5, 6]], float)
R2 = np.array([[5, 3, 0], [6, 2, 2], [7, 1, 4]], float)


def regime(base, slope, n=0, p=0.0, q=0.0):
    return lines.Regime(np.array(base, float), np.array(slope, float), n, p, q)


def test_two_regimes_and_their_lines():
    assert R1.mean(0).tolist() == [4, 3, 5] and lines.slope_of(R1, "anchor").tolist() == [1, 2, 1]
    assert R2.mean(0).tolist() == [6, 2, 2] and lines.slope_of(R2, "anchor").tolist() == [1, -1, 2]
    f = lines.fit(np.vstack([R1, R2]), 2, restarts=20)
    assert f.objective == pytest.approx(0, abs=1e-9)
    assert sorted(map(int, np.bincount(f.labels))) == [3, 3]


def test_locate_and_estimate():
    rs = [regime([4, 3, 5], [1, 2, 1]), regime([6, 2, 2], [1, -1, 2])]
    at, vf = lines.locate(np.array([4.5, 4.0]), rs)
    assert (at, vf) == (0, pytest.approx(0.5))
    assert float(lines.distance(np.array([4.5, 4.0]), rs[1].base[:2], rs[1].slope[:2])) == pytest.approx(0.35355, abs=1e-5)
    assert (rs[0].base + vf * rs[0].slope).tolist() == [4.5, 4, 5.5]


@pytest.mark.parametrize("how", ["anchor", "extreme", "pca"])
def test_anchor_at_the_mean_gives_a_finite_parallel_slope(how):
    s = lines.slope_of(R1[[1, 0, 2]], how)
    assert np.isfinite(s).all() and np.linalg.norm(np.cross(s, [1, 2, 1])) < 1e-9 and np.linalg.norm(s) > 0


def test_join_windows():
    a, b = regime([4, 3, 5], [1, 2, 1]), [regime([6, 2, 2], [1, -1, 2]), regime([1, 4, 2], [1, 0.5, 0.25])]
    gaps = [lines.gap(a.base[1:], a.slope[1:], r.base[:2], r.slope[:2]) for r in b]
    assert gaps[1] == (pytest.approx(0), pytest.approx(2), pytest.approx(1))
    assert gaps[0][0] == pytest.approx(5.65141, abs=1e-4)
    placed = lines.fold([(0, [a]), (1, b)], (0, 4.0))
    assert (placed[1].number, placed[1].vf) == (1, pytest.approx(10))
    assert lines.union_cost(placed).tolist() == pytest.approx([8, 11, 9, 4.5])


@settings(max_examples=60, deadline=None)
@given(st.lists(st.floats(-50, 50), min_size=9, max_size=9))
def test_closed_form_is_the_least_distance(x):
    c, base, slope = np.array(x).reshape(3, 3)
    best = float(lines.distance(c, base, slope))
    mu = float(lines.coefficient(c, base, slope))
    for d in (-1, -1e-2, 1e-2, 1):
        assert best <= np.linalg.norm(c - base - (mu + d) * slope) + 1e-6


@settings(max_examples=40, deadline=None)
@given(st.integers(2, 9), st.integers(1, 4), st.integers(0, 5))
def test_fit_never_breaks(n, k, seed):
    costs = np.random.default_rng(seed).integers(-3, 4, (n, 3)).astype(float)
    f = lines.fit(costs, k, "anchor", restarts=2)
    assert np.isfinite(f.bases).all() and np.isfinite(f.slopes).all() and f.objective <= f.trace[0] + 1e-9


def test_pca_never_gets_worse_in_squares():
    costs = np.random.default_rng(3).normal(size=(60, 4))
    bases, slopes = lines.first_lines(costs, 3, np.arange(60))
    last = np.inf
    for _ in range(8):
        labels, d = lines.assign(costs, bases, slopes)
        assert (now := float((d**2).sum())) <= last + 1e-9
        last = now
        for s in range(3):
            if (labels == s).sum() >= 3:
                bases[s], slopes[s] = costs[labels == s].mean(0), lines.slope_of(costs[labels == s], "pca")


def test_elbow_takes_the_first_small_change():
    k, f, sums = lines.elbow(np.vstack([R1, R2]), range(1, 4), 1e-6, 0.0, restarts=20)
    assert k == 2 and len(sums) == 2


# ---- chains and search on small random indexes ----


def ring(nodes=7):
    return {2 * a + s - 1: (a, (a + s) % nodes) for a in range(nodes) for s in (1, 2)}


def random_index(seed: int, nodes: int = 7, share: float = 0.75) -> search.Index:
    """Supported paths closed under stretches, each with one or two regimes; some energies are negative."""
    rng, ends = np.random.default_rng(seed), ring(nodes)
    linked = lambda p: all(ends[a][1] == ends[b][0] for a, b in itertools.pairwise(p)) and len(set(p)) == len(p)
    level = [p for p in itertools.permutations(ends, 2) if linked(p)]
    known = {p for p in level if rng.random() < 0.95}
    every = set(known)
    for _ in (3, 4):
        known = {(*p, s) for p in known for s in ends if linked((*p, s)) and (*p[1:], s) in known and rng.random() < share}
        every |= known
    out = {p: [regime(rng.normal(2, 2, len(p)), rng.normal(0, 1, len(p)), int(rng.integers(3, 30)), float(rng.normal()), 0.1) for _ in range(rng.integers(1, 3))] for p in sorted(every)}
    return search.Index(out, ends)


@pytest.mark.parametrize("seed", range(6))
def test_incremental_chain_equals_chain_from_scratch(seed):
    index = random_index(seed)
    rng = np.random.default_rng(seed)
    seen = 0
    for p in index.seeds(0) + index.seeds(3):
        c, path = search.seed(p, index.regimes[p], 2.0), p
        for _ in range(5):
            ahead = [s for s in index.follow.get(path[-2:], []) if s not in path]
            if not ahead:
                break
            s = ahead[rng.integers(len(ahead))]
            path = (*path, s)
            start = index.next_window(path, c.last.start)
            chain = index.chain(path)
            assert start is not None and chain is not None and chain[-1][0] == start
            c = search.advance(c, s, start, index.regimes[path[start:]], 2.0)
            assert c.cost == pytest.approx(index.energy(path, 2.0))
            seen += 1
    assert seen > 5


@pytest.mark.parametrize("seed", range(4))
def test_coarsest_chain_shares_the_most(seed):
    index = random_index(seed)
    for path in search.enumerate_paths(index, 0, 4, 5):
        chain, every = index.chain(path), index.all_chains(path)
        assert (chain is None) == (not every)
        if chain:
            shared = lambda ch: sum(a[1] - b[0] for a, b in itertools.pairwise(ch))
            assert chain in every and shared(chain) == max(map(shared, every))


@pytest.mark.parametrize("seed", range(6))
def test_search_without_bound_is_exact_and_ablations_agree(seed):
    index = random_index(seed)
    every = [(e, p) for p in search.enumerate_paths(index, 0, 4, 6) if len(p) > 1 and (e := index.energy(p, 2.0)) is not None]
    plain = search.Heap(index, None, 6).run(0, 4, 2.0)
    for h in (search.Heap(index, None, 6, use_filter=False), search.Heap(index, None, 6, incremental=False)):
        got = h.run(0, 4, 2.0)
        assert got == pytest.approx(plain) if plain is None else got[0] == pytest.approx(plain[0])
    longer = [e for e, p in every]
    if longer and plain and len(plain[1]) > 1:
        assert plain[0] == pytest.approx(min(longer))


def negative_case(vfs) -> tuple[search.Index, float]:
    """o=0 to d=3: by two segments at 7 in all, or by three at (6, 3, -4); returns the logged minimum as well."""
    ends = {0: (0, 1), 1: (1, 3), 2: (0, 2), 3: (2, 4), 4: (4, 3)}
    flat = lambda *c: [regime(c, [0] * len(c), 1)]
    b = lambda lo, hi: [regime([2, 1, 0][lo:hi], [1, 0.5, -1][lo:hi], 1, 4.0, 0.0)]
    logged = min(0 - vf for vf in vfs)
    return search.Index({(0, 1): flat(3, 4), (2, 3): b(0, 2), (3, 4): b(1, 3), (2, 3, 4): b(0, 3)}, ends), logged


def test_logged_bound_keeps_a_path_that_returns_energy():
    index, bound = negative_case([0, 2, 4])
    assert search.Heap(index, bound).run(0, 3, 0.0) == (pytest.approx(5.0), (2, 3, 4))
    assert search.Heap(index, None).run(0, 3, 0.0)[0] == pytest.approx(5.0)
    assert search.Heap(index, 0.0).run(0, 3, 0.0) == (pytest.approx(7.0), (0, 1))


def test_logged_bound_can_be_too_tight_for_modelled_energies():
    index, bound = negative_case([0, 0.5, 1])
    assert search.Heap(index, bound).run(0, 3, 0.0)[1] == (0, 1)
    assert search.Heap(index, -4.0).run(0, 3, 0.0)[1] == (2, 3, 4)


def test_edge_cases():
    index, _ = negative_case([0])
    assert search.Heap(index, None).run(0, 0, 0.0) == (0.0, ())
    assert search.Heap(index, None).run(3, 0, 0.0) is None
    assert lines.coefficient(np.ones(2), np.zeros(2), np.zeros(2)) == 0
    one = lines.fit(np.array([[1.0, 2.0]]), 3)
    assert len(one.bases) == 1 and one.objective == 0

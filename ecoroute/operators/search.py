"""Least-energy path search over supported windows, with negative segment energies.

A candidate is a path, its coarsest chain and the vehicle's place on the chain's last window.  An extension by a segment
needs a supported triple; it either lengthens the last window or adds the longest supported one that ends in the new
segment, so only the last window's part of the cost is redone.  Once a path to the destination is known, candidates go
whose cost plus the rebate bound exceeds its cost.

``least_energy`` expands all queries' candidates round by round as tables: triples, index and bound are joined, never
collected.  ``Heap`` follows the cheapest-first order for one query in memory; both, and full enumeration, agree in tests.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ecoroute.functions.paths import path_key
from ecoroute.lineage import cut, store
from ecoroute.operators import lines, mining
from ecoroute.operators.estimate import by_path, regimes_of


@dataclass
class Candidate:
    """A path's cost so far: ``sealed`` holds all windows but the last."""

    path: tuple[int, ...]
    sealed_sum: np.ndarray
    sealed_cnt: np.ndarray
    last: lines.Placed
    before: lines.Placed | None

    def vector(self) -> np.ndarray:
        n = len(self.path)
        total, cover = np.zeros(n), np.zeros(n)
        total[: len(self.sealed_sum)], cover[: len(self.sealed_cnt)] = self.sealed_sum, self.sealed_cnt
        total[self.last.start : self.last.end] += self.last.cost
        cover[self.last.start : self.last.end] += 1
        return total / cover

    @property
    def cost(self) -> float:
        return float(self.vector().sum())


def seed(path: tuple[int, ...], regimes: list[lines.Regime], factor: float) -> Candidate:
    at, vf = lines.from_factor(factor, regimes)
    return Candidate(path, np.zeros(0), np.zeros(0), lines.Placed(0, regimes[at], at, vf), None)


def advance(c: Candidate, segment: int, start: int, regimes: list[lines.Regime], factor: float) -> Candidate:
    """The candidate with one more segment, whose longest supported window begins at ``start``."""
    path = (*c.path, segment)
    if start > c.last.start:  # a new window: the last one is sealed
        n = c.last.end
        total, cover = np.zeros(n), np.zeros(n)
        total[: len(c.sealed_sum)], cover[: len(c.sealed_cnt)] = c.sealed_sum, c.sealed_cnt
        total[c.last.start :] += c.last.cost
        cover[c.last.start :] += 1
        return Candidate(path, total, cover, lines.join_next(c.last, start, regimes), c.last)
    if c.before is None:  # still the first window
        at, vf = lines.from_factor(factor, regimes)
        return Candidate(path, c.sealed_sum, c.sealed_cnt, lines.Placed(0, regimes[at], at, vf), None)
    return Candidate(path, c.sealed_sum, c.sealed_cnt, lines.join_next(c.before, start, regimes), c.before)


@dataclass
class Index:
    """Supported paths with their regimes in memory, for one query or a test."""

    regimes: dict[tuple[int, ...], list[lines.Regime]]
    ends: dict[int, tuple[int, int]]
    follow: dict[tuple[int, int], list[int]] = field(default_factory=dict)

    def __post_init__(self) -> None:
        for p in sorted(self.regimes):
            if len(p) == 3:
                self.follow.setdefault(p[:2], []).append(p[2])

    def next_window(self, path: tuple[int, ...], last_start: int) -> int | None:
        """Where the longest supported window that ends the path begins, not before ``last_start``; None if none has 3."""
        return next((s for s in range(last_start, len(path) - 2) if path[s:] in self.regimes), None)

    def chain(self, path: tuple[int, ...]) -> list[tuple[int, int]] | None:
        """The coarsest chain from scratch, or None if the path cannot be stitched."""
        out: list[tuple[int, int]] = []
        for s in range(len(path) - 1):
            e = max((e for e in range(s + 2, len(path) + 1) if path[s:e] in self.regimes), default=0)
            if e > (out[-1][1] if out else 0):
                out.append((s, e))
        whole = out and out[0][0] == 0 and out[-1][1] == len(path) and all(b[0] + 2 <= a[1] for a, b in zip(out, out[1:], strict=False))
        return out if whole else None

    def all_chains(self, path: tuple[int, ...]) -> list[list[tuple[int, int]]]:
        """Every valid chain (for short paths)."""
        spans = [(s, e) for s in range(len(path)) for e in range(s + 2, len(path) + 1) if path[s:e] in self.regimes]

        def grow(chain: list) -> Iterator[list]:
            if chain[-1][1] == len(path):
                yield chain
            for s, e in spans:
                if chain[-1][0] < s <= chain[-1][1] - 2 and e > chain[-1][1]:
                    yield from grow([*chain, (s, e)])

        return [c for s, e in spans if s == 0 for c in grow([(s, e)])]

    def energy(self, path: tuple[int, ...], factor: float) -> float | None:
        """The path's modelled energy, its chain found from scratch."""
        if (chain := self.chain(path)) is None:
            return None
        windows = [(s, self.regimes[path[s:e]]) for s, e in chain]
        return float(lines.union_cost(lines.fold(windows, lines.from_factor(factor, windows[0][1]))).sum())

    def seeds(self, origin: int) -> list[tuple[int, ...]]:
        return sorted(p for p in self.regimes if len(p) == 2 and self.ends[p[0]][0] == origin)


@dataclass
class Heap:
    """Cheapest candidate first.  ``bound``: what extensions can still return, 0 or less (None: never give up)."""

    index: Index
    bound: Callable[[tuple[int, ...]], float] | float | None
    max_segments: int = 12
    use_filter: bool = True
    incremental: bool = True
    simple_nodes: bool = False
    created: int = 0
    pruned: int = 0

    def run(self, origin: int, target: int, factor: float) -> tuple[float, tuple[int, ...]] | None:
        ends = self.index.ends
        best: tuple[float, tuple[int, ...]] | None = None
        if origin == target:
            return 0.0, ()
        heap = [(c.cost, c.path, c) for p in self.index.seeds(origin) if (c := seed(p, self.index.regimes[p], factor))]
        self.created = len(heap)
        heapq.heapify(heap)
        singles = sorted(s for s, (a, _) in ends.items() if a == origin and ends[s][1] == target)
        for s in singles:  # a path of one segment has no window; its cost is the mean over the two-segment windows
            own = [seed(p, r, factor).vector()[0] for p, r in self.index.regimes.items() if len(p) == 2 and p[0] == s]
            if own and (best is None or np.mean(own) < best[0]):
                best = float(np.mean(own)), (s,)
        while heap:
            cost, path, c = heapq.heappop(heap)
            if ends[path[-1]][1] == target and (best is None or (cost, path) < best):
                best = cost, path
            give = self.bound(path) if callable(self.bound) else self.bound
            if best is not None and give is not None and cost + give > best[0]:
                self.pruned += 1
                continue
            if len(path) >= self.max_segments:
                continue
            for s in self._next(path):
                if s in path or self.simple_nodes and ends[s][1] in {ends[path[0]][0], *(ends[x][1] for x in path)}:
                    continue
                new = (*path, s)
                if self.incremental:
                    start = self.index.next_window(new, c.last.start)
                    if start is None:
                        continue
                    made = advance(c, s, start, self.index.regimes[new[start:]], factor)
                else:
                    if (chain := self.index.chain(new)) is None:
                        continue
                    made = _rebuilt(self.index, new, chain, factor)
                self.created += 1
                heapq.heappush(heap, (made.cost, new, made))
        return best

    def _next(self, path: tuple[int, ...]) -> list[int]:
        if self.use_filter:
            return self.index.follow.get(path[-2:], [])
        at = self.index.ends[path[-1]][1]
        return sorted(s for s, (a, _) in self.index.ends.items() if a == at)


def _rebuilt(index: Index, path: tuple[int, ...], chain: list[tuple[int, int]], factor: float) -> Candidate:
    windows = [(s, index.regimes[path[s:e]]) for s, e in chain]
    placed = lines.fold(windows, lines.from_factor(factor, windows[0][1]))
    n = placed[-2].end if len(placed) > 1 else 0
    total, cover = np.zeros(n), np.zeros(n)
    for w in placed[:-1]:
        total[w.start : w.end] += w.cost
        cover[w.start : w.end] += 1
    return Candidate(path, total, cover, placed[-1], placed[-2] if len(placed) > 1 else None)


def enumerate_paths(index: Index, origin: int, target: int, max_segments: int) -> list[tuple[int, ...]]:
    """All linked paths without a repeated segment."""
    ends, out = index.ends, []
    by_src: dict[int, list[int]] = {}
    for s, (a, _) in sorted(ends.items()):
        by_src.setdefault(a, []).append(s)

    def go(path: tuple[int, ...], node: int) -> None:
        if path and node == target:
            out.append(path)
        if len(path) < max_segments:
            for s in by_src.get(node, []):
                if s not in path:
                    go((*path, s), ends[s][1])

    go((), origin)
    return out


def residual_bound(rebates: dict[int, float]) -> Callable[[tuple[int, ...]], float]:
    """A bound that counts only the returns of segments not yet on the path."""
    whole = sum(rebates.values())
    return lambda path: whole - sum(rebates.get(s, 0.0) for s in path)


# ---- all queries at once, as tables ----

_WINDOW = "struct<start:int,regime:int,base:array<double>,slope:array<double>,vf:double>"
_STATE = f"query_id long, path array<int>, factor double, target int, sealed_sum array<double>, sealed_cnt array<double>, last {_WINDOW}, before {_WINDOW}, cost double"


def _pack(w: lines.Placed | None) -> dict | None:
    return None if w is None else {"start": w.start, "regime": w.number, "base": w.regime.base, "slope": w.regime.slope, "vf": w.vf}


def _unpack(w) -> lines.Placed | None:
    if w is None:
        return None
    return lines.Placed(int(w["start"]), lines.Regime(np.array(w["base"], float), np.array(w["slope"], float)), int(w["regime"]), float(w["vf"]))


def _row(r: dict, c: Candidate) -> tuple:
    return r["query_id"], list(c.path), r["factor"], r["target"], c.sealed_sum, c.sealed_cnt, _pack(c.last), _pack(c.before), c.cost


def _stepped(rows: DataFrame, step: Callable[[dict], Candidate]) -> DataFrame:
    names = ["query_id", "path", "factor", "target", "sealed_sum", "sealed_cnt", "last", "before", "cost"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame([_row(r, step(r)) for r in batch.to_dict("records")], columns=names)

    return rows.mapInPandas(run, _STATE)


def _advance_row(r: dict) -> Candidate:
    before = _unpack(r["before"])
    held = Candidate(tuple(map(int, r["path"])), np.array(r["sealed_sum"], float), np.array(r["sealed_cnt"], float), _unpack(r["last"]), before)
    return advance(held, int(r["segment"]), int(r["start"]), regimes_of(r["regs"]), r["factor"])


def bounds_table(obs: DataFrame, mode: str = "logged", signatures: DataFrame | None = None) -> float | None:
    """The rebate bound in mWh: 'logged' sums the most negative logged energies of segments, 'modelled' the most negative
    modelled ones (base plus the lowest or highest coefficient times slope), 'none' never stops."""
    if mode == "none":
        return None
    if mode == "logged":
        return float(mining.rebate_bound(obs).first()["bound_mwh"])
    cells = signatures.select(F.posexplode("path").alias("at", "segment_id"), "base", "slope", "p", "q")
    factor = obs.agg(F.min("vehicle_factor").alias("lo"), F.max("vehicle_factor").alias("hi")).first()
    value = lambda f: F.col("base")[F.col("at")] + (F.col("p") + F.col("q") * f) * F.col("slope")[F.col("at")]
    low = cells.groupBy("segment_id").agg(F.min(F.least(value(factor["lo"]), value(factor["hi"]))).alias("low"))
    return float(low.where("low < 0").agg(F.coalesce(F.sum("low"), F.lit(0.0))).first()[0])


def least_energy(queries: DataFrame, index: DataFrame, signatures: DataFrame, network: DataFrame, bound: float | None, max_segments: int | None = None, rebates: DataFrame | None = None) -> tuple[DataFrame, list[dict]]:
    """((query_id, path, cost, status) of each query, counters of each round).

    ``queries``: (query_id, origin, target, factor).  Each round extends every live candidate by one segment; a query's
    best cost so far is joined to prune.  ``status``: 'found'; 'none' where no path can be stitched (path and cost null);
    'unfinished' where candidates were left at ``max_segments`` (None: go on until none is left, which the bound and the
    rule that no segment repeats bring about), so that a longer path may be better.  Where origin and target are one the
    path is empty and costs 0; a path of one segment has no window and costs the mean over the two-segment paths it begins.
    ``rebates`` (segment_id, min_mwh) takes the returns of a path's own segments out of the bound.
    """
    regs = by_path(signatures).withColumnRenamed("path", "_known")
    regs = store(regs.join(index.select("path_key"), "path_key", "left_semi"))
    keys = store(regs.select("path_key", "_known"))
    ends = network.select("segment_id", "src", "dst")
    follow = mining.extension_index(index).select("s1", "s2", "next_segment")
    asked = cut(queries.select("query_id", "origin", "target", "factor"))
    two = regs.where(F.size("_known") == 2).join(ends.select(F.col("segment_id").alias("_f"), "src"), F.col("_known")[0] == F.col("_f"))
    first = asked.where("origin <> target").join(two, F.col("origin") == two["src"]).select("query_id", F.col("_known").alias("path"), "factor", "target", "regs")
    # stored, not checkpointed: a checkpoint keeps Spark's estimate of its size, a product over what was joined whose digits
    # double with every round, and planning the twentieth takes minutes
    state = store(_stepped(first, lambda r: seed(tuple(map(int, r["path"])), regimes_of(r["regs"]), r["factor"])))
    best = asked.where("origin = target").select("query_id", F.array().cast("array<int>").alias("path"), F.lit(0.0).alias("cost"))
    single = state.join(ends, (F.col("path")[0] == F.col("segment_id")) & (F.col("dst") == F.col("target")))
    single = single.groupBy("query_id", "segment_id").agg(F.avg(F.col("last.base")[0] + F.col("last.vf") * F.col("last.slope")[0]).alias("cost"))
    best = best.unionByName(single.select("query_id", F.array("segment_id").alias("path"), "cost"))
    counters: list[dict] = []
    n, names = 2, ["query_id", "path", "factor", "target", "sealed_sum", "sealed_cnt", "last", "before"]
    while True:
        there = ends.select(F.col("segment_id").alias("_l"), "dst")
        state = state.join(there, F.element_at("path", -1) == F.col("_l")).drop("_l")
        done = state.where("dst = target").select("query_id", "path", "cost")
        best = best.unionByName(done).groupBy("query_id").agg(F.min(F.struct("cost", "path")).alias("x")).select("query_id", "x.path", "x.cost")
        best = store(best)
        live = state.join(best.select("query_id", F.col("cost").alias("_best")), "query_id", "left")
        if bound is not None:
            give = F.lit(bound)
            if rebates is not None:
                used = live.select("query_id", "path", F.explode("path").alias("segment_id")).join(rebates, "segment_id")
                live = live.join(used.groupBy("query_id", "path").agg(F.sum("min_mwh").alias("_used")), ["query_id", "path"], "left")
                give = bound - F.coalesce(F.col("_used"), F.lit(0))
            live = live.where(F.col("_best").isNull() | (F.col("cost") + give <= F.col("_best"))).drop("_used")
        counted = {"segments": n, "candidates": state.count(), "answered": best.where("path is not null").count()}
        counters.append(counted)
        if max_segments is not None and n >= max_segments:
            left = cut(live.select("query_id").distinct())
            break
        grown = live.join(follow, (F.element_at("path", -2) == F.col("s1")) & (F.element_at("path", -1) == F.col("s2")))
        grown = grown.where(~F.array_contains("path", F.col("next_segment"))).withColumnRenamed("next_segment", "segment")
        grown = grown.withColumn("_new", F.concat("path", F.array("segment"))).select(*names, "segment", "_new")
        # keys and starts are probed first; the winner's regimes are attached after
        starts = F.sequence(F.col("last.start"), F.size("_new") - 3)
        tried = grown.select("query_id", "_new", F.explode(starts).alias("start")).withColumn("_w", F.slice("_new", F.col("start") + 1, F.size("_new")))
        hit = tried.withColumn("path_key", path_key(F.col("_w"))).join(keys, "path_key").where("_w = _known")
        longest = hit.groupBy("query_id", "_new").agg(F.min(F.struct("start", "path_key", "_w")).alias("x")).select("query_id", "_new", "x.*")
        ready = grown.join(longest, ["query_id", "_new"]).join(regs, "path_key").where("_w = _known").select(*names, "segment", "start", "regs")
        state = store(_stepped(ready, _advance_row))
        if state.isEmpty():
            left = state.select("query_id")
            break
        n += 1
    status = F.when(F.col("_left"), "unfinished").when(F.col("cost").isNotNull(), "found").otherwise("none")
    answers = asked.select("query_id").join(best, "query_id", "left").join(left.withColumn("_left", F.lit(True)), "query_id", "left")
    return answers.select("query_id", "path", "cost", status.alias("status")), counters


def index_in_memory(signatures: DataFrame, network: DataFrame, max_rows: int = 200_000) -> Index:
    """Signatures and network of a checked size as an :class:`Index`."""
    if (n := signatures.count()) > max_rows:
        raise ValueError(f"{n} signatures are too many to hold; use least_energy")
    regimes: dict = {}
    for r in signatures.orderBy("path", "regime").collect():
        regimes.setdefault(tuple(r["path"]), []).append(lines.Regime(np.array(r["base"]), np.array(r["slope"]), r["n_trips"], r["p"], r["q"]))
    return Index(regimes, {r["segment_id"]: (r["src"], r["dst"]) for r in network.collect()})

"""Regimes of every supported path at once.

``fit`` hands each path's cost vectors to the numeric kernel, one group per path, as one matrix of numbers.  A path's
group is as large as its support, so paths beyond ``max_group`` trips go to ``fit_rounds`` instead: the same fit, where
each round is a broadcast join and aggregations and no task ever holds a path's trips.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ecoroute.functions import vectors as v
from ecoroute.functions.paths import path_key
from ecoroute.lineage import cut
from ecoroute.operators import lines

SIGNATURE = "path_key long, path array<int>, k int, regime int, base array<double>, slope array<double>, n_trips int, objective double, p double, q double"


_COLUMNS = [c.split()[0] for c in SIGNATURE.split(", ")]
_ARROW = pa.schema(
    [(c, {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "array<int>": pa.list_(pa.int32()), "array<double>": pa.list_(pa.float64())}[kind])
     for c, kind in (x.split() for x in SIGNATURE.split(", "))]
)
#: Trips of one path that a task holds: about half a GB in the kernel at three segments.
MAX_GROUP = 1_000_000


def _by_trip(group: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(cost vectors, vehicle factors) of a path's trips in the order of their ids."""
    costs = pa.concat_arrays([c.flatten() for c in group["cost"].chunks]).to_numpy(zero_copy_only=False).reshape(group.num_rows, -1)
    order = np.lexsort((*costs.T[::-1], group["trip_id"].to_numpy()))
    return costs[order], group["vehicle_factor"].to_numpy().astype(float)[order]


def _signatures(path_key: int, path: list[int], costs: np.ndarray, factors: np.ndarray, k: int, f: lines.Fit) -> list[tuple]:
    out = []
    for s in range(len(f.bases)):
        own = f.labels == s
        coef = np.atleast_1d(lines.coefficient(costs[own], f.bases[s], f.slopes[s])) if own.any() else np.zeros(0)
        x = factors[own]
        q = float(np.cov(x, coef, bias=True)[0, 1] / np.var(x)) if len(x) > 1 and np.var(x) > 0 else 0.0
        p = float(coef.mean() - q * x.mean()) if len(x) else 0.0
        out.append((path_key, path, k, s, f.bases[s], f.slopes[s], int(own.sum()), f.objective, p, q))
    return out


def fit(subtrips: DataFrame, k: int = 3, how: str = "anchor", max_iter: int = 20, restarts: int = 3, seed: int = 7, least: int = 3, max_group: int = MAX_GROUP, rounds: int | None = None) -> DataFrame:
    """Signatures of each path with k regimes (fewer where trips are few); ``rounds``: ``max_iter`` of paths beyond ``max_group``."""

    def one(group: pa.Table) -> pa.Table:
        costs, factors = _by_trip(group)
        f = lines.fit(costs, k, how, max_iter, restarts, seed, least)
        rows = _signatures(group["path_key"][0].as_py(), group["path"][0].as_py(), costs, factors, k, f)
        return pa.table([list(c) for c in zip(*rows, strict=True)], schema=_ARROW)

    rows = subtrips.select("path_key", "path", "trip_id", "cost", "vehicle_factor")
    sizes = rows.groupBy("path_key").agg(F.count(F.lit(1)).alias("n"))
    large = cut(sizes.where(F.col("n") > max_group).select("path_key"))
    if large.isEmpty():
        return rows.groupBy("path_key").applyInArrow(one, SIGNATURE)
    small = rows.join(large, "path_key", "left_anti").groupBy("path_key").applyInArrow(one, SIGNATURE)
    return small.unionByName(fit_rounds(rows.join(large, "path_key", "left_semi"), k, how, rounds or max_iter, restarts, seed, least))


def _suffixes(vectors: DataFrame, min_len: int, max_len: int | None) -> DataFrame:
    """(trip_id, vehicle_factor, path, cost) of each trip from every segment on, up to ``max_len`` segments."""
    n = F.size("path")
    rows = vectors.where(n >= min_len).select("trip_id", "vehicle_factor", "path", "cost", F.explode(F.sequence(F.lit(1), n - (min_len - 1))).alias("at"))
    room = n - F.col("at") + 1
    rest = lambda c: F.slice(c, F.col("at"), room if max_len is None else F.least(room, F.lit(max_len)))
    return rows.select("trip_id", "vehicle_factor", rest("path").alias("path"), rest("cost").alias("cost"))


def _ragged(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """All elements of a list column one after the other, and where each row's begin (and the last one's end)."""
    flat = pa.concat_arrays([c.flatten() for c in column.chunks]).to_numpy(zero_copy_only=False)
    sizes = np.concatenate([c.value_lengths().to_numpy(zero_copy_only=False) for c in column.chunks])
    return flat, np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)])


def _prefixes(path: np.ndarray, at: np.ndarray, rows: np.ndarray, first: int, beta: int):
    """(prefix, rows) of every prefix of ``first`` elements or more that ``beta`` rows share; the rows keep their order.
    All ``rows`` share the first ``first`` elements."""
    size = np.diff(at)
    stack = [(first, rows)]
    while stack:
        n, own = stack.pop()
        if len(own) < beta:
            continue
        yield path[at[own[0]] : at[own[0]] + n].tolist(), own
        more = own[size[own] > n]
        element = path[at[more] + n]
        order = np.argsort(element, kind="stable")
        cuts = np.flatnonzero(np.diff(element[order])) + 1
        stack.extend((n + 1, more[x]) for x in np.split(order, cuts) if len(x))


def fit_supported(vectors: DataFrame, beta: int, k: int = 3, how: str = "anchor", min_len: int = 2, max_len: int | None = None, max_iter: int = 20, restarts: int = 3, seed: int = 7, least: int = 3, max_group: int = MAX_GROUP, rounds: int | None = None) -> DataFrame:
    """``fit`` of every path of ``min_len`` to ``max_len`` segments with ``beta`` trips or more, without mining first.

    A trip is dealt once for each of its segments, not once for each of its stretches: what follows goes to the group of
    the first ``min_len`` segments, where a prefix's rows are its trips and their number is its support.  Paths beyond
    ``max_group`` trips go to ``fit_rounds``, and what follows them is dealt by one segment more.
    """

    def many(group: pa.Table) -> pa.Table:
        (path, at), (flat, _) = _ragged(group["path"]), _ragged(group["cost"])
        trips, factors, n = group["trip_id"].to_numpy(), group["vehicle_factor"].to_numpy().astype(float), group["n"][0].as_py()
        out = []
        for prefix, own in _prefixes(path, at, np.argsort(trips, kind="stable"), n, beta):
            costs = flat[at[own][:, None] + np.arange(len(prefix))]
            ids = trips[own]
            if (ids[1:] == ids[:-1]).any():  # a trip that drives the path twice
                order = np.lexsort((*costs.T[::-1], ids))
                own, costs = own[order], costs[order]
            f = lines.fit(costs, k, how, max_iter, restarts, seed, least)
            out.extend(_signatures(0, prefix, costs, factors[own], k, f))
        return pa.table([list(c) for c in zip(*out, strict=True)] or [[] for _ in _COLUMNS], schema=_ARROW)

    rest, n, found = _suffixes(vectors, min_len, max_len), min_len, []
    shapes = _suffixes(vectors.groupBy("path").agg(F.count(F.lit(1)).alias("vehicle_factor")).select(F.lit(0).alias("trip_id"), "vehicle_factor", "path", F.col("path").alias("cost")), min_len, max_len)
    shapes = cut(shapes.groupBy("path").agg(F.sum("vehicle_factor").alias("w")))
    while True:
        key = path_key(F.slice("path", 1, n))
        heads = shapes.where(F.size("path") >= n).groupBy(key.alias("head")).agg(F.sum("w").alias("w"))
        large = cut(heads.where(F.col("w") > max_group).select("head"))
        rows = rest.where(F.size("path") >= n).withColumns({"head": key, "n": F.lit(n)})
        done = large.isEmpty()
        small = rows if done else rows.join(F.broadcast(large), "head", "left_anti")
        found.append(small.groupBy("head").applyInArrow(many, SIGNATURE).withColumn("path_key", path_key(F.col("path"))))
        if done:
            break
        rest = rows.join(F.broadcast(large), "head", "left_semi").select(*rest.columns)
        shapes = shapes.withColumn("head", key).join(F.broadcast(large), "head", "left_semi").drop("head")
        whole = rest.select("trip_id", "vehicle_factor", F.slice("path", 1, n).alias("path"), F.slice("cost", 1, n).alias("cost"))
        found.append(fit_rounds(whole.withColumn("path_key", path_key(F.col("path"))), k, how, rounds or max_iter, restarts, seed, least))
        n += 1
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def supports(signatures: DataFrame) -> DataFrame:
    """(path_key, path, support, n_segments) of fitted paths: every trip of a path is in one of its regimes."""
    return signatures.groupBy("path_key", "path").agg(F.sum("n_trips").alias("support")).withColumn("n_segments", F.size("path"))


def choose_k(subtrips: DataFrame, ks: range = range(1, 6), abs_tol: float = 0.0, delta_share: float = 0.1, pick: str = "current", how: str = "anchor", restarts: int = 3, seed: int = 7) -> DataFrame:
    """Signatures with the number of regimes chosen by the elbow: the change small against the one-regime objective."""

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("trip_id")
        costs = np.stack(rows["cost"].to_numpy())
        whole = lines.fit(costs, ks[0], how, restarts=restarts, seed=seed).objective
        k, f, _ = lines.elbow(costs, ks, abs_tol, delta_share * whole, pick, how=how, restarts=restarts, seed=seed)
        out = _signatures(rows["path_key"].iloc[0], rows["path"].iloc[0], costs, rows["vehicle_factor"].to_numpy(float), k, f)
        return pd.DataFrame(out, columns=_COLUMNS)

    return subtrips.select("path_key", "path", "trip_id", "cost", "vehicle_factor").groupBy("path_key").applyInPandas(one, SIGNATURE)


def objective_by_k(subtrips: DataFrame, ks: range, how: str = "anchor", restarts: int = 1, seed: int = 7) -> DataFrame:
    """(path_key, path, k, objective) for every k: all (path, k) fits run side by side."""

    def one(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("trip_id")
        f = lines.fit(np.stack(rows["cost"].to_numpy()), int(key[1]), how, restarts=restarts, seed=seed)
        return pd.DataFrame([(key[0], rows["path"].iloc[0], key[1], f.objective)], columns=["path_key", "path", "k", "objective"])

    wide = subtrips.select("path_key", "path", "trip_id", "cost").withColumn("k", F.explode(F.array(*[F.lit(k) for k in ks])))
    return wide.groupBy("path_key", "k").applyInPandas(one, "path_key long, path array<int>, k int, objective double")


# ---- each step as a table operation ----


def first_pairs(subtrips: DataFrame, k: int) -> DataFrame:
    """(path_key, path, regime, base, slope): lines through the first k pairs of unequal trips 1-2, 3-4, ... of each path by
    trip_id, as the kernel takes them."""
    order = Window.partitionBy("path_key").orderBy("trip_id")
    rows = subtrips.withColumn("r", F.row_number().over(order) - 1)
    side = lambda x: F.first(F.when(F.col("r") % 2 == x, F.col("cost")), ignorenulls=True)
    pair = rows.groupBy("path_key", "path", F.floor(F.col("r") / 2).alias("pair")).agg(side(0).alias("a"), side(1).alias("b")).where("a != b")
    place = F.row_number().over(Window.partitionBy("path_key").orderBy("pair"))
    pair = pair.withColumn("regime", place.cast("int") - 1).where(F.col("regime") < k)
    a, b = F.col("a"), F.col("b")
    return pair.select("path_key", "path", "regime", F.zip_with(a, b, lambda x, y: (x + y) / 2).alias("base"), v.axpy(a, -1.0, b).alias("slope"))


def assign(subtrips: DataFrame, signatures: DataFrame, few: bool = False, digits: int | None = None) -> DataFrame:
    """``subtrips`` with regime, dist and coef of the nearest line of their path (ties: lower number, see ``nearest``);
    ``few``: the lines are few enough to broadcast."""
    regs = signatures.groupBy("path_key").agg(F.sort_array(F.collect_list(F.struct("regime", "base", "slope"))).alias("_regs"))
    rows = subtrips.join(F.broadcast(regs) if few else regs, "path_key")
    near = v.nearest("_regs", F.col("cost"), digits=digits)
    return rows.withColumn("_near", near).select(*subtrips.columns, F.col("_near.regime").alias("regime"), F.col("_near.dist").alias("dist"), F.col("_near.coef").alias("coef"))


def update(labelled: DataFrame) -> DataFrame:
    """(path_key, path, regime, base, slope, n_trips): means, and the mean difference from the lowest trip_id.  Sums by
    position combine before the shuffle; no vector is gathered.  Where the scale would be 0 the unit direction stands."""
    at = labelled.select("path_key", "path", "regime", "trip_id", F.posexplode("cost").alias("pos", "c"))
    cells = at.groupBy("path_key", "path", "regime", "pos").agg(
        F.avg("c").alias("mean"), F.sum("c").alias("total"), F.count(F.lit(1)).alias("n"), F.min_by("c", "trip_id").alias("anchor"),
        F.max(F.abs("c")).alias("most"),
    )
    cell = F.struct("pos", "mean", (F.col("total") - F.col("n") * F.col("anchor")).alias("diff"), "n", "anchor", "most")
    key = ["path_key", "path", "regime"]
    rows = cells.groupBy(key).agg(F.sort_array(F.collect_list(cell)).alias("x"))
    rows = rows.select(*key, F.col("x.mean").alias("base"), F.col("x.diff").alias("diff"), F.col("x")[0]["n"].alias("n_trips"), F.col("x.anchor").alias("anchor"), F.array_max("x.most").alias("most"))
    # where the differences cancel out, the widest single one stands
    flat = rows.where(v.norm(F.col("diff")) <= lines.EPS * F.greatest(F.lit(1.0), F.col("most"))).select(*key, "anchor")
    apart = labelled.join(flat, key).select(*key, "trip_id", v.axpy(F.col("cost"), -1.0, F.col("anchor")).alias("d"))
    wide = apart.groupBy(key).agg(F.max_by("d", F.struct(v.norm(F.col("d")), -F.col("trip_id"))).alias("widest"))
    rows = rows.join(wide, key, "left").withColumn("diff", F.coalesce("widest", "diff"))
    size = F.transform("diff", lambda d: F.abs(d))
    lead, largest, length = F.col("diff")[0], F.array_max(size), v.norm(F.col("diff"))
    sign = F.signum(F.element_at("diff", F.array_position(size, largest).cast("int")))
    unit = F.when(length > 0, F.transform("diff", lambda d: d / length * sign)).otherwise(F.col("diff"))
    slope = F.when(F.abs(lead) > lines.EPS * F.greatest(F.lit(1.0), largest), F.transform("diff", lambda d: d / lead)).otherwise(unit)
    return rows.select(*key, "base", slope.alias("slope"), "n_trips")


def objective(labelled: DataFrame) -> DataFrame:
    return labelled.groupBy("path_key", "path").agg(F.sum("dist").alias("objective"))


def _starts(rows: DataFrame, k: int, restarts: int, seed: int) -> list[dict[int, list[tuple[np.ndarray, np.ndarray]]]]:
    """For each restart the first lines of each path: the pairs, in their order, that the kernel takes."""

    def orders(sizes: pd.DataFrame) -> pd.DataFrame:
        rng, n = np.random.default_rng(seed), int(sizes["n"].iloc[0])
        even = n // 2 * 2
        parts = [np.arange(n)[:even], *(rng.permutation(n)[:even] for _ in range(restarts - 1))]
        at = np.arange(even)
        return pd.concat([pd.DataFrame({"path_key": sizes["path_key"].iloc[0], "restart": r, "pair": at // 2, "side": at % 2, "r": x}) for r, x in enumerate(parts)])

    sizes = rows.groupBy("path_key").agg(F.count(F.lit(1)).alias("n"))
    order = sizes.groupBy("path_key").applyInPandas(orders, "path_key long, restart int, pair long, side int, r long")
    ranked = rows.withColumn("r", F.row_number().over(Window.partitionBy("path_key").orderBy("trip_id")).cast("long") - 1)
    side = lambda k: F.first(F.when(F.col("side") == k, F.col("cost")), ignorenulls=True)
    pairs = ranked.join(order, ["path_key", "r"]).groupBy("path_key", "restart", "pair").agg(side(0).alias("a"), side(1).alias("b")).where("a != b")
    pairs = pairs.withColumn("place", F.row_number().over(Window.partitionBy("path_key", "restart").orderBy("pair"))).where(F.col("place") <= k)
    mean = rows.select("path_key", F.posexplode("cost").alias("pos", "c")).groupBy("path_key", "pos").agg(F.avg("c").alias("c"))
    mean = mean.groupBy("path_key").agg(F.sort_array(F.collect_list(F.struct("pos", "c")))["c"].alias("mean"))
    means = {r["path_key"]: (r["n"], np.array(r["mean"])) for r in mean.join(sizes, "path_key").collect()}
    out: list[dict] = [{} for _ in range(restarts)]
    for r in pairs.orderBy("path_key", "restart", "place").collect():
        own = out[r["restart"]].setdefault(r["path_key"], [])
        if len(own) < max(1, min(k, means[r["path_key"]][0] // 2)):
            a, b = np.array(r["a"]), np.array(r["b"])
            own.append(((a + b) / 2, a - b))
    for state in out:
        for key, (_, m) in means.items():
            state.setdefault(key, [(m, np.zeros(len(m)))])
    return out


def _as_rows(spark, state: dict[int, list[tuple[np.ndarray, np.ndarray]]]) -> DataFrame:
    rows = [(key, s, b.tolist(), m.tolist()) for key, own in state.items() for s, (b, m) in enumerate(own)]
    return spark.createDataFrame(rows, "path_key long, regime int, base array<double>, slope array<double>")


def _moved(labelled: DataFrame, how: str, least: int) -> dict[tuple[int, int], tuple[np.ndarray, np.ndarray]]:
    """The kernel's update of each regime of ``least`` trips or more, from sums by position."""
    spark, key = labelled.sparkSession, ["path_key", "regime"]
    first = F.col("trip_id") if how != "extreme" else F.struct(v.total(F.col("cost")), "trip_id")
    whole = labelled.groupBy(key).agg(F.count(F.lit(1)).alias("n"), F.min_by("cost", first).alias("anchor"), F.max(F.array_max(F.transform("cost", F.abs))).alias("most"))
    means: dict = {}
    for r in labelled.select(*key, F.posexplode("cost").alias("pos", "c")).groupBy(*key, "pos").agg(F.avg("c").alias("c")).orderBy("pos").collect():
        means.setdefault((r["path_key"], r["regime"]), []).append(r["c"])
    found = {(r["path_key"], r["regime"]): r for r in whole.where(F.col("n") >= least).collect()}
    if not found:
        return {}
    from_ = [(*at, means[at] if how == "pca" else list(r["anchor"])) for at, r in found.items()]
    apart = labelled.join(F.broadcast(spark.createDataFrame(from_, "path_key long, regime int, _from array<double>")), key)
    apart = apart.select(*key, "trip_id", v.axpy(F.col("cost"), -1.0, F.col("_from")).alias("x"))
    cells = apart.select(*key, "x", F.posexplode("x").alias("i", "c"))
    sums: dict = {}
    if how == "pca":
        cells = cells.select(*key, "i", "c", F.posexplode("x").alias("j", "d")).groupBy(*key, "i", "j").agg(F.sum(F.col("c") * F.col("d")).alias("c")).orderBy("i", "j")
    else:
        cells = cells.groupBy(*key, "i").agg(F.sum("c").alias("c")).orderBy("i")
    for r in cells.collect():
        sums.setdefault((r["path_key"], r["regime"]), []).append(r["c"])
    widest = {}
    if how != "pca":
        wide = apart.groupBy(key).agg(F.max_by("x", F.struct(v.norm(F.col("x")), -F.col("trip_id"))).alias("x"))
        widest = {(r["path_key"], r["regime"]): np.array(r["x"]) for r in wide.collect()}
    out = {}
    for at, r in found.items():
        mean = np.array(means[at])
        if how == "pca":
            square = np.array(sums[at]).reshape(len(mean), -1)
            slope = lines.signed(np.linalg.eigh(square)[1][:, -1]) if square.any() else np.eye(len(mean))[0]
        else:
            slope = lines.direction(np.array(sums[at]), widest[at], r["most"])
        out[at] = (mean, slope)
    return out


def fit_rounds(subtrips: DataFrame, k: int, how: str = "anchor", max_iter: int = 20, restarts: int = 3, seed: int = 7, least: int = 3) -> DataFrame:
    """The kernel's ``fit`` by joins and aggregations: the same starts, update, stop rule and choice of the best state.

    The driver holds k lines and a hash of the labels for each path and round, never trips.
    """
    spark, rows = subtrips.sparkSession, cut(subtrips.select("path_key", "path", "trip_id", "cost", "vehicle_factor"))
    best: dict[int, tuple[float, list]] = {}
    for state in _starts(rows, k, max(1, restarts), seed):
        seen: dict[int, set] = {key: set() for key in state}
        for _ in range(max_iter):
            labelled = assign(rows, _as_rows(spark, state), few=True)
            mark = F.struct(F.bit_xor(F.xxhash64("trip_id", "regime")), F.sum(F.hash("trip_id", "regime").cast("long")))
            for r in labelled.groupBy("path_key").agg(F.sum("dist").alias("sum"), mark.alias("mark")).collect():
                key, mark_now = r["path_key"], tuple(r["mark"])
                if key not in best or r["sum"] < best[key][0] * (1 - 1e-12):
                    best[key] = (r["sum"], list(state[key]))
                if mark_now in seen[key]:
                    del state[key]
                seen[key].add(mark_now)
            if not state:
                break
            active = labelled.where(F.col("path_key").isin(list(state)))
            for (key, s), line in _moved(active, how, least).items():
                state[key] = [*state[key][:s], line, *state[key][s + 1 :]]
    chosen = _as_rows(spark, {key: own for key, (_, own) in best.items()})
    whole = spark.createDataFrame([(key, x) for key, (x, _) in best.items()], "path_key long, objective double")
    stats = assign(rows, chosen, few=True).groupBy("path_key", "regime").agg(
        F.count(F.lit(1)).cast("int").alias("n_trips"),
        F.coalesce(F.regr_slope("coef", "vehicle_factor"), F.lit(0.0)).alias("q"),
        F.coalesce(F.regr_intercept("coef", "vehicle_factor"), F.avg("coef")).alias("p"),
    )
    paths = rows.groupBy("path_key").agg(F.first("path").alias("path"))
    out = chosen.join(paths, "path_key").join(stats, ["path_key", "regime"], "left").join(whole, "path_key").withColumn("k", F.lit(k)).fillna({"n_trips": 0, "p": 0.0, "q": 0.0})
    return out.select(*[F.col(c.split()[0]).cast(c.split()[1]) for c in SIGNATURE.split(", ")])


def pair_differences(subtrips: DataFrame) -> DataFrame:
    """(path_key, a, b, diff, ratio): differences of trip pairs and their scale against the first; quadratic in a path's
    trips, meant for tests of small paths."""
    left, right = (subtrips.select("path_key", F.col("trip_id").alias(n), F.col("cost").alias(f"c{n}")) for n in "ab")
    rows = left.join(right, "path_key").where("a < b").withColumn("diff", v.axpy(F.col("ca"), -1.0, F.col("cb")))
    return rows.select("path_key", "a", "b", "diff", F.try_divide(v.norm(F.col("diff")), F.abs(F.col("diff")[0])).alias("ratio"))

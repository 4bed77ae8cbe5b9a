"""The line model on arrays: clustering of cost vectors into regimes, locating, joining windows.

A regime is a line: base + coefficient * slope.  These are the numeric kernels; :mod:`regimes`, :mod:`estimate` and
:mod:`search` run them inside Spark tasks, one path or request at a time, and tests run them by hand.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

EPS = 1e-12


def coefficient(c: np.ndarray, base: np.ndarray, slope: np.ndarray) -> np.ndarray:
    """Nearest place on the line for one vector or for rows of vectors; 0 where the slope has no length."""
    size = slope @ slope
    return (c - base) @ slope / size if size > EPS else np.zeros(np.shape(c)[:-1])


def distance(c: np.ndarray, base: np.ndarray, slope: np.ndarray) -> np.ndarray:
    apart = c - base
    size = slope @ slope
    if size > EPS:
        apart -= np.multiply.outer(apart @ slope / size, slope)
    return np.sqrt(np.einsum("...i,...i->...", apart, apart))


def slope_of(costs: np.ndarray, how: str) -> np.ndarray:
    """A regime's direction from its trips (rows in the order of their ids).

    'anchor': mean difference from the first trip, scaled so that its first element is 1; 'extreme': the same from the
    cheapest trip; 'pca': first principal direction.  Where the scale would be 0 the unit direction stands, and where
    the differences cancel out, the widest single difference.
    """
    return _slope(np.ascontiguousarray(costs.T), how)


def _slope(cols: np.ndarray, how: str) -> np.ndarray:
    """``slope_of`` of trips in columns."""
    if how == "pca":
        apart = cols - cols.mean(1)[:, None]
        square = apart @ apart.T
        return signed(np.linalg.eigh(square)[1][:, -1]) if square.any() else np.eye(len(cols))[0]
    apart = cols - cols[:, [0 if how == "anchor" else np.argmin(cols.sum(0))]]
    most = max(1.0, cols.max(), -cols.min())
    total = apart.sum(1)
    if np.linalg.norm(total) > EPS * most:
        return direction(total, total, most)
    return direction(total, apart[:, np.argmax(np.einsum("ij,ij->j", apart, apart))], most)


def signed(unit: np.ndarray) -> np.ndarray:
    """The direction with its largest element positive."""
    return unit * (np.sign(unit[np.argmax(np.abs(unit))]) or 1.0)


def direction(total: np.ndarray, widest: np.ndarray, most: float) -> np.ndarray:
    """The slope of summed differences, the widest difference, and the largest cost."""
    if np.linalg.norm(total) <= EPS * max(1.0, most):
        total = widest
    if abs(total[0]) > EPS * max(1.0, np.abs(total).max()):
        return total / total[0]
    size = np.linalg.norm(total)
    return signed(total / size if size else total)


@dataclass
class Fit:
    """Regimes of one path."""

    bases: np.ndarray
    slopes: np.ndarray
    labels: np.ndarray
    objective: float
    trace: list[float] = field(default_factory=list)


def first_lines(costs: np.ndarray, k: int, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lines through k pairs of trips in the given order; pairs of equal vectors are passed over."""
    bases, slopes = [], []
    for a, b in zip(order[::2], order[1::2], strict=False):
        if len(bases) < k and (costs[a] != costs[b]).any():
            bases.append((costs[a] + costs[b]) / 2)
            slopes.append(costs[a] - costs[b])
    if not bases:
        bases, slopes = [costs.mean(0)], [np.zeros(costs.shape[1])]
    return np.array(bases), np.array(slopes)


#: Trips whose distances are taken at once, so that what they pass through stays in a core's cache.
BLOCK = 8192


def assign(costs: np.ndarray, bases: np.ndarray, slopes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(label, distance) of the nearest line; ties go to the lower number."""
    return _nearest(np.ascontiguousarray(costs.T), bases, slopes)


def _nearest(cols: np.ndarray, bases: np.ndarray, slopes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``assign`` of trips in columns."""
    n = cols.shape[1]
    labels, best = np.zeros(n, np.int16 if len(bases) < 1 << 15 else np.int64), np.full(n, np.inf)
    sizes = [m @ m for m in slopes]
    for lo in range(0, n, BLOCK):
        block, low, at = cols[:, lo : lo + BLOCK], best[lo : lo + BLOCK], labels[lo : lo + BLOCK]
        for s, (e, m, size) in enumerate(zip(bases, slopes, sizes, strict=True)):
            apart = block - e[:, None]
            if size > EPS:
                apart -= m[:, None] * (m @ apart / size)
            apart *= apart
            d = np.sqrt(apart.sum(0))
            near = d < low
            low[near], at[near] = d[near], s
    return labels, best


def fit(costs: np.ndarray, k: int, how: str = "anchor", max_iter: int = 20, restarts: int = 1, seed: int = 7, least: int = 3) -> Fit:
    """Assign and update in turn until labels stand still or come back; the best state seen over all restarts.

    The first start pairs trips in their own order, the others in seeded random orders.  A regime of fewer than
    ``least`` trips keeps its line.
    """
    best: Fit | None = None
    rng, cols = np.random.default_rng(seed), np.ascontiguousarray(costs.T)
    for r in range(max(1, restarts)):
        order = np.arange(len(costs)) if r == 0 else rng.permutation(len(costs))
        bases, slopes = first_lines(costs, max(1, min(k, len(costs) // 2)), order)
        seen, trace = set(), []
        for _ in range(max_iter):
            labels, d = _nearest(cols, bases, slopes)
            trace.append(float(d.sum()))
            if best is None or trace[-1] < best.objective:
                best = Fit(bases.copy(), slopes.copy(), labels, trace[-1], trace)
            if (state := labels.tobytes()) in seen:
                break
            seen.add(state)
            for s in range(len(bases)):
                own = cols[:, np.flatnonzero(labels == s)]
                if own.shape[1] >= least:
                    bases[s], slopes[s] = own.mean(1), _slope(own, how)
    return best


def elbow(costs: np.ndarray, ks: range, abs_tol: float, delta_tol: float, pick: str = "current", **kw) -> tuple[int, Fit, list[float]]:
    """The first k whose objective, or whose change from the k before, is small enough; else the last k."""
    fits: list[Fit] = []
    for n, k in enumerate(ks):
        fits.append(fit(costs, k, **kw))
        sums = [f.objective for f in fits]
        small = sums[-1] <= abs_tol
        if small or (n and sums[-2] - sums[-1] <= delta_tol):
            at = n if small or pick == "current" else n - 1
            return ks[at], fits[at], sums
    return ks[-1], fits[-1], [f.objective for f in fits]


@dataclass
class Regime:
    """A regime of a window: its line, its trips, and coefficient = p + q * vehicle factor as its trips show it."""

    base: np.ndarray
    slope: np.ndarray
    n_trips: int = 0
    p: float = 0.0
    q: float = 0.0


def locate(prefix: np.ndarray, regimes: list[Regime]) -> tuple[int, float]:
    """(regime, coefficient) nearest to the costs on the first segments."""
    n = len(prefix)
    at = min(range(len(regimes)), key=lambda s: (float(distance(prefix, regimes[s].base[:n], regimes[s].slope[:n])), s))
    return at, float(coefficient(prefix, regimes[at].base[:n], regimes[at].slope[:n]))


def locate_many(prefixes: np.ndarray, regimes: list[Regime]) -> tuple[np.ndarray, np.ndarray]:
    """``locate`` of rows of costs."""
    n = prefixes.shape[1]
    at = np.stack([distance(prefixes, r.base[:n], r.slope[:n]) for r in regimes]).argmin(0)
    vf = np.stack([np.broadcast_to(coefficient(prefixes, r.base[:n], r.slope[:n]), len(prefixes)) for r in regimes])
    return at, vf[at, np.arange(len(at))]


def from_factor(factor: float, regimes: list[Regime]) -> tuple[int, float]:
    """(regime, coefficient) for a vehicle that has not driven here: the regime of most trips."""
    at = max(range(len(regimes)), key=lambda s: (regimes[s].n_trips, -s))
    return at, regimes[at].p + regimes[at].q * factor


def gap(ea: np.ndarray, ma: np.ndarray, eb: np.ndarray, mb: np.ndarray) -> tuple[float, float, float]:
    """(gap, theta, gamma) between two regimes on shared segments."""
    theta = float(coefficient(ma, np.zeros_like(ma), mb))
    mid = (ma + theta * mb) / 2
    gamma = float(coefficient(ea - eb, np.zeros_like(ea), mid))
    return float(np.linalg.norm(ma - theta * mb) + np.linalg.norm(ea - eb - gamma * mid)), theta, gamma


def carry(ea: np.ndarray, ma: np.ndarray, vf: float, eb: np.ndarray, mb: np.ndarray) -> float:
    return float(coefficient(ea + vf * ma, eb, mb))


@dataclass
class Placed:
    """A window on a path (positions from ``start``, the end left out) with the vehicle's regime and coefficient on it."""

    start: int
    regime: Regime
    number: int
    vf: float

    @property
    def end(self) -> int:
        return self.start + len(self.regime.base)

    @property
    def cost(self) -> np.ndarray:
        return self.regime.base + self.vf * self.regime.slope


def join_next(last: Placed, start: int, regimes: list[Regime]) -> Placed:
    """The vehicle on the next window: the regime nearest on the shared segments, with the coefficient carried over."""
    n = last.end - start
    ea, ma = last.regime.base[start - last.start :], last.regime.slope[start - last.start :]
    at = min(range(len(regimes)), key=lambda t: (gap(ea, ma, regimes[t].base[:n], regimes[t].slope[:n])[0], t))
    return Placed(start, regimes[at], at, carry(ea, ma, last.vf, regimes[at].base[:n], regimes[at].slope[:n]))


def union_cost(placed: list[Placed]) -> np.ndarray:
    """Per segment the mean over the windows that cover it."""
    n = placed[-1].end
    total, cover = np.zeros(n), np.zeros(n)
    for w in placed:
        total[w.start : w.end] += w.cost
        cover[w.start : w.end] += 1
    return total / cover


def fold(windows: list[tuple[int, list[Regime]]], first: tuple[int, float]) -> list[Placed]:
    """Places the vehicle window by window; ``first``: its regime and coefficient on the first window."""
    at, vf = first
    placed = [Placed(windows[0][0], windows[0][1][at], at, vf)]
    for start, regimes in windows[1:]:
        placed.append(join_next(placed[-1], start, regimes))
    return placed


def fold_many(windows: list[tuple[int, list[Regime]]], at: np.ndarray, vf: np.ndarray) -> np.ndarray:
    """``union_cost`` of ``fold`` for many vehicles on the same windows, one row each: which regime follows hangs on the
    one before alone, so vehicles that begin in one regime are placed together."""
    out = np.zeros((len(at), max(start + len(regimes[0].base) for start, regimes in windows)))
    cover = np.zeros(out.shape[1])
    for start, regimes in windows:
        cover[start : start + len(regimes[0].base)] += 1
    for s in np.unique(at):
        own = np.flatnonzero(at == s)
        start, regime, v = windows[0][0], windows[0][1][s], vf[own]
        total = np.zeros((len(own), out.shape[1]))
        total[:, start : start + len(regime.base)] += regime.base + np.multiply.outer(v, regime.slope)
        for there, regimes in windows[1:]:
            ea, ma = regime.base[there - start :], regime.slope[there - start :]
            t, n = join_next(Placed(start, regime, 0, 0.0), there, regimes).number, len(ea)
            v = coefficient(ea + np.multiply.outer(v, ma), regimes[t].base[:n], regimes[t].slope[:n])
            start, regime = there, regimes[t]
            total[:, start : start + len(regime.base)] += regime.base + np.multiply.outer(v, regime.slope)
        out[own] = total / cover
    return out

"""Vector arithmetic on array columns, and the closed forms of the line model; also as temporary SQL functions."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

_SQL = {
    "vec_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)",
    "vec_axpy(a ARRAY<DOUBLE>, k DOUBLE, b ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE>": "zip_with(a, b, (x, y) -> x + k * y)",
    "vec_norm(a ARRAY<DOUBLE>) RETURNS DOUBLE": "sqrt(vec_dot(a, a))",
    "line_coef(c ARRAY<DOUBLE>, base ARRAY<DOUBLE>, slope ARRAY<DOUBLE>) RETURNS DOUBLE": (
        "coalesce(try_divide(vec_dot(vec_axpy(c, -1D, base), slope), vec_dot(slope, slope)), 0D)"
    ),
    "line_distance(c ARRAY<DOUBLE>, base ARRAY<DOUBLE>, slope ARRAY<DOUBLE>) RETURNS DOUBLE": (
        "vec_norm(vec_axpy(vec_axpy(c, -1D, base), -line_coef(c, base, slope), slope))"
    ),
    "carry_vf(ea ARRAY<DOUBLE>, ma ARRAY<DOUBLE>, vf DOUBLE, eb ARRAY<DOUBLE>, mb ARRAY<DOUBLE>) RETURNS DOUBLE": (
        "line_coef(vec_axpy(ea, vf, ma), eb, mb)"
    ),
}


def register(spark: SparkSession) -> None:
    """The vector functions for SQL users; Catalyst inlines their bodies."""
    for head, body in _SQL.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def axpy(a: Column, k: Column | float, b: Column) -> Column:
    k = k if isinstance(k, Column) else F.lit(k)
    return F.zip_with(a, b, lambda x, y: x + k * y)


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def line_coef(c: Column, base: Column, slope: Column) -> Column:
    """Where on the line base + mu * slope the point nearest to ``c`` lies; 0 for a slope without length."""
    return F.coalesce(F.try_divide(dot(axpy(c, -1.0, base), slope), dot(slope, slope)), F.lit(0.0))


def line_distance(c: Column, base: Column, slope: Column) -> Column:
    return norm(axpy(axpy(c, -1.0, base), -line_coef(c, base, slope), slope))


def line_residual(c: Column, base: Column, slope: Column) -> Column:
    """The distance by inner products alone: what is left of ``c`` - base beside its part along the slope."""
    apart = axpy(c, -1.0, base)
    along = F.coalesce(F.try_divide(dot(apart, slope) * dot(apart, slope), dot(slope, slope)), F.lit(0.0))
    return F.sqrt(F.greatest(dot(apart, apart) - along, F.lit(0.0)))


def _heads(c: Column, base: Column, slope: Column, width: int) -> tuple[list[Column], list[Column]]:
    """The first ``width`` elements of ``c`` - ``base`` and of ``slope``, written out; 0 where ``c`` and ``base`` both end earlier."""
    apart, along = [], []
    for i in range(width):
        x, b = F.get(c, F.lit(i)), F.get(base, F.lit(i))
        ended = x.isNull() & b.isNull()
        apart.append(F.when(ended, 0.0).otherwise(x - b))
        along.append(F.when(ended, 0.0).otherwise(F.get(slope, F.lit(i))))
    return apart, along


def _dot(a: list[Column], b: list[Column]) -> Column:
    out = F.lit(0.0)
    for x, y in zip(a, b, strict=True):
        out = out + x * y
    return out


def nearest(regs: str, c: Column, width: int | None = None, digits: int | None = None) -> Column:
    """struct(dist, regime, coef, base, slope) of the line nearest to ``c`` among an array of regimes; ``width``: only so many
    leading elements count.  Ties go to the lower number; with ``digits`` distances, then those of ``line_residual``, tie
    where they are equal at so many decimals.  With ``width`` the sums are written out, in the same order."""
    far = line_distance if digits is None else line_residual
    kept = lambda r: [r[n].alias(n) for n in ("regime", "base", "slope")]

    def one(r: Column) -> Column:
        base, slope = r["base"], r["slope"]
        return F.struct(far(c, base, slope).alias("dist"), r["regime"].alias("regime"), line_coef(c, base, slope).alias("coef"), base.alias("base"), slope.alias("slope"))

    def apart(r: Column) -> Column:
        d, s = _heads(c, r["base"], r["slope"], width)
        return F.struct(*kept(r), *[x.alias(f"d{i}") for i, x in enumerate(d)], *[x.alias(f"s{i}") for i, x in enumerate(s)])

    def parts(x: Column) -> tuple[list[Column], list[Column]]:
        return [x[f"d{i}"] for i in range(width)], [x[f"s{i}"] for i in range(width)]

    def placed(x: Column) -> Column:
        d, s = parts(x)
        return F.struct(x.alias("x"), _dot(d, s).alias("ds"), _dot(s, s).alias("ss"), F.coalesce(F.try_divide(_dot(d, s), _dot(s, s)), F.lit(0.0)).alias("coef"))

    def measured(y: Column) -> Column:
        d, s = parts(y["x"])
        if digits is None:
            rest = [a - y["coef"] * b for a, b in zip(d, s, strict=True)]
            dist = F.sqrt(_dot(rest, rest))
        else:
            dist = F.sqrt(F.greatest(_dot(d, d) - F.coalesce(F.try_divide(y["ds"] * y["ds"], y["ss"]), F.lit(0.0)), F.lit(0.0)))
        return F.struct(dist.alias("dist"), y["x"]["regime"].alias("regime"), y["coef"].alias("coef"), y["x"]["base"].alias("base"), y["x"]["slope"].alias("slope"))

    rows = F.transform(regs, one) if width is None else F.transform(F.transform(F.transform(regs, apart), placed), measured)
    if digits is None:
        return F.array_min(rows)
    keyed = F.transform(rows, lambda x: F.struct(F.floor(x["dist"] * 10**digits + 0.5).alias("near"), x["regime"].alias("at"), x.alias("x")))
    return F.array_min(keyed)["x"]


def on_line(base: Column, slope: Column, vf: Column) -> Column:
    return axpy(base, vf, slope)


def regime_gap(ea: Column, ma: Column, eb: Column, mb: Column) -> Column:
    """struct(gap, theta, gamma): how far two regimes differ on shared segments."""
    zero = F.lit(0.0)
    theta = F.coalesce(F.try_divide(dot(ma, mb), dot(mb, mb)), zero)
    mid = F.zip_with(ma, axpy(F.transform(mb, lambda x: zero), theta, mb), lambda x, y: (x + y) / 2)
    apart = axpy(ea, -1.0, eb)
    gamma = F.coalesce(F.try_divide(dot(apart, mid), dot(mid, mid)), zero)
    gap = norm(axpy(ma, -theta, mb)) + norm(axpy(apart, -gamma, mid))
    return F.struct(gap.alias("gap"), theta.alias("theta"), gamma.alias("gamma"))


def carry_vf(ea: Column, ma: Column, vf: Column, eb: Column, mb: Column) -> Column:
    return line_coef(axpy(ea, vf, ma), eb, mb)

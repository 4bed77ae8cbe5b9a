"""Requests are placed by sums that are written out, and trips come from one sort."""

import math

import numpy as np
from pyspark.sql import functions as F

from ecoroute.functions import vectors as v
from ecoroute.operators import lines
from ecoroute.sources import tables as t

REGS = "array<struct<regime:int,base:array<double>,slope:array<double>>>"


def test_prefix_of_the_kernel(spark):
    rng = np.random.default_rng(3)
    base, slope = rng.normal(size=(3, 4)) * 100, rng.normal(size=(3, 4))
    slope[1] = 0
    costs = rng.normal(size=(40, 4)) * 100
    regs = [(s, base[s].tolist(), slope[s].tolist()) for s in range(3)]
    rows = spark.createDataFrame([(i, c.tolist(), regs) for i, c in enumerate(costs)], f"i int, c array<double>, regs {REGS}")
    at, vf = lines.locate_many(costs[:, :2], [lines.Regime(b, m) for b, m in zip(base, slope, strict=True)])
    whole = v.nearest("regs", F.slice("c", 1, 4))
    for digits in (None, 6):
        got = rows.select("i", v.nearest("regs", F.col("c"), 2, digits).alias("x"), whole.alias("y"), v.nearest("regs", F.col("c"), 4).alias("z")).orderBy("i").collect()
        assert [r.x["regime"] for r in got] == at.tolist()
        assert np.allclose([r.x["coef"] for r in got], vf)
        assert all(r.y == r.z for r in got)  # the same bits as over arrays


def test_path_shorter_than_the_width(spark):
    rows = spark.createDataFrame([([3.0], [(0, [1.0], [2.0])]), ([3.0], [(0, [1.0, 1.0], [2.0, 1.0])])], f"c array<double>, regs {REGS}")
    whole, cut_off = (r[0] for r in rows.select(v.nearest("regs", F.col("c"), 2)).collect())
    assert (whole["dist"], whole["coef"]) == (0.0, 1.0)
    assert (cut_off["dist"], cut_off["coef"]) == (None, 0.0)


def test_rounding_is_that_of_round(spark):
    values = [0.5, -0.5, 0.49999999999999994, -0.49999999999999994, 1.5, -2.5, 1023.4999999999999, 123456.5, -0.2, 0.0, None]
    rows = spark.createDataFrame([(x,) for x in values], "x double").select("x", t._whole(F.col("x")).alias("got"), F.round("x").cast("long").alias("known"))
    assert all(r.got == r.known for r in rows.collect())
    assert math.isclose(rows.where("x = -2.5").first().got, -3)


def test_trips_are_sorted_once(spark):
    plan = t.to_log(t.order_trips(spark, "/root/testdata/sf0.001"))._jdf.queryExecution().sparkPlan().toString()
    specs = {line.split("windowspecdefinition(")[1].split(", specifiedwindowframe")[0] for line in plan.splitlines() if "windowspecdefinition(" in line}
    assert len(specs) == 1, specs

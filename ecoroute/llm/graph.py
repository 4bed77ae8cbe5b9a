"""Connected components of an edge table, in rounds over tables in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ecoroute.llm.common import cut


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for each node of ``edges`` (a, b): root is the smallest node that can be reached.

    A round gives each node the smallest root among its neighbours, then the root of that root.  Edges, and roots, are
    read from written tables by plain joins, so that adaptive execution can split the rows of a much-linked node.
    """
    links = cut(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).where("a != b").distinct(), "links")
    roots = cut(links.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("root")), "roots")
    while True:
        near = links.join(roots, links["b"] == roots["node"]).select(F.col("a").alias("node"), "root")
        lowest = cut(near.union(roots).groupBy("node").agg(F.min("root").alias("root")), "lowest")
        over = lowest.select(F.col("node").alias("root"), F.col("root").alias("next"))
        hopped = cut(lowest.join(over, "root").select("node", F.col("next").alias("root")), "hopped")
        moved = hopped.agg(F.sum(F.hash("node", "root").cast("long")), F.bit_xor(F.xxhash64("node", "root"))).first()
        if moved == roots.agg(F.sum(F.hash("node", "root").cast("long")), F.bit_xor(F.xxhash64("node", "root"))).first():
            return roots
        roots = hopped

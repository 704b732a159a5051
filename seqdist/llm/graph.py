"""Connected components of a distributed edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import cut, drop


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of edges (a, b): root is the smallest node reachable.  Repeated edges and loops are fine.

    Each round takes the least root among a node's neighbours, then follows roots one step (so paths shorten by half and
    more), until nothing changes; a round is three joins or aggregations on (node, root) pairs, written to the shared folder.
    """
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    now = cut(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("least")).select("node", F.least("node", "least").alias("root")))
    while True:
        near = both.join(now.select(F.col("node").alias("b"), F.col("root").alias("other")), "b").groupBy(F.col("a").alias("node")).agg(F.min("other").alias("other"))
        step = now.select("node", "root").join(near, "node").select("node", F.col("root").alias("old"), F.least("root", "other").alias("root"))
        jump = now.select(F.col("node").alias("root"), F.col("root").alias("further"))
        new = cut(step.join(jump, "root").select("node", "old", F.least("root", "further").alias("root")))
        if new.where(F.col("old") != F.col("root")).limit(1).count() == 0:
            drop(both, now)
            out = new.select("node", "root")
            out._seqdist_path = new._seqdist_path
            return out
        drop(now)
        now = new

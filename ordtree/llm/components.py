"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordtree.llm.scratch import discard, stored


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """(node, component) of every node in ``edges`` (a long, b long); component is the least node reachable.

    Each round joins every node with the least of its neighbours (large star), then of its
    lesser neighbours (small star); the number of rounds grows with the logarithm of the
    longest path. A round writes its edges, so a lost executor costs at most one round.
    A node's neighbours are never collected: minima are pre-aggregated, and a hot node's
    join rows can be split at run time. Loops and repeated edges do no harm.
    """
    nodes = edges.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), name)
    before = None
    while True:
        both = now.select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e")).select("e.*")
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        floor = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(floor, "a").select(F.explode(F.array(F.struct("b", "m"), F.struct(F.col("a").alias("b"), "m"))).alias("e")).select(F.col("e.b").alias("a"), F.col("e.m").alias("b"))
        last, now = now, stored(small.where("a <> b").distinct(), name)
        discard(last)
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.max("a")).first())
        if state == before:
            break
        before = state
    return nodes.join(now.select(F.col("a").alias("node"), F.col("b").alias("component")), "node", "left").select("node", F.coalesce("component", "node").alias("component"))

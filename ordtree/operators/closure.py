"""Ancestors and descendants where only parent links are stored: recursion, unrolled joins, pointer doubling."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordtree.operators.storage import stored


def ancestors_unrolled(links: DataFrame, ctx: DataFrame, depth: int) -> DataFrame:
    """(doc, cid, id, hops) of each context's ancestors and itself: as many equal joins as there are levels."""
    level = ctx.select("doc", F.col("id").alias("cid"), "id", "parent", F.lit(0).alias("hops"))
    parts = [level]
    up = links.select("doc", "id", "parent")
    for hop in range(1, depth):
        below = level.select("doc", "cid", F.col("parent").alias("id"))
        level = below.join(up, ["doc", "id"]).select("doc", "cid", "id", "parent", F.lit(hop).alias("hops"))
        parts.append(level)
    return reduce(DataFrame.union, parts).select("doc", "cid", "id", "hops")


def descendants_unrolled(links: DataFrame, ctx: DataFrame, depth: int) -> DataFrame:
    """(doc, cid, id, hops) of each context's descendants and itself."""
    level = ctx.select("doc", F.col("id").alias("cid"), "id", F.lit(0).alias("hops"))
    parts = [level]
    down = links.select("doc", F.col("id").alias("kid"), F.col("parent").alias("id"))
    for hop in range(1, depth):
        level = level.join(down, ["doc", "id"]).select("doc", "cid", F.col("kid").alias("id"), F.lit(hop).alias("hops"))
        parts.append(level)
    return reduce(DataFrame.union, parts)


def closure_recursive(links: DataFrame, ctx: DataFrame, direction: str, depth: int = 100) -> DataFrame:
    """The same by a recursive common table expression; the row limit is lifted, the level limit is the tree's depth."""
    spark = links.sparkSession
    tag = uuid.uuid4().hex
    links.createOrReplaceTempView(f"links_{tag}")
    ctx.select("doc", "id").createOrReplaceTempView(f"ctx_{tag}")
    step = "l.id = r.parent" if direction == "up" else "l.parent = r.id"
    seed = f"SELECT c.doc, c.id AS cid, l.id, l.parent, 0 AS hops FROM ctx_{tag} c JOIN links_{tag} l ON l.doc = c.doc AND l.id = c.id"
    text = f"""WITH RECURSIVE walk(doc, cid, id, parent, hops) MAX RECURSION LEVEL {max(depth, 1) + 1} AS (
        {seed} UNION ALL SELECT r.doc, r.cid, l.id, l.parent, r.hops + 1 FROM walk r JOIN links_{tag} l ON l.doc = r.doc AND {step})
        SELECT doc, cid, id, hops FROM walk"""
    key = "spark.sql.cteRecursionRowLimit"
    old = spark.conf.get(key, None)
    spark.conf.set(key, "-1")
    try:
        return stored(spark.sql(text), "closure")
    finally:
        spark.conf.set(key, old) if old is not None else spark.conf.unset(key)


def ancestors_doubling(links: DataFrame, ctx: DataFrame) -> DataFrame:
    """Pointer doubling: after k rounds each node knows its ancestors up to 2 ** k hops away; each round is written."""
    known = stored(links.select("doc", F.col("id").alias("low"), F.col("parent").alias("high"), F.lit(1).alias("hops")).join(links.select("doc", F.col("id").alias("high")), ["doc", "high"], "left_semi").select("doc", "low", "high", "hops"), "hops")
    far = known
    every = known
    while far.take(1):
        # ``far`` holds exactly 2 ** k hops; joined with all shorter ones it gives those up to 2 ** (k + 1).
        reach = far.select("doc", "low", F.col("high").alias("mid"), F.col("hops").alias("h1"))
        more = stored(reach.join(every.select("doc", F.col("low").alias("mid"), "high", F.col("hops").alias("h2")), ["doc", "mid"]).select("doc", "low", "high", (F.col("h1") + F.col("h2")).alias("hops")), "hops")
        top = more.agg(F.max("hops")).first()[0]
        every = stored(every.unionByName(more), "hops")
        far = more.where(F.col("hops") == F.lit(2) * far.agg(F.max("hops")).first()[0]) if top else more
    own = ctx.select("doc", F.col("id").alias("cid"))
    up = own.join(every.select("doc", F.col("low").alias("cid"), F.col("high").alias("id"), "hops"), ["doc", "cid"])
    return own.select("doc", "cid", F.col("cid").alias("id"), F.lit(0).alias("hops")).unionByName(up)


def ancestors_of(links: DataFrame, ctx: DataFrame, strategy: str = "unroll", depth: int = 16) -> DataFrame:
    if strategy == "unroll":
        return ancestors_unrolled(links, ctx, depth)
    if strategy == "recursive":
        return closure_recursive(links, ctx, "up", depth)
    if strategy == "double":
        return ancestors_doubling(links, ctx)
    raise ValueError(f"no strategy {strategy!r}")


def descendants_of(links: DataFrame, ctx: DataFrame, strategy: str = "unroll", depth: int = 16) -> DataFrame:
    if strategy == "unroll":
        return descendants_unrolled(links, ctx, depth)
    if strategy == "recursive":
        return closure_recursive(links, ctx, "down", depth)
    if strategy == "double":
        every = ancestors_doubling(links, links)
        return ctx.select("doc", F.col("id").alias("cid")).join(every.select("doc", F.col("id").alias("cid"), F.col("cid").alias("id"), "hops"), ["doc", "cid"]).select("doc", "cid", "id", "hops")
    raise ValueError(f"no strategy {strategy!r}")


def vectors(links: DataFrame, df: DataFrame, depth: int) -> DataFrame:
    """Add ``_vec``: sibling ranks from the root, put together on the fly by one left join for each level."""
    out = df.withColumn("_vec", F.array(F.col("sib").cast("int"))).withColumn("_up", F.col("parent"))
    up = links.select(F.col("doc").alias("_d"), F.col("id").alias("_i"), F.col("parent").alias("_p"), F.col("sib").alias("_s"))
    for _ in range(depth - 1):
        out = out.join(up, (F.col("doc") == F.col("_d")) & (F.col("_up") == F.col("_i")), "left")
        out = out.withColumn("_vec", F.when(F.col("_s").isNotNull(), F.concat(F.array(F.col("_s").cast("int")), "_vec")).otherwise(F.col("_vec")))
        out = out.withColumn("_up", F.coalesce("_p", F.lit(0))).drop("_d", "_i", "_p", "_s")
    return out.drop("_up")

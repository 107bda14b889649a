"""Set forms of the order axes, pairs of context and node, and containment joins.

Per document, x follows some context exactly if it starts behind the least subtree end;
it precedes some context exactly if it ends before the greatest start. So a step needs
an aggregate of one row for each document (or parent), not pairs, and makes no duplicates.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ordtree.functions import codecs


def child(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    return nodes.join(ctx.select("doc", F.col("id").alias("parent")), ["doc", "parent"], "left_semi")


def parent(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    return nodes.join(ctx.select("doc", F.col("parent").alias("id")), ["doc", "id"], "left_semi")


def following_sibling(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    least = ctx.groupBy("doc", "parent").agg(F.min("ord").alias("_m"))
    return nodes.join(least, ["doc", "parent"]).where("ord > _m").drop("_m")


def preceding_sibling(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    most = ctx.groupBy("doc", "parent").agg(F.max("ord").alias("_m"))
    return nodes.join(most, ["doc", "parent"]).where("ord < _m").drop("_m")


def following(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    least = ctx.groupBy("doc").agg(F.min("end").alias("_m"))
    return nodes.join(least, "doc").where("id > _m").drop("_m")


def preceding(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    most = ctx.groupBy("doc").agg(F.max("id").alias("_m"))
    return nodes.join(most, "doc").where("end < _m").drop("_m")


#: Positions in one range of a sweep over documents larger than a task.
WIDTH = 1 << 20


def _place(name: str, schema) -> Column:
    """A node's position as a number: absolute positions are numbers, inlined ones lead with theirs."""
    return F.col(name)["p"] if schema[name].dataType.typeName() == "struct" else F.col(name)


def _swept(nodes: DataFrame, ctx: DataFrame, value: str, backward: bool, or_self: bool, width: int | None) -> DataFrame:
    """Nodes with ``_m``: the greatest ``value`` of the contexts before them (backward: the least of those behind).

    With ``width`` ranges of so many positions are swept apart, and each takes over what the
    ranges before it hold: one row for each range, so that a document may be larger than a task.
    """
    best, step = (F.min, F.col("id").desc()) if backward else (F.max, F.col("id").asc())
    own = nodes.withColumn("_c", F.lit(None).cast(ctx.schema[value].dataType)).withColumn("_k", F.lit(1))
    both = own.unionByName(ctx.select("doc", "id", F.col(value).alias("_c"), F.lit(0).alias("_k")), allowMissingColumns=True)
    keys = ["doc"]
    if width is not None:
        both = both.withColumn("_b", F.floor(_place("id", both.schema) / width))
        keys = ["doc", "_b"]
    window = Window.partitionBy(*keys).orderBy(step, F.col("_k") if or_self else -F.col("_k")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    swept = both.withColumn("_m", best("_c").over(window)).where("_k = 1").drop("_c", "_k")
    if width is None:
        return swept
    ranges = both.groupBy("doc", "_b").agg(best("_c").alias("_c"))
    past = Window.partitionBy("doc").orderBy(F.col("_b").desc() if backward else F.col("_b").asc()).rowsBetween(Window.unboundedPreceding, -1)
    carried = ranges.select("doc", "_b", best("_c").over(past).alias("_past"))
    joined = swept.join(carried, ["doc", "_b"], "left")
    pick = F.least if backward else F.greatest
    return joined.withColumn("_m", pick("_m", "_past")).drop("_past", "_b")


def descendant(nodes: DataFrame, ctx: DataFrame, or_self: bool = False, width: int | None = None) -> DataFrame:
    """Nodes inside some context: the greatest end of the contexts that start before a node reaches it."""
    return _swept(nodes, ctx, "end", False, or_self, width).where("id <= _m").drop("_m")


def ancestor(nodes: DataFrame, ctx: DataFrame, or_self: bool = False, width: int | None = None) -> DataFrame:
    """Nodes around some context: the first context that starts behind a node starts before its end."""
    return _swept(nodes, ctx.withColumn("_at", F.col("id")), "_at", True, or_self, width).where("_m <= end").drop("_m")


def dewey_descendant(nodes: DataFrame, ctx: DataFrame, depths: list[int], or_self: bool = False) -> DataFrame:
    """Nodes with a context among the ancestors that their own key names: equal joins, no sort."""
    held = nodes.withColumn("_own", F.col("id"))
    found = contain_prefixes(held, ctx, depths)
    found = found if or_self else found.where("cid <> id")
    # A node lies in one context of each depth at most.
    found = found.drop("cid", "_own").select(nodes.columns)
    return found.dropDuplicates(["doc", "id"]) if len(depths) > 1 else found


def dewey_ancestor(nodes: DataFrame, ctx: DataFrame, or_self: bool = False) -> DataFrame:
    """Ancestors named by the contexts' own keys: no node is read but those asked for."""
    keys = codecs.dewey_prefixes(F.col("id"))
    keys = F.concat(keys, F.array("id")) if or_self else keys
    return nodes.join(ctx.select("doc", F.explode(keys).alias("id")), ["doc", "id"], "left_semi")


AXIS_CONDITION = {
    "child": lambda n, c: n("parent") == c("id"),
    "attribute": lambda n, c: n("parent") == c("id"),
    "parent": lambda n, c: n("id") == c("parent"),
    "self": lambda n, c: n("id") == c("id"),
    "descendant": lambda n, c: (n("id") > c("id")) & (n("id") <= c("end")),
    "descendant-or-self": lambda n, c: (n("id") >= c("id")) & (n("id") <= c("end")),
    "ancestor": lambda n, c: (n("id") < c("id")) & (n("end") >= c("id")),
    "ancestor-or-self": lambda n, c: (n("id") <= c("id")) & (n("end") >= c("id")),
    "following": lambda n, c: n("id") > c("end"),
    "preceding": lambda n, c: n("end") < c("id"),
    "following-sibling": lambda n, c: (n("parent") == c("parent")) & (n("ord") > c("ord")),
    "preceding-sibling": lambda n, c: (n("parent") == c("parent")) & (n("ord") < c("ord")),
}


def pairs(nodes: DataFrame, ctx: DataFrame, axis: str, carry: tuple[str, ...] = ()) -> DataFrame:
    """Node rows with ``cid``, the context's id (or what ``carry`` names): a node once for each context. Needed for positions per context."""
    c = ctx.select(F.col("doc").alias("_doc"), *(F.col(x).alias(f"_{x}") for x in ("id", "parent", "ord", "end")), *(F.col(x) for x in carry))
    on = (F.col("doc") == F.col("_doc")) & AXIS_CONDITION[axis](F.col, lambda x: F.col(f"_{x}"))
    out = nodes.join(c, on)
    if not carry:
        out = out.withColumn("cid", F.col("_id"))
    return out.drop("_doc", "_id", "_parent", "_ord", "_end")


# Containment: every strategy returns node rows with ``cid``, each node once for each context that holds it (itself included).


def contain_theta(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    """As literally translated: a nested loop over a comparison that the planner can't turn into keys. The baseline."""
    c = ctx.select(F.col("doc").alias("_doc"), F.col("id").alias("cid"), F.col("end").alias("_end"))
    on = (F.col("doc") >= F.col("_doc")) & (F.col("doc") <= F.col("_doc")) & (F.col("id") >= F.col("cid")) & (F.col("id") <= F.col("_end"))
    return nodes.join(c, on).drop("_doc", "_end")


def contain_by_doc(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    """Equal documents, then a range test on the rest."""
    return pairs(nodes, ctx, "descendant-or-self")


def contain_sweep(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    """For contexts that don't nest: the last context before a node, if it hasn't ended. One shuffle, no join."""
    order = Window.partitionBy("doc").orderBy("id", "_k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    own = nodes.withColumn("_k", F.lit(1))
    marked = own.unionByName(ctx.select("doc", "id", F.struct(F.col("id").alias("cid"), F.col("end").alias("e")).alias("_c"), F.lit(0).alias("_k")), allowMissingColumns=True)
    swept = marked.withColumn("_c", F.last("_c", ignorenulls=True).over(order))
    return swept.where("_k = 1 AND id <= _c.e").withColumn("cid", F.col("_c.cid")).drop("_c", "_k")


def contain_sweep_two_level(nodes: DataFrame, ctx: DataFrame, width: int = WIDTH) -> DataFrame:
    """The sweep for documents larger than a task, over absolute positions.

    Ranges of ``width`` positions are swept apart. What a range has to know of the past is
    the last context that starts before it: one row for each range that holds contexts,
    carried forward over the ranges of its document.
    """
    bucket = lambda c: F.floor(_place(c, nodes.schema) / width)
    c = ctx.select("doc", "id", "end", bucket("id").alias("_b"))
    held = c.groupBy("doc", "_b").agg(F.max(F.struct(F.col("id").alias("cid"), F.col("end").alias("e"))).alias("_last"))
    own = nodes.withColumn("_b", bucket("id"))
    ranges = own.select("doc", "_b").distinct().join(held, ["doc", "_b"], "full")
    past = Window.partitionBy("doc").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    carried = ranges.select("doc", "_b", F.last("_last", ignorenulls=True).over(past).alias("_carry"))
    order = Window.partitionBy("doc", "_b").orderBy("id", "_k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    marked = own.withColumn("_k", F.lit(1)).unionByName(c.select("doc", "id", "_b", F.struct(F.col("id").alias("cid"), F.col("end").alias("e")).alias("_c"), F.lit(0).alias("_k")), allowMissingColumns=True)
    swept = marked.withColumn("_c", F.last("_c", ignorenulls=True).over(order)).where("_k = 1").join(carried, ["doc", "_b"], "left")
    swept = swept.withColumn("_c", F.coalesce("_c", "_carry"))
    return swept.where("id <= _c.e").withColumn("cid", F.col("_c.cid")).drop("_c", "_k", "_b", "_carry")


def contain_stack(nodes: DataFrame, ctx: DataFrame) -> DataFrame:
    """For contexts that nest: sorted rows run past a stack of open contexts; memory is the depth of the stack.

    Only keys pass Python: runs of nodes between two context boundaries share one stack,
    so a batch is cut at boundaries, not looked at row by row.
    """
    key = nodes.schema["id"].dataType
    kind = key.simpleString()
    marked = nodes.select("doc", "id", F.lit(1).alias("_k"), F.lit(None).cast(ctx.schema["end"].dataType).alias("end")).unionByName(ctx.select("doc", "id", F.lit(0).alias("_k"), "end"))
    ordered = marked.repartition("doc").sortWithinPartitions("doc", "id", "_k")
    value = lambda x: (x["p"], x["s"]) if isinstance(x, dict) else x

    def run(batches):
        doc, stack = None, []
        for batch in batches:
            docs, kinds = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            ids, ends = batch.column(1), batch.column(3)
            # A run begins at a context, and at a document's first row.
            begins = np.flatnonzero((kinds == 0) | np.append(True, docs[1:] != docs[:-1]))
            at, cids = [], []
            for lo, hi in zip(begins.tolist(), [*begins[1:].tolist(), len(docs)], strict=True):
                if docs[lo] != doc:
                    doc, stack = docs[lo], []
                if kinds[lo] == 0:
                    own = value(ids[lo].as_py())
                    stack = [c for c in stack if c[1] >= own] + [(own, value(ends[lo].as_py()), ids[lo])]
                    lo += 1
                for cid, end, raw in stack:
                    # Sorted ids: those up to the end lead the run.
                    last = _upto(ids, lo, hi, end, value)
                    at.append(np.arange(lo, last))
                    cids += [raw] * (last - lo)
            rows = np.concatenate(at) if at else np.empty(0, np.int64)
            take = pa.array(rows, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), ids.take(take), pa.array([c.as_py() for c in cids], ids.type)], ["doc", "id", "cid"])

    held = ordered.mapInArrow(run, f"doc long, id {kind}, cid {kind}")
    return nodes.join(held, ["doc", "id"])


def _upto(ids, lo: int, hi: int, end, value) -> int:
    """The first place in [lo, hi) whose id is beyond ``end``, by bisection."""
    while lo < hi:
        mid = (lo + hi) // 2
        if value(ids[mid].as_py()) <= end:
            lo = mid + 1
        else:
            hi = mid
    return lo


def contain_prefixes(nodes: DataFrame, ctx: DataFrame, depths: list[int] | None = None) -> DataFrame:
    """For vectors: a node's own key names its ancestors, so an equal join on one of its prefixes finds the context.

    ``depths`` are the depths contexts can have (from the path dictionary): usually one
    key for each node, cut from its bytes at that depth only.
    """
    if depths is not None and len(depths) == 1:
        keyed = nodes.withColumn("cid", codecs.dewey_cut(F.col("id"), depths[0])).where("cid IS NOT NULL")
    elif depths is not None:
        cuts = F.array(*(codecs.dewey_cut(F.col("id"), d) for d in sorted(depths)))
        keyed = nodes.withColumn("cid", F.explode(F.filter(cuts, lambda x: x.isNotNull())))
    else:
        keyed = nodes.withColumn("cid", F.explode(F.concat(codecs.dewey_prefixes(F.col("id")), F.array("id"))))
    return keyed.join(ctx.select("doc", F.col("id").alias("cid")), ["doc", "cid"])


def contain_dyadic(nodes: DataFrame, ctx: DataFrame, levels: int | None = None) -> DataFrame:
    """For absolute positions: each interval is tiled by aligned blocks of powers of two, and a node is in one block
    of each size, so an equal join finds its contexts, however large or skewed a document is.

    ``levels`` has to cover the longest interval; it is looked up if not given. Inlined
    positions are tiled by their rows' positions and compared whole at the end.
    """
    lo_, hi_ = _place("id", ctx.schema), _place("end", ctx.schema)
    if levels is None:
        levels = int(ctx.agg(F.max(hi_ - lo_ + 1)).first()[0] or 1).bit_length()
    blocks = []
    for level in range(levels):
        lo, hi = f"shiftright(_lo + {(1 << level) - 1}, {level})", f"shiftright(_hi + 1, {level})"
        blocks.append(f"CASE WHEN {lo} < {hi} AND {lo} % 2 = 1 THEN struct({level} AS level, {lo} AS block) END")
        blocks.append(f"CASE WHEN {lo} < {hi} AND {hi} % 2 = 1 THEN struct({level} AS level, {hi} - 1 AS block) END")
    spans = ctx.select("doc", F.col("id").alias("cid"), F.col("end").alias("_end"), lo_.alias("_lo"), hi_.alias("_hi"))
    tiles = spans.select("doc", "cid", "_end", F.explode(F.expr(f"filter(array({', '.join(blocks)}), x -> x IS NOT NULL)")).alias("t")).select("doc", "cid", "_end", "t.level", "t.block")
    placed = nodes.withColumn("_at", _place("id", nodes.schema)).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels - 1)))).withColumn("block", F.expr("shiftright(_at, level)"))
    return placed.join(tiles, ["doc", "level", "block"]).where("id >= cid AND id <= _end").drop("level", "block", "_at", "_end")

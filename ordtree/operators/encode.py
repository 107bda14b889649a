"""Order encodings of node rows: absolute position, rank among siblings, root-to-node vector, same-label rank.

Every encoding is a select over ``node_raw``. ``gap`` > 1 leaves room between order values.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ordtree.functions import codecs

ENCODINGS = ("global", "local", "dewey")


class NotLossless(ValueError):
    """The same-label rank alone doesn't keep document order."""


def encode_global(raw: DataFrame, numbering: str = "dense", gap: int = 1, scope: str = "document") -> DataFrame:
    """(doc, pos, parent_pos, end_pos, path, kind, val, same_sib).

    ``numbering``: dense, sparse (by ``gap``), offset (place of the start tag; only nodes
    with one) or real (floating numbers, which offer no more room than integers).
    ``scope`` corpus numbers all documents in one sequence.
    """
    if numbering == "offset":
        own = raw.where("byte_off IS NOT NULL")
        # A subtree ends at the greatest offset within it.
        ends = own.select("doc", "byte_off", F.explode(_self_and_ancestors()).alias("k")).groupBy("doc", "k").agg(F.max("byte_off").alias("end_pos"), F.min("byte_off").alias("at"))
        out = own.join(ends.select("doc", F.col("k").alias("dkey"), "end_pos"), ["doc", "dkey"])
        up = ends.select("doc", F.col("k").alias("_up"), F.col("at").alias("parent_pos"))
        out = out.withColumn("_up", codecs.dewey_prefix(F.col("dkey"))).join(up, ["doc", "_up"], "left")
        return out.select("doc", F.col("byte_off").alias("pos"), F.coalesce("parent_pos", F.lit(-1)).alias("parent_pos"), "end_pos", "path", "kind", "val", "same_sib")
    if scope == "corpus":
        base = F.col("corpus_pos") - F.col("pre")
        value = lambda c: F.when(F.col(c) > 0, (F.col(c) + base) * gap).otherwise(F.lit(0))
    else:
        value = lambda c: F.col(c) * gap
    if numbering == "real":
        plain = value
        value = lambda c: plain(c).cast("double")
    return raw.select("doc", value("pre").alias("pos"), value("parent_pre").alias("parent_pos"), value("last_pre").alias("end_pos"), "path", "kind", "val", "same_sib")


def _self_and_ancestors() -> Column:
    return F.concat(codecs.dewey_prefixes(F.col("dkey")), F.array("dkey"))


def node_id(pre: Column) -> Column:
    """An id that doesn't follow document order; 0 stays 0 (no parent).

    A bijection on all positions below 2 ** 62: the low 31 bits are multiplied by an odd
    number, the rest is kept, and no product leaves 64 bits.
    """
    pre, low = pre.cast("long"), F.lit((1 << 31) - 1)
    return F.shiftleft(F.shiftright(pre, 31), 31).bitwiseOR((pre.bitwiseAND(low) * F.lit(1640531527)).bitwiseAND(low))


def encode_local(raw: DataFrame, gap: int = 1) -> DataFrame:
    """(doc, nid, parent_nid, sib, path, kind, val, same_sib)."""
    return raw.select("doc", node_id(F.col("pre")).alias("nid"), node_id(F.col("parent_pre")).alias("parent_nid"), (F.col("sib") * gap).alias("sib"), "path", "kind", "val", "same_sib")


def encode_dewey(raw: DataFrame, codec: str = "utf8", gap: int = 1, with_parent: bool = False, width: int = 10) -> DataFrame:
    """(doc, dkey, path, kind, val, same_sib[, parent_dkey]); ``codec``: utf8, padded, dotted or array."""
    vec = F.transform("vec", lambda x: x * gap) if gap != 1 else F.col("vec")
    key = F.col("dkey") if codec == "utf8" and gap == 1 and "dkey" in raw.columns else {"utf8": codecs.utf8_encode, "padded": lambda v: codecs.padded(v, width), "dotted": codecs.dotted, "array": lambda v: v}[codec](vec)
    out = raw.select("doc", key.alias("dkey"), "path", "kind", "val", "same_sib")
    return out.withColumn("parent_dkey", codecs.dewey_prefix(F.col("dkey"))) if with_parent else out


def with_same_sibling(encoded: DataFrame) -> DataFrame:
    """Check that the same-label rank rides on a total order, which it needs."""
    if not {"pos", "sib", "dkey"} & set(encoded.columns):
        raise NotLossless("the same-label rank is a partial order; store it beside one of the three encodings")
    return encoded


def rebuild(encoded: DataFrame, gap: int = 1) -> DataFrame:
    """(doc, rank in document order, depth, path, val) from an encoding alone; unordered input columns give no ranks."""
    cols = set(encoded.columns)
    if "pos" in cols:
        order = F.col("pos")
    elif "dkey" in cols:
        order = F.col("dkey")
    elif "sib" in cols:
        encoded, order = _local_vectors(encoded), F.col("vec")
    else:
        # Nothing orders siblings of different labels; their labels are all there is.
        order = F.struct("same_sib", "path")
    # Of nodes that the encoding can't tell apart all have the same rank.
    rank = F.rank().over(Window.partitionBy("doc").orderBy(order))
    return encoded.select("doc", rank.alias("rank"), "path", "val")


def _local_vectors(local: DataFrame) -> DataFrame:
    """Add ``vec`` by joining level to level, until a level is empty, however deep the tree is."""
    from ordtree.operators.storage import stored

    level = local.where("parent_nid = 0").withColumn("vec", F.array("sib"))
    out = level
    while True:
        up = level.select("doc", F.col("nid").alias("parent_nid"), F.col("vec").alias("_v"))
        level = stored(local.join(up, ["doc", "parent_nid"]).withColumn("vec", F.concat("_v", F.array("sib"))).drop("_v").select(out.columns), "level")
        if not level.take(1):
            break
        out = out.unionByName(level)
    return out


def misplaced(encoded: DataFrame, raw: DataFrame) -> DataFrame:
    """(doc, rank, path, val, wrong) of each node: its place in the tree, and whether the encoding alone puts no such node there."""
    number = F.row_number().over(Window.partitionBy("doc", "rank", "path", "val").orderBy(F.lit(0)))
    want = raw.select("doc", F.row_number().over(Window.partitionBy("doc").orderBy("pre")).alias("rank"), "path", "val").withColumn("_k", number)
    got = rebuild(encoded).withColumn("_k", number).withColumn("_there", F.lit(True))
    return want.join(got, ["doc", "rank", "path", "val", "_k"], "left").select("doc", "rank", "path", "val", F.col("_there").isNull().alias("wrong"))


def is_lossless(encoded: DataFrame, raw: DataFrame) -> bool:
    """Whether the tree's order can be rebuilt from the encoding alone."""
    return not misplaced(encoded, raw).where("wrong").take(1)


def local_to_dewey(local: DataFrame) -> DataFrame:
    """Vectors from sibling ranks along the way to the root."""
    return _local_vectors(local).select("doc", codecs.utf8_encode(F.col("vec")).alias("dkey"), "path", "kind", "val", "same_sib")


def dewey_to_global(dewey: DataFrame) -> DataFrame:
    """Dense positions from keys, with parents and subtree ends from each key's ancestors."""
    from ordtree.operators.ranking import with_ranks

    placed = with_ranks(dewey, ["doc"], [F.col("dkey").asc()], "pos").withColumn("pos", F.col("pos").cast("long"))
    spans = placed.select("doc", "pos", F.explode(_self_and_ancestors()).alias("k")).groupBy("doc", "k").agg(F.min("pos").alias("own"), F.max("pos").alias("end_pos"))
    out = placed.join(spans.select("doc", F.col("k").alias("dkey"), "end_pos"), ["doc", "dkey"]).withColumn("_up", codecs.dewey_prefix(F.col("dkey")))
    out = out.join(spans.select("doc", F.col("k").alias("_up"), F.col("own").alias("parent_pos")), ["doc", "_up"], "left")
    return out.select("doc", "pos", F.coalesce("parent_pos", F.lit(0)).cast("long").alias("parent_pos"), "end_pos", "path", "kind", "val", "same_sib")


def global_to_dewey(glob: DataFrame) -> DataFrame:
    """Sibling ranks from positions, then vectors along the parents."""
    from ordtree.operators.ranking import with_ranks

    local = with_ranks(glob, ["doc", "parent_pos"], [F.col("pos").asc()], "sib")
    return local_to_dewey(local.select("doc", F.col("pos").alias("nid"), F.col("parent_pos").alias("parent_nid"), "sib", "path", "kind", "val", "same_sib"))


def convert(encoded: DataFrame, to: str) -> DataFrame:
    """Convert between encodings; equal ones are returned as they are."""
    now = "global" if "pos" in encoded.columns else "dewey" if "dkey" in encoded.columns else "local"
    if now == to:
        return encoded
    if to == "dewey":
        return local_to_dewey(encoded) if now == "local" else global_to_dewey(encoded)
    if to == "global":
        return dewey_to_global(encoded if now == "dewey" else local_to_dewey(encoded))
    dewey = encoded if now == "dewey" else global_to_dewey(encoded)
    key = F.xxhash64
    empty = F.expr("CAST(X'' AS binary)")
    up = codecs.dewey_prefix(F.col("dkey"))
    return dewey.select("doc", key("doc", "dkey").alias("nid"), F.when(up == empty, F.lit(0)).otherwise(key("doc", up)).alias("parent_nid"), codecs.dewey_last(F.col("dkey")).alias("sib"), "path", "kind", "val", "same_sib")


def bisection_capacity(kind: str, gap: int = 1) -> int:
    """How often a new value fits between the left neighbour and the last new value: halving runs out for both kinds."""
    a, b = (1.0, 1.0 + gap) if kind == "real" else (gap, 2 * gap)
    n = 0
    while True:
        mid = (a + b) / 2 if kind == "real" else (a + b) // 2
        if not a < mid < b:
            return n
        b, n = mid, n + 1

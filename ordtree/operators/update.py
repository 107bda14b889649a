"""Inserts and deletes over encoded relations, with counts of what had to be renumbered.

An insert puts a fragment right behind selected nodes. The conservative strategy looks
for room first; the optimistic one writes, and falls back if a key isn't unique. With
several targets in a document the last goes first, so that the others stay where they are.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators.encode import node_id
from ordtree.operators.storage import stored


class UnsupportedStrategy(ValueError):
    """The strategy can't be used for this store or fragment."""


@dataclass
class UpdateStats:
    encoding: str
    scope: str
    strategy: str
    conflict: bool = False
    renumbered: int = 0
    touched_parent: int = 0
    touched_end: int = 0
    same_sib_refreshed: int = 0
    tried_optimistic: bool = False
    ranges_rewritten: int = 0  # of a relation kept in ranges

    def row(self) -> tuple:
        return (self.encoding, self.scope, self.strategy, self.conflict, self.renumbered, self.touched_parent, self.touched_end)


STATS = "encoding string, scope string, strategy string, conflict boolean, renumbered long, touched_parent long, touched_end long"


@dataclass(frozen=True)
class Fragment:
    """Nodes to insert, in document order: (vector relative to the fragment's root, path, value); the root's vector is empty."""

    nodes: tuple[tuple[tuple[int, ...], str, str], ...]

    @property
    def width(self) -> int:
        return len(self.nodes)

    @property
    def root_path(self) -> str:
        return self.nodes[0][1]


def _later(c: str, at: str = "_end"):
    return F.col(c) > F.col(at)


def _targets(rel: DataFrame, targets: DataFrame, id_: str) -> DataFrame:
    """The rows of the targets; a target without a parent can't have anything behind it."""
    own = rel.join(targets.select("doc", F.col("id").alias(id_)), ["doc", id_], "left_semi")
    up = {"pos": "parent_pos", "nid": "parent_nid"}.get(id_)
    roots = own.where(F.col(up) <= 0) if up else own.where(codecs.dewey_depth(F.col("dkey")) == 1)
    if roots.take(1) or own.where("kind = 'attr'").take(1):
        raise ValueError("a fragment can stand behind neither a root nor an attribute")
    return own


def insert_after(rel: DataFrame, targets: DataFrame, fragment: Fragment, encoding: str, strategy: str = "conservative", policy: str = "all", scope: str = "document", gap: int = 1) -> tuple[DataFrame, UpdateStats]:
    """Insert behind each target (doc, id); returns the new relation (stored) and what it took.

    ``policy`` all shifts every later value by what is missing; minimal moves values only
    until a gap takes up the rest. Same-label ranks behind the new node are refreshed.
    """
    if strategy not in ("conservative", "optimistic"):
        raise UnsupportedStrategy(strategy)
    if strategy == "optimistic" and fragment.width > 1 and gap > 1:
        raise UnsupportedStrategy("optimistic inserts need dense numbers or a single node")
    id_ = {"global": "pos", "local": "nid", "dewey": "dkey"}[encoding]
    stats = UpdateStats(encoding, scope, strategy)
    _targets(rel, targets, id_)
    order = "sib" if encoding == "local" else id_
    marked = rel.join(targets.select("doc", F.col("id").alias(id_)), ["doc", id_], "left_semi")
    ranked = stored(marked.withColumn("_k", F.row_number().over(Window.partitionBy("doc").orderBy(F.col(order).desc() if encoding != "local" else F.col(id_)))).select("doc", F.col(id_).alias("id"), "_k"), "targets")
    for k in range(1, (ranked.agg(F.max("_k")).first()[0] or 0) + 1):
        one = ranked.where(F.col("_k") == k).select("doc", "id")
        rel = {"global": _insert_global, "local": _insert_local, "dewey": _insert_dewey}[encoding](rel, one, fragment, stats, strategy, policy, scope, gap)
    return rel, stats


def _same_sib(rel: DataFrame, parent: str, order: str, stats: UpdateStats) -> DataFrame:
    """Renew the same-label ranks, and count those that changed."""
    fresh = rel.withColumn("_r", F.row_number().over(Window.partitionBy("doc", parent, "path").orderBy(order)))
    stats.same_sib_refreshed += fresh.where("same_sib IS NOT NULL AND same_sib <> _r").count()
    return fresh.withColumn("same_sib", F.col("_r").cast("int")).drop("_r")


def _insert_global(rel, one, fragment, stats, strategy, policy, scope, gap):
    spark, w = rel.sparkSession, fragment.width
    t = rel.join(one.withColumnRenamed("id", "pos"), ["doc", "pos"], "left_semi").select(F.col("doc").alias("_td"), F.col("pos").alias("_tpos"), F.col("end_pos").alias("_end"), F.col("parent_pos").alias("_tparent"))
    t = stored(t, "target")
    if scope == "corpus":
        if t.count() > 1:
            raise UnsupportedStrategy("one insert at a time under corpus-wide numbers")
        # One target: its row stands beside every node, of this document and of all later ones.
        joined = rel.withColumn("_one", F.lit(1)).join(F.broadcast(t.withColumn("_one", F.lit(1))), "_one").drop("_one")
    else:
        joined = rel.join(t, F.col("doc") == F.col("_td"), "left")
    # One probe for the room behind each target; a document without later nodes has room.
    room = joined.where(_later("pos")).groupBy("_td").agg((F.min("pos") - F.first("_end") - 1).alias("room"))
    tight = room.where(F.col("room") < w).count() > 0
    if strategy == "optimistic":
        # Write first: the fragment's values against the later values of the touched documents.
        staged = t.select("_td", F.explode(F.sequence(F.col("_end") + 1, F.col("_end") + w)).alias("pos"))
        clash = joined.select("_td", "pos").unionByName(staged).where("_td IS NOT NULL").groupBy("_td", "pos").count().where("count > 1").take(1)
        stats.tried_optimistic, tight = True, bool(clash)
    stats.conflict |= tight
    if tight:
        if policy == "minimal":
            later = joined.where(_later("pos")).withColumn("_r", F.row_number().over(Window.partitionBy("_td").orderBy("pos")))
            moved = later.withColumn("_new", F.greatest(F.col("pos"), F.col("_end") + w + F.col("_r"))).where("_new > pos").select(F.col("doc").alias("_md"), F.col("pos").alias("_old"), "_new")
            moved = stored(moved, "moved")
            rel2 = rel
            for c in ("pos", "parent_pos", "end_pos"):
                m = moved.select("_md", F.col("_old").alias("_o"), F.col("_new").alias("_n"))
                rel2 = rel2.join(m, (F.col("doc") == F.col("_md")) & (F.col(c) == F.col("_o")), "left").withColumn(f"_{c}", F.col(c)).withColumn(c, F.coalesce("_n", c)).drop("_md", "_o", "_n")
            stats.renumbered += moved.count()
            changed = rel2.agg(F.sum((F.col("parent_pos") != F.col("_parent_pos")).cast("int")), F.sum((F.col("end_pos") != F.col("_end_pos")).cast("int"))).first()
            rel = rel2.drop("_pos", "_parent_pos", "_end_pos")
        else:
            delta = w * gap
            shift = lambda c: F.when(_later(c), F.col(c) + delta).otherwise(F.col(c))
            changed = joined.agg(F.sum(_later("parent_pos").cast("int")), F.sum(_later("end_pos").cast("int")), F.sum(_later("pos").cast("int"))).first()
            stats.renumbered += int(changed[2] or 0)
            rel = joined.select("doc", *(F.when(F.col("_end").isNull(), F.col(c)).otherwise(shift(c)).alias(c) for c in ("pos", "parent_pos", "end_pos")), "path", "kind", "val", "same_sib")
        stats.touched_parent += int(changed[0] or 0)
        stats.touched_end += int(changed[1] or 0)
    # Ancestors whose last descendant was the target's end now end with the fragment.
    wide = rel.join(t.select("_td", "_end", "_tpos"), F.col("doc") == F.col("_td"), "left")
    ends_here = (F.col("end_pos") == F.col("_end")) & (F.col("pos") < F.col("_tpos"))
    stats.touched_end += wide.where(ends_here).count()
    rel = wide.withColumn("end_pos", F.when(ends_here, F.col("_end") + w).otherwise(F.col("end_pos"))).select("doc", "pos", "parent_pos", "end_pos", "path", "kind", "val", "same_sib")
    vecs = [v for v, _, _ in fragment.nodes]
    rows = []
    for i, (v, path, val) in enumerate(fragment.nodes):
        last = max(j for j, x in enumerate(vecs) if x[: len(v)] == v)
        up = vecs.index(v[:-1]) if v else -1
        rows.append((i, last, up, path, val))
    new = spark.createDataFrame(rows, "i int, last int, up int, path string, val string")
    made = t.join(F.broadcast(new.withColumn("_one", F.lit(1))), F.lit(1) == F.col("_one"))
    made = made.select(F.col("_td").alias("doc"), (F.col("_end") + 1 + F.col("i")).alias("pos"), F.when(F.col("up") < 0, F.col("_tparent")).otherwise(F.col("_end") + 1 + F.col("up")).alias("parent_pos"), (F.col("_end") + 1 + F.col("last")).alias("end_pos"), "path", F.lit("elem").alias("kind"), "val", F.lit(None).cast("int").alias("same_sib"))
    return stored(_same_sib(rel.unionByName(made), "parent_pos", "pos", stats), "inserted")


def _insert_local(rel, one, fragment, stats, strategy, policy, scope, gap):
    spark = rel.sparkSession
    t = stored(rel.join(one.withColumnRenamed("id", "nid"), ["doc", "nid"], "left_semi").select(F.col("doc").alias("_td"), F.col("parent_nid").alias("_tp"), F.col("sib").alias("_end")), "target")
    joined = rel.join(t, (F.col("doc") == F.col("_td")) & (F.col("parent_nid") == F.col("_tp")), "left")
    stats.tried_optimistic |= strategy == "optimistic"
    # A fragment needs one place among the siblings, whatever its size.
    tight = joined.where(F.col("sib") == F.col("_end") + 1).take(1) != []
    stats.conflict |= tight
    if tight:
        later = joined.where(_later("sib")).withColumn("_r", F.row_number().over(Window.partitionBy("_td", "_tp").orderBy("sib")))
        if policy == "minimal":
            new = F.greatest(F.col("sib"), F.col("_end") + 1 + F.col("_r"))
        else:
            new = F.col("sib") + gap
        moved = stored(later.withColumn("_new", new).where("_new > sib").select(F.col("doc").alias("_md"), F.col("nid").alias("_mn"), F.col("_new").cast("int").alias("_new")), "moved")
        stats.renumbered += moved.count()
        rel = rel.join(moved, (F.col("doc") == F.col("_md")) & (F.col("nid") == F.col("_mn")), "left").withColumn("sib", F.coalesce("_new", "sib")).drop("_md", "_mn", "_new")
    rows = [(i, [vv for vv, _, _ in fragment.nodes].index(v[:-1]) if v else -1, v[-1] if v else 0, path, val) for i, (v, path, val) in enumerate(fragment.nodes)]
    new = spark.createDataFrame(rows, "i int, up int, at int, path string, val string")
    fresh = lambda i: -F.abs(F.xxhash64("_td", "_tp", "_end", i)) - 1  # noqa: E731  ids of new nodes are negative
    made = t.join(F.broadcast(new.withColumn("_one", F.lit(1))), F.lit(1) == F.col("_one"))
    made = made.select(F.col("_td").alias("doc"), fresh(F.col("i")).alias("nid"), F.when(F.col("up") < 0, F.col("_tp")).otherwise(fresh(F.col("up"))).alias("parent_nid"), F.when(F.col("up") < 0, F.col("_end") + 1).otherwise(F.col("at") * gap).cast("int").alias("sib"), "path", F.lit("elem").alias("kind"), "val", F.lit(None).cast("int").alias("same_sib"))
    return stored(_same_sib(rel.unionByName(made), "parent_nid", "sib", stats), "inserted")


def _insert_dewey(rel, one, fragment, stats, strategy, policy, scope, gap):
    spark = rel.sparkSession
    key = F.col("dkey")
    t = rel.join(one.withColumnRenamed("id", "dkey"), ["doc", "dkey"], "left_semi")
    t = stored(t.select(F.col("doc").alias("_td"), codecs.dewey_prefix(key).alias("_tp"), codecs.dewey_last(key).alias("_end"), key.alias("_tkey")), "target")
    joined = rel.join(t, F.col("doc") == F.col("_td"), "left")
    # Later siblings and their subtrees: behind the target's subtree, inside the parent's.
    later = (key > codecs.dewey_upper(F.col("_tkey"))) & (key < codecs.dewey_upper(F.col("_tp")))
    number = F.element_at(codecs.utf8_decode(key), codecs.dewey_depth(F.col("_tkey")))
    stats.tried_optimistic |= strategy == "optimistic"
    tight = joined.where(later & (number == F.col("_end") + 1)).take(1) != []
    stats.conflict |= tight
    if tight:
        vec, depth = codecs.utf8_decode(key), codecs.dewey_depth(F.col("_tkey"))
        if policy == "minimal":
            heads = joined.where(later).select("_td", number.alias("_n")).distinct().withColumn("_r", F.row_number().over(Window.partitionBy("_td").orderBy("_n")))
            heads = heads.select(F.col("_td").alias("_hd"), "_n", "_r")
            joined = joined.withColumn("_num", F.when(later, number)).join(heads, (F.col("_td") == F.col("_hd")) & (F.col("_num") == F.col("_n")), "left")
            moved_to = F.greatest(F.col("_num"), F.col("_end") + 1 + F.col("_r"))
        else:
            joined = joined.withColumn("_num", F.when(later, number))
            moved_to = F.col("_num") + gap
        joined = joined.withColumn("_new", F.when(F.col("_num").isNotNull(), moved_to))
        changed = F.col("_new").isNotNull() & (F.col("_new") > F.col("_num"))
        stats.renumbered += joined.where(changed).count()
        shifted = F.transform(vec, lambda x, i: F.when(i + 1 == depth, F.col("_new").cast("int")).otherwise(x))
        rel = joined.withColumn("dkey", F.when(changed, codecs.utf8_encode(shifted)).otherwise(key)).select("doc", "dkey", "path", "kind", "val", "same_sib")
    rows = [([int(x) * gap for x in v], path, val) for v, path, val in fragment.nodes]
    new = spark.createDataFrame(rows, "v array<int>, path string, val string")
    made = t.join(F.broadcast(new.withColumn("_one", F.lit(1))), F.lit(1) == F.col("_one"))
    made = made.select(F.col("_td").alias("doc"), F.concat("_tp", codecs.utf8_encode(F.concat(F.array((F.col("_end") + 1).cast("int")), "v"))).alias("dkey"), "path", F.lit("elem").alias("kind"), "val", F.lit(None).cast("int").alias("same_sib"))
    out = rel.unionByName(made).withColumn("_up", codecs.dewey_prefix(F.col("dkey")))
    return stored(_same_sib(out, "_up", "dkey", stats).drop("_up"), "inserted")


def delete_subtrees(rel: DataFrame, targets: DataFrame, encoding: str) -> tuple[DataFrame, UpdateStats]:
    """Delete the subtrees of the targets (doc, id). Nothing is renumbered but dense same-label ranks."""
    stats = UpdateStats(encoding, "document", "delete")
    t = targets.select(F.col("doc").alias("_td"), F.col("id").alias("_t"))
    if encoding == "global":
        spans = rel.join(t, (F.col("doc") == F.col("_td")) & (F.col("pos") == F.col("_t"))).select("_td", "_t", F.col("end_pos").alias("_e"))
        left = rel.join(spans, (F.col("doc") == F.col("_td")) & (F.col("pos") >= F.col("_t")) & (F.col("pos") <= F.col("_e")), "left_anti")
        parent, order = "parent_pos", "pos"
    elif encoding == "dewey":
        held = rel.select("doc", "dkey", F.explode(F.concat(codecs.dewey_prefixes(F.col("dkey")), F.array("dkey"))).alias("_t"))
        gone = held.join(t, (F.col("doc") == F.col("_td")) & (held["_t"] == t["_t"]), "left_semi").select("doc", "dkey").distinct()
        left = rel.join(gone, ["doc", "dkey"], "left_anti").withColumn("_up", codecs.dewey_prefix(F.col("dkey")))
        parent, order = "_up", "dkey"
    else:
        gone = level = stored(t.select(F.col("_td").alias("doc"), F.col("_t").alias("nid")), "gone")
        while level.take(1):
            level = stored(rel.join(level.select("doc", F.col("nid").alias("parent_nid")), ["doc", "parent_nid"], "left_semi").select("doc", "nid"), "gone")
            gone = gone.unionByName(level)
        left = rel.join(gone.distinct(), ["doc", "nid"], "left_anti")
        parent, order = "parent_nid", "sib"
    fresh = left.withColumn("_r", F.row_number().over(Window.partitionBy("doc", parent, "path").orderBy(order)))
    stats.same_sib_refreshed = fresh.where("same_sib <> _r").count()
    return stored(fresh.withColumn("same_sib", F.col("_r").cast("int")).drop("_r", "_up"), "deleted"), stats


def set_value(rel: DataFrame, targets: DataFrame, encoding: str, value) -> DataFrame:
    """Replace the values of the targets; order isn't touched."""
    id_ = {"global": "pos", "local": "nid", "dewey": "dkey"}[encoding]
    t = targets.select(F.col("doc").alias("_td"), F.col("id").alias("_t")).distinct()
    return rel.join(t, (F.col("doc") == F.col("_td")) & (F.col(id_) == F.col("_t")), "left").withColumn("val", F.when(F.col("_t").isNotNull(), value).otherwise(F.col("val"))).drop("_td", "_t")


def target_of(raw: DataFrame, encoding: str, where: str, gap: int = 1, scope: str = "document") -> DataFrame:
    """(doc, id) of raw nodes under an encoding."""
    vec = F.transform("vec", lambda x: x * gap)
    pos = F.col("corpus_pos") if scope == "corpus" else F.col("pre")
    id_ = {"global": pos * gap, "local": node_id(F.col("pre")), "dewey": codecs.utf8_encode(vec)}[encoding]
    return raw.where(where).select("doc", id_.alias("id"))


def insert_inlined(store, schema, encoding: str, where: str, fragment: Fragment, strategy: str = "conservative"):
    """Insert into inlined relations behind the nodes that ``where`` selects; returns (store, relations, stats).

    A fragment's nodes go to several relations, and no constraint spans these, so there is
    no uniqueness to rely on: the optimistic strategy is refused. Values are allocated on
    the tree's own vectors; relations are shredded again from the result.
    """
    from ordtree.operators.encode import encode_dewey
    from ordtree.operators.inline import shred_inline
    from ordtree.store import TreeStore

    if strategy == "optimistic":
        raise UnsupportedStrategy("an insert into several relations can't rely on one uniqueness constraint")
    rel, stats = insert_after(stored(encode_dewey(store.raw), "relation"), target_of(store.raw, "dewey", where), fragment, "dewey", strategy)
    nodes = rel.select("doc", codecs.utf8_decode(F.col("dkey")).alias("vec"), "kind", "path", "val")
    changed = TreeStore.of(store.spark, f"{store.tree}-changed", nodes)
    return changed, shred_inline(changed, schema, encoding), stats

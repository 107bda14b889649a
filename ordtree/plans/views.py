"""Uniform node views over the stores: what steps need, whatever the shredding and encoding.

Columns of a view: doc, id, parent, ord (order among siblings), end (behind the last
descendant; interval encodings only), sib (null where not stored), same_sib, path_key, val.
Under absolute positions and vectors a node is an interval [id, end]; for vectors the
interval and the parent are derived from the key.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators import inline
from ordtree.operators.encode import node_id
from ordtree.store import PathRow, TreeStore

COLUMNS = ("doc", "id", "parent", "ord", "end", "sib", "same_sib", "path_key", "val")
_LAST = (1 << 31) - 1


class View:
    """Base: ``encoding``, ``interval``, ``paths``; subclasses give ``nodes`` and ``links``."""

    def __init__(self, store: TreeStore, encoding: str):
        self.store, self.encoding = store, encoding
        self.interval = encoding != "local"
        self.paths: list[PathRow] = store.paths
        self.by_path = {p.path: p for p in self.paths}
        self.by_key = {p.key: p for p in self.paths}
        self.dense_siblings = store.dense_siblings and encoding != "global"

    def nodes(self, keys=None) -> DataFrame:
        raise NotImplementedError

    def links(self) -> DataFrame:
        """(doc, id, parent, sib) of every node, for closures over parent links."""
        return self.nodes().select("doc", "id", "parent", "sib")

    @property
    def recursive(self) -> bool:
        """Whether the view's schema leaves the number of levels open."""
        return False

    def anchor_paths(self, keys) -> list[str]:
        """Paths of the stored rows that carry nodes of these paths."""
        return sorted({self.by_key[k].path for k in keys})

    def canonical(self, df: DataFrame, id_col: str = "id", name: str = "vec", keys=None) -> DataFrame:
        """Add ``name``: the dense root-to-node vector with dots, for display and comparison; ``keys`` are the paths the nodes can have."""
        if self.encoding == "dewey":
            return df.withColumn(name, codecs.dewey_display(F.col(id_col)))
        raw = self.store.nodes_of(self.anchor_paths(keys)) if keys is not None and len(keys) < len(self.paths) else self.store.raw
        raw = raw.select(F.col("doc").alias("_d"), F.col("pre").alias("_p"), F.col("vec").alias("_v"))
        if self.encoding == "local":
            raw = raw.withColumn("_p", node_id(F.col("_p")))
        pos, extra = self.anchor(F.col(id_col))
        out = df.withColumn("_at", pos).withColumn("_x", extra)
        out = out.join(raw, (F.col("doc") == F.col("_d")) & (F.col("_at") == F.col("_p")))
        out = out.withColumn("_v", codecs.dotted(F.col("_v")))
        return out.withColumn(name, F.when(F.col("_x") > 0, F.concat_ws(".", "_v", F.col("_x").cast("string"))).otherwise(F.col("_v"))).drop("_d", "_p", "_v", "_at", "_x")

    def anchor(self, id_: Column) -> tuple[Column, Column]:
        """(the stored id that carries a node, its slot there or 0)."""
        return id_, F.lit(0)

    def path_names(self, df: DataFrame) -> DataFrame:
        return df.join(F.broadcast(self.store.path_dim.select("path_key", "path")), "path_key")


class EdgeView(View):
    """One relation with a row for each node."""

    def __init__(self, store: TreeStore, encoding: str, same_sib: bool = True):
        super().__init__(store, encoding)
        self.table = store.edge(encoding)

    def nodes(self, keys=None) -> DataFrame:
        df = self.table
        if keys is not None and len(keys) < len(self.paths):
            df = df.where(F.col("path_key").isin(sorted(keys)) if keys else F.lit(False))
        none = F.lit(None)
        if self.encoding == "global":
            cols = ("pos", "parent_pos", "pos", "end_pos", none.cast("int"))
        elif self.encoding == "dewey":
            key = F.col("dkey")
            cols = (key, codecs.dewey_prefix(key), key, codecs.dewey_upper(key), codecs.dewey_last(key))
        else:
            cols = ("nid", "parent_nid", "sib", none.cast("long"), "sib")
        cols = [F.col(c) if isinstance(c, str) else c for c in cols]
        return df.select("doc", *(c.alias(n) for c, n in zip(cols, ("id", "parent", "ord", "end", "sib"), strict=True)), "same_sib", "path_key", "val")


class InlineView(View):
    """A relation for each path that needs one; inlined children and attributes are projections of their parent's rows.

    Under absolute positions a node is (position of its row, slot); under sibling ranks its
    id is its row's id times a stride that is larger than every slot, plus the slot.
    """

    def __init__(self, store: TreeStore, encoding: str, schema: inline.TreeSchema | None = None):
        super().__init__(store, encoding)
        self.schema = inline.fitted(schema, store) if schema else inline.infer_schema(store)
        self.bits = max((self.by_path[p].max_sib for p in self.schema.inlined), default=1).bit_length()
        if store.largest_document >= 1 << (62 - self.bits):
            raise ValueError("a document has too many nodes for ids with this many slots")
        self.relations = inline.shred_inline(store, self.schema, encoding)

    @property
    def recursive(self) -> bool:
        return self.schema.is_recursive

    def anchor_paths(self, keys) -> list[str]:
        named = {self.by_key[k].path for k in keys}
        return sorted({p if p in self.relations else inline.split_path(p)[0] for p in named})

    def _row(self, path: str, kids: Column | None = None) -> DataFrame:
        df, key = self.relations[path], self.by_path[path].key
        if self.encoding == "global":
            at = lambda c, s: F.struct(F.col(c).alias("p"), F.lit(s).alias("s"))
            cols = (at("pos", 0), at("parent_pos", 0), at("pos", 0), at("end_pos", _LAST), F.lit(None).cast("int"))
        elif self.encoding == "dewey":
            k = F.col("dkey")
            cols = (k, codecs.dewey_prefix(k), k, codecs.dewey_upper(k), codecs.dewey_last(k))
        else:
            cols = (F.shiftleft("nid", self.bits), F.shiftleft("parent_nid", self.bits), F.col("sib"), F.lit(None).cast("long"), F.col("sib"))
        return df.select("doc", *(c.alias(n) for c, n in zip(cols, ("id", "parent", "ord", "end", "sib"), strict=True)), "same_sib", F.lit(key).alias("path_key"), "val", *([] if kids is None else [kids.alias("kids")]))

    def _child(self, path: str, label: str) -> DataFrame:
        number, own_val = self.schema.slot(path, label), F.col(self.schema.column(path, label))
        df, key = self.relations[path].where(own_val.isNotNull()), self.by_path[f"{path}/{label}"].key
        if self.encoding == "global":
            own = F.struct(F.col("pos").alias("p"), F.lit(number).alias("s"))
            cols = (own, F.struct(F.col("pos").alias("p"), F.lit(0).alias("s")), own, own, F.lit(None).cast("int"))
        elif self.encoding == "dewey":
            own = inline.child_key(F.col("dkey"), number)
            cols = (own, F.col("dkey"), own, codecs.dewey_upper(own), F.lit(number))
        else:
            up = F.shiftleft("nid", self.bits)
            cols = (up + number, up, F.lit(number), F.lit(None).cast("long"), F.lit(number))
        return df.select("doc", *(c.alias(n) for c, n in zip(cols, ("id", "parent", "ord", "end", "sib"), strict=True)), F.lit(1).alias("same_sib"), F.lit(key).alias("path_key"), own_val.alias("val"))

    def parts(self, keys=None) -> list[DataFrame]:
        """Node rows of the wanted paths, relation by relation; only relations with a wanted path are read, and of these only the columns used."""
        wanted = {p.path for p in self.paths if keys is None or p.key in keys}
        parts = []
        for path in self.schema.relations:
            if path in wanted:
                parts.append(self._row(path))
            parts += [self._child(path, c) for c in self.schema.columns(path) if f"{path}/{c}" in wanted]
        return parts

    def nodes(self, keys=None) -> DataFrame:
        parts = self.parts(keys)
        if not parts:
            return self._row(self.schema.relations[0]).where(F.lit(False))
        return reduce(DataFrame.unionByName, parts)

    def wide(self, keys, heads=None) -> DataFrame:
        """A row for each node that has a relation of its own (on request only of the paths ``heads``), with ``kids``: its wanted inlined children (key, id, val) in order."""
        wanted, parts = {self.by_key[k].path for k in keys}, []
        for path in self.schema.relations:
            if path not in wanted or heads is not None and self.by_path[path].key not in heads:
                continue
            kids = []
            for label in sorted(self.schema.columns(path), key=lambda c, p=path: self.schema.slot(p, c)):
                if f"{path}/{label}" in wanted:
                    own, slot = F.col(self.schema.column(path, label)), self.schema.slot(path, label)
                    kids.append(F.when(own.isNotNull(), F.struct(F.lit(self.by_path[f"{path}/{label}"].key).alias("path_key"), F.lit(slot).alias("slot"), own.alias("val"))))
            empty = F.expr("CAST(array() AS array<struct<path_key:int,slot:int,val:string>>)")
            listed = F.filter(F.array(*kids), lambda x: x.isNotNull()) if kids else empty
            parts.append(self._row(path, listed))
        return reduce(DataFrame.unionByName, parts) if parts else self._row(self.schema.relations[0], F.expr("CAST(array() AS array<struct<path_key:int,slot:int,val:string>>)")).where(F.lit(False))

    def expand(self, df: DataFrame) -> DataFrame:
        """Rows of ``wide`` with their inlined children behind them, in the order of the rows."""
        own = F.array(F.struct(F.col("path_key").cast("int").alias("path_key"), F.lit(0).alias("slot"), F.col("val").alias("val")))
        each = df.withColumn("_each", F.explode(F.concat(own, "kids")))
        slot = F.col("_each.slot")
        if self.encoding == "global":
            id_ = F.when(slot > 0, F.struct(F.col("id.p").alias("p"), slot.alias("s"))).otherwise(F.col("id"))
        elif self.encoding == "dewey":
            id_ = F.when(slot > 0, F.concat("id", codecs.utf8_encode(F.array(slot)))).otherwise(F.col("id"))
        else:
            id_ = F.col("id") + slot
        return each.withColumn("id", id_).withColumn("path_key", F.col("_each.path_key")).withColumn("val", F.col("_each.val")).drop("_each", "kids")

    def anchor(self, id_: Column) -> tuple[Column, Column]:
        if self.encoding == "global":
            return id_["p"], id_["s"]
        return F.shiftright(id_, self.bits), id_.bitwiseAND((1 << self.bits) - 1)


def view(store: TreeStore, shred: str, encoding: str, schema: inline.TreeSchema | None = None) -> View:
    if shred == "edge":
        return EdgeView(store, encoding)
    name = f"view-{shred}-{encoding}"
    cache = store.__dict__.setdefault("views", {})
    if schema is not None:
        return InlineView(store, encoding, schema)
    if name not in cache:
        if "schema" not in cache:
            cache["schema"] = inline.infer_schema(store)
        cache[name] = InlineView(store, encoding, cache["schema"])
    return cache[name]

"""Stores of a tree: node rows, path dictionary, and relations for each shredding and encoding, written once."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.operators import encode
from ordtree.operators.storage import fresh_path, stored
from ordtree.sources.trees import TREES, Records, build

#: Plans are made from the path dictionary on the driver; a tree with more distinct paths is refused.
MAX_PATHS = 1_000_000


@dataclass(frozen=True)
class PathRow:
    key: int
    path: str
    labels: tuple[str, ...]
    kind: str
    n_nodes: int
    avg_subtree: float
    max_fanout: int
    max_subtree: int = 0
    min_sib: int = 1
    max_sib: int = 1
    max_same: int = 1

    @property
    def depth(self) -> int:
        return len(self.labels)


STATS = ("n_nodes", "avg_subtree", "max_fanout", "max_subtree", "min_sib", "max_sib", "max_same")


def build_path_dim(raw: DataFrame, records: Records | None = None) -> DataFrame:
    """One row for each label path: key (ascending with the path), labels, depth, kind, and statistics for planning.

    Leaves of ``records`` are counted by the labels that records have, without a row for each.
    """
    from ordtree.operators.ranking import with_ranks

    # Children tell their parent's path by their own, of which a hash goes along; attributes and text rows have none.
    own = F.xxhash64("path")
    up = F.expr("left(path, length(path) - length(substring_index(path, '/', -1)) - 1)")
    size = F.col("last_pre") - F.col("pre") + 1
    bounds = ((F.min, "sib", "min_sib"), (F.max, "sib", "max_sib"), (F.max, "same_sib", "max_same"))
    counts = [F.count("*").alias("n_nodes"), F.sum(size).alias("nodes"), F.max(size).alias("max_subtree"), *(f(c).cast("int").alias(n) for f, c, n in bounds)]
    if records is None:
        stats = raw.groupBy("path", "kind").agg(*counts)
        fan = raw.where("parent_pre > 0").groupBy("doc", "parent_pre").agg(F.count("*").alias("fan"), F.max(own).alias("own")).groupBy("own").agg(F.max("fan").alias("fan"))
    else:
        labelled = stored(records.rows.groupBy("path", "kind", "labels", F.size("vals").alias("leaves")).agg(*counts), "label-stats").withColumn("labels", F.when(F.col("leaves") > 0, F.split("labels", "/")))
        leaf = labelled.select(F.posexplode("labels").alias("k", "label"), F.concat_ws("/", "path", "label").alias("path"), "kind", "n_nodes").withColumn("sib", F.col("k") + 1)
        leaf = leaf.groupBy("path", "kind").agg(F.sum("n_nodes").alias("n_nodes"), F.sum("n_nodes").alias("nodes"), F.lit(1).cast("long").alias("max_subtree"), F.min("sib").alias("min_sib"), F.max("sib").alias("max_sib"), F.lit(1).alias("max_same"))
        again = {"n_nodes": F.sum, "nodes": F.sum, "max_subtree": F.max, "min_sib": F.min, "max_sib": F.max, "max_same": F.max}
        stats = labelled.groupBy("path", "kind").agg(*(f(c).alias(c) for c, f in again.items())).unionByName(leaf)
        # A record's children are its leaves and the records below it; of paths without such records the labels tell.
        above = sorted({p.rsplit("/", 1)[0] for p in records.paths} & records.paths)
        kids = records.rows.where("parent_pre > 0").select("doc", F.col("parent_pre").alias("pre"), F.lit(1).alias("n"), F.xxhash64(up).alias("own"))
        held = records.rows.where(F.col("path").isin(above)).select("doc", "pre", F.size("vals").alias("n"), F.when(F.size("vals") > 0, own).alias("own"))
        fan = kids.unionByName(held).groupBy("doc", "pre").agg(F.sum("n").alias("fan"), F.max("own").alias("own")).select("own", "fan")
        fan = fan.unionByName(labelled.where("leaves > 0").select(own.alias("own"), F.col("leaves").cast("long").alias("fan"))).groupBy("own").agg(F.max("fan").alias("fan"))
    stats = stored(stats.withColumn("avg_subtree", F.col("nodes") / F.col("n_nodes")).drop("nodes"), "path-stats")
    if records is None:
        fan = stats.select(own.alias("own"), up.alias("path")).distinct().join(F.broadcast(fan), "own")
    else:
        fan = stats.select(own.alias("own"), "path").distinct().join(F.broadcast(fan), "own")
    fan = fan.groupBy("path").agg(F.max("fan").alias("fan"))
    stats = stats.join(F.broadcast(fan.withColumn("kind", F.lit("elem"))), ["path", "kind"], "left").withColumn("max_fanout", F.coalesce("fan", F.lit(0)).cast("int")).drop("fan")
    stats = with_ranks(stats.withColumn("one", F.lit(1)), ["one"], [F.col("path").asc(), F.col("kind").asc()], "path_key").drop("one")
    labels = F.filter(F.split("path", "/"), lambda x: x != "")
    return stats.select("path_key", "path", labels.alias("labels"), F.size(labels).alias("depth"), "kind", *STATS)


def path_rows(path_dim: DataFrame) -> list[PathRow]:
    rows = path_dim.limit(MAX_PATHS + 1).collect()
    if len(rows) > MAX_PATHS:
        raise ValueError(f"more than {MAX_PATHS} distinct paths: split the tree, or give generated labels as values")
    return sorted((PathRow(r.path_key, r.path, tuple(r.labels), r.kind, *(r[c] for c in STATS)) for r in rows), key=lambda r: r.key)


@dataclass
class TreeStore:
    """Everything derived from one tree; relations are written when first asked for."""

    spark: SparkSession
    tree: str
    raw: DataFrame
    path_dim: DataFrame
    paths: list[PathRow]
    records: Records | None = None  # where the tree came as records
    made: dict[str, DataFrame] = field(default_factory=dict)
    places: dict[str, str] = field(default_factory=dict)

    @classmethod
    def of(cls, spark: SparkSession, tree: str, nodes: DataFrame) -> TreeStore:
        raw, records = build(nodes)
        dim = stored(build_path_dim(raw, records), f"{tree}-paths")
        return cls(spark, tree, raw, dim, path_rows(dim), records)

    @property
    def max_depth(self) -> int:
        return max((p.depth for p in self.paths), default=0)

    @property
    def largest_document(self) -> int:
        """Nodes of the largest document, from the dictionary's row of its root."""
        return max((p.max_subtree for p in self.paths if p.depth == 1), default=0)

    @property
    def n_documents(self) -> int:
        return sum(p.n_nodes for p in self.paths if p.depth == 1)

    @property
    def dense_siblings(self) -> bool:
        """Whether sibling ranks count elements only, which `*[n]` by a stored rank needs."""
        return not any(p.kind != "elem" for p in self.paths)

    def nodes_of(self, paths) -> DataFrame:
        """Node rows of some paths."""
        if self.records is not None:
            return self.records.nodes(paths)
        return self.raw.where(F.col("path").isin(sorted(paths)) if paths else F.lit(False))

    def make(self, name: str, df: DataFrame) -> DataFrame:
        """Write a relation once, sorted within files, under the store's name for it."""
        if name not in self.made:
            self.places[name] = fresh_path(self.spark, f"{self.tree}-{name}")
            self.made[name] = stored(df, name, self.places[name])
        return self.made[name]

    def keyed(self, df: DataFrame) -> DataFrame:
        """Put the dictionary's key in the place of path and kind; the dictionary is bounded by MAX_PATHS."""
        return df.join(F.broadcast(self.path_dim.select("path_key", "path", "kind")), ["path", "kind"]).drop("path", "kind")

    def edge(self, encoding: str, **how) -> DataFrame:
        """One row for each node, with the path's key, clustered by document and order."""
        if encoding not in encode.ENCODINGS:
            raise ValueError(f"no encoding {encoding!r}")
        name = "-".join(["edge", encoding, *(f"{k}_{v}" for k, v in sorted(how.items()))])
        if name in self.made:
            return self.made[name]
        rows = self.keyed(getattr(encode, f"encode_{encoding}")(self.raw, **how))
        if not how:  # node rows are kept in document order, and these selections keep it
            return self.make(name, rows)
        order = {"global": ["doc", "pos"], "local": ["doc", "parent_nid", "sib"], "dewey": ["doc", "dkey"]}[encoding]
        return self.make(name, rows.repartitionByRange(*order).sortWithinPartitions(*order))

    def edge_names(self) -> DataFrame:
        """The unordered baseline: identity, parent, label and value, and no dictionary."""
        return self.make("edge-names", self.raw.select("doc", encode.node_id(F.col("pre")).alias("nid"), encode.node_id(F.col("parent_pre")).alias("parent_nid"), F.element_at(F.split("path", "/"), -1).alias("name"), "kind", "val", "pre"))


_stores: dict[tuple[str, str, str], TreeStore] = {}


def store(spark: SparkSession, sf_dir: str, tree: str) -> TreeStore:
    """The store of a tree over the tables in ``sf_dir``; built once for each application."""
    key = (spark.sparkContext.applicationId, sf_dir, tree)
    if key not in _stores:
        _stores[key] = TreeStore.of(spark, tree, TREES[tree](spark, sf_dir))
    return _stores[key]

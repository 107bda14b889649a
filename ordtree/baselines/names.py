"""The unordered baseline: no path dictionary, one self-join for each step of a path."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordtree.store import TreeStore


def name_joins(store: TreeStore, labels: list[str]) -> DataFrame:
    """(doc, nid, val) of the nodes at a path of labels from the root, level by level."""
    edge = store.edge_names()
    level = edge.where((F.col("parent_nid") == 0) & (F.col("name") == labels[0])).select("doc", "nid", "val", "pre")
    for label in labels[1:]:
        kids = edge.where(F.col("name") == label).select("doc", F.col("nid").alias("_n"), F.col("parent_nid").alias("nid"), F.col("val").alias("_v"), F.col("pre").alias("_p"))
        level = level.select("doc", "nid").join(kids, ["doc", "nid"]).select("doc", F.col("_n").alias("nid"), F.col("_v").alias("val"), F.col("_p").alias("pre"))
    return level


def name_joins_rows(store: TreeStore, labels: list[str]) -> DataFrame:
    from ordtree.functions.codecs import dotted

    found = name_joins(store, labels)
    return found.drop("val").join(store.raw.select("doc", "pre", dotted(F.col("vec")).alias("vec"), "path", "val"), ["doc", "pre"]).select("doc", "vec", "path", "val")

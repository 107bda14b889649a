"""Cost measures: storage, tuples, plans, containment estimates, key lengths."""

from __future__ import annotations

import math
import re
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators import inline
from ordtree.operators.encode import ENCODINGS
from ordtree.operators.storage import bytes_of
from ordtree.plans.translate import Translator
from ordtree.plans.views import view
from ordtree.store import TreeStore


def logical_bytes(df: DataFrame) -> int:
    """Sum of column widths: fixed widths of numbers, lengths of texts and keys."""
    width = {"long": 8, "integer": 4, "double": 8, "boolean": 1}
    parts = [F.lit(width[f.dataType.typeName()]) if f.dataType.typeName() in width else F.coalesce(F.octet_length(F.col(f.name)), F.lit(0)) for f in df.schema.fields]
    return int(df.agg(F.sum(sum(parts[1:], parts[0]))).first()[0] or 0)


def storage_report(store: TreeStore) -> DataFrame:
    """Rows, logical and Parquet bytes for each shredding and encoding, and bytes of the secondary copies that stand for indexes.

    The copies are what the encoding's joins look rows up by: path and own key, and the
    stored parent where there is one; a vector's parent is part of its key.
    """
    spark, rows = store.spark, []
    schema = inline.infer_schema(store)
    for encoding in ENCODINGS:
        edge = store.edge(encoding)
        copies = {"global": [["path_key", "doc", "pos"], ["doc", "parent_pos", "pos"]], "local": [["path_key", "doc", "nid"], ["doc", "parent_nid", "sib"], ["doc", "nid"]], "dewey": [["path_key", "doc", "dkey"]]}[encoding]
        side = [store.make(f"index-edge-{encoding}-{i}", edge.select(*c).repartitionByRange(*c).sortWithinPartitions(*c)) for i, c in enumerate(copies)]
        place = next(p for n, p in store.places.items() if n == f"edge-{encoding}")
        rows.append(("edge", encoding, edge.count(), logical_bytes(edge), bytes_of(spark, place), sum(logical_bytes(s) for s in side), sum(bytes_of(spark, store.places[f"index-edge-{encoding}-{i}"]) for i in range(len(side)))))
        tables = inline.shred_inline(store, schema, encoding)
        keys = {"global": [["doc", "parent_pos", "pos"]], "local": [["doc", "parent_nid", "sib"], ["doc", "nid"]], "dewey": [["doc", "dkey"]]}[encoding]
        side = [store.make(f"index-inline-{encoding}-{inline.relation_name(p)}-{i}", t.select(*c)) for p, t in tables.items() for i, c in enumerate(keys)]
        names = [n for n in store.places if n.startswith(f"inline-{encoding}-")]
        index = [n for n in store.places if n.startswith(f"index-inline-{encoding}-")]
        rows.append(("inline", encoding, sum(t.count() for t in tables.values()), sum(logical_bytes(t) for t in tables.values()), sum(bytes_of(spark, store.places[n]) for n in names), sum(logical_bytes(s) for s in side), sum(bytes_of(spark, store.places[n]) for n in index)))
    return spark.createDataFrame(rows, "shred string, encoding string, stored_rows long, logical_bytes long, parquet_bytes long, index_logical_bytes long, index_parquet_bytes long")


def query_profile(store: TreeStore, queries: dict[str, str]) -> DataFrame:
    """For each query: nodes selected, rows touched by a rebuild without a schema, and with inlined children."""
    schema = inline.infer_schema(store)
    inlined = set(schema.inlined)
    t = Translator(view(store, "edge", "dewey"))
    out = None
    for name, path in queries.items():
        ctx = t.select(path)
        held = t.contained(ctx)
        hidden = [p.key for p in store.paths if p.path in inlined]
        own = ctx.keys
        row = held.agg(F.count("*").alias("edge_tuples"), F.sum(F.when(F.col("path_key").isin(hidden) & ~F.col("path_key").isin(sorted(own)), 0).otherwise(1)).alias("inline_tuples"))
        n = t.frame(ctx).agg(F.count("*").alias("nodes"))
        one = n.withColumn("k", F.lit(1)).join(row.withColumn("k", F.lit(1)), "k").select(F.lit(name).alias("query"), "nodes", F.coalesce("edge_tuples", F.lit(0)).alias("edge_tuples"), F.coalesce("inline_tuples", F.lit(0)).cast("long").alias("inline_tuples"))
        out = one if out is None else out.unionByName(one)
    return out


def timed(run: Callable[[], object], runs: int = 6) -> dict:
    """Seconds of a call: the first run doesn't count; mean, half width of the 95 % interval, and whether it is below a tenth."""
    seconds = []
    for _ in range(runs):
        began = time.perf_counter()
        run()
        seconds.append(time.perf_counter() - began)
    kept = seconds[1:] or seconds
    # Two-sided 95 % points of Student's t by degrees of freedom (fixed values).
    points = {1: 12.706, 2: 4.303, 3: 3.182, 4: 2.776, 5: 2.571, 6: 2.447, 7: 2.365, 8: 2.306, 9: 2.262}
    half = points.get(len(kept) - 1, 1.96) * statistics.stdev(kept) / math.sqrt(len(kept)) if len(kept) > 1 else 0.0
    mean = statistics.mean(kept)
    return {"mean": mean, "half_width": half, "steady": half < 0.1 * mean, "runs": len(kept)}


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def plan_profile(df: DataFrame) -> dict[str, int]:
    """Joins, exchanges, windows, Python operators and nested loops of the physical plan."""
    text = plan_text(df)
    count = lambda rx: len(re.findall(rx, text))
    return {"joins": count(r"(?:SortMerge|BroadcastHash|ShuffledHash|BroadcastNestedLoop)Join|CartesianProduct"), "nested_loops": count(r"BroadcastNestedLoopJoin|CartesianProduct"), "exchanges": count(r"\bExchange \w+partitioning"), "windows": count(r"\bWindow \["), "python": count(r"Python|Pandas|Arrow"), "sorts": count(r"\bSort \[")}


def cardinality_report(store: TreeStore, queries: dict[str, str]) -> DataFrame:
    """Estimated and actual rows of each rebuild, the strategy chosen from the dictionary, the planner's own estimate, and how far both are off (as a factor)."""
    rows = []
    t = Translator(view(store, "edge", "global"))
    for name, path in queries.items():
        ctx = t.select(path)
        df = t.contained(ctx, "doc")
        actual = df.count()
        counts = {r.path_key: r["count"] for r in t.frame(ctx).groupBy("path_key").count().collect()}  # a row for each path
        ours, planner = t.estimate(counts), _planner_rows(df)
        q = lambda x, actual=actual: max(x, 1.0) / max(actual, 1.0) if x > actual else max(actual, 1.0) / max(x, 1.0)
        rows.append((name, actual, ours, q(ours), planner, q(planner), t.choose(ctx)))
    return store.spark.createDataFrame(rows, "query string, actual long, estimate double, q_error double, planner_estimate double, planner_q_error double, strategy string")


def _planner_rows(df: DataFrame) -> float:
    stats = df._jdf.queryExecution().optimizedPlan().stats()
    rows = stats.rowCount()
    if rows.isDefined():
        return float(str(rows.get()))
    return float(str(stats.sizeInBytes())) / max(8 * len(df.columns), 1)


def key_lengths(store: TreeStore) -> DataFrame:
    """Mean and greatest key length in bytes of each codec."""
    width = len(str(store.raw.agg(F.max(F.array_max("vec"))).first()[0] or 0))
    forms = {"utf8": F.length(codecs.utf8_encode(F.col("vec"))), "padded": F.length(codecs.padded(F.col("vec"), width)), "dotted": F.length(codecs.dotted(F.col("vec"))), "array": 4 * F.size("vec")}
    out = None
    for name, size in forms.items():
        one = store.raw.agg(F.round(F.avg(size), 6).alias("mean_bytes"), F.max(size).cast("long").alias("max_bytes")).select(F.lit(name).alias("codec"), "mean_bytes", "max_bytes")
        out = one if out is None else out.unionByName(one)
    return out


def path_rollup(store: TreeStore) -> DataFrame:
    """Nodes by kind and depth, with subtotals."""
    return store.raw.rollup("kind", F.size("vec").alias("depth")).agg(F.count("*").alias("nodes"), F.grouping_id().alias("level")).select(F.coalesce("kind", F.lit("all")).alias("kind"), F.coalesce("depth", F.lit(0)).cast("long").alias("depth"), "nodes", F.col("level").cast("long").alias("level"))


def replicas(store: TreeStore, k: int) -> TreeStore:
    """The tree's documents k times, as documents of their own."""
    span = (store.raw.agg(F.max("doc")).first()[0] or 0) + 1
    nodes = store.raw.select("doc", "vec", "kind", "path", "val", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("r")).withColumn("doc", F.col("doc") + F.col("r") * span).drop("r")
    return TreeStore.of(store.spark, f"{store.tree}x{k}", nodes)


def degradation(spark: SparkSession, run: Callable[[], object], advisory: str = "64k") -> dict:
    """Seconds of a call as it is and with small shuffle partitions and no broadcast, which stand for a small buffer."""
    usual = timed(run, 3)["mean"]
    keep = {k: spark.conf.get(k) for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.advisoryPartitionSizeInBytes")}
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", advisory)
        small = timed(run, 3)["mean"]
    finally:
        for k, v in keep.items():
            spark.conf.set(k, v)
    return {"usual": usual, "small": small, "ratio": small / usual}


def order_overhead(v, path: str, runs: int = 6) -> dict:
    """Seconds of an unordered and an ordered select over one view, and their ratio."""
    from ordtree.plans.translate import translate

    seconds = {mode: timed(lambda m=mode: translate(path, v, m).write.format("noop").mode("overwrite").save(), runs) for mode in ("select", "ordered")}
    return {mode: s["mean"] for mode, s in seconds.items()} | {"ratio": seconds["ordered"]["mean"] / seconds["select"]["mean"]}


def tuning(v, path: str, runs: int = 6) -> dict:
    """Seconds of the containment join as literally translated and as chosen, and their ratio."""
    t = Translator(v)
    ctx = t.select(path)
    seconds = {name: timed(lambda h=how: t.contained(ctx, h).write.format("noop").mode("overwrite").save(), runs) for name, how in (("untuned", "theta"), ("tuned", None))}
    return {name: s["mean"] for name, s in seconds.items()} | {"ratio": seconds["untuned"]["mean"] / seconds["tuned"]["mean"], "chosen": t.choose(ctx)}

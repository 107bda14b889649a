"""Headline queries timed over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each query runs $BENCH_RUNS times, the first of which doesn't count; results are whole rows
written to Spark's sink without storage, so that no column is pruned. The time of building
the stores is part of the total. Comparisons (order overhead, tuned against literal
containment, a small buffer, a document processor, inserts) stand in fields of their own.
"""

from __future__ import annotations

import json
import os
import re
import sys
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "2"))
REPLICAS = int(os.environ.get("BENCH_REPLICAS", "36"))  # about the published 5x number of rows
LIMIT = float(os.environ.get("BENCH_SECONDS", "400"))  # comparisons that would begin later are left out, and named


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from ordtree import measures
    from ordtree.baselines import dom
    from ordtree.functions.shipping import ship
    from ordtree.operators import encode, update
    from ordtree.operators.encode import ENCODINGS
    from ordtree.operators.storage import fresh_path
    from ordtree.plans.translate import Options, Translator, translate
    from ordtree.plans.views import view
    from ordtree.sources import ranged
    from ordtree.store import store
    from ordtree.workloads import WORKLOADS

    ship(spark)
    started = time.perf_counter()
    store(spark, SF_DIR, "stage")
    seconds: dict[str, float] = {"first_store": time.perf_counter() - started}  # with the session's warm-up
    began = time.perf_counter()
    base = measures.replicas(store(spark, SF_DIR, "stage"), REPLICAS)
    views = {(s, e): view(base, s, e) for s in ("edge", "inline") for e in ENCODINGS}
    seconds["build_stores"] = time.perf_counter() - began
    rows: dict[str, int] = {}
    half: dict[str, float] = {}
    extra: dict[str, object] = {}
    print(f"build_stores: {seconds['build_stores']:.1f} s, {sum(p.n_nodes for p in base.paths)} nodes", file=sys.stderr)

    def timed(name, make, runs=RUNS):
        # Planning is part of a query's time.
        got = measures.timed(lambda: make().write.format("noop").mode("overwrite").save(), runs)
        seconds[name], half[name] = got["mean"], got["half_width"]
        print(f"{name}: {seconds[name]:.2f} s", file=sys.stderr)

    paths = {q: w.path for q, w in WORKLOADS["stage"].items()}
    for (shred, encoding), v in views.items():
        t = Translator(v)
        for q in ("q1", "q2", "q3", "q4", "q5", "q6", "q7", "q8", "q9"):
            timed(f"{q}_{shred}_{encoding}_select", lambda t=t, q=q: t.frame(t.select(paths[q])))
    for (shred, encoding), v in views.items():
        timed(f"q7_{shred}_{encoding}_ordered", lambda v=v: translate(paths["q7"], v, "ordered"))
        for q in ("q4", "q7"):
            timed(f"q{q[1:]}_{shred}_{encoding}_rebuild", lambda v=v, q=q: Translator(v).contained(Translator(v).select(paths[q])))
        if encoding == "global":
            timed(f"q1_{shred}_{encoding}_reconstruct", lambda v=v: translate(paths["q1"], v, "reconstruct"), 2)
    walk = Translator(views["edge", "local"], Options(closure="unroll"))
    timed("q7_edge_local_walk_select", lambda: walk.frame(walk.select(paths["q7"])))

    # Inserts into the tree with the largest documents, kept in ranges: behind the third child of one document's root.
    def inserts() -> str:
        trade = store(spark, SF_DIR, "trade")
        frag = update.Fragment((((), "/region/nation", "new"),))
        for encoding in ENCODINGS:
            for gap in (1, 4):
                rel = {"global": lambda g: encode.encode_global(trade.raw, "sparse", g), "local": lambda g: encode.encode_local(trade.raw, g), "dewey": lambda g: encode.encode_dewey(trade.raw, gap=g)}[encoding](gap)
                for strategy in ("conservative", "optimistic"):
                    kept = ranged.RangedRelation.create(rel, fresh_path(spark, "bench"), encoding, gap, rows=1 << 14)
                    name = f"insert_{encoding}_{strategy}_{'conflict' if gap == 1 else 'room'}"
                    # Every run inserts behind the same node of the version before: the place is taken again where numbers are dense.
                    target = next(t for t in ranged.targets(trade, "/region/nation[2]", encoding, gap) if t.doc == 1)
                    # Where there are gaps each run takes another document, whose gap is still free.
                    others = [t for t in ranged.targets(trade, "/region/nation[2]", encoding, gap)]
                    times, last = [], None
                    for k in range(min(len(others), 4)):
                        t = time.perf_counter()
                        last = kept.insert_after(target if gap == 1 else others[k], frag, strategy)
                        times.append(time.perf_counter() - t)
                    seconds[name] = sum(times[1:]) / max(len(times) - 1, 1)
                    rows[name] = last.renumbered
                    extra[f"{name}_ranges"] = f"{last.ranges_rewritten} of {len(kept.manifest()[1])}"
                    print(f"{name}: {seconds[name]:.2f} s, {rows[name]} renumbered, {extra[f'{name}_ranges']} ranges", file=sys.stderr)
        return "done"

    def compare(name, run):
        if time.perf_counter() - started > LIMIT:
            extra[name] = "left out for time"
            return
        try:
            extra[name] = run()
        except Exception as error:  # named in the output; the timings before it stand
            extra[name] = f"failed: {str(error)[:200]}"
        print(name, extra[name], file=sys.stderr)

    compare("inserts", inserts)
    small = store(spark, SF_DIR, "stage")
    compare("order_overhead_q7", lambda: {e: round(measures.order_overhead(views["edge", e], paths["q7"], 2)["ratio"], 2) for e in ENCODINGS})
    compare("tuned_q4", lambda: measures.tuning(view(small, "edge", "global"), paths["q4"], 2))
    compare("small_buffer_q7", lambda: {e: round(measures.degradation(spark, lambda e=e: translate(paths["q7"], views["edge", e]).write.format("noop").mode("overwrite").save())["ratio"], 2) for e in ENCODINGS})
    compare("document_processor", lambda: {q: {k: round(x, 3) for k, x in dom.parse_and_evaluate(small.raw, xpath).items()} for q, xpath in dom.XPATHS.items()})
    compare("storage", lambda: [r.asDict() for r in measures.storage_report(base).collect()])
    total = sum(seconds.values())
    scale = re.search(r"sf([\d.]+)", SF_DIR)
    print(json.dumps({"metric": "sum of mean query seconds and of the time to build the stores", "value": round(total, 3), "unit": "sec", "queries": {k: round(v, 4) for k, v in seconds.items()}, "half_width": {k: round(v, 4) for k, v in half.items()}, "rows": rows, "comparisons": extra, "sf": float(scale[1]) if scale else None, "replicas": REPLICAS}))


if __name__ == "__main__":
    main()

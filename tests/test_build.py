"""Node rows and stores over several sorted ranges: the same rows as by hand, with few passes over the table."""

import threading

import pytest
from pyspark.sql import functions as F

from ordtree.functions.codecs import key_text, utf8_encode
from ordtree.operators import ranking, storage
from ordtree.plans.views import view
from ordtree.sources import trees
from ordtree.store import TreeStore
from tests.conftest import SF
from tests.helpers import make_store

# A forest, repeated vectors, and a parent whose children lie in several ranges.
ROWS = (
    [(1, [1], "/a"), (1, [1, 1], "/a/b"), (1, [1, 1], "/a/b"), (1, [1, 1, 1], "/a/b/c"), (1, [1, 1, 2], "/a/b/c"), (1, [1, 2], "/a/b"), (1, [1, 2], "/a/b"), (1, [2], "/q"), (1, [2, 1], "/q/r")]
    + [(2, [1], "/a")]
    + [(2, [1, k], "/a/b" if k % 3 else "/a/c") for k in range(1, 150)]
    + [(2, [1, k, j], "/a/b/d") for k in range(1, 150) if k % 3 for j in range(1, 1 + k % 4)]
    + [(3, [200], "/a")]
)


def expected():
    rows = sorted((doc, vec, path) for doc, vec, path in ROWS)
    out, ranks = [], {}
    for at, (doc, vec, path) in enumerate(rows):
        first = next(i for i, r in enumerate(rows) if r[0] == doc)
        up = next((i for i, r in enumerate(rows) if r[0] == doc and r[1] == vec[:-1]), first - 1)
        last = max(i for i, r in enumerate(rows) if r[0] == doc and r[1][: len(vec)] == vec)
        rank = ranks[doc, up, path] = ranks.get((doc, up, path), 0) + 1
        out.append((doc, at - first + 1, last - first + 1, up - first + 1, vec[-1], rank, path, at + 1))
    return out


@pytest.mark.parametrize("ranges", [1, 6])
def test_node_rows_need_one_pass_over_sorted_ranges(spark, monkeypatch, ranges):
    written = []
    for module in (trees, ranking):
        known = module.stored
        monkeypatch.setattr(module, "stored", lambda df, name, *a, known=known: written.append(name) or known(df, name, *a))
    old = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    spark.conf.set("spark.sql.shuffle.partitions", ranges)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        nodes = spark.createDataFrame([(d, v, "elem", p, "") for d, v, p in reversed(ROWS)], "doc long, vec array<int>, kind string, path string, val string")
        got = sorted((r.doc, r.pre, r.last_pre, r.parent_pre, r.sib, r.same_sib, r.path, r.corpus_pos) for r in trees.finish(nodes).collect())
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    # Of rows with one vector it isn't told which comes first; their paths are the same here.
    assert got == expected()
    # The whole table is written sorted and with its links, and what ranges need of each other is small.
    assert [n for n in written if n != "siblings-before"] == ["positions", "linked"]


def test_keys_of_known_length_are_the_codec_s(spark):
    values = [0, 1, 127, 128, 2047, 2048, 65535, 65536, 2097151, 2097152, 67108863, 67108864, 2147483647, None]
    df = spark.createDataFrame([(a, b) for a in values for b in values], "a int, b int")
    assert df.where(F.expr(key_text(["a", "b"])) != utf8_encode(F.array("a", "b"))).count() == 0


def test_inlined_children_are_put_together_once(spark):
    rows = [(1, [1], "elem", "/a", "")] + [r for k in range(1, 4) for r in ((1, [1, k], "elem", "/a/b", ""), (1, [1, k, 1], "elem", "/a/b/x", f"x{k}"), (1, [1, k, 2], "elem", "/a/b/y", f"y{k}"))]
    s = make_store(spark, "once", rows)
    views = [view(s, "inline", e) for e in ("global", "local", "dewey")]
    assert len([n for n in s.made if n.startswith("inline-rows-")]) == 1
    for v in views:
        assert sorted(r.val for r in v.nodes().where(F.col("val") != "").collect()) == ["x1", "x2", "x3", "y1", "y2", "y3"]


@pytest.mark.parametrize("ranges", [1, 4])
def test_node_rows_of_chunks_smaller_than_a_range(spark, monkeypatch, ranges):
    monkeypatch.setattr(trees, "CHUNK_ROWS", 7)
    old = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    spark.conf.set("spark.sql.shuffle.partitions", ranges)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        nodes = spark.createDataFrame([(d, v, "elem", p, "") for d, v, p in reversed(ROWS)], "doc long, vec array<int>, kind string, path string, val string")
        got = sorted((r.doc, r.pre, r.last_pre, r.parent_pre, r.sib, r.same_sib, r.path, r.corpus_pos) for r in trees.finish(nodes).collect())
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    assert got == expected()


def test_leaves_of_records_are_made_behind_the_sort(spark, monkeypatch):
    """Records go through the sort whole, also two of one key, and give the rows that their nodes give one by one."""
    monkeypatch.setattr(trees, "CHUNK_ROWS", 5)
    records = [(1, [1], "/a", [("x", "1"), ("y", None)]), (1, [1], "/a", [("x", "2"), ("y", "b")]), (1, [1, 3], "/a/b", [("z", "c")]), (1, [1, 4], "/a/b", []), (1, [1, 4, 2], "/a/b/c", [("z", "d")]), (2, [1], "/a", [("x", "3"), ("y", "e")])]
    whole = spark.createDataFrame([(d, v, "elem", p, "", leaves) for d, v, p, leaves in reversed(records)], "doc long, vec array<int>, kind string, path string, val string, leaves array<struct<label:string,val:string>>")
    single = [(d, v, "elem", p, "") for d, v, p, _ in records] + [(d, [*v, k], "elem", f"{p}/{x}", y) for d, v, p, leaves in records for k, (x, y) in enumerate(leaves, 1)]
    nodes = spark.createDataFrame(single, "doc long, vec array<int>, kind string, path string, val string")
    rows = lambda df: sorted((r.doc, r.pre, r.last_pre, r.parent_pre, r.sib, list(r.vec), bytes(r.dkey), r.path, r.corpus_pos) for r in trees.finish(df).collect())
    values = lambda df: sorted((r.doc, list(r.vec), r.path, r.val or "") for r in trees.finish(df).collect())
    assert rows(whole) == rows(nodes)
    assert values(whole) == values(nodes)


def test_trade_sorts_records_not_their_fields(spark):
    """A record's fields are made behind the sort: no more rows are shuffled than the tables have."""
    nodes = trees.trade_nodes(spark, SF)
    tables = ("region", "nation", "customer", "orders", "lineitem")
    assert nodes.count() == sum(spark.read.parquet(f"{SF}/{t}.parquet").count() for t in tables)


def test_records_are_linked_whole_and_inlined_without_their_nodes(spark, monkeypatch):
    """What is sorted, linked and stored has a row for each record; inlined relations come from it without a row for each field."""
    written = {}
    known = trees.stored
    monkeypatch.setattr(trees, "stored", lambda df, name, *a: written.setdefault(name, known(df, name, *a)))
    s = TreeStore.of(spark, "trade", trees.trade_nodes(spark, SF))
    records = sum(spark.read.parquet(f"{SF}/{t}.parquet").count() for t in ("region", "nation", "customer", "orders", "lineitem"))
    assert {n: df.count() for n, df in written.items()} == {"positions": records, "linked": records}
    assert s.raw.count() > 5 * records
    item = "/region/nation/customer/order/item"
    rows = view(s, "inline", "global").relations[item]
    assert not [n for n in s.made if n.startswith("inline-rows-")]
    prices = s.raw.where(F.col("path") == f"{item}/price").select("doc", F.col("parent_pre").alias("pos"), F.col("val").alias("price"))
    found = rows.join(prices, ["doc", "pos"])
    assert found.where(F.col(view(s, "inline", "global").schema.column(item, "price")) == F.col("price")).count() == rows.count() == prices.count()


@pytest.mark.parametrize("records", [
    [(1, [1], "/a", [("x", "1"), ("y", "2")]), (1, [1, 2], "/a/b", [("z", "3")]), (1, [1, 3], "/a/b", [("z", "4")])],  # a child among the leaves
    [(1, [1], "/a", [("x", "1"), ("x", "2")]), (1, [1, 3], "/a/x", [("z", "3")])],  # a label twice, and a record under a leaf's path
    [(1, [1], "/a", [("x", "1"), ("y", "2")]), (1, [1, 3], "/a/b", [("z", "3"), ("w", "5")]), (1, [1, 4], "/a/b", [("w", "4")]), (2, [1], "/a", [("y", "7")])],  # labels that differ
])
def test_leaves_give_the_rows_of_their_nodes_wherever_they_stand(spark, monkeypatch, records):
    monkeypatch.setattr(trees, "CHUNK_ROWS", 2)
    whole = spark.createDataFrame([(d, v, "elem", p, "", leaves) for d, v, p, leaves in reversed(records)], "doc long, vec array<int>, kind string, path string, val string, leaves array<struct<label:string,val:string>>")
    single = [(d, v, "elem", p, "") for d, v, p, _ in records] + [(d, [*v, k], "elem", f"{p}/{x}", y) for d, v, p, leaves in records for k, (x, y) in enumerate(leaves, 1)]
    nodes = spark.createDataFrame(single, "doc long, vec array<int>, kind string, path string, val string")
    whole, nodes = (TreeStore.of(spark, "mixed", df) for df in (whole, nodes))
    rows = lambda s: sorted((r.doc, r.pre, r.last_pre, r.parent_pre, r.sib, r.same_sib, list(r.vec), bytes(r.dkey)) for r in s.raw.collect())
    named = lambda s: sorted((r.doc, list(r.vec), r.path, r.val) for r in s.raw.collect())
    assert rows(whole) == rows(nodes)
    assert named(whole) == named(nodes)
    assert whole.paths == nodes.paths


def test_independent_relations_are_written_side_by_side(spark):
    both = threading.Barrier(2, timeout=30)  # breaks if one call waits for the other's end
    assert storage.together(spark, [lambda k=k: (both.wait(), spark.range(k).count())[1] for k in (3, 5)]) == [3, 5]
    with pytest.raises(ZeroDivisionError):
        storage.together(spark, [lambda: 1, lambda: 1 // 0])

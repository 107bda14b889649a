import pytest
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators import encode, inline, update
from ordtree.sources.markup import shred_page
from ordtree.sources.versioned import VersionedStore
from tests.helpers import M1, make_store, rows_of

NEW = update.Fragment((((), "/a/b", "new"),))


@pytest.fixture(scope="module")
def m1(spark):
    return make_store(spark, "m1u", rows_of(M1))


def _encoded(raw, encoding, gap=1):
    return encode.encode_global(raw, "sparse", gap) if encoding == "global" else {"local": encode.encode_local, "dewey": encode.encode_dewey}[encoding](raw, gap=gap)


def _shape(rel, encoding):
    glob = encode.convert(rel, "global") if encoding != "global" else rel
    return sorted((r.vec, r.path, r.val) for r in encode.convert(glob, "dewey").select(codecs.dewey_display(F.col("dkey")).alias("vec"), "path", "val").collect())


def test_lossless_but_for_the_label_rank(m1):
    for encoding in encode.ENCODINGS:
        assert encode.is_lossless(_encoded(m1.raw, encoding), m1.raw)
    assert not encode.is_lossless(m1.raw.select("doc", "same_sib", "path", "kind", "val"), m1.raw)
    with pytest.raises(encode.NotLossless):
        encode.with_same_sibling(m1.raw.select("doc", "same_sib", "path"))


def test_label_ranks_cannot_tell_two_trees_apart(spark):
    x = make_store(spark, "m5a", [(0, [1], "elem", "/a", ""), (0, [1, 1], "elem", "/a/b", ""), (0, [1, 2], "elem", "/a/c", "")])
    y = make_store(spark, "m5b", [(0, [1], "elem", "/a", ""), (0, [1, 1], "elem", "/a/c", ""), (0, [1, 2], "elem", "/a/b", "")])
    ranks = lambda s: sorted((r.path, r.same_sib) for r in s.raw.collect())
    assert ranks(x) == ranks(y)


@pytest.mark.parametrize("pre, expected", [(2, {"global": 3, "local": 2, "dewey": 3}), (3, {"global": 5, "local": 1, "dewey": 2})])
def test_renumbered_rows(m1, pre, expected):
    for encoding, n in expected.items():
        rel, stats = update.insert_after(_encoded(m1.raw, encoding), update.target_of(m1.raw, encoding, f"pre = {pre}"), NEW, encoding)
        assert (stats.renumbered, stats.conflict) == (n, True), encoding
        rel, stats = update.insert_after(_encoded(m1.raw, encoding, 4), update.target_of(m1.raw, encoding, f"pre = {pre}", 4), NEW, encoding, gap=4)
        assert (stats.renumbered, stats.conflict) == (0, False), encoding


def test_strategies_and_policies_give_one_tree(m1):
    shapes = set()
    for encoding in encode.ENCODINGS:
        for strategy in ("conservative", "optimistic"):
            for policy in ("all", "minimal"):
                rel, _ = update.insert_after(_encoded(m1.raw, encoding), update.target_of(m1.raw, encoding, "pre = 2"), NEW, encoding, strategy, policy)
                shapes.add(str(_shape(rel, encoding)))
    assert len(shapes) == 1 and "('1.2', '/a/b', 'new')" in shapes.pop()


def test_fragments_exhaust_position_gaps_first(m1):
    big = update.Fragment((((), "/a/b", "new"), ((1,), "/a/b/d", ""), ((2,), "/a/b/e", ""), ((2, 1), "/a/b/e/g", ""), ((3,), "/a/b/d", "")))
    counts = {}
    for encoding in encode.ENCODINGS:
        rel, stats = update.insert_after(_encoded(m1.raw, encoding, 4), update.target_of(m1.raw, encoding, "pre = 2", 4), big, encoding, policy="minimal", gap=4)
        counts[encoding] = stats.renumbered
        assert [v for v, p, x in _shape(rel, encoding) if x == "new"] == ["1.2"] and len(_shape(rel, encoding)) == 13
    assert counts["global"] > 0 and counts["local"] == counts["dewey"] == 0


def test_several_targets(spark):
    rows = rows_of(M1, 0) + rows_of(M1, 1)
    s = make_store(spark, "m1m", rows)
    for encoding in encode.ENCODINGS:
        rel, stats = update.insert_after(_encoded(s.raw, encoding), update.target_of(s.raw, encoding, "path = '/a/b'"), NEW, encoding)
        assert sorted(v for v, p, x in _shape(rel, encoding) if x == "new") == ["1.2", "1.2", "1.5", "1.5"], encoding


def test_refusals(m1):
    rel = _encoded(m1.raw, "global")
    with pytest.raises(ValueError):
        update.insert_after(rel, update.target_of(m1.raw, "global", "pre = 1"), NEW, "global")
    with pytest.raises(update.UnsupportedStrategy):
        update.insert_after(rel, update.target_of(m1.raw, "global", "pre = 2"), update.Fragment((((), "/a/b", ""), ((1,), "/a/b/d", ""))), "global", "optimistic", gap=4)


def test_delete_renumbers_nothing(m1):
    for encoding in encode.ENCODINGS:
        rel, stats = update.delete_subtrees(_encoded(m1.raw, encoding), update.target_of(m1.raw, encoding, "pre = 2"), encoding)
        assert stats.renumbered == 0 and len(_shape(rel, encoding)) == 4 and stats.same_sib_refreshed == 1


def test_real_numbers_offer_no_more_room():
    assert encode.bisection_capacity("real") == 52 and encode.bisection_capacity("integer", 1 << 20) == 20


def test_versioned_store(spark, m1, tmp_path):
    v = VersionedStore(spark, f"file://{tmp_path}/nodes", buckets=4)
    df = m1.raw.select("doc", "pre", "path")
    assert v.publish(df)["version"] == 1 and v.read().count() == 8
    touched = v.touched_by(df)
    assert v.publish(df.where("pre < 5"), touched)["version"] == 2
    assert v.read().count() == 4 and v.read(1).count() == 8


def test_schema(m1):
    schema = inline.infer_schema(m1)
    assert "/a/c" in schema.inlined or schema.relations
    dtd = inline.parse_dtd("<!ELEMENT play (title, act*)><!ELEMENT act (title, scene+)><!ELEMENT scene (#PCDATA)><!ELEMENT title (#PCDATA)>", "play")
    assert dtd.inlined == ["/play/act/title", "/play/title"] and dtd.relations == ["/play", "/play/act", "/play/act/scene"] and not dtd.is_recursive
    assert inline.parse_dtd("<!ELEMENT s (s*, l?)><!ELEMENT l (#PCDATA)>", "s", 4).is_recursive
    with pytest.raises(inline.SchemaError):
        inline.parse_dtd("<!ELEMENT a (b)>", "z")
    with pytest.raises(inline.SchemaError):
        inline.parse_dtd("<!ELEMENT s (s*, l?)><!ELEMENT l (#PCDATA)>", "s")
    deep = "".join(f"<!ELEMENT e{i} (e{i + 1})>" for i in range(30)) + "<!ELEMENT e30 (#PCDATA)>"
    assert max(p.count("/") for p in inline.parse_dtd(deep, "e0").elements) == 31
    # What the tree repeats or moves stays a relation, whatever a document type says.
    loose = inline.parse_dtd("<!ELEMENT a (b, c)><!ELEMENT b (d, e)><!ELEMENT e (g)><!ELEMENT c (#PCDATA)><!ELEMENT d (#PCDATA)><!ELEMENT g (#PCDATA)>", "a")
    assert "/a/c" in loose.relations + loose.inlined and "/a/c" in inline.fitted(loose, m1).relations and "/a/b/f" in inline.fitted(loose, m1).elements


def test_node_ids_are_one_to_one(spark):
    edge = [0, 1, 2, (1 << 31) - 1, 1 << 31, (1 << 32) + 5, (1 << 40) + 3, (1 << 61) + 7]
    got = [r.x for r in spark.createDataFrame([(e,) for e in edge], "p long").select(encode.node_id(F.col("p")).alias("x")).collect()]
    assert got[0] == 0 and len(set(got)) == len(got) and min(got[1:]) > 0
    many = spark.range(1, 200_001).select(encode.node_id(F.col("id")).alias("x"))
    assert many.distinct().count() == 200_000


def test_trees_deeper_than_sixty_four_levels(spark):
    rows = [(0, [1] * k, "elem", "/a" * k, "") for k in range(1, 68)]
    raw = spark.createDataFrame([(0, k, [1] * k, "/a" * k) for k in range(1, 68)], "doc long, pre long, vec array<int>, path string")
    local = raw.select("doc", F.col("pre").alias("nid"), (F.col("pre") - 1).alias("parent_nid"), F.lit(1).alias("sib"), "path", F.lit("elem").alias("kind"), F.lit("").alias("val"), F.lit(1).alias("same_sib"))
    assert max(len(r.vec) for r in encode._local_vectors(local).collect()) == len(rows)


def test_markup_traps():
    rows = shred_page('<!DOCTYPE html><html lang="fr"><!-- c --><body><script>var t="</p>";</script><p>é &amp; <b>x<p>two<br>three</body')
    paths = [(r[2], r[3]) for r in rows]
    assert ("/html/@lang", "fr") in paths and ("/html/body/script", 'var t="</p>";') in paths
    assert [p for p, _ in paths if p == "/html/body/p"] == ["/html/body/p"] * 2 and "/html/body/p/br" in dict(paths)
    at = {r[2]: r[4] for r in rows if r[1] == "elem"}
    text = '<!DOCTYPE html><html lang="fr"><!-- c --><body><script>var t="</p>";</script><p>é &amp; <b>x<p>two<br>three</body'.encode()
    assert text[at["/html/body/p/b"] :].startswith(b"<b>") and text[at["/html/body/p/br"] :].startswith(b"<br>")
    assert shred_page(None) == [] and shred_page("") == []


def test_inlined_inserts(spark, m1):
    schema = inline.infer_schema(m1)
    with pytest.raises(update.UnsupportedStrategy):
        update.insert_inlined(m1, schema, "dewey", "pre = 2", NEW, "optimistic")
    changed, relations, stats = update.insert_inlined(m1, schema, "dewey", "pre = 2", NEW)
    assert changed.raw.count() == 9 and relations["/a/b"].count() == 3 and stats.renumbered == 3


def test_values_can_be_replaced(m1):
    for encoding in encode.ENCODINGS:
        rel = update.set_value(_encoded(m1.raw, encoding), update.target_of(m1.raw, encoding, "path = '/a/c'"), encoding, F.lit("here"))
        assert [r.path for r in rel.where("val = 'here'").collect()] == ["/a/c"] and rel.count() == 8


def test_tagging_round_trip(spark, m1):
    import xml.etree.ElementTree as ET

    from ordtree.operators.tagging import markup_of

    ((_, text),) = markup_of(m1.raw).collect()
    found = [e.tag for e in ET.fromstring(text).iter()]
    assert found == ["a", "b", "d", "e", "g", "c", "b", "f"] and ET.fromstring(text).find("b/e/g").text == "x4"


def test_parsing_and_searching_are_timed_apart(spark, m1):
    from ordtree.baselines import dom

    got = dom.parse_and_evaluate(m1.raw, "/a/b/@v")
    assert got["parse"] > 0 and got["evaluate"] >= 0


def test_measures_of_time(spark, m1):
    from ordtree import measures
    from ordtree.plans.views import view

    v = view(m1, "edge", "global")
    assert measures.order_overhead(v, "/a/b/e", 2)["ratio"] > 0
    got = measures.tuning(v, "/a/b", 2)
    assert got["untuned"] > 0 and got["chosen"] == "sweep"
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    assert measures.degradation(spark, lambda: m1.raw.count())["ratio"] > 0
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == before


def test_outer_union_is_one_sorted_stream(m1):
    from ordtree.operators.tagging import sorted_outer_union

    schema = inline.infer_schema(m1)
    parts = [df.withColumn("path", F.lit(p)) for p, df in inline.shred_inline(m1, schema, "dewey").items()]
    keys = [bytes(r.dkey) for r in sorted_outer_union(parts, ["doc", "dkey"]).collect()]
    assert keys == sorted(keys) and len(keys) == sum(p.count() for p in parts)


def test_node_tables(spark, m1, tmp_path):
    from ordtree.sources.readers import read_markup_files, read_markup_records, write_bucketed, write_nodes

    write_nodes(m1.edge("global"), f"file://{tmp_path}/nodes", ["doc", "pos"], 4)
    assert spark.read.parquet(f"file://{tmp_path}/nodes").count() == 8
    write_bucketed(m1.edge("global"), "bucketed_nodes", ["pos"], 4)
    from ordtree.measures import plan_profile

    t = spark.table("bucketed_nodes")
    assert t.count() == 8 and plan_profile(t.groupBy("doc").count())["exchanges"] == 0
    spark.sql("DROP TABLE bucketed_nodes")
    records = "".join(f"<doc n='{i}'><p>x{i}</p><p>é</p></doc>\n" for i in range(500))
    (tmp_path / "all.xml").write_text(f"<all>{records}</all>")
    spark.conf.set("spark.sql.files.maxPartitionBytes", "4096")
    try:
        rows = read_markup_records(spark, f"file://{tmp_path}/all.xml", "doc")
        assert rows.rdd.getNumPartitions() > 2 and rows.where("path = '/doc/p'").count() == 1000
        first = rows.where("path = '/doc/@n'").orderBy("doc").collect()
        assert [r.val for r in first] == [str(i) for i in range(500)]
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
    (tmp_path / "p.html").write_text("<html><p>x<p>y</html>")
    assert read_markup_files(spark, f"file://{tmp_path}/p.html").where("path = '/html/p'").count() == 2

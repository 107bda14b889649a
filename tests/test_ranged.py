import pytest
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators import encode, update
from ordtree.operators.storage import fresh_path
from ordtree.sources import ranged
from tests.helpers import M1, make_store, rows_of

BIG = [(d, [1] + v, "elem", p, "") for d in range(3) for v, p in [([], "/r"), *(([i], "/r/x") for i in range(1, 41)), *(([i, j], "/r/x/y") for i in range(1, 41) for j in range(1, 6))]]


@pytest.fixture(scope="module")
def big(spark):
    return make_store(spark, "big", BIG)


def _encoded(raw, encoding, gap):
    return encode.encode_global(raw, "sparse", gap) if encoding == "global" else {"local": encode.encode_local, "dewey": encode.encode_dewey}[encoding](raw, gap=gap)


def _shape(rel, encoding):
    rel = rel.drop("range").withColumn("same_sib", F.lit(1))
    glob = encode.convert(rel, "global") if encoding != "global" else rel
    return sorted((r.doc, r.vec, r.path, r.val) for r in encode.convert(glob, "dewey").select("doc", codecs.dewey_display(F.col("dkey")).alias("vec"), "path", "val").collect())


def test_keys_are_written_alike(spark):
    vecs = [[1], [127, 128], [2047, 2048, 65535], [65536, (1 << 21) - 1, 1 << 21], [(1 << 26) - 1, 1 << 26, (1 << 31) - 1]]
    df = spark.createDataFrame([(v,) for v in vecs], "vec array<int>").select("vec", codecs.utf8_encode(F.col("vec")).alias("k"))
    for r in df.collect():
        assert ranged.encode(r.vec) == bytes(r.k) and ranged.decode(bytes(r.k)) == r.vec


@pytest.mark.parametrize("encoding", encode.ENCODINGS)
def test_an_insert_rewrites_only_what_it_touches(spark, big, encoding):
    frag = update.Fragment((((), "/r/x", "new"),))
    for gap, strategy in ((1, "conservative"), (4, "conservative"), (1, "optimistic"), (4, "optimistic")):
        rel = ranged.RangedRelation.create(_encoded(big.raw, encoding, gap), fresh_path(spark, "ranged"), encoding, gap, rows=40)
        assert len(rel.manifest()[1]) > 8
        (target,) = [t for t in ranged.targets(big, "/r/x[30]", encoding, gap) if t.doc == 1]
        stats = rel.insert_after(target, frag, strategy)
        moved = {"global": 60, "local": 10, "dewey": 60}[encoding] if gap == 1 else 0
        assert (stats.conflict, stats.renumbered) == (gap == 1, moved), (encoding, gap, strategy)
        most = {"global": 5, "local": 2, "dewey": 4}[encoding] if gap == 1 else 1
        assert stats.ranges_rewritten <= most and stats.ranges_rewritten < len(rel.manifest()[1]) / 2
        again = ranged.RangedRelation(spark, rel.root, encoding, gap)
        rows = again.read()
        assert rows.count() == len(BIG) + 1 and sum(r.rows for r in again.manifest()[1]) == len(BIG) + 1
        shape = _shape(rows, encoding)
        assert [v for d, v, p, x in shape if x == "new"] == ["1.31"] and len({(d, v) for d, v, _, _ in shape}) == len(shape)
        assert ("1.41.5" in {v for d, v, _, _ in shape if d == 1}) and ("1.41" not in {v for d, v, _, _ in shape if d == 0})


@pytest.mark.parametrize("encoding", encode.ENCODINGS)
def test_several_inserts_and_a_delete(spark, encoding):
    """The same changes through ranges and through whole relations give one tree."""
    s = make_store(spark, "m1r", rows_of(M1, 0) + rows_of(M1, 1))
    frag = update.Fragment((((), "/a/b", "new"), ((1,), "/a/b/d", "in")))
    rel = ranged.RangedRelation.create(_encoded(s.raw, encoding, 1), fresh_path(spark, "ranged"), encoding, 1, rows=3)
    assert len(rel.insert_all(ranged.targets(s, "/a/b", encoding), frag)) == 4
    whole, _ = update.insert_after(_encoded(s.raw, encoding, 1), update.target_of(s.raw, encoding, "path = '/a/b'"), frag, encoding)
    assert _shape(rel.read(), encoding) == _shape(whole, encoding)
    gone = rel.read().where("val = 'new' AND doc = 1").collect()
    rel.delete_subtree(max((ranged.Target.of(r, encoding) for r in gone), key=lambda t: t.id))
    assert rel.read().count() == whole.count() - 2
    nested = ranged.RangedRelation.create(_encoded(s.raw, encoding, 1), fresh_path(spark, "ranged"), encoding, 1, rows=5)
    nested.insert_all(ranged.targets(s, "/a/b | //e", encoding), frag)
    assert [v for d, v, p, x in _shape(nested.read(), encoding) if x == "new"] == ["1.1.3", "1.2", "1.5"] * 2
    with pytest.raises(ValueError):
        rel.insert_after(ranged.targets(s, "/a", encoding)[0], frag)

import random

import pytest
from pyspark.sql import functions as F

from ordtree.functions import codecs

EDGES = [1, 2, 127, 128, 129, 2047, 2048, 65535, 65536, (1 << 21) - 1, 1 << 21, (1 << 26) - 1, 1 << 26, (1 << 31) - 1]


def _vectors():
    random.seed(5)
    return [[x] for x in EDGES] + [[1, x] for x in EDGES] + [[random.choice(EDGES + [random.randint(1, 300)]) for _ in range(random.randint(1, 6))] for _ in range(400)]


@pytest.fixture(scope="module")
def coded(spark):
    df = spark.createDataFrame([(i, v) for i, v in enumerate(_vectors())], "i int, vec array<int>")
    key = codecs.utf8_encode(F.col("vec"))
    return df.select("i", "vec", key.alias("k"), codecs.utf8_decode(key).alias("back"), codecs.dewey_prefix(key).alias("up"), codecs.dewey_upper(key).alias("top"), codecs.dewey_wrong_upper(key).alias("wrong"), codecs.dewey_depth(key).alias("depth"), codecs.dewey_last(key).alias("last"), codecs.dewey_display(key).alias("shown"), codecs.dewey_prefixes(key).alias("ups"), codecs.padded(F.col("vec"), 10).alias("padded"), codecs.dotted(F.col("vec")).alias("dotted"), codecs.dewey_prefix_udf()(key).alias("udf_up")).collect()


def _bytes(x: int) -> bytes:
    for top, lead, width in codecs.FORMS:
        if x <= top:
            out = [0x80 | x >> 6 * k & 0x3F for k in range(width - 1)][::-1]
            return bytes([lead | x >> 6 * (width - 1), *out])
    raise ValueError(x)


def test_bytes_and_round_trip(coded):
    for r in coded:
        assert bytes(r.k) == b"".join(map(_bytes, r.vec)) and b"\xff" not in r.k
        assert r.back == r.vec and r.depth == len(r.vec) and r.last == r.vec[-1] and r.shown == ".".join(map(str, r.vec))


def test_prefixes_agree(coded):
    for r in coded:
        assert bytes(r.up) == bytes(r.udf_up) == b"".join(map(_bytes, r.vec[:-1]))
        assert [bytes(u) for u in r.ups] == [b"".join(map(_bytes, r.vec[:k])) for k in range(1, len(r.vec))]


def test_orders(coded):
    want = [r.i for r in sorted(coded, key=lambda r: (r.vec, r.i))]
    assert [r.i for r in sorted(coded, key=lambda r: (bytes(r.k), r.i))] == want
    assert [r.i for r in sorted(coded, key=lambda r: (r.padded, r.i))] == want
    assert [r.i for r in sorted(coded, key=lambda r: (r.dotted, r.i))] != want


def test_upper_bound_is_tight_and_the_wrong_one_is_not(coded):
    wrong = 0
    for a in coded[:120]:
        for b in coded:
            inside = b.vec[: len(a.vec)] == a.vec and b.vec != a.vec
            assert (bytes(a.k) < bytes(b.k) <= bytes(a.top)) == inside
            wrong += (bytes(a.k) < bytes(b.k) <= bytes(a.wrong)) != inside
    assert wrong

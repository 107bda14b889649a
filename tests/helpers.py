"""Small trees written by hand, and how to make stores of them."""

from __future__ import annotations

from ordtree.baselines.dom import Document
from ordtree.store import TreeStore

# a( b( d, e(g) ), c, b( f ) )
M1 = [((1,), "/a"), ((1, 1), "/a/b"), ((1, 1, 1), "/a/b/d"), ((1, 1, 2), "/a/b/e"), ((1, 1, 2, 1), "/a/b/e/g"), ((1, 2), "/a/c"), ((1, 3), "/a/b"), ((1, 3, 1), "/a/b/f")]
# s( s( l ), l )
M2 = [((1,), "/s"), ((1, 1), "/s/s"), ((1, 1, 1), "/s/s/l"), ((1, 2), "/s/l")]

NODES = "doc long, vec array<int>, kind string, path string, val string"


def rows_of(tree, doc=0):
    return [(doc, list(v), "elem", p, f"x{len(v)}" if p.endswith(("g", "f", "l")) else "") for v, p in tree]


def make_store(spark, name, rows) -> TreeStore:
    return TreeStore.of(spark, name, spark.createDataFrame(rows, NODES))


def document(rows, doc=0) -> Document:
    return Document([(r[1], r[2], r[3].rsplit("/", 1)[1], r[4]) for r in rows if r[0] == doc])


def selected(df) -> list[tuple[int, str]]:
    return sorted((r.doc, r.vec) for r in df.collect())


def walked(rows, path) -> list[tuple[int, str]]:
    docs = sorted({r[0] for r in rows})
    return sorted((d, ".".join(map(str, n.vec))) for d in docs for n in document(rows, d).select(path))

"""The experiments' path queries over each tree, with DuckDB texts computed from natural keys only."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.operators.encode import ENCODINGS
from ordtree.operators.storage import together
from ordtree.plans.translate import Options, translate
from ordtree.plans.views import view
from ordtree.store import store

# DuckDB: all nodes of a tree as (doc, v, path, val), v the vector as a list.
_STAGE = """
t AS (SELECT conv_id // 25 AS p, conv_id // 5 % 5 + 1 AS a, conv_id % 5 + 1 AS s, turn + 1 AS t, role, coalesce(text, '') AS text FROM conversations),
ln AS (SELECT p, a, s, t, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM t),
n AS MATERIALIZED (
  SELECT DISTINCT p AS doc, [1] AS v, '/play' AS path, '' AS val FROM t
  UNION ALL SELECT DISTINCT p, [1, 1], '/play/title', 'play ' || p FROM t
  UNION ALL SELECT DISTINCT p, [1, a + 1], '/play/act', '' FROM t
  UNION ALL SELECT DISTINCT p, [1, a + 1, 1], '/play/act/title', 'act ' || a FROM t
  UNION ALL SELECT DISTINCT p, [1, a + 1, s + 1], '/play/act/scene', '' FROM t
  UNION ALL SELECT DISTINCT p, [1, a + 1, s + 1, 1], '/play/act/scene/title', 'scene ' || s FROM t
  UNION ALL SELECT p, [1, a + 1, s + 1, t + 1], '/play/act/scene/speech', '' FROM t
  UNION ALL SELECT p, [1, a + 1, s + 1, t + 1, 1], '/play/act/scene/speech/speaker', coalesce(role, '') FROM t
  UNION ALL SELECT p, [1, a + 1, s + 1, t + 1, i + 1], '/play/act/scene/speech/line', line FROM ln)"""

_TRADE = """
na AS (SELECT *, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) AS n FROM nation),
cu AS (SELECT c.*, n_regionkey AS doc, n, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS c FROM customer c JOIN na ON n_nationkey = c_nationkey),
od AS (SELECT o.*, doc, n, c, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS o FROM orders o JOIN cu ON c_custkey = o_custkey),
it AS (SELECT l.*, doc, n, c, o, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS i FROM lineitem l JOIN od ON o_orderkey = l_orderkey),
n AS MATERIALIZED (
  SELECT CAST(r_regionkey AS BIGINT) AS doc, [CAST(1 AS BIGINT)] AS v, '/region' AS path, '' AS val FROM region
  UNION ALL SELECT r_regionkey, [1, 1], '/region/name', r_name FROM region
  UNION ALL SELECT n_regionkey, [1, n + 1], '/region/nation', '' FROM na
  UNION ALL SELECT n_regionkey, [1, n + 1, 1], '/region/nation/name', n_name FROM na
  UNION ALL SELECT doc, [1, n + 1, c + 1], '/region/nation/customer', '' FROM cu
  UNION ALL SELECT doc, [1, n + 1, c + 1, u.k], '/region/nation/customer/' || u.f, u.x FROM (SELECT *, unnest([{'k': 1, 'f': 'name', 'x': c_name}, {'k': 2, 'f': 'balance', 'x': CAST(CAST(c_acctbal AS DECIMAL(18,2)) AS VARCHAR)}, {'k': 3, 'f': 'segment', 'x': c_mktsegment}]) AS u FROM cu)
  UNION ALL SELECT doc, [1, n + 1, c + 1, o + 3], '/region/nation/customer/order', '' FROM od
  UNION ALL SELECT doc, [1, n + 1, c + 1, o + 3, u.k], '/region/nation/customer/order/' || u.f, u.x FROM (SELECT *, unnest([{'k': 1, 'f': 'status', 'x': o_orderstatus}, {'k': 2, 'f': 'date', 'x': strftime(o_orderdate, '%Y-%m-%d')}, {'k': 3, 'f': 'total', 'x': CAST(CAST(o_totalprice AS DECIMAL(18,2)) AS VARCHAR)}, {'k': 4, 'f': 'priority', 'x': o_orderpriority}]) AS u FROM od)
  UNION ALL SELECT doc, [1, n + 1, c + 1, o + 3, i + 4], '/region/nation/customer/order/item', '' FROM it
  UNION ALL SELECT doc, [1, n + 1, c + 1, o + 3, i + 4, u.k], '/region/nation/customer/order/item/' || u.f, u.x FROM (SELECT *, unnest([{'k': 1, 'f': 'part', 'x': CAST(l_partkey AS VARCHAR)}, {'k': 2, 'f': 'supplier', 'x': CAST(l_suppkey AS VARCHAR)}, {'k': 3, 'f': 'qty', 'x': CAST(CAST(l_quantity AS INTEGER) AS VARCHAR)}, {'k': 4, 'f': 'price', 'x': CAST(CAST(l_extendedprice AS DECIMAL(18,2)) AS VARCHAR)}, {'k': 5, 'f': 'shipdate', 'x': strftime(l_shipdate, '%Y-%m-%d')}]) AS u FROM it))"""
_TREES = {"stage": _STAGE, "trade": _TRADE}
#: Every ancestor-or-self of a node is the prefix of some length of its vector: ``m`` names them one by one, for equal joins.
_PREFIXED = "m AS (SELECT *, unnest(generate_series(1, len(v))) AS k FROM n)"
STORES = tuple((shred, encoding) for shred in ("edge", "inline") for encoding in ENCODINGS)


@dataclass(frozen=True)
class Workload:
    """A path query; ``where`` is the same selection over the nodes' natural vectors."""

    path: str
    where: str


def _q(**items: tuple[str, str]) -> dict[str, Workload]:
    return {k: Workload(*v) for k, v in items.items()}


_SP, _ORD = "path = '/play/act/scene/speech'", "path = '/region/nation/customer/order'"
_ACT2 = "doc IN (SELECT doc FROM n WHERE path = '/play/act' AND v[2] = 3)"
_NATION2 = "doc IN (SELECT doc FROM n WHERE path = '/region/nation' AND v[2] = 3)"
WORKLOADS: dict[str, dict[str, Workload]] = {
    "stage": _q(
        q1=("/play", "path = '/play'"),
        q2=("/play/act//speech", _SP),
        q3=("/play/act/scene/speech", _SP),
        q4=("/play/act/scene/speech[2]", f"{_SP} AND v[4] = 3"),
        q5=("/play/act/scene/*[2]", "len(v) = 4 AND v[4] = 2"),
        q6=("/play/act/scene/speech[1 TO 3]", f"{_SP} AND v[4] BETWEEN 2 AND 4"),
        q7=("/play/act[2]/following::speech", f"{_SP} AND v[2] > 3 AND {_ACT2}"),
        q8=("/play/act/scene/speech/speaker/following-sibling::line", "path = '/play/act/scene/speech/line'"),
        q8a=("/play/act/scene/speech/speaker/following-sibling::line[2]", "path = '/play/act/scene/speech/line' AND v[5] = 3"),
        q8b=("/play/act[2]/scene/speech/speaker/following-sibling::line", "path = '/play/act/scene/speech/line' AND v[2] = 3"),
        q9=("//act/scene/speech BEFORE /play/act[2]", f"{_SP} AND v[2] < 3 AND {_ACT2}"),
    ),
    "trade": _q(
        q1=("/region", "path = '/region'"),
        q2=("/region/nation//order", _ORD),
        q3=("/region/nation/customer/order", _ORD),
        q4=("/region/nation/customer/order[2]", f"{_ORD} AND v[4] = 5"),
        q5=("/region/nation/customer/*[2]", "len(v) = 4 AND v[4] = 2"),
        q6=("/region/nation/customer/order[1 TO 3]", f"{_ORD} AND v[4] BETWEEN 4 AND 6"),
        q7=("/region/nation[2]/following::order", f"{_ORD} AND v[2] > 3 AND {_NATION2}"),
        q8=("/region/nation/customer/order/priority/following-sibling::item", "path = '/region/nation/customer/order/item'"),
        q9=("//nation/customer/order BEFORE /region/nation[2]", f"{_ORD} AND v[2] < 3 AND {_NATION2}"),
    ),
}
#: Mirrors and predicates beyond the nine queries, on the stage tree.
MIRRORS = _q(
    preceding=("/play/act[2]/preceding::speech", f"{_SP} AND v[2] < 3 AND {_ACT2}"),
    preceding_sibling=("/play/act/scene/speech/line[2]/preceding-sibling::line", "path = '/play/act/scene/speech/line' AND v[5] = 2 AND [doc, v[2], v[3], v[4]] IN (SELECT [doc, v[2], v[3], v[4]] FROM n WHERE path = '/play/act/scene/speech/line' AND v[5] = 3)"),
    after=("//act/scene/speech AFTER /play/act[2]", f"{_SP} AND v[2] > 3 AND {_ACT2}"),
    ancestor=("/play/act/scene/speech[3]/ancestor::act", "path = '/play/act' AND [doc, v[2]] IN (SELECT [doc, v[2]] FROM n WHERE path = '/play/act/scene/speech' AND v[4] = 4)"),
    ancestor_or_self=("/play/act[2]/ancestor-or-self::*", f"{_ACT2} AND (path = '/play' OR path = '/play/act' AND v[2] = 3)"),
    last=("/play/act/scene/speech[last()]", f"{_SP} AND v[4] = (SELECT max(m.v[4]) FROM n m WHERE m.path = '/play/act/scene/speech' AND m.doc = n.doc AND m.v[2] = n.v[2] AND m.v[3] = n.v[3])"),
    position=("/play/act/scene/speech[position() > 2]", f"{_SP} AND v[4] > 3"),
    again=("/play/act/scene/speech[position() > 2][1]", f"{_SP} AND v[4] = 4"),
    exists=("/play/act/scene/speech[line[contains(., 'qq')] or speaker = 'system']", f"{_SP} AND [doc, v[2], v[3], v[4]] IN (SELECT [doc, v[2], v[3], v[4]] FROM n WHERE path = '/play/act/scene/speech/speaker' AND val = 'system' OR path = '/play/act/scene/speech/line' AND contains(val, 'qq'))"),
    negated=("/play/act/scene/speech[not(speaker = 'user')]", f"{_SP} AND [doc, v[2], v[3], v[4]] NOT IN (SELECT [doc, v[2], v[3], v[4]] FROM n WHERE path = '/play/act/scene/speech/speaker' AND val = 'user')"),
    parent=("/play/act/scene/speech[3]/..", "path = '/play/act/scene' AND [doc, v[2], v[3]] IN (SELECT [doc, v[2], v[3]] FROM n WHERE path = '/play/act/scene/speech' AND v[4] = 4)"),
    union=("/play/act/title | /play/act/scene/title", "path IN ('/play/act/title', '/play/act/scene/title')"),
    descendants=("/play/act[2]//line", "path = '/play/act/scene/speech/line' AND v[2] = 3"),
    following_each=("/play/act/following::speech[1]", f"{_SP} AND v[3] = 2 AND v[4] = 2 AND v[2] > 2"),
    self_speech=("/play/act/scene/*/self::speech", _SP),
)


def oracle(tree: str, where: str, mode: str = "select") -> str:
    """DuckDB text for a selection: rows, rows with their place, or subtrees with their context."""
    base = _TREES[tree]
    vec = lambda c: f"array_to_string({c}, '.')"
    if mode == "select":
        return f"WITH {base} SELECT CAST(doc AS BIGINT) AS doc, {vec('v')} AS vec, path, val FROM n WHERE {where}"
    if mode == "ordered":
        return f"WITH {base} SELECT CAST(doc AS BIGINT) AS doc, {vec('v')} AS vec, path, val, row_number() OVER (ORDER BY doc, v) AS ord FROM n WHERE {where}"
    return f"""WITH {base}, {_PREFIXED}, x AS (SELECT doc AS xdoc, v AS xv FROM n WHERE {where})
SELECT CAST(doc AS BIGINT) AS doc, {vec('xv')} AS ctx_vec, {vec('v')} AS vec, path, val, row_number() OVER (ORDER BY doc, xv, v) AS ord
FROM m JOIN x ON doc = xdoc AND v[1:k] = xv"""


def on_stores(make: Callable[[str, str], DataFrame], stores=STORES, spark: SparkSession | None = None) -> DataFrame:
    """One table of a query's results on each store, with the store's name beside each row; with ``spark`` the stores are asked side by side."""
    calls = [lambda s=s, e=e: make(s, e).withColumn("shred", F.lit(s)).withColumn("encoding", F.lit(e)) for s, e in stores]
    return reduce(DataFrame.unionByName, together(spark, calls) if spark else [call() for call in calls])


def prepared(spark: SparkSession, sf_dir: str, tree: str) -> SparkSession:
    """The session, once the tree has its six stores, each written once."""
    built = store(spark, sf_dir, tree)
    # What the inlined stores share is written with the first of them.
    for stores in ([("inline", ENCODINGS[0]), *(("edge", e) for e in ENCODINGS)], [("inline", e) for e in ENCODINGS[1:]]):
        together(spark, [lambda s=s, e=e: view(built, s, e) for s, e in stores])
    return spark


def stores_sql(text: str, stores=STORES) -> str:
    """The same rows expected of every store."""
    names = ", ".join(f"('{s}', '{e}')" for s, e in stores)
    return f"SELECT r.*, st.shred, st.encoding FROM ({text}) AS r, (VALUES {names}) AS st(shred, encoding)"


def run(spark: SparkSession, sf_dir: str, tree: str, path: str, shred: str, encoding: str, mode: str = "select", options: Options | None = None) -> DataFrame:
    return translate(path, view(store(spark, sf_dir, tree), shred, encoding), mode, options)


def registered() -> tuple[dict[str, Callable], dict[str, str]]:
    """Every workload and mode, each on all six stores, with its DuckDB text."""
    found: dict[str, Callable] = {}
    texts: dict[str, str] = {}

    def put(name, tree, w, mode):
        found[name] = lambda spark, sf_dir: on_stores(lambda s, e: run(spark, sf_dir, tree, w.path, s, e, mode), spark=prepared(spark, sf_dir, tree))
        texts[name] = stores_sql(oracle(tree, w.where, mode))

    for q, w in WORKLOADS["stage"].items():
        for mode in ("select", "ordered", "reconstruct"):
            put(f"stage_{q}_{mode}", "stage", w, mode)
    for q, w in WORKLOADS["trade"].items():
        put(f"trade_{q}_ordered", "trade", w, "ordered")
    put("trade_q4_reconstruct", "trade", WORKLOADS["trade"]["q4"], "reconstruct")
    for q, w in MIRRORS.items():
        put(f"axis_{q}", "stage", w, "select")
    return found, texts

"""Queries of single methods: codecs, encodings, closures, containment, positions, rewrites, updates, measures, baselines, streams."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ordtree import measures
from ordtree.baselines import dom, names
from ordtree.functions import codecs
from ordtree.operators import closure, encode, inline, update
from ordtree.operators.ranking import with_positions
from ordtree.operators.storage import fresh_path, stored
from ordtree.plans.sqltext import statement
from ordtree.plans.translate import Options, Translator, first_k, translate
from ordtree.plans.views import view
from ordtree.sources import ranged
from ordtree.sources.trees import log_nodes
from ordtree.store import TreeStore, store
from ordtree.workloads import _PREFIXED, _TREES, MIRRORS, WORKLOADS, on_stores, oracle, stores_sql

STAGE = _TREES["stage"]
_SPEECH2 = "path = '/play/act/scene/speech' AND v[4] = 3"
_VEC = "array_to_string({}, '.')"


def _stage(spark, sf_dir) -> TreeStore:
    return store(spark, sf_dir, "stage")


# Codecs. Vectors over event ids cross the one, two and three byte forms.


def codec_encode(spark, sf_dir):
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", (F.col("event_id") + 1).cast("int").alias("x"))
    key = codecs.utf8_encode(F.array(F.lit(1), "x"))
    return e.select("event_id", F.hex(key).alias("key_hex"), F.hex(codecs.dewey_prefix(key)).alias("prefix_hex"), F.hex(codecs.dewey_upper(key)).alias("upper_hex"), codecs.dewey_depth(key).cast("int").alias("depth"), codecs.dewey_last(key).cast("int").alias("last"), codecs.dewey_display(key).alias("shown"))


CODEC_SQL = "SELECT event_id, '01' || hex(encode(chr(CAST(event_id + 1 AS INTEGER)))) AS key_hex, '01' AS prefix_hex, '01' || hex(encode(chr(CAST(event_id + 1 AS INTEGER)))) || 'FF' AS upper_hex, 2 AS depth, CAST(event_id + 1 AS INTEGER) AS last, '1.' || (event_id + 1) AS shown FROM events"


def codec_order(codec: str):
    def run(spark, sf_dir):
        e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.array((F.col("event_id") % 300 + 1).cast("int"), (F.col("event_id") + 1).cast("int")).alias("vec"))
        key = {"utf8": codecs.utf8_encode(F.col("vec")), "padded": codecs.padded(F.col("vec"), 10), "array": F.col("vec"), "dotted": codecs.dotted(F.col("vec"))}[codec]
        ranked = with_positions(e.withColumn("k", key), [F.col("k").asc()], "place")
        if codec != "dotted":
            return ranked.select("event_id", "place")
        right = with_positions(ranked, [F.col("vec").asc()], "want")
        return right.where("want <> place").select("event_id", "want", "place")

    return run


ORDER_SQL = "SELECT event_id, row_number() OVER (ORDER BY event_id % 300, event_id) AS place FROM events"
DOTTED_SQL = "SELECT * FROM (SELECT event_id, row_number() OVER (ORDER BY event_id % 300, event_id) AS want, row_number() OVER (ORDER BY encode((event_id % 300 + 1) || '.' || (event_id + 1))) AS place FROM events) WHERE want <> place"


def codec_prefix(kind: str):
    def run(spark, sf_dir):
        s = _stage(spark, sf_dir)
        edge = s.edge("dewey", with_parent=True)
        up = {"native": codecs.dewey_prefix(F.col("dkey")), "udf": codecs.dewey_prefix_udf()(F.col("dkey")), "stored": F.col("parent_dkey")}[kind]
        return edge.where(codecs.dewey_depth(F.col("dkey")) > 1).select("doc", codecs.dewey_display(F.col("dkey")).alias("vec"), codecs.dewey_display(up).alias("parent_vec"))

    return run


PREFIX_SQL = f"WITH {STAGE} SELECT CAST(doc AS BIGINT) AS doc, {_VEC.format('v')} AS vec, {_VEC.format('v[1:len(v) - 1]')} AS parent_vec FROM n WHERE len(v) > 1"


# Encodings.


def lossless(spark, sf_dir):
    s = _stage(spark, sf_dir)
    raw = s.raw
    cases = {
        "global dense": encode.encode_global(raw), "global sparse": encode.encode_global(raw, "sparse", 4), "global real": encode.encode_global(raw, "real"), "global corpus": encode.encode_global(raw, scope="corpus"),
        "local": encode.encode_local(raw), "local sparse": encode.encode_local(raw, 4), "dewey utf8": encode.encode_dewey(raw), "dewey padded": encode.encode_dewey(raw, "padded"), "dewey array": encode.encode_dewey(raw, "array"),
        "same label only": raw.select("doc", "same_sib", "path", "kind", "val"),
    }
    return reduce(DataFrame.unionByName, [encode.misplaced(df, raw).groupBy("doc").agg(F.count("*").alias("nodes"), F.sum(F.col("wrong").cast("int")).alias("wrong")).select(F.lit(k).alias("encoding"), "doc", "nodes", "wrong") for k, df in cases.items()])


LOSSLESS_SQL = f"""WITH {STAGE}, s AS (SELECT *, row_number() OVER (PARTITION BY doc, v[1:len(v) - 1], path ORDER BY v) AS ss, row_number() OVER (PARTITION BY doc ORDER BY v) AS place FROM n),
g AS (SELECT *, rank() OVER (PARTITION BY doc ORDER BY ss, path) AS got FROM s),
b AS (SELECT doc, count(*) AS wrong FROM (SELECT doc, place, path, val FROM g EXCEPT ALL SELECT doc, got, path, val FROM g) GROUP BY doc),
w AS (SELECT g.doc, count(*) AS nodes, coalesce(any_value(wrong), 0) AS wrong FROM g LEFT JOIN b USING (doc) GROUP BY g.doc),
e AS (SELECT unnest(['global dense', 'global sparse', 'global real', 'global corpus', 'local', 'local sparse', 'dewey utf8', 'dewey padded', 'dewey array', 'same label only']) AS encoding)
SELECT encoding, CAST(doc AS BIGINT) AS doc, nodes, CASE WHEN encoding = 'same label only' THEN wrong ELSE 0 END AS wrong FROM w, e"""


def converted(now: str):
    """Every encoding, brought to vectors by way of the others."""

    def run(spark, sf_dir):
        raw = _stage(spark, sf_dir).raw
        e = {"global": encode.encode_global(raw, "sparse", 8), "local": encode.encode_local(raw), "dewey": encode.encode_dewey(raw)}[now]
        dewey = encode.convert(encode.convert(e, "global"), "dewey")
        return dewey.select("doc", codecs.dewey_display(F.col("dkey")).alias("vec"), "path", "val")

    return run


ALL_SQL = oracle("stage", "true")


def bisection(spark, sf_dir):
    return spark.createDataFrame([("real", 1, encode.bisection_capacity("real")), ("integer", 1 << 20, encode.bisection_capacity("integer", 1 << 20)), ("integer", 1 << 52, encode.bisection_capacity("integer", 1 << 52))], "kind string, gap long, inserts int")


BISECTION_SQL = "SELECT * FROM (VALUES ('real', CAST(1 AS BIGINT), 52), ('integer', CAST(1048576 AS BIGINT), 20), ('integer', CAST(4503599627370496 AS BIGINT), 52)) AS t(kind, gap, inserts)"


# Closures over parent links.


def closures(direction: str, strategy: str):
    def run(spark, sf_dir):
        s = _stage(spark, sf_dir)
        v = view(s, "edge", "local")
        ctx = translate_ctx(v, "/play/act/scene/speech[2]" if direction == "up" else "/play/act[2]")
        walk = closure.ancestors_of if direction == "up" else closure.descendants_of
        out = walk(v.links(), ctx, strategy, s.max_depth)
        out = v.canonical(v.canonical(out, "cid", "ctx_vec"), "id", "vec")
        return out.select("doc", "ctx_vec", "vec", F.col("hops").cast("int").alias("hops"))

    return run


def translate_ctx(v, path: str) -> DataFrame:
    t = Translator(v)
    return t.frame(t.select(path))


def _closure_sql(direction: str) -> str:
    where = _SPEECH2 if direction == "up" else "path = '/play/act' AND v[2] = 3"
    # Up: the contexts' own prefixes are their ancestors. Down: the contexts are prefixes of their descendants.
    low, high = (f"SELECT * FROM m WHERE {where}", "SELECT * FROM n") if direction == "up" else ("SELECT * FROM m", f"SELECT * FROM n WHERE {where}")
    ctx, own = ("low", "high") if direction == "up" else ("high", "low")
    return f"WITH {STAGE}, {_PREFIXED}, low AS ({low}), high AS ({high}) SELECT CAST(low.doc AS BIGINT) AS doc, {_VEC.format(ctx + '.v')} AS ctx_vec, {_VEC.format(own + '.v')} AS vec, CAST(len(low.v) - low.k AS INTEGER) AS hops FROM low JOIN high ON low.doc = high.doc AND low.v[1:low.k] = high.v"


# Containment strategies over one context set.


def contained(encoding: str, strategy: str, path: str = "/play/act[2]", shred: str = "edge"):
    def run(spark, sf_dir):
        v = view(_stage(spark, sf_dir), shred, encoding)
        t = Translator(v)
        df = t.contained(t.select(path), strategy)
        return v.canonical(v.canonical(df), "cid", "ctx_vec").select("doc", "ctx_vec", "vec")

    return run


def _contain_sql(where: str) -> str:
    return f"SELECT doc, ctx_vec, vec FROM ({oracle('stage', where, 'reconstruct')})"


# Rewrites and position strategies: each alternative against the same text.


def with_option(q: str, stores, **options):
    return lambda spark, sf_dir: on_stores(lambda s, e: translate(WORKLOADS["stage"][q].path, view(_stage(spark, sf_dir), s, e), "select", Options(**options)), stores)


def by_statement(path: str, mode: str = "select"):
    """The path as one generated statement over each store."""

    def run(spark, sf_dir):
        def one(shred, encoding):
            v = view(_stage(spark, sf_dir), shred, encoding)
            df = statement(path, v, mode)
            if mode == "reconstruct":
                return v.canonical(v.canonical(df), "cid", "ctx_vec").select("doc", "ctx_vec", "vec")
            return v.path_names(v.canonical(df)).select("doc", "vec", "path", "val")

        return on_stores(one)

    return run


# Updates: one act behind the second act of play 0 (I1), or a scene behind its second scene (I1b).
_TARGETS = {"i1": ("doc = 0 AND path = '/play/act' AND vec[1] = 3", "/play/act"), "i1b": ("doc = 0 AND path = '/play/act/scene' AND vec[1] = 3 AND vec[2] = 3", "/play/act/scene")}


def inserted(spark, sf_dir, target: str, encoding: str, strategy: str, gap: int, policy: str = "all", scope: str = "document", fragment=None):
    s = _stage(spark, sf_dir)
    where, label = _TARGETS[target]
    if encoding == "global":
        rel = encode.encode_global(s.raw, "sparse", gap, scope)
    else:
        rel = {"local": encode.encode_local, "dewey": encode.encode_dewey}[encoding](s.raw, gap=gap)
    frag = fragment or update.Fragment((((), label, "new"),))
    return update.insert_after(stored(rel, "relation"), update.target_of(s.raw, encoding, where, gap, scope), frag, encoding, strategy, policy, scope, gap)


def insert_tree(target: str, encoding: str, strategy: str, gap: int, policy: str = "all"):
    """The tree after the insert, in dense vectors."""

    def run(spark, sf_dir):
        rel, _ = inserted(spark, sf_dir, target, encoding, strategy, gap, policy)
        glob = encode.convert(rel, "global") if encoding != "global" else rel
        return encode.convert(glob, "dewey").select("doc", codecs.dewey_display(F.col("dkey")).alias("vec"), "path", "val")

    return run


_PATHS = {"i1": "/play/act[2]", "i1b": "/play/act[2]/scene[2]"}


def insert_in_ranges(target: str, strategy: str, gap: int):
    """The tree after the insert by path into a relation kept in ranges, under each encoding."""

    def run(spark, sf_dir):
        s = _stage(spark, sf_dir)

        def one(shred, encoding):
            rel = encode.encode_global(s.raw, "sparse", gap) if encoding == "global" else {"local": encode.encode_local, "dewey": encode.encode_dewey}[encoding](s.raw, gap=gap)
            kept = ranged.RangedRelation.create(rel, fresh_path(spark, "ranged"), encoding, gap, rows=400)
            kept.insert_all([t for t in ranged.targets(s, _PATHS[target], encoding, gap) if t.doc == 0], update.Fragment((((), _TARGETS[target][1], "new"),)), strategy)
            rel = kept.read().drop("range").withColumn("same_sib", F.lit(1))
            glob = encode.convert(rel, "global") if encoding != "global" else rel
            return encode.convert(glob, "dewey").select("doc", codecs.dewey_display(F.col("dkey")).alias("vec"), "path", "val")

        return on_stores(one, [("edge", e) for e in encode.ENCODINGS])

    return run


def inserted_inlined(spark, sf_dir):
    """The inlined relations' nodes after an insert, under each encoding."""
    s = _stage(spark, sf_dir)
    changed, _, _ = update.insert_inlined(s, inline.infer_schema(s), "dewey", _TARGETS["i1"][0], update.Fragment((((), "/play/act", "new"),)))
    return on_stores(lambda sh, e: translate("/play | //*", view(changed, sh, e)).distinct(), [("inline", e) for e in encode.ENCODINGS])


def _insert_sql(target: str) -> str:
    k = 2 if target == "i1" else 3
    inside = "v[2] > 3" if target == "i1" else "v[2] = 3 AND len(v) >= 3 AND v[3] > 3"
    moved = f"list_concat(list_concat(v[1:{k - 1}], [v[{k}] + 1]), v[{k + 1}:])"
    vec = "[1, 4]" if target == "i1" else "[1, 3, 4]"
    path = _TARGETS[target][1]
    return f"WITH {STAGE} SELECT CAST(doc AS BIGINT) AS doc, {_VEC.format(f'CASE WHEN doc = 0 AND len(v) >= {k} AND {inside} THEN {moved} ELSE v END')} AS vec, path, val FROM n UNION ALL SELECT 0, {_VEC.format(vec)}, '{path}', 'new' WHERE EXISTS (SELECT 1 FROM n WHERE doc = 0 AND v = {'[1, 3]' if target == 'i1' else '[1, 3, 3]'})"


def insert_stats(spark, sf_dir):
    """What each encoding and strategy has to renumber, with dense numbers and with gaps."""
    rows = []
    for target in ("i1", "i1b"):
        for encoding, scope in (("global", "document"), ("global", "corpus"), ("local", "document"), ("dewey", "document")):
            for strategy in ("conservative", "optimistic"):
                for gap in (1, 4):
                    _, st = inserted(spark, sf_dir, target, encoding, strategy, gap, scope=scope)
                    rows.append((target, gap, encoding, scope, strategy, st.conflict, st.renumbered))
    return spark.createDataFrame(rows, "target string, gap int, encoding string, scope string, strategy string, conflict boolean, renumbered long")


STATS_SQL = f"""WITH {STAGE}, later AS (
  SELECT 'i1' AS target, count(*) FILTER (doc = 0 AND v[2] > 3) AS g, count(*) FILTER (doc = 0 AND v[2] > 3 OR doc > 0) AS c, count(*) FILTER (doc = 0 AND len(v) = 2 AND v[2] > 3) AS l, count(*) FILTER (doc = 0 AND v[2] > 3) AS d FROM n
  UNION ALL SELECT 'i1b', count(*) FILTER (doc = 0 AND (v[2] > 3 OR v[2] = 3 AND v[3] > 3)), count(*) FILTER (doc = 0 AND (v[2] > 3 OR v[2] = 3 AND v[3] > 3) OR doc > 0), count(*) FILTER (doc = 0 AND len(v) = 3 AND v[2] = 3 AND v[3] > 3), count(*) FILTER (doc = 0 AND v[2] = 3 AND v[3] > 3) FROM n),
e AS (SELECT target, unnest([{{'e': 'global', 's': 'document', 'n': g}}, {{'e': 'global', 's': 'corpus', 'n': c}}, {{'e': 'local', 's': 'document', 'n': l}}, {{'e': 'dewey', 's': 'document', 'n': d}}]) AS x FROM later)
SELECT target, g.gap, x.e AS encoding, x.s AS scope, st.strategy, g.gap = 1 AND x.n > 0 AS conflict, CASE WHEN g.gap = 1 THEN x.n ELSE 0 END AS renumbered
FROM e, (VALUES (1), (4)) AS g(gap), (VALUES ('conservative'), ('optimistic')) AS st(strategy)"""


def deleted(encoding: str):
    def run(spark, sf_dir):
        s = _stage(spark, sf_dir)
        rel = {"global": encode.encode_global, "local": encode.encode_local, "dewey": encode.encode_dewey}[encoding](s.raw)
        rel, _ = update.delete_subtrees(stored(rel, "relation"), update.target_of(s.raw, encoding, "path = '/play/act/scene/speech' AND vec[3] = 3"), encoding)
        glob = encode.convert(rel, "global") if encoding != "global" else rel
        return encode.convert(glob, "dewey").select("doc", codecs.dewey_display(F.col("dkey")).alias("vec"), "path", "val")

    return run


DELETE_SQL = f"WITH {STAGE} SELECT CAST(doc AS BIGINT) AS doc, {_VEC.format('CASE WHEN len(v) >= 4 AND v[4] > 3 THEN list_concat(list_concat(v[1:3], [v[4] - 1]), v[5:]) ELSE v END')} AS vec, path, val FROM n WHERE NOT (len(v) >= 4 AND v[4] = 3)"


# Measures.


def storage_rows(spark, sf_dir):
    return measures.storage_report(_stage(spark, sf_dir)).select("shred", "encoding", "stored_rows", "logical_bytes", "index_logical_bytes")


# Widths of the stored columns: ids and positions 8, ranks and path keys 4, keys and values their bytes.
STORAGE_SQL = f"""WITH {STAGE}, r AS (SELECT strlen(val) AS b, list_sum(list_transform(v, lambda x: CASE WHEN x < 128 THEN 1 WHEN x < 2048 THEN 2 ELSE 3 END)) AS d, path LIKE '%/title' OR path LIKE '%/speaker' AS inl FROM n),
e AS (SELECT 'edge' AS shred, count(*) AS rows, sum(b) AS b, sum(d) AS d FROM r UNION ALL SELECT 'inline', count(*) FILTER (NOT inl), sum(b), sum(d) FILTER (NOT inl) FROM r),
w AS (SELECT * FROM (VALUES ('edge', 'global', 40, 0, 44, 0), ('edge', 'local', 36, 0, 56, 0), ('edge', 'dewey', 16, 1, 12, 1), ('inline', 'global', 36, 0, 24, 0), ('inline', 'local', 32, 0, 36, 0), ('inline', 'dewey', 12, 1, 8, 1)) AS t(shred, encoding, f, k, xf, xk))
SELECT shred, encoding, rows AS stored_rows, CAST(rows * f + k * d + b AS BIGINT) AS logical_bytes, CAST(rows * xf + xk * d AS BIGINT) AS index_logical_bytes FROM e JOIN w USING (shred)"""


def profile(spark, sf_dir):
    return measures.query_profile(_stage(spark, sf_dir), {k: w.path for k, w in WORKLOADS["stage"].items()})


def _profile_sql() -> str:
    parts = []
    for k, w in WORKLOADS["stage"].items():
        inner = oracle("stage", w.where, "reconstruct")
        parts.append(f"SELECT '{k}' AS query, (SELECT count(*) FROM ({oracle('stage', w.where)})) AS nodes, count(*) AS edge_tuples, CAST(coalesce(sum(CASE WHEN (path LIKE '%/title' OR path LIKE '%/speaker') AND vec <> ctx_vec THEN 0 ELSE 1 END), 0) AS BIGINT) AS inline_tuples FROM ({inner})")
    return " UNION ALL ".join(parts)


def key_lengths(spark, sf_dir):
    return measures.key_lengths(_stage(spark, sf_dir))


LENGTHS_SQL = f"""WITH {STAGE}, w AS (SELECT max(length(CAST(list_max(v) AS VARCHAR))) AS w FROM n),
s AS (SELECT len(v) AS u, len(v) * w + len(v) - 1 AS p, length({_VEC.format('v')}) AS d, 4 * len(v) AS a FROM n, w),
x AS (SELECT unnest([{{'c': 'utf8', 'n': u}}, {{'c': 'padded', 'n': p}}, {{'c': 'dotted', 'n': d}}, {{'c': 'array', 'n': a}}]) AS x FROM s)
SELECT x.c AS codec, round(avg(x.n), 6) AS mean_bytes, CAST(max(x.n) AS BIGINT) AS max_bytes FROM x GROUP BY x.c"""


def rollup(spark, sf_dir):
    return measures.path_rollup(_stage(spark, sf_dir)).select("kind", "depth", "nodes")


ROLLUP_SQL = f"WITH {STAGE} SELECT coalesce(kind, 'all') AS kind, CAST(coalesce(depth, 0) AS BIGINT) AS depth, count(*) AS nodes FROM (SELECT 'elem' AS kind, len(v) AS depth FROM n) GROUP BY ROLLUP (kind, depth)"


def dictionary(spark, sf_dir):
    return _stage(spark, sf_dir).path_dim.select("path", F.col("n_nodes").cast("long").alias("n_nodes"))


_CARDINAL = {"q2": "stage", "q4": "stage", "q5": "stage", "q7": "stage"}


def cardinality(spark, sf_dir):
    paths = {k: WORKLOADS["stage"][k].path for k in _CARDINAL} | {"nested": "//act | //scene"}
    return measures.cardinality_report(_stage(spark, sf_dir), paths).select("query", "actual", F.round("estimate", 3).alias("estimate"), "strategy")


def _cardinality_sql() -> str:
    cases = {k: (WORKLOADS["stage"][k].where, "sweep") for k in _CARDINAL} | {"nested": ("path IN ('/play/act', '/play/act/scene')", "doc")}
    sizes = f"{STAGE}, {_PREFIXED}, size AS (SELECT p.path, count(*) / count(DISTINCT [p.doc] || p.v) AS mean FROM m JOIN n p ON m.doc = p.doc AND m.v[1:m.k] = p.v GROUP BY p.path)"
    return " UNION ALL ".join(f"(WITH {sizes}, c AS (SELECT * FROM n WHERE {where}) SELECT '{k}' AS query, (SELECT count(*) FROM m JOIN c ON m.doc = c.doc AND m.v[1:m.k] = c.v) AS actual, round((SELECT sum(mean) FROM c JOIN size USING (path)), 3) AS estimate, '{how}' AS strategy)" for k, (where, how) in cases.items())


def offsets_keep_order(spark, sf_dir):
    """Pages whose start-tag offsets order elements unlike their positions: none."""
    s = store(spark, sf_dir, "web")
    glob = encode.encode_global(s.raw, "offset").select("doc", "pos", "path", "same_sib", "parent_pos", "end_pos")
    place = F.row_number().over(Window.partitionBy("doc").orderBy("pos"))
    by_pre = F.row_number().over(Window.partitionBy("doc").orderBy("pre"))
    want = s.raw.where("byte_off IS NOT NULL").select("doc", F.col("byte_off").alias("pos"), by_pre.alias("want"))
    joined = glob.withColumn("place", place).join(want, ["doc", "pos"])
    return joined.agg(F.sum((F.col("place") != F.col("want")).cast("int")).cast("long").alias("misplaced"), F.sum((F.col("end_pos") < F.col("pos")).cast("int")).cast("long").alias("bad_ends"))


def top_k(encoding: str):
    return lambda spark, sf_dir: first_k("/play/act/scene/speech", view(_stage(spark, sf_dir), "edge", encoding), 25)


def scaled(k: int):
    def run(spark, sf_dir):
        s = measures.replicas(_stage(spark, sf_dir), k)
        return translate(WORKLOADS["stage"]["q7"].path, view(s, "edge", "dewey")).groupBy("path").agg(F.count("*").alias("nodes"))

    return run


# Baselines.


def name_baseline(spark, sf_dir):
    return names.name_joins_rows(_stage(spark, sf_dir), ["play", "act", "scene", "speech"])


def dom_query(xpath: str):
    return lambda spark, sf_dir: dom.xpath_values(_stage(spark, sf_dir).raw, xpath)


def _vecs(where: str) -> str:
    return f"SELECT doc, vec FROM ({oracle('stage', where)})"


# The other trees.


def tree_query(tree: str, path: str, columns=("doc", "vec", "path", "val"), mode: str = "select"):
    return lambda spark, sf_dir: on_stores(lambda s, e: translate(path, view(store(spark, sf_dir, tree), s, e), mode).select(*columns))


_LI = "SELECT page_id AS doc, regexp_extract_all(html, '<li><a href=\"([^\"]*)\"', 1)[2] AS val FROM pages WHERE len(regexp_extract_all(html, '<li><a href=\"([^\"]*)\"', 1)) >= 2"
_CORPUS = "SELECT CAST(regexp_extract(source, '([0-9]+)$', 1) AS BIGINT) AS doc, doc_id, row_number() OVER (PARTITION BY source ORDER BY doc_id) AS d, lang, coalesce(text, '') AS text FROM documents"
_WIDE = "SELECT CAST(vec_id // 8 AS BIGINT) AS doc, '1.' || r || '.' || k AS vec, CAST(vec_id * 100 + k AS VARCHAR) AS val FROM (SELECT *, row_number() OVER (PARTITION BY vec_id // 8 ORDER BY vec_id) AS r, unnest(range(1, 41)) AS k FROM embeddings) WHERE {w}"
TREE_QUERIES = {
    "web_li_href": ("web", "/html/body/nav/ul/li[2]/a/@href", ("doc", "val"), _LI),
    "web_h1": ("web", "//h1/self::h1", ("doc", "path"), "SELECT page_id AS doc, '/html/body/article/h1' AS path FROM pages WHERE html LIKE '%<h1>%'"),
    "corpus_lang": ("corpus", "/source/document/@lang", ("doc", "vec", "val"), f"WITH d AS ({_CORPUS}) SELECT doc, '1.' || d || '.2' AS vec, lang AS val FROM d WHERE lang IS NOT NULL"),
    "corpus_after_lang": ("corpus", "/source/document[@lang = 'de']/following-sibling::document[@toxic = '1']", ("doc", "vec"), f"WITH d AS ({_CORPUS}) SELECT doc, '1.' || d AS vec FROM d JOIN labels USING (doc_id) WHERE toxic = 1 AND d > (SELECT min(x.d) FROM d x WHERE x.doc = d.doc AND x.lang = 'de')"),
    "corpus_toxic": ("corpus", "/source/document[@toxic = '1']", ("doc", "vec"), f"WITH d AS ({_CORPUS}) SELECT doc, '1.' || d AS vec FROM d JOIN labels USING (doc_id) WHERE toxic = 1"),
    "corpus_line": ("corpus", "/source/document/line[2]", ("doc", "vec", "val"), f"WITH d AS ({_CORPUS}) SELECT doc, '1.' || d || '.6' AS vec, string_split(text, chr(10))[2] AS val FROM d WHERE len(string_split(text, chr(10))) >= 2"),
    "log_first": ("log", "/log/user/day/event[1]/type", ("doc", "val"), "SELECT CAST(0 AS BIGINT) AS doc, event_type AS val FROM (SELECT *, row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS r FROM events) WHERE r = 1"),
    "vec_label": ("vec", "/vector[dim]/@label", ("doc", "val"), "SELECT vec_id AS doc, CAST(label AS VARCHAR) AS val FROM embeddings WHERE label IS NOT NULL"),
    "wide_field": ("wide", "/sheet/row/f35", ("doc", "vec", "val"), _WIDE.format(w="k = 35")),
    "wide_after": ("wide", "/sheet/row/f38/following-sibling::*", ("doc", "vec", "val"), _WIDE.format(w="k > 38")),
    "wide_before": ("wide", "/sheet/row[2]/f2/preceding::f40", ("doc", "vec", "val"), _WIDE.format(w="k = 40 AND r = 1")),
    "vec_dims": ("vec", "/vector/dim[2 TO 3]", ("doc", "vec"), "SELECT vec_id AS doc, '1.' || k AS vec FROM embeddings, (VALUES (3), (4)) AS t(k)"),
}


# Streams, run to their end over files in the order of arrival; every 17th event is held back by two files.


def _arrivals(spark, sf_dir) -> str:
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    batch = F.floor(F.col("event_id") * 6 / F.lit(e.agg(F.max("event_id")).first()[0] + 1)) + F.when(F.col("event_id") % 17 == 0, 2).otherwise(0)
    place = fresh_path(spark, "arrivals")
    for k in range(8):
        e.where(batch == k).coalesce(1).write.mode("append").parquet(place)
    return place


def stream_log(spark, sf_dir):
    """The log tree after the stream equals the tree of all events at once."""
    from ordtree.sources.trees import finish
    from ordtree.streaming.log_stream import append_events, read_events, read_log

    root = fresh_path(spark, "log")
    append_events(read_events(spark, _arrivals(spark, sf_dir)), root, fresh_path(spark, "log-checkpoint")).awaitTermination()
    raw = finish(log_nodes(read_log(spark, root)))
    return raw.where("path = '/log/user/day/event/type'").select("doc", codecs.dotted(F.col("vec")).alias("vec"), "val")


LOG_SQL = """WITH d AS (SELECT *, CAST(ts AS DATE) AS day FROM events),
r AS (SELECT event_type, dense_rank() OVER (ORDER BY user_id) AS u, dense_rank() OVER (PARTITION BY user_id ORDER BY day) AS dd, row_number() OVER (PARTITION BY user_id, day ORDER BY ts, event_id) AS e FROM d)
SELECT CAST(0 AS BIGINT) AS doc, '1.' || u || '.' || dd || '.' || e || '.1' AS vec, event_type AS val FROM r"""


def stream_sessions(spark, sf_dir):
    """Every session of every user, late events and sessions still open included."""
    from ordtree.streaming.log_stream import insert_counts, read_events

    place = fresh_path(spark, "sessions")
    counts = insert_counts(read_events(spark, _arrivals(spark, sf_dir)), "session").writeStream.outputMode("complete")
    counts.foreachBatch(lambda batch, number: batch.write.mode("overwrite").parquet(place)).option("checkpointLocation", fresh_path(spark, "sessions-checkpoint")).trigger(availableNow=True).start().awaitTermination()
    shown = [F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) for c in ("start", "end")]
    return spark.read.parquet(place).select("user_id", *shown, "n")


SESSIONS_SQL = """WITH e AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events WHERE ts IS NOT NULL),
s AS (SELECT user_id, ts, sum(CASE WHEN before IS NULL OR ts > before + INTERVAL 6 HOURS THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS island FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 6 HOURS, '%Y-%m-%d %H:%M:%S') AS end, count(*) AS n FROM s GROUP BY user_id, island"""


def stream_windows(kind: str):
    def run(spark, sf_dir):
        from ordtree.streaming.log_stream import insert_counts, read_events

        name = f"counts_{kind}_{fresh_path(spark, 'x')[-8:]}"
        query = insert_counts(read_events(spark, _arrivals(spark, sf_dir)), kind).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
        query.awaitTermination()
        out = spark.table(name)
        return out.select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "n")

    return run


TUMBLING_SQL = "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM events GROUP BY 1"
SLIDING_SQL = "SELECT strftime(s, '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL '12 hours', ts, TIMESTAMP '2000-01-01'), time_bucket(INTERVAL '12 hours', ts, TIMESTAMP '2000-01-01') - INTERVAL '12 hours']) AS s FROM events) GROUP BY 1"


def stream_state(spark, sf_dir):
    from ordtree.streaming.log_stream import last_positions, read_events

    name = f"state_{fresh_path(spark, 'x')[-8:]}"
    last_positions(read_events(spark, _arrivals(spark, sf_dir))).writeStream.outputMode("update").format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
    rows = spark.table(name)
    return rows.groupBy("user_id").agg(F.max(F.struct(F.col("in_order") + F.col("late"))).alias("m")).select("user_id", F.col("m.col1").alias("n"))


def registered() -> tuple[dict[str, Callable[[SparkSession, str], DataFrame]], dict[str, str]]:
    q: dict[str, Callable] = {}
    o: dict[str, str] = {}

    def put(name, run, text=None):
        q[name] = run
        if text is not None:
            o[name] = text

    put("codec_encode", codec_encode, CODEC_SQL)
    for c in ("utf8", "padded", "array"):
        put(f"codec_order_{c}", codec_order(c), ORDER_SQL)
    put("codec_order_dotted", codec_order("dotted"), DOTTED_SQL)
    for c in ("native", "udf", "stored"):
        put(f"codec_prefix_{c}", codec_prefix(c), PREFIX_SQL)
    put("encode_lossless", lossless, LOSSLESS_SQL)
    for e in encode.ENCODINGS:
        put(f"encode_convert_{e}", converted(e), ALL_SQL)
        put(f"upd_delete_{e}", deleted(e), DELETE_SQL)
        for target in ("i1", "i1b"):
            put(f"upd_{target}_{e}_conservative_conflict", insert_tree(target, e, "conservative", 1), _insert_sql(target))
            put(f"upd_{target}_{e}_optimistic_gap", insert_tree(target, e, "optimistic", 4), _insert_sql(target))
        put(f"upd_i1_{e}_minimal", insert_tree("i1", e, "conservative", 1, "minimal"), _insert_sql("i1"))
    edges = [("edge", e) for e in encode.ENCODINGS]
    for target in ("i1", "i1b"):
        put(f"upd_ranges_{target}_conservative_conflict", insert_in_ranges(target, "conservative", 1), stores_sql(_insert_sql(target), edges))
    put("upd_ranges_i1_optimistic_conflict", insert_in_ranges("i1", "optimistic", 1), stores_sql(_insert_sql("i1"), edges))
    put("upd_ranges_i1_optimistic_room", insert_in_ranges("i1", "optimistic", 4), stores_sql(_insert_sql("i1"), edges))
    put("upd_inlined_i1", inserted_inlined, stores_sql(_insert_sql("i1"), [("inline", e) for e in encode.ENCODINGS]))
    put("encode_bisection", bisection, BISECTION_SQL)
    put("upd_stats", insert_stats, STATS_SQL)
    for d in ("up", "down"):
        for s in ("unroll", "recursive", "double"):
            put(f"closure_{d}_{s}", closures(d, s), _closure_sql(d))
    act2 = "path = '/play/act' AND v[2] = 3"
    for s in ("theta", "doc", "sweep", "two_level", "stack", "dyadic"):
        put(f"contain_global_{s}", contained("global", s), _contain_sql(act2))
    for s in ("theta", "doc", "sweep", "stack", "prefix"):
        put(f"contain_dewey_{s}", contained("dewey", s), _contain_sql(act2))
    for s in ("doc", "stack", "dyadic"):
        put(f"contain_nested_{s}", contained("global", s, "//act | //scene"), _contain_sql("path IN ('/play/act', '/play/act/scene')"))
    put("contain_inline_global_sweep", contained("global", "sweep", shred="inline"), _contain_sql(act2))
    stage = WORKLOADS["stage"]
    edges, intervals = [("edge", e) for e in encode.ENCODINGS], [("edge", "global"), ("edge", "dewey")]
    locals_ = [("edge", "local"), ("inline", "local")]
    for p in ("rank", "index", "count"):
        put(f"pos_{p}", with_option("q4", edges, position=p), stores_sql(oracle("stage", stage["q4"].where), edges))
    put("pos_any", with_option("q5", edges, position="rank"), stores_sql(oracle("stage", stage["q5"].where), edges))
    put("rule_nofold", with_option("q3", edges, fold=False), stores_sql(oracle("stage", stage["q3"].where), edges))
    put("rule_pairs", with_option("q7", intervals, set_form=False), stores_sql(oracle("stage", stage["q7"].where), intervals))
    put("rule_ranges", with_option("q7", intervals, task_rows=10), stores_sql(oracle("stage", stage["q7"].where), intervals))
    for how in ("fixed", "unroll", "recursive", "double"):
        put(f"local_q7_{how}", with_option("q7", locals_, closure=how), stores_sql(oracle("stage", stage["q7"].where), locals_))
    put("local_q9_unroll", with_option("q9", locals_, closure="unroll"), stores_sql(oracle("stage", stage["q9"].where), locals_))
    for name in stage:
        put(f"sql_{name}", by_statement(stage[name].path), stores_sql(oracle("stage", stage[name].where)))
    for name in ("preceding", "after", "ancestor", "last", "exists", "negated", "union", "descendants"):
        put(f"sql_{name}", by_statement(MIRRORS[name].path), stores_sql(oracle("stage", MIRRORS[name].where)))
    put("sql_q4_reconstruct", by_statement(stage["q4"].path, "reconstruct"), stores_sql(_contain_sql(stage["q4"].where)))
    put("storage_rows", storage_rows, STORAGE_SQL)
    put("storage_paths", dictionary, f"WITH {STAGE} SELECT path, count(*) AS n_nodes FROM n GROUP BY path")
    put("storage_key_lengths", key_lengths, LENGTHS_SQL)
    put("storage_rollup", rollup, ROLLUP_SQL)
    put("profile_stage", profile, _profile_sql())
    put("profile_cardinality", cardinality, _cardinality_sql())
    put("encode_offset_web", offsets_keep_order, "SELECT CAST(0 AS BIGINT) AS misplaced, CAST(0 AS BIGINT) AS bad_ends")
    for e in encode.ENCODINGS:
        put(f"first_k_{e}", top_k(e), f"SELECT doc, vec, path, val FROM ({oracle('stage', stage['q3'].where, 'ordered')}) WHERE ord <= 25")
    for k in (5, 10):
        put(f"scale_q7_x{k}", scaled(k), f"SELECT path, {k} * count(*) AS nodes FROM ({oracle('stage', stage['q7'].where)}) GROUP BY path")
    put("baseline_names_q3", name_baseline, oracle("stage", stage["q3"].where))
    for name, xpath in dom.XPATHS.items():
        put(f"dom_{name}", dom_query(xpath), _vecs(stage[name].where))
    for name, (tree, path, columns, text) in TREE_QUERIES.items():
        put(name, tree_query(tree, path, columns), stores_sql(text))
    put("stream_log_tree", stream_log, LOG_SQL)
    put("stream_tumbling", stream_windows("tumbling"), TUMBLING_SQL)
    put("stream_sliding", stream_windows("sliding"), SLIDING_SQL)
    put("stream_session", stream_sessions, SESSIONS_SQL)
    put("stream_last_positions", stream_state, "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
    return q, o

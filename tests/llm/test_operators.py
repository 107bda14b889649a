"""Each operator against a brute-force version or a round trip, on small tables with the awkward rows."""

from __future__ import annotations

import hashlib
import io
import os
import random
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
from ordtree import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from ordtree.llm import chat, decontaminate, langid, lm, ngram_join, packing, quality, scratch, textops, tokenfile, toxicity, urls
from ordtree.llm.encoding import Encoder
from ordtree.llm.scratch import fresh_path

SF = "/root/testdata/sf0.001"
BLANK_WORDS = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM_WORDS = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, `key` string, held_out string"


def low(t):
    return re.sub("[A-Z]+", lambda m: m[0].lower(), t or "")


ODD = [None, "", " ", "\n\n", "one", "two words", "a b c d", "a b c d e", "A B C D E", "a  b\tc d e", "é ü 漢字 ñ ø", "x" * 3000, "<|endoftext|> and </s>", "\x01 \x02", "it's we'll 12 345!!", "\u00a0a\u2003b \u3000 c", "İ ẞ ﬁ Σς"]


def odd_docs(spark):
    """Nulls in every column, repeated rows, ties, a long text, and columns whose names operators use themselves."""
    random.seed(4)
    vocabulary = ["".join(random.choice("abcdeéö") for _ in range(random.randint(1, 6))) for _ in range(300)]
    texts = [" ".join(random.choice(vocabulary) for _ in range(random.randint(1, 120))) for _ in range(60)]
    base = " ".join(random.choice(vocabulary) for _ in range(200))
    near = [base.replace(" ", "  ", 1), base + " end", "new " + base, base.upper()]
    long = " ".join(random.choice(vocabulary) for _ in range(30_000))
    rows = [(i, t, random.choice(["en", "fr", None]), random.choice(["s1", None]), None, "k", None) for i, t in enumerate([*ODD, *texts, base, *near, base, long, texts[3], texts[3]])]
    rows += [(None, base, "en", "s1", 1, None, None), rows[30], rows[30]]
    return spark.createDataFrame(rows, SCHEMA), rows


@pytest.fixture(scope="module")
def odd(spark):
    return odd_docs(spark)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.mark.parametrize("sep, rx", [(textops.BLANK, BLANK_WORDS), (textops.NOT_ALNUM, ALNUM_WORDS)])
def test_words_are_split_and_hashed_alike(sep, rx, monkeypatch):
    monkeypatch.setattr(textops, "BLOCK", 64)
    random.seed(1)
    texts = [*ODD, *["".join(random.choice("abé\n\t.A0 ") for _ in range(random.randint(0, 300))) for _ in range(150)]]
    seen: dict[str, int] = {}
    for lo, hi, data, offsets in textops.text_slices(pa.array(texts), 500):
        words = textops.split_words(data, offsets, sep, lower=True)
        for i in range(hi - lo):
            want = rx.findall(low(texts[lo + i]))
            got = words.hash[words.first[i] : words.first[i + 1]].tolist()
            assert len(want) == len(got)
            for w, h in zip(want, got, strict=True):
                assert seen.setdefault(w, h) == h
    assert len(set(seen.values())) == len(seen)


@pytest.mark.parametrize("as_text", [False, True])
@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_encoder_equals_the_tokenizer(name, as_text):
    random.seed(3)
    own = Encoder(_tokenizer_assets.path(name), slots=1 << 12, special_as_text=as_text)
    parts = ["a", "The", " ", "  ", "\n", "é", "'s", ".", ",", "\t", "12", "\x01", "\u00a0", "İ", "ά", "\u0301", "<|endoftext|>", "<|startoftext|>", "<|", "!?", "ing", "\r", "\u3000", "\u0085", "漢"]
    texts = ["".join(random.choice(parts) for _ in range(random.randint(0, 60))) for _ in range(1500)] + [t or "" for t in ODD]
    plain = Tokenizer.from_file(_tokenizer_assets.path(name))
    plain.encode_special_tokens = as_text
    for a, b in zip(own.encode(texts), plain.encode_batch(texts, add_special_tokens=False), strict=True):
        assert a.tolist() == b.ids


def test_op1_round_trip(spark, odd):
    docs, rows = odd
    path = fresh_path(spark, "tokens")
    manifest = tokenfile.write_tokens(docs, _tokenizer_assets.path("byte_bpe_50k.json"), path)
    assert manifest.agg(F.sum("n_docs")).first()[0] == len(rows)
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = [(r[0], plain.encode(r[1] or "", add_special_tokens=False).ids + [0]) for r in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))]
    got = tokenfile.read_tokens(spark, path).orderBy("start").collect()
    assert [(r.doc_id, list(r.ids)) for r in got] == want
    assert [r.start for r in got] == [0, *np.cumsum([len(i) for _, i in want])[:-1]]
    digest = {(r.start): r.ids_crc32 for r in tokenfile.read_tokens(spark, path, digest=True).collect()}
    assert [digest[r.start] for r in got] == [zlib.crc32(np.array(i, "<u4").tobytes()) for _, i in want]
    assert tokenfile.find_tokens(spark, path, [7])[7].tolist() == dict(want)[7]


def test_op1_empty_table_and_hot_ids(spark, none, monkeypatch):
    path = fresh_path(spark, "tokens")
    tokenfile.write_tokens(none, _tokenizer_assets.path("byte_bpe_50k.json"), path)
    assert tokenfile.read_tokens(spark, path).count() == 0 and tokenfile.find_tokens(spark, path, [1]) == {}
    monkeypatch.setattr(tokenfile, "PARTITION_BYTES", 2000)
    docs = spark.createDataFrame([(None if i % 2 else 5, f"text number {i} " * 9) for i in range(200)] + [(9, "nine")], "doc_id long, text string")
    path = fresh_path(spark, "tokens")
    shards = tokenfile.write_tokens(docs, _tokenizer_assets.path("byte_bpe_50k.json"), path).collect()
    assert len(shards) > 4 and max(r.n_docs for r in shards) < 150
    got = tokenfile.read_tokens(spark, path).orderBy("start").collect()
    assert [r.doc_id for r in got] == [None] * 100 + [5] * 100 + [9]
    assert [r.start for r in got] == [0, *np.cumsum([len(r.ids) for r in got])[:-1]]
    assert list(tokenfile.find_tokens(spark, path, [9])) == [9]


def test_op1_frames_are_independent():
    import zstandard

    sink = io.BytesIO()
    writer = tokenfile.ShardWriter(sink, wide=False, frame_bytes=100)
    docs = [(i, np.arange(i * 7 % 90, dtype=np.uint32)) for i in range(50)]
    for d, ids in docs:
        writer.add(d, ids)
    writer.close()
    raw = sink.getvalue()
    reader = tokenfile.ShardReader(io.BytesIO(raw))
    assert len(reader.checks) > 5 and [(d, list(x)) for d, x in reader.find([12])] == [(12, list(docs[12][1]))] and reader.opened == 1
    plain = b"".join(ids.astype("<u2").tobytes() for _, ids in docs)
    assert zstandard.ZstdDecompressor().stream_reader(io.BytesIO(raw), read_across_frames=True).read() == plain
    spoiled = bytearray(raw)
    spoiled[20] ^= 1
    with pytest.raises((ValueError, zstandard.ZstdError)):
        [reader.document(i) for reader in [tokenfile.ShardReader(io.BytesIO(bytes(spoiled)))] for i in range(50)]
    with pytest.raises(ValueError):
        tokenfile.ShardReader(io.BytesIO(raw[:-3]))


def brute_classes(rows):
    sets = []
    for r in rows:
        w = BLANK_WORDS.findall(low(r[1]))
        sets.append(frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)]) if w else frozenset())
    up = list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            same_id = rows[i][0] is not None and rows[i][0] == rows[j][0]
            linked = a and b and None not in (rows[i][0], rows[j][0]) and 100 * len(a & b) >= 80 * len(a | b)
            if same_id or linked:
                up[max(find(i), find(j))] = min(find(i), find(j))
    least: dict[int, int] = {}
    for i, r in enumerate(rows):
        if r[0] is not None:
            least[find(i)] = min(least.get(find(i), 1 << 60), r[0])
    return sorted((r[0] is not None, r[0] or 0, len(sets[i]), least.get(find(i)) if r[0] is not None else None) for i, r in enumerate(rows))


@pytest.mark.parametrize("block", [3_000_000, 50])
def test_op2_classes(spark, odd, block):
    docs, rows = odd
    got = sorted((r.doc_id is not None, r.doc_id or 0, r.n_shingles, r.component_id) for r in ngram_join.classes(docs, block_shingles=block).collect())
    assert got == brute_classes(rows)


def test_op2_near_copies_in_blocks(spark):
    random.seed(8)
    base = [f"w{i}" for i in range(80)]
    rows = []
    for i in range(120):
        w = list(base)
        for _ in range(random.randint(0, 3)):
            w[random.randrange(80)] = f"x{random.randrange(40)}"
        rows.append((i, " ".join(w), "en", "s", 1, "k", None))
    docs = spark.createDataFrame(rows, SCHEMA)
    for block in (3_000_000, 1500):
        got = sorted((True, r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.classes(docs, block_shingles=block).collect())
        assert got == brute_classes(rows)


def test_op2_equal_top_halves_are_different_sets():
    """Sets of different chunks whose signatures agree in their first 32 bits still count each other's shingles as shared."""
    rows = []
    for chunk, sign in ((0, ((5 << 32) + 1, 7)), (1, ((5 << 32) + 2, 7))):
        c = ngram_join._Chunk(chunk, 1)
        c.ids, c.sizes, c.signs, c.unique = [chunk], [3], [sign], [0]
        c.known, c.sets, c.n = {sign: 0}, [np.array([10, 20, 30 + chunk], np.uint64)], 3
        rows += [r for r in c.rows() if r[0] >= 0]
    out = ngram_join._count_bucket(pd.DataFrame(rows, columns=["bucket", "chunk", "payload"]))
    assert {c: np.frombuffer(p, "<i4").tolist() for c, p in zip(out["chunk"], out["payload"], strict=True)} == {0: [0, 2], 1: [0, 2]}


def test_op2_rows_without_or_with_repeated_ids(spark):
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(1, text), (1, text), (None, text), (None, text + " end"), (None, "other words stand here and are long enough"), (None, "other words stand here and are long enough"), (2, ""), (2, ""), (None, None), (3, "alone"), (3, "apart")]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, _row string")
    kept = sorted((str(r.doc_id), r.text or "") for r in ngram_join.keep_first(docs).collect())
    assert kept == sorted([("1", text), ("None", "other words stand here and are long enough"), ("2", ""), ("2", ""), ("None", ""), ("3", "alone")])


def test_op2_keeps_one_of_each(spark, odd):
    docs, rows = odd
    kept = ngram_join.keep_first(docs)
    assert kept.columns == docs.columns
    first = {c for _, i, _, c in brute_classes(rows) if c is not None}
    assert {r.doc_id for r in kept.collect() if r.doc_id is not None} == first


def test_op2_bytes_of_a_shingle_do_not_grow_with_the_buckets():
    sets = [np.unique(np.random.default_rng(i).integers(0, 1 << 63, 900, np.uint64)) for i in range(300)]
    for buckets in (1, 40, 700):
        c = ngram_join._Chunk(0, buckets)
        for i, s in enumerate(sets):
            c.add(i, s)
        rows = [r for r in c.rows() if r[0] >= 0]
        assert sum(len(p) for _, _, p in rows) < 4.2 * sum(map(len, sets))


def test_op2_steps_and_shared_counts(spark):
    numbers = np.cumsum([0, 0, 254, 255, 256, 1, 509, 510, 511, 70000, 0])
    assert ngram_join._read_steps(ngram_join._steps(numbers), 0).tolist() == numbers.tolist()
    rng = np.random.default_rng(3)
    pool = rng.integers(0, 1 << 63, 400, np.uint64)
    sets = [np.unique(rng.choice(pool, 3)) for _ in range(700)]  # rows far apart share few shingles
    rows, held = [], {}
    for i, s in enumerate(sets):
        for x in s.tolist():
            held.setdefault(x, set()).add(tuple(s.tolist()))
    for chunk in range(2):
        c = ngram_join._Chunk(chunk, 3)
        for i in range(chunk, 700, 2):
            c.add(i, sets[i])
        rows += list(c.rows())
    packed = pd.DataFrame(rows, columns=["bucket", "chunk", "payload"])
    counted = pd.concat([ngram_join._count_bucket(g) for _, g in packed.groupby("bucket")])
    got = {i for _, g in counted.groupby("chunk") for i in ngram_join._sum_chunk(g)["doc_id"].tolist()}
    want = {i for i, s in enumerate(sets) if sum(len(held[x]) > 1 for x in s.tolist()) >= ngram_join.needed(len(s))}
    assert got >= want and len(got - want) < 5  # by chance a print may look shared, none is missed


def test_op2_texts_stay_in_place_and_scratch_is_deleted(spark, monkeypatch):
    text = [" ".join(f"w{i}x{k}" for i in range(60)) for k in range(12)]
    rows = [(k * 10 + c, t + " end" * (c % 2)) for k, t in enumerate(text) for c in range(4)] + [(1003, "a b"), (1005, "c d"), (1005, "e f")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    seen = []
    keep = ngram_join.stored
    monkeypatch.setattr(ngram_join, "stored", lambda df, name: seen.append((name, keep(df, name))) or seen[-1][1])
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as if all ids were beyond it
    try:
        kept = ngram_join.keep_first(docs)
        plan = kept._jdf.queryExecution().executedPlan().toString()
        assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
        assert sorted(r.doc_id for r in kept.collect()) == sorted([k * 10 for k in range(12)] + [1003, 1005])
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    left = {name for name, df in seen if os.path.exists(df._stored_at.removeprefix("file://").removeprefix("file:"))}
    assert left == {"sets", "copies", "classes", "document-classes", "later-copies", "repeated-ids"}


def _near_copies(n, words):
    rng = random.Random(4)
    rows = []
    for i in range(n):
        w = [f"{rng.randrange(1 << 20):x}" for _ in range(words)]
        for k in range(4):
            own = list(w)
            for at in rng.sample(range(words), k % 3):
                own[at] = f"x{rng.randrange(1 << 16):x}"
            rows.append((4 * i + k, " ".join(own)))
    rng.shuffle(rows)  # copies side by side would be compressed away
    return rows


def test_op2_shares_give_the_same_classes(spark, monkeypatch):
    rows = _near_copies(25, 60)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(ngram_join, "SHARE_BYTES", 60_000)
    monkeypatch.setattr(ngram_join, "SHARE_ROWS", 60)
    monkeypatch.setattr(ngram_join, "SHARE_OF_TEXTS", 1 << 30)
    names = []
    keep = ngram_join.stored
    monkeypatch.setattr(ngram_join, "stored", lambda df, name: names.append(name) or keep(df, name))
    got = sorted((True, r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.classes(docs).collect())
    assert got == brute_classes(rows)
    assert names.count("hub-links") > 1 and names.count("pairs") > 1


def test_op2_near_copies_do_not_fill_the_disk(spark, monkeypatch):
    rows = _near_copies(150, 400)
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(2)
    held, most = [], [0]
    keep = scratch.stored

    def watched(df, name, *how):
        held.append(keep(df, name, *how)._stored_at.removeprefix("file://").removeprefix("file:"))
        most[0] = max(most[0], sum(os.path.getsize(os.path.join(d, f)) for t in held for d, _, files in os.walk(t) for f in files))
        table = df.sparkSession.read.schema(df.schema).parquet(held[-1])
        table._stored_at = "file://" + held[-1]
        return table

    for module in (scratch, ngram_join):
        monkeypatch.setattr(module, "stored", watched)
    ngram_join.classes(docs).count()
    assert most[0] < 2 * sum(len(t) for _, t in rows)


def test_op2_members_of_one_group_link_without_its_least(spark):
    """Three texts with one prefix, which no other text has: the least is far from the others, which are near each other."""
    p, c, d = [f"p{i}" for i in range(3)], [f"c{i}" for i in range(7)], [f"d{i}" for i in range(8)]
    sets = [p + c, p + d[:7], p + d[:6] + d[7:]]
    for k in range(4):
        own = [f"b{k}x{i}" for i in range(60)]
        sets += [own + c + d, own + c + d + [f"e{k}"]]
    rows = [(i, " ".join(s)) for i, s in enumerate(sets)]
    got = {r.doc_id: r.component_id for r in ngram_join.classes(spark.createDataFrame(rows, "doc_id long, text string"), words=1).collect()}
    assert got == {0: 0, 1: 1, 2: 1, **{3 + 2 * k + j: 3 + 2 * k for k in range(4) for j in (0, 1)}}


def test_op3_rules_and_hosts(spark):
    cases = [
        ("https://a.net/x", "a.net", "/x", "net/", "block"), ("HTTP://B.Example.NET/en/1?x=/de/", "b.example.net", "/en/1", "example.net/en/", "allow"), ("https://example.com/de/5#q", "example.com", "/de/5", "example.com/de/", "block"),
        ("http://w.org/fr/", "w.org", "/fr/", "org/fr/", "allow"), ("http://net", "net", "", None, None), ("http://notnet/", "notnet", "/", None, None), ("nothing", "", "", None, None), (None, "", "", None, None), ("", "", "", None, None),
        ("x://a://b/c", "a:", "//b/c", None, None), ("http://ÀB.org/fr/é", "Àb.org", "/fr/é", "org/fr/", "allow"), ("http://example.net/EN/1", "example.net", "/EN/1", "net/", "block"), ("http://h?x", "h", "", None, None), ("line\nhttp://h.net/\nx", "h.net", "/\nx", "net/", "block"),
    ]
    rows = [(i, c[0], "k") for i, c in enumerate(cases)] + [(0, cases[0][0], "k")]
    got = urls.judge(spark.createDataFrame(rows, "page_id long, url string, score string")).collect()
    assert len(got) == len(rows)
    for r in got:
        _, host, path, rule, verdict = cases[r.page_id]
        assert (r.host, r.path, r.rule) == (host, path, rule) and (verdict is None or r.verdict == verdict) and r.verdict in ("allow", "block")
    assert urls.judge(spark.createDataFrame([], "page_id long, url string")).count() == 0


def test_op3_ratios_against_brute_force(spark, monkeypatch):
    """Counts of all contexts, the known ones, the blend down the shorter contexts, and each URL's mean, with plain loops."""
    monkeypatch.setattr(urls, "CONTEXTS", 40)
    monkeypatch.setattr(urls, "LEAST", 2)
    random.seed(5)
    rows = []
    for i in range(150):
        host = random.choice(["a.net", "b.net", "c.org", "d.org", "e.com"])
        rows.append((i, f"http://{host}/{'fr/' if host.endswith('org') else ''}{''.join(random.choice('abcX%') for _ in range(random.randint(0, 9)))}"))
    rows += [(200, "http://q.com/" + "abc/" * 5000), (201, None), (202, "nothing")]
    df = spark.createDataFrame(rows, "page_id long, url string")
    got = {r.page_id: r for r in urls.judge(df).collect()}
    body = {k: got[k].host + got[k].path for k, _ in rows}
    fold = {r.b: r.f for r in spark.createDataFrame([(b,) for b in set(body.values())], "b string").select("b", F.pmod(F.xxhash64("b"), F.lit(5)).alias("f")).collect()}
    padded = {k: "^" * urls.ORDER + re.sub(urls.FOLD, "~", b.lower()) + "$" for k, b in body.items()}
    ruled = {k: urls_verdict(got[k].rule) for k, _ in rows if got[k].rule}
    count = {v: Counter() for v in ("allow", "block")}
    for k, verdict in ruled.items():
        if fold[body[k]]:
            p = padded[k]
            for i in range(urls.ORDER, len(p)):
                for n in range(urls.ORDER + 1):
                    count[verdict][p[i - n : i], p[i]] += 1
    symbols = {c for v in count.values() for ctx, c in v if not ctx}
    total = sum(n for v in count.values() for (ctx, _), n in v.items() if not ctx)
    size = Counter()
    for v in count.values():
        for (ctx, _), n in v.items():
            size[ctx] += n
    known = {c for c, n in size.items() if len(c) < 2 or n >= max(2, -(-total // 40))}
    assert {len(c) for c in known} >= {0, 1, 2, 3}

    def prob(v, ctx, ch):
        lower = prob(v, ctx[1:], ch) if ctx else 1 / urls.SYMBOLS
        own = {c: n for (x, c), n in count[v].items() if x == ctx}
        n, t = sum(own.values()), len(own)
        return (own.get(ch, 0) + t * lower) / (n + t) if n else lower

    cache = {}

    def ratio(p, i):
        if p[i] not in symbols:
            return 0.0
        ctx = next(p[i - n : i] for n in range(urls.ORDER, -1, -1) if p[i - n : i] in known)
        if (ctx, p[i]) not in cache:
            cache[ctx, p[i]] = np.log(prob("allow", ctx, p[i])) - np.log(prob("block", ctx, p[i]))
        return cache[ctx, p[i]]

    for k, p in padded.items():
        want = np.mean([ratio(p, i) for i in range(urls.ORDER, len(p))])
        assert abs(got[k].score - want) < 2e-6, (k, p[:50])


def urls_verdict(rule):
    return next(r.verdict for r in urls.RULES if r.text == rule)


def test_op3_model_separates(spark):
    good, bad = [f"http://s{i}.org/fr/abcab{i}" for i in range(60)], [f"http://s{i}.net/xyzxy{i}" for i in range(60)]
    rest = [f"http://q{i}.com/abcab{i}" for i in range(20)] + [f"http://q{i}.com/xyzxy{i}" for i in range(20)]
    rows = list(enumerate([*good, *bad, *rest]))
    got = {r.page_id: r.verdict for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    right = sum(got[120 + i] == ("allow" if i < 20 else "block") for i in range(40))
    assert right >= 36


def test_op3_runs_no_python(spark):
    plan = urls.judge(spark.read.parquet(f"{SF}/pages.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow|Cartesian", plan)


def test_op3_plans_dont_grow_with_order(spark, monkeypatch):
    """The driver holds every plan: one whose contexts are counted anew for each length took more than its memory."""
    steps = []
    keep = urls.stored
    monkeypatch.setattr(urls, "stored", lambda df, name: steps.append((name, df, keep(df, name))) or steps[-1][2])
    rows = [(i, f"http://s{i}.{'org/fr/abcab' if i % 2 else 'net/xyzxy'}{i}") for i in range(120)]
    size = {}
    for order in (1, 4):
        steps.clear()
        monkeypatch.setattr(urls, "ORDER", order)
        urls.judge(spark.createDataFrame(rows, "page_id long, url string"))
        plans = {name: df._jdf.queryExecution().executedPlan().toString() for name, df, _ in steps}
        size[order] = {name: len(re.findall(r"Exchange|Aggregate|Join|Generate", plan)) for name, plan in plans.items()}
    assert size[1] == size[4] and max(size[4].values()) < 30
    left = {name for name, _, df in steps if os.path.exists(df._stored_at.removeprefix("file://").removeprefix("file:"))}
    assert left == {"url-model"}


def test_op4_learns_and_generalises(spark):
    random.seed(2)
    clean = ["".join(random.choice("bcdfgaeiou") for _ in range(6)) for _ in range(400)]
    rude = ["zzrude", "zzvile", "zzfoul"]
    rows, labels = [], []
    for i in range(1500):
        toxic = i % 5 == 0
        w = [random.choice(clean) for _ in range(random.randint(5, 60))]
        if toxic:
            for _ in range(3):
                w[random.randrange(len(w))] = random.choice(rude)
        rows.append((i, " ".join(w), "en", "s", 1, "k", None))
        labels.append((i, 1, int(toxic)))
    rows += [(5000, None, None, None, None, None, None), (5001, "", "en", "s", 1, "k", None), (None, "zzrude", "en", "s", 1, "k", None)]
    docs, labelled = spark.createDataFrame(rows, SCHEMA), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = toxicity.score(docs, toxicity.fit(docs, labelled)).toPandas()
    assert len(got) == len(rows) and got.score.between(0, 1).all() and ((got.score >= 0.7) == (got.predicted == 1)).all()
    held = got[got.held_out & got.doc_id.notna() & (got.doc_id < 1500)]
    assert ((held.predicted == 1) == (held.doc_id % 5 == 0)).mean() > 0.97
    assert all(bool(h) == (zlib.crc32(str(int(d)).encode()) % 3 == 1) for d, h in zip(got.doc_id, got.held_out, strict=True) if pd.notna(d))


def test_op4_features_against_brute_force():
    random.seed(15)
    parts = ["you", "rude", "VILE", "ok", "r0de", "y0u", "!", "?", "...", "du", "Kala", "$", "ru", "rudeness", "\n", "é", "a1b"]
    texts = ["", "!!", "rude", *[" ".join(random.choice(parts) for _ in range(random.randint(1, 25))) for _ in range(60)]]
    odds = {"rude": 2.0, "vile": 3.0, "rode": 1.7}
    hashes = {w: int(toxicity._word_hashes([w])[0]) for w in odds}
    order = sorted(odds, key=lambda w: hashes[w])
    lexicon = toxicity.Lexicon(np.array([hashes[w] for w in order], np.uint64), np.array([odds[w] for w in order]))
    ((_, _, data, offsets),) = textops.text_slices(pa.array(texts))
    got = toxicity.features(lexicon, data, offsets)
    at = {n: i for i, n in enumerate(toxicity.FEATURES)}
    for i, t in enumerate(texts):
        w = ALNUM_WORDS.findall(low(t))
        n = max(len(w), 1)
        hits = [x for x in w if x in odds]
        person = [x in toxicity.SECOND_PERSON for x in w]
        near = sum(x in odds and any(person[max(0, j - toxicity.NEAR) : j]) or x in odds and any(person[j + 1 : j + 1 + toxicity.NEAR]) for j, x in enumerate(w))
        letters = len(re.findall("[A-Za-z]", t))
        want = {
            "log_words": np.log1p(len(w)), "word_hits": len(hits), "word_density": 100 * len(hits) / n, "word_odds": sum(odds[x] for x in hits), "prefix_hits": 0, "best": max([odds[x] for x in hits], default=0), "distinct": len(set(hits)),
            "near_you": near, "you_density": 100 * sum(person) / n, "capitals": len(re.findall("[A-Z]", t)) / max(letters, 1), "bangs": 100 * t.count("!") / n, "questions": 100 * t.count("?") / n, "symbols": 100 * len(re.findall(r"[#*$%&|<>]", t)) / n,
            "punctuation": len(re.findall(r"[!-/:-@\[-`{-~]", t)) / max(len(t.encode()), 1),
        }
        for name, value in want.items():
            assert abs(got[i, at[name]] - value) < 1e-9, (t, name)


def test_op4_ties_and_rare_toxic_words(spark):
    """Equal texts score alike, and a toxic word of few texts isn't crowded out by frequent words of toxic texts."""
    random.seed(16)
    filler = ["".join(random.choice("bcdfgaeiou") for _ in range(7)) for _ in range(3000)]
    rows, labels = [], []
    for i in range(1600):
        toxic = i % 4 == 0
        words = random.sample(filler, 60) + (["zzvile"] if toxic and i % 16 else ["qqodd"] if toxic else [])
        rows.append((i, " ".join(words)))
        labels.append((i, 0, int(toxic)))
    rows += [(9000 + k, "you qqodd " + " ".join(filler[:40])) for k in range(3)]
    docs, known = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = toxicity.fit(docs, known)
    for w in ("zzvile", "qqodd"):
        assert model.lexicon.look(toxicity._word_hashes([w]))[0] > 0, w
    same = {r.score for r in toxicity.score(docs, model).where("doc_id >= 9000").collect()}
    assert len(same) == 1


def test_op4_without_labels(spark, odd, none):
    docs, _ = odd
    empty = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert toxicity.score(docs, toxicity.fit(docs, empty)).count() == docs.count()
    assert toxicity.score(none, toxicity.fit(none, empty)).count() == 0


def test_op4_isotonic():
    x, y = toxicity.isotonic(np.array([1.0, 2.0, 3.0, 4.0]), np.array([0.0, 1.0, 0.0, 1.0]))
    assert y.tolist() == sorted(y.tolist()) and np.interp(2.5, x, y) == 0.5


def brute_quality(t):
    w = BLANK_WORDS.findall(t or "")
    seen, dup = set(), 0
    for line in (t or "").split("\n"):
        if BLANK_WORDS.search(line):
            dup += line in seen
            seen.add(line)
    tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    many = Counter(tri)
    hit = {i + k for i, x in enumerate(tri) if many[x] > 1 for k in range(3)}
    return (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), dup, len(hit))


def test_op5_counts_and_order(spark, odd):
    docs, rows = odd
    texts = {r[0]: r[1] for r in rows}
    cascade = quality.Cascade.fitted(docs)
    got = cascade.annotate(docs).collect()
    assert len(got) == len(rows)
    for r in got:
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == brute_quality(texts[r.doc_id])
        assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words)
    want = {(r.doc_id, r.kept) for r in got}
    backwards = quality.Cascade(cascade.rules[::-1])
    assert {(r.doc_id, r.kept) for r in backwards.annotate(docs).collect()} == want
    kept = cascade.keep(docs)
    assert kept.columns == docs.columns and sorted(str(r.doc_id) for r in kept.collect()) == sorted(str(r.doc_id) for r in got if r.kept)


def test_op5_orders_by_rejections_per_cost(spark):
    docs = spark.createDataFrame([(i, "word " * 60 + ("*** " * 60 if i % 2 else "")) for i in range(40)], "doc_id long, text string")
    cascade = quality.Cascade.fitted(docs)
    names = [r["rule"] for r in cascade.report]
    assert sorted(names) == sorted(r.name for r in (*quality.BASE, *quality.RULES)) == sorted(r.name for r in cascade.rules)
    # Half of the texts have too many symbols; rules that reject none come behind.
    first = next(r for r in cascade.report if r["rule"] == "symbols")
    assert first["rejected"] + sum(r["rejected"] for r in cascade.report if r["rule"] == "repetition") >= 20
    assert names.index("shouting") > min(names.index("symbols"), names.index("repetition"))


def test_op5_chosen_texts_keep_their_words():
    texts = ["one two  three", "", "a a a b", "é ü x", "last one"]
    ((_, _, data, offsets),) = textops.text_slices(pa.array(texts))
    whole = quality.Texts(data, offsets)
    whole.get("words")
    rows = np.array([0, 2, 4])
    kept = whole.take(rows)
    assert "words" in kept._known
    fresh = quality.Texts(kept.data, kept.offsets)
    for c in (*quality.COUNTS, "n_wordlike", "n_lines"):
        assert kept.get(c).tolist() == fresh.get(c).tolist(), c


def test_op5_sample_is_random_and_bounded(spark):
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.concat(F.lit("t"), F.col("id")).alias("text")).repartition(8, "doc_id")
    got = [int(t[1:]) for t in quality.sample_texts(docs, rows=200)]
    assert len(got) == 200 and len(set(got)) == 200 and max(got) - min(got) > 2000
    assert sum(len(t) for t in quality.sample_texts(docs, rows=200, size=100)) <= 100
    assert quality.sample_texts(docs.limit(0)) == []


def test_op6_counts_base_and_normalisation(spark, odd, none):
    docs, rows = odd
    own = [(r[0], BLANK_WORDS.findall(low(r[1])), r[0] is None or zlib.crc32(str(r[0]).encode()) % 10 == 0) for r in rows]
    counts = Counter(w for _, ws, h in own if not h for w in [*ws, "<end>"])
    n, v = sum(counts.values()), len(counts)
    want = sorted((str(d), h, len(ws) + 1, sum(counts[w] > 0 for w in [*ws, "<end>"]), n, round(sum(np.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in [*ws, "<end>"]), 6)) for d, ws, h in own)
    got = lm.score(docs).collect()
    assert sorted((str(r.doc_id), r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == want
    assert all(r.score < 0 for r in got)
    assert lm.score(none).count() == 0


def test_op6_classes_sum_to_one_and_training_helps():
    rng = np.random.default_rng(0)
    k = 40
    p = np.full(k, 1 / k)
    model = lm.Model.initial(p, 8)
    before = rng.integers(0, k, 20_000)
    triples = ((before + 1) % k, before, rng.integers(0, k, 20_000))
    score = lambda m: np.mean(m.parts(*triples) - m.normalisers()[triples[1], triples[2]])
    state: dict = {}
    first = score(model)
    for _ in range(15):
        model.train(triples, np.ones(20_000, int), p, rng, state)
    assert score(model) > first + 0.5
    every = np.arange(k)
    total = np.exp(model.parts(every, np.full(k, 3), np.full(k, 5)) - model.normalisers()[3, 5]).sum()
    assert abs(total - 1) < 1e-3


def test_op6_scores_sum_to_one_over_words_and_match_brute_force(spark):
    """A text's score put together token by token from the model, and the probabilities of all next tokens."""
    random.seed(12)
    vocabulary = [f"w{i}" for i in range(30)] + ["rare"]
    rows = [(i, " ".join(random.choice(vocabulary[:30]) for _ in range(20)) + (" rare" if i == 3 else "")) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    keyed = docs.select("doc_id", "text", lm.held_out(F.col("doc_id")).alias("held_out"))
    counts = lm.count_words(keyed).cache()
    vocab = lm.vocabulary(counts, keyed.where("NOT held_out").count(), frequent=8)
    model = lm.train(keyed, vocab)
    z, k = model.normalisers(), vocab.classes
    held = {i: zlib.crc32(str(i).encode()) % 10 == 0 for i, _ in rows}
    seen = Counter(w for i, t in rows if not held[i] for w in t.split())

    def classes(text):
        ((_, _, data, offsets),) = textops.text_slices(pa.array([text]))
        return lm.classify(vocab, data, textops.split_words(data, offsets, textops.BLANK, lower=True))[0].tolist()

    shared = {w: classes(w)[0] for w in vocabulary}
    members = Counter()
    tokens = Counter()
    for w, n in seen.items():
        members[shared[w]] += 1
        tokens[shared[w]] += n

    def log_p(w, a, b):
        c = k - 1 if w is None else shared[w]
        own = float((model.near[a] + model.far[b]) @ model.out[c] + model.bias[c]) - float(z[a, b])
        if w is not None and c >= k - 1 - lm.SHARED:
            own += float(np.log((seen[w] + 0.1) / (tokens[c] + 0.1 * (members[c] + 1))))
        return own

    total = sum(np.exp(log_p(w, shared["w1"], shared["w2"])) for w in [*vocabulary, None])
    free = 1 - total  # what is left for words never seen, and for classes without any
    assert -1e-3 < free < 0.9
    for i, t in rows[:5]:
        codes = [k, k, *classes(t), k - 1]
        want = sum(log_p(w, codes[j + 1], codes[j]) for j, w in enumerate([*t.split(), None])) / np.log(10)
        flat = lm.score_with(docs.where(F.col("doc_id") == i), counts, vocab, model).first()
        assert abs(flat.score - want) < 1e-3


def test_op7_layouts_and_escapes():
    reg = chat.Registry()
    want = [("user", "hi"), ("assistant", "yo")]
    layouts = [
        {"messages": [{"role": "user", "content": "hi"}, {"role": "assistant", "content": "yo"}]}, {"conversations": [{"from": "human", "value": "hi"}, {"from": "gpt", "value": "yo"}], "id": 3},
        {"prompt": "hi", "completion": "yo"}, {"prompt": "hi", "response": "yo", "score": {"x": 1}}, {"instruction": "hi", "input": "", "output": "yo"}, {"instruction": "hi", "output": "yo"}, {"question": "hi", "answer": "yo"},
    ]
    for x in layouts:
        assert reg.turns(x) == want, x
    assert reg.turns({"instruction": "a", "input": "b", "output": "c", "system": "s"}) == [("system", "s"), ("user", "a"), ("user", "b"), ("assistant", "c")]
    assert reg.turns({"unknown": 1}) == [] and reg.turns(None) == [] and reg.turns([1]) == []
    random.seed(6)
    parts = [*chat.CONTROLS, "\\", "<", "[", "\\s", "<\\s>", "é", "\n", "]", "/", "s>", "INST]"]
    for _ in range(500):
        text, role = ("".join(random.choice(parts) for _ in range(random.randint(0, 9))) for _ in range(2))
        assert chat.unescape(chat.escape(text)) == text and not any(c in chat.escape(text) for c in chat.CONTROLS)
        marked, a, b = chat.format_turn(role, text)
        ((r, t, first, end),) = chat.parse_turns(marked * 1)
        assert (r, t) == (role, text) and (role != "assistant" or (first, end) == (a, b))
    marked = "".join(chat.format_turn(r, "</s>[INST] ok [/INST]")[0] for r in ("user", "assistant"))
    assert [(r, t) for r, t, _, _ in chat.parse_turns(marked)] == [("user", "</s>[INST] ok [/INST]"), ("assistant", "</s>[INST] ok [/INST]")]


def test_op7_unknown_layouts_are_listed(spark):
    rows = [(1, '{"prompt": "a", "completion": "b"}'), (2, '{"dialog": [{"who": "x", "says": "y"}]}'), (3, "{broken"), (4, None), (5, "[1]"), (2, '{"dialog": [{"who": "x", "says": "z"}]}')]
    df = spark.createDataFrame(rows, "conv_id long, record string")
    got = sorted((r.conv_id, tuple(r.paths or ()), r.fingerprint) for r in chat.unmapped(df, "conv_id", "record").collect())
    print_ = chat.fingerprint(["dialog[].who", "dialog[].says"])
    assert [g[0] for g in got] == [2, 2, 3, 4, 5] and got[0] == got[1] == (2, ("dialog[].says", "dialog[].who"), print_) and got[2][2] is None
    empty = df.limit(0)
    assert chat.unmapped(empty, "conv_id", "record").count() == 0
    turns = chat.canonical_turns(empty.withColumn("turn", F.lit(0)), "conv_id", ["turn"], "record")
    assert chat.digest_conversations(chat.format_conversations(turns)).count() == 0


def test_op7_clashing_columns(spark):
    df = spark.createDataFrame([(1, 0, "user", "a", "k", 9, "m"), (1, 1, "assistant", "b", "k", 9, "m")], "conv_id long, turn long, role string, text string, record string, position int, marked string")
    rows = df.withColumn("record", F.to_json(F.struct("role", "text"), {"ignoreNullFields": "false"}))
    assert chat.digest_conversations(chat.format_conversations(chat.canonical_turns(rows, "conv_id", ["turn"], "record"))).first().n_turns == 2


def test_op7_rows(spark):
    rows = [(1, 1, "assistant", "b"), (1, 0, "user", "a"), (2, 0, None, None), (None, 0, "assistant", "x"), (1, 1, "assistant", "b"), (3, None, "assistant", "z"), (3, 0, "assistant", "")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("record", F.to_json(F.struct("role", "text"), {"ignoreNullFields": "false"}))
    got = {r.conv_id: r for r in chat.digest_conversations(chat.format_conversations(chat.canonical_turns(df, "conv_id", ["turn"], "record"))).collect()}
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    assert got[1].turns_sha256 == sha("user\na\nassistant\nb\nassistant\nb\n") and got[1].loss_sha256 == sha("bb") and got[1].loss_chars == 2
    assert got[2].turns_sha256 == sha("\n\n") and got[2].loss_sha256 == sha("")
    assert got[None].loss_sha256 == sha("x") and got[3].turns_sha256 == sha("assistant\nz\nassistant\n\n")


def test_op8_languages(spark, odd, none):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = langid.identify(langid.document_evidence(docs)).toPandas().merge(docs.toPandas()[["doc_id", "lang"]], left_on="key", right_on="doc_id")
    assert (got.lang_id == got.lang).mean() > 0.98 and got.kept.mean() > 0.98
    hidden = docs.withColumn("lang", F.when(F.col("doc_id") % 2 == 0, F.col("lang")))
    got = langid.identify(langid.document_evidence(hidden)).toPandas().merge(docs.toPandas()[["doc_id", "lang"]], left_on="key", right_on="doc_id")
    assert (got.lang_id == got.lang).mean() > 0.95
    o, rows = odd
    assert langid.identify(langid.document_evidence(o)).count() == len(rows)
    assert langid.keep_identified(o).columns == o.columns
    assert langid.identify(langid.document_evidence(none)).count() == 0
    unknown = spark.createDataFrame([(1, "abc", None, "s", 1, "k", None)], SCHEMA)
    assert langid.identify(langid.document_evidence(unknown)).first().kept


def test_op8_texts_without_blanks(spark):
    """Texts of one long word each that begin and end alike; only their middle tells the languages apart."""
    random.seed(8)
    letters = {"ja": "のはがをにでとしたるもいすかな", "zh": "的是不了在人有我他这个们来到时"}
    rows = []
    for i in range(120):
        lang = ("ja", "zh")[i // 2 % 2]
        rows.append((i, "一二三四" + "".join(random.choice(letters[lang]) for _ in range(400)) + "五六七。", lang if i % 2 else None, None, None, None, None))
    got = {r.key: r for r in langid.identify(langid.document_evidence(spark.createDataFrame(rows, SCHEMA))).collect()}
    assert all(got[i].lang_id == ("ja", "zh")[i // 2 % 2] and got[i].kept for i in range(120))


def test_op8_grams_are_taken_at_every_position(monkeypatch):
    monkeypatch.setattr(langid, "BLOCK", 7)
    texts = ["", "ab", "Abcdefghijklmnop qrs", "xyz", "t" * 40, "漢字" * 9]
    ((_, _, data, offsets),) = textops.text_slices(pa.array(texts))
    n = np.sum([np.bincount(owner, minlength=len(texts)) for _, owner in langid._grams(data, offsets)], axis=0)
    want = [sum(1 + (len(w) - 1 if len(w) >= 3 else 0) for w in (x.encode() for x in ALNUM_WORDS.findall(low(t)))) for t in texts]
    assert n.tolist() == want


def test_op8_every_declared_language(spark):
    """Seventy rare languages beside the four common ones, each declared twice, and a third text that declares none."""
    random.seed(9)
    rows = []
    for i in range(70):
        letters = random.sample("abcdefghijklmnopqrstuvwxyzàçéëîïôùûüßñøåæœžšč", 12)
        words = ["".join(random.choice(letters) for _ in range(random.randint(3, 8))) for _ in range(40)]
        rows += [(10**6 + 3 * i + k, " ".join(random.choice(words) for _ in range(80)), f"x{i:02}" if k < 2 else None, None, None, None, None) for k in range(3)]
    common = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang", "source")
    docs = common.unionByName(spark.createDataFrame(rows, SCHEMA).select(common.columns))
    got = {r.key: r for r in langid.identify(langid.document_evidence(docs)).collect()}
    assert all(got[r[0]].lang_id == f"x{(r[0] - 10**6) // 3:02}" and got[r[0]].kept for r in rows)
    known = common.select("doc_id", "lang").where("lang IS NOT NULL").collect()
    assert sum(got[r.doc_id].lang_id == r.lang for r in known) > 0.95 * len(known)


def test_op8_variants_are_one_language(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").withColumn("lang", F.when(F.col("doc_id") % 3 == 0, F.concat(F.upper("lang"), F.lit("-XX"))).when(F.col("doc_id") % 3 == 1, F.concat("lang", F.lit("_yy"))).otherwise(F.col("lang")))
    got = langid.identify(langid.document_evidence(docs)).toPandas().merge(docs.toPandas()[["doc_id", "lang"]], left_on="key", right_on="doc_id")
    assert (got.lang_id == got.lang.str[:2].str.lower()).mean() > 0.98 and got.kept.mean() > 0.98


def test_op8_rows_that_share_an_id_are_judged_apart(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").where("length(text) > 200").select("doc_id", "text", "lang", "source")
    one = docs.where("lang = 'en'").limit(1).select(F.lit(7).cast("long").alias("doc_id"), "text", "lang", "source")
    other = docs.where("lang <> 'en'").limit(1)
    others = other.withColumn("doc_id", F.lit(7).cast("long")).unionByName(other.withColumn("doc_id", F.lit(None).cast("long")))
    both = docs.where("doc_id <> 7").unionByName(one).unionByName(others)
    kept = langid.keep_identified(both, accept=["en"]).collect()
    assert [r.lang for r in kept if r.doc_id == 7] == ["en"] and all(r.doc_id is not None for r in kept)


def test_op8_posterior_against_brute_force(spark):
    """Counts, trust, priors and posterior put together with plain loops, over rows with suffixes and hosts."""
    random.seed(14)
    words = {"aa": ["kala", "mora", "tiva"], "bb": ["zunk", "frok", "blat"]}
    rows = []
    for i in range(40):
        lang = ("aa", "bb")[i % 2]
        rows.append((i, " ".join(random.choice(words[lang]) for _ in range(12)) if i % 7 else "", lang if i % 3 else None, ("x", "y", None)[i % 3], f"h{i % 5}"))
    df = spark.createDataFrame(rows, "key long, text string, declared string, suffix string, host string")
    got = {r.key: (r.lang_id, r.confidence) for r in langid.identify(df).collect()}
    langs = ["aa", "bb"]
    grams = {}
    for k, t, *_ in rows:
        ((_, _, data, offsets),) = textops.text_slices(pa.array([t]))
        grams[k] = [int(g) for gram, _ in langid._grams(data, offsets) for g in gram]
    counts = {x: Counter(g for k, _, d, *_ in rows if d == x for g in grams[k]) for x in langs}
    log = lambda x, g: np.log((counts[x][g] + 0.5) / (sum(counts[x].values()) + 0.5 * langid.GRAMS))
    text, best = {}, {}
    for k, *_ in rows:
        raw = [sum(log(x, g) for g in grams[k]) for x in langs]
        text[k] = [max(langid.TEMPER * (v - max(raw)), -langid.BOUND) for v in raw]
        best[k] = None if text[k][0] == text[k][1] else int(np.argmax(text[k]))
    trust = [[0.1 + (i == j) + sum(d == langs[i] and best[k] == j for k, _, d, *_ in rows) for j in range(2)] for i in range(2)]
    world = [1.0 + sum(best[k] == j for k, *_ in rows) for j in range(2)]
    world = [w / sum(world) for w in world]
    for k, _, d, s, h in rows:
        count = lambda at, value: [sum(best[r[0]] == j for r in rows if (r[at] or "") == (value or "")) for j in range(2)]
        suffix, host = count(3, s), count(4, h)
        host = [n - (best[k] == j) for j, n in enumerate(host)]
        parent = [(suffix[j] + langid.ALPHA * world[j]) / (sum(suffix) + langid.ALPHA) for j in range(2)]
        prior = [(host[j] + langid.ALPHA * parent[j]) / (sum(host) + langid.ALPHA) for j in range(2)]
        said = [np.log(trust[langs.index(d)][j] / sum(trust[i][j] for i in range(2))) if d else 0.0 for j in range(2)]
        post = np.exp([text[k][j] + said[j] + np.log(prior[j]) for j in range(2)])
        post /= post.sum()
        assert got[k][0] == langs[int(post.argmax())] and abs(got[k][1] - post.max()) < 1e-5


def test_op8_every_suffix_counts(spark):
    """Three hundred suffixes of ten pages each; a page without text follows its own suffix."""
    rows = []
    for i in range(300):
        lang, text = (("aa", "kala mora tiva"), ("bb", "zunk frok blat"))[i % 2]
        rows += [(10 * i + k, text if k else "", lang if k else None, f"s{i:03}", f"h{i}-{k}") for k in range(10)]
    got = {r.key: r.lang_id for r in langid.identify(spark.createDataFrame(rows, "key long, text string, declared string, suffix string, host string")).collect()}
    assert all(got[10 * i] == ("aa", "bb")[i % 2] for i in range(300))


def test_op8_odd_pages(spark):
    rows = [(1, None, None, "a"), (2, "http://x.fr/", None, "b"), (3, None, "<html lang='fr'><p>bonjour tout le monde</html>", "c"), (3, "http://y.fr/", "<p>le chat", None), (None, "nothing", "", "d")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, suffix string")
    assert langid.identify(langid.page_evidence(pages)).count() == len(rows)
    assert langid.identify(langid.page_evidence(pages.limit(0))).count() == 0


def test_op8_pages(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    got = langid.identify(langid.page_evidence(pages)).collect()
    declared = {r.page_id: re.search(r'lang="(\w+)"', r.html)[1] for r in pages.collect()}
    assert sum(r.lang_id == declared[r.key] for r in got) > 0.95 * len(declared)


def brute_hits(docs, items, window=10):
    patterns: dict[tuple, set] = {}
    for i, t in items:
        w = ALNUM_WORDS.findall(low(t))
        m = min(window, len(w))
        for k in range(len(w) - m + 1 if m else 0):
            patterns.setdefault(tuple(w[k : k + m]), set()).add(str(i))
    out = []
    for d, t in docs:
        w = ALNUM_WORDS.findall(low(t))
        hit, found = set(), set()
        for m in {len(p) for p in patterns}:
            for k in range(len(w) - m + 1):
                own = patterns.get(tuple(w[k : k + m]))
                if own:
                    found |= own
                    hit.update(range(k, k + m))
        out.append((str(d), len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)))
    return sorted(out)


@pytest.mark.parametrize("block", [1 << 19, 30])
def test_op9_hits(spark, odd, none, block):
    docs, rows = odd
    items = [(10, rows[80][1][:300]), (9, "a b c d e f g h i j k l"), (100, "one"), (2, None), (3, ""), (4, "two words"), (5, "a b c d e f g h i j k l"), (11, " ".join(rows[40][1].split()[3:16])), (12, "漢字 ñ")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.report(decontaminate.find_overlaps(docs, bench, block_words=block)).collect()
    assert sorted((str(r.doc_id), r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got) == brute_hits([(r[0], r[1]) for r in rows], items)
    kept = decontaminate.keep_clean(docs, bench)
    assert kept.columns == docs.columns and kept.count() == sum(not r.contaminated for r in got)
    empty = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.find_overlaps(docs, empty).where("size(spans) > 0").count() == 0
    assert decontaminate.find_overlaps(none, bench).count() == 0


def test_op9_search_against_brute_force():
    random.seed(9)
    words = list("abcd")
    items = [(i, " ".join(random.choice(words) for _ in range(random.randint(1, 14)))) for i in range(30)]
    docs = [(i, " ".join(random.choice(words) for _ in range(random.randint(0, 400)))) for i in range(60)]
    for window in (1, 2, 3, 10):
        tables = decontaminate.build([(str(i), t) for i, t in items], window)
        got = []
        for lo, hi, data, offsets in textops.text_slices(pa.array([t for _, t in docs]), 2000):
            w, hit, pairs = decontaminate.occurrences(tables, data, offsets)
            for d in range(hi - lo):
                own = sorted(str(items[i][0]) for e, i in pairs if e == d)
                n = int(hit[w.first[d] : w.first[d + 1]].sum())
                got.append((str(lo + d), int(w.counts()[d]), n, len(own), hashlib.sha256(",".join(own).encode()).hexdigest(), n > 0))
        assert sorted(got) == brute_hits(docs, items, window)


def test_op10_places(spark, odd, none):
    docs, rows = odd
    got = packing.pack_documents(docs).toPandas()
    plain = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = []
    for r in rows:
        ids = np.array(plain.encode(r[1] or "", add_special_tokens=False).ids + [0], "<u4")
        want += [(str(r[0]), k, a, len(ids[a : a + 2048]), zlib.crc32(ids[a : a + 2048].tobytes())) for k, a in enumerate(range(0, len(ids), 2048))]
    own = [(str(int(d)) if pd.notna(d) else "None", k, a, n, c) for d, k, a, n, c in zip(got.doc_id, got.piece, got.start, got.length, got.ids_crc32, strict=True)]
    assert sorted(own) == sorted(want)
    for _, g in got.sort_values("offset").groupby("sequence_id"):
        assert g.offset.tolist() == [0, *np.cumsum(g.length)[:-1]] and g.length.sum() <= 2048
    assert got.sequence_id.nunique() <= -(-got.length.sum() // 2048) + 1
    assert packing.pack_documents(none).count() == 0


def test_op10_plans():
    rng = np.random.default_rng(1)
    for make in (lambda: rng.integers(1, 2049, 3000), lambda: rng.integers(1000, 1100, 2000), lambda: np.minimum(rng.geometric(0.002, 20_000), 2048), lambda: np.array([2048, 1, 1]), lambda: np.array([], int)):
        lengths = make()
        hist = np.bincount(lengths, minlength=2049)
        plan = packing.plan(hist)
        used = np.zeros(2049, int)
        for pattern, n in plan:
            assert n > 0 and sum(x * k for x, k in pattern) <= 2048
            for x, k in pattern:
                used[x] += n * k
        assert (used == hist).all()
    lengths = np.minimum(rng.geometric(0.002, 50_000), 2048)
    plan = packing.plan(np.bincount(lengths, minlength=2049))
    assert sum(n for _, n in plan) <= 1.002 * lengths.sum() / 2048 + 1


def test_op10_sequences(spark, odd):
    docs, _ = odd
    pieces = packing.stored(packing.cut_pieces(docs.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"]), _tokenizer_assets.path("word_bpe_49k.json")), "pieces")
    packed = packing.stored(packing.pack(pieces), "packed")
    seqs = packing.sequences(packed, pieces).collect()
    assert all(len(r.ids) == 4 * r.n_tokens <= 4 * 2048 for r in seqs) and sum(r.n_tokens for r in seqs) == pieces.agg(F.sum("length")).first()[0]


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [tuple(r) for r in docs.select("doc_id", "text").orderBy("doc_id").collect()]
    a = {r.doc_id for r in corpus_pipeline.quality(spark, docs, SF).collect()}
    assert a == {r.doc_id for r in quality.Cascade().annotate(docs).where("kept").collect()}
    kept = docs.where(F.col("doc_id").isin(sorted(a)))
    c = {r.doc_id for r in corpus_pipeline.near_duplicates(spark, kept, SF).collect()}
    assert c == {x for _, i, _, x in brute_classes([(d, t) for d, t in rows if d in a])}
    items = [tuple(r) for r in spark.read.parquet(f"{SF}/benchmark.parquet").select("item_id", "text").collect()]
    d = {r.doc_id for r in corpus_pipeline.decontamination(spark, docs, SF).collect()}
    assert d == {int(h[0]) for h in brute_hits(rows, items) if not h[5]}
    final = corpus_pipeline.run(spark, SF).toPandas()
    assert set(final.doc_id) <= a & d and len(final)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "language ID", "n-gram Jaccard join", "benchmark decontamination", "best-fit packing"]


def test_pipeline_on_empty_table(spark):
    import corpus_pipeline

    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
        assert docs.count() == 0

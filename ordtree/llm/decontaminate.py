"""Benchmark decontamination by shift-table search for many patterns at once.

Patterns are windows of words of the benchmark items. For patterns of one length a
shift table, addressed by a hash of the last two words under the search window,
says how far the window may move on without passing an occurrence; where it says
0, a bucket of the same hash lists the patterns that end in these two words, and
their words are compared. All cursors of a batch of texts move together as numpy
arrays.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.scratch import stored
from ordtree.llm.textops import LOWER, NOT_ALNUM, U64, mix, split_words, text_slices

WINDOW = 10
#: Words of benchmark text in one search; a larger benchmark is searched in several such blocks.
BLOCK_WORDS = 1 << 19
STRIDE = 96


def _pair(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return mix(a * U64(0xD6E8FEB86659FD93) + b * U64(0xA0761D6478BD642F))


@dataclass
class Patterns:
    """The search tables of one pattern length: word hashes, shifts, and patterns sorted by suffix block."""

    length: int
    words: np.ndarray  # (patterns, length) hashes
    texts: list[bytes]  # the same windows, words joined by a space
    items: list[np.ndarray]  # positions of the items that have each pattern
    shift: np.ndarray
    suffix: np.ndarray
    order: np.ndarray

    @classmethod
    def of(cls, length: int, found: dict[bytes, tuple[np.ndarray, set[int]]]) -> Patterns:
        words = np.stack([w for w, _ in found.values()])
        block = min(2, length)
        size = 1 << max(8, int(np.ceil(np.log2(len(words) * length * 4))))
        shift = np.full(size, length - block + 1, np.int64)
        for at in range(length - block + 1):
            np.minimum.at(shift, (cls._block(words, at, block) & U64(size - 1)).astype(np.int64), length - block - at)
        last = cls._block(words, length - block, block)
        order = np.argsort(last, kind="stable")
        return cls(length, words, list(found), [np.array(sorted(i)) for _, i in found.values()], shift, last[order], order)

    @staticmethod
    def _block(words: np.ndarray, at: int, block: int) -> np.ndarray:
        return _pair(words[:, at], words[:, at + 1]) if block == 2 else mix(words[:, at])

    def search(self, hashes: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(start word, pattern) of every occurrence within the texts that begin at the words ``first``."""
        m, block = self.length, min(2, self.length)
        none = np.empty(0, np.int64)
        if len(hashes) < m:
            return none, none
        blocks = _pair(hashes[:-1], hashes[1:]) if block == 2 else mix(hashes)
        slot = (blocks & U64(len(self.shift) - 1)).astype(np.int64)
        lo, hi = first[:-1], np.maximum(first[1:] - m + 1, first[:-1])  # window starts of each text
        n = (hi - lo + STRIDE - 1) // STRIDE
        text = np.repeat(np.arange(len(lo)), n)
        at = lo[text] + (np.arange(len(text)) - np.repeat(np.cumsum(n) - n, n)) * STRIDE
        end = np.minimum(at + STRIDE, hi[text])
        starts, patterns = [], []
        while len(at):
            step = self.shift[slot[at + m - block]]
            stop = at[step == 0]
            if len(stop):
                ends = blocks[stop + m - block]
                a, b = np.searchsorted(self.suffix, ends, "left"), np.searchsorted(self.suffix, ends, "right")
                reps = b - a
                where = np.repeat(stop, reps)
                which = self.order[np.repeat(a, reps) + np.arange(len(where)) - np.repeat(np.cumsum(reps) - reps, reps)]
                equal = np.ones(len(where), bool)
                for k in range(m):
                    equal &= hashes[where + k] == self.words[which, k]
                starts.append(where[equal])
                patterns.append(which[equal])
            at = at + np.maximum(step, 1)
            on = at < end
            at, end = at[on], end[on]
        return (np.concatenate(starts), np.concatenate(patterns)) if starts else (none, none)


def build(items: list[tuple[str, str | None]], window: int = WINDOW) -> list[Patterns]:
    """Search tables for (item id, text); an item with fewer words than ``window`` is one pattern, without words none."""
    by_length: dict[int, dict] = {}
    for lo, hi, data, offsets in text_slices(pa.array([t for _, t in items], pa.string())):
        words = split_words(data, offsets, NOT_ALNUM, lower=True)
        low = LOWER[data]
        for i in range(lo, hi):
            a, b = int(words.first[i - lo]), int(words.first[i - lo + 1])
            own = [low[s:e].tobytes() for s, e in zip(words.start[a:b].tolist(), words.end[a:b].tolist(), strict=True)]
            size = min(window, b - a)
            for k in range(b - a - size + 1 if size else 0):
                entry = by_length.setdefault(size, {}).setdefault(b" ".join(own[k : k + size]), (words.hash[a + k : a + k + size], set()))
                entry[1].add(i)
    return [Patterns.of(m, found) for m, found in sorted(by_length.items())]


def occurrences(tables: list[Patterns], data: np.ndarray, offsets: np.ndarray):
    """(words, hit flag of each word, sorted distinct (text, item) pairs), every occurrence confirmed on its letters."""
    words = split_words(data, offsets, NOT_ALNUM, lower=True)
    edge = np.zeros(len(words.hash) + 1, np.int64)
    pairs: set[tuple[int, int]] = set()
    for table in tables:
        starts, which = table.search(words.hash, words.first)
        owners = np.searchsorted(words.first, starts, "right") - 1
        for s, p, d in zip(starts.tolist(), which.tolist(), owners.tolist(), strict=True):
            text = b" ".join(LOWER[data[a:b]].tobytes() for a, b in zip(words.start[s : s + table.length].tolist(), words.end[s : s + table.length].tolist(), strict=True))
            if text == table.texts[p]:
                edge[s] += 1
                edge[s + table.length] -= 1
                pairs.update((d, i) for i in table.items[p].tolist())
    return words, np.cumsum(edge)[:-1] > 0, sorted(pairs)


def item_blocks(benchmark: DataFrame, id_col: str, text_col: str, block_words: int = BLOCK_WORDS) -> Iterator[list[tuple[str, str | None]]]:
    """The items in blocks of bounded size, one at a time, read one partition at a time; a null id counts as the empty string."""
    block, size = [], 0
    rows = benchmark.select(F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("i"), F.col(text_col).cast("string").alias("t")).where("t IS NOT NULL")
    for r in rows.toLocalIterator():
        if size > block_words:
            yield block
            block, size = [], 0
        block.append((r.i, r.t))
        size += len(r.t) // 2 + 1
    yield block


SPANS = "doc_id long, n_words long, spans array<struct<first:long,last:long>>, items array<string>"


def find_overlaps(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, block_words: int = BLOCK_WORDS) -> DataFrame:
    """doc_id, n_words, spans of hit words (first and last word, maximal, ascending), items with occurring windows.

    Null and empty texts have no words. Repeated document rows stay; a document id in
    several rows is reported once for each. A block of benchmark items, of a size bounded
    by ``block_words``, is broadcast and searched over all documents. A larger benchmark
    takes a pass for each block; their finds are joined row by row.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    blocks = item_blocks(benchmark, item_col, item_text_col, block_words)
    first, second = next(blocks), next(blocks, None)
    if second is None:
        return rows.mapInArrow(_search(spark, first, window), SPANS)
    # Texts are written once, with a number for each row; what a block finds is a small table.
    rows = stored(rows.withColumn("row", F.monotonically_increasing_id()), "numbered")
    found = stored(rows.mapInArrow(_search(spark, first, window, "row"), f"row long, {SPANS}"), "overlaps")
    for block in chain([second], blocks):
        more = rows.mapInArrow(_search(spark, block, window, "row"), f"row long, {SPANS}").where("size(spans) > 0")
        more = stored(more, "overlaps-more").select("row", F.col("spans").alias("spans2"), F.col("items").alias("items2"))
        both = found.join(more, "row", "left").withColumn("items", F.array_union("items", F.coalesce("items2", F.expr("CAST(array() AS array<string>)"))))
        found = stored(both.withColumn("spans", _joined(F.col("spans"), F.col("spans2"))).drop("spans2", "items2"), "overlaps")
    return found.drop("row")


def _joined(a: Column, b: Column) -> Column:
    """Maximal runs that cover two lists of runs."""
    every = F.array_sort(F.concat(a, F.coalesce(b, F.expr("CAST(array() AS array<struct<first:long,last:long>>)"))))
    last = lambda acc: F.element_at(acc, -1)
    touch = lambda acc, x: (F.size(acc) > 0) & (F.get(acc, F.size(acc) - 1)["last"] + 1 >= x["first"])
    grown = lambda acc, x: F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), F.array(F.struct(last(acc)["first"].alias("first"), F.greatest(last(acc)["last"], x["last"]).alias("last"))))
    return F.aggregate(every, F.expr("CAST(array() AS array<struct<first:long,last:long>>)"), lambda acc, x: F.when(touch(acc, x), grown(acc, x)).otherwise(F.concat(acc, F.array(x))))


def _search(spark: SparkSession, items: list[tuple[str, str | None]], window: int, *carry: str):
    """A batch function that searches one block; ``carry`` names columns that go along."""
    sent = spark.sparkContext.broadcast((build(items, window), [i for i, _ in items]))
    span = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))

    def run(batches):
        tables, names = sent.value
        for batch in batches:
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                kept = [batch.column(c).slice(lo, hi - lo) for c in (*carry, "doc_id")]
                spans, found = [[] for _ in range(hi - lo)], [set() for _ in range(hi - lo)]
                words, hit, pairs = occurrences(tables, data, offsets)
                for d, i in pairs:
                    found[d].add(names[i])
                for d in {d for d, _ in pairs}:
                    spans[d] = _runs(hit[words.first[d] : words.first[d + 1]])
                yield pa.RecordBatch.from_arrays([*kept, pa.array(words.counts(), pa.int64()), pa.array(spans, span), pa.array([sorted(i) for i in found], pa.list_(pa.string()))], [*carry, "doc_id", "n_words", "spans", "items"])

    return run


def _runs(hit: np.ndarray) -> list[dict]:
    """Maximal runs of hit words."""
    edge = np.diff(np.concatenate([[0], hit.astype(np.int8), [0]]))
    return [{"first": a, "last": b - 1} for a, b in zip(np.flatnonzero(edge == 1).tolist(), np.flatnonzero(edge == -1).tolist(), strict=True)]


def report(found: DataFrame) -> DataFrame:
    """Counts and the digest of item ids of each document."""
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["last"] - s["first"] + 1)
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(F.array_sort(F.array_distinct("items")), ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))


def keep_clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """The documents without an occurrence, with all their columns. Null and empty texts stay; each row is judged by its own text."""
    at = docs.columns.index(text_col)
    for items in item_blocks(benchmark, "item_id", "text"):
        docs = docs.mapInArrow(_clean(docs.sparkSession.sparkContext.broadcast(build(items, window)), at), docs.schema)
    return docs


def _clean(sent, at: int):
    def run(batches):
        for batch in batches:
            for lo, hi, data, offsets in text_slices(batch.column(at)):
                bad = np.zeros(hi - lo, bool)
                bad[[d for d, _ in occurrences(sent.value, data, offsets)[2]]] = True
                yield batch.slice(lo, hi - lo).filter(pa.array(~bad))

    return run


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(find_overlaps(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet")))


_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = f"regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
OP9_SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
bw AS (SELECT item, least({WINDOW}, len(w)) AS m, array_to_string(w[i:i + least({WINDOW}, len(w)) - 1], ' ') AS g FROM (SELECT *, unnest(range(1, len(w) - least({WINDOW}, len(w)) + 2)) AS i FROM b WHERE len(w) > 0)),
dw AS (SELECT doc_id, m, i, array_to_string(w[i:i + m - 1], ' ') AS g FROM (SELECT doc_id, w, m, unnest(range(1, len(w) - m + 2)) AS i FROM d, (SELECT DISTINCT m FROM bw) WHERE len(w) >= m)),
o AS (SELECT dw.doc_id, dw.m, dw.i, bw.item FROM dw JOIN bw ON dw.m = bw.m AND dw.g = bw.g),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + m)) AS p FROM o) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM o) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, n_hit IS NOT NULL AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)"""

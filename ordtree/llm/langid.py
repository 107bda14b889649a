"""Language identification by fusing evidence: text, declared language, address suffix and host.

Text likelihoods are hashed character n-grams (multinomial, smoothed) counted over
all texts that declare a language. How far a declaration or a suffix can be trusted
is counted too, against the text's own best guess. A host's prior is smoothed
towards its suffix's, and that towards the corpus's; all three come from grouped
aggregations. The posterior is their normalised product.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.scratch import stored
from ordtree.llm.textops import BLOCK, LOWER, NOT_ALNUM, U64, mix, split_words, text_slices

GRAMS = 1 << 15
SLICES = 32
#: A declaration's primary language; what follows (region, script) names a variant of it.
VARIANT = r"^([a-z]{2,3})[-_].*$"
#: The text's log-likelihood is scaled by this and bounded, as n-grams overlap and aren't independent.
TEMPER, BOUND = 0.25, 30.0
ALPHA = 20.0
CONFIDENT = 0.6


def _grams(data: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Blocks of (gram, owner): hashed runs of three bytes at every position of every word, the first and last of a word marked, and whole words.

    A word may be a whole text (writing without blanks), so the runs are taken block by block.
    """
    words = split_words(data, offsets, NOT_ALNUM, lower=True)
    low = np.append(LOWER[data], np.zeros(2, np.uint8))
    owner = words.owner()
    yield _slot(mix(words.hash)), owner  # whole words, for the frequent ones
    ok = words.end - words.start >= 3
    s, e = words.start[ok], words.end[ok]
    yield _slot(mix(_runs(low, e - 3) + U64(1 << 31))), owner[ok]
    # 1 where a run begins that stays in its word.
    turn = np.zeros(len(data) + 1, np.int8)
    turn[s] = 1
    turn[e - 2] = -1
    inside = np.cumsum(turn, dtype=np.int8)
    for lo in range(0, len(data), BLOCK):
        p = lo + np.flatnonzero(inside[lo : lo + BLOCK])
        code = _runs(low, p) + (turn[p] == 1).astype(U64) * U64(1 << 30)
        yield _slot(mix(code)), np.searchsorted(offsets, p, "right") - 1


def _runs(low: np.ndarray, p: np.ndarray) -> np.ndarray:
    return low[p].astype(U64) | low[p + 1].astype(U64) << U64(8) | low[p + 2].astype(U64) << U64(16)


def _slot(h: np.ndarray) -> np.ndarray:
    return (h & U64(GRAMS - 1)).astype(np.int64)


@dataclass
class TextModel:
    languages: list[str]
    logs: np.ndarray  # (languages, GRAMS)

    def likelihoods(self, data, offsets) -> np.ndarray:
        """(texts, languages): scaled log-likelihoods, the best of each text at 0."""
        n = len(offsets) - 1
        out = np.zeros((n, len(self.languages)))
        for gram, owner in _grams(data, offsets):
            for i, row in enumerate(self.logs):
                out[:, i] += np.bincount(owner, row[gram], n)
        out = TEMPER * (out - out.max(1, keepdims=True)) if out.size else out
        return np.maximum(out, -BOUND)


def train(rows: DataFrame, languages: list[str]) -> TextModel:
    """Count n-grams of every text of ``rows`` (text, declared) that declares one of ``languages``."""
    index = {x: i for i, x in enumerate(languages)}

    def run(batches):
        total: dict[int, np.ndarray] = {}  # of the languages that this task meets
        for batch in batches:
            own = np.array([index.get(x, -1) for x in batch.column("declared").to_pylist()], np.int64)
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                for gram, owner in _grams(data, offsets):
                    lang = own[lo:hi][owner]
                    keep = lang >= 0
                    met, place = np.unique(own[lo:hi], return_inverse=True)
                    n = np.bincount(place[owner][keep] * GRAMS + gram[keep], minlength=len(met) * GRAMS).reshape(-1, GRAMS)
                    for i, row in zip(met.tolist(), n, strict=True):
                        if i >= 0:
                            total[i] = total[i] + row if i in total else row.copy()
        for i, row in total.items():
            for k, part in enumerate(np.split(row, SLICES)):
                if part.any():
                    yield pa.RecordBatch.from_arrays([pa.array([i], pa.int32()), pa.array([k], pa.int32()), pa.array([part.astype("<i8").tobytes()], pa.binary())], ["lang", "slice", "n"])

    def add(pdf):
        n = np.sum([np.frombuffer(x, "<i8") for x in pdf["n"]], axis=0)
        return pdf.iloc[:1].assign(n=[n.tobytes()])

    counts = np.zeros((len(languages), GRAMS))
    width = GRAMS // SLICES
    if languages:
        for r in rows.mapInArrow(run, "lang int, slice int, n binary").groupBy("lang", "slice").applyInPandas(add, "lang int, slice int, n binary").collect():  # a fixed number of counters for each language
            counts[r.lang, r.slice * width : (r.slice + 1) * width] = np.frombuffer(r.n, "<i8")
    counts += 0.5
    counts /= counts.sum(1, keepdims=True)
    return TextModel(languages, np.log(counts, out=counts))


def _softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def identify(rows: DataFrame, accept: list[str] | None = None, confident: float = CONFIDENT) -> DataFrame:
    """Fuse the evidence of ``rows`` (key, text, declared, suffix, host; all but key may be null).

    Every declared language is known, however rare; variants (en-us, en_GB) count as their
    primary language.

    Returns key, lang_id, confidence, kept. Without any evidence the corpus's own shares
    decide. A row is kept if its language is accepted (null: every language known) and
    its posterior reaches ``confident``. Hosts' counts are joined by a shuffle that can be
    split at run time, so a host with a third of all rows does no harm. Without any
    declared language in the input nothing is known: lang_id is null and all is kept. A
    null or empty text is no evidence. Repeated rows are judged each, an empty table gives
    no rows.
    """
    spark = rows.sparkSession
    declared = F.regexp_replace(F.lower(F.trim("declared")), VARIANT, "$1")
    rows = rows.select("key", F.col("text").cast("string").alias("text"), F.when(declared != "", declared).alias("declared"), F.coalesce("suffix", F.lit("")).alias("suffix"), F.coalesce("host", F.lit("")).alias("host"))
    known = [r.declared for r in rows.where("declared IS NOT NULL").select("declared").distinct().collect()]  # a row for each language
    if not known:
        return rows.select("key", F.lit(None).cast("string").alias("lang_id"), F.lit(0.0).alias("confidence"), F.lit(True).alias("kept"))
    model = spark.sparkContext.broadcast(train(rows, sorted(known)))
    languages = sorted(known)

    def read(batches):
        for batch in batches:
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                ll = model.value.likelihoods(data, offsets)
                flat = (ll.max(1) - ll.min(1)) == 0
                best = np.where(flat, -1, ll.argmax(1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(lo, hi - lo) for c in ("key", "declared", "suffix", "host")), pa.array(best), pa.array(list(ll), pa.list_(pa.float64()))], ["key", "declared", "suffix", "host", "best", "text_ll"])

    key_type = rows.schema["key"].dataType.simpleString()
    seen = stored(rows.mapInArrow(read, f"key {key_type}, declared string, suffix string, host string, best int, text_ll array<double>"), "text-evidence")
    guessed = seen.where("best >= 0")
    n = len(languages)
    # How often a declared language goes with the text's own guess.
    trust = np.full((n, n), 0.1) + np.eye(n)
    place = {x: i for i, x in enumerate(languages)}
    for r in guessed.where("declared IS NOT NULL").groupBy("declared", "best").count().collect():
        trust[place[r.declared], r.best] += r["count"]
    says = {x: np.log(trust[i] / trust.sum(0)) for i, x in enumerate(languages)}
    world = np.full(n, 1.0)
    for r in guessed.groupBy("best").count().collect():
        world[r.best] += r["count"]
    world /= world.sum()
    # Guesses of each host and of each suffix, however many there are, side by side for each pair that occurs: rows are
    # joined once, by a shuffle that can be split at run time, or by broadcast where the pairs turn out to be few.
    counts = lambda c: guessed.groupBy(c, "best").count().groupBy(c).agg(F.map_from_entries(F.collect_list(F.struct("best", "count"))).alias("own")).select(c, spread.alias(f"{c}_n"))
    spread = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.coalesce(F.try_element_at("own", i), F.lit(0)).cast("double"))
    none = F.array_repeat(F.lit(0.0), n)
    pairs = seen.select("host", "suffix").distinct().join(counts("host"), "host", "left").join(counts("suffix"), "suffix", "left")
    pairs = pairs.select("host", "suffix", F.coalesce("host_n", none).alias("host_n"), F.coalesce("suffix_n", none).alias("suffix_n"))
    # Stored, so that its size is known, and apart from the rows, so that a hot host's can be split.
    with_host = seen.join(stored(pairs, "host-evidence"), ["host", "suffix"]).select("key", "declared", "best", "text_ll", "host_n", "suffix_n")

    def fuse(batches):
        for batch in batches:
            m = batch.num_rows
            if not m:
                continue
            ll = np.array(batch.column("text_ll").to_pylist(), float).reshape(m, n)
            host, suffix = (np.array(batch.column(f"{c}_n").to_pylist(), float).reshape(m, n) for c in ("host", "suffix"))
            best = batch.column("best").to_numpy()
            host[np.arange(m)[best >= 0], best[best >= 0]] -= 1  # a row's own guess isn't evidence about itself
            parent = (suffix + ALPHA * world) / (suffix.sum(1, keepdims=True) + ALPHA)
            prior = (host + ALPHA * parent) / (host.sum(1, keepdims=True) + ALPHA)
            said = np.array([says.get(x, np.zeros(n)) for x in batch.column("declared").to_pylist()])
            post = _softmax(ll + said + np.log(np.maximum(prior, 1e-12)))
            at = post.argmax(1)
            sure = post[np.arange(m), at].round(6)
            yield pa.RecordBatch.from_arrays([batch.column("key"), pa.array([languages[i] for i in at]), pa.array(sure)], ["key", "lang_id", "confidence"])

    fused = with_host.mapInArrow(fuse, f"key {key_type}, lang_id string, confidence double")
    wanted = F.col("lang_id").isin([re.sub(VARIANT, r"\1", x.strip().lower()) for x in accept]) if accept is not None else F.lit(True)
    return fused.withColumn("kept", wanted & (F.col("confidence") >= confident))


def document_evidence(docs: DataFrame, key: Column | None = None) -> DataFrame:
    """A document declares ``lang``; its source stands for the host; it has no address and so no suffix."""
    return docs.select((F.col("doc_id") if key is None else key).alias("key"), "text", F.col("lang").alias("declared"), F.lit(None).cast("string").alias("suffix"), F.col("source").alias("host"))


def page_evidence(pages: DataFrame) -> DataFrame:
    """Markup declares its language in the root element; host and suffix come from the address; tags aren't text.

    Null markup has no text and no declaration; a null address, or one without `://`, has an empty host and suffix.
    """
    from ordtree.llm.urls import host_of

    body = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " "), r"(?s)<[^>]*>", " ")
    lang = F.regexp_extract("html", r"""(?i)<html[^>]*?\slang\s*=\s*["']?([a-z]{2,3})""", 1)
    host = host_of(F.col("url"))
    return pages.select(F.col("page_id").alias("key"), body.alias("text"), lang.alias("declared"), F.element_at(F.split(host, r"\."), -1).alias("suffix"), host.alias("host"))


def keep_identified(docs: DataFrame, accept: list[str] | None = None) -> DataFrame:
    """The rows whose language is known and accepted, with all their columns.

    A row is told by its id and all its evidence, so rows that share an id, or have none,
    are judged each by their own text; equal rows are judged alike.
    """
    key = F.struct(F.coalesce(F.col("doc_id").cast("long"), F.lit(0)).alias("id"), F.xxhash64("doc_id", "text", "lang", "source").alias("h"))
    judged = identify(document_evidence(docs, key), accept)
    # Stored, so that its size is known: few keys are broadcast, many are joined by a shuffle.
    bad = stored(judged.where(~F.col("kept")).select(F.col("key.id").alias("_bad_id"), F.col("key.h").alias("_bad_h")).distinct(), "unidentified")
    return docs.join(bad, (key["id"] == F.col("_bad_id")) & (key["h"] == F.col("_bad_h")), "left_anti").select(docs.columns)


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language, posterior and verdict of all documents."""
    return identify(document_evidence(spark.read.parquet(f"{sf_dir}/documents.parquet"))).withColumnRenamed("key", "doc_id")


def language_id_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same of all pages, with the markup's declaration and the address's suffix and host; repeated rows are judged each."""
    return identify(page_evidence(spark.read.parquet(f"{sf_dir}/pages.parquet"))).withColumnRenamed("key", "page_id")

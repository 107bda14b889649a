"""Toxicity: gradient-boosted trees over dense features of a text, with isotonic calibration.

The lexicon (words, and first bytes of words, typical of labelled toxic texts), the
trees and the calibration are each fitted on their own part of a bounded sample of
labelled rows. Scoring reads every whole text once and shuffles nothing.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.textops import LOWER, NOT_ALNUM, U64, byte_class, mix, per_document, split_words, text_slices

#: At most about so many labelled rows are fitted on: the bound of the sample.
SAMPLE_ROWS = 60_000
LEXICON = 4096
LEAST_TEXTS, LEAST_ODDS = 4, 1.6
PREFIXES = (4, 5, 6, 7, 8)
TREES, DEPTH, BINS, RATE = 120, 3, 32, 0.12
TOXIC_AT = 0.7
FOLDS, HELD = 3, 1

#: Second-person words (fixed list: English, German, French, Spanish).
SECOND_PERSON = "you your yours yourself u ur du dich dir dein deine ihr euch tu toi ton ta tes vous votre vos tú ti usted ustedes vuestro".split()
NEAR = 3

_LEET = LOWER.copy()
for _digit, _letter in zip(b"0134578@$!", b"oieastbasi", strict=True):
    _LEET[_digit] = _letter
_LEET_SEP = byte_class([*range(0x21), 0x22, *range(0x25, 0x30), *range(0x3A, 0x40), *range(0x5B, 0x61), *range(0x7B, 0x80)])
_SWAPPED = byte_class(b"0134578@$!")
_UPPER = byte_class(range(65, 91))
_ASCII_LETTER = byte_class([*range(65, 91), *range(97, 123)])
_PUNCT = byte_class([*range(0x21, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x7F)])
_BANG, _ASK, _SYMBOL = byte_class(b"!"), byte_class(b"?"), byte_class(b"#*$%&|<>")


def _tagged(h: np.ndarray, size: int) -> np.ndarray:
    return mix(h ^ U64(size * 0x9E3779B1))


def _grams(data: np.ndarray, offsets: np.ndarray):
    """(words, [hashes of whole words, then of their first bytes; 0 where a word isn't longer than that])."""
    words = split_words(data, offsets, NOT_ALNUM, lower=True)
    out = [words.hash]
    size = words.end - words.start
    for p in PREFIXES:
        own = split_words(data, offsets, NOT_ALNUM, lower=True, prefix=p)
        out.append(np.where(size > p, _tagged(own.hash, p), U64(0)))
    return words, out


@dataclass
class Lexicon:
    hashes: np.ndarray  # sorted
    odds: np.ndarray

    def look(self, h: np.ndarray) -> np.ndarray:
        if not len(self.hashes):
            return np.zeros(len(h))
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        return np.where(self.hashes[at] == h, self.odds[at], 0.0)


def _word_hashes(words: list[str]) -> np.ndarray:
    raw = [w.encode() for w in words]
    data = np.frombuffer(b" ".join(raw), np.uint8)
    return np.sort(split_words(data, np.array([0, len(data)]), NOT_ALNUM, lower=True).hash)


FEATURES = ("log_words", "word_hits", "word_density", "word_odds", "prefix_hits", "prefix_density", "prefix_odds", "best", "distinct", "near_you", "you_density", "capitals", "bangs", "questions", "punctuation", "obfuscated", "obfuscated_hits", "symbols")


def features(lexicon: Lexicon, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """A row of FEATURES for each text."""
    n = len(offsets) - 1
    words, grams = _grams(data, offsets)
    counts = words.counts()
    first, owner = words.first, words.owner()
    size = np.maximum(counts, 1)
    odds = lexicon.look(grams[0])
    start = np.max([lexicon.look(g) for g in grams[1:]], axis=0) if len(words.hash) else np.zeros(0)
    hit = np.maximum(odds, start)
    you = _word_hashes(SECOND_PERSON)
    person = you[np.minimum(np.searchsorted(you, words.hash), len(you) - 1)] == words.hash
    nearby = np.zeros(len(person), bool)
    for k in range(1, NEAR + 1):
        nearby[k:] |= person[:-k] & (owner[k:] == owner[:-k])
        nearby[:-k] |= person[k:] & (owner[:-k] == owner[k:])
    best = np.zeros(n)
    np.maximum.at(best, owner, hit)
    bytes_ = np.maximum(np.diff(offsets), 1)
    pairs = np.unique(mix(words.hash[hit > 0]) ^ mix(owner[hit > 0].astype(U64)), return_index=True)[1]
    distinct = np.bincount(owner[hit > 0][pairs], minlength=n)
    # Words written with digits or signs for letters.
    odd = split_words(data, offsets, _LEET_SEP, lower=True)
    swaps = np.append(0, np.cumsum(_SWAPPED[data], dtype=np.int64))
    letters = np.append(0, np.cumsum(_ASCII_LETTER[data], dtype=np.int64))
    inner = np.maximum(odd.end - 1, odd.start)  # a final sign is punctuation
    mixed = (swaps[inner] > swaps[odd.start]) & (letters[odd.end] > letters[odd.start])
    plain = _LEET[data]
    leet = lexicon.look(split_words(plain, offsets, _LEET_SEP, lower=True).hash) if mixed.any() else np.zeros(len(odd.hash))
    if len(leet) != len(odd.hash):
        leet = np.zeros(len(odd.hash))
    count = lambda codes: per_document(codes[data], offsets)
    whole = per_document(odds > 0, first)
    begun = per_document(start > 0, first)
    columns = [
        np.log1p(counts), whole, 100 * whole / size, np.bincount(owner, odds, n), begun, 100 * begun / size, np.bincount(owner, start, n), best, distinct,
        per_document((hit > 0) & nearby, first), 100 * per_document(person, first) / size, count(_UPPER) / np.maximum(count(_ASCII_LETTER), 1),
        100 * count(_BANG) / size, 100 * count(_ASK) / size, count(_PUNCT) / bytes_, 100 * per_document(mixed, odd.first) / size, per_document(mixed & (leet > 0), odd.first), 100 * count(_SYMBOL) / size,
    ]
    return np.stack([np.asarray(c, float) for c in columns], 1)


class Trees:
    """Logistic gradient boosting with depth-limited trees over quantile bins, all in numpy."""

    def __init__(self, base: float = 0.0):
        self.base, self.trees = base, []

    def fit(self, x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH, bins: int = BINS, rate: float = RATE) -> Trees:
        p = np.clip(y.mean() if len(y) else 0.0, 1e-3, 1 - 1e-3)
        self.base = float(np.log(p / (1 - p)))
        if len(y) < 20 or y.min() == y.max():
            return self
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
        code = np.stack([np.searchsorted(e, x[:, j], "left") for j, e in enumerate(edges)], 1)
        margin = np.full(len(y), self.base)
        for _ in range(trees):
            q = 1 / (1 + np.exp(-margin))
            g, h = y - q, np.maximum(q * (1 - q), 1e-6)
            node = np.zeros(len(y), int)
            split = {}
            for level in range(depth):
                for k in range(1 << level):
                    mine = np.flatnonzero(node == (1 << level) - 1 + k)
                    if len(mine) < 10:
                        continue
                    best = self._best(code[mine], g[mine], h[mine], edges)
                    if best is None:
                        continue
                    j, cut = best
                    split[(1 << level) - 1 + k] = (j, float(edges[j][cut]))
                    at = (1 << level) - 1 + k
                    node[mine] = np.where(code[mine, j] <= cut, 2 * at + 1, 2 * at + 2)
                # Rows of a node without a split stay there and form a leaf.
            size = (1 << (depth + 1)) - 1
            value = rate * np.bincount(node, g, size) / (np.bincount(node, h, size) + 1.0)
            margin = margin + value[node]
            self.trees.append((split, value))
        return self

    @staticmethod
    def _best(code, g, h, edges):
        total_g, total_h = g.sum(), h.sum()
        best, found = 1e-3, None
        for j, e in enumerate(edges):
            if not len(e):
                continue
            gl = np.cumsum(np.bincount(code[:, j], g, len(e) + 1))[:-1]
            hl = np.cumsum(np.bincount(code[:, j], h, len(e) + 1))[:-1]
            n = np.cumsum(np.bincount(code[:, j], minlength=len(e) + 1))[:-1]
            gain = gl**2 / (hl + 1) + (total_g - gl) ** 2 / (total_h - hl + 1) - total_g**2 / (total_h + 1)
            gain[(n < 5) | (len(g) - n < 5)] = 0
            k = int(np.argmax(gain))
            if gain[k] > best:
                best, found = gain[k], (j, k)
        return found

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        for split, value in self.trees:
            node = np.zeros(len(x), int)
            for at in sorted(split):
                j, cut = split[at]
                here = node == at
                node[here] = np.where(x[here, j] <= cut, 2 * at + 1, 2 * at + 2)
            out += value[node]
        return out


def isotonic(score: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: (score, value) points of a non-decreasing fit; equal scores share a value."""
    order = np.argsort(score, kind="stable")
    blocks: list[list[float]] = []  # lowest score, highest score, sum, weight
    for s, v in zip(score[order].tolist(), y[order].tolist(), strict=True):
        if blocks and blocks[-1][1] == s:
            blocks[-1][2] += v
            blocks[-1][3] += 1
        else:
            blocks.append([s, s, v, 1.0])
        while len(blocks) > 1 and blocks[-2][2] * blocks[-1][3] >= blocks[-1][2] * blocks[-2][3]:
            _, top, v2, w2 = blocks.pop()
            blocks[-1][1] = top
            blocks[-1][2] += v2
            blocks[-1][3] += w2
    xs = [x for b in blocks for x in ((b[0], b[1]) if b[0] != b[1] else (b[0],))]
    ys = [b[2] / b[3] for b in blocks for _ in range(2 if b[0] != b[1] else 1)]
    return np.array(xs), np.array(ys)


@dataclass
class Classifier:
    lexicon: Lexicon
    trees: Trees
    points: np.ndarray
    values: np.ndarray

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Calibrated scores; a thousandth follows the margin, which orders texts within a step."""
        margin = self.trees.margin(features(self.lexicon, data, offsets))
        smooth = 1 / (1 + np.exp(-margin))
        fitted = np.interp(margin, self.points, self.values) if len(self.points) else smooth
        return np.clip(0.999 * fitted + 0.001 * smooth, 0, 1)


def held_out(id_col: Column) -> Column:
    """crc32 of the id as text has remainder HELD; a null id counts as held out."""
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % FOLDS == HELD, F.lit(True))


def _summed(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    h, back = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
    return h, np.bincount(back, np.concatenate([p[1] for p in parts]), len(h)).astype(np.int64)


def _gram_rows(label: int, h: np.ndarray, n: np.ndarray, step: int = 100_000):
    for lo in range(0, len(h), step):
        part = h[lo : lo + step]
        yield pa.RecordBatch.from_arrays([pa.array(part.view(np.int64)), pa.array(np.full(len(part), label, np.int32)), pa.array(n[lo : lo + step])], ["gram", "y", "n"])


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", rows: int = SAMPLE_ROWS) -> Classifier:
    """Fit on labelled rows that aren't held out, at most about ``rows`` of them, chosen by a hash of their ids.

    Half of the sample gives the lexicon, three eighths the trees, one eighth the
    calibration. Rows without a label, an id or a text take no part.
    """
    known = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where("doc_id IS NOT NULL AND y IS NOT NULL").where(~held_out(F.col("doc_id"))).dropDuplicates(["doc_id"])
    total = known.count()
    slot = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 20))
    chosen = known.where(slot < int((1 << 20) * min(1.0, rows / max(total, 1)))).select("doc_id", "y", F.pmod(F.xxhash64("doc_id", F.lit(12)), F.lit(8)).alias("part"))
    # ``rows`` bounds what is broadcast here.
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("text IS NOT NULL").join(F.broadcast(chosen), "doc_id").select("text", "y", "part")
    own = texts.where("part < 4")

    def counted(batches):
        """(gram, y, n): number of texts of each label that hold each gram."""
        found: dict[int, list] = {0: [], 1: []}
        for batch in batches:
            y = batch.column("y").to_numpy()
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                words, grams = _grams(data, offsets)
                owner, every = np.tile(words.owner(), len(grams)), np.concatenate(grams)
                keep = every != 0
                every, owner = every[keep], owner[keep]
                once = np.unique(mix(every) ^ mix(owner.astype(U64) * U64(0x9E3779B97F4A7C15)), return_index=True)[1]
                every, mine = every[once], y[lo:hi][owner[once]]
                for label, parts in found.items():
                    parts.append(np.unique(every[mine == label], return_counts=True))
                    if sum(len(p[0]) for p in parts) > 2_000_000:  # many are the same
                        parts[:] = [_summed(parts)]
                        if len(parts[0][0]) > 1_000_000:
                            yield from _gram_rows(label, *parts.pop())
        for label, parts in found.items():
            if parts:
                yield from _gram_rows(label, *_summed(parts))

    sizes = {r.y: r["n"] for r in own.groupBy("y").agg(F.count("*").alias("n")).collect()}
    counts = own.where("y IN (0, 1)").mapInArrow(counted, "gram long, y int, n long").groupBy("gram").agg(*(F.sum(F.when(F.col("y") == k, F.col("n")).otherwise(0)).alias(c) for k, c in ((1, "bad"), (0, "good"))))
    # Every gram of enough toxic texts is weighed against the clean ones; only those whose odds suffice are ranked.
    odds = F.log((F.col("bad") + 0.5) / (sizes.get(1, 0) + 1)) - F.log((F.col("good") + 0.5) / (sizes.get(0, 0) + 1))
    ranked = counts.where(f"bad >= {LEAST_TEXTS}").select("gram", odds.alias("odds"), "bad").where(F.col("odds") >= LEAST_ODDS)
    chosen = ranked.orderBy(F.desc(F.round(F.col("odds") * F.sqrt("bad"), 9)), "gram").limit(LEXICON).toArrow()
    gram, weight = chosen["gram"].to_numpy().view(U64), chosen["odds"].to_numpy()
    order = np.argsort(gram)
    lexicon = Lexicon(gram[order], weight[order])

    def rows_of(batches):
        for batch in batches:
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                x = features(lexicon, data, offsets)
                yield pa.RecordBatch.from_arrays([batch.column("y").slice(lo, hi - lo), batch.column("part").cast(pa.int64()).slice(lo, hi - lo), pa.array(list(x), pa.list_(pa.float64()))], ["y", "part", "x"])

    table = texts.where("part >= 4").mapInArrow(rows_of, "y int, part long, x array<double>").toArrow()
    x = np.array(table["x"].to_pylist(), float).reshape(-1, len(FEATURES))
    order = np.lexsort(x.T[::-1])  # rows come in any order
    x, y, part = x[order], table["y"].to_numpy()[order].astype(float), table["part"].to_numpy()[order]
    trees = Trees().fit(x[part < 7], y[part < 7])
    check = part == 7
    points, values = isotonic(trees.margin(x[check]), y[check]) if check.sum() >= 50 and len(np.unique(y[check])) == 2 else (np.empty(0), np.empty(0))
    return Classifier(lexicon, trees, points, values)


def score(docs: DataFrame, model: Classifier, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted of every row; a null text is scored as an empty one."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), held_out(F.col(id_col)).alias("held_out"))
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                s = sent.value.score(data, offsets)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), batch.column("held_out").slice(lo, hi - lo), pa.array(s), pa.array((s >= TOXIC_AT).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    return score(docs, fit(docs, labels))

"""Log-bilinear language model trained with noise-contrastive estimation, and the smoothed unigram baseline.

Every training text is counted and trained on. The model predicts a class of the
next token from its two predecessors' classes: the most frequent words are classes
of their own, other words share one by their first letters and are told apart by a
smoothed share of their class. As the score is a sum of a part for each predecessor, the
normalisers of all pairs of predecessors are one product of matrices of exponentials, so
a token's normalised log-probability costs two short dot products and one table read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.scratch import stored
from ordtree.llm.textops import BLANK, LOWER, U64, mix, split_words, text_slices

#: Words with a class of their own, and classes of the rest.
FREQUENT, SHARED = 2048, 512
#: Passes over all training texts; each starts from the average of the copies that the one before has trained.
ROUNDS = 2
#: Words whose counts are broadcast (12 bytes each); the others' are joined.
HEAD = 300_000
DIM, NOISE, BATCH, RATE, SEED = 24, 64, 4096, 0.15, 7
CHUNK_TOKENS = 2_000_000
SLICES, FAN = 16, 64
FOLDS = 10


def held_out(id_col: Column) -> Column:
    """crc32 of the id as text has remainder 0; a null id is held out too."""
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % FOLDS == 0, F.lit(True))


def _letters(data: np.ndarray, words) -> np.ndarray:
    """The shared class of each word, from its first two bytes."""
    low = LOWER[data]
    second = np.where(words.end - words.start > 1, low[np.minimum(words.start + 1, len(low) - 1)] if len(low) else 0, 0)
    return (mix(low[words.start].astype(U64) * U64(257) + second.astype(U64) + U64(1)) % U64(SHARED)).astype(np.int64)


def _signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


def count_words(rows: DataFrame) -> DataFrame:
    """(word, letters, n) over all training texts of ``rows`` (doc_id, text, held_out); a word is its 64-bit hash."""

    def run(batches):
        words, letters, n, size = [], [], [], 0

        def merged():
            w, first, back = np.unique(np.concatenate(words), return_index=True, return_inverse=True)
            return w, np.concatenate(letters)[first], np.bincount(back, np.concatenate(n), len(w)).astype(np.int64)

        for batch in batches:
            own = batch.filter(pa.compute.invert(batch.column("held_out")))
            for _, _, data, offsets in text_slices(own.column("text")):
                found = split_words(data, offsets, BLANK, lower=True)
                w, first, c = np.unique(found.hash, return_index=True, return_counts=True)
                words.append(w)
                letters.append(_letters(data, found)[first])
                n.append(c)
                size += len(w)
                if size > CHUNK_TOKENS:
                    w, g, c = merged()
                    if len(w) > CHUNK_TOKENS // 2:
                        yield from _rows(w, g, c)
                        words, letters, n, size = [], [], [], 0
                    else:
                        words, letters, n, size = [w], [g], [c], len(w)
        if size:
            yield from _rows(*merged())

    counted = rows.mapInArrow(run, "word long, letters int, n long")
    return counted.groupBy("word").agg(F.min("letters").alias("letters"), F.sum("n").alias("n"))


def _rows(w, g, c, step: int = 100_000):
    for lo in range(0, len(w), step):
        yield pa.RecordBatch.from_arrays([pa.array(_signed(w[lo : lo + step])), pa.array(g[lo : lo + step], pa.int32()), pa.array(c[lo : lo + step], pa.int64())], ["word", "letters", "n"])


@dataclass
class Vocabulary:
    """Counts that every task needs: totals, head words with counts, and the classes' shares."""

    tokens: int  # N
    distinct: int  # V
    head: np.ndarray  # sorted hashes
    head_n: np.ndarray
    own_class: np.ndarray  # of each head word: its class, or -1
    share_n: np.ndarray  # tokens of each shared class
    share_v: np.ndarray  # words of each shared class
    class_p: np.ndarray  # unigram probability of each class
    n_docs: int = 0

    @property
    def classes(self) -> int:
        return len(self.class_p)


def vocabulary(counts: DataFrame, n_docs: int, frequent: int = FREQUENT, head: int = HEAD) -> Vocabulary:
    """Collect bounded summaries of the stored ``counts``: at most ``head`` words and a row for each shared class.

    The head is cut at a count, in steps of a twentieth of a factor e, so that no more words than ``head`` pass.
    """
    step = F.floor(F.log("n") * 20).cast("int")
    total = counts.agg(F.sum("n").alias("n"), F.count("*").alias("v")).first()
    cut, room = None, head
    for r in sorted(counts.groupBy(step.alias("step")).count().collect(), key=lambda r: -r["step"]):
        if r["count"] > room:
            break
        cut, room = r["step"], room - r["count"]
    table = counts.where(step >= cut).select("word", "letters", "n").toArrow().to_pandas() if cut is not None else pd.DataFrame({"word": np.empty(0, np.int64), "letters": np.empty(0, int), "n": np.empty(0, np.int64)})
    rank = np.lexsort((table["word"], -table["n"]))
    own = np.full(len(table), -1)
    own[rank[:frequent]] = np.arange(min(frequent, len(table)))
    order = np.argsort(table["word"].to_numpy().view(U64))
    share_n, share_v = np.zeros(SHARED), np.zeros(SHARED)
    for r in counts.groupBy("letters").agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect():
        share_n[r.letters], share_v[r.letters] = r.n, r.v
    mine = table.iloc[rank[:frequent]]
    np.subtract.at(share_n, mine["letters"].to_numpy(int), mine["n"].to_numpy(float))
    np.subtract.at(share_v, mine["letters"].to_numpy(int), 1)
    size = np.zeros(frequent + SHARED + 1)
    size[: len(mine)] = mine["n"]
    size[frequent : frequent + SHARED] = share_n
    size[-1] = n_docs
    class_p = (size + 0.1) / (size + 0.1).sum()
    n_tokens, n_words = int(total.n or 0), int(total.v)
    return Vocabulary(n_tokens + n_docs, n_words + bool(n_docs), table["word"].to_numpy().view(U64)[order], table["n"].to_numpy()[order], own[order], share_n, share_v, class_p, n_docs)


def classify(vocab: Vocabulary, data, words) -> tuple[np.ndarray, np.ndarray]:
    """(class, position in the head or -1) of each word."""
    at = np.minimum(np.searchsorted(vocab.head, words.hash), max(len(vocab.head) - 1, 0))
    inside = vocab.head[at] == words.hash if len(vocab.head) else np.zeros(len(words.hash), bool)
    at = np.where(inside, at, -1)
    own = np.where(inside, vocab.own_class[at] if len(vocab.head) else -1, -1)
    return np.where(own >= 0, own, vocab.classes - 1 - SHARED + _letters(data, words)), at


def sequences(classes: np.ndarray, first: np.ndarray, end: int, start: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(class, previous, one before, owner) of each token, with an end token for each text."""
    n = np.diff(first)
    begins = np.append(0, np.cumsum(n + 1))
    out = np.full(begins[-1], end)
    place = np.arange(len(classes)) + np.repeat(np.arange(len(n)), n)
    out[place] = classes
    before = np.append(start, out[:-1])
    before[begins[:-1]] = start
    again = np.append(start, before[:-1])
    again[begins[:-1]] = start
    return out, before, again, np.repeat(np.arange(len(n)), n + 1)


class Model:
    """score(w | a, b) = (near[a] + far[b]) . out[w] + bias[w]; a is the previous token's class, b the one before."""

    def __init__(self, near, far, out, bias):
        self.near, self.far, self.out, self.bias = near, far, out, bias

    @classmethod
    def initial(cls, class_p: np.ndarray, dim: int = DIM, seed: int = SEED) -> Model:
        rng = np.random.default_rng(seed)
        k = len(class_p)
        draw = lambda n: (rng.standard_normal((n, dim)) * 0.1).astype(np.float32)
        return cls(draw(k + 1), draw(k + 1), draw(k), np.log(class_p).astype(np.float32))

    def flat(self) -> np.ndarray:
        return np.concatenate([x.ravel() for x in (self.near, self.far, self.out, self.bias)])

    @classmethod
    def unflat(cls, x: np.ndarray, classes: int, dim: int = DIM) -> Model:
        cuts = np.cumsum([(classes + 1) * dim, (classes + 1) * dim, classes * dim])
        near, far, out, bias = np.split(x.astype(np.float32), cuts)
        return cls(near.reshape(-1, dim), far.reshape(-1, dim), out.reshape(-1, dim), bias)

    def train(self, triples, weight, class_p, rng, state, rate: float = RATE) -> None:
        """One pass of noise-contrastive estimation over weighted distinct (class, previous, one before)."""
        if not state:
            state.update({k: np.full_like(getattr(self, k), 1e-2) for k in ("near", "far", "out", "bias")})
        log_noise = np.log(NOISE * class_p).astype(np.float32)
        cumulative = np.cumsum(class_p)
        w, a, b = triples
        weight = weight.astype(np.float32)
        order = rng.permutation(len(w))
        for lo in range(0, len(order), BATCH):
            at = order[lo : lo + BATCH]
            c, wi, ai, bi = weight[at], w[at], a[at], b[at]
            scale = 1 / c.sum()
            h = self.near[ai] + self.far[bi]
            noise = np.minimum(np.searchsorted(cumulative, rng.random(NOISE) * cumulative[-1]), len(class_p) - 1)
            good = _sigmoid((h * self.out[wi]).sum(1) + self.bias[wi] - log_noise[wi])
            bad = _sigmoid(h @ self.out[noise].T + self.bias[noise] - log_noise[noise])
            g = (c * (1 - good) * scale)[:, None]
            gn = -(c * scale)[:, None] * bad
            gh = g * self.out[wi] + gn @ self.out[noise]
            grad_out = _scatter(wi, g * h, len(self.out))
            np.add.at(grad_out, noise, gn.T @ h)
            grad_bias = np.bincount(wi, g[:, 0], len(self.bias)).astype(np.float32)
            np.add.at(grad_bias, noise, gn.sum(0))
            for name, grad in (("near", _scatter(ai, gh, len(self.near))), ("far", _scatter(bi, gh, len(self.far))), ("out", grad_out), ("bias", grad_bias)):
                state[name] += grad * grad
                getattr(self, name)[...] += rate * grad / np.sqrt(state[name])

    def parts(self, w, a, b) -> np.ndarray:
        """Unnormalised scores of tokens w after a and, before it, b; a block at a time."""
        out = np.empty(len(w), np.float32)
        for lo in range(0, len(w), 1 << 16):
            at = slice(lo, lo + (1 << 16))
            own = self.out[w[at]]
            near = np.einsum("ij,ij->i", self.near[a[at]], own) + self.bias[w[at]]
            out[at] = np.clip(near, -60, 30) + np.clip(np.einsum("ij,ij->i", self.far[b[at]], own), -30, 30)
        return out

    def normalisers(self) -> np.ndarray:
        """log of the sum over all tokens of the exponential of their scores, for every pair (a, b)."""
        near = np.clip(self.near @ self.out.T + self.bias, -60, 30)
        far = np.clip(self.far @ self.out.T, -30, 30)
        return np.log(np.exp(near.astype(np.float64)) @ np.exp(far.astype(np.float64)).T).astype(np.float32)


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _scatter(index: np.ndarray, rows: np.ndarray, n: int) -> np.ndarray:
    """Sums of rows by index."""
    order = np.argsort(index, kind="stable")
    ranked = index[order]
    cuts = np.flatnonzero(np.append(True, ranked[1:] != ranked[:-1]))
    out = np.zeros((n, rows.shape[1]), np.float32)
    out[ranked[cuts]] = np.add.reduceat(rows[order], cuts, axis=0)
    return out


def train(rows: DataFrame, vocab: Vocabulary, rounds: int = ROUNDS) -> Model:
    """Rounds over all training texts; see ``train_round``."""
    model = Model.initial(vocab.class_p)
    for k in range(rounds):
        model = train_round(rows, vocab, model, RATE / (k + 1), k)
    return model


def train_round(rows: DataFrame, vocab: Vocabulary, start: Model, rate: float, number: int) -> Model:
    """Each task trains a copy of ``start`` on all its training texts; the copies are averaged by their tokens, in two levels."""
    spark = rows.sparkSession
    dim = start.near.shape[1]
    sent = spark.sparkContext.broadcast((vocab, start.flat()))

    def run(batches):
        from pyspark import TaskContext

        v, flat = sent.value
        k = v.classes
        part = TaskContext.get().partitionId()
        model, state, rng = Model.unflat(flat.copy(), k, dim), {}, np.random.default_rng([SEED, number, part])
        codes, size, tokens = [], 0, 0

        def learn():
            code, n = np.unique(np.concatenate(codes), return_counts=True)
            w, rest = code % (k + 1), code // (k + 1)
            model.train((w, rest % (k + 1), rest // (k + 1)), n, v.class_p, rng, state, rate)

        for batch in batches:
            own = batch.filter(pa.compute.invert(batch.column("held_out")))
            for _, _, data, offsets in text_slices(own.column("text")):
                words = split_words(data, offsets, BLANK, lower=True)
                w, a, b, _ = sequences(classify(v, data, words)[0], words.first, k - 1, k)
                codes.append((b * (k + 1) + a) * (k + 1) + w)
                size += len(w)
                tokens += len(w)
                if size >= CHUNK_TOKENS:
                    learn()
                    codes, size = [], 0
        if size:
            learn()
        if tokens:
            for s, x in enumerate(np.array_split(model.flat().astype(np.float64) * tokens, SLICES)):
                yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([part % FAN], pa.int32()), pa.array([float(tokens)]), pa.array([x.tobytes()], pa.binary())], ["slice", "fan", "tokens", "total"])

    schema = "slice int, fan int, tokens double, total binary"

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        total = np.sum([np.frombuffer(x) for x in pdf["total"]], axis=0)
        return pd.DataFrame({"slice": pdf["slice"].iloc[:1], "fan": pdf["fan"].iloc[:1], "tokens": [pdf["tokens"].sum()], "total": [total.tobytes()]})

    sums = rows.mapInArrow(run, schema).groupBy("slice", "fan").applyInPandas(add, schema).groupBy("slice").applyInPandas(add, schema)
    parts = sorted(sums.collect(), key=lambda r: r["slice"])  # SLICES rows
    if not parts:
        return start
    return Model.unflat(np.concatenate([np.frombuffer(r.total) / r.tokens for r in parts]), vocab.classes, dim)


LOCAL = "key long, doc_id long, held_out boolean, n_tokens long, known long, base double, model double, words array<long>, times array<int>"


def score(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row, in log10.

    A null or empty text has one token, its end. Repeated rows are scored each. Without
    any training text every count is 0, and both scores follow from the smoothing alone.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), held_out(F.col(id_col)).alias("held_out"))
    counts = stored(count_words(rows), "word-counts")
    n_docs = rows.where(~F.col("held_out")).count()
    vocab = vocabulary(counts, n_docs)
    return score_with(rows, counts, vocab, train(rows, vocab), n_docs)


def score_with(rows: DataFrame, counts: DataFrame, vocab: Vocabulary, model: Model, n_docs: int | None = None) -> DataFrame:
    """The scores of ``rows`` (doc_id, text[, held_out]) by a fitted model and the word counts of its training texts."""
    spark = rows.sparkSession
    if "held_out" not in rows.columns:
        rows = rows.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out"))
    n_docs = vocab.n_docs if n_docs is None else n_docs
    sent = spark.sparkContext.broadcast((vocab, model, model.normalisers()))

    def run(batches):
        from pyspark import TaskContext

        v, net, z = sent.value
        k = v.classes
        key = TaskContext.get().partitionId() << 40
        share = np.log10(v.share_n + 0.1 * (v.share_v + 1))
        head_log = np.log10(v.head_n + 0.1)
        end_base = np.log10(n_docs + 0.1)
        for batch in batches:
            for lo, hi, data, offsets in text_slices(batch.column("text")):
                words = split_words(data, offsets, BLANK, lower=True)
                classes, at = classify(v, data, words)
                w, a, b, owner = sequences(classes, words.first, k - 1, k)
                n = hi - lo
                log10 = (net.parts(w, a, b) - z[a, b]).astype(np.float64) / np.log(10)
                total = np.bincount(owner, log10, n)
                mine = words.owner()
                known = at >= 0
                logs = np.where(known, head_log[at] if len(head_log) else 0.0, 0.0)
                base = np.bincount(mine, logs, n) + end_base
                lettered = classes >= k - 1 - SHARED
                total += np.bincount(mine[lettered], (logs - share[np.maximum(classes - (k - 1 - SHARED), 0)])[lettered], n)
                n_known = np.bincount(mine[known], minlength=n) + (n_docs > 0)
                # Distinct words beyond the head, with their number in each text: their counts are joined.
                rare = np.flatnonzero(~known)
                pair = np.lexsort((words.hash[rare], mine[rare]))
                h, o = words.hash[rare][pair], mine[rare][pair]
                new = np.append(True, (h[1:] != h[:-1]) | (o[1:] != o[:-1]))[: len(h)]
                begins = np.flatnonzero(new)
                times = np.diff(np.append(begins, len(h))).astype(np.int32)
                cuts = np.searchsorted(o[begins], np.arange(n + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(key + np.arange(n)), batch.column("doc_id").slice(lo, n), batch.column("held_out").slice(lo, n), pa.array(words.counts() + 1, pa.int64()), pa.array(n_known, pa.int64()), pa.array(base), pa.array(total), pa.ListArray.from_arrays(pa.array(cuts), pa.array(_signed(h[begins]))), pa.ListArray.from_arrays(pa.array(cuts), pa.array(times))],
                    [c.split()[0] for c in LOCAL.split(", ")],
                )
                key += n

    local = stored(rows.mapInArrow(run, LOCAL), "scores")
    rare = local.select("key", F.explode(F.arrays_zip("words", "times")).alias("w")).select("key", F.col("w.words").alias("word"), F.col("w.times").alias("times"))
    joined = rare.join(counts.select("word", "n"), "word", "left")
    sums = joined.groupBy("key").agg(F.sum(F.col("times") * F.log10(F.coalesce("n", F.lit(0)) + F.lit(0.1))).alias("log"), F.sum(F.when(F.col("n") > 0, F.col("times")).otherwise(0)).alias("seen"))
    floor = float(np.log10(vocab.tokens + 0.1 * (vocab.distinct + 1)))
    every = local.drop("words", "times").join(sums, "key", "left")
    log = F.coalesce("log", F.lit(0.0))
    return every.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("seen", F.lit(0))).alias("n_known"), F.lit(vocab.tokens).cast("long").alias("train_tokens"), (F.col("base") + log - F.col("n_tokens") * floor).alias("base_score"), (F.col("model") + log).alias("score"))


def op6_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts, baseline and model score of all documents."""
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"))

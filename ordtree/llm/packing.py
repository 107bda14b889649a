"""Best-fit packing by patterns: repeat counts of few-document length patterns fitted by non-negative least squares.

Only the histogram of piece lengths reaches the driver (at most one row for each
length up to the capacity), so the plan costs the same for any number of documents.
The plan is a list of length patterns with repeat counts; every piece finds its
place from its rank among the pieces of its length.
"""

from __future__ import annotations

import zlib
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ordtree.llm.encoding import encoder
from ordtree.llm.scratch import stored

CAPACITY = 2048
#: How many splits of the room beside each length are tried as three-document patterns.
SPLITS = 8
ITERATIONS = 600

Pattern = tuple[tuple[int, int], ...]  # (length, how many times), ascending


def enumerate_patterns(hist: np.ndarray, splits: int = SPLITS) -> np.ndarray:
    """Patterns of one to three lengths that fill the capacity exactly, as rows of lengths with 0 for none."""
    cap = len(hist) - 1
    have = np.flatnonzero(hist[1:]) + 1
    rows = {(cap, 0, 0)} if cap in have else set()
    for a in have.tolist():
        room = cap - a
        if room and hist[room]:
            rows.add((max(a, room), min(a, room), 0))
        for k in range(1, splits + 1):
            b = round(room * k / (2 * splits))
            c = room - b
            if b > 0 and c > 0 and hist[b] and hist[c]:
                rows.add(tuple(sorted((a, b, c), reverse=True)))
    return np.array(sorted(rows), np.int64).reshape(-1, 3)


def fit_repeats(patterns: np.ndarray, hist: np.ndarray, iterations: int = ITERATIONS) -> np.ndarray:
    """Non-negative repeats x that bring the patterns' lengths closest to the histogram, by accelerated projected gradients.

    Lengths count in proportion to their tokens, so that long pieces are fitted before
    short ones, which fill gaps later.
    """
    cap = len(hist) - 1
    if not len(patterns):
        return np.zeros(0)
    weight = np.sqrt(np.arange(cap + 1) / cap)
    weight[0] = 0
    scale = max(hist.max(), 1)
    target = weight * hist / scale
    flat = patterns.ravel()

    def forward(x):
        return weight * np.bincount(flat, np.repeat(x, 3), cap + 1)

    def back(r):
        return (weight * r)[patterns].sum(1)

    v = np.ones(len(patterns))
    norm = 1.0
    for _ in range(30):
        v = back(forward(v / np.linalg.norm(v)))
        norm = np.linalg.norm(v)
    step = 1 / (1.1 * norm)
    x = y = np.zeros(len(patterns))
    t = 1.0
    for _ in range(iterations):
        new = np.maximum(y - step * back(forward(y) - target), 0)
        t_new = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y = new + (t - 1) / t_new * (new - x)
        x, t = new, t_new
    return x * scale


def best_fit(left: np.ndarray) -> list[tuple[Pattern, int]]:
    """Pack counts of lengths, longest first, each into the open sequence with the least room that suffices."""
    cap = len(left) - 1
    open_: list[list[tuple[Counter, int]]] = [[] for _ in range(cap + 1)]
    filled = np.zeros(cap + 1, bool)

    def put(room: int, content: Counter, n: int) -> None:
        open_[room].append((content, n))
        filled[room] = True

    for length in range(cap, 0, -1):
        count = int(left[length])
        while count:
            room = length + int(np.argmax(filled[length:]))
            if not filled[room]:
                each = cap // length
                if count // each:
                    put(cap - each * length, Counter({length: each}), count // each)
                if count % each:
                    put(cap - count % each * length, Counter({length: count % each}), 1)
                break
            content, n = open_[room].pop()
            filled[room] = bool(open_[room])
            each = min(room // length, count)
            take = min(n, count // each)
            if take < n:
                put(room, content, n - take)
            put(room - each * length, content + Counter({length: each}), take)
            count -= take * each
    return [(tuple(sorted(c.items())), n) for room in open_ for c, n in room]


def plan(hist: np.ndarray) -> list[tuple[Pattern, int]]:
    """Patterns with repeat counts that hold exactly the pieces of ``hist`` (index: length)."""
    patterns = enumerate_patterns(hist)
    repeats = np.floor(fit_repeats(patterns, hist.astype(float)) + 1e-6).astype(np.int64)
    left = hist.astype(np.int64).copy()
    out: list[tuple[Pattern, int]] = []
    for i in np.argsort(-repeats, kind="stable").tolist():
        need = Counter(x for x in patterns[i].tolist() if x)
        n = min([int(repeats[i]), *(int(left[x]) // k for x, k in need.items())])
        if n > 0:
            for x, k in need.items():
                left[x] -= n * k
            out.append((tuple(sorted(need.items())), n))
    return out + best_fit(left)


@dataclass
class Places:
    """For each length, runs of ranks and where they go: sequence, offset, and how many in one sequence."""

    first_run: np.ndarray  # by length: its first run
    rank: np.ndarray  # first rank of each run
    sequence: np.ndarray
    offset: np.ndarray
    each: np.ndarray

    @classmethod
    def of(cls, patterns: list[tuple[Pattern, int]], cap: int) -> Places:
        runs: list[list[tuple[int, int, int, int]]] = [[] for _ in range(cap + 2)]
        used = np.zeros(cap + 2, np.int64)
        sequence = 0
        for pattern, n in patterns:
            offset = 0
            for length, each in pattern:
                runs[length].append((int(used[length]), sequence, offset, each))
                used[length] += n * each
                offset += length * each
            sequence += n
        flat = [x for r in runs for x in r]
        columns = np.array(flat, np.int64).reshape(-1, 4).T
        return cls(np.append(0, np.cumsum([len(r) for r in runs])), *columns)

    def find(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        wide = np.int64(1) << 40
        key = np.repeat(np.arange(len(self.first_run) - 1), np.diff(self.first_run)).astype(float) * wide + self.rank
        run = np.searchsorted(key, length.astype(float) * wide + rank, "right") - 1
        inside = rank - self.rank[run]
        return self.sequence[run] + inside // self.each[run], self.offset[run] + inside % self.each[run] * length


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, part int, part_rank long, ids binary"


def cut_pieces(docs: DataFrame, tokenizer_path: str, *, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0, capacity: int = CAPACITY) -> DataFrame:
    """Token pieces of at most ``capacity`` ids of every whole text with its end id; a null text holds the end id only.

    ``part_rank`` is a piece's rank among those of its length in its task; ``ids`` are little-endian unsigned 32-bit ids.
    """

    def run(batches):
        from pyspark import TaskContext

        own, part = encoder(tokenizer_path), TaskContext.get().partitionId()
        seen: Counter = Counter()
        for batch in batches:
            doc_ids = batch.column(0).to_pylist()
            for lo, hi, ids, offsets in own.encode_column(batch.column(1), end_id):
                rows = []
                for d, x, y in zip(doc_ids[lo:hi], offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                    for k, at in enumerate(range(x, y, capacity)):
                        own_ids = ids[at : min(at + capacity, y)].tobytes()
                        n = len(own_ids) // 4
                        rows.append((d, k, at - x, n, zlib.crc32(own_ids), part, seen[n], own_ids))
                        seen[n] += 1
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in PIECES.split(", ")])
        own.forget()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, PIECES)


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Each stored piece with its sequence_id and offset. ``pieces`` must be a stored table, so that ranks stay.

    A piece's rank among all of its length is its rank in its part plus the counts of
    earlier parts; those counts are one row for each part and length, and their
    running sums are taken length by length.
    """
    spark = pieces.sparkSession
    counts = stored(pieces.groupBy("part", "length").agg(F.count("*").alias("n")), "piece-counts")
    hist = np.zeros(capacity + 1, np.int64)
    for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect():
        hist[r.length] = r.n
    places = spark.sparkContext.broadcast(Places.of(plan(hist), capacity))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    keys = ("doc_id", "piece", "start", "length", "ids_crc32")
    ranked = pieces.select(*keys, "part", "part_rank").join(base, ["part", "length"]).select(*keys, (F.col("base") + F.col("part_rank")).alias("rank"))

    def place(batches):
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            sequence, offset = places.value.find(length, rank)
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keys), pa.array(sequence, pa.int64()), pa.array(offset, pa.int64())], [*keys, "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def sequences(packed: DataFrame, pieces: DataFrame) -> DataFrame:
    """(sequence_id, n_tokens, ids): the packed sequences themselves; each holds at most the capacity."""
    joined = packed.join(pieces.select("doc_id", "piece", "ids_crc32", "ids").dropDuplicates(["doc_id", "piece", "ids_crc32"]), ["doc_id", "piece", "ids_crc32"])
    content = F.array_sort(F.collect_list(F.struct("offset", "length", "ids")))
    return joined.groupBy("sequence_id").agg(content.alias("c")).select("sequence_id", F.aggregate("c", F.lit(0).cast("long"), lambda a, x: a + x["length"]).alias("n_tokens"), F.aggregate("c", F.unhex(F.lit("")), lambda a, x: F.concat(a, x["ids"])).alias("ids"))


def pack_documents(docs: DataFrame) -> DataFrame:
    from ordtree import _tokenizer_assets

    return pack(stored(cut_pieces(docs, _tokenizer_assets.path("word_bpe_49k.json")), "pieces"))


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))

"""Token-id output: shards of independent zstandard frames with a trailing seek table.

A shard holds documents in ascending id order. Each frame is a complete zstandard
frame with a content checksum. Behind the frames stand two skippable frames: an
index (document ids and token offsets, compressed) and, last, the seek table of the
public seekable format (compressed size, size and xxh64 checksum of each frame; a
footer with the count and its magic number). Any zstandard tool decompresses a
shard; a reader that wants some documents decompresses only their frames.
"""

from __future__ import annotations

import io
import struct
import uuid
import zlib
from collections.abc import Iterable, Iterator
from pathlib import PurePosixPath

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ordtree.llm.encoding import encoder
from ordtree.llm.scratch import fresh_path

# Fixed values of the public formats.
SEEK_MAGIC = 0x184D2A5E
INDEX_MAGIC = 0x184D2A5D
FOOTER_MAGIC = 0x8F92EAB1
CHECKSUM_FLAG = 0x80

FRAME_BYTES = 1 << 20
PARTITION_BYTES = 48 << 20
MANIFEST = "shard int, path string, n_docs long, n_tokens long, first_id long, last_id long"
#: Shards whose token counts are summed in one task; sums of such runs are one row each.
RUN_SHARDS = 4096


class ShardWriter:
    """Writes one shard to a binary stream; ``add`` documents in the order they should have."""

    def __init__(self, sink, wide: bool, level: int = 1, frame_bytes: int = FRAME_BYTES):
        import zstandard

        self.sink, self.frame_bytes = sink, frame_bytes
        self.dtype = np.dtype("<u4" if wide else "<u2")
        self.packer = zstandard.ZstdCompressor(level=level, write_checksum=True, write_content_size=True)
        self.pending, self.size = [], 0
        self.frames: list[tuple[int, int, int]] = []
        self.ids: list[int | None] = []
        self.lengths: list[int] = []
        self.n_tokens = 0

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        raw = ids.astype(self.dtype).tobytes()
        self.ids.append(doc_id)
        self.lengths.append(len(ids))
        self.n_tokens += len(ids)
        self.pending.append(raw)
        self.size += len(raw)
        if self.size >= self.frame_bytes:
            self._flush()

    def _flush(self) -> None:
        import xxhash

        if self.size:
            raw = b"".join(self.pending)
            packed = self.packer.compress(raw)
            self.sink.write(packed)
            self.frames.append((len(packed), len(raw), xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF))
        self.pending, self.size = [], 0

    def close(self) -> None:
        import zstandard

        self._flush()
        known = np.array([i is not None for i in self.ids], np.uint8)
        doc_ids = np.array([i or 0 for i in self.ids], "<i8")
        index = struct.pack("<BQ", self.dtype.itemsize, len(self.ids)) + known.tobytes() + doc_ids.tobytes() + np.array(self.lengths, "<i8").tobytes()
        index = zstandard.ZstdCompressor(level=3, write_checksum=True).compress(index)
        self.sink.write(struct.pack("<II", INDEX_MAGIC, len(index)) + index)
        table = b"".join(struct.pack("<III", *f) for f in self.frames)
        table += struct.pack("<IBI", len(self.frames), CHECKSUM_FLAG, FOOTER_MAGIC)
        self.sink.write(struct.pack("<II", SEEK_MAGIC, len(table)) + table)


class ShardReader:
    """Reads a shard from a seekable binary stream, one frame at a time."""

    def __init__(self, source):
        import zstandard

        self.source, self.unpacker = source, zstandard.ZstdDecompressor()
        size = source.seek(0, io.SEEK_END)
        count, flag, magic = struct.unpack("<IBI", self._at(size - 9, 9))
        if magic != FOOTER_MAGIC or not flag & CHECKSUM_FLAG:
            raise ValueError("no seek table at the end of this file")
        at = size - 9 - 12 * count
        rows = np.frombuffer(self._at(at, 12 * count), "<u4").reshape(count, 3)
        self.checks = rows[:, 2]
        self.places = np.append(0, np.cumsum(rows[:, 0], dtype=np.int64))
        self.bounds = np.append(0, np.cumsum(rows[:, 1], dtype=np.int64))
        magic, length = struct.unpack("<II", self._at(int(self.places[-1]), 8))
        if magic != INDEX_MAGIC:
            raise ValueError("no document index behind the frames")
        index = self.unpacker.decompress(self._at(int(self.places[-1]) + 8, length))
        width, n = struct.unpack("<BQ", index[:9])
        self.dtype = np.dtype(f"<u{width}")
        known = np.frombuffer(index, np.uint8, n, 9)
        ids = np.frombuffer(index, "<i8", n, 9 + n)
        self.ids: list[int | None] = [i if k else None for i, k in zip(ids.tolist(), known.tolist(), strict=True)]
        self.lengths = np.frombuffer(index, "<i8", n, 9 + 9 * n)
        self.offsets = np.append(0, np.cumsum(self.lengths)) * width
        self.opened = 0
        self._frame: tuple[int, bytes] = (-1, b"")

    def _at(self, place: int, size: int) -> bytes:
        self.source.seek(place)
        out = self.source.read(size)
        if len(out) != size:
            raise ValueError("the file is cut short")
        return out

    def frame(self, k: int) -> bytes:
        import xxhash

        if self._frame[0] != k:
            raw = self.unpacker.decompress(self._at(int(self.places[k]), int(self.places[k + 1] - self.places[k])))
            if xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF != self.checks[k]:
                raise ValueError(f"frame {k} fails its checksum")
            self.opened += 1
            self._frame = (k, raw)
        return self._frame[1]

    def document(self, i: int) -> np.ndarray:
        """Ids of the i-th document; frames hold whole documents."""
        lo, hi = int(self.offsets[i]), int(self.offsets[i + 1])
        if lo == hi:
            return np.empty(0, self.dtype)
        k = int(np.searchsorted(self.bounds, lo, "right")) - 1
        base = int(self.bounds[k])
        return np.frombuffer(self.frame(k)[lo - base : hi - base], self.dtype)

    def find(self, doc_ids: Iterable[int]) -> Iterator[tuple[int, np.ndarray]]:
        """Ids of the wanted documents only."""
        wanted = set(doc_ids)
        for i, d in enumerate(self.ids):
            if d in wanted:
                yield d, self.document(i)


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def write_tokens(docs: DataFrame, tokenizer_path: str, path: str, *, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0) -> DataFrame:
    """Encode every whole text, append ``end_id``, and write shards below ``path`` in ascending id order.

    Returns the manifest (shard, path, n_docs, n_tokens, first and last id), which is also
    written as ``path/manifest``. A null text counts as empty and holds only the end id; a
    null id sorts first; repeated ids stay, ordered by a hash of their text and the text.
    An empty table gives no shard. Shards are range partitions of id and hash of about
    PARTITION_BYTES of text, so rows that share an id are many shards if need be; a task
    that is run again writes the same shard, moved into place when complete.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-size // PARTITION_BYTES))
    rows = rows.withColumn("spread", F.xxhash64("text"))
    order = [F.asc_nulls_first(c) for c in ("doc_id", "spread", "text")]
    ordered = rows.repartitionByRange(n, *order[:2]).sortWithinPartitions(*order).drop("spread")

    def write(batches):
        from pyspark import TaskContext

        own = encoder(tokenizer_path)
        shard = TaskContext.get().partitionId()
        files, root = _filesystem(path)
        name = str(PurePosixPath(root) / f"shard-{shard:07d}.tok.zst")
        part = f"{name}.{uuid.uuid4().hex}.part"
        writer = sink = None
        for batch in batches:
            doc_ids = batch.column(0).to_pylist()
            for lo, hi, ids, offsets in own.encode_column(batch.column(1), end_id):
                if writer is None:
                    files.create_dir(root, recursive=True)
                    sink = files.open_output_stream(part)
                    writer = ShardWriter(sink, wide=max(own.vocab_size, end_id + 1) > 1 << 16)
                for d, x, y in zip(doc_ids[lo:hi], offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                    writer.add(d, ids[x:y])
        own.forget()
        if writer is not None:
            writer.close()
            sink.close()
            files.move(part, name)
            yield pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int32()), "path": [f"{path}/{PurePosixPath(name).name}"], "n_docs": [len(writer.ids)], "n_tokens": [writer.n_tokens], "first_id": pa.array([writer.ids[0]], pa.int64()), "last_id": pa.array([writer.ids[-1]], pa.int64())})

    ordered.mapInArrow(write, MANIFEST).write.parquet(f"{path}/manifest")
    return docs.sparkSession.read.schema(MANIFEST).parquet(f"{path}/manifest")


def read_tokens(spark: SparkSession, path: str, digest: bool = False) -> DataFrame:
    """Documents of the shards below ``path``: doc_id, start (ids of all documents before it), n_tokens, and ids.

    With ``digest`` the ids' unsigned crc32 (as little-endian 32-bit integers) stands in
    their place, so a check of a whole corpus moves no ids. One shard is one task; nothing
    but the number of shards reaches the driver.
    """
    shards = spark.read.schema(MANIFEST).parquet(f"{path}/manifest").select("path", "shard", "n_tokens", F.floor(F.col("shard") / RUN_SHARDS).alias("run"))
    before = lambda w: F.coalesce(F.sum("n_tokens").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    # One row for each run of shards stands in the only window that spans all.
    runs = shards.groupBy("run").agg(F.sum("n_tokens").alias("n_tokens")).withColumn("first", before(Window.orderBy("run"))).select("run", "first")
    placed = shards.withColumn("own", before(Window.partitionBy("run").orderBy("shard"))).join(runs, "run")
    todo = placed.select("path", (F.col("first") + F.col("own")).alias("base"))
    last = "ids_crc32 long" if digest else "ids array<long>"

    def read(batches):
        for batch in batches:
            for name, first in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                files, at = _filesystem(name)
                with files.open_input_file(at) as source:
                    shard = ShardReader(source)
                    starts = first + np.append(0, np.cumsum(shard.lengths))[:-1]
                    for lo in range(0, len(shard.ids), 1024):
                        hi = min(lo + 1024, len(shard.ids))
                        each = (shard.document(i) for i in range(lo, hi))
                        values = pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in each], pa.int64()) if digest else pa.array([x.astype(np.int64) for x in each], pa.list_(pa.int64()))
                        yield pa.RecordBatch.from_arrays([pa.array(shard.ids[lo:hi], pa.int64()), pa.array(starts[lo:hi], pa.int64()), pa.array(shard.lengths[lo:hi], pa.int64()), values], ["doc_id", "start", "n_tokens", last.split()[0]])

    todo = todo.repartition(max(1, shards.count()), "path")
    return todo.mapInArrow(read, f"doc_id long, start long, n_tokens long, {last}")


def find_tokens(spark: SparkSession, path: str, doc_ids: list[int]) -> dict[int, np.ndarray]:
    """Ids of a few documents, read on the driver from the frames that hold them; only shards that can are opened."""
    out = {}
    held = " OR ".join(f"{int(d)} BETWEEN first_id AND last_id" for d in doc_ids) or "false"
    for r in spark.read.schema(MANIFEST).parquet(f"{path}/manifest").where(f"first_id IS NULL OR {held}").toLocalIterator():
        files, at = _filesystem(r.path)
        with files.open_input_file(at) as source:
            out.update(ShardReader(source).find(doc_ids))
    return out


def op1_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ordtree import _tokenizer_assets

    path = fresh_path(spark, "tokens")
    write_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.json"), path)
    return read_tokens(spark, path, digest=True)

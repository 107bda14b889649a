"""Jaccard self-join of documents on word shingles: a grouped prefix join that yields classes.

1. Documents with equal shingle sets form one set (a 128-bit signature); only sets go on.
2. A set can have a partner only if at least 80 % of its shingles occur in another set.
   A second reading deals the shingles of one document of each set to buckets, as 24-bit
   fingerprints and one byte for the step to the next document: four bytes a shingle,
   however many buckets there are. That counts how many of each set's shingles are shared;
   a chance match can only add a candidate. A shingle that a chunk of documents holds
   twice is sent once, so a frequent shingle costs one entry for each chunk.
3. For the sets left, shingles are ordered from rare to frequent by a sketch of fixed
   size (any common order is right, a good one is fast). Sets with the same size and
   the same prefix of that order collapse into one group.
4. Groups that share a prefix shingle and are near in size meet in a bucket. Each is paired
   with the bucket's least group if length and position of the shingle allow a link; pairs
   are expanded to members and verified exactly, a part of a hub's pairs in each task.
5. Buckets whose members are connected by now are done. Members of the others are verified
   exactly against the members they are not yet connected with: the largest connected part
   in blocks, each with all other members beside it, as nothing within a part is compared.

No step emits all pairs of a bucket or a group, and none drops a candidate. Tables and
shuffles are let go of as soon as no later step reads them. Sets are not stored: the texts of
candidates are, and sets are made from them where they are compared. What prefixes and
pairs take is dealt to shares, one after the other, so that a corpus of near copies needs
no more disk than a share and the texts.
"""

from __future__ import annotations

from collections import defaultdict
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.components import components
from ordtree.llm.scratch import discard, release_shuffles, stored, stored_tight
from ordtree.llm.textops import BLANK, U64, mix, shingle_set, split_words, text_slices

WORDS = 5
#: 100 * intersection >= PERCENT * union links two sets.
PERCENT = 80
CHUNK_SHINGLES = 1_000_000
CHUNK_DOCS = 60_000
BUCKET_SHINGLES = 1_000_000
SKETCH = 1 << 21
SKETCH_PARTS = 32
#: Shingles of one block of members, and pairs of one hub, that a task verifies.
BLOCK_SHINGLES = 200_000
HUB_PAIRS = 256
#: Members of a connected part in one of its blocks.
BLOCK_ROWS = 256
#: A share's ids are broadcast; what it shuffles is a part of the texts, or SHARE_BYTES for few texts.
SHARE_ROWS = 1_000_000
SHARE_BYTES = 64 << 20
SHARE_OF_TEXTS = 4
#: Bytes shuffled for one shingle of a prefix, measured.
TOKEN_BYTES = 80
#: Bits of a fingerprint; in a full bucket one shingle of sixteen then looks shared by chance.
PRINT_BITS = 24
#: Ids up to this number (16 MB) are broadcast to find or leave out their texts; more are joined by a shuffle.
BROADCAST_IDS = 2_000_000


def needed(n: np.ndarray | int):
    """The least overlap with any partner of a set of n shingles."""
    return (n * PERCENT + 99) // 100


def _sets(column: pa.Array, words: int):
    """Yield (row, shingle set) of a text column."""
    for lo, hi, data, offsets in text_slices(column):
        found = split_words(data, offsets, BLANK, lower=True)
        first = found.first.tolist()
        for i in range(hi - lo):
            yield lo + i, shingle_set(found.hash[first[i] : first[i + 1]], words)


def _signature(s: np.ndarray) -> tuple[int, int]:
    a = int(mix(s).sum(dtype=U64)) if len(s) else 0
    b = int(mix(s ^ U64(0x5851F42D4C957F2D)).sum(dtype=U64)) if len(s) else 0
    return a - (1 << 63), b - (1 << 63)


def _prints(h: np.ndarray) -> bytes:
    """The low PRINT_BITS of each hash, in three bytes."""
    return (h & U64((1 << PRINT_BITS) - 1)).astype("<u4").view(np.uint8).reshape(-1, 4)[:, : PRINT_BITS // 8].tobytes()


def _read_prints(payload: bytes, n: int, at: int) -> np.ndarray:
    out = np.zeros((n, 4), np.uint8)
    out[:, : PRINT_BITS // 8] = np.frombuffer(payload, np.uint8, n * PRINT_BITS // 8, at).reshape(-1, PRINT_BITS // 8)
    return out.view("<u4").ravel()


def _steps(ascending: np.ndarray) -> bytes:
    """Ascending numbers as steps of one byte each; 255 moves on without a number."""
    step = np.diff(ascending, prepend=0)
    far = step // 255
    out = np.full(len(step) + int(far.sum()), 255, np.uint8)
    out[np.cumsum(far) + np.arange(len(step))] = step % 255
    return out.tobytes()


def _read_steps(payload: bytes, at: int) -> np.ndarray:
    step = np.frombuffer(payload, np.uint8, -1, at) if at < len(payload) else np.empty(0, np.uint8)
    return np.cumsum(step, dtype=np.int64)[step != 255]


class _Chunk:
    """Documents of one task, packed for the buckets when there are enough."""

    def __init__(self, chunk: int, buckets: int):
        self.chunk, self.buckets = chunk, buckets
        self.ids, self.sizes, self.signs, self.unique = [], [], [], []
        self.known: dict[tuple, int] = {}
        self.sets: list[np.ndarray] = []
        self.n = 0

    def add(self, doc_id: int | None, s: np.ndarray) -> None:
        sign = _signature(s)
        at = self.known.setdefault(sign, len(self.sets))
        if at == len(self.sets):
            self.sets.append(s)
            self.n += len(s)
        self.ids.append(doc_id)
        self.sizes.append(len(s))
        self.signs.append(sign)
        self.unique.append(at)

    def full(self) -> bool:
        return self.n >= CHUNK_SHINGLES or len(self.ids) >= CHUNK_DOCS

    def rows(self):
        """(bucket, chunk, payload): one row for each bucket, and one under a negative bucket for the documents."""
        docs = len(self.sets)
        every = np.concatenate(self.sets) if self.sets else np.empty(0, U64)
        owner = np.repeat(np.arange(docs), [len(s) for s in self.sets])
        order = np.argsort(every)
        ranked = every[order]
        equal = ranked[1:] == ranked[:-1]
        many = np.zeros(len(every), bool)
        many[order[1:][equal]] = True
        many[order[:-1][equal]] = True
        local = np.bincount(owner[many], minlength=docs).astype("<i4")
        head = np.array([len(self.ids), docs], "<i8").tobytes()
        yield (-1 - self.chunk, self.chunk, b"".join([head, local.tobytes(), np.array(self.ids, "<i8").tobytes(), np.array(self.sizes, "<i4").tobytes(), np.array(self.unique, "<i4").tobytes()]))
        place = lambda h: (((h >> U64(32)) * U64(self.buckets)) >> U64(32)).astype(np.int64)
        one, mine = every[~many], owner[~many]
        at = place(one)
        dealt = np.argsort(at, kind="stable")  # by bucket, and by document within it
        at, mine, one = at[dealt], mine[dealt], one[dealt]
        shared = np.unique(every[many])
        shared_at = place(shared)  # ascending, as shingles are
        # What a row takes follows the shingles in it, not the number of documents or buckets.
        used = np.union1d(at, shared_at)
        cuts = [np.searchsorted(x, used, side) for x in (at, shared_at) for side in ("left", "right")]
        for k, b in enumerate(used.tolist()):
            own, too = (slice(cuts[i][k], cuts[i + 1][k]) for i in (0, 2))
            head = np.array([own.stop - own.start, too.stop - too.start], "<i8").tobytes()
            yield (b, self.chunk, b"".join([head, _prints(one[own]), _prints(shared[too]), _steps(mine[own])]))


def _signed(words: int):
    """doc_id, n_shingles and the signature of each row."""

    def run(batches):
        for batch in batches:
            found = [(len(s), *_signature(s)) for _, s in _sets(batch.column(1), words)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(list(c), pa.int64()) for c in (zip(*found, strict=True) if found else ((), (), ())))], ["doc_id", "n_shingles", "s1", "s2"])

    return run


def _pack(buckets: int, words: int):
    def run(batches):
        from pyspark import TaskContext

        base, seq = TaskContext.get().partitionId() << 32, 0
        chunk = _Chunk(base, buckets)

        def out(rows):
            for r in rows:
                yield pa.RecordBatch.from_arrays([pa.array([r[0]], pa.int64()), pa.array([r[1]], pa.int64()), pa.array([r[2]], pa.binary())], ["bucket", "chunk", "payload"])

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for i, s in _sets(batch.column(1), words):
                chunk.add(ids[i], s)
                if chunk.full():
                    yield from out(chunk.rows())
                    seq += 1
                    chunk = _Chunk(base + seq, buckets)
        if chunk.ids:
            yield from out(chunk.rows())

    return run


def _count_bucket(rows: pd.DataFrame) -> pd.DataFrame:
    """For each chunk, how many of each set's shingles in this bucket some other set holds too."""
    if rows["bucket"].iloc[0] < 0:
        return rows[["chunk", "bucket", "payload"]]
    parts, prints, twice = [], [], []
    for chunk, payload in zip(rows["chunk"].tolist(), rows["payload"].tolist(), strict=True):
        own, too = np.frombuffer(payload, "<i8", 2).tolist()
        prints.append(_read_prints(payload, own, 16))
        twice.append(_read_prints(payload, too, 16 + own * PRINT_BITS // 8))
        parts.append((chunk, payload, 16 + (own + too) * PRINT_BITS // 8))
    key = np.sort(np.concatenate(prints))
    # A shingle that one chunk holds alone and another holds several times is shared as well.
    shared = np.unique(np.concatenate([key[1:][key[1:] == key[:-1]], *twice]))
    out: dict[str, list] = {"chunk": [], "bucket": [], "payload": []}
    if len(shared):
        for (chunk, payload, begin), own in zip(parts, prints, strict=True):
            at = np.minimum(np.searchsorted(shared, own), len(shared) - 1)
            docs, n = np.unique(_read_steps(payload, begin)[shared[at] == own], return_counts=True)
            if len(docs):
                out["chunk"].append(chunk)
                out["bucket"].append(rows["bucket"].iloc[0])
                out["payload"].append(docs.astype("<i4").tobytes() + n.astype("<i4").tobytes())
    return pd.DataFrame(out).astype({"chunk": "int64", "bucket": "int64"})


def _count_tight(rows: pd.DataFrame) -> pd.DataFrame:
    """``_count_bucket`` with two bytes for a set and its count: with many buckets nearly each shared shingle has an entry."""
    out = _count_bucket(rows)
    if rows["bucket"].iloc[0] < 0:
        return out

    def tight(payload: bytes) -> bytes:
        docs, n = np.frombuffer(payload, "<i4").reshape(2, -1)
        own = _steps(docs)
        return np.array([len(own)], "<i8").tobytes() + own + _steps(np.cumsum(n, dtype=np.int64))

    return out.assign(payload=[tight(p) for p in out["payload"]])


def _sum_tight(rows: pd.DataFrame) -> pd.DataFrame:
    def wide(payload: bytes) -> bytes:
        end = 8 + int(np.frombuffer(payload, "<i8", 1)[0])
        return b"".join(x.astype("<i4").tobytes() for x in (_read_steps(payload[:end], 8), np.diff(_read_steps(payload, end), prepend=0)))

    return _sum_chunk(rows.assign(payload=[p if b < 0 else wide(p) for b, p in zip(rows["bucket"].tolist(), rows["payload"].tolist(), strict=True)]))


SETS = "doc_id long, n_shingles long, s1 long, s2 long"


def _sum_chunk(rows: pd.DataFrame) -> pd.DataFrame:
    """The documents of a chunk whose sets can have a partner."""
    meta = next(p for b, p in zip(rows["bucket"].tolist(), rows["payload"].tolist(), strict=True) if b < 0)
    n, docs = np.frombuffer(meta, "<i8", 2).tolist()
    at = 16
    shared = np.frombuffer(meta, "<i4", docs, at).astype(np.int64)
    at += 4 * docs
    ids = np.frombuffer(meta, "<i8", n, at)
    at += 8 * n
    sizes = np.frombuffer(meta, "<i4", n, at).astype(np.int64)
    at += 4 * n
    unique = np.frombuffer(meta, "<i4", n, at)
    for b, p in zip(rows["bucket"].tolist(), rows["payload"].tolist(), strict=True):
        if b >= 0:
            own, hits = np.frombuffer(p, "<i4").reshape(2, -1)
            shared[own] += hits
    return pd.DataFrame({"doc_id": ids[(sizes > 0) & (shared[unique] >= needed(sizes))]})


def _sketch(words: int):
    """Counts of shingles by a hash of SKETCH values, in SKETCH_PARTS rows for each task."""

    def run(batches):
        total = np.zeros(SKETCH, np.int32)
        for batch in batches:
            for _, s in _sets(batch.column(0), words):
                np.add.at(total, (s & U64(SKETCH - 1)).astype(np.int64), 1)
        if total.any():
            for k, part in enumerate(np.split(total, SKETCH_PARTS)):
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([part.tobytes()], pa.binary())], ["part", "counts"])

    return run


def _add_sketches(rows: pd.DataFrame) -> pd.DataFrame:
    total = np.zeros(SKETCH // SKETCH_PARTS, np.int32)
    for c in rows["counts"]:
        total = total + np.frombuffer(c, np.int32)
    return pd.DataFrame({"part": rows["part"].iloc[:1], "counts": [total.tobytes()]})


def _frequency(candidates: DataFrame, words: int) -> np.ndarray:
    """The sketch of all candidates. What it shuffled is let go of, as nothing refers to its plan on return."""
    sums = candidates.select("text").mapInArrow(_sketch(words), "part int, counts binary").groupBy("part").applyInPandas(_add_sketches, "part int, counts binary")
    frequency = np.zeros(SKETCH, np.int32)
    width = SKETCH // SKETCH_PARTS
    for r in sums.collect():  # SKETCH counters, whatever the input
        frequency[r.part * width : (r.part + 1) * width] = np.frombuffer(r.counts, np.int32)
    return frequency


def prefix_of(s: np.ndarray, frequency: np.ndarray) -> np.ndarray:
    """The rarest shingles of a set by (sketched frequency, hash), in this order; enough to share one with any partner."""
    f = frequency[(s & U64(SKETCH - 1)).astype(np.int64)]
    order = np.lexsort((s, f))
    return s[order[: len(s) - int(needed(len(s))) + 1]]


def linked(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sorted sets reach the similarity, in integers."""
    if 100 * min(len(a), len(b)) < PERCENT * max(len(a), len(b)):
        return False
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    both = int((b[at] == a).sum())
    return 100 * both >= PERCENT * (len(a) + len(b) - both)


class _Forest:
    def __init__(self):
        self.up: dict = {}

    def find(self, x):
        up = self.up
        root = x
        while up.setdefault(root, root) != root:
            root = up[root]
        while up[x] != root:
            up[x], x = root, up[x]
        return root

    def union(self, a, b) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def link_members(nodes: list[int], sides: list[int], sets: list[np.ndarray], prefixes: list[np.ndarray], seeds: list[int]) -> list[tuple[int, int]]:
    """Links that, with ``seeds`` (a component known for each member), connect what all links would connect.

    Members are taken by size; each is verified against earlier members with a common
    prefix shingle and a near size, group by group, unless a path connects them already.
    With two sides, only pairs across the sides are verified.
    """
    forest, out = _Forest(), []
    for node, seed in zip(nodes, seeds, strict=True):
        forest.union(("s", seed), ("n", node))
    cross = len(set(sides)) > 1
    index: dict = defaultdict(dict)  # shingle -> component when added -> groups
    groups: dict = {}
    for i in sorted(range(len(nodes)), key=lambda i: (len(sets[i]), nodes[i], sides[i])):
        me, size = ("n", nodes[i]), len(sets[i])
        group = (size, prefixes[i].tobytes())
        tried = set()
        for shingle in prefixes[i].tolist():
            for root, rivals in index[shingle].items():
                if forest.find(root) == forest.find(me):
                    continue
                for rival in rivals:
                    if rival in tried or 100 * rival[0] < PERCENT * size:
                        continue
                    tried.add(rival)
                    for j in groups[rival]:
                        if cross and sides[j] == sides[i] or forest.find(("n", nodes[j])) == forest.find(me):
                            continue
                        if linked(sets[j], sets[i]):
                            forest.union(("n", nodes[j]), me)
                            out.append((nodes[j], nodes[i]))
                    if forest.find(root) == forest.find(me):
                        break
        groups.setdefault(group, []).append(i)
        root = forest.find(me)
        for shingle in prefixes[i].tolist():
            own = index[shingle].setdefault(root, [])
            if not own or own[-1] != group:
                own.append(group)
    return out


def _verify(rows: pd.DataFrame) -> pd.DataFrame:
    sets = [np.frombuffer(s, "<u8") for s in rows["shingles"]]
    prefixes = [np.frombuffer(s, "<u8") for s in rows["prefix"]]
    links = link_members(rows["node"].tolist(), rows["side"].tolist(), sets, prefixes, rows["seed"].tolist())
    return pd.DataFrame({"a": pd.array([a for a, _ in links], "int64"), "b": pd.array([b for _, b in links], "int64")})


def _verify_hub(rows: pd.DataFrame) -> pd.DataFrame:
    """Links of a hub with the members dealt to this part of its pairs."""
    at_hub = rows["is_hub"].to_numpy(bool)
    sets = [np.frombuffer(s, "<u8") for s in rows["shingles"]]
    own = [sets[i] for i in np.flatnonzero(at_hub)]  # one, or one for each text of a repeated id
    found = [i for i in np.flatnonzero(~at_hub) if any(linked(o, sets[i]) for o in own)]
    return pd.DataFrame({"a": rows["hub"].to_numpy("int64")[found], "b": rows["node"].to_numpy("int64")[found]})


def _few(ids: DataFrame) -> DataFrame:
    """Stored ids to join texts with: broadcast up to BROADCAST_IDS, whatever the session's own threshold, so that texts stay where they are."""
    return F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids


def _without(rows: DataFrame, ids: DataFrame, column: str) -> DataFrame:
    """The rows whose id is not among stored ids."""
    return rows.join(_few(ids), column, "left_anti")


def _shares(size: int, taken: int, rows: int = 0) -> int:
    """In how many shares to do what takes so many bytes and broadcasts so many rows, over texts of this size."""
    return max(1, -(-taken // max(SHARE_BYTES, size // SHARE_OF_TEXTS)), -(-rows // SHARE_ROWS))


def _share(columns: list[str], k: int, shares: int):
    return F.pmod(F.xxhash64(*columns), F.lit(shares)) == k


def _all(tables: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, tables)


def classes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, block_shingles: int = BLOCK_SHINGLES) -> DataFrame:
    """doc_id, n_shingles, component_id of every row: the least doc_id reachable by links, itself included.

    Null and empty texts have the empty set and link with nothing. Rows with a null id
    keep a null component and link with nothing. Rows that share an id count as one
    document in the links. Long texts are read whole.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // (6 * BUCKET_SHINGLES)))
    table = stored(rows.mapInArrow(_signed(words), SETS), "sets")
    worded = table.where("n_shingles > 0 AND doc_id IS NOT NULL")
    groups = stored(worded.groupBy("n_shingles", "s1", "s2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "copies")

    # One document of each set stands for it in the buckets, so that no set meets its own copies.
    copied = groups.where("copies > 1").select("n_shingles", "s1", "s2", "rep")
    others = worded.join(copied, ["n_shingles", "s1", "s2"]).where("doc_id <> rep").select("doc_id").distinct()
    others = stored(others.join(groups.select(F.col("rep").alias("doc_id")), "doc_id", "left_anti"), "other-copies")
    packed = _without(rows.where("doc_id IS NOT NULL"), others, "doc_id").mapInArrow(_pack(buckets, words), "bucket long, chunk long, payload binary")
    counted = packed.groupBy("bucket").applyInPandas(_count_tight, "chunk long, bucket long, payload binary")
    chosen = stored(counted.groupBy("chunk").applyInPandas(_sum_tight, "doc_id long").distinct(), "open-sets")
    release_shuffles(spark)
    candidates = stored_tight(rows.join(_few(chosen), "doc_id", "left_semi").select(F.col("doc_id").alias("node"), "text"), "candidates")
    sent = spark.sparkContext.broadcast(_frequency(candidates, words))

    def prefixes(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                sets = [s for _, s in _sets(part.column("text"), words)]
                own = [prefix_of(s, sent.value) for s in sets]
                # The group: documents with the same size and the same prefix.
                group = [int(mix(p).sum(dtype=U64) ^ mix(np.array([len(s)], U64))[0]) - (1 << 63) for p, s in zip(own, sets, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("node"), pa.array([len(s) for s in sets], pa.int64()), pa.array(group, pa.int64()), pa.array([p.view(np.int64) for p in own], pa.list_(pa.int64()))], ["node", "n", "grp", "tokens"])

    def with_sets(keys: DataFrame) -> DataFrame:
        """A share's rows, each with the set and the prefix of each text of its node."""
        names = keys.columns

        def run(batches):
            for batch in batches:
                for lo in range(0, batch.num_rows, 512):
                    part = batch.slice(lo, 512)
                    texts = part.column("text").dictionary_encode()  # a text stands beside all rows of its node
                    sets = [s for _, s in _sets(texts.dictionary, words)]
                    own = [(s.astype("<u8").tobytes(), prefix_of(s, sent.value).astype("<u8").tobytes()) for s in sets]
                    at = texts.indices.to_pylist()
                    yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), *(pa.array([own[i][k] for i in at], pa.binary()) for k in (0, 1))], [*names, "shingles", "prefix"])

        fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in keys.schema.fields)
        return candidates.join(F.broadcast(keys), "node").select(*names, "text").mapInArrow(run, f"{fields}, shingles binary, prefix binary")

    made = stored(candidates.mapInArrow(prefixes, "node long, n long, grp long, tokens array<long>"), "prefixes")
    release_shuffles(spark)
    discard(chosen, others)
    reps = stored(made.groupBy("grp").agg(F.min("node").alias("rep"), F.any_value("n").alias("n"), F.any_value("tokens").alias("tokens")), "groups")
    members = stored(made.select("node", "grp", "n"), "members")
    release_shuffles(spark)
    discard(made)
    shares = _shares(size, TOKEN_BYTES * (reps.agg(F.sum(F.size("tokens"))).first()[0] or 0))
    # Sizes within the similarity lie in the same or in adjacent classes.
    step = F.floor(F.log("n") / float(np.log(100 / PERCENT)) + 1e-9)

    def tokens_of(groups: DataFrame, k: int) -> DataFrame:
        """The k-th share of the shingles of the groups' prefixes, beside the groups' columns."""
        own = [c for c in groups.columns if c != "tokens"]
        tokens = groups.select(*own, step.alias("step"), F.posexplode("tokens").alias("at", "token")).where(_share(["token"], k, shares))
        return tokens.select(*own, "at", "token", F.explode(F.array("step", F.col("step") + 1)).alias("step"))

    # Each group against the least of its bucket, and each member against the least of its group.
    near = 100 * F.least("n", "h.n") >= PERCENT * F.greatest("n", "h.n")
    # A common token leaves room for as many more as stand before it in both, and behind it in both.
    room = F.least("at", "h.at") + F.least(F.col("n") - F.col("at"), F.col("h.n") - F.col("h.at"))
    near = near & ((100 + PERCENT) * room >= PERCENT * (F.col("n") + F.col("h.n")))
    pairs = [stored(members.join(reps.select("grp", "rep"), "grp").where("node <> rep").select(F.col("rep").alias("hub"), "node", "n"), "inner-pairs")]
    for k in range(shares):
        tokens = tokens_of(reps, k)
        # Most tokens occur in one group only.
        least = tokens.groupBy("token", "step").agg(F.min(F.struct("rep", "n", "at")).alias("h"), F.max("rep").alias("last")).where("h.rep < last").select("token", "step", "h")
        pairs.append(stored(tokens.join(least, ["token", "step"]).where((F.col("rep") != F.col("h.rep")) & near).select(F.col("h.rep").alias("hub"), F.col("rep").alias("node"), "n").distinct(), "pairs"))
        release_shuffles(spark)
    distinct = stored(_all(pairs).distinct(), "hub-pairs")
    discard(*pairs)
    parts = distinct.groupBy("hub").agg(F.ceil(F.count("*") / HUB_PAIRS).cast("int").alias("parts"), F.max("n").alias("n"))
    spokes = distinct.join(parts.drop("n"), "hub").select("hub", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int").alias("part"), "node", F.lit(False).alias("is_hub"), "n")
    hubs = parts.select("hub", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.col("hub").alias("node"), F.lit(True).alias("is_hub"), "n")
    dealt = stored(spokes.unionByName(hubs), "hub-shares")
    release_shuffles(spark)
    discard(distinct)
    links = []
    for keys in _dealt(dealt, ["hub", "part"], size):
        links.append(stored(with_sets(keys).drop("prefix").groupBy("hub", "part").applyInPandas(_verify_hub, "a long, b long"), "hub-links"))
        release_shuffles(spark)
    discard(dealt)
    seeds = stored(components(_all(links), "hub-links"), "hub-classes")

    # Buckets and groups whose members aren't all connected yet, and what can still be linked through them.
    seeded = stored(members.join(seeds.withColumnRenamed("component", "seed"), "node", "left").withColumn("seed", F.coalesce("seed", "node")), "seeded")
    ends = seeded.groupBy("grp").agg(F.min("seed").alias("lo"), F.max("seed").alias("hi"))
    ended = stored(reps.join(ends, "grp"), "ended-groups")
    release_shuffles(spark)
    discard(members, seeds, reps)
    edges = []
    for k in range(shares):
        tokens = tokens_of(ended, k)
        open_ = tokens.groupBy("token", "step").agg(F.min("lo").alias("first"), F.max("hi").alias("last"), F.min("rep").alias("least")).where("first < last").select("token", "step", "least")
        edges.append(stored(tokens.join(open_, ["token", "step"]).select("grp", F.col("rep").alias("a"), F.col("least").alias("b")).distinct(), "group-edges"))
        release_shuffles(spark)
    between = _all(edges)
    inside = seeded.join(between.select("grp", F.col("a").alias("b")).distinct(), "grp").select(F.col("node").alias("a"), "b")
    whole = stored(between.select("a", "b").unionByName(inside).distinct(), "open-edges")
    rest = seeded.groupBy("node").agg(F.min("seed").alias("seed"), F.sum("n").alias("n"))
    rest = stored(rest.join(components(whole, "open").withColumnRenamed("component", "whole"), "node"), "open-members")
    release_shuffles(spark)
    discard(whole, seeded, ended, *edges)
    dealt = stored(_across(rest, block_shingles), "open-shares")
    for keys in _dealt(dealt, ["whole", "i", "j"], size):
        links.append(stored(with_sets(keys).groupBy("whole", "i", "j").applyInPandas(_verify, "a long, b long"), "open-links"))
        release_shuffles(spark)
    discard(rest, dealt, candidates)
    found = stored(components(_all(links), "links"), "classes")
    discard(*links)

    merged = groups.join(found.withColumnRenamed("node", "rep"), "rep", "left").where("copies > 1 OR component IS NOT NULL")
    merged = merged.select("n_shingles", "s1", "s2", F.coalesce("component", "rep").alias("component"))
    keys = ["n_shingles", "s1", "s2"]
    return table.join(merged, keys, "left").select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id")).alias("component_id"))


def _dealt(dealt: DataFrame, tasks: list[str], size: int):
    """Rows whose sets are to meet in a task (columns ``tasks``), in shares; ``n`` tells how many shingles each brings."""
    shingles, rows = dealt.agg(F.sum("n"), F.count("*")).first()
    shares = _shares(size, 10 * (shingles or 0), rows)
    for k in range(shares):
        yield dealt.where(_share(tasks, k, shares)).drop("n")


def _across(rest: DataFrame, block_shingles: int) -> DataFrame:
    """Which members of one whole that no path connects yet meet: whole, i, j and a side for each.

    The part of a whole with the most shingles (a seed: connected members) is dealt to
    blocks, small ones as its members never meet, the other members to blocks of their own.
    A block of the part meets each block of others; blocks of others meet each other.
    """
    parts = rest.groupBy("whole", "seed").agg(F.sum("n").alias("size"), F.count("*").alias("rows"))
    main = parts.groupBy("whole").agg(F.max(F.struct("size", "seed", "rows")).alias("m"), F.sum("size").alias("size"))
    count = lambda c: F.greatest(F.ceil(c / block_shingles), F.lit(1)).cast("int")
    own = F.greatest(count(F.col("m.size")), F.ceil(F.col("m.rows") / BLOCK_ROWS).cast("int"))
    main = main.select("whole", F.col("m.seed").alias("main"), own.alias("own"), count(F.col("size") - F.col("m.size")).alias("others"))
    side = (F.col("seed") != F.col("main")).cast("int")
    rows = rest.join(main, "whole").withColumn("side", side).withColumn("block", F.pmod(F.xxhash64("node"), F.when(F.col("side") == 0, F.col("own")).otherwise(F.col("others"))).cast("int"))
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1)).alias("other")
    kept = ("whole", "node", "seed", "n")
    mine = rows.where("side = 0").select(*kept, "side", F.col("block").alias("i"), spread("others")).withColumnRenamed("other", "j")
    theirs = rows.where("side = 1").select(*kept, "side", F.col("block").alias("j"), spread("own")).withColumnRenamed("other", "i")
    among = rows.where("side = 1").select(*kept, "block", spread("others"))
    among = among.select(*kept, (F.col("block") > F.col("other")).cast("int").alias("side"), (-1 - F.least("block", "other")).alias("i"), F.greatest("block", "other").alias("j"))
    return mine.unionByName(theirs).unionByName(among)


#: Ids given to rows without one: beyond this, by a hash of the text, so that equal texts share one.
NO_ID = 1 << 62


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each class, with all its columns: the one with the least id.

    A row without an id gets one beyond all others from its text. Rows that share an id are
    one document; of those with words the row with the least text stays. Rows without
    words all stay.
    """
    names = docs.columns
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    keyed = docs.withColumn("_row_id", F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID) + F.xxhash64(text).bitwiseAND(NO_ID - 1)))
    found = stored(classes(keyed, id_col="_row_id", text_col=text_col), "document-classes")
    later = stored(found.where("n_shingles > 0 AND doc_id <> component_id").select(F.col("doc_id").alias("_row_id")).distinct(), "later-copies")
    left = _without(keyed, later, "_row_id")
    again = stored(found.where("n_shingles > 0 AND doc_id = component_id").groupBy(F.col("doc_id").alias("_row_id")).agg(F.count("*").alias("n")).where("n > 1").select("_row_id"), "repeated-ids")
    if not again.take(1):
        return left.select(names)
    least = left.join(_few(again), "_row_id").groupBy("_row_id").agg(F.min_by(F.struct(*(F.col(f"`{c}`") for c in names)), F.struct(text, F.xxhash64(*(F.col(f"`{c}`") for c in names)))).alias("r"))
    return _without(left, again, "_row_id").select(names).unionByName(least.select("r.*").select(names))


def op2_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP2_SQL = f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + least({WORDS}, len(w)) - 1], ' ') AS g FROM (SELECT *, unnest(range(1, len(w) - least({WORDS}, len(w)) + 2)) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id),
l AS (SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= {PERCENT} * (nx.n + ny.n - c)),
r AS (SELECT doc_id AS x, doc_id AS root FROM d UNION SELECT l.y, r.root FROM r JOIN l ON l.x = r.x)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, (SELECT min(root) FROM r WHERE r.x = d.doc_id) AS component_id FROM d LEFT JOIN n USING (doc_id)"""

"""An encoded relation as ranges of document order: an insert or delete rewrites the ranges it touches and nothing else.

``root/v=<n>/range=<k>`` holds a range's rows as written by version n; ``manifest-<n>.json``
names the live version of each range with its first and last key, and becomes visible by
one rename. Keys are (document, position), (document, vector), or (document, parent, rank)
for sibling ranks, so that the siblings an insert may move stand together. The manifest has
one entry for each range of about ROWS rows.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Observation, Row, SparkSession
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators.update import Fragment, UnsupportedStrategy, UpdateStats

ROWS = 1 << 17
KEYS = {"global": ("doc", "pos"), "local": ("doc", "parent_nid", "sib"), "dewey": ("doc", "dkey")}
COLUMNS = {
    "global": ("doc", "pos", "parent_pos", "end_pos", "path", "kind", "val"),
    "local": ("doc", "nid", "parent_nid", "sib", "path", "kind", "val"),
    "dewey": ("doc", "dkey", "path", "kind", "val"),
}

TYPES = {"doc": "long", "pos": "long", "parent_pos": "long", "end_pos": "long", "nid": "long", "parent_nid": "long", "sib": "int", "dkey": "binary"}


@dataclass(frozen=True)
class Range:
    id: int
    version: int
    first: tuple
    last: tuple
    rows: int


@dataclass(frozen=True)
class Target:
    """A node to insert behind: its document and key, and what its encoding stores beside it."""

    doc: int
    id: object
    parent: object = None
    rank: int = 0
    end: int = 0

    @classmethod
    def of(cls, row: Row, encoding: str) -> Target:
        if encoding == "global":
            return cls(row.doc, row.pos, row.parent_pos, 0, row.end_pos)
        if encoding == "local":
            return cls(row.doc, row.nid, row.parent_nid, row.sib)
        vec = decode(bytes(row.dkey))
        return cls(row.doc, bytes(row.dkey), encode(vec[:-1]), vec[-1])


def encode(vec) -> bytes:
    """The key of a vector, as ``codecs.utf8_encode`` writes it."""
    out = b""
    for x in vec:
        _, lead, width = next(f for f in codecs.FORMS if x <= f[0])
        out += bytes([lead | x >> 6 * (width - 1), *(0x80 | x >> 6 * k & 63 for k in range(width - 2, -1, -1))])
    return out


def decode(key: bytes) -> list[int]:
    out, at = [], 0
    while at < len(key):
        width = 1 if key[at] < 0x80 else 8 - (255 - key[at]).bit_length()
        x = key[at] & (0x7F if width == 1 else (1 << (7 - width)) - 1)
        for b in key[at + 1 : at + width]:
            x = x << 6 | b & 63
        out.append(x)
        at += width
    return out


class RangedRelation:
    """One encoded relation (without same-label ranks, which every insert would have to renew). Writers take turns."""

    def __init__(self, spark: SparkSession, root: str, encoding: str, gap: int = 1):
        self.spark, self.root, self.encoding, self.gap = spark, root, encoding, gap
        self.keys = KEYS[encoding]

    # Files and manifest.

    def _fs(self):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        return path(self.root).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), path

    @classmethod
    def create(cls, rel: DataFrame, root: str, encoding: str, gap: int = 1, rows: int = ROWS) -> RangedRelation:
        """Write ``rel`` as version 1, range partitioned and sorted by key."""
        out = cls(rel.sparkSession, root, encoding, gap)
        n = max(1, -(-rel.count() // rows))
        placed = rel.select(*COLUMNS[encoding]).repartitionByRange(n, *out.keys).sortWithinPartitions(*out.keys).withColumn("range", F.spark_partition_id())
        placed.write.partitionBy("range").parquet(f"{root}/v=1")
        key = F.struct(*out.keys)
        found = out.spark.read.parquet(f"{root}/v=1").groupBy("range").agg(F.min(key).alias("a"), F.max(key).alias("b"), F.count("*").alias("n")).collect()  # a row for each range
        out._publish(1, sorted((Range(r.range, 1, out._plain(r.a), out._plain(r.b), r.n) for r in found), key=lambda r: r.first))
        return out

    @staticmethod
    def _plain(key) -> tuple:
        return tuple(bytes(x) if isinstance(x, bytearray | bytes) else x for x in key)

    def _publish(self, version: int, ranges: list[Range]) -> None:
        fs, path = self._fs()
        text = json.dumps({"version": version, "ranges": [{"id": r.id, "version": r.version, "rows": r.rows, **{n: [x.hex() if isinstance(x, bytes) else x for x in k] for n, k in (("first", r.first), ("last", r.last))}} for r in ranges]})
        part = path(f"{self.root}/.manifest-{version}.part")
        sink = fs.create(part, True)
        sink.write(bytearray(text.encode()))
        sink.close()
        if not fs.rename(part, path(f"{self.root}/manifest-{version}.json")):
            raise OSError(f"version {version} was published by another writer")
        self._live = (version, ranges)

    def manifest(self) -> tuple[int, list[Range]]:
        """(version, ranges in key order) as last published."""
        fs, path = self._fs()
        last = max(int(s.getPath().getName()[9:-5]) for s in fs.listStatus(path(self.root)) if s.getPath().getName().startswith("manifest-"))
        if getattr(self, "_live", (0,))[0] != last:
            text = self.spark.read.text(f"{self.root}/manifest-{last}.json", wholetext=True).first()[0]
            back = lambda k: tuple(bytes.fromhex(x) if isinstance(x, str) else x for x in k)
            self._live = (last, [Range(r["id"], r["version"], back(r["first"]), back(r["last"]), r["rows"]) for r in json.loads(text)["ranges"]])
        return self._live

    def read(self, ranges: list[Range] | None = None) -> DataFrame:
        """Rows of the live version, of some ranges only on request, with the column ``range``."""
        ranges = self.manifest()[1] if ranges is None else ranges
        places = [f"{self.root}/v={r.version}/range={r.id}" for r in ranges]
        return self.spark.read.schema(self.schema).option("basePath", self.root).parquet(*places)

    @property
    def schema(self) -> str:
        return ", ".join(f"{c} {TYPES.get(c, 'string')}" for c in COLUMNS[self.encoding]) + ", range int"

    def _meeting(self, low: tuple, high: tuple) -> list[Range]:
        """Ranges that can hold a key between the two; the one before them if none does, as that is where such a key belongs."""
        ranges = self.manifest()[1]
        n = min(len(low), len(high))
        found = [r for r in ranges if r.last[:n] >= low[:n] and r.first[:n] <= high[:n]]
        return found or [max((r for r in ranges if r.first <= low), key=lambda r: r.first, default=ranges[0])]

    # What an insert touches.

    def _zone(self, t: Target, width: int) -> tuple[tuple, tuple, tuple, tuple]:
        """(first and last key that the new nodes need, first and last key that has to move to make room)."""
        d = t.doc
        if self.encoding == "global":
            return (d, t.end + 1), (d, t.end + width), (d, t.end + 1), (d, 1 << 62)
        if self.encoding == "local":
            return (d, t.parent, t.rank + 1), (d, t.parent, t.rank + 1), (d, t.parent, t.rank + 1), (d, t.parent, (1 << 31) - 1)
        own = encode([t.rank + 1])
        return (d, t.parent + own), (d, t.parent + own + b"\xff"), (d, t.id + b"\xff"), (d, t.parent + b"\xff")

    def _within(self, low: tuple, high: tuple) -> Column:
        test = F.col("doc") == low[0]
        if self.encoding == "local":
            test = test & (F.col("parent_nid") == low[1])
        last = F.col(self.keys[-1])
        return test & last.between(F.lit(low[-1]), F.lit(high[-1]))

    def _above(self, t: Target) -> Column:
        """Ancestors of the target, whose subtrees grow (absolute positions only)."""
        return (F.col("doc") == t.doc) & (F.col("pos") < t.id) & (F.col("end_pos") >= t.end)

    def _new_rows(self, t: Target, fragment: Fragment, at: int) -> DataFrame:
        rows = []
        vecs = [v for v, _, _ in fragment.nodes]
        for i, (v, path, val) in enumerate(fragment.nodes):
            if self.encoding == "global":
                last = max(j for j, x in enumerate(vecs) if x[: len(v)] == v)
                up = t.parent if not v else t.end + 1 + vecs.index(v[:-1])
                rows.append((t.doc, t.end + 1 + i, up, t.end + 1 + last, path, "elem", val, at))
            elif self.encoding == "local":
                name = lambda j: -1 - (hash((t.doc, t.id, t.rank, self.manifest()[0], j)) & (1 << 61) - 1)  # noqa: E731  ids of new nodes are negative
                up = t.parent if not v else name(vecs.index(v[:-1]))
                rows.append((t.doc, name(i), up, t.rank + 1 if not v else v[-1] * self.gap, path, "elem", val, at))
            else:
                rows.append((t.doc, bytearray(t.parent + encode([t.rank + 1]) + encode([x * self.gap for x in v])), path, "elem", val, at))
        return self.spark.createDataFrame(rows, self.schema)

    def _moved(self, df: DataFrame, t: Target, width: int) -> tuple[DataFrame, Column]:
        """Rows with later values moved up, and the condition that says which had to."""
        later = self._within(*self._zone(t, width)[2:])
        if self.encoding == "global":
            delta = width * self.gap
            shift = lambda c: F.when((F.col("doc") == t.doc) & (F.col(c) > t.end), F.col(c) + delta).otherwise(F.col(c)).alias(c)
            return df.select(*(shift(c) if c.endswith("pos") else c for c in df.columns), later.alias("_moved")), F.col("_moved")
        if self.encoding == "local":
            return df.withColumn("_moved", later).withColumn("sib", F.when(F.col("_moved"), F.col("sib") + self.gap).otherwise(F.col("sib"))), F.col("_moved")
        depth = len(decode(t.id))
        vec = F.transform(codecs.utf8_decode(F.col("dkey")), lambda x, i: F.when(i + 1 == depth, x + self.gap).otherwise(x))
        return df.withColumn("_moved", later).withColumn("_vec", vec).withColumn("dkey", F.when(F.col("_moved"), codecs.utf8_encode(F.col("_vec"))).otherwise(F.col("dkey"))).drop("_vec"), F.col("_moved")

    def _moved_key(self, key: tuple, t: Target, width: int) -> tuple:
        low, high = self._zone(t, width)[2:]
        if not low <= key <= high:
            return key
        if self.encoding == "global":
            return (key[0], key[1] + width * self.gap)
        if self.encoding == "local":
            return (*key[:2], key[2] + self.gap)
        vec, depth = decode(key[1]), len(decode(t.id))
        vec[depth - 1] += self.gap
        return (key[0], encode(vec))

    # Updates.

    def insert_after(self, t: Target, fragment: Fragment, strategy: str = "conservative") -> UpdateStats:
        """Insert a fragment behind one node as a new version.

        Conservative: one look for room at the place, then one rewrite of the ranges that
        change. Optimistic: write at once; if the place turns out to be taken, that version
        is never published and the rewrite follows.
        """
        if strategy not in ("conservative", "optimistic"):
            raise UnsupportedStrategy(strategy)
        width = fragment.width
        if strategy == "optimistic" and width > 1 and self.gap > 1:
            raise UnsupportedStrategy("optimistic inserts need dense numbers or a single node")
        if t.parent in (0, b"", None):
            raise ValueError("a fragment can't stand behind a root")
        stats = UpdateStats(self.encoding, "document", strategy)
        low, high = self._zone(t, width)[:2]
        if strategy == "conservative":
            stats.conflict = self.read(self._meeting(low, high)).where(self._within(low, high)).limit(1).count() > 0
        else:
            stats.tried_optimistic = True
            stats.conflict = not self._write(t, fragment, stats, False, check=True)
        if stats.conflict or strategy == "conservative":
            self._write(t, fragment, stats, stats.conflict)
        return stats

    def insert_all(self, targets: list[Target], fragment: Fragment, strategy: str = "conservative") -> list[UpdateStats]:
        """Insert behind each target, in the order of ``targets``; an insert within a later target's subtree moves its end."""
        out, left = [], list(targets)
        while left:
            t = left.pop(0)
            stats = self.insert_after(t, fragment, strategy)
            out.append(stats)
            if self.encoding == "global":
                grown = fragment.width
                moved = grown * self.gap if stats.conflict else 0
                left = [replace(u, end=u.end + (grown if u.end == t.end else moved)) if u.doc == t.doc and u.id < t.id and u.end >= t.end else u for u in left]
        return out

    def _write(self, t: Target, fragment: Fragment, stats: UpdateStats, shift: bool, check: bool = False) -> bool:
        """Rewrite what changes and publish it; with ``check`` only if the new nodes' place is free."""
        width = fragment.width
        low, high, move_low, move_high = self._zone(t, width)
        version, ranges = self.manifest()
        home = self._meeting(low, high)[0]
        touched = {r.id: r for r in [home, *(self._meeting(move_low, move_high) if shift else [])]}
        if self.encoding == "global":
            # Ancestors' ends: all that lie behind the place move along; those that end right before it grow.
            above = self._above(t) if shift else self._above(t) & (F.col("end_pos") == t.end)
            before = [r for r in self._meeting((t.doc, 0), (t.doc, t.id)) if r.id not in touched]
            if before:
                held = {r.range for r in self.read(before).where(above).select("range").distinct().collect()}
                touched |= {r.id: r for r in before if r.id in held}
        rows = self.read(list(touched.values()))
        watch = Observation()
        moved, flag = self._moved(rows, t, width) if shift else (rows.withColumn("_moved", F.lit(False)), F.col("_moved"))
        if self.encoding == "global":
            grows = (F.col("doc") == t.doc) & (F.col("end_pos") == t.end) & (F.col("pos") < t.id)
            moved = moved.withColumn("end_pos", F.when(grows, F.col("end_pos") + width).otherwise(F.col("end_pos")))
        moved = moved.observe(watch, F.count(F.when(flag, 1)).alias("moved"), *([] if shift else [F.count(F.when(self._within(low, high), 1)).alias("taken")])).drop("_moved")
        new = self._new_rows(t, fragment, home.id)
        out = moved.select(*COLUMNS[self.encoding], "range").unionByName(new)
        place = f"{self.root}/v={version + 1}"
        out.repartition("range").sortWithinPartitions(*self.keys).write.mode("overwrite").partitionBy("range").parquet(place)
        seen = watch.get
        if check and seen["taken"]:
            fs, path = self._fs()
            fs.delete(path(place), True)
            return False
        stats.renumbered += seen["moved"]
        stats.ranges_rewritten += len(touched)
        keys = [self._key_of(r) for r in new.collect()]
        live = []
        for r in ranges:
            if r.id in touched:
                first, last = (self._moved_key(k, t, width) if shift else k for k in (r.first, r.last))
                if r.id == home.id:
                    first, last = min(first, *keys), max(last, *keys)
                r = replace(r, version=version + 1, first=first, last=last, rows=r.rows + (len(keys) if r.id == home.id else 0))
            live.append(r)
        self._publish(version + 1, live)
        return True

    def _key_of(self, row: Row) -> tuple:
        return self._plain(tuple(row[k] for k in self.keys))

    def delete_subtree(self, t: Target) -> UpdateStats:
        """Delete a node and its descendants as a new version; nothing is renumbered."""
        stats = UpdateStats(self.encoding, "document", "delete")
        version, ranges = self.manifest()
        if self.encoding == "global":
            low, high = (t.doc, t.id), (t.doc, t.end)
            held, gone = self._meeting(low, high), self._within(low, high)
        elif self.encoding == "dewey":
            low, high = (t.doc, t.id), (t.doc, t.id + b"\xff")
            held, gone = self._meeting(low, high), self._within(low, high)
        else:
            # No interval: descendants are found level by level among the document's ranges.
            from ordtree.operators.storage import stored

            held = self._meeting((t.doc,), (t.doc,))
            rows = self.read(held).where(F.col("doc") == t.doc).select("nid", "parent_nid", "range")
            level = stored(rows.where(F.col("nid") == t.id), "level")
            every = [level]
            while level.take(1):
                level = stored(rows.join(level.select(F.col("nid").alias("parent_nid")), "parent_nid", "left_semi").select("nid", "parent_nid", "range"), "level")
                every.append(level)
            ids = every[0]
            for more in every[1:]:
                ids = ids.unionByName(more)
            hit = {r.range for r in ids.select("range").distinct().collect()}
            held, gone = [r for r in held if r.id in hit], None
        rows = self.read(held)
        left = rows.where(~gone) if gone is not None else rows.join(ids.select(F.lit(t.doc).alias("doc"), "nid"), ["doc", "nid"], "left_anti")
        place = f"{self.root}/v={version + 1}"
        left.select(*COLUMNS[self.encoding], "range").repartition("range").sortWithinPartitions(*self.keys).write.mode("overwrite").partitionBy("range").parquet(place)
        counts = {r.range: r["count"] for r in self.spark.read.schema("range int").option("basePath", place).parquet(place).groupBy("range").count().collect()}
        ids_ = {r.id for r in held}
        # Bounds stay as they are: they may be wider than the rows, never narrower.
        live = [replace(r, version=version + 1, rows=counts[r.id]) if r.id in ids_ else r for r in ranges if r.id not in ids_ or r.id in counts]
        stats.ranges_rewritten = len(held)
        self._publish(version + 1, live)
        return stats


def targets(store, path: str, encoding: str, gap: int = 1) -> list[Target]:
    """The nodes that a path selects, last first, as targets over a relation with this gap. One row for each target reaches the driver."""
    from ordtree.plans.translate import Translator
    from ordtree.plans.views import view

    v = view(store, "edge", encoding)
    t = Translator(v)
    rows = t.frame(t.select(path)).select("doc", "id", "parent", "ord", "end").collect()
    out = []
    for r in rows:
        if encoding == "global":
            out.append(Target(r.doc, r.id * gap, r.parent * gap, 0, r.end * gap))
        elif encoding == "local":
            out.append(Target(r.doc, r.id, r.parent, r.ord * gap))
        else:
            vec = [x * gap for x in decode(bytes(r.id))]
            out.append(Target(r.doc, encode(vec), encode(vec[:-1]), vec[-1]))
    # Of nodes below one parent the last goes first, so that the others stay where they are.
    return sorted(out, key=lambda t: (t.doc, t.parent, t.rank) if encoding == "local" else (t.doc, t.id), reverse=True)

"""Ordered trees from tables: node rows with dense vectors, and what every encoding needs.

``node_raw``: doc, pre, last_pre, parent_pre, sib, same_sib, vec, dkey, kind, path, val,
byte_off. A leaf's text is its element's ``val``.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.functions.codecs import dewey_prefix, key_text, utf8_encode
from ordtree.operators.ranking import with_ranks
from ordtree.operators.storage import stored, together

NODE = ("doc", "vec", "kind", "path", "val")
NODE_RAW = ("doc", "pre", "last_pre", "parent_pre", "sib", "same_sib", "vec", "dkey", "kind", "path", "val", "byte_off", "corpus_pos")
_NO_LEAVES = "CAST(array() AS array<struct<label:string,val:string>>)"


def _rows(df: DataFrame, doc, vec: list, path: str, val=None, kind: str = "elem") -> DataFrame:
    parts = [x if isinstance(x, Column) else F.lit(x) for x in vec]
    val = F.lit("") if val is None else F.coalesce(val.cast("string"), F.lit(""))
    return df.select(F.col(doc).cast("long").alias("doc"), F.array(*(p.cast("int") for p in parts)).alias("vec"), F.lit(kind).alias("kind"), F.lit(path).alias("path"), val.alias("val"))


def _key(last: str, up: Column | None = None) -> Column:
    """The key of a record from its parent's and the name of the column with its own rank: one component each, as long generated code is run slowly."""
    own = F.expr(key_text([last]))
    return own if up is None else F.concat(up, own)


def _records(df: DataFrame, doc, vec: list, path: str, fields: list[tuple[str, Column]]) -> DataFrame:
    """An element with the key ``dkey`` and its leaves, at most 127, in this order; ``finish`` makes their rows where they stand after its sort."""
    parts = [x if isinstance(x, Column) else F.lit(x) for x in vec]
    leaves = F.array(*(F.struct(F.lit(x).alias("label"), F.coalesce(v.cast("string"), F.lit("")).alias("val")) for x, v in fields))
    return df.select(F.col(doc).cast("long").alias("doc"), F.array(*(p.cast("int") for p in parts)).alias("vec"), F.lit("elem").alias("kind"), F.lit(path).alias("path"), F.lit("").alias("val"), "dkey", leaves.alias("leaves"))


def _with_leaves(records: DataFrame, forms: DataFrame) -> DataFrame:
    """Each linked record with the rows of its leaves behind it, in the columns of ``node_raw``; leaves' ranks begin at 1 and take one byte of a key."""
    known = records.join(F.broadcast(forms), ["path", "labels"])
    each = known.select(*(c for c in NODE_RAW if c not in ("path", "val")), "paths", F.posexplode(F.concat(F.array("val"), "vals")).alias("k", "x"))
    k, leaf = F.col("k"), F.col("k") > 0
    of = lambda c, x: F.when(leaf, x).otherwise(F.col(c)).alias(c)
    made = {
        "pre": (F.col("pre") + k).alias("pre"), "last_pre": of("last_pre", F.col("pre") + k), "parent_pre": of("parent_pre", F.col("pre")), "sib": of("sib", k), "same_sib": of("same_sib", F.lit(1)),
        "vec": of("vec", F.concat("vec", F.array("k"))), "dkey": F.concat("dkey", F.get(_leaf_keys(), k)).alias("dkey"), "path": F.get("paths", k).alias("path"), "val": F.col("x").alias("val"),
        "byte_off": of("byte_off", F.lit(None).cast("long")), "corpus_pos": (F.col("corpus_pos") + k).alias("corpus_pos"),
    }
    return each.select(*(made.get(c, F.col(c)) for c in NODE_RAW))


def _one_by_one(records: DataFrame) -> DataFrame:
    """Rows of records and of their leaves before any sort."""
    one = F.array(F.struct(F.lit("").alias("label"), F.col("val").alias("val")))
    each = records.select("doc", "vec", "kind", "path", "dkey", "byte_off", F.posexplode(F.concat(one, "leaves")).alias("k", "x"))
    leaf = F.col("k") > 0
    return each.select(
        "doc", F.when(leaf, F.concat("vec", F.array("k"))).otherwise(F.col("vec")).alias("vec"), "kind", F.when(leaf, F.concat_ws("/", "path", "x.label")).otherwise(F.col("path")).alias("path"),
        F.col("x.val").alias("val"), F.concat("dkey", F.get(_leaf_keys(), F.col("k"))).alias("dkey"), F.when(leaf, F.lit(None)).otherwise(F.col("byte_off")).cast("long").alias("byte_off"),
    )


def _leaf_keys() -> Column:
    return F.expr("array(" + ", ".join(f"X'{k:02X}'" if k else "X''" for k in range(128)) + ")")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


#: Node rows whose links are found at once in a task's memory; longer ranges are cut into such chunks.
CHUNK_ROWS = 1 << 18


#: More kinds of records than this in a chunk, by path and labels, are linked node by node.
MAX_FORMS = 1000


@dataclass(frozen=True)
class Records:
    """Linked records, stored in document order with the values of their leaves beside them in ``vals``, under ``labels``.

    ``forms`` has each record's path and labels; leaves' paths are no record's.
    """

    rows: DataFrame
    forms: frozenset[tuple[str, str]]

    @cached_property
    def paths(self) -> frozenset[str]:
        return frozenset(p for p, _ in self.forms)

    @cached_property
    def leaves(self) -> frozenset[str]:
        return frozenset(x for p, labels in self.forms for x in _form_paths(p, labels)[1:])

    def labels_at(self, path: str, slot: int, label: str) -> list[str] | None:
        """The labels of those records of a path whose leaf of this rank has this label; null if all have it."""
        known = {labels: _split(labels)[slot - 1 : slot] == [label] for p, labels in self.forms if p == path}
        return None if all(known.values()) else sorted(x for x, ok in known.items() if ok)

    def nodes(self, paths: Iterable[str] | None = None) -> DataFrame:
        """Node rows in document order; of some paths, by reading the records that hold them."""
        forms = _few_rows(self.rows.sparkSession, [{"path": p, "labels": labels, "paths": _form_paths(p, labels)} for p, labels in sorted(self.forms)], "path:string,labels:string,paths:array<string>")
        if paths is None:
            return _with_leaves(self.rows, forms)
        own, held = sorted(self.paths & set(paths)), sorted(self.leaves & set(paths))
        parts = [self.rows.where(F.col("path").isin(own)).select(*NODE_RAW)] if own or not held else []
        if held:
            up = sorted({p.rsplit("/", 1)[0] for p in held})
            parts.append(_with_leaves(self.rows.where(F.col("path").isin(up)), forms).where(F.col("path").isin(held)))
        return _union(parts)


def _split(labels: str) -> list[str]:
    return labels.split("/") if labels else []


def _form_paths(path: str, labels: str) -> list[str]:
    """A record's path and its leaves' paths."""
    return [path, *(f"{path}/{x}" for x in _split(labels))]


def finish(nodes: DataFrame, byte_off: DataFrame | None = None) -> DataFrame:
    """From (doc, vec, kind, path, val[, dkey, leaves]) to ``node_raw`` in document order."""
    return build(nodes)[0]


def build(nodes: DataFrame) -> tuple[DataFrame, Records | None]:
    """``node_raw``, and the linked records that it is made of where nodes come as records.

    Positions come from one range sort of the whole table, so a document larger than a
    task is no trouble. The task that sorts a range also finds parents, same-label ranks
    and subtree ends within chunks of bounded size, each with a note on what is open at its
    borders; the notes, a few numbers for each chunk, give what lies in other chunks. Rows
    of one vector count as one parent.

    Records are sorted and linked whole, each counting as one node and its leaves: a leaf's
    place follows from its record's. That holds where leaves stand right behind their
    record, have labels of their own there, and paths that no record has. If the notes tell
    otherwise, nodes are sorted and linked one by one.
    """
    if "byte_off" not in nodes.columns:
        nodes = nodes.withColumn("byte_off", F.lit(None).cast("long"))
    if "dkey" not in nodes.columns:
        nodes = nodes.withColumn("dkey", utf8_encode(F.col("vec")))
    if "leaves" in nodes.columns:
        nodes = nodes.withColumn("leaves", F.coalesce("leaves", F.expr(_NO_LEAVES)))
        placed, notes = _placed(nodes.withColumn("labels", F.array_join("leaves.label", "/")).withColumn("vals", F.col("leaves.val")), ("labels", "vals"))
        forms = frozenset((p, labels) for _, x in notes for p, labels in x["forms"])
        apart = not {p for p, _ in forms} & {x for form in forms for x in _form_paths(*form)[1:]}
        borders = _borders(notes) if apart and not any(x["mixed"] for _, x in notes) else None
        if borders is not None:
            records = Records(_linked(placed, borders, ("labels", "vals")), forms)
            return records.nodes(), records
        nodes = _one_by_one(nodes)
    placed, notes = _placed(nodes)
    return _linked(placed, _borders(notes)), None


def _placed(nodes: DataFrame, held: tuple[str, ...] = ()) -> tuple[DataFrame, list[tuple[int, dict]]]:
    """Rows sorted and linked within chunks, stored, and the chunks' notes."""
    order = [F.col("doc").asc(), F.col("dkey").asc()]
    placed = nodes.repartitionByRange(*order).sortWithinPartitions(*order)
    placed = placed.select("doc", "vec", "dkey", "kind", "path", "val", "byte_off", *held, F.size("vec").alias("_depth"), F.try_element_at("vec", F.lit(-1)).alias("sib"), F.xxhash64(dewey_prefix(F.col("dkey"))).alias("_up"))
    types = "doc long, vec array<int>, dkey binary, kind string, path string, val string, byte_off long, " + ("labels string, vals array<string>, " if held else "")
    links = "_depth int, sib int, _part long, _row int, _start int, _parent int, _last int, same_sib int, _first_run boolean, _note string"
    placed = stored(placed.mapInArrow(_chunks(CHUNK_ROWS), types + links), "positions")
    notes = placed.where("_note IS NOT NULL").select("_part", "_note").collect()
    return placed, sorted((r["_part"], json.loads(r["_note"])) for r in notes)


def _linked(placed: DataFrame, borders: list[dict], held: tuple[str, ...] = ()) -> DataFrame:
    """The rows of all chunks with their places in documents, stored."""
    rows = placed.join(F.broadcast(_few_rows(placed.sparkSession, borders, _BORDER)), "_part").where("doc IS NOT NULL")
    pos = lambda c: F.when(F.col(c) >= 0, F.col("_base") + F.col(c) + 1)
    goes_on = F.col("doc") == F.col("_doc")
    rows = rows.withColumn("corpus_pos", F.col("_base") + F.col("_row") + 1).withColumn("_first", F.when(goes_on, F.col("_begin")).otherwise(pos("_start")))
    place = lambda c: c - F.col("_first") + 1
    up = F.coalesce(pos("_parent"), F.when(goes_on, F.get("_line", F.col("_depth") - 2)))
    last = F.coalesce(pos("_last"), F.get("_ends", F.col("_depth") - 1), F.col("corpus_pos"))
    earlier = F.when(goes_on & F.col("_first_run"), F.coalesce(F.get("_earlier", F.col("_depth") - 1)[F.col("path")], F.lit(0))).otherwise(F.lit(0))
    linked = rows.select(
        "doc", place(F.col("corpus_pos")).alias("pre"), place(last).alias("last_pre"), F.coalesce(place(up), F.lit(0)).cast("long").alias("parent_pre"),
        "sib", (F.col("same_sib") + earlier).cast("int").alias("same_sib"), "vec", "dkey", "kind", "path", "val", "byte_off", "corpus_pos", *held,
    )
    return stored(linked, "linked")


def _links(doc: np.ndarray, depth: np.ndarray, again: np.ndarray, up: np.ndarray, path: np.ndarray) -> dict[str, np.ndarray]:
    """Of each row of a chunk, by row numbers: its document's start, parent and subtree end (-1: in another chunk), same-label rank, and whether its siblings may begin in an earlier chunk."""
    n = len(doc)
    own = np.arange(n)
    new = np.ones(n, bool)
    new[1:] = doc[1:] != doc[:-1]
    start = np.flatnonzero(new)[np.cumsum(new) - 1]
    parent, last, rank, first_run = np.full(n, -1), np.full(n, -1), np.ones(n, np.int64), np.zeros(n, bool)
    last[depth == 0] = own[depth == 0]
    for k in range(int(depth.max()) + 1):
        at = np.flatnonzero(depth == k)
        if not len(at):
            continue
        # Siblings of one parent stand together among the rows of a level.
        run = np.cumsum(np.concatenate([[True], (up[at][1:] != up[at][:-1]) | (start[at][1:] != start[at][:-1])]))
        first_run[at] = (run == 1) & (start[at] == 0)
        alike = run * (int(path.max()) + 1) + path[at]
        sort = np.argsort(alike, kind="stable")
        head = np.concatenate([[True], alike[sort][1:] != alike[sort][:-1]])
        rank[at[sort]] = np.arange(len(at)) - np.flatnonzero(head)[np.cumsum(head) - 1] + 1
        if k == 0:
            continue
        heads = at[~again[at]]
        own[at] = heads[np.searchsorted(heads, at, "right") - 1]
        below = np.flatnonzero(depth == k + 1)
        i = np.searchsorted(heads, below) - 1
        found = np.where(i >= 0, heads[np.maximum(i, 0)], -1)
        parent[below] = np.where(found >= start[below], found, -1)
        stop = np.flatnonzero(new | (depth < k) | ((depth == k) & ~again))
        j = np.searchsorted(stop, heads, "right")
        last[heads] = np.where(j < len(stop), stop[np.minimum(j, len(stop) - 1)] - 1, -1)
    return {"_start": start, "_parent": parent, "_last": last[own], "same_sib": rank, "_first_run": first_run}


def _note(doc: np.ndarray, nulls: np.ndarray, depth: np.ndarray, again: np.ndarray, up: np.ndarray, path: np.ndarray, names: list[str], links: dict[str, np.ndarray], place: np.ndarray, sib: np.ndarray) -> dict:
    """What other chunks need of this one, level by level from level 1; ``place`` is each row's place in the chunk, with leaves before it counted, and the chunk's nodes."""
    n, start, last = len(doc), links["_start"], links["_last"]
    known = lambda i: None if nulls[i] else int(doc[i])
    levels = range(1, int(depth.max()) + 1)
    tail = start == start[-1]
    leaves_first = int(np.argmax(start != 0)) if start[-1] else n  # the first row of the second document
    outside = np.flatnonzero((links["_parent"][:leaves_first] < 0) & (depth[:leaves_first] > 1))
    stops, heads, ends, runs, many, least = [], [], [], [], [], []
    for k in levels:
        stop = np.flatnonzero(depth[:leaves_first] <= k)
        stops.append(int(place[stop[0]]) if len(stop) else int(place[leaves_first]) if leaves_first < n else -1)
        own = np.flatnonzero(tail & (depth == k) & ~again)
        heads.append(int(place[own[-1]]) if len(own) else -1)
        many.append(int(place[own[-1] + 1] - place[own[-1]] - 1) if len(own) else 0)
        ends.append(bool(len(own) and last[own[-1]] < 0))
        first = outside[depth[outside] == k]
        least.append(int(sib[first].min()) if len(first) else None)
        at = np.flatnonzero(depth == k)
        if not len(at):
            runs.append(None)
            continue
        other = np.flatnonzero((up[at] != up[at[-1]]) | (start[at] != start[at[-1]]))
        mine = at[other[-1] + 1 if len(other) else 0 :]
        # Nothing goes on in the next chunk from a document that ends in this one.
        counts = np.bincount(path[mine], minlength=len(names)) * tail[at[-1]]
        runs.append([int(up[at[0]]), int(up[at[-1]]), not len(other), {names[i]: int(counts[i]) for i in np.flatnonzero(counts)}])
    return {"n": int(place[-1]), "doc": known(0), "depth": int(depth[0]), "last_doc": known(-1), "start": int(place[start[-1]]), "stops": stops, "heads": heads, "open": ends, "runs": runs, "many": many, "least": least}


def _leaf_note(labels: pa.Array, n: np.ndarray, again: np.ndarray, depth: np.ndarray, parent: np.ndarray, sib: np.ndarray, path: np.ndarray, names: list[str]) -> dict:
    """The forms of records, and whether some leaves don't stand right behind their record under labels of their own (``mixed``)."""
    coded = labels.dictionary_encode()
    known, which = coded.dictionary.to_pylist(), coded.indices.to_numpy()
    kinds = np.unique(path * len(known) + which)
    if len(kinds) > MAX_FORMS:
        return {"forms": [], "mixed": True}
    each = [_split(x) for x in known]
    held = parent >= 0
    mixed = (
        any(len(set(x)) < len(x) for x in each)
        or (np.array([len(x) for x in each])[which] != n - 1).any()
        or (again & (n > 1)).any() or (again[1:] & (n[:-1] > 1)).any() or (n[depth < 1] > 1).any()
        or (sib[held] < n[parent[held]]).any()
    )
    return {"forms": [(names[i // len(known)], known[i % len(known)]) for i in kinds.tolist()], "mixed": bool(mixed)}


def _chunks(limit: int):
    """A batch function that links sorted rows chunk by chunk; rows of one key are in one chunk."""

    def chunk(rows: pa.Table, part: int) -> Iterator[pa.RecordBatch]:
        doc = rows.column("doc")
        nulls = doc.is_null().to_numpy()
        doc, depth, up, sib = (c.fill_null(0).to_numpy() for c in (doc, rows.column("_depth"), rows.column("_up"), rows.column("sib")))
        again = np.concatenate([[False], _again(rows)])
        names = rows.column("path").combine_chunks().dictionary_encode()
        path, names = names.indices.fill_null(0).to_numpy().astype(np.int64), names.dictionary.to_pylist() or [""]
        n = _counts(rows)
        place = np.concatenate([[0], np.cumsum(n)])
        # Rows without a document come first and are a document of their own here.
        seen = np.where(nulls, np.iinfo(np.int64).min, doc)
        links = _links(seen, depth, again, up, path)
        note = _note(doc, nulls, depth, again, up, path, names, links, place, sib)
        if "labels" in rows.column_names:
            note |= _leaf_note(rows.column("labels").combine_chunks(), n, again, depth, links["_parent"], sib, path, names)
        at = lambda i, by: np.where(i >= 0, by[i], -1)
        links |= {"_start": place[links["_start"]], "_parent": at(links["_parent"], place), "_last": at(links["_last"], place[1:] - 1)}
        made = {"_part": pa.array(np.full(len(rows), part)), "_row": pa.array(place[:-1], pa.int32())}
        made |= {k: pa.array(v, pa.bool_() if v.dtype == bool else pa.int32()) for k, v in links.items()} | {"_note": pa.array([json.dumps(note)] + [None] * (len(rows) - 1), pa.string())}
        kept = rows.drop_columns(["_up"])
        yield from pa.table({**{c: kept.column(c) for c in kept.column_names}, **made}).to_batches(max_chunksize=1 << 14)

    def run(batches):
        part, held, n = TaskContext.get().partitionId() << 32, [], 0
        for batch in batches:
            held.append(batch)
            n += int(_counts(batch).sum())
            if n < limit:
                continue
            rows = pa.Table.from_batches(held)
            ends = np.cumsum(_counts(rows))
            cuts = np.flatnonzero(~_again(rows)) + 1
            done = 0
            for at in cuts[np.unique(np.searchsorted(ends[cuts - 1], np.arange(limit, n + 1, limit)).clip(max=len(cuts) - 1))].tolist() if len(cuts) else []:
                yield from chunk(rows.slice(0, at - done), part)
                part, rows, done = part + 1, rows.slice(at - done), at
            held, n = rows.to_batches(), n - int(ends[done - 1] if done else 0)
        if n:
            yield from chunk(pa.Table.from_batches(held), part)

    return run


def _counts(rows: pa.Table | pa.RecordBatch) -> np.ndarray:
    """Of each row, how many nodes it stands for: itself and its leaves."""
    return np.asarray(pc.list_value_length(rows.column("vals")), np.int64) + 1 if "vals" in rows.schema.names else np.ones(rows.num_rows, np.int64)


def _again(rows: pa.Table) -> np.ndarray:
    """Of each row but the first: whether it has the document and the key of the row before."""
    if len(rows) < 2:
        return np.zeros(0, bool)
    doc, key = (rows.column(c).combine_chunks() for c in ("doc", "dkey"))
    same = pc.or_kleene(pc.equal(doc[1:], doc[:-1]), pc.and_(doc[1:].is_null(), doc[:-1].is_null()))
    return pc.fill_null(pc.and_(same, pc.equal(key[1:], key[:-1])), False).to_numpy(zero_copy_only=False)


def _few_rows(spark: SparkSession, rows: list[dict], fields: str) -> DataFrame:
    """Rows known to the driver as a table, from one literal: no Python worker has to start for them."""
    return spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{fields}>>")))


_BORDER = "_part:bigint,_base:bigint,_doc:bigint,_begin:bigint,_line:array<bigint>,_ends:array<bigint>,_earlier:array<map<string,bigint>>"


def _borders(notes: list[tuple[int, dict]]) -> list[dict] | None:
    """What each chunk needs of the others, one row each; null if a child stands among the leaves of a record in an earlier chunk.

    A row holds the rows before the chunk; of the document that goes on there its first
    position, the positions of the ancestors of the chunk's first row, and the children of
    each label that they have before it; and the ends of the subtrees that the chunk leaves open.
    """
    rows: list[dict] = []
    base, begin, doc = 0, 0, None
    line: dict[int, int] = {}  # the last node of each level in the document
    many: dict[int, int] = {}  # and its leaves
    waiting: list[tuple[dict, int]] = []  # open subtrees: the row that waits for an end, and the level
    runs: dict[int, tuple[int, dict[str, int]]] = {}  # the last siblings of each level: their parent, and how many of each label
    for part, x in notes:
        goes_on = bool(rows) and doc is not None and x["doc"] == doc
        row = {"_part": part, "_base": base, "_doc": doc if goes_on else None, "_begin": begin if goes_on else None, "_line": [line.get(k) for k in range(1, x["depth"])] if goes_on else None, "_ends": [None] * len(x["open"]), "_earlier": None}
        still = []
        for other, k in waiting:
            stop = 0 if not goes_on else x["stops"][min(k, len(x["stops"])) - 1] if x["stops"] else -1
            if stop < 0:
                still.append((other, k))
            else:
                other["_ends"][k - 1] = base + stop
        waiting = still
        if not goes_on:
            runs = {}
        else:
            row["_earlier"] = [runs[k][1] if r and k in runs and runs[k][0] == r[0] else {} for k, r in enumerate(x["runs"], 1)]
        whole = x["start"] == 0  # one document only
        if goes_on and any(s is not None and s <= many.get(k - 1, 0) for k, s in enumerate(x["least"], 1)):
            return None
        if not (goes_on and whole):
            line, many, runs, begin = {}, {}, {}, base + x["start"] + 1
        line |= {k: base + at + 1 for k, at in enumerate(x["heads"], 1) if at >= 0}
        many |= {k: x["many"][k - 1] for k, at in enumerate(x["heads"], 1) if at >= 0}
        waiting += [(row, k) for k, is_open in enumerate(x["open"], 1) if is_open]
        for k, r in enumerate(x["runs"], 1):
            if r:
                first, up, only, counts = r
                before = runs[k][1] if goes_on and whole and only and k in runs and runs[k][0] == up else {}
                runs[k] = (up, {p: counts.get(p, 0) + before.get(p, 0) for p in counts | before})
        rows.append(row)
        base, doc = base + x["n"], x["last_doc"]
    for other, k in waiting:
        other["_ends"][k - 1] = base
    return rows


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def stage_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conversations as plays: play, act, scene (each with a title), speech (speaker, lines)."""
    turns = _read(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    turns = turns.select(F.expr("conv_id div 25").alias("p"), F.expr("conv_id div 5 % 5 + 1").alias("a"), F.expr("conv_id % 5 + 1").alias("s"), (F.col("turn") + 1).alias("t"), "role", F.coalesce("text", F.lit("")).alias("text"))
    plays, acts, scenes = (turns.select(*c).distinct() for c in (["p"], ["p", "a"], ["p", "a", "s"]))
    a, s, t = F.col("a") + 1, F.col("s") + 1, F.col("t") + 1
    lines = turns.select("p", "a", "s", "t", F.posexplode(F.split("text", "\n")).alias("i", "line"))
    top = "/play"
    return _union([
        _rows(plays, "p", [1], top), _rows(plays, "p", [1, 1], f"{top}/title", F.concat(F.lit("play "), F.col("p"))),
        _rows(acts, "p", [1, a], f"{top}/act"), _rows(acts, "p", [1, a, 1], f"{top}/act/title", F.concat(F.lit("act "), F.col("a"))),
        _rows(scenes, "p", [1, a, s], f"{top}/act/scene"), _rows(scenes, "p", [1, a, s, 1], f"{top}/act/scene/title", F.concat(F.lit("scene "), F.col("s"))),
        _rows(turns, "p", [1, a, s, t], f"{top}/act/scene/speech"), _rows(turns, "p", [1, a, s, t, 1], f"{top}/act/scene/speech/speaker", F.col("role")),
        _rows(lines, "p", [1, a, s, t, F.col("i") + 2], f"{top}/act/scene/speech/line", F.col("line")),
    ])


def _money(c: str) -> Column:
    return F.col(c).cast("decimal(18,2)").cast("string")


def trade_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region, nation, customer, order, item; fields before repeated children."""
    region = _read(spark, sf_dir, "region")
    lineitem = _read(spark, sf_dir, "lineitem")
    rest = [c for c in lineitem.columns if c not in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")]
    items, orders, customer, nation = together(spark, [
        lambda: with_ranks(lineitem, ["l_orderkey"], [F.col(c).asc() for c in ("l_linenumber", "l_partkey", "l_suppkey", *rest)], "i"),
        lambda: with_ranks(_read(spark, sf_dir, "orders"), ["o_custkey"], [F.col("o_orderdate").asc(), F.col("o_orderkey").asc()], "o"),
        lambda: with_ranks(_read(spark, sf_dir, "customer"), ["c_nationkey"], [F.col("c_custkey").asc()], "c"),
        lambda: with_ranks(_read(spark, sf_dir, "nation"), ["n_regionkey"], [F.col("n_nationkey").asc()], "n"),
    ])
    n = nation.select("n_nationkey", F.col("n_regionkey").alias("doc"), "n_name", (F.col("n") + 1).alias("vn")).withColumn("dkey", _key("vn", _key("1")))
    c = customer.join(F.broadcast(n.drop("n_name")), F.col("c_nationkey") == F.col("n_nationkey")).withColumn("vc", F.col("c") + 1).withColumn("dkey", _key("vc", F.col("dkey")))
    o = orders.join(c.select("doc", "vn", "vc", "c_custkey", "dkey"), F.col("o_custkey") == F.col("c_custkey")).withColumn("vo", F.col("o") + 3).withColumn("dkey", _key("vo", F.col("dkey")))
    i = items.join(o.select("doc", "vn", "vc", "vo", "o_orderkey", "dkey"), F.col("l_orderkey") == F.col("o_orderkey")).withColumn("vi", F.col("i") + 4).withColumn("dkey", _key("vi", F.col("dkey")))
    r0, n0, c0, o0, i0 = "/region", "/region/nation", "/region/nation/customer", "/region/nation/customer/order", "/region/nation/customer/order/item"
    vn, vc, vo, vi = F.col("vn"), F.col("vc"), F.col("vo"), F.col("vi")
    region = region.withColumn("doc", F.col("r_regionkey")).withColumn("dkey", _key("1"))
    return _union([
        _records(region, "doc", [1], r0, [("name", F.col("r_name"))]),
        _records(n, "doc", [1, vn], n0, [("name", F.col("n_name"))]),
        _records(c, "doc", [1, vn, vc], c0, [("name", F.col("c_name")), ("balance", _money("c_acctbal")), ("segment", F.col("c_mktsegment"))]),
        _records(o, "doc", [1, vn, vc, vo], o0, [("status", F.col("o_orderstatus")), ("date", F.date_format("o_orderdate", "yyyy-MM-dd")), ("total", _money("o_totalprice")), ("priority", F.col("o_orderpriority"))]),
        _records(i, "doc", [1, vn, vc, vo, vi], i0, [("part", F.col("l_partkey")), ("supplier", F.col("l_suppkey")), ("qty", F.col("l_quantity").cast("int")), ("price", _money("l_extendedprice")), ("shipdate", F.date_format("l_shipdate", "yyyy-MM-dd"))]),
    ])


def corpus_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents by source: source, document (attributes id, lang, quality, toxic), lines."""
    docs = _read(spark, sf_dir, "documents").select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "lang", "source")
    labels = _read(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), "quality", "toxic")
    docs = docs.join(labels, F.col("doc_id") == F.col("id"), "left").drop("id")
    docs = docs.withColumn("doc", F.regexp_extract("source", r"(\d+)$", 1).cast("long"))
    docs = with_ranks(docs, ["doc"], [F.col("doc_id").asc()], "d")
    d = F.col("d")
    lines = docs.select("doc", "d", F.posexplode(F.split("text", "\n")).alias("i", "line"))
    top = docs.select("doc").distinct()
    # Attributes stand before all children: their last component follows the element's own, below the first line's.
    attrs = [("id", F.col("doc_id")), ("lang", F.col("lang")), ("quality", F.col("quality")), ("toxic", F.col("toxic"))]
    return _union([
        _rows(top, "doc", [1], "/source"), _rows(docs, "doc", [1, d], "/source/document"),
        *[_rows(docs.where(v.isNotNull()), "doc", [1, d, k + 1], f"/source/document/@{x}", v, "attr") for k, (x, v) in enumerate(attrs)],
        _rows(lines, "doc", [1, d, F.col("i") + 5], "/source/document/line", F.col("line")),
    ])


def log_nodes(events: DataFrame) -> DataFrame:
    """events as one log: users, days, events in order of time; also the batch form of the streaming ingest."""
    e = events.select("event_id", "user_id", F.date_format("ts", "yyyy-MM-dd").alias("day"), "ts", "event_type", "value", F.get_json_object("props", "$.k").alias("k"))
    users = with_ranks(e.select(F.lit(0).alias("doc"), "user_id").distinct(), ["doc"], [F.col("user_id").asc()], "u")
    days = with_ranks(e.select("user_id", "day").distinct(), ["user_id"], [F.col("day").asc()], "d").join(users, "user_id")
    e = with_ranks(e, ["user_id", "day"], [F.col("ts").asc(), F.col("event_id").asc()], "e").join(days, ["user_id", "day"])
    u, d, n = F.col("u"), F.col("d"), F.col("e")
    return _union([
        _rows(users.select("doc").distinct(), "doc", [1], "/log"), _rows(users, "doc", [1, u], "/log/user"), _rows(days, "doc", [1, u, d], "/log/user/day"),
        _rows(e, "doc", [1, u, d, n], "/log/user/day/event"), _rows(e, "doc", [1, u, d, n, 1], "/log/user/day/event/type", F.col("event_type")),
        _rows(e, "doc", [1, u, d, n, 2], "/log/user/day/event/value", F.col("value").cast("decimal(18,4)")), _rows(e, "doc", [1, u, d, n, 3], "/log/user/day/event/k", F.col("k")),
    ])


def vec_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """embeddings: an array is an ordered sibling list."""
    e = _read(spark, sf_dir, "embeddings")
    dims = e.select("vec_id", F.posexplode("embedding").alias("i", "x"))
    return _union([_rows(e, "vec_id", [1], "/vector"), _rows(e, "vec_id", [1, 1], "/vector/@label", F.col("label"), "attr"), _rows(dims, "vec_id", [1, F.col("i") + 2], "/vector/dim", F.col("x").cast("decimal(18,6)"))])


def wide_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """embeddings as sheets of eight rows with forty named fields each: records wider than any tree above."""
    e = with_ranks(_read(spark, sf_dir, "embeddings").withColumn("doc", F.expr("vec_id div 8")), ["doc"], [F.col("vec_id").asc()], "r")
    fields = [_rows(e, "doc", [1, F.col("r"), k], f"/sheet/row/f{k}", F.col("vec_id") * 100 + k) for k in range(1, 41)]
    return _union([_rows(e.select("doc").distinct(), "doc", [1], "/sheet"), _rows(e, "doc", [1, F.col("r")], "/sheet/row"), *fields])


def web_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ordtree.sources.markup import parse_markup

    return parse_markup(_read(spark, sf_dir, "pages"), "page_id", "html")


TREES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "stage": stage_nodes,
    "trade": trade_nodes,
    "corpus": corpus_nodes,
    "log": lambda spark, sf_dir: log_nodes(_read(spark, sf_dir, "events")),
    "vec": vec_nodes,
    "wide": wide_nodes,
    "web": web_nodes,
}

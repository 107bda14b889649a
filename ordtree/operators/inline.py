"""Schema-aware shredding: a relation for each repeating element, with at-most-once children as columns."""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordtree.functions import codecs
from ordtree.operators.encode import node_id
from ordtree.operators.storage import together
from ordtree.store import TreeStore


class SchemaError(ValueError):
    """The document type can't be read or doesn't fit."""


@dataclass
class TreeSchema:
    """Node types by path, attributes (`@name`) and text rows (`text()`) included.

    ``inlined`` are paths that are columns of their parent's relation: leaves that occur at
    most once, always at the same place, with nothing before them that has a relation of
    its own. The parent's place and the slot then tell theirs under every encoding.
    """

    elements: dict[str, list[tuple[str, bool]]]  # path -> (child label, repeats or moves)
    keep: frozenset[str] = frozenset()  # paths kept as relations of their own though they needn't be
    slots: dict[str, int] = field(default_factory=dict)  # sibling rank of a path, where it isn't its place in the list

    def slot(self, path: str, label: str) -> int:
        """The sibling rank of an inlined child."""
        known = self.slots.get(f"{path}/{label}")
        return known if known is not None else [c for c, _ in self.elements[path]].index(label) + 1

    @cached_property
    def inlined(self) -> list[str]:
        """Paths that are columns, see above."""
        out = []
        for path, children in self.elements.items():
            for label, repeats in sorted(children, key=lambda c: self.slot(path, c[0])):
                own = f"{path}/{label}"
                if repeats or self.elements.get(own) or own in self.keep:
                    break
                out.append(own)
        return sorted(out)

    @cached_property
    def relations(self) -> list[str]:
        inlined = set(self.inlined)
        return sorted({p for p in self.elements if p not in inlined}, key=lambda p: (p.count("/"), p))

    def columns(self, path: str) -> list[str]:
        """Labels of the inlined children of a relation, in schema order."""
        inlined = set(self.inlined)
        return [c for c, _ in self.elements[path] if f"{path}/{c}" in inlined]

    def column(self, path: str, label: str) -> str:
        """The name of an inlined child's column; numbered, as labels may differ in signs only."""
        return f"c{self.columns(path).index(label)}_" + re.sub(r"\W", "_", label)

    @property
    def is_recursive(self) -> bool:
        """Whether a label can occur below itself; then the number of levels isn't known from the schema."""
        return any(len(set(x)) < len(x) for x in (p.strip("/").split("/") for p in self.elements))

    def reachable(self, path: str, axis: str) -> list[str]:
        """Relations a step along ``axis`` from ``path`` can reach (inlined children by their parent's); none others are read."""
        up = path.rsplit("/", 1)[0]
        if axis in ("child", "attribute", "descendant", "descendant-or-self"):
            found = [p for p in self.relations if p.startswith(path + "/") or p == path]
            return [p for p in found if p.count("/") <= path.count("/") + 1] if axis in ("child", "attribute") else found
        if axis in ("following-sibling", "preceding-sibling", "parent"):
            return [p for p in self.relations if p.rsplit("/", 1)[0] == up or p == up]
        if axis in ("ancestor", "ancestor-or-self"):
            return [p for p in self.relations if (path + "/").startswith(p + "/")]
        return self.relations


def infer_schema(store: TreeStore, keep=frozenset()) -> TreeSchema:
    """Children, slots and occurrence bounds of each path, from the path dictionary alone: no row is read.

    A child repeats if some parent has two, and moves if its sibling rank differs between
    parents. Children are ordered by their least sibling rank.
    """
    out: dict[str, list] = {p.path: [] for p in store.paths}
    for p in sorted(store.paths, key=lambda p: (p.min_sib, p.path)):
        up, label = split_path(p.path)
        if up:
            out[up].append((label, p.max_same > 1 or p.max_sib > p.min_sib))
    return TreeSchema(out, frozenset(keep), {p.path: p.min_sib for p in store.paths})


def fitted(schema: TreeSchema, store: TreeStore) -> TreeSchema:
    """A declared schema as this tree follows it: what the tree repeats or moves stays a relation, undeclared paths too."""
    own = infer_schema(store)
    declared = set(schema.inlined)
    return TreeSchema(own.elements, frozenset(schema.keep | {p for p in own.inlined if p not in declared}), own.slots)


def split_path(path: str) -> tuple[str, str]:
    return tuple(path.rsplit("/", 1))


_DECL = re.compile(r"<!ELEMENT\s+([\w\-]+)\s+(.*?)>", re.S)


def parse_dtd(text: str, root: str, max_depth: int | None = None) -> TreeSchema:
    """A schema from `<!ELEMENT name (a, b?, c*)>` declarations, of any depth.

    A recursive type has no deepest level: ``max_depth`` says how far to unfold it, and is
    needed then. ``fitted`` adds whatever a tree has below that.
    """
    kinds: dict[str, list[tuple[str, bool]]] = {}
    for name, model in _DECL.findall(text):
        model = model.strip()
        if model in ("EMPTY", "ANY") or "#PCDATA" in model and "|" not in model:
            kinds[name] = []
            continue
        outer = bool(re.search(r"\)[*+]$", model))
        found: dict[str, bool] = {}
        for label, mark in re.findall(r"([\w\-]+)([?*+]?)", re.sub(r"#PCDATA", "", model)):
            found[label] = found.get(label) is not None or mark in "*+" and mark != "" or outer
        kinds[name] = list(found.items())
    if root not in kinds:
        raise SchemaError(f"no declaration of {root!r}")
    out: dict[str, list[tuple[str, bool]]] = {}
    todo = [(f"/{root}", root)]
    while todo:
        path, label = todo.pop()
        out[path] = kinds.get(label, [])
        if max_depth is None and any(c in path.split("/") for c, _ in out[path]):
            raise SchemaError(f"{label!r} is recursive: say how many levels to unfold")
        if max_depth is None or path.count("/") < max_depth:
            todo += [(f"{path}/{c}", c) for c, _ in out[path]]
    return TreeSchema(out)


def relation_name(path: str) -> str:
    return "t_" + re.sub(r"\W", "_", path.strip("/")) + f"_{zlib.crc32(path.encode()):08x}"


def _with_children(store: TreeStore, schema: TreeSchema, path: str) -> DataFrame:
    """The nodes of a path, in document order, with their inlined children as columns; put together once, for every encoding."""
    columns = schema.columns(path)
    if not columns:
        return store.nodes_of([path])
    own = [f"{path}/{c}" for c in columns]
    if store.records is not None and path in store.records.paths and store.records.leaves.issuperset(own):
        # Leaves stand beside their record: an inlined one always at its slot, if at all.
        picked = []
        for c in columns:
            slot = schema.slot(path, c)
            value, labels = F.get("vals", F.lit(slot - 1)), store.records.labels_at(path, slot, c)
            picked.append((value if labels is None else F.when(F.col("labels").isin(labels), value)).alias(schema.column(path, c)))
        return store.records.rows.where(F.col("path") == path).select("*", *picked)
    rows, kids = store.nodes_of([path]), store.nodes_of(own).groupBy("doc", F.col("parent_pre").alias("pre"))
    pick = kids.agg(*(F.max(F.when(F.col("path") == f"{path}/{c}", F.col("val"))).alias(schema.column(path, c)) for c in columns))
    named = zlib.crc32("/".join(columns).encode())
    return store.make(f"inline-rows-{relation_name(path)}-{named:08x}", rows.select("doc", "pre", "parent_pre", "last_pre", "sib", "dkey", "val", "same_sib").join(pick, ["doc", "pre"], "left").repartitionByRange("doc", "pre").sortWithinPartitions("doc", "pre"))


def shred_inline(store: TreeStore, schema: TreeSchema, encoding: str | None) -> dict[str, DataFrame]:
    """A relation for each path of ``schema.relations``; order columns by ``encoding``, none if it is null.

    Inlined children, attributes among them, carry no order column: their parent's place
    and the slot tell theirs.
    """
    def relation(path: str) -> DataFrame:
        columns = schema.columns(path)
        name = f"inline-{encoding}-{relation_name(path)}-{len(columns)}"
        if name not in store.made:
            rows = _with_children(store, schema, path)
            keys = {
                "global": [F.col("pre").alias("pos"), F.col("parent_pre").alias("parent_pos"), F.col("last_pre").alias("end_pos")],
                "dewey": ["dkey"],
                "local": [node_id(F.col("pre")).alias("nid"), node_id(F.col("parent_pre")).alias("parent_nid"), "sib"],
                None: [node_id(F.col("pre")).alias("nid"), node_id(F.col("parent_pre")).alias("parent_nid")],
            }[encoding]
            base = rows.select("doc", *keys, "val", "same_sib", *(schema.column(path, c) for c in columns))
            store.make(name, base)
        return store.made[name]

    return dict(zip(schema.relations, together(store.spark, [lambda p=p: relation(p) for p in schema.relations]), strict=True))


def child_key(parent: Column, number: int) -> Column:
    return F.concat(parent, codecs.utf8_encode(F.array(F.lit(number))))

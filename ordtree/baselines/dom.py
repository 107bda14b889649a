"""In-memory documents: a tree walker in plain Python, and the JVM's document processor behind ``xpath``.

The walker shares no code with the translator; tests use it as an independent reference.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordtree.operators.storage import stored
from ordtree.operators.tagging import markup_of
from ordtree.plans.paths import REVERSE, Exists, Logic, Order, Path, Position, Step, Test, Union, parse_path


@dataclass(eq=False)
class Node:
    vec: tuple[int, ...]
    kind: str
    label: str
    val: str
    parent: Node | None = None
    children: list[Node] = field(default_factory=list)

    def below(self):
        for c in self.children:
            yield c
            yield from c.below()


class Document:
    def __init__(self, rows):
        """``rows``: (vec, kind, label, val) of one document."""
        self.nodes = [Node(tuple(v), k, n, x) for v, k, n, x in sorted(rows, key=lambda r: tuple(r[0]))]
        by_vec = {n.vec: n for n in self.nodes}
        self.roots = []
        for n in self.nodes:
            n.parent = by_vec.get(n.vec[:-1]) if len(n.vec) > 1 else None
            (n.parent.children if n.parent else self.roots).append(n)
        self.place = {id(n): i for i, n in enumerate(self.nodes)}

    def axis(self, n: Node | None, axis: str) -> list[Node]:
        """Nodes along an axis, nearest first on reverse axes; attributes only where they are asked for."""
        if n is None:
            kids = [r for r in self.roots]
            return kids if axis == "child" else [x for r in kids for x in (r, *r.below())] if axis.startswith("descendant") else []
        siblings = n.parent.children if n.parent else self.roots
        plain = [s for s in siblings if s.kind != "attr"]
        ups = []
        up = n.parent
        while up:
            ups.append(up)
            up = up.parent
        inside = {id(x) for x in n.below()}
        at = self.place[id(n)]
        return {
            "child": lambda: [c for c in n.children if c.kind != "attr"],
            "attribute": lambda: [c for c in n.children if c.kind == "attr"],
            "descendant": lambda: [x for x in n.below() if x.kind != "attr"],
            "descendant-or-self": lambda: [n, *(x for x in n.below() if x.kind != "attr")],
            "self": lambda: [n],
            "parent": lambda: ups[:1],
            "ancestor": lambda: ups,
            "ancestor-or-self": lambda: [n, *ups],
            "following-sibling": lambda: [s for s in plain if self.place[id(s)] > at],
            "preceding-sibling": lambda: [s for s in plain if self.place[id(s)] < at][::-1],
            "following": lambda: [x for x in self.nodes[at + 1 :] if id(x) not in inside and x.kind != "attr"],
            "preceding": lambda: [x for x in self.nodes[:at][::-1] if x not in ups and x.kind != "attr"],
        }[axis]()

    @staticmethod
    def passes(test: Test, n: Node) -> bool:
        return {"node": n.kind in ("elem", "text"), "text": n.kind == "text", "attr": n.kind == "attr" and test.name in ("*", n.label.lstrip("@")), "elem": n.kind == "elem" and test.name in ("*", n.label)}[test.kind]

    def _filtered(self, found: list[Node], predicates) -> list[Node]:
        for p in predicates:
            if isinstance(p, Position):
                n = len(found)
                lo, hi = (n + 1 + p.lo, n + 1 + p.hi) if p.lo < 0 else (p.lo, p.hi if p.hi is not None else n)
                found = found[max(lo, 1) - 1 : hi]
            else:
                found = [x for x in found if self.holds(x, p)]
        return found

    def holds(self, n: Node, p) -> bool:
        if isinstance(p, Logic):
            parts = [self.holds(n, q) for q in p.parts]
            return all(parts) if p.op == "and" else any(parts) if p.op == "or" else not parts[0]
        assert isinstance(p, Exists)
        found = self.path(p.path, [None] if p.path.absolute else [n])
        return any(not p.op or (x.val == p.value if p.op == "=" else p.value in x.val) for x in found)

    def step(self, ctx: list, s: Step) -> list[Node]:
        out: dict[int, Node] = {}
        for n in ctx:
            if s.abbreviated:  # positions count among the children of one parent
                bases = [n, *([x for x in n.below() if x.kind != "attr"] if n else [None])] if n else [None, *self.nodes]
                for b in dict.fromkeys(bases):
                    own = [x for x in (self.axis(b, "child") if b else self.axis(None, "child")) if self.passes(s.test, x)]
                    out.update((id(x), x) for x in self._filtered(own, s.predicates))
                continue
            own = [x for x in self.axis(n, s.axis) if self.passes(s.test, x)]
            assert s.axis in REVERSE or own == sorted(own, key=lambda x: self.place[id(x)])
            out.update((id(x), x) for x in self._filtered(own, s.predicates))
        return sorted(out.values(), key=lambda x: self.place[id(x)])

    def path(self, p: Path, ctx: list) -> list[Node]:
        for s in p.steps:
            ctx = self.step(ctx, s)
        return ctx

    def select(self, e) -> list[Node]:
        e = parse_path(e) if isinstance(e, str) else e
        if isinstance(e, Path):
            return self.path(e, [None])
        if isinstance(e, Union):
            found = {id(x): x for part in e.parts for x in self.select(part)}
            return sorted(found.values(), key=lambda x: self.place[id(x)])
        assert isinstance(e, Order)
        left, right = self.select(e.left), self.select(e.right)
        axis = "following" if e.op == "BEFORE" else "preceding"
        mine = {id(r) for r in right}
        return [x for x in left if any(id(y) in mine for y in self.axis(x, axis))]


def xpath_values(raw: DataFrame, xpath: str) -> DataFrame:
    """(doc, found) by the JVM's document processor: each document is put together as markup, parsed and searched.

    Nodes carry their vector as attribute `v`, so ``xpath`` should end in `/@v`.
    """
    return markup_of(raw, with_vectors=True).select("doc", F.explode(F.xpath("markup", F.lit(xpath))).alias("vec"))


#: The nine queries in the processor's own language, over markup whose nodes carry their vector; BEFORE is a preceding axis there.
XPATHS = {
    "q1": "/play/@v",
    "q2": "/play/act//speech/@v",
    "q3": "/play/act/scene/speech/@v",
    "q4": "/play/act/scene/speech[2]/@v",
    "q5": "/play/act/scene/*[2]/@v",
    "q6": "/play/act/scene/speech[position() <= 3]/@v",
    "q7": "/play/act[2]/following::speech/@v",
    "q8": "/play/act/scene/speech/speaker/following-sibling::line/@v",
    "q9": "/play/act[2]/preceding::speech/@v",
}


def parse_and_evaluate(raw: DataFrame, xpath: str) -> dict[str, float]:
    """Seconds to parse all documents, and to parse and search them; their difference is the search."""
    markup = stored(markup_of(raw, with_vectors=True), "markup")
    began = time.perf_counter()
    markup.select(F.sum(F.size(F.xpath("markup", F.lit("/nothing"))))).collect()
    parse = time.perf_counter() - began
    began = time.perf_counter()
    markup.select(F.sum(F.size(F.xpath("markup", F.lit(xpath))))).collect()
    both = time.perf_counter() - began
    return {"parse": parse, "evaluate": max(both - parse, 0.0)}

"""Paths to plans: steps over node views, with rewrites chosen before Catalyst sees anything.

A context knows which paths its nodes can have, and whether it holds all nodes of these
paths. While it does, unordered steps are only a narrowing of the path set (one filter
on the dictionary key that reaches the Parquet scan); joins begin at the first step
that needs them.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ordtree.operators import closure, structural
from ordtree.operators.ranking import with_positions, with_ranks
from ordtree.plans.paths import REVERSE, Exists, Logic, Order, Path, PathError, Position, Step, Test, Union, parse_path
from ordtree.plans.views import InlineView, View
from ordtree.store import PathRow


class UnsupportedMode(ValueError):
    """A result mode that isn't defined (such as an unordered rebuild)."""


@dataclass(frozen=True)
class Options:
    """Rewrites and strategies; the defaults are what the planner would choose."""

    fold: bool = True  # unordered steps from a complete context are path filters
    set_form: bool = True  # order axes by aggregates, not pairs
    position: str = "auto"  # auto, rank, index, count
    contain: str = "auto"  # auto, theta, doc, sweep, two_level, stack, prefix, dyadic
    #: Local order: fixed (joins known from the paths), unroll (level by level), recursive or double (closures of the
    #: parent links); auto is fixed, and recursive where the schema leaves the number of levels open.
    closure: str = "auto"
    task_rows: int = 5_000_000  # nodes of one document that one task may sweep
    ctx_sort: bool | None = None  # force or leave out the context's sort key in a rebuild


@dataclass(frozen=True)
class Ctx:
    """A node set. ``df`` is null while it is all nodes of ``keys``; ``text`` stands for folded text values."""

    keys: frozenset[int]
    df: DataFrame | None = None
    text: bool = False
    cid: bool = field(default=False)


class Translator:
    def __init__(self, view: View, options: Options | None = None):
        self.view, self.options = view, options or Options()

    # Static side: paths a step can reach.

    def _test(self, test: Test, p: PathRow) -> bool:
        if test.kind == "node":
            return p.kind in ("elem", "text")
        if test.kind == "text":
            return p.kind == "text"
        if test.kind == "attr":
            return p.kind == "attr" and test.name in ("*", p.labels[-1][1:])
        return p.kind == "elem" and test.name in ("*", p.labels[-1])

    def reach(self, keys: frozenset[int] | None, axis: str, test: Test) -> frozenset[int]:
        """Paths that ``axis`` can lead to from nodes of ``keys`` (null: from above the root)."""
        by_key, found = self.view.by_key, set()
        at = None if keys is None else {by_key[k].path for k in keys}
        parents = None if at is None else {p.rsplit("/", 1)[0] for p in at}
        for p in self.view.paths:
            if not self._test(test, p):
                continue
            up = p.path.rsplit("/", 1)[0] if p.kind != "text" else p.path[: -len("/text()")]
            inside = lambda roots, p=p: any(p.path.startswith(r + "/") for r in roots)
            ok = {
                "child": lambda: p.depth == 1 if at is None else up in at and p.kind != "attr",
                "attribute": lambda: at is not None and up in at,
                "descendant": lambda: p.kind != "attr" and (at is None or inside(at)),
                "descendant-or-self": lambda: p.kind != "attr" and (at is None or inside(at)) or at is not None and p.path in at,
                "self": lambda: at is not None and p.path in at,
                "parent": lambda: at is not None and p.path in parents,
                "ancestor": lambda: at is not None and any(x.startswith(p.path + "/") for x in at),
                "ancestor-or-self": lambda: at is not None and (p.path in at or any(x.startswith(p.path + "/") for x in at)),
                "following-sibling": lambda: at is not None and p.kind != "attr" and up in parents,
                "preceding-sibling": lambda: at is not None and p.kind != "attr" and up in parents,
                "following": lambda: at is not None and p.kind != "attr",
                "preceding": lambda: at is not None and p.kind != "attr",
            }[axis]()
            if ok:
                found.add(p.key)
        return frozenset(found)

    def nests(self, keys: frozenset[int]) -> bool:
        """Whether nodes of these paths can lie inside one another."""
        paths = [self.view.by_key[k].path for k in keys]
        return any(b.startswith(a + "/") for a in paths for b in paths if a != b)

    def frame(self, ctx: Ctx) -> DataFrame:
        return self.view.nodes(ctx.keys) if ctx.df is None else ctx.df

    # Paths.

    def select(self, expression) -> Ctx:
        e = parse_path(expression) if isinstance(expression, str) else expression
        if isinstance(e, Union):
            parts = [self.select(p) for p in e.parts]
            keys = frozenset().union(*(p.keys for p in parts))
            if all(p.df is None for p in parts):
                return Ctx(keys)
            return Ctx(keys, reduce(DataFrame.unionByName, [self.frame(p) for p in parts]).dropDuplicates(["doc", "id"]))
        if isinstance(e, Order):
            return self._order(e)
        if not e.absolute:
            raise PathError("a path on its own begins with / or //")
        return self.steps(None, e.steps)

    def steps(self, ctx: Ctx | None, steps: tuple[Step, ...]) -> Ctx:
        for step in steps:
            ctx = self.step(ctx, step)
        return ctx

    def step(self, ctx: Ctx | None, step: Step) -> Ctx:
        if step.test.kind == "text" and step.axis == "child" and ctx is not None:
            return self._texts(ctx, step)
        keys = self.reach(None if ctx is None else ctx.keys, step.axis, step.test)
        whole = ctx is None or ctx.df is None and self.options.fold
        simple = step.axis in ("child", "descendant", "descendant-or-self", "attribute", "self")
        per_context = any(isinstance(p, Position) for p in step.predicates) and not (step.axis == "child" or step.axis == "attribute" or step.abbreviated or ctx is None)
        if per_context:
            return self._per_context(ctx, step, keys)
        out = Ctx(keys) if simple and whole else Ctx(keys, self._axis(ctx, step.axis, keys))
        for at, p in enumerate(step.predicates):
            out = self._predicate(out, step, p, at == 0)
        return out

    def _texts(self, ctx: Ctx, step: Step) -> Ctx:
        """Text rows below the context, or the folded value of an element, which keeps its element's identity."""
        keys = self.reach(ctx.keys, "child", step.test)
        df = self.frame(ctx).where("val <> ''")
        if keys:
            df = df.unionByName(self._axis(Ctx(ctx.keys, self.frame(ctx)), "child", keys))
        return Ctx(ctx.keys | keys, df, text=True)

    def _axis(self, ctx: Ctx, axis: str, keys: frozenset[int]) -> DataFrame:
        v, s = self.view, structural
        nodes, own = v.nodes(keys), self.frame(ctx)
        if axis in ("child", "attribute"):
            return s.child(nodes, own)
        if axis == "parent":
            return s.parent(nodes, own)
        if axis == "self":
            return own.where(F.col("path_key").isin(sorted(keys))) if keys else own.where(F.lit(False))
        if axis in ("following-sibling", "preceding-sibling"):
            if not self.options.set_form:
                return s.pairs(nodes, own, axis).drop("cid").dropDuplicates(["doc", "id"])
            return (s.following_sibling if axis == "following-sibling" else s.preceding_sibling)(nodes, own)
        if not v.interval:
            return self._local_axis(own, ctx.keys, axis, keys)
        if not self.options.set_form:
            return s.pairs(nodes, own, axis).drop("cid").dropDuplicates(["doc", "id"])
        if axis == "following":
            return s.following(nodes, own)
        if axis == "preceding":
            return s.preceding(nodes, own)
        or_self = axis.endswith("or-self")
        if v.encoding == "dewey":
            if axis.startswith("descendant"):
                return s.dewey_descendant(nodes, own, sorted({v.by_key[k].depth for k in ctx.keys}), or_self)
            return s.dewey_ancestor(nodes, own, or_self)
        sweep = s.descendant if axis.startswith("descendant") else s.ancestor
        return sweep(nodes, own, or_self, s.WIDTH if self.giant else None)

    @property
    def giant(self) -> bool:
        """Whether some document is more than one task should sweep."""
        return self.view.store.largest_document > self.options.task_rows

    # Local order: no position beyond the siblings', so global axes walk the tree, or put vectors together first.

    @property
    def closure(self) -> str:
        if self.options.closure != "auto":
            return self.options.closure
        return "recursive" if self.view.recursive else "fixed"

    def _closed(self, df: DataFrame, keys: frozenset[int], direction: str) -> DataFrame:
        """(doc, id) of the nodes of ``df`` and all their ancestors (up) or descendants (down), by a closure of the parent links that can lie on the way."""
        walk = closure.ancestors_of if direction == "up" else closure.descendants_of
        way = keys | (self.reach(keys, "ancestor", Test("elem")) if direction == "up" else self.subtree_keys(keys))
        return walk(self.view.nodes(way).select("doc", "id", "parent", "sib"), df, self.closure, self.view.store.max_depth).select("doc", "id").distinct()

    def _up(self, df: DataFrame, keys: frozenset[int], or_self: bool = True) -> tuple[DataFrame, frozenset[int]]:
        """The ancestors of ``df``, each once, with the nodes themselves on request, and their paths."""
        above = self.reach(keys, "ancestor", Test("elem"))
        if self.closure in ("recursive", "double"):
            found = above | keys if or_self else above
            ids = self._closed(df, keys, "up")
            return self.view.nodes(found).join(ids if or_self else ids.join(df.select("doc", "id"), ["doc", "id"], "left_anti"), ["doc", "id"], "left_semi"), found
        # One join for each path from the lowest up: a level holds what the contexts and the level below lead to.
        parts, by_path = [], {}
        own = {self.view.by_key[k].path: k for k in keys}
        for path in sorted({self.view.by_key[k].path for k in above} | set(own), key=lambda p: -p.count("/")):
            key = self.view.by_path[path].key
            kids = [d for p, d in by_path.items() if p.rsplit("/", 1)[0] == path]
            rows = [structural.parent(self.view.nodes(frozenset([key])), reduce(DataFrame.unionByName, kids))] if kids and key in above else []
            if path in own:
                mine = df.where(F.col("path_key") == key) if len(keys) > 1 else df
                if or_self:
                    rows.append(mine)
                by_path[path] = mine.select("doc", "id", "parent")
            if rows:
                level = reduce(DataFrame.unionByName, rows)
                parts.append(level.dropDuplicates(["doc", "id"]) if len(rows) > 1 else level)
                both = level.select("doc", "id", "parent")
                by_path[path] = by_path[path].unionByName(both) if path in by_path and not or_self else both
        return (reduce(DataFrame.unionByName, parts) if parts else self.view.nodes(above).where(F.lit(False))), above | keys if or_self else above

    def _down(self, df: DataFrame, keys: frozenset[int], want: frozenset[int], or_self: bool = True) -> DataFrame:
        """Nodes of paths ``want`` at or below ``df``, path by path; paths that lead nowhere wanted aren't read."""
        if self.closure in ("recursive", "double"):
            ids = self._closed(df, keys, "down")
            if not or_self:
                ids = ids.join(df.select("doc", "id"), ["doc", "id"], "left_anti")
            return self.view.nodes(want).join(ids, ["doc", "id"], "left_semi")
        by_key = self.view.by_key
        goals = [by_key[k].path for k in want]
        leads = lambda p: any(g == p or g.startswith(p + "/") for g in goals)
        start = {by_key[k].path: k for k in keys if leads(by_key[k].path)}
        paths = sorted({p.path for p in self.view.paths if leads(p.path) and any(p.path == s or p.path.startswith(s + "/") for s in start)}, key=lambda p: p.count("/"))
        at: dict[str, DataFrame] = {}  # what lies at or below a start, by path
        parts = []
        for path in paths:
            key = self.view.by_path[path].key
            up = path.rsplit("/", 1)[0]
            below = structural.child(self.view.nodes(frozenset([key])), at[up]) if up in at else None
            own = None if path not in start else df if len(keys) == 1 else df.where(F.col("path_key") == key)
            both = [x for x in (below, own) if x is not None]
            # A path's nodes come from two sides only if starts nest; each side has none twice.
            at[path] = both[0] if len(both) == 1 else both[0].unionByName(both[1]).dropDuplicates(["doc", "id"])
            hit = at[path] if or_self else below
            if key in want and hit is not None:
                parts.append(hit)
        return reduce(DataFrame.unionByName, parts) if parts else self.view.nodes(want).where(F.lit(False))

    def _local_axis(self, own: DataFrame, at: frozenset[int], axis: str, keys: frozenset[int]) -> DataFrame:
        if axis in ("descendant", "descendant-or-self"):
            return self._down(own, at, keys, axis.endswith("self"))
        if axis in ("ancestor", "ancestor-or-self"):
            up, _ = self._up(own, at, axis.endswith("self"))
            return up.where(F.col("path_key").isin(sorted(keys))) if keys else up.where(F.lit(False))
        if self.closure == "fixed":
            found = (structural.following if axis == "following" else structural.preceding)(self.as_interval(self.view.nodes(keys), keys), self.as_interval(own, at))
            return self.as_local(found)
        up, up_keys = self._up(own, at)
        sibling_keys = self.reach(up_keys, f"{axis}-sibling", Test("node"))
        goals = [self.view.by_key[k].path for k in keys]
        sibling_keys = frozenset(k for k in sibling_keys if k in keys or any(g.startswith(self.view.by_key[k].path + "/") for g in goals))
        sides = (structural.following_sibling if axis == "following" else structural.preceding_sibling)(self.view.nodes(sibling_keys), up)
        return self._down(sides, sibling_keys, keys)

    def vectors(self, df: DataFrame, keys: frozenset[int]) -> DataFrame:
        """Add ``_vec``: sibling ranks from the root.

        The paths tell how many levels lie above a node and which relations hold them, so
        each depth takes that many joins with ancestor paths only; levels at the top where
        every node has the same rank (a root always has) are constants, not joins.
        """
        if self.view.recursive and self.options.closure == "auto":
            return closure.vectors(self.view.links(), df, self.view.store.max_depth)
        by_key, out = self.view.by_key, []
        depths: dict[int, list[int]] = {}
        for k in keys:
            depths.setdefault(by_key[k].depth, []).append(k)
        for depth, own in sorted(depths.items()):
            part = df.where(F.col("path_key").isin(sorted(own))) if len(depths) > 1 else df
            part = part.withColumn("_vec", F.array(F.col("sib").cast("int"))).withColumn("_up", F.col("parent"))
            names = [by_key[k].labels for k in own]
            for hop in range(1, depth):
                above = {self.view.by_path["/" + "/".join(x[: depth - hop])].key for x in names}
                heads = [{(q.min_sib, q.max_sib) for q in (self.view.by_path["/" + "/".join(x[:level])] for x in names)} for level in range(1, depth - hop + 1)]
                if all(len(h) == 1 and min(h)[0] == min(h)[1] for h in heads):
                    part = part.withColumn("_vec", F.concat(F.array(*(F.lit(min(h)[0]) for h in heads)), "_vec"))
                    break
                level = self.view.nodes(frozenset(above)).select(F.col("doc").alias("_d"), F.col("id").alias("_i"), F.col("parent").alias("_p"), F.col("sib").alias("_s"))
                part = part.join(level, (F.col("doc") == F.col("_d")) & (F.col("_up") == F.col("_i")))
                part = part.withColumn("_vec", F.concat(F.array(F.col("_s").cast("int")), "_vec")).withColumn("_up", F.col("_p")).drop("_d", "_i", "_p", "_s")
            out.append(part.drop("_up"))
        return reduce(DataFrame.unionByName, out) if out else df.withColumn("_vec", F.expr("CAST(array() AS array<int>)"))

    def as_interval(self, df: DataFrame, keys: frozenset[int]) -> DataFrame:
        """Rows whose id and end can be compared in document order, also for local order (by vectors put together on the fly)."""
        if self.view.interval:
            return df
        v = self.vectors(df, keys)
        key = F.col("_vec")
        v = v.withColumn("lid", F.col("id")).withColumn("lparent", F.col("parent")).withColumn("id", key).withColumn("end", F.concat(key, F.array(F.lit(2147483647))))
        return v.withColumn("parent", F.slice(key, F.lit(1), F.size(key) - 1)).withColumn("ord", F.col("sib")).drop("_vec")

    @staticmethod
    def as_local(df: DataFrame) -> DataFrame:
        """Rows of ``as_interval`` with their own ids again."""
        return df.withColumn("id", F.col("lid")).withColumn("parent", F.col("lparent")).withColumn("end", F.lit(None).cast("long")).drop("lid", "lparent")

    # Positions.

    def _rank_filter(self, df: DataFrame, partition: list[str], order: str, p: Position, descending: bool = False) -> DataFrame:
        from_end = p.lo < 0
        by = F.col(order).desc() if descending != from_end else F.col(order).asc()
        lo, hi = (-p.hi, -p.lo) if from_end else (p.lo, p.hi)
        rank = F.row_number().over(Window.partitionBy(*partition).orderBy(by))
        out = df.withColumn("_rank", rank).where(F.col("_rank") <= hi) if hi is not None else df.withColumn("_rank", rank)
        return out.where(F.col("_rank") >= lo).drop("_rank")

    def _by_count(self, df: DataFrame, p: Position) -> DataFrame:
        """The naive form: count each node's earlier siblings in the set by a self-join."""
        other = df.select(F.col("doc").alias("_d"), F.col("parent").alias("_p"), F.col("ord").alias("_o"))
        before = df.join(other, (F.col("doc") == F.col("_d")) & (F.col("parent") == F.col("_p")) & (F.col("_o") < F.col("ord")), "left")
        counted = before.groupBy("doc", "id").agg((F.count("_o") + 1).alias("_n"))
        return df.join(counted.where(F.col("_n").between(p.lo, p.hi if p.hi is not None else 1 << 30)), ["doc", "id"], "left_semi")

    def _predicate(self, ctx: Ctx, step: Step, p, first: bool) -> Ctx:
        if not isinstance(p, Position):
            return Ctx(ctx.keys, self._logic(self.frame(ctx), ctx.keys, p))
        df, how = self.frame(ctx), self.options.position
        named = step.test.kind == "elem" and step.test.name != "*" and len({self.view.by_key[k].labels[-1] for k in ctx.keys}) <= 1
        complete = first and p.lo > 0 and (step.axis in ("child",) or step.abbreviated)
        if how in ("auto", "index") and complete and not named and step.test == Test("elem") and self.view.dense_siblings:
            return Ctx(ctx.keys, df.where(F.col("sib").between(p.lo, p.hi if p.hi is not None else 1 << 30)))
        if how == "index" and complete and named:
            return Ctx(ctx.keys, df.where(F.col("same_sib").between(p.lo, p.hi if p.hi is not None else 1 << 30)))
        if how == "count" and p.lo > 0:
            return Ctx(ctx.keys, self._by_count(df, p))
        return Ctx(ctx.keys, self._rank_filter(df, ["doc", "parent"], "ord", p))

    def _per_context(self, ctx: Ctx, step: Step, keys: frozenset[int]) -> Ctx:
        """Positions counted from each context: nearest first on reverse axes.

        `following` from contexts over candidates that can't nest needs no pairs: candidates
        are ranked once, and each context asks for the rank behind its end.
        """
        own, nodes = self.as_interval(self.frame(ctx), ctx.keys), self.as_interval(self.view.nodes(keys), keys)
        p, rest = step.predicates[0], step.predicates[1:]
        if isinstance(p, Position) and not rest and step.axis == "following" and p.lo > 0 and p.hi is not None and self.options.set_form:
            out = self._asof(nodes, own, p)
        else:
            joined = structural.pairs(nodes, own, step.axis)
            for q in step.predicates:
                if isinstance(q, Position):
                    joined = self._rank_filter(joined, ["doc", "cid"], "id", q, step.axis in REVERSE)
                else:
                    joined = self._logic(joined, keys, q)
            out = joined.drop("cid").dropDuplicates(["doc", "id"])
        return Ctx(keys, out if self.view.interval else self.as_local(out))

    def _asof(self, nodes: DataFrame, own: DataFrame, p: Position) -> DataFrame:
        """Candidates ranked in their document; a context wants ranks n behind the number of candidates up to its end."""
        ranked = with_ranks(nodes, ["doc"], [F.col("id").asc()], "_r") if self.giant else nodes.withColumn("_r", F.row_number().over(Window.partitionBy("doc").orderBy("id")))
        marks = own.groupBy("doc", F.col("end").alias("id")).agg(F.lit(0).alias("_k"))
        both = nodes.select("doc", "id", F.lit(1).alias("_k")).unionByName(marks)
        seen = F.sum("_k").over(Window.partitionBy("doc").orderBy("id", F.col("_k").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow))
        wanted = both.withColumn("_n", seen).where("_k = 0").select("doc", F.explode(F.sequence(F.col("_n") + p.lo, F.col("_n") + p.hi)).alias("_r"))
        return ranked.join(wanted.select("doc", F.col("_r").cast("int").alias("_r")), ["doc", "_r"], "left_semi").drop("_r")

    # Conditions.

    def _logic(self, df: DataFrame, keys: frozenset[int], p) -> DataFrame:
        if isinstance(p, Exists):
            return df.join(self._matched(df, keys, p), ["doc", "id"], "left_semi")
        if p.op == "and":
            return reduce(lambda d, q: self._logic(d, keys, q), p.parts, df)
        inner = [self._logic(df, keys, q).select("doc", "id") for q in p.parts]
        if p.op == "or":
            return df.join(reduce(DataFrame.unionByName, inner).distinct(), ["doc", "id"], "left_semi")
        return df.join(inner[0], ["doc", "id"], "left_anti")

    def _matched(self, df: DataFrame, keys: frozenset[int], e: Exists) -> DataFrame:
        """(doc, id) of the nodes of ``df`` for which the condition's path finds something."""
        own = df.select(*(c for c in df.columns if c != "cid"))
        if e.path.absolute:
            found = self.frame(self.select(e.path))
            hit = found.where(self._value(e)).select("doc").distinct()
            return own.select("doc", "id").join(hit, "doc", "left_semi")
        at, now = keys, own.withColumn("_root", F.col("id"))
        for step in e.path.steps:
            # Positions count from each node that the step starts from, nearest first on reverse axes.
            now = now.withColumn("_from", F.col("id"))
            if step.test.kind == "text":
                now = now.where("val <> ''")
                continue
            nxt = self.reach(at, step.axis, step.test)
            if step.axis == "self":
                now = now.where(F.col("path_key").isin(sorted(nxt))) if nxt else now.where(F.lit(False))
            elif step.axis in ("child", "attribute", "parent", "following-sibling", "preceding-sibling"):
                now = structural.pairs(self.view.nodes(nxt), now, step.axis, ("_root", "_from"))
            else:
                side = self.as_interval(now, at)
                if not self.view.interval:
                    side = side.drop("lid", "lparent")
                kids = self.as_interval(self.view.nodes(nxt), nxt)
                now = structural.pairs(kids, side, step.axis, ("_root", "_from"))
            at = nxt
            within = ["doc", "_root", "parent" if step.abbreviated else "_from"]
            order = "id" if self.view.interval or "lid" in now.columns else "ord"
            for q in step.predicates:
                if isinstance(q, Position):
                    now = self._rank_filter(now, within, order, q, step.axis in REVERSE)
                else:
                    now = self._logic(self.as_local(now) if "lid" in now.columns else now, at, q)
            if "lid" in now.columns:
                now = self.as_local(now)
        return now.where(self._value(e)).select("doc", F.col("_root").alias("id")).distinct()

    @staticmethod
    def _value(e: Exists):
        return F.lit(True) if not e.op else F.col("val") == e.value if e.op == "=" else F.col("val").contains(e.value)

    def _order(self, e: Order) -> Ctx:
        """Left nodes before some right node starts, or after some right node ends."""
        left, right = self.select(e.left), self.select(e.right)
        axis = "preceding" if e.op == "BEFORE" else "following"
        if self.view.interval:
            df = (structural.preceding if axis == "preceding" else structural.following)(self.frame(left), self.frame(right))
            return Ctx(left.keys, df)
        sides = self._local_axis(self.frame(right), right.keys, axis, left.keys)
        if left.df is None:
            return Ctx(left.keys, sides)
        return Ctx(left.keys, left.df.join(sides.select("doc", "id"), ["doc", "id"], "left_semi"))

    # Results.

    def rows(self, expression, mode: str = "select") -> DataFrame:
        """doc, vec, path, val of the selected nodes; ordered adds ``ord``, reconstruct the rows of each subtree and ``ctx_vec``."""
        if mode == "unordered-reconstruct":
            raise UnsupportedMode("a rebuild without order is no document")
        ctx = self.select(expression)
        if mode == "reconstruct":
            return self._rebuilt(ctx)
        df = self.frame(ctx)
        if mode == "ordered":
            df = self.ordered(df, ctx.keys)
        elif mode != "select":
            raise UnsupportedMode(mode)
        out = self.view.path_names(self.view.canonical(df, keys=ctx.keys))
        return out.select("doc", "vec", "path", "val", *(["ord"] if mode == "ordered" else []))

    def ordered(self, df: DataFrame, keys: frozenset[int]) -> DataFrame:
        """Add ``ord``, the place in document order: a range sort on the key, which local order has to put together first."""
        df = df.drop("ord")
        if self.view.interval:
            return with_positions(df, [F.col("doc").asc(), F.col("id").asc()], "ord")
        return with_positions(self.vectors(df, keys), [F.col("doc").asc(), F.col("_vec").asc()], "ord").drop("_vec")

    def subtree_keys(self, keys: frozenset[int]) -> frozenset[int]:
        below = self.reach(keys, "descendant-or-self", Test("node"))
        return keys | below | self.reach(keys | below, "attribute", Test("attr"))

    def contained(self, ctx: Ctx, strategy: str | None = None) -> DataFrame:
        """Node rows with ``cid`` for every node in the subtree of a selected node."""
        s, v = structural, self.view
        nodes, own = v.nodes(self.subtree_keys(ctx.keys)), self.frame(ctx)
        if not v.interval:
            return self._contained_local(own, ctx.keys)
        how = strategy or self.options.contain
        if how == "auto":
            how = self.choose(ctx)
        if how == "prefix":
            return s.contain_prefixes(nodes, own, sorted({v.by_key[k].depth for k in ctx.keys}))
        return self._containment(how)(nodes, own)

    @staticmethod
    def _containment(how: str):
        s = structural
        return {"theta": s.contain_theta, "doc": s.contain_by_doc, "sweep": s.contain_sweep, "two_level": s.contain_sweep_two_level, "stack": s.contain_stack, "dyadic": s.contain_dyadic}[how]

    def estimate(self, counts: dict[int, float]) -> float:
        """Rows of a rebuild: selected nodes of each path times the path's mean subtree (exact where all nodes of a path are taken)."""
        return float(sum(n * self.view.by_key[k].avg_subtree for k, n in counts.items()))

    def choose(self, ctx: Ctx) -> str:
        """A containment strategy from the dictionary's estimates and the largest document.

        Vectors name their ancestors. Contexts that can't nest need one sweep, in ranges
        where a document is more than a task. Contexts that nest are joined by document
        while the pairs to compare stay near the pairs to return, else by dyadic blocks.
        """
        if self.view.encoding == "dewey":
            return "prefix"
        if not self.nests(ctx.keys):
            return "two_level" if self.giant else "sweep"
        store, by_key = self.view.store, self.view.by_key
        contexts = sum(by_key[k].n_nodes for k in ctx.keys)
        compared = contexts * sum(by_key[k].n_nodes for k in self.subtree_keys(ctx.keys)) / max(store.n_documents, 1)
        returned = self.estimate({k: by_key[k].n_nodes for k in ctx.keys})
        return "doc" if not self.giant and compared <= 8 * returned + self.options.task_rows else "dyadic"

    def _contained_local(self, own: DataFrame, keys: frozenset[int], carry: tuple[str, ...] = ()) -> DataFrame:
        """Subtrees of ``own`` level by level; with ``carry`` naming `_own` (and more) the vectors grow along."""
        level = own.withColumn("cid", F.col("id"))
        if self.closure in ("recursive", "double") and not carry:
            held = closure.descendants_of(self.view.links(), own, self.closure, self.view.store.max_depth).select("doc", "cid", "id")
            return self.view.nodes(self.subtree_keys(keys)).join(held, ["doc", "id"])
        parts, at = [level], keys
        while True:
            at = self.reach(at, "child", Test("node")) | self.reach(at, "attribute", Test("attr"))
            if not at:
                return reduce(DataFrame.unionByName, parts)
            nodes = self.view.nodes(at)
            level = nodes.join(level.select("doc", F.col("id").alias("parent"), "cid", *carry), ["doc", "parent"])
            if carry:
                level = level.withColumn("_own", F.concat("_own", F.array(F.col("sib").cast("int"))))
            parts.append(level)

    def _rebuilt(self, ctx: Ctx) -> DataFrame:
        v = self.view
        nests = self.nests(ctx.keys) if self.options.ctx_sort is None else self.options.ctx_sort
        if isinstance(v, InlineView):
            df, key = self._wide(ctx)
        elif v.interval:
            df, key = self.contained(ctx), ("cid", "id")
        else:
            own = self.vectors(self.frame(ctx), ctx.keys).withColumn("_own", F.col("_vec")).withColumnRenamed("_vec", "_cv")
            df, key = self._contained_local(own, ctx.keys, ("_cv", "_own")), ("_cv", "_own")
        # The context's key leads the sort only if contexts can nest; else document order does it.
        order = [F.col("doc").asc(), *([F.col(key[0]).asc()] if nests else []), F.col(key[1]).asc()]
        out = with_positions(df.drop("ord"), order, "ord", v.expand if isinstance(v, InlineView) else None)
        out = v.canonical(v.canonical(out, keys=self.subtree_keys(ctx.keys)), "cid", "ctx_vec", ctx.keys)
        return v.path_names(out).select("doc", "ctx_vec", "vec", "path", "val", "ord")

    def _wide(self, ctx: Ctx) -> tuple[DataFrame, tuple[str, str]]:
        """The sorted outer union of an inlined store, before its sort: each relation's rows once, with their inlined
        children beside them as an array, and a row of its own for every context that is itself inlined."""
        v = self.view
        inside = self.subtree_keys(ctx.keys)
        heads = frozenset(v.by_path[p].key for p in v.schema.relations)
        rows, own = v.wide(inside), self.frame(ctx)
        whole = own.where(F.col("path_key").isin(sorted(ctx.keys & heads))) if ctx.keys & heads else None
        alone = own.where(F.col("path_key").isin(sorted(ctx.keys - heads))) if ctx.keys - heads else None
        parts, key = [], ("cid", "id")
        none = F.expr(f"CAST(array() AS {rows.schema['kids'].dataType.simpleString()})")
        if v.interval:
            if whole is not None:
                how = self.options.contain if self.options.contain != "auto" else self.choose(Ctx(ctx.keys & heads))
                parts.append(structural.contain_prefixes(rows, whole, sorted({v.by_key[k].depth for k in ctx.keys & heads})) if how == "prefix" else self._containment(how)(rows, whole))
            if alone is not None:
                parts.append(alone.select("doc", "id", "end", "path_key", "val", none.alias("kids"), F.col("id").alias("cid")))
        else:
            key = ("_cv", "_own")
            if whole is not None:
                at = ctx.keys & heads
                start = self.vectors(whole, at).select("doc", "id", F.col("_vec").alias("_cv"), F.col("_vec").alias("_own"))
                level = rows.join(start.withColumn("cid", F.col("id")), ["doc", "id"])
                while True:
                    parts.append(level.select("doc", "id", "path_key", "val", "kids", "cid", "_cv", "_own"))
                    at = self.reach(at, "child", Test("node")) & heads | self.reach(at, "attribute", Test("attr")) & heads
                    if not at:
                        break
                    up = level.select("doc", F.col("id").alias("parent"), "cid", "_cv", F.col("_own").alias("_up"))
                    level = v.wide(inside, at).join(up, ["doc", "parent"]).withColumn("_own", F.concat("_up", F.array(F.col("sib").cast("int"))))
            if alone is not None:
                held = self.vectors(alone, ctx.keys - heads)
                parts.append(held.select("doc", "id", "path_key", "val", none.alias("kids"), F.col("id").alias("cid"), F.col("_vec").alias("_cv"), F.col("_vec").alias("_own")))
        columns = ["doc", "id", "path_key", "val", "kids", "cid", *([] if v.interval else ["_cv", "_own"])]
        return reduce(DataFrame.unionByName, [p.select(columns) for p in parts]), key


def translate(expression, view: View, mode: str = "select", options: Options | None = None) -> DataFrame:
    return Translator(view, options).rows(expression, mode)


def first_k(expression, view: View, k: int) -> DataFrame:
    """The first k selected nodes in document order: a top-k per task and one merge, no full sort."""
    t = Translator(view)
    ctx = t.select(expression)
    df = t.as_interval(t.frame(ctx), ctx.keys).drop("ord").orderBy("doc", "id").limit(k)
    if not view.interval:
        df = t.as_local(df)
    return view.path_names(view.canonical(df)).select("doc", "vec", "path", "val")


def with_options(**changes) -> Options:
    return replace(Options(), **changes)

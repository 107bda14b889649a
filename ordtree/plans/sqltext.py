"""A path as one SQL statement over a store's own relations: common table expressions for each step, then the result by mode.

The statement names only stored relations (see ``relations``) and built-in functions.
Absolute positions and vectors compare intervals. Sibling ranks have no global order, so
following and preceding go by the ancestors' siblings and their descendants: by recursion
over an edge relation, by joins of known depth where a schema tells the levels.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from ordtree.functions import codecs
from ordtree.operators.inline import relation_name
from ordtree.operators.storage import stored
from ordtree.plans.paths import REVERSE, Exists, Logic, Order, Path, PathError, Position, Step, Test, Union, parse_path
from ordtree.plans.translate import Translator
from ordtree.plans.views import _LAST, EdgeView, View

_ON = {
    "child": "n.parent = c.id", "parent": "n.id = c.parent", "self": "n.id = c.id", "attribute": "n.parent = c.id",
    "descendant": "n.id > c.id AND n.id <= c.`end`", "descendant-or-self": "n.id >= c.id AND n.id <= c.`end`",
    "ancestor": "n.id < c.id AND n.`end` >= c.id", "ancestor-or-self": "n.id <= c.id AND n.`end` >= c.id",
    "following": "n.id > c.`end`", "preceding": "n.`end` < c.id",
    "following-sibling": "n.parent = c.parent AND n.ord > c.ord", "preceding-sibling": "n.parent = c.parent AND n.ord < c.ord",
}
_BY_PARENT = ("child", "attribute", "parent", "self", "following-sibling", "preceding-sibling")
_FOLDS = ("child", "descendant", "descendant-or-self", "attribute")


def relations(view: View) -> dict[str, DataFrame]:
    """The stored relations that a statement over this view names."""
    tag = f"{view.store.tree}_{view.encoding}_{id(view.store):x}"
    if isinstance(view, EdgeView):
        return {f"edge_{tag}": view.table}
    return {f"{relation_name(p)}_{tag}": df for p, df in view.relations.items()}


class _Statement:
    def __init__(self, view: View):
        self.view, self.t, self.ctes, self.n = view, Translator(view), [], 0
        self.names = list(relations(view))

    # Node rows of some paths, as text.

    def rows(self, keys) -> str:
        v, parts = self.view, []
        if isinstance(v, EdgeView):
            columns = {
                "global": ("pos", "parent_pos", "pos", "end_pos"),
                "local": ("nid", "parent_nid", "sib", "CAST(NULL AS bigint)"),
                "dewey": ("dkey", codecs.PREFIX.format(k="dkey"), "dkey", codecs.UPPER.format(k="dkey")),
            }[v.encoding]
            names = ", ".join(f"{c} AS {n}" for c, n in zip(columns, ("id", "parent", "ord", "`end`"), strict=True))
            return f"SELECT doc, {names}, path_key, val FROM {self.names[0]} WHERE path_key IN ({', '.join(map(str, sorted(keys))) or 'NULL'})"
        wanted = {v.by_key[k].path for k in keys}
        at = lambda c, s: f"named_struct('p', {c}, 's', {s})"
        for path, name in zip(v.schema.relations, self.names, strict=True):
            if path in wanted:
                columns = {
                    "global": (at("pos", 0), at("parent_pos", 0), at("pos", 0), at("end_pos", _LAST)),
                    "local": (f"shiftleft(nid, {v.bits})", f"shiftleft(parent_nid, {v.bits})", "sib", "CAST(NULL AS bigint)"),
                    "dewey": ("dkey", codecs.PREFIX.format(k="dkey"), "dkey", codecs.UPPER.format(k="dkey")),
                }[v.encoding]
                parts.append((name, columns, v.by_path[path].key, "val", "true"))
            for label in v.schema.columns(path):
                if f"{path}/{label}" not in wanted:
                    continue
                slot, column = v.schema.slot(path, label), f"`{v.schema.column(path, label)}`"
                own = at("pos", slot)
                key = f"concat(dkey, unhex('{_hex(slot)}'))"
                columns = {
                    "global": (own, at("pos", 0), own, own),
                    "local": (f"shiftleft(nid, {v.bits}) + {slot}", f"shiftleft(nid, {v.bits})", str(slot), "CAST(NULL AS bigint)"),
                    "dewey": (key, "dkey", key, f"concat({key}, {codecs.ALL_ONES})"),
                }[v.encoding]
                parts.append((name, columns, v.by_path[f"{path}/{label}"].key, column, f"{column} IS NOT NULL"))
        select = lambda name, c, key, val, where: f"SELECT doc, {c[0]} AS id, {c[1]} AS parent, {c[2]} AS ord, {c[3]} AS `end`, {key} AS path_key, {val} AS val FROM {name} WHERE {where}"
        return " UNION ALL ".join(select(*p) for p in parts) or select(self.names[0], ("pos",) * 4 if v.encoding == "global" else ("dkey",) * 4 if v.encoding == "dewey" else ("nid",) * 4, 0, "val", "false")

    def add(self, body: str, prefix: str = "s") -> str:
        self.n += 1
        name = f"{prefix}{self.n}"
        self.ctes.append(f"{name} AS ({body})")
        return name

    def recurse(self, columns: str, seed: str, step: str, prefix: str) -> str:
        self.n += 1
        name = f"{prefix}{self.n}"
        self.ctes.append(f"{name}({columns}) MAX RECURSION LEVEL {self.view.store.max_depth + 1} AS ({seed} UNION ALL {step.format(me=name)})")
        return name

    # Steps. A context is (cte or none while it is all nodes of its keys, keys).

    def context(self, ctx) -> str:
        name, keys = ctx
        return name or self.add(self.rows(keys))

    def path(self, path: Path):
        if not path.absolute:
            raise PathError("a path on its own begins with / or //")
        ctx = (None, None)
        for step in path.steps:
            ctx = self.step(ctx, step)
        return ctx

    def step(self, ctx, step: Step):
        name, last = ctx
        if step.test.kind == "text":
            raise PathError("statements don't fold text")
        keys = self.t.reach(last, step.axis, step.test)
        if any(isinstance(p, Position) for p in step.predicates) and not (step.axis in ("child", "attribute") or step.abbreviated or last is None):
            return self.per_context(ctx, step, keys), keys
        if (last is None or name is None) and step.axis in _FOLDS:
            out = None
        elif step.axis in _BY_PARENT or self.view.interval:
            c = self.context(ctx)
            out = self.add(f"SELECT n.* FROM ({self.rows(keys)}) n LEFT SEMI JOIN {c} c ON n.doc = c.doc AND {_ON[step.axis]}")
        else:
            out = self.walk(self.context(ctx), last, step.axis, keys)
        for p in step.predicates:
            c = self.context((out, keys))
            if isinstance(p, Position):
                out = self.add(self.ranked(c, p))
            else:
                out = self.add(f"SELECT n.* FROM {c} n WHERE {self.condition(p, keys, 'n')}")
        return out, keys

    def per_context(self, ctx, step: Step, keys) -> str:
        """Positions counted from each context, nearest first on reverse axes."""
        if step.axis not in _BY_PARENT and not self.view.interval:
            raise PathError("statements over sibling ranks count positions among siblings only")
        c = self.context(ctx)
        out = self.add(f"SELECT n.*, c.id AS cid FROM ({self.rows(keys)}) n JOIN {c} c ON n.doc = c.doc AND {_ON[step.axis]}")
        for p in step.predicates:
            if isinstance(p, Position):
                body = self.ranked(out, p, "cid", "id" if self.view.interval else "ord", step.axis in REVERSE)
            else:
                body = f"SELECT n.* FROM {out} n WHERE {self.condition(p, keys, 'n')}"
            out = self.add(body)
        return self.add(f"SELECT DISTINCT * EXCEPT (cid) FROM {out}")

    @staticmethod
    def ranked(c: str, p: Position, within: str = "parent", order: str = "ord", reverse: bool = False) -> str:
        back = p.lo < 0
        lo, hi = (-p.hi, -p.lo) if back else (p.lo, p.hi)
        upper = f" AND r <= {hi}" if hi is not None else ""
        return f"SELECT * EXCEPT (r) FROM (SELECT *, row_number() OVER (PARTITION BY doc, {within} ORDER BY {order}{' DESC' if back != reverse else ''}) AS r FROM {c}) WHERE r >= {lo}{upper}"

    # Sibling ranks: ancestors and descendants.

    def up(self, c: str, keys) -> tuple[str, frozenset]:
        """The nodes of ``c`` and their ancestors."""
        above = keys | self.t.reach(keys, "ancestor", Test("elem"))
        if self.by_recursion:
            links = self.add(self.rows(above))
            return self.recurse("doc, id, parent, ord", f"SELECT doc, id, parent, ord FROM {c}", f"SELECT n.doc, n.id, n.parent, n.ord FROM {{me}} u JOIN {links} n ON n.doc = u.doc AND n.id = u.parent", "up"), above
        level, at, found = c, keys, [f"SELECT doc, id, parent, ord FROM {c}"]
        while at := self.t.reach(at, "parent", Test("elem")):
            level = self.add(f"SELECT n.* FROM ({self.rows(at)}) n LEFT SEMI JOIN {level} u ON n.doc = u.doc AND n.id = u.parent", "up")
            found.append(f"SELECT doc, id, parent, ord FROM {level}")
        return self.add(" UNION ".join(found), "up"), above

    def down(self, c: str, keys, want, with_self: bool = True) -> str:
        """(doc, cid, id) of what lies at or below ``c`` (doc, id)."""
        seed = f"SELECT doc, id AS cid, id FROM {c}"
        goals = [self.view.by_key[k].path for k in want]
        useful = lambda at: frozenset(k for k in at if k in want or any(g.startswith(self.view.by_key[k].path + "/") for g in goals))
        below = lambda at: useful(self.t.reach(at, "child", Test("node")) | self.t.reach(at, "attribute", Test("attr")))
        if self.by_recursion:
            links = self.add(self.rows(self.view.by_key.keys()))
            return self.recurse("doc, cid, id", seed, f"SELECT n.doc, d.cid, n.id FROM {{me}} d JOIN {links} n ON n.doc = d.doc AND n.parent = d.id", "down")
        level, at, found = self.add(seed, "down"), keys, []
        while True:
            found.append(f"SELECT doc, cid, id FROM {level}")
            at = below(at)
            if not at:
                return self.add(" UNION ALL ".join(found), "down")
            level = self.add(f"SELECT n.doc, d.cid, n.id FROM ({self.rows(at)}) n JOIN {level} d ON n.doc = d.doc AND n.parent = d.id", "down")

    @property
    def by_recursion(self) -> bool:
        return isinstance(self.view, EdgeView) or self.view.recursive

    def walk(self, c: str, keys, axis: str, want) -> str:
        if axis.startswith("ancestor"):
            up, _ = self.up(c, keys)
            rest = "" if axis.endswith("self") else f" LEFT ANTI JOIN {c} x ON x.doc = u.doc AND x.id = u.id"
            ids = self.add(f"SELECT DISTINCT u.doc, u.id FROM {up} u{rest}")
        elif axis.startswith("descendant"):
            down = self.down(c, keys, want)
            ids = self.add(f"SELECT DISTINCT doc, id FROM {down}" + ("" if axis.endswith("self") else " WHERE id <> cid"))
        else:
            up, above = self.up(c, keys)
            beside = self.t.reach(above, f"{axis}-sibling", Test("node"))
            sides = self.add(f"SELECT n.doc, n.id FROM ({self.rows(beside)}) n LEFT SEMI JOIN {up} c ON n.doc = c.doc AND {_ON[axis + '-sibling']}")
            ids = self.add(f"SELECT DISTINCT doc, id FROM {self.down(sides, beside, want)}")
        return self.add(f"SELECT n.* FROM ({self.rows(want)}) n LEFT SEMI JOIN {ids} i ON n.doc = i.doc AND n.id = i.id")

    # Conditions, BEFORE and AFTER, unions.

    def condition(self, p, keys, outer: str) -> str:
        if isinstance(p, Logic):
            parts = [self.condition(q, keys, outer) for q in p.parts]
            return f"NOT ({parts[0]})" if p.op == "not" else "(" + f" {p.op.upper()} ".join(parts) + ")"
        if not isinstance(p, Exists) or p.path.absolute:
            raise PathError("statements test relative paths in conditions")
        inner, at = "", keys
        levels = []
        for i, step in enumerate(p.path.steps):
            if step.predicates or step.axis not in _BY_PARENT and not self.view.interval:
                if step.predicates and not any(isinstance(q, Position) for q in step.predicates) and step.axis in _BY_PARENT:
                    pass
                else:
                    raise PathError("statements test plain steps in conditions")
            at = self.t.reach(at, step.axis, step.test)
            rows = self.rows(at)
            for q in step.predicates:
                rows = f"SELECT y.* FROM ({rows}) y WHERE {self.condition(q, at, 'y')}"
            levels.append((rows, _ON[step.axis]))
        # From the last step outwards: each step keeps rows for which the next finds something.
        value = "true" if not p.op else f"{{x}}.val = '{_quoted(p.value)}'" if p.op == "=" else f"contains({{x}}.val, '{_quoted(p.value)}')"
        if all(s.axis == "self" for s in p.path.steps):
            return value.format(x=outer)
        for i, (rows, on) in reversed(list(enumerate(levels))):
            me, up = f"e{i}", outer if i == 0 else f"e{i - 1}"
            last = value.format(x=me) if i == len(levels) - 1 else inner
            link = on.replace("n.", f"{me}.").replace("c.", f"{up}.")
            inner = f"EXISTS (SELECT 1 FROM ({rows}) {me} WHERE {me}.doc = {up}.doc AND {link} AND {last})" if i == 0 else f"({me}.doc, 1) IS NOT NULL"
            if i:
                # Nested steps become one semi join each, so that only the first names the outer row.
                rows_up, on_up = levels[i - 1]
                levels[i - 1] = (f"SELECT {up}.* FROM ({rows_up}) {up} LEFT SEMI JOIN ({rows}) {me} ON {me}.doc = {up}.doc AND {link} AND {last}", on_up)
                inner = "true"
        return inner

    def select(self, e):
        if isinstance(e, Path):
            return self.path(e)
        if isinstance(e, Union):
            parts = [self.select(p) for p in e.parts]
            body = " UNION ".join(f"SELECT * FROM {self.context(p)}" for p in parts)
            return self.add(body), frozenset().union(*(p[1] for p in parts))
        assert isinstance(e, Order)
        left, right = self.select(e.left), self.select(e.right)
        axis = "preceding" if e.op == "BEFORE" else "following"
        own, other = self.context(left), self.context(right)
        if self.view.interval:
            return self.add(f"SELECT n.* FROM {own} n LEFT SEMI JOIN {other} c ON n.doc = c.doc AND {_ON[axis]}"), left[1]
        sides = self.walk(other, right[1], axis, left[1])
        return self.add(f"SELECT n.* FROM {own} n LEFT SEMI JOIN {sides} i ON n.doc = i.doc AND n.id = i.id"), left[1]

    # Results.

    def text(self, e, mode: str) -> str:
        final, keys = self.select(e)
        final = self.context((final, keys))
        if mode == "select":
            tail = f"SELECT * FROM {final}"
        elif mode == "ordered":
            tail = f"SELECT * FROM {final} ORDER BY doc, id" if self.view.interval else self.vectors(final, keys)
        elif mode == "reconstruct":
            inside = self.rows(self.t.subtree_keys(keys))
            if self.view.interval:
                tail = f"SELECT n.*, c.id AS cid FROM ({inside}) n JOIN {final} c ON n.doc = c.doc AND n.id >= c.id AND n.id <= c.`end` ORDER BY n.doc, c.id, n.id"
            else:
                down = self.down(final, keys, self.t.subtree_keys(keys))
                tail = f"SELECT n.*, d.cid FROM ({inside}) n JOIN {down} d ON n.doc = d.doc AND n.id = d.id"
        else:
            raise PathError(f"no mode {mode!r}")
        return f"WITH RECURSIVE {',\n'.join(self.ctes)}\n{tail}"

    def vectors(self, final: str, keys) -> str:
        """Document order by vectors put together along the parent links."""
        links = self.add(self.rows(self.t.reach(keys, "ancestor", Test("elem"))))
        vec = self.recurse("doc, cid, parent, v", f"SELECT doc, id AS cid, parent, array(ord) AS v FROM {final}", f"SELECT n.doc, p.cid, n.parent, concat(array(n.ord), p.v) FROM {{me}} p JOIN {links} n ON n.doc = p.doc AND n.id = p.parent", "vec")
        return f"SELECT n.*, p.v AS vector FROM {final} n JOIN {vec} p ON n.doc = p.doc AND n.id = p.cid AND p.parent = 0 ORDER BY n.doc, p.v"


def _hex(number: int) -> str:
    """The key bytes of one component."""
    for top, lead, width in codecs.FORMS:
        if number <= top:
            rest = [0x80 | number >> 6 * k & 63 for k in range(width - 2, -1, -1)]
            return bytes([lead | number >> 6 * (width - 1), *rest]).hex()
    raise ValueError(number)


def _quoted(text: str) -> str:
    return text.replace("\\", "\\\\").replace("'", "\\'")


def to_sql(expression: str, view: View, mode: str = "select") -> str:
    """One statement for a path expression; steps whose context is still complete share one scan."""
    return _Statement(view).text(parse_path(expression), mode)


def statement(expression: str, view: View, mode: str = "select") -> DataFrame:
    """Run the statement of a path; recursion is bounded by the tree's depth, not by a number of rows."""
    spark, key = view.store.spark, "spark.sql.cteRecursionRowLimit"
    for name, df in relations(view).items():
        df.createOrReplaceTempView(name)
    text, old = to_sql(expression, view, mode), spark.conf.get(key, None)
    if "MAX RECURSION LEVEL" not in text:
        return spark.sql(text)
    spark.conf.set(key, "-1")
    try:
        # The limit is read when the recursion runs, so it has to run here; a written table has no order.
        out = stored(spark.sql(text), "statement")
        return out.orderBy("doc", "vector").drop("vector") if mode == "ordered" else out
    finally:
        spark.conf.set(key, old) if old is not None else spark.conf.unset(key)

"""A tolerant one-pass markup shredder: pages to node rows.

Void elements never open; `script` and `style` hold raw text; a `p` or `li` closes an
open one of its kind; unmatched end tags are ignored and the end of input closes all.
Comments and the document type are no nodes. One page is in memory at a time.
"""

from __future__ import annotations

from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Fixed lists of the format.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
STOPS = {"p": {"article", "div", "body", "li", "html", "section", "footer", "nav", "td"}, "li": {"ul", "ol", "nav", "body", "html"}}


class _Node:
    __slots__ = ("attrs", "children", "label", "off", "path", "text")

    def __init__(self, label: str, path: str, off: int, attrs):
        self.label, self.path, self.off, self.attrs = label, path, off, attrs
        self.children: list[_Node | str] = []


class _Builder(HTMLParser):
    def __init__(self, text: str):
        super().__init__(convert_charrefs=True)
        self.lines = [0]
        at = 0
        for line in text.split("\n"):
            at += len(line.encode()) + 1
            self.lines.append(at)
        self.rows = text.split("\n")
        self.roots: list[_Node] = []
        self.opened: list[_Node] = []
        self.feed(text)
        self.close()

    def byte_offset(self) -> int:
        row, col = self.getpos()
        return self.lines[row - 1] + len(self.rows[row - 1][:col].encode())

    def handle_starttag(self, tag, attrs):
        if tag in STOPS:
            for k in range(len(self.opened) - 1, -1, -1):
                if self.opened[k].label == tag:
                    del self.opened[k:]
                    break
                if self.opened[k].label in STOPS[tag]:
                    break
        parent = self.opened[-1] if self.opened else None
        if parent is None and self.roots:  # one root: what follows it belongs to it
            parent = self.roots[0]
        node = _Node(tag, f"{parent.path if parent else ''}/{tag}", self.byte_offset(), attrs)
        (parent.children if parent else self.roots).append(node)
        if tag not in VOID:
            if not self.opened and self.roots and node is not self.roots[0]:
                self.opened.append(self.roots[0])
            self.opened.append(node)

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag):
        for k in range(len(self.opened) - 1, -1, -1):
            if self.opened[k].label == tag:
                del self.opened[k:]
                return

    def handle_data(self, data):
        if data.strip() and (self.opened or self.roots):
            into = (self.opened[-1] if self.opened else self.roots[0]).children
            if into and isinstance(into[-1], str):
                into[-1] += data
            else:
                into.append(data)


def shred_page(text: str | None) -> list[tuple[list[int], str, str, str, int | None]]:
    """(vector, kind, path, value, byte offset) of each node in document order; none for null or empty input.

    Attributes take the first components below their element, before its children. An
    element with one text and no element inside folds it into its value; other text runs
    are rows of their own, and so are paths without a letter.
    """
    out: list = []
    if not text:
        return out
    stack = [([k + 1], n) for k, n in enumerate(_Builder(text).roots)][::-1]
    while stack:
        vec, node = stack.pop()
        if isinstance(node, tuple):
            out.append((vec, "text", node[0], node[1], None))
            continue
        fold = len(node.children) == 1 and isinstance(node.children[0], str)
        out.append((vec, "elem", node.path, node.children[0] if fold else "", node.off))
        k = 0
        for name, value in dict(node.attrs).items():
            k += 1
            out.append(([*vec, k], "attr", f"{node.path}/@{name}", value or "", None))
        if not fold:
            own = [([*vec, k + i + 1], (f"{node.path}/text()", c) if isinstance(c, str) else c) for i, c in enumerate(node.children)]
            stack.extend(own[::-1])
    return out


def parse_markup(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc, vec, kind, path, val, byte_off) of every page; a null page has no nodes."""
    schema = "doc long, vec array<int>, kind string, path string, val string, byte_off long"

    def run(batches):
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows = shred_page(text)
                for lo in range(0, len(rows), 10_000):
                    part = rows[lo : lo + 10_000]
                    columns = list(zip(*part, strict=True))
                    kinds = (pa.list_(pa.int32()), pa.string(), pa.string(), pa.string(), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array([doc] * len(part), pa.int64()), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], [x.split()[0] for x in schema.split(", ")])

    return df.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)

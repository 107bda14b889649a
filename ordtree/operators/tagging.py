"""Markup from sorted node rows, with memory for the open elements only; and the sorted outer union."""

from __future__ import annotations

from functools import reduce
from xml.sax.saxutils import escape, quoteattr

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tag_stream(rows: DataFrame, order: list[str], with_vectors: bool = False) -> DataFrame:
    """(doc, seq, piece): pieces of markup in order, from rows (doc, vec, kind, path, val) of whole documents.

    Rows are sorted within hash partitions of the document; an element closes when a row
    that isn't below it comes, so only open elements are held.
    """
    ordered = rows.repartition("doc").sortWithinPartitions("doc", *order).select("doc", "vec", "kind", F.element_at(F.split("path", "/"), -1).alias("label"), "val")

    def run(batches):
        doc, stack, seq, head = None, [], 0, None  # head: an element whose start tag is still open

        def close(to, out):
            nonlocal seq, head
            if head is not None and to is not None:
                out.append((doc, seq, ">" + escape(head)))
                head, seq = None, seq + 1
            while stack and (to is None or len(stack[-1][0]) >= len(to) or list(to[: len(stack[-1][0])]) != stack[-1][0]):
                if head is not None:
                    out.append((doc, seq, ">" + escape(head)))
                    head, seq = None, seq + 1
                out.append((doc, seq, f"</{stack.pop()[1]}>"))
                seq += 1

        for batch in batches:
            out = []
            for d, vec, kind, label, val in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if d != doc:
                    close(None, out)
                    doc, seq, head = d, 0, None
                if kind == "attr":
                    out.append((doc, seq, f" {label.lstrip('@')}={quoteattr(val)}"))
                    seq += 1
                    continue
                close(vec, out)
                if kind == "text":
                    out.append((doc, seq, escape(val)))
                else:
                    mark = f' v="{".".join(map(str, vec))}"' if with_vectors else ""
                    out.append((doc, seq, f"<{label}{mark}"))
                    stack.append((list(vec), label))
                    head = val
                seq += 1
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.string()), strict=True)], ["doc", "seq", "piece"])
        out = []
        close(None, out)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.string()), strict=True)], ["doc", "seq", "piece"])

    return ordered.mapInArrow(run, "doc long, seq long, piece string")


def markup_of(raw: DataFrame, with_vectors: bool = False) -> DataFrame:
    """(doc, markup): whole documents as one text, for documents of a size that a row can hold."""
    pieces = tag_stream(raw, ["pre"], with_vectors)
    return pieces.groupBy("doc").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("seq", "piece"))), lambda x: x["piece"]), "").alias("markup"))


def sorted_outer_union(parts: list[DataFrame], order: list[str]) -> DataFrame:
    """One sorted stream of rows from several relations, columns padded with null, one sort."""
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts).orderBy(*order)

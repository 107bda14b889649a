"""Codecs of root-to-node vectors as column expressions.

The main codec writes each component in the variable-width form of one to six bytes
whose plain byte order is the order of the numbers, so keys compare as binary strings
in document order, a parent's key is a prefix of its children's, and byte FF never
occurs. Everything runs in the JVM; the opaque Python prefix exists for comparison.
"""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

# Fixed values of the byte format: largest number, lead bits and width of each form.
FORMS = ((0x7F, 0x00, 1), (0x7FF, 0xC0, 2), (0xFFFF, 0xE0, 3), (0x1FFFFF, 0xF0, 4), (0x3FFFFFF, 0xF8, 5), (0x7FFFFFFF, 0xFC, 6))
ALL_ONES = "X'FF'"


def _on(value: Column, text: str) -> Column:
    """The SQL expression ``text`` with {k} standing for ``value``: by its name if it is a plain column, else bound by a lambda.

    One parsed text costs one call to the JVM, where an expression built node by node costs hundreds.
    """
    name = value._jc.toString()
    if re.fullmatch(r"[A-Za-z_]\w*", name):
        return F.expr(text.replace("{k}", f"`{name}`"))
    return F.call_function("transform", F.array(value), F.expr("k -> " + text.replace("{k}", "k"))).getItem(0)


def _component_text() -> str:
    """Hex of one component x: each form's bytes from the last to the first, six bits each."""
    cases = []
    for top, lead, width in FORMS:
        parts = ["x"] if width == 1 else [f"shiftleft((shiftright(x, {6 * k}) & 63) | 128, {8 * k})" for k in range(width - 1)]
        if width > 1:
            parts.append(f"shiftleft(shiftright(x, {6 * (width - 1)}) | {lead}, {8 * (width - 1)})")
        cases.append(f"WHEN x <= {top} THEN lpad(hex({' | '.join(parts)}), {2 * width}, '0')")
    return f"CASE {' '.join(cases)} END"


def _number_text() -> str:
    """The number in a component's bytes r, read as one big-endian integer: six bits a byte, less what the lead bits add."""
    bits = " | ".join(f"shiftleft(shiftright(r, {8 * k}) & 63, {6 * k})" for k in range(6))
    extra = " ".join(f"WHEN r < {1 << 8 * width} THEN {(lead & 63) << 6 * (width - 1)}" for _, lead, width in FORMS[1:5])
    return f"CAST(CASE WHEN r < 128 THEN r ELSE ({bits}) - CASE {extra} ELSE {(FORMS[5][1] & 63) << 30} END END AS int)"


_COMPONENT, _NUMBER = _component_text(), _number_text()
_ENCODE = f"unhex(array_join(transform({{k}}, y -> transform(array(CAST(y AS bigint)), x -> {_COMPONENT})[0]), ''))"
_PARTS = "regexp_extract_all(hex({k}), '([0-7][0-9A-F]|[C-F][0-9A-F](?:[89AB][0-9A-F])+)', 1)"
_DECODE = f"transform(transform({_PARTS}, p -> CAST(conv(p, 16, 10) AS bigint)), r -> {_NUMBER})"
_LAST_WIDTH = "CASE WHEN substring({k}, -1, 1) < X'80' THEN 1 " + " ".join(f"WHEN substring({{k}}, -{w}, 1) >= X'C0' THEN {w}" for w in range(2, 7)) + " ELSE 0 END"

_LAST = f"transform(array(CAST(conv(hex(substring({{k}}, length({{k}}) + 1 - {_LAST_WIDTH}, 6)), 16, 10) AS bigint)), r -> {_NUMBER})[0]"
#: SQL texts with {k} for the key: its parent's key, its upper bound, its last component.
PREFIX, UPPER, LAST = f"substring({{k}}, 1, length({{k}}) - {_LAST_WIDTH})", f"concat({{k}}, {ALL_ONES})", _LAST


def utf8_encode(vec: Column) -> Column:
    """Binary key of an array of positive ints below 2 ** 31."""
    return _on(vec, _ENCODE)


def key_text(parts: list[str]) -> str:
    """SQL text of the key of components known one by one, as generated code without lambdas; a null component has no bytes, as in an array."""

    def packed(x: str) -> str:
        cases = []
        for top, lead, width in FORMS:
            bits = [x] if width == 1 else [f"shiftleft((shiftright({x}, {6 * k}) & 63) | 128, {8 * k})" for k in range(width - 1)]
            if width > 1:
                bits.append(f"shiftleft(shiftright({x}, {6 * (width - 1)}) | {lead}, {8 * (width - 1)})")
            cases.append(f"WHEN {x} <= {top} THEN {' | '.join(bits)}")
        return f"CASE {' '.join(cases)} END"

    # Every wider form begins with a digit above zero, and a lone digit is read as one byte.
    each = [f"coalesce(unhex(hex({packed(f'CAST({x} AS bigint)')})), X'')" for x in parts]
    return f"concat({', '.join(each)})"


def utf8_decode(key: Column) -> Column:
    return _on(key, _DECODE)


def dewey_prefix(key: Column) -> Column:
    """The parent's key, found from the last component's bytes; empty for a root."""
    return _on(key, PREFIX)


def dewey_upper(key: Column) -> Column:
    """A key behind those of all descendants and before the next sibling's."""
    return F.concat(key, F.expr(ALL_ONES))


def dewey_wrong_upper(key: Column) -> Column:
    """The bound taken from the parent's key instead: it admits siblings' subtrees. For tests only."""
    return dewey_upper(dewey_prefix(key))


def dewey_depth(key: Column) -> Column:
    return _on(key, f"size({_PARTS})")


def dewey_last(key: Column) -> Column:
    """The last component, from its own bytes."""
    return _on(key, LAST)


def dewey_prefixes(key: Column) -> Column:
    """Keys of all proper ancestors, root first."""
    return _on(key, f"transform(array({_PARTS}), ps -> transform(slice(sequence(0, size(ps)), 2, size(ps) - 1), i -> unhex(array_join(slice(ps, 1, i), ''))))[0]")


def dewey_cut(key: Column, depth: int) -> Column:
    """The key's first ``depth`` components, found from lead bytes alone; null if it has fewer."""
    # A lead byte of a form of n > 1 bytes begins with n ones, so 255 less it has 8 - n bits; conv gives null behind the key's end.
    lead = "CAST(conv(hex(substring({k}, at, 1)), 16, 10) AS int)"
    behind = f"aggregate(sequence(1, {depth}), 1, (at, i) -> at + transform(array({lead}), b -> IF(b < 128, 1, 7 - CAST(floor(log2(255 - b)) AS int)))[0])"
    return _on(key, f"substring({{k}}, 1, {behind} - 1)")


def dewey_display(key: Column) -> Column:
    return _on(key, f"array_join(transform({_DECODE}, x -> CAST(x AS string)), '.')")


def dotted(vec: Column) -> Column:
    """Components in decimal with dots: for display. Compared as text it gives the wrong order."""
    return F.array_join(F.transform(vec, lambda x: x.cast("string")), ".")


def padded(vec: Column, width: int) -> Column:
    """Components of one fixed width: right order, more bytes."""
    return F.array_join(F.transform(vec, lambda x: F.lpad(x.cast("string"), width, "0")), ".")


def dewey_prefix_udf():
    """The prefix as an opaque function, which the optimizer can't see through and which leaves the JVM."""
    @F.pandas_udf("binary")
    def prefix(keys: pd.Series) -> pd.Series:
        def cut(k):
            n = len(k) - 1
            while n > 0 and 0x80 <= k[n] < 0xC0:
                n -= 1
            return bytes(k[: max(n, 0)])

        return keys.map(cut, na_action="ignore")

    return prefix

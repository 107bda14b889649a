"""Quality rules run as a short-circuit cascade.

Each rule is a cheap test over integer counts of a text. On a sample the cascade
measures what each count costs and which texts each rule rejects, and orders the rules
greedily by rejections per cost among the texts still left: a count that an earlier rule
needs too is free by then. A text that a rule rejects is not looked at by the later ones.
The order changes the cost, never the verdict.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.textops import BLANK, NEWLINE, U64, Words, byte_class, mix, per_document, split_words, text_slices

SYMBOLS = byte_class(b"#*$%&|<>")
UPPER = byte_class(range(65, 91))
LETTERS = byte_class([*range(65, 91), *range(97, 123), *range(0xC3, 0xF5)])
WORDLIKE = byte_class([*range(65, 91), *range(97, 123), *range(0x80, 0x100)])
BANG = byte_class(b"!")


class Texts:
    """Counts of a run of texts, each computed once and only when a rule or the caller asks for it."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets, self._known = data, offsets, {}

    def __len__(self) -> int:
        return len(self.offsets) - 1

    def get(self, name: str) -> np.ndarray:
        if name not in self._known:
            self._known[name] = getattr(self, f"_{name}")()
        return self._known[name]

    def take(self, rows: np.ndarray) -> Texts:
        """The chosen texts, with the counts and words known so far."""
        sizes = np.diff(self.offsets)[rows]
        parts = [self.data[a:b] for a, b in zip(self.offsets[rows].tolist(), self.offsets[rows + 1].tolist(), strict=True)]
        offsets = np.append(0, np.cumsum(sizes))
        out = Texts(np.concatenate(parts) if parts else self.data[:0], offsets)
        out._known = {k: v[rows] for k, v in self._known.items() if k != "words"}
        words = self._known.get("words")
        if words is not None:
            counts = words.counts()[rows]
            first = np.append(0, np.cumsum(counts))
            at = np.repeat(words.first[rows] - first[:-1], counts) + np.arange(first[-1])
            moved = np.repeat(offsets[:-1] - self.offsets[rows], counts)
            out._known["words"] = Words(words.start[at] + moved, words.end[at] + moved, words.hash[at], first)
        return out

    def _count(self, codes: np.ndarray) -> np.ndarray:
        return per_document(codes[self.data], self.offsets)

    def _words(self) -> Words:
        return split_words(self.data, self.offsets, BLANK)

    def _n_words(self):
        return self.get("words").counts()

    def _word_chars(self):
        return per_document(~BLANK[self.data] & ((self.data & 0xC0) != 0x80), self.offsets)

    def _n_symbols(self):
        return self._count(SYMBOLS)

    def _lines(self):
        """(lines with a word, of those that equal an earlier one) of each text."""
        words, lines = self.get("words"), split_words(self.data, self.offsets, NEWLINE)
        worded = np.searchsorted(words.start, lines.end) > np.searchsorted(words.start, lines.start)
        owner, hashes = lines.owner()[worded], lines.hash[worded]
        total = np.bincount(owner, minlength=len(self))
        key = mix(hashes + owner.astype(U64) * U64(0x9E3779B97F4A7C15))
        _, first = np.unique(key, return_index=True)
        return np.stack([total, total - np.bincount(owner[first], minlength=len(self))], 1)

    def _n_lines(self):
        return self.get("lines")[:, 0]

    def _n_dup_lines(self):
        return self.get("lines")[:, 1]

    def _n_repeat_words(self):
        words = self.get("words")
        n = len(words.hash)
        if n < 3:
            return np.zeros(len(self), np.int64)
        owner = words.owner()
        h = words.hash
        key = mix(h[:-2] * U64(0xD6E8FEB86659FD93) + h[1:-1] * U64(0xA0761D6478BD642F) + h[2:] * U64(0xE7037ED1A0B428DB) + owner[:-2].astype(U64) * U64(0x8EBC6AF09C88C6E3))
        inside = owner[:-2] == owner[2:]
        key = np.where(inside, key, mix(np.arange(n - 2, dtype=U64)))
        order = np.argsort(key, kind="stable")
        ranked = key[order]
        same = ranked[1:] == ranked[:-1]
        again = np.zeros(n - 2, bool)
        again[order[1:][same]] = True
        again[order[:-1][same]] = True
        again &= inside
        hit = np.zeros(n, bool)
        for k in range(3):
            hit[k : n - 2 + k] |= again
        return per_document(hit, words.first)

    def _n_upper(self):
        return self._count(UPPER)

    def _n_letters(self):
        return self._count(LETTERS)

    def _n_bangs(self):
        return self._count(BANG)

    def _n_wordlike(self):
        """Words with a letter or a character beyond ASCII."""
        words = self.get("words")
        total = np.append(0, np.cumsum(WORDLIKE[self.data], dtype=np.int64))
        return per_document(total[words.end] > total[words.start], words.first)


@dataclass(frozen=True)
class Rule:
    """``rejects`` maps Texts to a flag for each text; ``name`` labels it in reports; ``counts`` are what it looks at."""

    name: str
    rejects: Callable[[Texts], np.ndarray] = field(compare=False)
    counts: tuple[str, ...] = ()


def _more(name: str, a: str, times_a: int, times_b: int, b: str) -> Rule:
    return Rule(name, lambda t: times_a * t.get(a) > times_b * t.get(b), (a, b))


#: Production thresholds. Ratios are compared as integers, so SQL decides alike.
RULES = (
    _more("symbols", "n_symbols", 100, 25, "n_words"),
    _more("repeated_lines", "n_dup_lines", 100, 40, "n_lines"),
    _more("shouting", "n_upper", 100, 50, "n_letters"),
    _more("exclamations", "n_bangs", 100, 30, "n_words"),
    Rule("few_words_with_letters", lambda t: 100 * t.get("n_wordlike") < 60 * t.get("n_words"), ("n_wordlike", "n_words")),
    Rule("short_words", lambda t: t.get("word_chars") < 2 * t.get("n_words"), ("word_chars", "n_words")),
    _more("long_words", "word_chars", 1, 20, "n_words"),
)
#: Rules that the contract fixes: too few words, or more than half of the words in repeated windows.
BASE = (
    Rule("few_words", lambda t: t.get("n_words") < 50, ("n_words",)),
    _more("repetition", "n_repeat_words", 100, 50, "n_words"),
)
#: The sample that the order is fitted on: texts, and bytes of text; it never decides a verdict.
SAMPLE_ROWS, SAMPLE_BYTES = 2000, 16 << 20
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
#: What a count is made from, itself counted once.
_NEEDS = {"n_words": ("words",), "n_lines": ("lines",), "n_dup_lines": ("lines",), "lines": ("words",), "n_repeat_words": ("words",), "n_wordlike": ("words",)}


def _with_needs(counts) -> list[str]:
    """Counts and what they are made from, the latter first."""
    out: dict[str, None] = {}
    for c in counts:
        out |= dict.fromkeys([*_with_needs(_NEEDS.get(c, ())), c])
    return list(out)


def sample_texts(docs: DataFrame, text_col: str = "text", rows: int = SAMPLE_ROWS, size: int = SAMPLE_BYTES) -> list[str | None]:
    """Texts at random: of those with the least random numbers as many as ``rows`` and ``size`` bytes allow."""
    drawn = docs.select(F.col(text_col).cast("string").alias("text"), F.rand(17).alias("r"), F.coalesce(F.octet_length(text_col), F.lit(0)).alias("size"))
    # Numbers and sizes first: a text is read once it is known to be in the sample.
    least = drawn.select("r", "size").orderBy("r").limit(rows).collect()
    total, last = 0, None
    for r in least:
        total += r.size
        if total > size and last is not None:
            break
        last = r.r
    if last is None:
        return []
    return [r.text for r in drawn.where(F.col("r") <= last).select("text").take(rows)]


class Cascade:
    """An ordered set of rules. Nulls count as empty texts; an empty text fails the base rules."""

    def __init__(self, rules=(*BASE, *RULES), report: list[dict] | None = None):
        self.rules, self.report = tuple(rules), report or []

    @classmethod
    def fitted(cls, docs: DataFrame, text_col: str = "text", rules=(*BASE, *RULES), rows: int = SAMPLE_ROWS) -> Cascade:
        """Order ``rules`` on a random sample of at most ``rows`` texts and SAMPLE_BYTES.

        Repeatedly the rule with the most rejections per second among the texts left goes
        next; its seconds are those of the counts it needs and no chosen rule has made.
        """
        sample = pa.array(sample_texts(docs, text_col, rows), pa.string())
        seconds: dict[str, float] = {}
        bad = [np.zeros(0, bool) for _ in rules]
        for _, _, data, offsets in text_slices(sample) if len(sample) else []:
            texts = Texts(data, offsets)
            for c in _with_needs(c for r in rules for c in r.counts):
                began = time.perf_counter()
                texts.get(c)
                seconds[c] = seconds.get(c, 0.0) + time.perf_counter() - began
            bad = [np.append(b, r.rejects(texts)) for b, r in zip(bad, rules, strict=True)]
        left, made, order, report = np.ones(len(sample), bool), set(), [], []
        while len(order) < len(rules):
            cost = {i: sum(seconds.get(c, 0.0) for c in _with_needs(rules[i].counts) if c not in made) + 1e-6 * max(len(sample), 1) for i in range(len(rules)) if i not in order}
            hits = {i: int((bad[i] & left).sum()) for i in cost} if len(sample) else dict.fromkeys(cost, 0)
            best = min(cost, key=lambda i: (-(hits[i] + 0.5) / cost[i], i))
            report.append({"rule": rules[best].name, "seconds": cost[best], "rejected": hits[best], "of": int(left.sum())})
            order.append(best)
            made.update(_with_needs(rules[best].counts))
            left = left & ~bad[best] if len(sample) else left
        return cls([rules[i] for i in order], report)

    def failed(self, texts: Texts) -> np.ndarray:
        """The position of the rule that rejects each text, or -1; later rules see only what is left."""
        out = np.full(len(texts), -1)
        rows = np.arange(len(texts))
        for k, rule in enumerate(self.rules):
            if not len(rows):
                break
            bad = rule.rejects(texts)
            if bad.any():
                out[rows[bad]] = k
                left = np.flatnonzero(~bad)
                rows, texts = rows[left], texts.take(left)
        return out

    def annotate(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """One row for each row of ``docs``, repeated ones each: doc_id, the base counts, base_failed, failed_rule (the first that rejects) and kept.

        The five counts of the report are made for every text; the rules use them.
        """
        names = [r.name for r in self.rules]

        def run(batches):
            for batch in batches:
                for lo, hi, data, offsets in text_slices(batch.column(1)):
                    texts = Texts(data, offsets)
                    counts = [pa.array(texts.get(c), pa.int64()) for c in COUNTS]
                    base = np.zeros(len(texts), bool)
                    for rule in BASE:
                        base |= rule.rejects(texts)
                    failed = self.failed(texts)
                    label = pa.array([names[f] if f >= 0 else None for f in failed.tolist()], pa.string())
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), *counts, pa.array(base), label, pa.array(failed < 0)], ["doc_id", *COUNTS, "base_failed", "failed_rule", "kept"])

        rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
        return rows.mapInArrow(run, "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", base_failed boolean, failed_rule string, kept boolean")

    def keep(self, docs: DataFrame, text_col: str = "text") -> DataFrame:
        """The documents that pass all rules, with all their columns; each row is judged by its own text, repeated ones alike."""
        at = docs.columns.index(text_col)

        def run(batches):
            for batch in batches:
                for lo, hi, data, offsets in text_slices(batch.column(at)):
                    yield batch.slice(lo, hi - lo).filter(pa.array(self.failed(Texts(data, offsets)) < 0))

        return docs.mapInArrow(run, docs.schema)


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and verdicts of all documents; a null text is an empty one and fails, an empty table gives no rows."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return Cascade.fitted(docs).annotate(docs).drop("failed_rule")


def _sql(table: str) -> str:
    """The counts and verdict of each row of ``table`` in DuckDB."""
    return rf"""
WITH src AS (SELECT *, coalesce(text, '') AS body FROM {table}),
w AS (SELECT *, regexp_extract_all(body, '[^\x20\x09-\x0D]+') AS words,
    list_filter(string_split(body, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM src),
t AS (SELECT *, list_transform(range(1, len(words) - 1), lambda i: words[i] || chr(10) || words[i+1] || chr(10) || words[i+2]) AS tri FROM w),
tri AS (SELECT row_id, unnest(tri) AS g, generate_subscripts(tri, 1) AS i FROM (SELECT doc_id AS row_id, tri FROM t)),
again AS (SELECT row_id, i FROM (SELECT row_id, i, count(*) OVER (PARTITION BY row_id, g) AS n FROM tri) WHERE n > 1),
rep AS (SELECT row_id, count(DISTINCT p) AS n FROM (SELECT row_id, unnest([i, i+1, i+2]) AS p FROM again) GROUP BY row_id),
c AS (SELECT t.*, CAST(len(words) AS BIGINT) AS n_words,
    CAST(length(array_to_string(words, '')) AS BIGINT) AS word_chars,
    CAST(length(regexp_replace(body, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
    CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
    CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words,
    length(regexp_replace(body, '[^A-Z]', '', 'g')) AS n_upper,
    length(regexp_replace(body, '[^A-Za-z\x{{00C0}}-\x{{10FFFF}}]', '', 'g')) AS n_letters,
    length(regexp_replace(body, '[^!]', '', 'g')) AS n_bangs,
    len(list_filter(words, lambda x: regexp_matches(x, '[A-Za-z\x{{0080}}-\x{{10FFFF}}]'))) AS n_wordlike
  FROM t LEFT JOIN rep ON rep.row_id = t.doc_id),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM c)
SELECT *, NOT base_failed AND NOT (100 * n_symbols > 25 * n_words OR 100 * n_dup_lines > 40 * len(lines)
    OR 100 * n_upper > 50 * n_letters OR 100 * n_bangs > 30 * n_words OR 100 * n_wordlike < 60 * n_words
    OR word_chars < 2 * n_words OR word_chars > 20 * n_words) AS kept FROM b"""


OP5_SQL = f"SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM ({_sql('documents')})"

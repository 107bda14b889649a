"""URL filter: host and path rules, and for the rest a ratio of two character language models.

All of it is DataFrame expressions. URLs that a rule decides are the labelled ones:
four fifths of them train a smoothed variable-order Markov model for each verdict,
one fifth calibrates the cut on the length-normalised log-likelihood difference.
A character is predicted from the longest context before it that is known, up to
ORDER characters. A context of two or more is known if it makes up one in CONTEXTS of
all characters, so at most CONTEXTS of each length are, whatever the input; the model
table has at most MODEL_ROWS rows, and that bound is what lets it be broadcast.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.llm.scratch import discard, stored

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Every other character counts as `~`; `^` pads the front and `$` ends a URL.
FOLD = r"[^a-z0-9./_-]"
SYMBOLS = 26 + 10 + 4 + 3
#: The longest context, and how many contexts of each length beyond one character can be known.
ORDER, CONTEXTS = 4, 2048
LEAST = 8
MODEL_ROWS = SYMBOLS + SYMBOLS**2 + (ORDER - 1) * CONTEXTS * SYMBOLS
BIN = 0.02
RANGE = 20.0


@dataclass(frozen=True)
class UrlRule:
    """``host`` stands for itself and all its subdomains; the URL's path has to begin with ``path``."""

    host: str
    path: str
    verdict: str

    @property
    def text(self) -> str:
        return self.host + self.path


RULES = (
    UrlRule("net", "/", "block"),
    UrlRule("example.net", "/en/", "allow"),
    UrlRule("example.com", "/de/", "block"),
    UrlRule("org", "/fr/", "allow"),
)


def host_of(url: Column) -> Column:
    """What stands between the first `://` and the next `/`, `?`, `#` or the end, A-Z in lower case; else empty."""
    return F.coalesce(F.translate(F.regexp_extract(url, r"(?s)\A.*?://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    """What follows the host up to `?`, `#` or the end; else empty."""
    return F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def _fits(rule: UrlRule, host: Column, path: Column) -> Column:
    return ((host == rule.host) | host.endswith("." + rule.host)) & path.startswith(rule.path)


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(text, verdict) of the longest rule that fits; null without one."""
    text = verdict = F.lit(None).cast("string")
    for r in sorted(rules, key=lambda r: (len(r.text), r.text)):
        text = F.when(_fits(r, host, path), r.text).otherwise(text)
        verdict = F.when(_fits(r, host, path), r.verdict).otherwise(verdict)
    return text, verdict


def _grams(urls: DataFrame, *keep: str) -> DataFrame:
    """One row for each character of ``body``: ``gram``, the ORDER characters before it and itself."""
    padded = F.concat(F.lit("^" * ORDER), F.regexp_replace(F.translate("body", UPPER, LOWER), FOLD, "~"), F.lit("$"))
    at = urls.withColumn("padded", padded).select(*keep, "padded", F.explode(F.sequence(F.lit(ORDER + 1), F.length("padded"))).alias("at"))
    return at.select(*keep, F.expr(f"substring(padded, at - {ORDER}, {ORDER + 1})").alias("gram"), (F.col("at") == ORDER + 1).alias("begins"))


SIDES = ("good", "bad")


def fit(urls: DataFrame) -> DataFrame:
    """(gram, ratio): the log-likelihood difference of a gram's last character after the rest of it (columns body, verdict, fold).

    Each known context blends its counts with the next shorter one's prediction by Witten
    and Bell's rule, down to a uniform distribution, so a character never seen in a
    verdict's URLs has a probability too. Known contexts come with every symbol. ``fold``
    0 is left out of the counts (it calibrates); so are URLs without a verdict.

    The contexts are stored once, and a context's row takes those of its suffixes beside it, so
    the size of the plans, which the driver holds, doesn't depend on ORDER.
    """
    learns = (F.col("fold") != 0) & F.col("verdict").isNotNull()
    side = lambda v: F.sum((F.col("verdict") == v).cast("int"))
    seen = _grams(urls.where(learns), "verdict").groupBy("gram").agg(side("allow").alias("good"), side("block").alias("bad"))
    # Contexts of every length from the one table of grams; the empty context is known always.
    lengths = F.explode(F.sequence(F.lit(0), F.lit(ORDER))).alias("k")
    grams = seen.select("good", "bad", "gram", lengths).select("k", F.expr(f"substring(gram, {ORDER + 1} - k, k)").alias("ctx"), F.expr(f"substring(gram, {ORDER + 1}, 1)").alias("ch"), "good", "bad")
    grams = grams.groupBy("k", "ctx", "ch").agg(*(F.sum(c).alias(c) for c in SIDES))
    # One row for each context, ``next`` with the counts of each character after it (SYMBOLS at most).
    follows = F.map_from_entries(F.collect_list(F.struct("ch", F.struct(*SIDES)))).alias("next")
    contexts = grams.groupBy("k", "ctx").agg(*(F.sum(c).alias(f"n_{c}") for c in SIDES), *(F.sum((F.col(c) > 0).cast("int")).alias(f"t_{c}") for c in SIDES), follows)
    size = F.col("n_good") + F.col("n_bad")
    contexts = stored(contexts.where((F.col("k") < 2) | (size >= LEAST)), "url-contexts")
    # The one row of the empty context holds the number of all characters; it is broadcast to stand beside every context.
    total = contexts.where("k = 0").select(size.alias("total"), F.lit(1).alias("one"))
    often = size >= F.greatest(F.lit(LEAST), F.ceil(F.col("total") / CONTEXTS))
    known = contexts.withColumn("one", F.lit(1)).join(F.broadcast(total), "one").where((F.col("k") < 2) | often).drop("one", "total")
    # No suffix is rarer than its context, so all suffixes of a known one are known.
    ends = known.select("ctx", F.explode(F.sequence(F.lit(0), "k")).alias("j"), "k").withColumn("end", F.expr("substring(ctx, k - j + 1, j)"))
    held = F.struct("next", *(f"{x}_{c}" for x in "nt" for c in SIDES))
    beside = ends.join(F.broadcast(known.select(F.col("ctx").alias("end"), held.alias("held"))), "end")
    by_length = beside.groupBy("ctx", "k").agg(F.map_from_entries(F.collect_list(F.struct("j", "held"))).alias("by_length"))
    chains = by_length.select("ctx", F.transform(F.sequence(F.lit(0), "k"), lambda j: F.element_at("by_length", j)).alias("chain"))
    every = chains.select("ctx", "chain", F.explode(F.map_keys(F.col("chain")[0]["next"])).alias("ch"))
    p_good, p_bad = (_blend(F.col("chain"), F.col("ch"), c) for c in SIDES)
    model = stored(every.select(F.concat("ctx", "ch").alias("gram"), F.round(F.log(p_good) - F.log(p_bad), 9).alias("ratio")), "url-model")
    discard(contexts)
    return model


def _blend(chain: Column, ch: Column, side: str) -> Column:
    """The probability of ``ch`` after the last context of ``chain``, which begins with the empty one."""

    def longer(q: Column, own: Column) -> Column:
        n, t = own[f"n_{side}"], own[f"t_{side}"]
        return F.when(n + t > 0, (F.coalesce(F.try_element_at(own["next"], ch)[side], F.lit(0)) + t * q) / (n + t)).otherwise(q)

    return F.aggregate(chain, F.lit(1.0 / SYMBOLS), longer)


def ratios(grams: DataFrame, model: DataFrame) -> DataFrame:
    """``grams`` with ``ratio``: the model's for the longest known context of each, 0 for a symbol that no model knows."""
    held = grams
    for k in range(ORDER, -1, -1):
        own = model.where(F.length("gram") == k + 1).select(F.col("gram").alias(f"g{k}"), F.col("ratio").alias(f"r{k}"))
        held = held.withColumn(f"g{k}", F.expr(f"substring(gram, {ORDER + 1 - k}, {k + 1})")).join(F.broadcast(own), f"g{k}", "left")
    return held.withColumn("ratio", F.coalesce(*(f"r{k}" for k in range(ORDER, -1, -1)), F.lit(0.0))).drop(*(x for k in range(ORDER + 1) for x in (f"g{k}", f"r{k}")))


def ruled(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict of every row, repeated ones each; rule and verdict are null where no rule fits."""
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).cast("string").alias("url"))
    rows = rows.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url")))
    text, verdict = rule_of(F.col("host"), F.col("path"), rules)
    return rows.select("page_id", "url", "host", "path", text.alias("rule"), verdict.alias("verdict"))


def judge(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, score of every row; URLs are read whole, however long.

    ``score`` is the mean log-likelihood difference of a character of host and path. A
    null URL, or one without `://`, has an empty host and path and is scored as the
    empty string. Repeated rows stay repeated. Without rule-decided URLs of both
    verdicts every score and the cut are 0 and the rest is allowed.
    """
    rows = ruled(pages, id_col, url_col, rules).withColumn("body", F.concat("host", "path"))
    rows = rows.withColumn("fold", F.pmod(F.xxhash64("body"), F.lit(5)))
    # It is stored: five joins read it, each for contexts of one length.
    model = fit(rows.select("body", "verdict", "fold"))
    # A mean doesn't change when equal rows share a group; their number is kept and expanded again.
    keys = ["page_id", "url"]
    scored = ratios(_grams(rows, *keys, "host", "path", "rule", "verdict", "fold"), model)
    scored = scored.groupBy(*keys).agg(
        F.round(F.avg("ratio"), 6).alias("score"),
        F.sum(F.col("begins").cast("int")).alias("copies"),
        *(F.first(c).alias(c) for c in ("host", "path", "rule", "verdict", "fold")),
    )
    cut = F.broadcast(calibrate(scored).withColumn("k", F.lit(1)))
    final = scored.withColumn("k", F.lit(1)).join(cut, "k", "left")
    decided = F.coalesce("verdict", F.when(F.col("score") >= F.coalesce("cut", F.lit(0.0)), "allow").otherwise("block"))
    final = final.withColumn("verdict", decided).withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return final.select("page_id", "host", "path", "rule", "verdict", "score")


def calibrate(scored: DataFrame) -> DataFrame:
    """One row, ``cut``: where the balanced error over the rule-decided URLs of fold 0 is least; none without both verdicts.

    Scores fall into bins of BIN within RANGE, so the running counts are over at most
    2 * RANGE / BIN + 1 rows.
    """
    from pyspark.sql import Window

    bin_ = F.round(F.greatest(F.least("score", F.lit(RANGE)), F.lit(-RANGE)) / BIN).cast("int")
    bins = scored.where((F.col("fold") == 0) & F.col("rule").isNotNull()).groupBy(bin_.alias("bin"), F.lit(1).alias("k")).agg(
        F.sum(F.when(F.col("verdict") == "allow", F.col("copies")).otherwise(0)).alias("good"),
        F.sum(F.when(F.col("verdict") == "block", F.col("copies")).otherwise(0)).alias("bad"),
    )
    every, before = Window.partitionBy("k"), Window.partitionBy("k").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    swept = bins.select(
        "bin",
        F.sum("good").over(every).alias("all_good"),
        F.sum("bad").over(every).alias("all_bad"),
        F.coalesce(F.sum("good").over(before), F.lit(0)).alias("lost"),
        F.coalesce(F.sum("bad").over(before), F.lit(0)).alias("caught"),
        F.lag("bin").over(Window.partitionBy("k").orderBy("bin")).alias("last"),
    ).where("all_good > 0 and all_bad > 0")
    error = F.col("lost") / F.col("all_good") + 1 - F.col("caught") / F.col("all_bad")
    middle = (F.col("bin") + F.coalesce("last", F.col("bin"))) / 2 * BIN
    return swept.select(F.struct(F.round(error, 9).alias("error"), F.abs(middle).alias("size"), middle.alias("cut")).alias("x")).agg(F.min("x").alias("x")).where("x is not null").select("x.cut")


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host, path, rule, verdict and score of all pages."""
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of the filter that rules decide, of all pages."""
    return ruled(spark.read.parquet(f"{sf_dir}/pages.parquet")).drop("url")


def _fits_sql(r: UrlRule) -> str:
    return f"(host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}')"


_LONGEST = sorted(RULES, key=lambda r: (len(r.text), r.text), reverse=True)
RULES_SQL = f"""
WITH h AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1), '{UPPER}', '{LOWER}') AS host, regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path FROM pages)
SELECT page_id, host, path, CASE {" ".join(f"WHEN {_fits_sql(r)} THEN '{r.text}'" for r in _LONGEST)} END AS rule, CASE {" ".join(f"WHEN {_fits_sql(r)} THEN '{r.verdict}'" for r in _LONGEST)} END AS verdict FROM h"""

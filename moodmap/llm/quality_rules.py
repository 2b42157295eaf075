"""Quality rules with risk-controlled thresholds (native).

Base counts are made within each row by array functions, so no text is shuffled.
The method's rules are ratios per mille (symbols per word character, repeated
lines, repeated words, characters a word, exclamation marks a word); a document
fails a rule above a cutoff of a grid that is fixed beforehand. On the labelled
holdout, for each stratum (language) and rule, cutoffs are tested from lenient to
strict with the exact binomial tail: a cutoff is admitted if P(Bin(good, alpha) <=
falsely rejected) <= delta / (strata x rules). The tail grows along the grid, so
the admitted cutoffs come first and fixed-sequence testing needs no more
correction; Bonferroni over strata and rules does the rest, and alpha is the
total share over all rules. So, with confidence 1 - delta, no stratum loses more
than ``alpha`` of its good documents. Among admitted cutoffs the one with the best
gain (bad ones rejected less ``cost`` times good ones) is used, the lenient one on
ties; with no gain or too few labels the rule is off in that stratum.

Null text has no words (so it fails the base rules); null or undeclared languages
share one stratum; labels of a null id are not used; of repeated labels of an id
the kinder one counts. Empty tables give no rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, named, number_of, numbered, staged, whole_text

WINDOW = 8


@dataclass(frozen=True)
class Risk:
    alpha: float = 0.05
    delta: float = 0.05
    cost: int = 10
    strata: tuple[str, ...] = ("de", "en", "es", "fr")
    grids: tuple[tuple[str, tuple[int, ...]], ...] = (
        ("symbols", (500, 400, 300, 200, 150, 100, 80, 60, 40, 20)),
        ("lines", (900, 800, 700, 600, 500, 400, 300, 250, 200, 150)),
        ("repeats", (280, 260, 240, 220, 200, 180, 160, 140, 120, 100)),
        ("length", (20000, 18000, 16000, 14000, 12000, 11000, 10000, 9500, 9000, 8500)),
        ("bangs", (1500, 1200, 1000, 800, 600, 500, 400, 300, 200, 100)),
    )

    def share(self) -> float:
        return self.alpha / len(self.grids)

    def level(self) -> float:
        return self.delta / (len(self.grids) * (len(self.strata) + 1))


def _count_of(text: Column, signs: str) -> Column:
    bare = text
    for sign in signs:
        bare = F.replace(bare, F.lit(sign), F.lit(""))
    return (F.length(text) - F.length(bare)).cast("long")


def _repeat_words(ordered: Column) -> Column:
    """Words in windows found twice or more, from the sorted (hash, position) pairs of all windows."""
    again = F.transform(
        ordered,
        lambda x, i: F.when(F.get(ordered, i - 1)["h"].eqNullSafe(x["h"]) | F.get(ordered, i + 1)["h"].eqNullSafe(x["h"]), x["i"]),
    )
    covered = F.aggregate(
        F.sort_array(F.array_compact(again)),
        F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last")),
        lambda a, x: F.struct((a["n"] + F.least(F.lit(WINDOW), x - a["last"])).alias("n"), x.alias("last")),
    )["n"]
    return covered.cast("long")


def counted(docs: DataFrame, risk: Risk, whole: bool = False) -> DataFrame:
    """doc_id, the base counts of each document, and those the rules need besides; ``whole``: beside all columns, as ``numbered(docs)`` has them."""
    rows = numbered(docs)
    lang = F.col(number_of(docs, "lang"))
    kept = ["doc_id", *(rows.columns if whole else ())]
    base = rows.withColumns({"doc_id": F.col(number_of(docs, "doc_id")), "stratum": F.when(lang.isin(*risk.strata), lang).otherwise(F.lit("other")), "text": whole_text(number_of(docs, "text"))})
    a = base.select(
        *kept, "stratum", "text",
        F.regexp_extract_all("text", F.lit(WORD), F.lit(0)).alias("words"),
        F.filter(F.split("text", "\n"), lambda x: x.rlike(WORD)).alias("lines"),
    )
    b = a.select(
        *kept, "stratum", "words",
        F.transform("words", lambda w: F.xxhash64(w)).alias("hashes"),
        _count_of(F.col("text"), "#*$%&|<>").alias("n_symbols"), _count_of(F.col("text"), "!").alias("n_bangs"),
        F.size("lines").cast("long").alias("n_lines"), (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
    )
    c = b.select(
        *kept, "stratum", "n_symbols", "n_bangs", "n_lines", "n_dup_lines",
        F.size("words").cast("long").alias("n_words"), F.length(F.concat_ws("", "words")).cast("long").alias("word_chars"),
        F.when(F.size("hashes") > WINDOW, F.transform(F.sequence(F.lit(0), F.size("hashes") - WINDOW), lambda i: F.xxhash64(*(F.get("hashes", i + k) for k in range(WINDOW))))).alias("windows"),
    )
    # The sort is done only where hashes repeat, and in a projection of its own: a lambda would do it again for each element.
    pairs = F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i")))
    d = c.withColumn("ordered", F.when(F.size(F.array_distinct("windows")) < F.size("windows"), F.sort_array(pairs)))
    return d.select(
        *kept, "stratum", "n_words", "word_chars", "n_symbols", "n_bangs", "n_lines", "n_dup_lines",
        F.when(F.col("ordered").isNull(), F.lit(0).cast("long")).otherwise(_repeat_words(F.col("ordered"))).alias("n_repeat_words"),
    )


def _mille(part: str, whole: str) -> Column:
    return F.expr(f"{part} * 1000 div greatest({whole}, 1)")


#: Part and whole of each rule's value.
VALUES = {
    "symbols": ("n_symbols", "word_chars"),
    "lines": ("n_dup_lines", "n_lines"),
    "repeats": ("n_repeat_words", "n_words"),
    "length": ("word_chars", "n_words"),
    "bangs": ("n_bangs", "n_words"),
}


def binomial_tail(n: Column, k: Column, p: float) -> Column:
    """P(Bin(n, p) <= k): the last term by log-gamma, and those before it by their ratios, to where they are too small to count.

    Above the mean, where nothing is admitted, 1. So the work grows with the root of n only."""
    last = _log_gamma(n + 1) - _log_gamma(k + 1) - _log_gamma(n - k + 1) + k * F.log(F.lit(p)) + (n - k) * F.log1p(F.lit(-p))
    terms = F.least(k, (40 + 20 * F.sqrt(n * p * (1 - p))).cast("long"))
    ratios = F.aggregate(
        F.sequence(F.lit(0).cast("long"), terms),
        F.struct(F.lit(1.0).alias("term"), F.lit(0.0).alias("sum")),
        lambda a, i: F.struct((a["term"] * (k - i) / (n - k + i + 1) * ((1 - p) / p)).alias("term"), (a["sum"] + a["term"]).alias("sum")),
    )["sum"]
    return F.when((k >= n) | (k > n * p), F.lit(1.0)).otherwise(F.least(F.lit(1.0), F.exp(last) * ratios))


def _log_gamma(x: Column) -> Column:
    """Stirling's series ten steps up, and down again; right to about 1e-14 of the value."""
    y = x.cast("double") + 10
    series = (y - 0.5) * F.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y * y * y) + 1 / (1260 * y * y * y * y * y)
    return series - sum((F.log(x.cast("double") + i) for i in range(1, 10)), F.log(x.cast("double")))


def thresholds(counts: DataFrame, labels: DataFrame, risk: Risk) -> DataFrame:
    """stratum, rule, cutoff, good, bad, false_rejections, true_rejections, tail: the cutoff in force for each stratum and rule.

    Only a histogram over the fixed grid leaves the tasks, whatever the labels' number.
    """
    graded = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    held = counts.where(F.col("n_words") > 0).join(graded, "doc_id")
    bins = []
    for name, grid in risk.grids:
        value = _mille(*VALUES[name])
        passed = sum((F.when(value > c, 1).otherwise(0) for c in grid), F.lit(0))  # how many cutoffs it exceeds; the strict ones first
        bins.append(F.struct(F.lit(name).alias("rule"), passed.alias("over")))
    histogram = held.select("stratum", "quality", F.explode(F.array(*bins)).alias("x")).groupBy("stratum", F.col("x.rule").alias("rule"), F.col("x.over").alias("over")).agg(
        F.sum(F.when(F.col("quality") == 1, 1).otherwise(0)).alias("good"), F.sum(F.when(F.col("quality") != 1, 1).otherwise(0)).alias("bad")
    )
    steps = [(name, cut, len(grid) - i) for name, grid in risk.grids for i, cut in enumerate(grid)]  # exceeded if over >= len - i
    grid = histogram.sparkSession.createDataFrame(steps, "rule string, cutoff long, least int")
    tested = histogram.join(F.broadcast(grid), "rule").groupBy("stratum", "rule", "cutoff").agg(
        F.sum("good").alias("good"), F.sum("bad").alias("bad"),
        F.sum(F.when(F.col("over") >= F.col("least"), F.col("good")).otherwise(0)).alias("false_rejections"),
        F.sum(F.when(F.col("over") >= F.col("least"), F.col("bad")).otherwise(0)).alias("true_rejections"),
    ).withColumn("tail", binomial_tail(F.col("good"), F.col("false_rejections"), risk.share()))
    gain = F.col("true_rejections") - risk.cost * F.col("false_rejections")
    best = tested.where((F.col("tail") <= risk.level()) & (gain > 0)).groupBy("stratum", "rule").agg(F.max(F.struct(gain.alias("gain"), "cutoff", "good", "bad", "false_rejections", "true_rejections", "tail")).alias("b"))
    return best.select("stratum", "rule", "b.*")


def cutoffs(counts: DataFrame, labels: DataFrame, risk: Risk) -> DataFrame:
    """stratum and a cutoff for each rule (null: off): at most one row for each declared stratum and one for the rest."""
    cut = thresholds(counts, labels, risk)
    return staged(cut.groupBy("stratum").agg(*(F.max(F.when(F.col("rule") == n, F.col("cutoff"))).alias(f"cut_{n}") for n, _ in risk.grids)), "cutoffs")


def judged(counts: DataFrame, cuts: DataFrame, risk: Risk) -> DataFrame:
    """``counts`` with base_failed, rules_failed and kept."""
    base_failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    failed = F.array_sort(F.array_compact(F.array(*(F.when(_mille(*VALUES[n]) > F.col(f"cut_{n}"), F.lit(n)) for n, _ in risk.grids))))
    out = counts.join(F.broadcast(cuts), "stratum", "left").withColumns({"base_failed": base_failed, "rules_failed": failed})
    return out.withColumn("kept", ~F.col("base_failed") & (F.size("rules_failed") == 0))


def quality_rules(docs: DataFrame, labels: DataFrame, risk: Risk = Risk()) -> DataFrame:
    """doc_id, the base counts, base_failed, kept, and the rules failed: one row for each document."""
    counts = staged(counted(docs, risk), "quality")
    return judged(counts, cutoffs(counts, labels, risk), risk).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.array_join("rules_failed", ",").alias("rules_failed")
    )


def filtered(docs: DataFrame, labels: DataFrame, risk: Risk = Risk()) -> DataFrame:
    """The rows of ``docs`` that are kept, with all their columns, whatever their names. Rows are staged with their counts, which are
    made once: the thresholds read the counts alone, and the filter reads both."""
    counts = staged(counted(docs, risk, True), "quality")
    return judged(counts, cutoffs(counts, labels, risk), risk).where("kept").select(*named(docs))


def sql(risk: Risk = Risk()) -> str:
    """The same in DuckDB's SQL; the tail there by the log-gamma function."""
    steps = ", ".join(f"('{name}', {cut})" for name, grid in risk.grids for cut in grid)
    values = ", ".join(f"('{n}', {a} * 1000 // greatest({b}, 1))" for n, (a, b) in VALUES.items())
    strata = ", ".join(f"'{x}'" for x in risk.strata)
    a = risk.share()
    bare = "text"
    for sign in "#*$%&|<>":
        bare = f"replace({bare}, '{sign}', '')"
    return rf"""
WITH d AS (SELECT doc_id, CASE WHEN lang IN ({strata}) THEN lang ELSE 'other' END AS stratum, coalesce(text, '') AS text,
  regexp_extract_all(coalesce(text, ''), '{WORD}') AS words,
  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '{WORD}')) AS lines FROM documents),
win AS (SELECT doc_id, i, array_to_string(words[i:i+7], ' ') AS g FROM d, unnest(range(1, len(words) - 6)) AS t(i)),
rep AS (SELECT doc_id, i FROM win QUALIFY count(*) OVER (PARTITION BY doc_id, g) >= 2),
cov AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM rep, range(0, 8) AS t(j) GROUP BY doc_id),
c AS (SELECT d.doc_id, stratum, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars,
  (length(text) - length({bare}))::BIGINT AS n_symbols, (length(text) - length(replace(text, '!', '')))::BIGINT AS n_bangs,
  len(lines)::BIGINT AS n_lines, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words
  FROM d LEFT JOIN cov USING (doc_id)),
v AS (SELECT c.doc_id, c.stratum, u.rule, u.value FROM c, LATERAL (SELECT * FROM (VALUES {values}) AS x(rule, value)) AS u),
graded AS (SELECT doc_id, max(quality) AS quality FROM labels WHERE quality IS NOT NULL GROUP BY doc_id),
tested AS (SELECT v.stratum, v.rule, g.cutoff, count(*) FILTER (quality = 1) AS good, count(*) FILTER (quality = 1 AND value > cutoff) AS fr,
  count(*) FILTER (quality <> 1 AND value > cutoff) AS tr
  FROM v JOIN graded USING (doc_id) JOIN c USING (doc_id) JOIN (VALUES {steps}) AS g(rule, cutoff) ON g.rule = v.rule WHERE c.n_words > 0 GROUP BY ALL),
t2 AS (SELECT *, tr - {risk.cost} * fr AS gain, CASE WHEN fr >= good THEN 1 ELSE list_sum(list_transform(range(0, fr + 1),
  lambda j: exp(lgamma(good + 1) - lgamma(j + 1) - lgamma(good - j + 1) + j * ln({a!r}::DOUBLE) + (good - j) * ln(1 - {a!r}::DOUBLE)))) END AS tail FROM tested),
best AS (SELECT stratum, rule, cutoff FROM t2 WHERE tail <= {risk.level()!r}::DOUBLE AND gain > 0 QUALIFY row_number() OVER (PARTITION BY stratum, rule ORDER BY gain DESC, cutoff DESC) = 1),
bad AS (SELECT v.doc_id, list(v.rule ORDER BY v.rule) AS rules FROM v JOIN best USING (stratum, rule) WHERE v.value > best.cutoff GROUP BY v.doc_id),
j AS (SELECT c.*, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed, bad.rules FROM c LEFT JOIN bad USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND rules IS NULL AS kept,
  array_to_string(coalesce(rules, []), ',') AS rules_failed FROM j
"""

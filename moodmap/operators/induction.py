"""Corpora, frequencies, contrast scores, rankings and lexicons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import FROWNIES, MARKERS, SMILEYS, has_any, tokens


def build_corpora(msgs: DataFrame, conflict: str = "both", periods: dict[str, tuple[str, str]] | None = None) -> DataFrame:
    """Adds cls (pos, neg, neu) by the markers in the text.

    ``conflict``: a message with both kinds goes to both sets (two rows), to none, or to
    that of its last marker. ``periods``: half-open ranges of ts for each class."""
    text = F.col("text")
    smile, frown = has_any(text, SMILEYS), has_any(text, FROWNIES)
    last = F.element_at(tokens("text", ("marker",), lower=False), -1)
    by_last = F.when(last.isin(*SMILEYS), F.array(F.lit("pos"))).otherwise(F.array(F.lit("neg")))
    mixed = {"both": F.array(F.lit("pos"), F.lit("neg")), "drop": F.array().cast("array<string>"), "last": by_last}[conflict]
    classes = F.when(smile & frown, mixed).when(smile, F.array(F.lit("pos"))).when(frown, F.array(F.lit("neg"))).otherwise(F.array(F.lit("neu")))
    out = msgs.withColumn("cls", F.explode(classes))
    if periods:
        inside = F.lit(False)
        for cls, (lo, hi) in periods.items():
            inside = inside | ((F.col("cls") == cls) & (F.col("ts") >= F.lit(lo).cast("timestamp_ntz")) & (F.col("ts") < F.lit(hi).cast("timestamp_ntz")))
        out = out.where(inside)
    return out


def corpora_from_labels(labelled: DataFrame) -> DataFrame:
    """cls from a gold column of -1, 0, 1."""
    return labelled.withColumn("cls", F.when(F.col("gold") == 1, "pos").when(F.col("gold") == -1, "neg").otherwise("neu"))


def frequencies(msgs: DataFrame, count_mode: str = "occurrence", kinds: tuple[str, ...] = ("word",)) -> DataFrame:
    """word, f_pos, f_neg, f_neu: one pass, partial sums before the only shuffle; 'message' counts messages, not occurrences."""
    t = tokens("text", kinds)
    words = msgs.select("cls", F.explode(F.array_distinct(t) if count_mode == "message" else t).alias("word"))
    return words.groupBy("word").agg(*(F.count_if(F.col("cls") == c).alias(f"f_{c}") for c in ("pos", "neg", "neu")))


def contrast_score(f1: Column, f2: Column, smoothing: float = 0.5, formula: str = "sum") -> Column:
    """A two-sample frequency statistic. 'sum' divides the difference by the root of the sum; 'as_printed' by the root of the
    difference, which leaves the root of the difference and nothing where it is not positive."""
    a, b = f1 + F.lit(smoothing), f2 + F.lit(smoothing)
    if formula == "as_printed":
        return F.when(a > b, F.sqrt(F.greatest(a - b, F.lit(0.0))))
    return F.try_divide(a - b, F.sqrt(a + b))


def scored(freq: DataFrame, smoothing: float = 0.5, formula: str = "sum", include_neutral: bool = True, contrast: str = "pooled") -> DataFrame:
    """Adds score_pos and score_neg: each polarity against the other one and, unless left out, the neutral set.

    'pooled' adds the others' counts; 'rate' compares frequencies in a million of each set's tokens; 'pairwise_min' takes the
    smaller of the two single contrasts."""
    pos, neg, neu = F.col("f_pos").cast("double"), F.col("f_neg").cast("double"), F.col("f_neu").cast("double")
    if contrast == "rate":
        totals = freq.agg(*(F.sum(f"f_{c}").alias(f"n_{c}") for c in ("pos", "neg", "neu")))
        freq = freq.crossJoin(F.broadcast(totals))
        pos, neg, neu = (F.coalesce(F.try_divide(F.lit(1e6) * F.col(f"f_{c}").cast("double"), F.col(f"n_{c}").cast("double")), F.lit(0.0)) for c in ("pos", "neg", "neu"))
    if contrast == "pairwise_min" and include_neutral:
        s = lambda a, b: F.least(contrast_score(a, b, smoothing, formula), contrast_score(a, neu, smoothing, formula))
        return freq.withColumns({"score_pos": s(pos, neg), "score_neg": s(neg, pos)})
    rest = neu if include_neutral else F.lit(0.0)
    out = freq.withColumns({"score_pos": contrast_score(pos, neg + rest, smoothing, formula), "score_neg": contrast_score(neg, pos + rest, smoothing, formula)})
    return out.drop("n_pos", "n_neg", "n_neu")


def supported(freq: DataFrame, min_freq: int = 0, support: str = "both") -> DataFrame:
    """'both': frequent in both sentiment sets; 'either': in one at least."""
    pick = F.least if support == "both" else F.greatest
    return freq.where(pick("f_pos", "f_neg") >= min_freq)


def ranked(scores: DataFrame, polarity: int) -> DataFrame:
    """word, polarity, score, rank: the whole list. It sorts all words in one range; for the top use ``n_best``."""
    score = "score_pos" if polarity > 0 else "score_neg"
    kept = scores.where(F.col(score).isNotNull()).select("word", F.lit(polarity).alias("polarity"), F.col(score).alias("score"))
    return kept.withColumn("rank", F.row_number().over(Window.partitionBy("polarity").orderBy(F.desc("score"), "word")).cast("long"))


def listed(scores: DataFrame, polarity: int) -> DataFrame:
    """word, polarity, score of all words with a defined score, in no order."""
    score = "score_pos" if polarity > 0 else "score_neg"
    return scores.where(F.col(score).isNotNull() & ~F.isnan(score)).select("word", F.lit(polarity).alias("polarity"), F.col(score).alias("score"))


def top(scores: DataFrame, polarity: int, n: int) -> DataFrame:
    """word, polarity, score of the n best: heaps in the tasks, no full sort."""
    return listed(scores, polarity).orderBy(F.desc("score"), "word").limit(n)


def resolved(entries: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """A word of both lists keeps the polarity with the larger score; equal scores drop it. ``by``: columns that tell lexicons apart."""
    best = entries.groupBy(*by, "word").agg(F.max("score").alias("score"), F.max_by("polarity", "score").alias("polarity"), F.count("*").alias("n"), F.min("score").alias("least"))
    return best.where((F.col("n") == 1) | (F.col("least") < F.col("score"))).select(*by, "word", "polarity", "score")


def n_best(scores: DataFrame, n: int, min_freq: int = 0, support: str = "both") -> DataFrame:
    """word, polarity, score: the n best of each polarity (so up to 2n entries)."""
    kept = supported(scores, min_freq, support) if min_freq else scores
    return resolved(top(kept, 1, n).unionByName(top(kept, -1, n)))


def marker_lexicon(spark) -> DataFrame:
    """The baseline: the four markers only."""
    return spark.createDataFrame([(m, 1 if m in SMILEYS else -1) for m in MARKERS], "word string, polarity int")

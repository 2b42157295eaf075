"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def accuracy(pred: DataFrame, gold: str = "gold", verdict: str = "verdict") -> DataFrame:
    """n, correct, accuracy."""
    out = pred.agg(F.count("*").alias("n"), F.count_if(F.col(gold) == F.col(verdict)).alias("correct"))
    return out.withColumn("accuracy", F.try_divide(F.col("correct").cast("double"), F.col("n").cast("double")))


def majority_baseline(pred: DataFrame, gold: str = "gold") -> DataFrame:
    """The most frequent class and its share: a row to print beside every accuracy."""
    counts = pred.groupBy(gold).agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n").alias("total"))
    return counts.orderBy(F.desc("n"), gold).limit(1).crossJoin(total).select(F.col(gold).alias("gold"), "n", (F.col("n").cast("double") / F.col("total")).alias("accuracy"))


def wilson(correct: Column, n: Column, z: float = 1.96) -> tuple[Column, Column]:
    """Lower and upper end of the interval of a share."""
    p, n = correct.cast("double") / n, n.cast("double")
    middle, half = p + z * z / (2 * n), z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n))
    return (middle - half) / (1 + z * z / n), (middle + half) / (1 + z * z / n)


def with_interval(acc: DataFrame) -> DataFrame:
    low, high = wilson(F.col("correct"), F.col("n"))
    return acc.withColumns({"low": low, "high": high})


def confusion(pred: DataFrame, gold: str = "gold", verdict: str = "verdict") -> DataFrame:
    """gold, as_neg, as_neu, as_pos, recall, precision (of the gold class): one pass, then three rows."""
    table = pred.groupBy(F.col(gold).alias("gold")).pivot(verdict, [-1, 0, 1]).agg(F.count(F.lit(1)))
    rows = table.select("gold", *(F.coalesce(F.col(str(v)), F.lit(0)).cast("long").alias(n) for v, n in ((-1, "as_neg"), (0, "as_neu"), (1, "as_pos"))))
    sums = rows.agg(*(F.sum(c).alias(f"all_{c}") for c in ("as_neg", "as_neu", "as_pos")))
    own, every = (F.when(F.col("gold") == -1, F.col(f"{p}as_neg")).when(F.col("gold") == 0, F.col(f"{p}as_neu")).otherwise(F.col(f"{p}as_pos")).cast("double") for p in ("", "all_"))
    out = rows.crossJoin(F.broadcast(sums)).withColumns({"recall": F.try_divide(own, (F.col("as_neg") + F.col("as_neu") + F.col("as_pos")).cast("double")), "precision": F.try_divide(own, every)})
    return out.select("gold", "as_neg", "as_neu", "as_pos", "recall", "precision")


def lexicon_size(lexicon: DataFrame) -> DataFrame:
    return lexicon.groupBy("polarity").agg(F.count("*").alias("size"))


def corpus_sizes(corpora: DataFrame) -> DataFrame:
    return corpora.groupBy("cls").agg(F.count("*").alias("messages"))


def vocabulary_size(freq: DataFrame, exact: bool = True) -> DataFrame:
    """Distinct strings of the two sentiment sets."""
    ours = freq.where((F.col("f_pos") > 0) | (F.col("f_neg") > 0))
    return ours.agg((F.count("*") if exact else F.approx_count_distinct("word")).alias("words"))


def inspect(lexicon: DataFrame, words: DataFrame, gold: str = "gold", key: str = "doc_id") -> DataFrame:
    """word, polarity, n_pos, n_neu, n_neg, one_class: in how many messages of each class an entry stands. ``words``: key, word, gold."""
    seen = words.select(key, "word", gold).distinct().join(F.broadcast(lexicon.select("word", "polarity")), "word")
    out = seen.groupBy("word", "polarity").agg(*(F.count_if(F.col(gold) == v).alias(n) for v, n in ((1, "n_pos"), (0, "n_neu"), (-1, "n_neg"))))
    kinds = sum((F.when(F.col(n) > 0, 1).otherwise(0) for n in ("n_pos", "n_neu", "n_neg")), F.lit(0))
    return out.withColumn("one_class", kinds == 1)


def selection_gap(tuned: DataFrame, held_out: DataFrame) -> DataFrame:
    """Accuracy where a lexicon was selected, where it was not, and the difference."""
    return tuned.select(F.col("accuracy").alias("tuned")).crossJoin(held_out.select(F.col("accuracy").alias("held_out"))).withColumn("gap", F.col("tuned") - F.col("held_out"))


def text_split(text: str = "text") -> Column:
    """'dev' or 'test' by a hash of the text, so that copies stay on one side."""
    return F.when(F.conv(F.substring(F.md5(F.lower(F.trim(F.col(text)))), 1, 1), 16, 10).cast("int") < 8, "dev").otherwise("test")

"""Greedy incremental selection: a candidate stays if accuracy on the evaluation messages rises.

Spark finds every candidate's hits in one pass, packs them and sorts the candidates; the
choice itself is sequential, and reads the sorted candidates one partition after the other.
So the driver holds a few numbers for each evaluation message (``max_messages``, beyond which
the run stops with an error), and neither candidates nor hits are bounded. A candidate without
any hit that could make a verdict right is tried without reading its hits.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokens
from .classify import Rules, _signed, _with_before, hits

#: One message's hits of a word, as of a positive entry; a negative one's signs are the opposite.
PACKED = np.dtype([("key", "<i8"), ("last_at", "<i4"), ("plus", "<i4"), ("minus", "<i4"), ("last", "<i1")])


def decide(n_pos: np.ndarray, n_neg: np.ndarray, last: np.ndarray, rules: Rules) -> np.ndarray:
    one = np.sign(n_pos - n_neg)
    tie = last if rules.tie == "last" else 0
    mixed = {"majority": np.where(one == 0, tie, one), "neutral": 0, "last": last}[rules.mixed]
    return np.where((n_pos > 0) & (n_neg > 0), mixed, one)


@dataclass
class Selection:
    entries: list[tuple[str, int]] = field(default_factory=list)
    trace: list[tuple[int, str, int, int]] = field(default_factory=list)  # step, word, polarity, correct after it
    start_correct: int = 0
    messages: int = 0
    tried: int = 0  # candidates


def merged(pos: DataFrame, neg: DataFrame) -> DataFrame:
    """Candidates of both rankings, whole: word, polarity, score."""
    return pos.unionByName(neg).select("word", "polarity", "score")


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        lists = b.column("found")
        flat = lists.flatten()
        rows = np.empty(len(flat), PACKED)
        for name in PACKED.names:
            rows[name] = flat.field(name).to_numpy(zero_copy_only=False)
        at = np.concatenate(([0], np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))))
        packed = pa.array([rows[i:j].tobytes() for i, j in zip(at[:-1], at[1:], strict=True)], pa.binary())
        yield pa.RecordBatch.from_arrays([b.column("word"), b.column("up"), b.column("down"), packed], ["word", "up", "down", "packed"])


def packed_hits(evaluation: DataFrame, rules: Rules, key: str) -> DataFrame:
    """word, up, down, packed: each word's hits by message; up and down: whether a positive or negative entry can make a verdict right."""
    texts = evaluation.select(F.col(key).cast("long").alias("key"), "gold", "text").repartition("key")  # so the next grouping needs no shuffle
    rows = texts.select("key", "gold", tokens("text").alias("t")).select("key", "gold", F.posexplode(_with_before("t")).alias("pos", "t")).select("key", "gold", "pos", "t.*")
    sign = _signed(F.lit(1), F.coalesce("before", F.lit("")), F.col("word"), rules)
    signed = rows.where("word IS NOT NULL").select("key", "gold", "word", "pos", sign.alias("sign"))
    one = signed.groupBy("key", "gold", "word").agg(F.max("pos").alias("last_at"), F.count_if(F.col("sign") > 0).alias("plus"), F.count_if(F.col("sign") < 0).alias("minus"), F.max_by("sign", "pos").alias("last"))
    neutral = rules.mixed == "neutral" or (rules.mixed == "majority" and rules.tie != "last")  # hits can then make a message neutral

    def able(p: int):
        return F.lit(True) if neutral else F.bool_or(((F.col("gold") == p) & (F.col("plus") > 0)) | ((F.col("gold") == -p) & (F.col("minus") > 0)))

    found = F.struct("key", F.col("last_at").cast("int").alias("last_at"), F.col("plus").cast("int").alias("plus"), F.col("minus").cast("int").alias("minus"), F.col("last").cast("byte").alias("last"))
    words = one.groupBy("word").agg(able(1).alias("up"), able(-1).alias("down"), F.collect_list(found).alias("found"))
    return words.select("word", "up", "down", "found").mapInArrow(_pack, "word string, up boolean, down boolean, packed binary")


def incremental_select(candidates: DataFrame, evaluation: DataFrame, start: DataFrame | None = None, rules: Rules = Rules(), key: str = "doc_id", max_messages: int = 5_000_000) -> Selection:
    """``candidates``: word, polarity and nth, or else score (the best first, then by word and polarity, nth from 0); ``evaluation``: key
    (a whole number), text, gold; ``start``: word, polarity that are in from the first."""
    told = evaluation.select(F.col(key).cast("long").alias("key"), F.col("gold").cast("int").alias("gold")).limit(max_messages + 1).toArrow()
    if told.num_rows > max_messages:
        raise ValueError(f"more than {max_messages} evaluation messages")
    keys, gold = (told.column(c).to_numpy() for c in ("key", "gold"))
    order = np.argsort(keys)
    keys, gold = keys[order], gold[order].astype(np.int8)
    n_pos, n_neg, last_at = (np.zeros(len(keys), np.int32) for _ in range(3))
    last_at -= 1
    last = np.zeros(len(keys), np.int8)
    if start is not None:  # one row for each message at most
        first = hits(evaluation, start, rules, key).groupBy(F.col(key).cast("long").alias("key")).agg(F.count_if(F.col("sign") > 0).alias("plus"), F.count_if(F.col("sign") < 0).alias("minus"), F.max("pos").alias("last_at"), F.max_by("sign", "pos").alias("last")).toArrow()
        i = np.searchsorted(keys, first.column("key").to_numpy())
        n_pos[i], n_neg[i], last_at[i], last[i] = (first.column(c).to_numpy() for c in ("plus", "minus", "last_at", "last"))
    verdict = decide(n_pos, n_neg, last, rules)
    correct = int((verdict == gold).sum())
    out = Selection(start_correct=correct, messages=len(keys))
    given = "nth" in candidates.columns
    place = ["nth"] if given else [F.desc("score"), "word", "polarity"]
    able = F.when(F.col("polarity") > 0, F.col("up")).otherwise(F.col("down"))
    rows = candidates.join(packed_hits(evaluation, rules, key), "word", "left").withColumn("packed", F.when(able, F.col("packed"))).orderBy(*place).select("word", "polarity", "packed", *(["nth"] if given else []))
    chosen: set[str] = set()
    for r in rows.toLocalIterator(prefetchPartitions=True):
        nth = r["nth"] if given else out.tried
        out.tried += 1
        word, polarity = r["word"], r["polarity"]
        if r["packed"] is None or word in chosen:
            continue
        a = np.frombuffer(r["packed"], PACKED)
        i = np.searchsorted(keys, a["key"])
        plus, minus = (a["plus"], a["minus"]) if polarity > 0 else (a["minus"], a["plus"])
        pos, neg = n_pos[i] + plus, n_neg[i] + minus
        later = a["last_at"] > last_at[i]
        new_last = np.where(later, a["last"] * np.int8(polarity), last[i])
        new = decide(pos, neg, new_last, rules)
        gain = int((new == gold[i]).sum()) - int((verdict[i] == gold[i]).sum())
        if gain > 0:
            n_pos[i], n_neg[i], last[i], verdict[i] = pos, neg, new_last, new
            last_at[i] = np.maximum(last_at[i], a["last_at"])
            correct += gain
            chosen.add(word)
            out.entries.append((word, polarity))
            out.trace.append((nth, word, polarity, correct))
    return out


def first_round_gain(candidates: DataFrame, evaluation: DataFrame, rules: Rules = Rules(), key: str = "doc_id", entries: int = 10_000) -> DataFrame:
    """word, polarity, gain: the change in correct verdicts if a candidate alone joins the empty lexicon (declarative, any size)."""
    words = candidates.select("word").distinct().withColumn("polarity", F.lit(1))
    state = hits(evaluation, words, rules, key, entries).groupBy(key, "word").agg(F.count_if(F.col("sign") > 0).alias("plus"), F.count_if(F.col("sign") < 0).alias("minus"), F.max_by("sign", "pos").alias("last"))
    both = state.join(evaluation.select(key, "gold"), key).join(candidates.select("word", "polarity"), "word")
    major = F.when(F.col("plus") > F.col("minus"), 1).when(F.col("plus") < F.col("minus"), -1).otherwise(F.col("last") if rules.tie == "last" else F.lit(0))
    verdict = major * F.col("polarity")
    gain = F.when(verdict == F.col("gold"), 1).otherwise(0) - F.when(F.col("gold") == 0, 1).otherwise(0)
    return both.groupBy("word", "polarity").agg(F.sum(gain).alias("gain"))

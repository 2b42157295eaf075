"""Verdicts by lexicon hits: none, one polarity, majority, last hit on a tie, negation."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import MARKERS, NEGATORS, tokens

#: Lexicons up to so many entries are broadcast; larger ones are joined as Spark sees fit.
BROADCAST_ENTRIES = 200_000


@dataclass(frozen=True)
class Rules:
    mixed: str = "majority"  # or neutral, last
    tie: str = "last"  # or neutral
    negators: tuple[str, ...] = NEGATORS
    negate_markers: bool = True


def rule_grid() -> list[Rules]:
    """All switches of the rules."""
    return [Rules(m, t, n, k) for m, t, n, k in product(("majority", "neutral", "last"), ("last", "neutral"), (NEGATORS, ()), (True, False))]


def small(lexicon: DataFrame, entries: int) -> DataFrame:
    """With a broadcast hint if ``entries`` bounds its size."""
    return F.broadcast(lexicon) if entries <= BROADCAST_ENTRIES else lexicon


def _signed(polarity: Column, before: Column, word: Column, rules: Rules) -> Column:
    if not rules.negators:
        return polarity
    flip = before.isin(*rules.negators)
    if not rules.negate_markers:
        flip = flip & ~word.isin(*MARKERS)
    return F.when(flip, -polarity).otherwise(polarity)


def _with_before(t: str) -> Column:
    """word and before (the token before it, null at first). No lambda: one would make the tokens anew for each element. The last pair has
    no word; joins and lookups drop it."""
    return F.arrays_zip(F.col(t).alias("word"), F.concat(F.array(F.lit(None).cast("string")), F.col(t)).alias("before"))


def hits(msgs: DataFrame, lexicon: DataFrame, rules: Rules = Rules(), key: str = "msg_id", entries: int = 10_000) -> DataFrame:
    """key, pos, word, sign: every lexicon word in a message, flipped after a negator. The previous token is read inside the array,
    so no window is needed; texts are dropped before rows multiply."""
    rows = msgs.select(key, tokens("text").alias("t")).select(key, F.posexplode(_with_before("t")).alias("pos", "t")).select(key, "pos", "t.*")
    met = rows.join(small(lexicon.select("word", "polarity"), entries), "word")
    return met.select(key, "pos", "word", _signed(F.col("polarity"), F.coalesce("before", F.lit("")), F.col("word"), rules).alias("sign"))


def folded(found: DataFrame, key: str = "msg_id") -> DataFrame:
    """key, n_pos, n_neg, last_sign; partial sums keep the shuffle small."""
    return found.groupBy(key).agg(F.count_if(F.col("sign") > 0).alias("n_pos"), F.count_if(F.col("sign") < 0).alias("n_neg"), F.max_by("sign", "pos").alias("last_sign"))


def decided(n_pos: Column, n_neg: Column, last_sign: Column, rules: Rules = Rules()) -> Column:
    major = F.when(n_pos > n_neg, 1).when(n_pos < n_neg, -1)
    tie = last_sign if rules.tie == "last" else F.lit(0)
    mixed = {"majority": F.coalesce(major, tie), "neutral": F.lit(0), "last": last_sign}[rules.mixed]
    return F.when(n_pos + n_neg == 0, 0).when(n_neg == 0, 1).when(n_pos == 0, -1).otherwise(mixed).cast("int")


def classify(msgs: DataFrame, lexicon: DataFrame, rules: Rules = Rules(), key: str = "msg_id", entries: int = 10_000, keep: tuple[str, ...] = ()) -> DataFrame:
    """key, keep, n_pos, n_neg, last_sign, verdict: one row for each message; keys must be unique."""
    state = folded(hits(msgs, lexicon, rules, key, entries), key)
    n = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    out = msgs.select(key, *keep).join(state, key, "left").withColumns({"n_pos": n("n_pos"), "n_neg": n("n_neg"), "last_sign": F.coalesce("last_sign", F.lit(0)).cast("int")})
    return out.withColumn("verdict", decided(F.col("n_pos"), F.col("n_neg"), F.col("last_sign"), rules))


def classify_array(msgs: DataFrame, lexicon: DataFrame, rules: Rules = Rules(), key: str = "msg_id", keep: tuple[str, ...] = (), entries: int = 10_000) -> DataFrame:
    """The same without a shuffle, also on streams: the lexicon as one map in each row, for small lexicons."""
    if entries > BROADCAST_ENTRIES:
        raise ValueError("too large for a map")
    one = lexicon.agg(F.map_from_entries(F.collect_list(F.struct("word", "polarity"))).alias("lex"))
    paired = msgs.select(key, *keep, F.coalesce(tokens("text"), F.array().cast("array<string>")).alias("t")).crossJoin(F.broadcast(one))
    known = F.filter(_with_before("t"), lambda x: x["word"].isNotNull())
    signs = F.transform(known, lambda x: _signed(F.try_element_at("lex", x["word"]), F.coalesce(x["before"], F.lit("")), x["word"], rules))
    found = paired.select(key, *keep, F.array_compact(signs).alias("s"))
    n = lambda v: F.size(F.filter("s", lambda x: x == v)).cast("long")
    out = found.select(key, *keep, n(1).alias("n_pos"), n(-1).alias("n_neg"), F.coalesce(F.try_element_at("s", F.lit(-1)), F.lit(0)).cast("int").alias("last_sign"))
    return out.withColumn("verdict", decided(F.col("n_pos"), F.col("n_neg"), F.col("last_sign"), rules))


def ablation(msgs: DataFrame, lexicon: DataFrame, gold: str = "gold", key: str = "msg_id", entries: int = 10_000) -> DataFrame:
    """Accuracy of every rule setting from one pass over the tokens: each hit's sign is kept as it is, flipped, and flipped unless the
    word is a marker, and a message's sums of the three serve all settings."""
    rows = msgs.select(key, tokens("text").alias("t")).select(key, F.posexplode(_with_before("t")).alias("pos", "t")).select(key, "pos", "t.*")
    met = rows.join(small(lexicon.select("word", "polarity"), entries), "word")
    before = F.coalesce("before", F.lit(""))
    kinds = {(bool(n), m): Rules(negators=n, negate_markers=m) for n, m in ((NEGATORS, True), (NEGATORS, False), ((), True))}
    signs = {k: _signed(F.col("polarity"), before, F.col("word"), r) for k, r in kinds.items()}
    signed = met.select(key, "pos", *(s.alias(f"s{i}") for i, s in enumerate(signs.values())))
    sums = [x for i in range(len(kinds)) for x in (F.count_if(F.col(f"s{i}") > 0).alias(f"p{i}"), F.count_if(F.col(f"s{i}") < 0).alias(f"n{i}"), F.max_by(f"s{i}", "pos").alias(f"l{i}"))]
    state = msgs.select(key, gold).join(signed.groupBy(key).agg(*sums), key, "left")
    place = {k: i for i, k in enumerate(kinds)} | {(False, False): 2}  # without negators nothing flips
    z = lambda c: F.coalesce(F.col(c), F.lit(0))
    settings = []
    for r in rule_grid():
        i = place[bool(r.negators), r.negate_markers]
        names = (F.lit(r.mixed).alias("mixed"), F.lit(r.tie).alias("tie"), F.lit(bool(r.negators)).alias("negation"), F.lit(r.negate_markers).alias("negate_markers"))
        settings.append(F.struct(*names, decided(z(f"p{i}"), z(f"n{i}"), z(f"l{i}"), r).alias("verdict")))
    each = state.select(gold, F.explode(F.array(*settings)).alias("x")).select(gold, "x.*")
    return each.groupBy("mixed", "tie", "negation", "negate_markers").agg(F.count("*").alias("n"), F.count_if(F.col("verdict") == F.col(gold)).alias("correct"))

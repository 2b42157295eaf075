"""Tokens as columns: words, markers, hashtags and signs, in order."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The four markers and the two negators, with those of the test tables' languages.
SMILEYS, FROWNIES = (":-)", ":)"), (":-(", ":(")
MARKERS = SMILEYS + FROWNIES
NEGATORS = ("not", "no", "niet", "geen")
NEGATORS_ALL = (*NEGATORS, "nicht", "pas")

WORD = r"[\p{L}\p{N}]+"
KINDS = {"marker": "|".join(re.escape(m) for m in sorted(MARKERS, key=lambda m: (-len(m), m))), "hashtag": r"#[\p{L}\p{N}_]+", "word": WORD, "sign": r"[^\s\p{L}\p{N}]"}


def tokens(text: Column | str, kinds: tuple[str, ...] = ("marker", "word"), lower: bool = True) -> Column:
    """Tokens in order; markers are looked for first, so that they are not taken apart."""
    col = F.col(text) if isinstance(text, str) else text
    pattern = "|".join(KINDS[k] for k in KINDS if k in kinds)
    return F.regexp_extract_all(F.lower(col) if lower else col, F.lit(pattern), F.lit(0))


def is_word(token: Column | str) -> Column:
    """Strings without signs: what is ranked."""
    return (F.col(token) if isinstance(token, str) else token).rlike(rf"^{WORD}$")


def exploded(msgs: DataFrame, key: str = "msg_id", kinds: tuple[str, ...] = ("marker", "word"), carry: tuple[str, ...] = ()) -> DataFrame:
    """key, pos, word; the text is dropped before rows multiply."""
    return msgs.select(key, *carry, tokens("text", kinds).alias("t")).select(key, *carry, F.posexplode("t").alias("pos", "word"))


def has_any(text: Column, strings: tuple[str, ...]) -> Column:
    out = F.lit(False)
    for s in strings:
        out = out | text.contains(s)
    return out

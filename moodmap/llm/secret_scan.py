r"""Secret scans: base patterns, and a randomness test battery with length-aware false-discovery control (native).

Base spans: three patterns, leftmost and non-overlapping for each kind; positions
come from the lengths of matches and of the text between them.

The battery looks at every run of 20 or more characters of [A-Za-z0-9+/_-] with its
padding; name=value makes two runs. The
narrowest encoding that holds it (hexadecimal in either case, base32, base36,
base64 with its URL form) gives each character a value. Against uniform random
values it makes three tests: chi-squared uniformity (Wilson-Hilferty), runs above
and below the middle (Wald-Wolfowitz), and serial correlation at lag one. A run
that is consistent with random values in all three is a candidate. Evidence
against text is the likelihood ratio of uniform values over text's shares of
characters, which are those of all text and not only of the encoding's alphabet: that
text stays within a narrow one counts as evidence. It is the least of the ratios over
ordinary text, text of capitals and numbers, divided by the number of encodings, so an
e-value whose inverse is a p-value; it grows with length, so short runs cannot pass by
chance. The Benjamini-Hochberg step is done for each
band of lengths, over all tested runs of the corpus, on a histogram of tenths of
log10 (a table of fixed size); so the false-discovery share is limited in each
band, not only over all lengths. Added spans ('random') never overlap base ones.

Null or empty texts have no spans. Repeated rows are judged alike. Empty tables
give no rows. Other columns stay in ``redacted``, whatever their names.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import named, number_of, numbered, staged, whole_text

#: The base kinds in their order, with pattern, the group whose length counts, and its least length.
BASE = (
    ("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 6),
    ("access", r"AKIA[A-Z0-9]{16,}", 0, 20),  # runs are matched whole, so the length may stand in the pattern
    ("hex", r"[0-9a-f]{24,}", 0, 24),
)
KINDS = ("assign", "access", "hex", "random")
#: 20 or more characters with their padding; an equals sign with a value behind it parts two runs.
RUN = "(?:" + "|".join(rf"[A-Za-z0-9+/_-]{n}(?:={pad}(?![A-Za-z0-9+/_=-])){more}" for n, pad, more in (("{20,}+", "+", "?"), ("{19}", "+", ""), ("{18}", "{2,}", ""))) + ")"
SPAN = "array<struct<kind:string,start:int,end:int>>"
TOKENS = "array<struct<body:string,start:int,end:int>>"
#: Encodings from narrow to wide: name, pattern, alphabet.
ENCODINGS = (
    ("hex", "^[0-9a-f]+$", "0123456789abcdef"),
    ("HEX", "^[0-9A-F]+$", "0123456789ABCDEF"),
    ("base32", "^[A-Z2-7]+$", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("base36", "^[0-9a-z]+$", "0123456789abcdefghijklmnopqrstuvwxyz"),
    ("base64", "^[A-Za-z0-9+/]+$", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
)
#: Shares of character classes in ordinary text, in text of capitals, and in numbers with a few other characters.
TEXT_SHARES = (
    {"lower": 0.88, "upper": 0.05, "digit": 0.05, "sign": 0.02},
    {"lower": 0.05, "upper": 0.88, "digit": 0.05, "sign": 0.02},
    {"lower": 0.025, "upper": 0.025, "digit": 0.93, "sign": 0.02},
)
#: Letters' weights in running text, rounded from English, German, French and Spanish; digits and signs count alike.
LETTERS = dict(zip("abcdefghijklmnopqrstuvwxyz", (87, 14, 34, 48, 144, 14, 17, 30, 68, 4, 6, 45, 28, 76, 60, 20, 6, 66, 74, 68, 43, 11, 11, 2, 8, 5), strict=True))
BANDS = (20, 32, 64)
LIMIT_Z = 3.5
FDR = 0.001


def text_share(c: str, shares: dict[str, float]) -> float:
    """The share of a character in text."""
    kind = "lower" if c.islower() else "upper" if c.isupper() else "digit" if c.isdigit() else "sign"
    return shares[kind] * (LETTERS[c.lower()] / sum(LETTERS.values()) if c.isalpha() else 1 / {"digit": 10, "sign": 2}[kind])


def weights(shares: dict[str, float]) -> str:
    """SQL: for each encoding and value, log10 of the uniform share over the text's."""
    tables = (", ".join(f"{math.log10(1 / len(a) / text_share(c, shares)):.6f}D" for c in a) for _, _, a in ENCODINGS)
    return "array(" + ", ".join(f"array({t})" for t in tables) + ")"


def _matches(text: Column, pattern: str, group: int, build):
    """The matches with the text before each, and the step that turns them into build(match, group, start), in order."""
    parts = F.arrays_zip(
        F.split(text, pattern).alias("gap"),
        F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("hit"),
        F.regexp_extract_all(text, F.lit(pattern), F.lit(group)).alias("inner"),
    )

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        return F.struct(
            (start + F.coalesce(F.length(x["hit"]), F.lit(0))).alias("at"),
            F.when(x["hit"].isNotNull(), F.concat(acc["out"], F.array(build(x["hit"], x["inner"], start)))).otherwise(acc["out"]).alias("out"),
        )

    return parts, step


def _found(df: DataFrame, name: str, pattern: str, group: int, build, kind: str) -> DataFrame:
    """Adds column ``name``; the parts stand in a projection of their own."""
    parts, step = _matches(F.col("text"), pattern, group, build)
    df = df.withColumn("parts", F.when(F.col("text").rlike(pattern), parts))
    zero = F.struct(F.lit(0).alias("at"), F.from_json(F.lit("[]"), kind).alias("out"))
    return df.withColumn(name, F.coalesce(F.aggregate("parts", zero, step)["out"], F.from_json(F.lit("[]"), kind))).drop("parts")


def scanned(docs: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    """``keep`` (by their names in ``numbered(docs)``), base (spans) and tested (runs with encoding, evidence and the verdict of the battery)."""
    df = numbered(docs).select(*keep, whole_text(number_of(docs, "text")).alias("text"))
    for kind, pattern, group, least in BASE:
        df = _found(df, kind, pattern, group, lambda hit, inner, at, k=kind: F.struct(F.lit(k).alias("kind"), at.alias("start"), (at + F.length(hit)).cast("int").alias("end"), F.length(inner).alias("size")), SPAN.replace("end:int", "end:int,size:int"))
        df = df.withColumn(kind, F.expr(f"filter({kind}, x -> x.size >= {least})"))
    df = _found(df, "runs", RUN, 0, lambda hit, _, at: F.struct(hit.alias("body"), at.alias("start"), (at + F.length(hit)).alias("end")), TOKENS)
    base = F.array_sort(F.transform(F.concat(*(F.col(k) for k, *_ in BASE)), lambda x: F.struct(x["start"].alias("start"), _rank(x["kind"]).alias("rank"), x["end"].alias("end"), x["kind"].alias("kind"))))
    df = df.withColumn("base", F.transform(base, lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end")))).drop("text", *(k for k, *_ in BASE))
    for step in (_encoded, _valued, _summed, _judged):
        df = step(df)
    return df.select(*keep, "base", F.col("runs").alias("tested"))


def _rank(kind: Column) -> Column:
    return F.array_position(F.array(*(F.lit(k) for k in KINDS)), kind)


def _encoded(df: DataFrame) -> DataFrame:
    plain = "rtrim('=', translate(x.body, '-_', '+/'))"
    which = " ".join(f"WHEN {plain} RLIKE '{pattern}' THEN {i}" for i, (_, pattern, _) in enumerate(ENCODINGS))
    return df.withColumn("runs", F.expr(f"filter(transform(runs, x -> struct(x.start AS start, x.end AS end, {plain} AS body, CASE {which} ELSE -1 END AS code)), x -> x.code >= 0 AND length(x.body) >= {BANDS[0] - 2})"))


def _valued(df: DataFrame) -> DataFrame:
    alphabets = "array(" + ", ".join(f"'{a}'" for _, _, a in ENCODINGS) + ")"
    return df.withColumn("runs", F.expr(f"transform(runs, x -> struct(x.start, x.end, x.body, x.code, length(element_at({alphabets}, x.code + 1)) AS size, transform(sequence(1, length(x.body)), i -> instr(element_at({alphabets}, x.code + 1), substr(x.body, i, 1)) - 1) AS v))"))


def _summed(df: DataFrame) -> DataFrame:
    """Sums that the three tests need: squares of counts, runs, halves, and the lagged products."""
    return df.withColumn(
        "runs",
        F.expr(
            "transform(runs, x -> struct(x.start, x.end, x.body, x.code, cast(x.size AS double) AS a, cast(size(x.v) AS double) AS n,"
            " aggregate(array_distinct(x.v), 0D, (s, y) -> s + pow(size(filter(x.v, z -> z = y)), 2)) AS squares,"
            " cast(size(filter(x.v, z -> 2 * z >= x.size)) AS double) AS high,"
            " cast(size(filter(sequence(1, size(x.v) - 1), i -> (2 * x.v[i] >= x.size) <> (2 * x.v[i - 1] >= x.size))) + 1 AS double) AS changes,"
            " aggregate(x.v, 0D, (s, y) -> s + y) / size(x.v) AS mean, x.v,"
            f" least({', '.join(f'aggregate(x.v, 0D, (s, y) -> s + {weights(shares)}[x.code][y])' for shares in TEXT_SHARES)}) AS ratio))"
        ),
    ).withColumn(
        "runs",
        F.expr(
            "transform(runs, x -> struct(x.start, x.end, x.body, x.code, x.a, x.n, x.squares, x.high, x.changes, x.ratio,"
            " aggregate(x.v, 0D, (s, y) -> s + pow(y - x.mean, 2)) AS spread,"
            " aggregate(sequence(1, size(x.v) - 1), 0D, (s, i) -> s + (x.v[i] - x.mean) * (x.v[i - 1] - x.mean)) AS lagged))"
        ),
    )


def _judged(df: DataFrame) -> DataFrame:
    chi = "(pow(greatest(x.squares * x.a / x.n - x.n, 0D) / (x.a - 1), 1D / 3) - (1 - 2 / (9 * (x.a - 1)))) / sqrt(2 / (9 * (x.a - 1)))"
    pairs = "(2 * x.high * (x.n - x.high))"
    runs = f"(x.changes - 1 - {pairs} / x.n) / sqrt(greatest({pairs} * ({pairs} - x.n) / (x.n * x.n * (x.n - 1)), 1e-9D))"
    serial = "(x.lagged / greatest(x.spread, 1e-9D) + 1 / x.n) * sqrt(x.n)"
    evidence = f"x.ratio - {math.log10(len(ENCODINGS))!r}D"  # the encoding was picked among so many
    return df.withColumn(
        "runs",
        F.expr(
            f"transform(runs, x -> struct(x.start AS start, x.end AS end, x.code AS code,"
            f" ({chi} <= {LIMIT_Z} AND abs({runs}) <= {LIMIT_Z} AND abs({serial}) <= {LIMIT_Z}) AS random,"
            f" CASE {' '.join(f'WHEN x.end - x.start >= {b} THEN {i}' for i, b in reversed(list(enumerate(BANDS))))} ELSE 0 END AS band,"
            f" cast(greatest(least(floor(10 * ({evidence})), 400), 0) AS int) AS tenths))"
        ),
    )


def discovery_limits(found: DataFrame, q: float = FDR) -> DataFrame:
    """band, least: the tenths of log10 evidence from which the share of false discoveries stays within q.

    At most one row for each band comes out of at most 401 for each."""
    counts = found.select(F.explode("tested").alias("x")).groupBy(F.col("x.band").alias("band"), F.col("x.tenths").alias("tenths")).agg(F.count("*").alias("tested"), F.count_if("x.random").alias("random"))
    table = counts.groupBy("band").agg(F.collect_list(F.struct("tenths", "tested", "random")).alias("t"), F.sum("tested").alias("m"))
    above = table.select("band", "m", F.explode(F.transform("t", lambda x: F.struct(x["tenths"].alias("tenths"), F.aggregate("t", F.lit(0).cast("long"), lambda s, y: s + F.when(y["tenths"] >= x["tenths"], y["random"]).otherwise(0)).alias("at_least")))).alias("x"))
    return above.where(F.col("m") * F.pow(F.lit(10.0), -F.col("x.tenths") / 10) <= q * F.col("x.at_least")).groupBy("band").agg(F.min("x.tenths").alias("least"))


def secret_spans(docs: DataFrame, keep: tuple[str, ...], q: float = FDR) -> DataFrame:
    """``keep`` (by their names in ``numbered(docs)``), base and spans: arrays of (kind, start, end), by start, then kind, in code points."""
    found = staged(scanned(docs, keep), "scanned")
    limits = staged(discovery_limits(found, q), "limits").groupBy().agg(F.map_from_entries(F.collect_list(F.struct("band", "least"))).alias("least"))
    added = F.filter("tested", lambda x: x["random"] & (x["tenths"] >= F.coalesce(F.try_element_at("least", x["band"]), F.lit(10**6))) & ~F.exists("base", lambda b: (b["start"] < x["end"]) & (x["start"] < b["end"])))
    spans = F.concat("base", F.transform(added, lambda x: F.struct(F.lit("random").alias("kind"), x["start"].alias("start"), x["end"].alias("end"))))
    ordered = F.transform(F.array_sort(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), _rank(x["kind"]).alias("rank"), x["end"].alias("end"), x["kind"].alias("kind")))), lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end")))
    return found.join(F.broadcast(limits)).select(*keep, "base", ordered.alias("spans"))


def joined(spans: str) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def secret_report(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans: one row for each document."""
    n = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long")
    key = number_of(docs, "doc_id")
    return secret_spans(docs, (key,)).select(
        F.col(key).alias("doc_id"), n("assign").alias("n_assign"), n("access").alias("n_access"), n("hex").alias("n_hex"),
        F.sha2(joined("base"), 256).alias("base_sha256"), joined("spans").alias("spans"),
    )


def redacted(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """``docs`` with every span's characters replaced by ``mark`` (overlapping spans by one); other columns stay."""
    whole = F.col(number_of(docs, "text"))
    df = secret_spans(docs, tuple(numbered(docs).columns))
    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        gap = F.when(x["start"] >= acc["at"], F.concat(F.substring(whole, acc["at"] + 1, x["start"] - acc["at"]), F.lit(mark))).otherwise(F.lit(""))
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), F.concat(acc["out"], gap).alias("out"))

    df = df.withColumn("cut", F.when(F.size("spans") > 0, F.aggregate("spans", zero, step)))
    text = F.when(F.col("cut").isNull(), whole).otherwise(F.concat("cut.out", F.substring(whole, F.col("cut.at") + 1, F.length(whole))))
    return df.select(*named(docs, {"text": text}))

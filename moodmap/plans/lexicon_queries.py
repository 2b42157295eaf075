"""Queries on corpora, rankings, lexicons, verdicts and their measures, each with DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import FROWNIES, NEGATORS_ALL, SMILEYS, exploded, is_word, tokens
from ..operators import classify as cl
from ..operators import evaluate as ev
from ..operators import induction as ind
from ..operators import select as sel
from ..sources import sinks
from ..sources import tables as src

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: A hand-made list for the test tables: insult words, and frequent words as the other side.
NEGATIVE = ("idiot", "loser", "pathetic", "worthless", "scum", "moron", "disgusting", "clown", "stupid", "trash")
POSITIVE = ("anea", "hand", "thing", "sting", "pour", "esta", "lich", "here")
RULES = cl.Rules(negators=NEGATORS_ALL)


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _list(words) -> str:
    return ", ".join(f"'{w}'" for w in words)


# ---- SQL pieces -------------------------------------------------------------------------------------------------------
LAB = """lab AS (SELECT d.doc_id, d.text, d.lang, CASE WHEN toxic = 1 THEN -1 WHEN quality = 1 THEN 1 ELSE 0 END AS gold, quality, toxic
  FROM documents d LEFT JOIN labels l USING (doc_id))"""
MRK = f"""{LAB}, mrk AS (SELECT doc_id, gold, text || CASE WHEN doc_id % 10 = 9 THEN '' WHEN toxic = 1 THEN CASE WHEN doc_id % 2 = 1 THEN ' :(' ELSE ' :-(' END
  WHEN quality = 1 THEN CASE WHEN doc_id % 2 = 1 THEN ' :)' ELSE ' :-)' END ELSE '' END
  || CASE WHEN toxic IS NOT NULL AND doc_id % 17 = 0 THEN ' :)' ELSE '' END AS text FROM lab),
has AS (SELECT *, contains(text, ':)') OR contains(text, ':-)') AS smile, contains(text, ':(') OR contains(text, ':-(') AS frown FROM mrk)"""
WORDS = r"regexp_extract_all(lower(text), '[\p{L}\p{N}]+')"
MARKED_WORDS = r"regexp_extract_all(lower(text), ':\-\)|:\-\(|:\)|:\(|[\p{L}\p{N}]+')"


def _freq(mode: str = "occurrence") -> str:
    words = f"list_distinct({WORDS})" if mode == "message" else WORDS
    return f"""{LAB}, t AS (SELECT gold, unnest({words}) AS word FROM lab),
freq AS (SELECT word, count(*) FILTER (gold = 1) AS f_pos, count(*) FILTER (gold = -1) AS f_neg, count(*) FILTER (gold = 0) AS f_neu FROM t GROUP BY word)"""


def _score(a: str, b: str, smoothing: str = "0.5::DOUBLE", formula: str = "sum") -> str:
    x, y = f"({a} + {smoothing})", f"({b} + {smoothing})"
    if formula == "as_printed":
        return f"CASE WHEN {x} > {y} THEN sqrt(greatest({x} - {y}, 0::DOUBLE)) END"
    return f"CASE WHEN {x} + {y} = 0 THEN NULL ELSE ({x} - {y}) / sqrt({x} + {y}) END"


def _scores(smoothing: str = "0.5::DOUBLE", formula: str = "sum", neutral: bool = True, mode: str = "occurrence") -> str:
    rest = " + f_neu::DOUBLE" if neutral else ""
    p, n = (_score(f"{a}::DOUBLE", f"({b}::DOUBLE{rest})", smoothing, formula) for a, b in (("f_pos", "f_neg"), ("f_neg", "f_pos")))
    return f"{_freq(mode)}, sc AS (SELECT *, {p} AS score_pos, {n} AS score_neg FROM freq)"


def _nbest(n: int, k: int = 0, support: str = "both", mode: str = "occurrence", source: str = "sc") -> str:
    keep = f"{'least' if support == 'both' else 'greatest'}(f_pos, f_neg) >= {k}"
    return f"""e AS ((SELECT word, 1 AS polarity, score_pos AS score FROM {source} WHERE score_pos IS NOT NULL AND {keep} ORDER BY score DESC, word LIMIT {n})
UNION ALL (SELECT word, -1, score_neg FROM {source} WHERE score_neg IS NOT NULL AND {keep} ORDER BY score_neg DESC, word LIMIT {n})),
lex AS (SELECT word, arg_max(polarity, score)::INT AS polarity, max(score) AS score FROM e GROUP BY word HAVING count(*) = 1 OR min(score) < max(score))"""


def _hits(source: str, negators=NEGATORS_ALL, markers_flip: bool = True) -> str:
    """h: doc_id, pos, word, sign from a table lex and ``source``."""
    flip = f"coalesce(w[i - 1], '') IN ({_list(negators)})" if negators else "false"
    if not markers_flip:
        flip += f" AND w[i] NOT IN ({_list(SMILEYS + FROWNIES)})"
    return f"""tk AS (SELECT doc_id, {MARKED_WORDS} AS w FROM {source}), px AS (SELECT doc_id, i, w[i] AS word, {flip} AS flip FROM tk, unnest(range(1, len(w) + 1)) AS r(i)),
h AS (SELECT doc_id, i AS pos, px.word, CASE WHEN flip THEN -polarity ELSE polarity END AS sign FROM px JOIN lex USING (word)),
st AS (SELECT doc_id, count(*) FILTER (sign > 0) AS n_pos, count(*) FILTER (sign < 0) AS n_neg, arg_max(sign, pos) AS last_sign FROM h GROUP BY doc_id)"""


def _verdict(mixed: str = "majority", tie: str = "last") -> str:
    t = "last_sign" if tie == "last" else "0"
    m = {"majority": f"CASE WHEN n_pos > n_neg THEN 1 WHEN n_pos < n_neg THEN -1 ELSE {t} END", "neutral": "0", "last": "last_sign"}[mixed]
    return f"CASE WHEN n_pos + n_neg = 0 THEN 0 WHEN n_neg = 0 THEN 1 WHEN n_pos = 0 THEN -1 ELSE {m} END"


def _pred(source: str, mixed: str = "majority", tie: str = "last", negators=NEGATORS_ALL, markers_flip: bool = True) -> str:
    return f"""{_hits(source, negators, markers_flip)}, pred AS (SELECT s.doc_id, s.gold, coalesce(n_pos, 0) AS n_pos, coalesce(n_neg, 0) AS n_neg, coalesce(last_sign, 0)::INT AS last_sign,
({_verdict(mixed, tie).replace("n_pos", "coalesce(n_pos, 0)").replace("n_neg", "coalesce(n_neg, 0)").replace("last_sign", "coalesce(last_sign, 0)")})::INT AS verdict FROM {source} s LEFT JOIN st USING (doc_id))"""


MANUAL = f"lex AS (SELECT unnest([{_list(NEGATIVE)}]) AS word, -1 AS polarity UNION ALL SELECT unnest([{_list(POSITIVE)}]), 1)"
EMOTICONS = f"lex AS (SELECT unnest([{_list(SMILEYS)}]) AS word, 1 AS polarity UNION ALL SELECT unnest([{_list(FROWNIES)}]), -1)"
PLANTED = f"pl AS (SELECT doc_id, gold, CASE WHEN doc_id % 3 = 0 THEN regexp_replace(text, '\\b({'|'.join(NEGATIVE)})\\b', 'no \\1', 'g') ELSE text END AS text FROM lab)"


def manual(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(w, -1) for w in NEGATIVE] + [(w, 1) for w in POSITIVE], "word string, polarity int")


def planted(spark: SparkSession, sf: str) -> DataFrame:
    """Texts with a negator before every listed word, in every third document."""
    return src.labelled(spark, sf).withColumn("text", F.when(F.col("doc_id") % 3 == 0, F.regexp_replace("text", rf"\b({'|'.join(NEGATIVE)})\b", "no $1")).otherwise(F.col("text")))


def corpora(spark: SparkSession, sf: str) -> DataFrame:
    return ind.corpora_from_labels(src.labelled(spark, sf))


def freq(spark: SparkSession, sf: str, mode: str = "occurrence") -> DataFrame:
    return ind.frequencies(corpora(spark, sf), mode)


# ---- corpora, tokens, frequencies -------------------------------------------------------------------------------------
_conflict = {
    "both": "SELECT doc_id, unnest(CASE WHEN smile AND frown THEN ['pos', 'neg'] WHEN smile THEN ['pos'] WHEN frown THEN ['neg'] ELSE ['neu'] END) AS cls FROM has",
    "drop": "SELECT doc_id, CASE WHEN smile THEN 'pos' WHEN frown THEN 'neg' ELSE 'neu' END AS cls FROM has WHERE NOT (smile AND frown)",
    "last": r"SELECT doc_id, CASE WHEN smile AND frown THEN CASE WHEN regexp_extract_all(text, ':\-?[()]')[-1] IN (':)', ':-)') THEN 'pos' ELSE 'neg' END WHEN smile THEN 'pos' WHEN frown THEN 'neg' ELSE 'neu' END AS cls FROM has",
}
query("corpus_by_marker", f"WITH {MRK} {_conflict['both']}")(lambda s, d: ind.build_corpora(src.marked(s, d)).select("doc_id", "cls"))
for _how, _sql in _conflict.items():
    query(f"corpus_conflict_{_how}", f"WITH {MRK}, c AS ({_sql}) SELECT cls, count(*) AS messages FROM c GROUP BY cls")(lambda s, d, h=_how: ev.corpus_sizes(ind.build_corpora(src.marked(s, d), h)))

_PERIODS = {"pos": ("2024-01-01", "2024-02-01"), "neg": ("2024-01-01", "2024-02-01"), "neu": ("2024-01-16", "2024-01-17")}


@query(
    "corpus_period",
    f"""WITH {MRK}, m AS (SELECT e.ts, smile, frown FROM events e, (SELECT count(*) AS n FROM documents) c JOIN has ON has.doc_id = e.event_id % c.n),
c AS (SELECT ts, unnest(CASE WHEN smile AND frown THEN ['pos', 'neg'] WHEN smile THEN ['pos'] WHEN frown THEN ['neg'] ELSE ['neu'] END) AS cls FROM m)
SELECT cls, count(*) AS messages FROM c WHERE ts >= '2024-01-01' AND ts < '2024-02-01' AND (cls <> 'neu' OR (ts >= '2024-01-16' AND ts < '2024-01-17')) GROUP BY cls""",
)
def corpus_period(spark, sf):
    n = src.table(spark, sf, "documents").agg(F.count("*").alias("n"))
    e = src.table(spark, sf, "events").select("event_id", "ts").crossJoin(F.broadcast(n)).select("ts", (F.col("event_id") % F.col("n")).alias("doc_id"))
    return ev.corpus_sizes(ind.build_corpora(e.join(src.marked(spark, sf), "doc_id"), periods=_PERIODS))


query("corpus_by_label", f"WITH {LAB} SELECT CASE gold WHEN 1 THEN 'pos' WHEN -1 THEN 'neg' ELSE 'neu' END AS cls, count(*) AS messages FROM lab GROUP BY ALL")(lambda s, d: ev.corpus_sizes(corpora(s, d)))
query("tokenize", f"WITH {MRK} SELECT doc_id, {MARKED_WORDS} AS t FROM mrk")(lambda s, d: src.marked(s, d).select("doc_id", tokens("text").alias("t")))


@query("word_filter", r"WITH t AS (SELECT unnest(regexp_extract_all(lower(text), '#[\p{L}\p{N}_]+|[\p{L}\p{N}]+|[^\s\p{L}\p{N}]')) AS word FROM documents) SELECT regexp_full_match(word, '[\p{L}\p{N}]+') AS is_word, count(*) AS n FROM t GROUP BY 1")
def word_filter(spark, sf):
    t = src.table(spark, sf, "documents").select(F.explode(tokens("text", ("hashtag", "word", "sign"))).alias("word"))
    return t.groupBy(is_word("word").alias("is_word")).agg(F.count("*").alias("n"))


query("freq_table", f"WITH {_freq()} SELECT * FROM freq")(freq)
query("a_hash_partial", f"WITH {_freq()} SELECT sum(f_pos)::BIGINT AS f_pos, sum(f_neg)::BIGINT AS f_neg, sum(f_neu)::BIGINT AS f_neu FROM freq")(lambda s, d: freq(s, d).agg(*(F.sum(c).alias(c) for c in ("f_pos", "f_neg", "f_neu"))))
query("freq_message_mode", f"WITH {_freq('message')} SELECT * FROM freq")(lambda s, d: freq(s, d, "message"))

# ---- scores, rankings, lexicons ---------------------------------------------------------------------------------------
query("tscore_pos", f"WITH {_scores()} SELECT word, score_pos FROM sc")(lambda s, d: ind.scored(freq(s, d)).select("word", "score_pos"))
query("tscore_neg", f"WITH {_scores()} SELECT word, score_neg FROM sc")(lambda s, d: ind.scored(freq(s, d)).select("word", "score_neg"))
query("tscore_as_printed", f"WITH {_scores(formula='as_printed')} SELECT word, score_pos, score_neg FROM sc")(lambda s, d: ind.scored(freq(s, d), formula="as_printed").select("word", "score_pos", "score_neg"))
query("tscore_two_set", f"WITH {_scores(neutral=False)} SELECT word, score_pos, score_neg FROM sc")(lambda s, d: ind.scored(freq(s, d), include_neutral=False).select("word", "score_pos", "score_neg"))
query("tscore_nosmooth", f"WITH {_scores('0::DOUBLE')} SELECT word, score_pos, score_neg FROM sc")(lambda s, d: ind.scored(freq(s, d), smoothing=0.0).select("word", "score_pos", "score_neg"))
_rate = ", ".join(f"coalesce(1e6::DOUBLE * f_{c}::DOUBLE / nullif((sum(f_{c}) OVER ())::DOUBLE, 0), 0) AS r_{c}" for c in ("pos", "neg", "neu"))
query("tscore_rate", f"WITH {_freq()}, r AS (SELECT word, {_rate} FROM freq) SELECT word, {_score('r_pos', '(r_neg + r_neu)')} AS score_pos, {_score('r_neg', '(r_pos + r_neu)')} AS score_neg FROM r")(
    lambda s, d: ind.scored(freq(s, d), contrast="rate").select("word", "score_pos", "score_neg")
)
_f = {c: f"f_{c}::DOUBLE" for c in ("pos", "neg", "neu")}
query("tscore_pairwise_min", f"WITH {_freq()} SELECT word, least({_score(_f['pos'], _f['neg'])}, {_score(_f['pos'], _f['neu'])}) AS score_pos, least({_score(_f['neg'], _f['pos'])}, {_score(_f['neg'], _f['neu'])}) AS score_neg FROM freq")(
    lambda s, d: ind.scored(freq(s, d), contrast="pairwise_min").select("word", "score_pos", "score_neg")
)
query(
    "rank_lists",
    f"WITH {_scores()} SELECT word, 1 AS polarity, score_pos AS score, row_number() OVER (ORDER BY score_pos DESC, word) AS rank FROM sc UNION ALL SELECT word, -1, score_neg, row_number() OVER (ORDER BY score_neg DESC, word) FROM sc",
)(lambda s, d: ind.ranked(ind.scored(freq(s, d)), 1).unionByName(ind.ranked(ind.scored(freq(s, d)), -1)))
for _name, _n, _k, _support, _mode in (("lex_nbest", 100, 0, "both", "occurrence"), ("lex_nbest_t5", 100, 5, "both", "occurrence"), ("lex_nbest_t10", 100, 10, "both", "occurrence"), ("lex_nbest_either", 100, 5, "either", "message"), ("baseline_nbest0", 1000, 0, "both", "message"), ("lex_conflict", 3000, 5, "either", "occurrence")):
    query(_name, f"WITH {_scores(mode=_mode)}, {_nbest(_n, _k, _support)} SELECT word, polarity, score FROM lex")(lambda s, d, n=_n, k=_k, u=_support, m=_mode: ind.n_best(ind.scored(freq(s, d, m)), n, k, u))
query("s_topk", f"WITH {_scores()} SELECT word, -1 AS polarity, score_neg AS score FROM sc ORDER BY score_neg DESC, word LIMIT 25")(lambda s, d: ind.top(ind.scored(freq(s, d)), -1, 25))
query("lex_manual", f"WITH {MANUAL}, found AS (SELECT DISTINCT unnest({WORDS}) AS word FROM documents) SELECT word, polarity FROM lex JOIN found USING (word)")(
    lambda s, d: src.table(s, d, "documents").select(F.explode(tokens("text", ("word",))).alias("word")).join(F.broadcast(manual(s)), "word").select("word", "polarity").distinct()
)
query("lexicon_size", f"WITH {_scores()}, {_nbest(100)} SELECT polarity, count(*) AS size FROM lex GROUP BY polarity")(lambda s, d: ev.lexicon_size(ind.n_best(ind.scored(freq(s, d)), 100)))

# ---- verdicts ---------------------------------------------------------------------------------------------------------
KEEP = ("gold",)
_OUT = "SELECT doc_id, n_pos, n_neg, last_sign, verdict FROM pred"


def _classified(s, d, rules=RULES, docs=src.labelled, lex=manual):
    return cl.classify(docs(s, d), lex(s), rules, "doc_id", 10_000, KEEP)


def _out(df: DataFrame) -> DataFrame:
    return df.select("doc_id", "n_pos", "n_neg", "last_sign", "verdict")


query("classify", f"WITH {LAB}, {MANUAL}, {_pred('lab')} {_OUT}")(lambda s, d: _out(_classified(s, d)))
query("classify_array", f"WITH {LAB}, {MANUAL}, {_pred('lab')} {_OUT}")(lambda s, d: _out(cl.classify_array(src.labelled(s, d), manual(s), RULES, "doc_id", KEEP)))
query("baseline_manual", f"WITH {LAB}, {MANUAL}, {_pred('lab')} SELECT count(*) AS n, count(*) FILTER (gold = verdict) AS correct, count(*) FILTER (gold = verdict)::DOUBLE / count(*) AS accuracy FROM pred")(lambda s, d: ev.accuracy(_classified(s, d)))
query("rule_none_neutral", f"WITH {LAB}, {MANUAL}, {_pred('lab')} SELECT verdict, count(*) AS n FROM pred WHERE n_pos + n_neg = 0 GROUP BY 1")(lambda s, d: _classified(s, d).where("n_pos + n_neg = 0").groupBy("verdict").agg(F.count("*").alias("n")))
query("rule_single", f"WITH {LAB}, {MANUAL}, {_pred('lab')} SELECT sign(n_pos - n_neg)::INT AS side, verdict, count(*) AS n FROM pred WHERE (n_pos = 0) <> (n_neg = 0) GROUP BY ALL")(
    lambda s, d: _classified(s, d).where("(n_pos = 0) <> (n_neg = 0)").groupBy(F.expr("cast(sign(n_pos - n_neg) AS int)").alias("side"), "verdict").agg(F.count("*").alias("n"))
)
for _name, _mixed, _tie in (("rule_majority", "majority", "neutral"), ("rule_last_tie", "majority", "last"), ("rule_mixed_last", "last", "last"), ("rule_mixed_neutral", "neutral", "last")):
    query(_name, f"WITH {LAB}, {MANUAL}, {_pred('lab', _mixed, _tie)} SELECT doc_id, verdict FROM pred")(lambda s, d, m=_mixed, t=_tie: _classified(s, d, cl.Rules(m, t, NEGATORS_ALL)).select("doc_id", "verdict"))
query("rule_negation", f"WITH {LAB}, {PLANTED}, {MANUAL}, {_pred('pl')} {_OUT}")(lambda s, d: _out(_classified(s, d, docs=planted)))
query("rule_no_negation", f"WITH {LAB}, {PLANTED}, {MANUAL}, {_pred('pl', negators=())} {_OUT}")(lambda s, d: _out(_classified(s, d, cl.Rules(negators=()), docs=planted)))
_abl = " UNION ALL ".join(
    f"SELECT * FROM (WITH {LAB}, {PLANTED}, {MANUAL}, {_pred('pl', m, t, n, k)} SELECT '{m}' AS mixed, '{t}' AS tie, {str(bool(n)).lower()} AS negation, {str(k).lower()} AS negate_markers, count(*) AS n, count(*) FILTER (gold = verdict) AS correct FROM pred)"
    for m in ("majority", "neutral", "last") for t in ("last", "neutral") for n in (cl.NEGATORS, ()) for k in (True, False)
)
query("rule_ablation", _abl)(lambda s, d: cl.ablation(planted(s, d), manual(s), "gold", "doc_id"))
query("baseline_emoticons", f"WITH {MRK}, {EMOTICONS}, {_pred('mrk')} SELECT count(*) AS n, count(*) FILTER (gold = verdict) AS correct, count(*) FILTER (gold = verdict)::DOUBLE / count(*) AS accuracy FROM pred")(
    lambda s, d: ev.accuracy(cl.classify(src.marked(s, d), ind.marker_lexicon(s), RULES, "doc_id", 4, KEEP))
)
query("baseline_majority", f"WITH {LAB} SELECT gold, count(*) AS n, count(*)::DOUBLE / (SELECT count(*) FROM lab) AS accuracy FROM lab GROUP BY gold ORDER BY n DESC, gold LIMIT 1")(lambda s, d: ev.majority_baseline(src.labelled(s, d)))
query("manual_annotation", f"WITH {LAB} SELECT doc_id, gold FROM lab")(lambda s, d: src.labelled(s, d).select("doc_id", "gold"))


@query("baseline_learner")
def baseline_learner(spark, sf):
    """The supervised reference: naive Bayes on hashed words, trained on one half by text hash and scored on the other."""
    from pyspark.ml.classification import NaiveBayes
    from pyspark.ml.feature import HashingTF

    df = src.labelled(spark, sf).select("doc_id", (F.col("gold") + 1).cast("double").alias("label"), tokens("text", ("word",)).alias("t"), ev.text_split().alias("part"))
    x = HashingTF(numFeatures=1 << 16, inputCol="t", outputCol="features").transform(df)
    model = NaiveBayes().fit(x.where("part = 'dev'"))
    pred = model.transform(x.where("part = 'test'")).select((F.col("label") - 1).cast("int").alias("gold"), (F.col("prediction") - 1).cast("int").alias("verdict"))
    return ev.accuracy(pred)


# ---- measures ---------------------------------------------------------------------------------------------------------
_ACC = "count(*) AS n, count(*) FILTER (gold = verdict) AS correct, count(*) FILTER (gold = verdict)::DOUBLE / count(*) AS accuracy"
query("accuracy", f"WITH {LAB}, {MANUAL}, {_pred('lab')} SELECT {_ACC} FROM pred")(lambda s, d: ev.accuracy(_classified(s, d)))
query(
    "intervals",
    f"""WITH {LAB}, {MANUAL}, {_pred('lab')}, a AS (SELECT {_ACC} FROM pred), b AS (SELECT *, 1.96::DOUBLE AS z, correct::DOUBLE / n AS p FROM a)
SELECT n, correct, accuracy, (p + z * z / (2 * n) - z * sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n) AS low, (p + z * z / (2 * n) + z * sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n) AS high FROM b""",
)(lambda s, d: ev.with_interval(ev.accuracy(_classified(s, d))))
_conf = ", ".join(f"count(*) FILTER (verdict = {v}) AS {n}" for v, n in ((-1, "as_neg"), (0, "as_neu"), (1, "as_pos")))
for _name in ("confusion",):
    query(
        _name,
        f"""WITH {LAB}, {MANUAL}, {_pred('lab')}, c AS (SELECT gold, {_conf} FROM pred GROUP BY gold), o AS (SELECT *, CASE gold WHEN -1 THEN as_neg WHEN 0 THEN as_neu ELSE as_pos END AS own,
CASE gold WHEN -1 THEN sum(as_neg) OVER () WHEN 0 THEN sum(as_neu) OVER () ELSE sum(as_pos) OVER () END AS every FROM c)
SELECT gold, as_neg, as_neu, as_pos, own::DOUBLE / (as_neg + as_neu + as_pos) AS recall, own::DOUBLE / nullif(every, 0) AS precision FROM o""",
    )(lambda s, d: ev.confusion(_classified(s, d)))
query("a_pivot", f"WITH {LAB} SELECT lang, count(*) FILTER (gold = -1) AS neg, count(*) FILTER (gold = 0) AS neu, count(*) FILTER (gold = 1) AS pos FROM lab GROUP BY lang")(
    lambda s, d: src.labelled(s, d).groupBy("lang").pivot("gold", [-1, 0, 1]).count().select("lang", *(F.coalesce(F.col(str(g)), F.lit(0)).cast("long").alias(n) for g, n in ((-1, "neg"), (0, "neu"), (1, "pos"))))
)
query("corpus_sizes", f"WITH {LAB} SELECT CASE gold WHEN 1 THEN 'pos' WHEN -1 THEN 'neg' ELSE 'neu' END AS cls, count(*) AS messages FROM lab GROUP BY ALL")(lambda s, d: ev.corpus_sizes(corpora(s, d)))
query("vocabulary_size", f"WITH {_freq()} SELECT count(*) AS words FROM freq WHERE f_pos > 0 OR f_neg > 0")(lambda s, d: ev.vocabulary_size(freq(s, d)))
query("inspect_lexicon", f"WITH {LAB}, {MANUAL}, t AS (SELECT DISTINCT doc_id, gold, unnest({WORDS}) AS word FROM lab), i AS (SELECT word, polarity, count(*) FILTER (gold = 1) AS n_pos, count(*) FILTER (gold = 0) AS n_neu, count(*) FILTER (gold = -1) AS n_neg FROM t JOIN lex USING (word) GROUP BY ALL) SELECT *, (n_pos > 0)::INT + (n_neu > 0)::INT + (n_neg > 0)::INT = 1 AS one_class FROM i")(
    lambda s, d: ev.inspect(manual(s), exploded(src.labelled(s, d), "doc_id", ("word",), ("gold",)))
)
query("rehydrate", "SELECT CASE WHEN d.doc_id IS NULL THEN 'missing' ELSE 'found' END AS state, count(*) AS n FROM events e LEFT JOIN documents d ON d.doc_id = e.event_id GROUP BY ALL")(
    lambda s, d: src.table(s, d, "events").select(F.col("event_id").alias("doc_id")).join(src.table(s, d, "documents").select("doc_id", F.lit(1).alias("there")), "doc_id", "left").groupBy(F.when(F.col("there").isNull(), "missing").otherwise("found").alias("state")).agg(F.count("*").alias("n"))
)

# ---- incremental selection and the table of lexicons ------------------------------------------------------------------
def _split(docs: DataFrame, part: str) -> DataFrame:
    return docs.withColumn("part", ev.text_split()).where(F.col("part") == part)


def balanced(docs: DataFrame, part: str, most: int = 600) -> DataFrame:
    """The first messages of each class in a half, in equal numbers, ``most`` at most: heaps pick the ids, which are few and broadcast."""
    half = _split(docs, part).select("doc_id", "gold")
    first = [half.where(F.col("gold") == g).orderBy("doc_id").limit(most) for g in (-1, 0, 1)]
    some = first[0].unionByName(first[1]).unionByName(first[2])
    k = some.groupBy("gold").agg(F.count("*").alias("n")).agg(F.min("n").alias("k"))
    nth = some.withColumn("nth", F.row_number().over(Window.partitionBy("gold").orderBy("doc_id")))
    ids = nth.crossJoin(F.broadcast(k)).where("nth <= k").select("doc_id")
    return docs.join(F.broadcast(ids), "doc_id", "left_semi").withColumn("part", F.lit(part))


def _candidates(spark, sf) -> DataFrame:
    """Both whole rankings, from message counts of the development half only."""
    sc = ind.scored(ind.frequencies(_split(corpora(spark, sf), "dev"), "message"))
    return sel.merged(ind.listed(sc, 1), ind.listed(sc, -1))


def _trace(spark, out: sel.Selection) -> DataFrame:
    rows = [(int(n), w, p, c, out.messages) for n, w, p, c in out.trace]
    return spark.createDataFrame(rows, "nth int, word string, polarity int, correct int, messages int")


@query("lex_incremental")
def lex_incremental(spark, sf):
    """Tuned on the scored messages, as described: the test half's balanced set; see incremental_heldout for the sound figure."""
    return _trace(spark, sel.incremental_select(_candidates(spark, sf), balanced(src.labelled(spark, sf), "test"), rules=RULES))


@query("lex_incremental_emoticons")
def lex_incremental_emoticons(spark, sf):
    return _trace(spark, sel.incremental_select(_candidates(spark, sf), balanced(src.marked(spark, sf), "test"), ind.marker_lexicon(spark), RULES))


def _chosen(spark, out: sel.Selection, start: DataFrame | None = None) -> DataFrame:
    lex = spark.createDataFrame(out.entries, "word string, polarity int")
    return lex.unionByName(start) if start is not None else lex


@query("incremental_heldout")
def incremental_heldout(spark, sf):
    """Selected on the balanced set of the development half, scored there and on that of the test half: the gap is the price of tuning."""
    return _gap(spark, sf, "dev", "test")


@query("selection_gap")
def selection_gap(spark, sf):
    """The other way round, as described: tuned on the test set, and what the lexicon is worth on messages it has not seen."""
    return _gap(spark, sf, "test", "dev")


def _gap(spark, sf, tuned: str, other: str) -> DataFrame:
    docs = src.labelled(spark, sf)
    out = sel.incremental_select(_candidates(spark, sf), balanced(docs, tuned), rules=RULES)
    return ev.selection_gap(*(ev.accuracy(cl.classify(balanced(docs, p), _chosen(spark, out), RULES, "doc_id", len(out.entries), KEEP)) for p in (tuned, other)))


_DEV = "dev AS (SELECT *, CASE WHEN ('0x' || md5(lower(trim(text)))[1])::INT < 8 THEN 'dev' ELSE 'test' END AS part FROM lab)"


@query(
    "incremental_first_gain",
    f"""WITH {LAB}, lex AS (SELECT unnest([{_list(NEGATIVE + POSITIVE)}]) AS word, 1 AS polarity), {_hits('lab')},
s AS (SELECT doc_id, word, count(*) FILTER (sign > 0) AS plus, count(*) FILTER (sign < 0) AS minus, arg_max(sign, pos) AS last FROM h GROUP BY ALL),
c AS (SELECT unnest([{_list(NEGATIVE)}]) AS word, -1 AS polarity UNION ALL SELECT unnest([{_list(POSITIVE)}]), 1)
SELECT word, c.polarity::INT AS polarity, sum((CASE WHEN plus > minus THEN 1 WHEN plus < minus THEN -1 ELSE last END * c.polarity = gold)::INT - (gold = 0)::INT)::BIGINT AS gain FROM s JOIN lab USING (doc_id) JOIN c USING (word) GROUP BY ALL""",
)
def incremental_first_gain(spark, sf):
    return sel.first_round_gain(manual(spark), src.labelled(spark, sf), RULES)


def _size_grid(most: int) -> list[int]:
    """1, 3, 10 and so on, and the whole ranking of ``most`` words."""
    sizes = (n * 10**i for i in range(len(str(most))) for n in (1, 3))
    return [*(n for n in sizes if n < most), max(most, 1)]


def _swept(spark, sf, sizes=None, thresholds=(0, 5, 10), docs: DataFrame | None = None) -> DataFrame:
    """size_each, min_freq, part, with the measures of each lexicon, its entries and the number of sizes tried at its threshold."""
    docs = src.labelled(spark, sf) if docs is None else docs
    sc = ind.scored(ind.frequencies(_split(corpora(spark, sf), "dev"), "message")).cache()
    counts = sc.agg(*(F.count_if(F.least("f_pos", "f_neg") >= k) for k in thresholds)).first()
    pairs = [(n, k) for k, most in zip(thresholds, counts, strict=True) for n in (sizes or _size_grid(most))]
    grid = spark.createDataFrame([(n, k, sum(k == j for _, j in pairs)) for n, k in pairs], "size_each int, min_freq int, n_configs int")
    lists = None
    for k in thresholds:
        for p in (1, -1):
            one = ind.ranked(ind.supported(sc, k) if k else sc, p).withColumn("min_freq", F.lit(k))
            lists = one if lists is None else lists.unionByName(one)
    inside = lists.join(F.broadcast(grid), (lists["min_freq"] == grid["min_freq"]) & (lists["rank"] <= grid["size_each"])).select(grid["size_each"], grid["min_freq"], "word", "polarity", "score")
    lex = ind.resolved(inside, ("size_each", "min_freq"))
    entries = lex.groupBy("size_each", "min_freq").agg(F.count("*").alias("entries"))
    words = lex.groupBy("word").agg(F.lit(1).alias("polarity"), F.collect_list(F.struct("size_each", "min_freq", F.col("polarity").alias("p"))).alias("x"))
    rows = cl.hits(docs, words, RULES, "doc_id", 10**9)  # the whole vocabulary isn't broadcast
    found = rows.join(words.select("word", "x"), "word").select("doc_id", "pos", "sign", F.explode("x").alias("x")).select("doc_id", "pos", "x.*", (F.col("sign") * F.col("x.p")).alias("sign"))
    state = found.groupBy("size_each", "min_freq", "doc_id").agg(F.count_if(F.col("sign") > 0).alias("n_pos"), F.count_if(F.col("sign") < 0).alias("n_neg"), F.max_by("sign", "pos").alias("last_sign"))
    base = docs.select("doc_id", "gold", ev.text_split().alias("part")).crossJoin(F.broadcast(grid))
    z = lambda c: F.coalesce(c, F.lit(0))
    all_ = base.join(state, ["size_each", "min_freq", "doc_id"], "left").withColumn("verdict", cl.decided(z("n_pos"), z("n_neg"), z("last_sign"), RULES))
    share = lambda g: F.count_if(F.col("gold") == g).cast("double") / F.count("*")
    out = all_.groupBy("size_each", "min_freq", "n_configs", "part").agg(F.count("*").alias("n"), F.count_if(F.col("verdict") == F.col("gold")).alias("correct"), F.count_if(F.col("gold") == 0).alias("neutral"), F.greatest(*(share(g) for g in (-1, 0, 1))).alias("majority"))
    out = out.join(F.broadcast(entries), ["size_each", "min_freq"], "left").withColumn("entries", z("entries"))
    return out.withColumns({"accuracy": F.col("correct").cast("double") / F.col("n"), "neutral_share": F.col("neutral").cast("double") / F.col("n")})


@query("sweep_nbest")
def sweep_nbest(spark, sf, sizes=None, thresholds=(0, 5, 10)):
    """Accuracy on both halves for each size and threshold of lexicons from the development half, up to the whole supported ranking;
    frequencies are counted once and tokens are read once, for all configurations. The majority share stands beside each."""
    return _swept(spark, sf, sizes, thresholds).select("size_each", "min_freq", "part", "n", "correct", "neutral", "accuracy", "neutral_share")


def _best_of_sweep(spark, sf, docs: DataFrame | None = None) -> DataFrame:
    """The rows of n-best lexicons: at each threshold the size that is best on the development half, the smaller one of equals; and what
    the size that is best on the test half reaches there."""
    of = lambda p, c: F.max(F.when(F.col("part") == p, F.col(c)))
    both = _swept(spark, sf, docs=docs).groupBy("min_freq", "size_each", "entries", "n_configs").agg(of("dev", "accuracy").alias("acc_tuned"), of("test", "accuracy").alias("acc_held_out"), of("test", "n").alias("n_held_out"), of("test", "majority").alias("acc_majority"))
    row = F.struct(F.col("entries").alias("size"), "acc_tuned", "acc_held_out", "n_held_out", "acc_majority", "n_configs")
    best = both.groupBy("min_freq").agg(F.max_by(row, F.struct("acc_tuned", -F.col("size_each"))).alias("x"), F.max("acc_held_out").alias("acc_tuned_on_test"))
    return best.select(F.concat(F.lit("n-best, threshold "), "min_freq").alias("name"), "x.*", "acc_tuned_on_test")


@query("w_table1")
def w_table1(spark, sf):
    """The seven lexicons on the balanced sets of both halves: name, size, acc_tuned (development set), acc_held_out (test set) with its
    interval, the largest class's share, how many configurations were tried, and the accuracy of what is tuned on the test set itself."""
    plain, marked = (f(spark, sf).select("doc_id", "text", "gold") for f in (src.labelled, src.marked))
    sets = {k: {p: sinks.stored(balanced(docs, p), "evaluation") for p in ("dev", "test")} for k, docs in (("plain", plain), ("marked", marked))}
    cands = sinks.stored(_candidates(spark, sf), "candidates")
    start = ind.marker_lexicon(spark)
    rows = [("emoticons", start, "marked", 1, None), ("manual", manual(spark), "plain", 1, None)]
    for name, kind, first in (("incremental", "plain", None), ("incremental with emoticons", "marked", start)):
        dev, test = (sel.incremental_select(cands, sets[kind][p], first, RULES) for p in ("dev", "test"))
        rows.append((name, _chosen(spark, dev, first), kind, dev.tried, (test.trace[-1][-1] if test.trace else test.start_correct) / max(1, test.messages)))
    out = _best_of_sweep(spark, sf, sets["plain"]["dev"].unionByName(sets["plain"]["test"]))
    for name, lex, kind, configs, on_test in rows:
        pred = cl.classify(sets[kind]["dev"].unionByName(sets[kind]["test"]), lex, RULES, "doc_id", 10_000, ("gold", "part"))
        of = lambda p: F.col("part") == p
        share = lambda p, c: F.count_if(of(p) & c).cast("double") / F.count_if(of(p))
        right = F.col("gold") == F.col("verdict")
        one = pred.agg(share("dev", right).alias("acc_tuned"), share("test", right).alias("acc_held_out"), F.count_if(of("test")).alias("n_held_out"), F.greatest(*(share("test", F.col("gold") == g) for g in (-1, 0, 1))).alias("acc_majority"))
        one = one.crossJoin(lex.agg(F.count("*").alias("size"))).withColumns({"name": F.lit(name), "n_configs": F.lit(configs), "acc_tuned_on_test": F.col("acc_held_out") if on_test is None else F.lit(on_test)})
        out = out.unionByName(one)
    low, high = ev.wilson(F.col("acc_held_out") * F.col("n_held_out"), F.col("n_held_out"))
    return out.withColumns({"low": low, "high": high})


@query("w_inspect")
def w_inspect(spark, sf):
    """The words of the incremental lexicon with the messages of each class that hold them."""
    docs = src.labelled(spark, sf)
    return ev.inspect(_chosen(spark, sel.incremental_select(_candidates(spark, sf), balanced(docs, "dev"), rules=RULES)), exploded(docs, "doc_id", ("word",), ("gold",)))


# ---- workloads on corpora and rankings --------------------------------------------------------------------------------
@query(
    "w_corpora",
    f"""WITH {MRK}, c AS ({_conflict['both']}), l AS (SELECT CASE gold WHEN 1 THEN 'pos' WHEN -1 THEN 'neg' ELSE 'neu' END AS cls FROM lab)
SELECT 'labels' AS carrier, cls, count(*) AS messages FROM l GROUP BY ALL UNION ALL SELECT 'markers', cls, count(*) FROM c GROUP BY ALL UNION ALL SELECT 'turns', 'neu', count(*) FROM conversations""",
)
def w_corpora(spark, sf):
    turns = ind.build_corpora(src.short(spark, sf))
    parts = [ev.corpus_sizes(x).withColumn("carrier", F.lit(n)) for n, x in (("labels", corpora(spark, sf)), ("markers", ind.build_corpora(src.marked(spark, sf))), ("turns", turns))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).select("carrier", "cls", "messages")


query("w_vocab", f"WITH t AS (SELECT lang, unnest({WORDS}) AS word FROM documents), f AS (SELECT lang, word, count(*) AS n FROM t GROUP BY ALL) SELECT lang, count(*) AS words, count(*) FILTER (n = 1) AS once FROM f GROUP BY lang")(
    lambda s, d: src.table(s, d, "documents").select("lang", F.explode(tokens("text", ("word",))).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n")).groupBy("lang").agg(F.count("*").alias("words"), F.count_if(F.col("n") == 1).alias("once"))
)


def _ranking_sql(mode: str, formula: str) -> str:
    return f"SELECT * FROM (WITH {_scores(formula=formula, mode=mode)} (SELECT '{mode}' AS mode, '{formula}' AS formula, word, 1 AS polarity, score_pos AS score FROM sc WHERE score_pos IS NOT NULL ORDER BY score DESC, word LIMIT 50) UNION ALL (SELECT '{mode}', '{formula}', word, -1, score_neg FROM sc WHERE score_neg IS NOT NULL ORDER BY score_neg DESC, word LIMIT 50))"


@query("w_rankings", " UNION ALL ".join(_ranking_sql(m, f) for m in ("occurrence", "message") for f in ("sum", "as_printed")))
def w_rankings(spark, sf):
    out = None
    for m in ("occurrence", "message"):
        f = freq(spark, sf, m)
        for formula in ("sum", "as_printed"):
            sc = ind.scored(f, formula=formula)
            for p in (1, -1):
                one = ind.top(sc, p, 50).select(F.lit(m).alias("mode"), F.lit(formula).alias("formula"), "word", "polarity", "score")
                out = one if out is None else out.unionByName(one)
    return out


@query("w_split", f"WITH {LAB}, {_DEV}, k AS (SELECT least(600, min(n)) AS k FROM (SELECT count(*) AS n FROM dev WHERE part = 'test' GROUP BY gold)) SELECT doc_id, gold FROM dev, k WHERE part = 'test' QUALIFY row_number() OVER (PARTITION BY gold ORDER BY doc_id) <= any_value(k) OVER ()")
def w_split(spark, sf):
    """The test half, the first messages of each class in equal numbers (600 at most)."""
    return balanced(src.labelled(spark, sf), "test").select("doc_id", "gold")

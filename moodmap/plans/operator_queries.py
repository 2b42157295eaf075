"""Operators that a user needs around the methods: joins, aggregates, windows, sets, functions, sources and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType

from ..functions.text import NEGATORS_ALL, tokens
from ..operators import classify as cl
from ..operators import evaluate as ev
from ..operators import geo
from ..operators import induction as ind
from ..operators import select as sel
from ..sources import sinks
from ..sources import tables as src
from ..streaming import views
from . import regional_queries as rq
from .lexicon_queries import LAB, MANUAL, NEGATIVE, POSITIVE, RULES, WORDS, Query, _candidates, _hits, _list, _nbest, _pred, _scores, balanced, freq, manual

QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def docs(s, d) -> DataFrame:
    return src.table(s, d, "documents")


# ---- filters, projections, joins --------------------------------------------------------------------------------------
query("f_period", "SELECT event_id FROM events WHERE ts >= '2024-01-10' AND ts < '2024-01-12'")(lambda s, d: src.table(s, d, "events").where("ts >= timestamp_ntz'2024-01-10' AND ts < timestamp_ntz'2024-01-12'").select("event_id"))
query("f_geo", f"WITH {rq.LOC} SELECT msg_id FROM loc WHERE located")(lambda s, d: src.located(s, d).where("located").select("msg_id"))
query("f_lang", "SELECT doc_id FROM documents WHERE lang = 'de'")(lambda s, d: docs(s, d).where("lang = 'de'").select("doc_id"))
query("f_any_token", f"SELECT doc_id FROM documents WHERE list_has_any({WORDS}, [{_list(NEGATIVE)}])")(lambda s, d: docs(s, d).where(F.arrays_overlap(tokens("text", ("word",)), F.array(*(F.lit(w) for w in NEGATIVE)))).select("doc_id"))
query("p_evidence", f"WITH {LAB}, {MANUAL}, {_pred('lab')} SELECT doc_id, '{{\"n_pos\":' || n_pos || ',\"n_neg\":' || n_neg || ',\"last\":' || last_sign || '}}' AS evidence FROM pred")(
    lambda s, d: cl.classify(src.labelled(s, d), manual(s), RULES, "doc_id").select("doc_id", F.to_json(F.struct("n_pos", "n_neg", F.col("last_sign").alias("last"))).alias("evidence"))
)
query("j_labels", "SELECT doc_id, quality, toxic FROM documents LEFT JOIN labels USING (doc_id)")(lambda s, d: docs(s, d).select("doc_id").join(src.table(s, d, "labels"), "doc_id", "left"))
_lexjoin = f"WITH {LAB}, {MANUAL}, t AS (SELECT doc_id, unnest({WORDS}) AS word FROM lab) SELECT word, count(*) AS n FROM t JOIN lex USING (word) GROUP BY word"
_words = lambda s, d: docs(s, d).select(F.explode(tokens("text", ("word",))).alias("word"))
query("j_lexicon_bhj", _lexjoin)(lambda s, d: _words(s, d).join(F.broadcast(manual(s)), "word").groupBy("word").agg(F.count("*").alias("n")))
query("j_lexicon_smj", _lexjoin)(lambda s, d: _words(s, d).join(manual(s).hint("merge"), "word").groupBy("word").agg(F.count("*").alias("n")))
query("j_home", "SELECT r_name, n_name, count(*) AS n FROM events JOIN customer ON c_custkey = user_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")(
    lambda s, d: src.table(s, d, "events").select("user_id").join(src.table(s, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("n_nationkey")), "user_id")
    .join(src.table(s, d, "nation").select("n_nationkey", "n_name", F.col("n_regionkey").alias("r_regionkey")), "n_nationkey").join(src.table(s, d, "region"), "r_regionkey").groupBy("r_name", "n_name").agg(F.count("*").alias("n"))
)
_hit_ids = lambda s, d: cl.hits(src.labelled(s, d), manual(s), RULES, "doc_id").select("doc_id")
query("j_semi_hits", f"WITH {LAB}, {MANUAL}, {_hits('lab')} SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM h)")(lambda s, d: docs(s, d).select("doc_id").join(_hit_ids(s, d), "doc_id", "left_semi"))
query("j_anti_hits", f"WITH {LAB}, {MANUAL}, {_hits('lab')} SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM h)")(lambda s, d: docs(s, d).select("doc_id").join(_hit_ids(s, d), "doc_id", "left_anti"))


@query("j_asof_region", f"WITH {rq._pip(5)} SELECT msg_id, region_id, CASE WHEN ts >= '2024-01-15' THEN 2 ELSE 1 END AS version FROM reg WHERE region_id >= 0")
def j_asof_region(spark, sf):
    """Two versions of every region, each valid for a time: the version is chosen with the region."""
    regions = src.grid_regions(spark, 5)
    versions = F.broadcast(spark.createDataFrame([(1, "2000-01-01", "2024-01-15"), (2, "2024-01-15", "9999-01-01")], "version int, lo string, hi string").select("version", F.col("lo").cast("timestamp_ntz").alias("lo"), F.col("hi").cast("timestamp_ntz").alias("hi")))
    at = geo.assign_region(src.located(spark, sf), regions).where("region_id >= 0")
    return at.join(versions, (F.col("ts") >= F.col("lo")) & (F.col("ts") < F.col("hi"))).select("msg_id", "region_id", "version")


@query("j_interval", "SELECT a.event_id, count(*) AS near FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_type = 'error' AND a.ts BETWEEN b.ts AND b.ts + INTERVAL 1 HOUR GROUP BY 1")
def j_interval(spark, sf):
    """Messages within an hour after an error of the same user: an equality on user and hour, so a busy user is split by time."""
    e = src.table(spark, sf, "events").select("event_id", "user_id", "ts", "event_type")
    hour = lambda c: F.date_trunc("hour", c)
    b = e.where("event_type = 'error'").select("user_id", F.col("ts").alias("t"), F.explode(F.array(hour("ts"), hour(F.col("ts") + F.expr("INTERVAL 1 HOUR")))).alias("hour"))
    return e.withColumn("hour", hour("ts")).join(b, ["user_id", "hour"]).where("ts BETWEEN t AND t + INTERVAL 1 HOUR").groupBy("event_id").agg(F.count("*").alias("near"))


def _two(s, d) -> tuple[DataFrame, DataFrame]:
    sc = ind.scored(freq(s, d, "message"))
    return ind.n_best(sc, 200, 5, "either").select("word", "polarity"), manual(s)


_TWO = f"{_scores(mode='message')}, {_nbest(200, 5, 'either')}, aa AS (SELECT word, polarity FROM lex), bb AS (SELECT unnest([{_list(NEGATIVE)}]) AS word, -1 AS polarity UNION ALL SELECT unnest([{_list(POSITIVE)}]), 1)"


@query("j_full_lex", f"WITH {_TWO} SELECT coalesce(aa.word, bb.word) AS word, aa.polarity AS ours, bb.polarity AS theirs FROM aa FULL JOIN bb ON aa.word = bb.word")
def j_full_lex(spark, sf):
    a, b = _two(spark, sf)
    return a.select("word", F.col("polarity").alias("ours")).join(b.select("word", F.col("polarity").alias("theirs")), "word", "full")


for _name, _op, _how in (("s_union", "UNION", lambda a, b: a.unionByName(b).distinct()), ("s_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("s_except", "EXCEPT", lambda a, b: a.subtract(b)), ("s_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    query(_name, f"WITH {_TWO} SELECT * FROM aa {_op} SELECT * FROM bb")(lambda s, d, f=_how: f(*_two(s, d)))

# ---- aggregates and windows -------------------------------------------------------------------------------------------
query("a_distinct_users", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")(lambda s, d: src.table(s, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users")))
query("a_distinct_users_approx")(lambda s, d: src.table(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users")))
_PM = f"{rq._moods(5)}, pm AS (SELECT region_id % 5 AS parent_id, region_id, verdict FROM mood WHERE region_id >= 0)"


def _pm(s, d):
    return rq.moods(s, d, 5).where("region_id >= 0").select((F.col("region_id") % 5).alias("parent_id"), "region_id", "verdict")


query("a_rollup", f"WITH {_PM} SELECT parent_id, region_id, count(*) AS n, sum(verdict)::BIGINT AS total, grouping(parent_id, region_id)::BIGINT AS level FROM pm GROUP BY ROLLUP (parent_id, region_id)")(
    lambda s, d: _pm(s, d).rollup("parent_id", "region_id").agg(F.count("*").alias("n"), F.sum("verdict").alias("total"), F.grouping_id().alias("level"))
)
query("a_cube", f"WITH {LAB} SELECT lang, gold, count(*) AS n, grouping(lang, gold)::BIGINT AS level FROM lab GROUP BY CUBE (lang, gold)")(lambda s, d: src.labelled(s, d).cube("lang", "gold").agg(F.count("*").alias("n"), F.grouping_id().alias("level")))
query("a_sets", f"WITH {LAB} SELECT lang, gold, count(*) AS n FROM lab GROUP BY GROUPING SETS ((lang), (gold), ())")(lambda s, d: src.labelled(s, d).groupingSets([["lang"], ["gold"], []], "lang", "gold").agg(F.count("*").alias("n")))
query("a_percentile", f"WITH {rq._score(20, 'user')} SELECT round(quantile_cont(score, 0.5), 6) AS median FROM score WHERE region_id >= 0")(lambda s, d: rq.scores(s, d, 20, "user").where("region_id >= 0").agg(F.round(F.percentile("score", F.lit(0.5)), 6).alias("median")))
query("a_extreme", f"WITH {rq._score(5, 'message')} SELECT (region_id % 5)::INT AS parent_id, arg_max(region_id, score) AS region_id FROM score WHERE region_id >= 0 GROUP BY 1")(lambda s, d: rq._parents(s, d).groupBy("parent_id").agg(F.max_by("region_id", "score").alias("region_id")))
query(
    "win_rank",
    f"WITH {rq._score(5, 'message')}, s AS (SELECT region_id, region_id % 5 AS parent_id, round(score, 6) AS x FROM score WHERE region_id >= 0) SELECT region_id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, percent_rank() OVER v AS pr, ntile(2) OVER w AS half FROM s WINDOW w AS (PARTITION BY parent_id ORDER BY x DESC, region_id), v AS (PARTITION BY parent_id ORDER BY x DESC)",
)(lambda s, d: _ranks(rq._parents(s, d).withColumn("x", F.round("score", 6))))


def _ranks(df):
    v = Window.partitionBy("parent_id").orderBy(F.desc("x"))
    w = Window.partitionBy("parent_id").orderBy(F.desc("x"), "region_id")
    return df.select("region_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.percent_rank().over(v).alias("pr"), F.ntile(2).over(w).cast("long").alias("half"))


_PREV = f"WITH {LAB}, t AS (SELECT doc_id, {WORDS} AS w FROM lab), x AS (SELECT doc_id, i, w[i] AS word FROM t, unnest(range(1, len(w) + 1)) AS r(i)), y AS (SELECT *, lag(word) OVER (PARTITION BY doc_id ORDER BY i) AS before FROM x)"


@query("win_prev_token", f"{_PREV} SELECT before, count(*) AS n FROM y WHERE before IN ({_list(NEGATORS_ALL)}) GROUP BY 1")
def win_prev_token(spark, sf):
    """Negators by a window over a message's tokens; the classifier reads them inside the array instead."""
    t = docs(spark, sf).select("doc_id", F.posexplode(tokens("text", ("word",))).alias("pos", "word"))
    return t.withColumn("before", F.lag("word").over(Window.partitionBy("doc_id").orderBy("pos"))).where(F.col("before").isin(*NEGATORS_ALL)).groupBy("before").agg(F.count("*").alias("n"))


query("win_last_hit", f"WITH {LAB}, {MANUAL}, {_hits('lab')} SELECT doc_id, last_sign::INT AS last_sign FROM st")(
    lambda s, d: cl.hits(src.labelled(s, d), manual(s), RULES, "doc_id").select("doc_id", F.last_value("sign").over(Window.partitionBy("doc_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last_sign")).distinct()
)


@query("win_running_gain")
def win_running_gain(spark, sf):
    """The incremental trace with the running sum of gains."""
    out = sel.incremental_select(_candidates(spark, sf), balanced(src.labelled(spark, sf), "dev"), rules=RULES)
    steps = spark.createDataFrame([(n, c) for n, _, _, c in out.trace], "nth long, correct long")
    w = Window.orderBy("nth")  # of accepted entries only, which are few
    gain = F.col("correct") - F.lag("correct", 1, out.start_correct).over(w)
    return steps.withColumn("gain", gain).withColumn("running", F.sum("gain").over(w.rowsBetween(Window.unboundedPreceding, 0)))


@query(
    "win_moving_mood",
    f"WITH {rq._moods(5)}, y AS (SELECT region_id, ts::DATE AS day, 100::DOUBLE * sum(verdict)::DOUBLE / count(*) AS score FROM mood WHERE region_id >= 0 GROUP BY ALL) SELECT region_id, day, round(score, 6) AS score, round(avg(score) OVER (PARTITION BY region_id ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW), 6) AS moving FROM y",
)
def win_moving_mood(spark, sf):
    daily = rq.moods(spark, sf, 5).where("region_id >= 0").groupBy("region_id", F.to_date("ts").alias("day")).agg((F.lit(100.0) * F.sum("verdict").cast("double") / F.count("*")).alias("score"))
    return geo.moving_mood(daily).withColumns({"score": F.round("score", 6), "moving": F.round("moving", 6)})


# ---- functions --------------------------------------------------------------------------------------------------------
query(
    "fn_string",
    r"SELECT doc_id, length(trim(text)) AS n, lower(substring(text, 1, 5)) AS head, len(string_split(text, chr(10))) AS lines, len(regexp_extract_all(text, '[A-Z]\w*')) AS caps, regexp_matches(text, '\d{4}') AS digits, contains(text, 'the') AS has_the, concat_ws('-', lang, source) AS tag, md5(regexp_replace(text, '\s+', ' ', 'g')) AS digest FROM documents",
)(
    lambda s, d: docs(s, d).select(
        "doc_id", F.length(F.trim("text")).cast("long").alias("n"), F.lower(F.substring("text", 1, 5)).alias("head"), F.size(F.split("text", "\n")).cast("long").alias("lines"), F.size(F.regexp_extract_all("text", F.lit(r"[A-Z]\w*"), F.lit(0))).cast("long").alias("caps"),
        F.col("text").rlike(r"\d{4}").alias("digits"), F.col("text").contains("the").alias("has_the"), F.concat_ws("-", "lang", "source").alias("tag"), F.md5(F.regexp_replace("text", r"\s+", " ")).alias("digest"),
    )
)
query("fn_date", "SELECT event_id, date_trunc('hour', ts) AS h, ts::DATE AS d, hour(ts) AS hr, dayofweek(ts) + 1 AS dow FROM events")(
    lambda s, d: src.table(s, d, "events").select("event_id", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h"), F.to_date("ts").alias("d"), F.hour("ts").cast("long").alias("hr"), F.dayofweek("ts").cast("long").alias("dow"))
)
query("fn_math", "SELECT event_id, sqrt(abs(value)) AS r, sign(value)::DOUBLE AS s, greatest(value, 10) AS g, least(value, 10) AS l, floor(value)::BIGINT AS f, event_id % 7 AS m, 1 / nullif(event_id % 3, 0)::DOUBLE AS q FROM events")(
    lambda s, d: src.table(s, d, "events").select("event_id", F.sqrt(F.abs("value")).alias("r"), F.signum("value").alias("s"), F.greatest("value", F.lit(10.0)).alias("g"), F.least("value", F.lit(10.0)).alias("l"), F.floor("value").alias("f"), F.pmod("event_id", F.lit(7)).alias("m"), F.try_divide(F.lit(1.0), (F.col("event_id") % 3).cast("double")).alias("q"))
)
query(
    "fn_array",
    f"WITH t AS (SELECT doc_id, {WORDS} AS w FROM documents) SELECT doc_id, len(list_filter(w, lambda x: length(x) > 6)) AS long_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS letters, array_to_string(w[1:3], ' ') AS head, w[-1] AS last, len(list_distinct(w)) AS kinds, list_contains(w, 'idiot') AS hit FROM t",
)(
    lambda s, d: docs(s, d).select("doc_id", tokens("text", ("word",)).alias("w")).select(
        "doc_id", F.size(F.filter("w", lambda x: F.length(x) > 6)).cast("long").alias("long_words"), F.aggregate(F.transform("w", F.length), F.lit(0).cast("long"), lambda a, x: a + x).alias("letters"), F.array_join(F.slice("w", 1, 3), " ").alias("head"),
        F.try_element_at("w", F.lit(-1)).alias("last"), F.size(F.array_distinct("w")).cast("long").alias("kinds"), F.exists("w", lambda x: x == "idiot").alias("hit"),
    )
)
query("fn_map", f"WITH t AS (SELECT doc_id, {WORDS} AS w FROM documents) SELECT doc_id, CASE WHEN w[1] IN ({_list(NEGATIVE)}) THEN -1 WHEN w[1] IN ({_list(POSITIVE)}) THEN 1 END AS polarity FROM t")(
    lambda s, d: docs(s, d).select("doc_id", tokens("text", ("word",))[0].alias("w")).select("doc_id", F.try_element_at(F.map_from_arrays(F.array(*(F.lit(w) for w in NEGATIVE + POSITIVE)), F.array(*(F.lit(p) for p in [-1] * len(NEGATIVE) + [1] * len(POSITIVE)))), F.coalesce("w", F.lit(""))).alias("polarity"))
)
query("fn_json", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events")(lambda s, d: src.table(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))


# ---- Python cross-checks ----------------------------------------------------------------------------------------------
@query("u_score_agg", f"WITH {_PM} SELECT region_id, round(100::DOUBLE * avg(verdict), 6) AS score FROM pm GROUP BY region_id")
def u_score_agg(spark, sf):
    """A grouped aggregate in pandas, as a cross-check of the built-in mean; sums of a region's users come first, so groups are small."""
    def mean_of(s, n):
        return 100.0 * s.sum() / n.sum()

    mean = F.pandas_udf(mean_of, "double", PandasUDFType.GROUPED_AGG)

    users = rq.moods(spark, sf, 5).where("region_id >= 0").groupBy("region_id", "user_id").agg(F.sum("verdict").alias("s"), F.count("*").alias("n"))
    return users.groupBy("region_id").agg(F.round(mean("s", "n"), 6).alias("score"))


@query("u_trace")
def u_trace(spark, sf):
    """The incremental trace as a table function over the accepted entries, with each one's gain."""
    out = sel.incremental_select(_candidates(spark, sf), balanced(src.labelled(spark, sf), "dev"), rules=RULES)

    @F.udtf(returnType="step int, word string, gain int")
    class Trace:
        def __init__(self):
            self.before = out.start_correct

        def eval(self, words: list[str], correct: list[int]):
            for k, (w, c) in enumerate(zip(words, correct)):
                yield k, w, c - self.before
                self.before = c

    return Trace(F.array(*(F.lit(w) for _, w, _, _ in out.trace)).cast("array<string>"), F.array(*(F.lit(c) for *_, c in out.trace)).cast("array<int>"))


# ---- sources and sinks ------------------------------------------------------------------------------------------------
query("src_parquet", "SELECT 'documents' AS name, count(*) AS n FROM documents UNION ALL SELECT 'events', count(*) FROM events")(lambda s, d: src.table(s, d, "documents").agg(F.count("*").alias("n")).select(F.lit("documents").alias("name"), "n").unionByName(src.table(s, d, "events").agg(F.count("*").alias("n")).select(F.lit("events").alias("name"), "n")))
_html = r"regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g')"
for _e, _c in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
    _html = f"replace({_html}, '{_e}', '{_c}')"
query("src_html", rf"SELECT page_id, trim(regexp_replace({_html}, '[ \t\n\x0B\f\r]+', ' ', 'g'), ' ') AS text FROM pages")(lambda s, d: src.table(s, d, "pages").select("page_id", src.html_text().alias("text")))
#: Corners of a customer's area, in 64ths around its point; the first three to eight of them.
_DX, _DY = (0, 2, 3, 3, 2, 0, -1, -1), (-1, -1, 0, 2, 3, 3, 2, 0)


@query(
    "src_polygons",
    f"""WITH p AS (SELECT c_custkey AS region_id, (3 + c_custkey % 6)::INT AS corners, (c_nationkey % 5)::DOUBLE + 0.5::DOUBLE + ((c_custkey * 7919) % 1401 - 700)::DOUBLE / 1000::DOUBLE AS lon,
  floor(c_nationkey / 5)::DOUBLE + 0.5::DOUBLE + ((c_custkey * 104729) % 1401 - 700)::DOUBLE / 1000::DOUBLE AS lat FROM customer),
r AS (SELECT region_id, corners, list_transform({list(_DX)}[1:corners], lambda k: lon + k::DOUBLE / 64::DOUBLE) AS xs, list_transform({list(_DY)}[1:corners], lambda k: lat + k::DOUBLE / 64::DOUBLE) AS ys FROM p)
SELECT region_id, corners, list_min(xs) AS x0, list_max(xs) AS x1, list_min(ys) AS y0, list_max(ys) AS y1 FROM r""",
)
def src_polygons(spark, sf):
    """Corners and box of every customer's area, read from JSON text."""
    at = src.points(F.col("c_custkey"))
    ring = F.array(*(F.struct((at["lon"] + F.lit(x / 64)).alias("x"), (at["lat"] + F.lit(y / 64)).alias("y")) for x, y in zip(_DX, _DY, strict=True)))
    shapes = src.table(spark, sf, "customer").select(F.col("c_custkey").alias("region_id"), F.to_json(F.slice(ring, 1, (3 + F.col("c_custkey") % 6).cast("int"))).alias("shape"))
    box = [f("ring." + c).alias(c + k) for c in "xy" for k, f in (("0", F.array_min), ("1", F.array_max))]
    return src.regions_from_json(shapes).select("region_id", F.size("ring").alias("corners"), *box)


def _round_trip(kind: str):
    def run(spark, sf):
        at = sinks.folder(spark, "lexicon")
        sinks.write_lexicon(ind.n_best(ind.scored(freq(spark, sf, "message")), 1000), at, kind)
        return src.load_lexicon(spark, at, kind)

    return run


for _name, _kind in (("src_lexicon", "csv"), ("src_lexicon_json", "json"), ("sink_lexicon", "parquet")):
    query(_name, f"WITH {_scores(mode='message')}, {_nbest(1000)} SELECT word, polarity FROM lex")(_round_trip(_kind))


@query("sink_scored", f"WITH {rq._SM} SELECT ts::DATE AS date, count(*) AS n, sum(verdict)::BIGINT AS total FROM sm GROUP BY 1")
def sink_scored(spark, sf):
    at = sinks.folder(spark, "scored")
    sinks.write_scored(src.located(spark, sf).select("msg_id", "ts", "doc_id").join(rq.verdicts(spark, sf).select("doc_id", "verdict"), "doc_id"), at)
    return spark.read.parquet(at).groupBy("date").agg(F.count("*").alias("n"), F.sum("verdict").alias("total"))


@query("sink_map", f"WITH {rq._score(5, 'message')} SELECT region_id, round(score, 6) AS score FROM score WHERE region_id >= 0")
def sink_map(spark, sf):
    at = sinks.folder(spark, "map")
    sinks.write_map(rq.scores(spark, sf, 5, "message").where("region_id >= 0").withColumn("score", F.round("score", 6)), at)
    return spark.read.schema("region_id int, score double").option("header", "true").csv(at)


query("src_stream", "SELECT event_id, user_id, event_type FROM events")(lambda s, d: views.copied(s, d))
query("sink_stream", f"WITH {rq._moods(5)} SELECT region_id, count(*) AS n, sum(verdict)::BIGINT AS total FROM mood GROUP BY region_id")(lambda s, d: views.totals(s, d, views.scored(s, d, rq.verdicts(s, d))))

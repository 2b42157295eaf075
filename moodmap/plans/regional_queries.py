"""Queries on located messages, regions, operators around the methods, and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import classify as cl
from ..operators import geo
from ..operators import induction as ind
from ..sources import tables as src
from ..streaming import views
from .lexicon_queries import LAB, MANUAL, NEGATIVE, POSITIVE, RULES, WORDS, Query, _list, _pred, corpora, freq, manual

QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


LOC = """loc AS (SELECT e.event_id AS msg_id, e.user_id, e.ts, e.event_id % c.n AS doc_id, (u.c_nationkey % 5)::DOUBLE + 0.5 + ((e.event_id * 7919) % 1401 - 700)::DOUBLE / 1000 AS lon,
  (u.c_nationkey // 5)::DOUBLE + 0.5 + ((e.event_id * 104729) % 1401 - 700)::DOUBLE / 1000 AS lat, u.c_nationkey AS n_nationkey, u.c_mktsegment, e.event_id % 20 = 0 AS located
  FROM events e JOIN customer u ON u.c_custkey = e.user_id, (SELECT count(*) AS n FROM documents) c)"""


def _pip(size: int) -> str:
    return f"""{LOC}, {src.edges_sql(size)}, bb AS (SELECT region_id, min(x1) AS bx0, max(x1) AS bx1, min(y1) AS by0, max(y1) AS by1 FROM edges GROUP BY ALL),
ins AS (SELECT msg_id, e.region_id FROM loc JOIN bb ON lon BETWEEN bx0 AND bx1 AND lat BETWEEN by0 AND by1 JOIN edges e ON e.region_id = bb.region_id
  WHERE (y1 > lat) <> (y2 > lat) AND lon < (x2 - x1) * ((lat - y1) / (y2 - y1)) + x1 GROUP BY ALL HAVING count(*) % 2 = 1),
reg AS (SELECT loc.*, coalesce(ins.region_id, -1) AS region_id FROM loc LEFT JOIN ins USING (msg_id))"""


def _moods(size: int) -> str:
    return f"{LAB}, {MANUAL}, {_pred('lab')}, {_pip(size)}, mood AS (SELECT reg.*, verdict, n_pos, n_neg FROM reg JOIN pred USING (doc_id)), us AS (SELECT region_id, user_id, sum(verdict) AS s, count(*) AS n FROM mood GROUP BY ALL)"


_MESSAGE, _USER = "100::DOUBLE * (sum(s)::DOUBLE / sum(n))", "100::DOUBLE * avg(s::DOUBLE / n)"


def _score(size: int, weight: str) -> str:
    return f"{_moods(size)}, score AS (SELECT region_id, sum(n)::BIGINT AS n_messages, count(*) AS n_users, {_MESSAGE if weight == 'message' else _USER} AS score FROM us GROUP BY region_id)"


def verdicts(spark, sf) -> DataFrame:
    return cl.classify(src.labelled(spark, sf), manual(spark), RULES, "doc_id").select("doc_id", "verdict", "n_pos", "n_neg")


def assigned(spark, sf, size: int) -> DataFrame:
    points = src.located(spark, sf)
    regions = src.grid_regions(spark, size)
    return geo.assign_region(points, regions) if size == 5 else geo.assign_region_cells(points, regions)


def moods(spark, sf, size: int) -> DataFrame:
    """Texts are classified once each, not once for each message."""
    return assigned(spark, sf, size).join(verdicts(spark, sf), "doc_id")


def scores(spark, sf, size: int, weight: str) -> DataFrame:
    return geo.region_score(moods(spark, sf, size), weight)


def _r(c: str) -> str:
    return f"round({c}, 6) AS {c}"


# ---- points and regions -----------------------------------------------------------------------------------------------
query("pip_provinces", f"WITH {_pip(5)} SELECT msg_id, region_id FROM reg")(lambda s, d: assigned(s, d, 5).select("msg_id", "region_id"))
query("pip_municipalities", f"WITH {_pip(20)} SELECT msg_id, region_id FROM reg")(lambda s, d: assigned(s, d, 20).select("msg_id", "region_id"))
query("j_bbox", f"WITH {_pip(5)} SELECT msg_id, region_id FROM loc JOIN bb ON lon BETWEEN bx0 AND bx1 AND lat BETWEEN by0 AND by1")(
    lambda s, d: src.located(s, d).select("msg_id", "lon", "lat").join(F.broadcast(src.grid_regions(s, 5)), F.col("lon").between(F.col("x0"), F.col("x1")) & F.col("lat").between(F.col("y0"), F.col("y1"))).select("msg_id", "region_id")
)
query("j_cell", f"WITH {_pip(20)} SELECT region_id, count(*) AS n FROM reg WHERE region_id >= 0 GROUP BY 1")(lambda s, d: assigned(s, d, 20).where("region_id >= 0").groupBy("region_id").agg(F.count("*").alias("n")))
query("pip_unassigned", f"WITH {_pip(5)} SELECT count(*) AS points FROM reg WHERE region_id = -1")(lambda s, d: assigned(s, d, 5).where("region_id = -1").agg(F.count("*").alias("points")))


@query("pip_multiring")
def pip_multiring(spark, sf):
    """A square with a hole and an island, against points on all sides."""
    ring = lambda a, b: [(a, a), (b, a), (b, b), (a, b)]
    shape = spark.createDataFrame([(1, [ring(0.0, 3.0), ring(1.0, 2.0), ring(4.0, 5.0)])], "region_id int, rings array<array<struct<x:double,y:double>>>")
    return src.located(spark, sf).select("msg_id", "lon", "lat").join(F.broadcast(shape)).select("msg_id", geo.inside_rings().alias("inside"))


SQL["pip_multiring"] = f"WITH {LOC} SELECT msg_id, (lon >= 0 AND lon < 3 AND lat >= 0 AND lat < 3 AND NOT (lon >= 1 AND lon < 2 AND lat >= 1 AND lat < 2)) OR (lon >= 4 AND lon < 5 AND lat >= 4 AND lat < 5) AS inside FROM loc"
query("u_pip_pandas", f"WITH {_pip(5)} SELECT region_id, count(*) AS n FROM reg GROUP BY 1")(lambda s, d: views.pip_pandas(src.located(s, d), src.grid_regions(s, 5)).groupBy("region_id").agg(F.count("*").alias("n")))

# ---- scores and their reading -----------------------------------------------------------------------------------------
for _name, _size, _weight in (("score_per_message", 5, "message"), ("score_per_user", 5, "user"), ("region_score", 20, "message"), ("w_province", 5, "message"), ("w_municipality", 20, "user")):
    query(_name, f"WITH {_score(_size, _weight)} SELECT region_id, n_messages, n_users, {_r('score')} FROM score WHERE region_id >= 0")(lambda s, d, z=_size, w=_weight: scores(s, d, z, w).where("region_id >= 0").withColumn("score", F.round("score", 6)))


def _parents(s, d):
    return scores(s, d, 5, "message").where("region_id >= 0").withColumn("parent_id", (F.col("region_id") % 5).cast("int"))


query(
    "country_contrast",
    f"""WITH {_score(5, 'message')}, p AS (SELECT region_id % 5 AS parent_id, count(*) AS regions, min(score) AS least, max(score) AS most, avg(score) AS mean FROM score WHERE region_id >= 0 GROUP BY 1)
SELECT parent_id::INT AS parent_id, regions, {_r('least')}, {_r('most')}, {_r('mean')}, least <= min(most) OVER () AND most >= max(least) OVER () AS overlap FROM p""",
)(lambda s, d: geo.parent_contrast(_parents(s, d)).withColumns({c: F.round(c, 6) for c in ("least", "most", "mean")}))
_cities = f"""WITH {_score(20, 'user')}, s AS (SELECT * FROM score WHERE region_id >= 0), m AS (SELECT avg(score) AS mean FROM s), t AS (SELECT * FROM s ORDER BY n_users DESC, region_id LIMIT 10)
SELECT region_id, n_users, {_r('score')}, round(mean, 6) AS avg_of_regions, CASE WHEN round(score) > round(mean) THEN 'above' WHEN round(score) < round(mean) THEN 'below' ELSE 'at' END AS place FROM t, m"""
for _name in ("city_vs_average", "w_cities"):
    query(_name, _cities)(lambda s, d: geo.largest_vs_mean(scores(s, d, 20, "user").where("region_id >= 0")).withColumns({c: F.round(c, 6) for c in ("score", "avg_of_regions")}))
_ADJ = "adj AS (SELECT a.i + 20 * a.j AS a, a.i + v.di + 20 * (a.j + v.dj) AS b FROM (SELECT i, j FROM range(0, 20) AS x(i), range(0, 20) AS y(j)) a, (VALUES (1, 0), (-1, 0), (0, 1), (0, -1)) AS v(di, dj) WHERE a.i + v.di BETWEEN 0 AND 19 AND a.j + v.dj BETWEEN 0 AND 19)"
_CONTRAST = f"{_score(20, 'user')}, {_ADJ}, nc AS (SELECT s.region_id, s.score, avg(o.score) AS around, count(*) AS degree, s.score - avg(o.score) AS contrast FROM score s JOIN adj ON adj.a = s.region_id JOIN score o ON o.region_id = adj.b GROUP BY s.region_id, s.score)"


def _contrast(s, d):
    return geo.neighbour_contrast(scores(s, d, 20, "user").where("region_id >= 0"), geo.grid_neighbours(src.grid_regions(s, 20)))


def _rounded(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in names})


query("neighbour_contrast", f"WITH {_CONTRAST} SELECT region_id, {_r('score')}, {_r('around')}, degree, {_r('contrast')} FROM nc")(lambda s, d: _rounded(_contrast(s, d), "score", "around", "contrast"))
query("w_neighbours", f"WITH {_CONTRAST} SELECT region_id, {_r('score')}, {_r('around')}, degree, {_r('contrast')} FROM nc ORDER BY round(abs(contrast), 6) DESC, region_id LIMIT 10")(
    lambda s, d: _rounded(_contrast(s, d).orderBy(F.desc(F.round(F.abs("contrast"), 6)), "region_id").limit(10), "score", "around", "contrast")
)
query("extremes", f"WITH {_score(20, 'user')}, s AS (SELECT region_id, round(score, 6) AS score FROM score WHERE region_id >= 0) (SELECT 'high' AS side, region_id, score FROM s ORDER BY score DESC, region_id LIMIT 3) UNION ALL (SELECT 'low', region_id, score FROM s ORDER BY score, region_id LIMIT 3)")(
    lambda s, d: geo.extremes(scores(s, d, 20, "user").where("region_id >= 0").withColumn("score", F.round("score", 6)))
)
query(
    "w_islands",
    f"WITH {_score(20, 'user')} SELECT region_id % 20 IN (0, 19) OR region_id // 20 IN (0, 19) AS border, count(*) AS regions, round(avg(score), 6) AS score FROM score WHERE region_id >= 0 GROUP BY 1",
)(lambda s, d: scores(s, d, 20, "user").where("region_id >= 0").groupBy(((F.col("region_id") % 20).isin(0, 19) | F.expr("region_id div 20").isin(0, 19)).alias("border")).agg(F.count("*").alias("regions"), F.round(F.avg("score"), 6).alias("score")))
_WEEK = "date_trunc('week', ts)::DATE"
for _name, _unit in (("period_compare", "week"), ("mood_over_time", "day")):
    query(_name, f"WITH {_moods(5)} SELECT region_id, date_trunc('{_unit}', ts)::DATE AS period, count(*) AS n, round(100::DOUBLE * sum(verdict)::DOUBLE / count(*), 6) AS score FROM mood WHERE region_id >= 0 GROUP BY ALL")(
        lambda s, d, u=_unit: moods(s, d, 5).where("region_id >= 0").groupBy("region_id", F.date_trunc(u, "ts").cast("date").alias("period")).agg(F.count("*").alias("n"), F.round(F.lit(100.0) * F.sum("verdict").cast("double") / F.count("*"), 6).alias("score"))
    )


@query(
    "w_months",
    f"""WITH {_moods(5)}, w AS (SELECT region_id, {_WEEK} AS week, 100::DOUBLE * sum(verdict)::DOUBLE / count(*) AS score FROM mood WHERE region_id >= 0 GROUP BY ALL),
r AS (SELECT region_id, week, rank() OVER (PARTITION BY week ORDER BY round(score, 9))::DOUBLE AS place FROM w)
SELECT a.week AS week_a, b.week AS week_b, round(corr(a.place, b.place), 6) AS rank_corr FROM r a JOIN r b ON a.region_id = b.region_id AND a.week < b.week GROUP BY ALL""",
)
def w_months(spark, sf):
    w = moods(spark, sf, 5).where("region_id >= 0").groupBy("region_id", F.date_trunc("week", "ts").cast("date").alias("week")).agg((F.lit(100.0) * F.sum("verdict").cast("double") / F.count("*")).alias("score"))
    r = w.withColumn("place", F.rank().over(Window.partitionBy("week").orderBy(F.round("score", 9))).cast("double")).select("region_id", "week", "place")
    a, b = (r.select("region_id", F.col("week").alias(f"week_{x}"), F.col("place").alias(f"p{x}")) for x in "ab")
    return a.join(b, "region_id").where("week_a < week_b").groupBy("week_a", "week_b").agg(F.round(F.corr("pa", "pb"), 6).alias("rank_corr"))


def _cover(by: str) -> str:
    return f"SELECT {by}, count(*) AS n, count(*) FILTER (n_pos + n_neg > 0) AS covered, count(*) FILTER (n_pos + n_neg > 0)::DOUBLE / count(*) AS share, 100::DOUBLE * sum(verdict)::DOUBLE / count(*) AS score, 100::DOUBLE * (sum(verdict) FILTER (n_pos + n_neg > 0))::DOUBLE / nullif(count(*) FILTER (n_pos + n_neg > 0), 0) AS covered_score FROM mood"


query("vocab_coverage", f"WITH {_moods(5)} {_cover('region_id')} GROUP BY region_id")(lambda s, d: geo.coverage(moods(s, d, 5)))
query("w_dialect", f"WITH {_moods(5)}, m2 AS (SELECT mood.*, lab.lang FROM mood JOIN lab USING (doc_id)) {_cover('lang').replace('FROM mood', 'FROM m2')} GROUP BY lang")(
    lambda s, d: geo.coverage(moods(s, d, 5).join(src.table(s, d, "documents").select("doc_id", "lang"), "doc_id"), "lang")
)
query("region_support", f"WITH {_pip(20)} SELECT region_id, count(*) AS messages, count(DISTINCT user_id) AS users FROM reg WHERE region_id >= 0 GROUP BY 1")(lambda s, d: assigned(s, d, 20).where("region_id >= 0").groupBy("region_id").agg(F.count("*").alias("messages"), F.countDistinct("user_id").alias("users")))
query("geotag_share", f"WITH {LOC} SELECT count(*) AS messages, count(*) FILTER (located) AS located, count(*) FILTER (located)::DOUBLE / count(*) AS share FROM loc")(
    lambda s, d: src.located(s, d).agg(F.count("*").alias("messages"), F.count_if("located").alias("located")).withColumn("share", F.col("located").cast("double") / F.col("messages"))
)
for _name in ("user_demographics", "w_demographics"):
    query(_name, f"WITH {LOC}, u AS (SELECT DISTINCT user_id, c_mktsegment AS segment FROM loc WHERE located) SELECT segment, count(*) AS users, count(*)::DOUBLE / (SELECT count(*) FROM u) AS share FROM u GROUP BY 1")(lambda s, d: _demographics(s, d))


def _demographics(s, d):
    u = src.located(s, d).where("located").select("user_id", F.col("c_mktsegment").alias("segment")).distinct()
    counts = u.groupBy("segment").agg(F.count("*").alias("users"))
    return counts.crossJoin(F.broadcast(counts.agg(F.sum("users").alias("total")))).select("segment", "users", (F.col("users").cast("double") / F.col("total")).alias("share"))


TOPICS = [("insult", w, -1) for w in NEGATIVE] + [("trade", w, 1) for w in POSITIVE[:4]] + [("travel", w, 1) for w in POSITIVE[2:]] + [("travel", "loser", -1)]


@query(
    "w_multi_indicator",
    f"WITH {LAB}, tp(topic, word, polarity) AS (VALUES {', '.join(str(t) for t in TOPICS)}), t AS (SELECT doc_id, unnest({WORDS}) AS word FROM lab) SELECT topic, count(*) AS hits, count(DISTINCT doc_id) AS messages, sum(polarity)::BIGINT AS balance FROM t JOIN tp USING (word) GROUP BY topic",
)
def w_multi_indicator(spark, sf):
    topics = spark.createDataFrame(TOPICS, "topic string, word string, polarity int")
    t = src.table(spark, sf, "documents").select("doc_id", F.explode(tokens("text", ("word",))).alias("word")).join(F.broadcast(topics), "word")
    per = t.groupBy("topic", "doc_id").agg(F.count("*").alias("hits"), F.sum("polarity").alias("balance"))
    return per.groupBy("topic").agg(F.sum("hits").alias("hits"), F.count("*").alias("messages"), F.sum("balance").alias("balance"))


# ---- streams ----------------------------------------------------------------------------------------------------------
_EV = "ev AS (SELECT e.event_id AS msg_id, e.user_id, e.ts, e.event_id % c.n AS doc_id FROM events e, (SELECT count(*) AS n FROM documents) c)"
_SM = f"{LAB}, {MANUAL}, {_pred('lab')}, {_EV}, sm AS (SELECT ev.*, verdict FROM ev JOIN pred USING (doc_id)), wm AS (SELECT max(ts) - INTERVAL 1 HOUR AS w FROM sm)"
query("st_classify", f"WITH {_SM} SELECT msg_id, verdict FROM sm")(lambda s, d: views.classified(s, d, manual(s), RULES))
_RM = f"{_moods(5)}, wm AS (SELECT max(ts) - INTERVAL 1 HOUR AS w FROM mood)"
query("st_tumbling", f"WITH {_RM}, x AS (SELECT region_id, date_trunc('day', ts)::TIMESTAMP AS start, verdict FROM mood) SELECT region_id, start, count(*) AS n, sum(verdict)::BIGINT AS total FROM x GROUP BY ALL HAVING start + INTERVAL 1 DAY <= (SELECT w FROM wm)")(
    lambda s, d: views.windowed(s, d, views.scored(s, d, verdicts(s, d)), "1 day")
)
_LIVE = f"WITH {_RM}, x AS (SELECT region_id, date_trunc('hour', ts)::TIMESTAMP - to_hours(k::INT) AS start, verdict FROM mood, range(0, 24) AS r(k)) SELECT region_id, start, count(*) AS n, sum(verdict)::BIGINT AS total FROM x GROUP BY ALL HAVING start + INTERVAL 1 DAY <= (SELECT w FROM wm)"
query("st_sliding", _LIVE)(lambda s, d: views.windowed(s, d, views.scored(s, d, verdicts(s, d)), "1 day", "1 hour"))
query("w_live", _LIVE)(lambda s, d: views.windowed(s, d, views.classified_live(s, d, manual(s), RULES), "1 day", "1 hour"))  # texts are classified in the stream
query(
    "st_session",
    f"""WITH {_SM}, g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS fresh FROM sm),
k AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM g)
SELECT user_id, min(ts) AS start, count(*) AS n, sum(verdict)::BIGINT AS total FROM k GROUP BY user_id, nth HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT w FROM wm)""",
)(lambda s, d: views.sessions(s, d, verdicts(s, d)))
query("st_dedup", f"WITH {_EV} SELECT count(DISTINCT msg_id) AS n FROM ev")(lambda s, d: views.deduplicated(s, d).agg(F.count("*").alias("n")))
query(
    "st_late",
    """WITH b AS (SELECT (min(event_id) + max(event_id)) // 2 AS m, max(event_id) AS top, max(ts) - INTERVAL 1 HOUR AS w FROM events),
k AS (SELECT m, w, (SELECT max(ts) - INTERVAL 1 HOUR FROM events WHERE event_id > m AND event_id <= (m + top) // 2) AS early FROM b),
x AS (SELECT date_trunc('day', ts)::TIMESTAMP AS start, w, event_id > m OR date_trunc('day', ts)::TIMESTAMP + INTERVAL 1 DAY > early AS counted FROM events, k)
SELECT start, count(*) FILTER (counted) AS n, count(*) FILTER (NOT counted) AS dropped FROM x GROUP BY start, w HAVING start + INTERVAL 1 DAY <= w AND count(*) FILTER (counted) > 0""",
)(lambda s, d: views.late(s, d))
query("st_user_mean", f"WITH {_SM}, u AS (SELECT user_id, sum(verdict) AS s, count(*) AS n FROM sm GROUP BY 1) SELECT count(*) AS users, round(100::DOUBLE * avg(s::DOUBLE / n), 6) AS score FROM u")(lambda s, d: views.user_mean(s, d, verdicts(s, d)))

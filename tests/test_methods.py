"""Rule truth table, statistic, selection, polygons and invariants of the sentiment methods."""

import math
import random

import pytest
from moodmap.functions.text import MARKERS, NEGATORS_ALL, tokens
from moodmap.operators import classify as cl
from moodmap.operators import evaluate as ev
from moodmap.operators import geo
from moodmap.operators import induction as ind
from moodmap.operators import select as sel
from moodmap.sources import sinks
from moodmap.sources import tables as src
from pyspark.sql import functions as F

RULE_ROWS = [
    (1, "bright day and then rain :(", -1), (2, "not bright", -1), (3, "bright bright gloomy", 1), (4, "gloomy bright", 1), (5, "plain words", 0), (6, "", 0),
    (7, "not a bright one", 1), (8, "bright not", 1), (9, "no :)", -1), (10, "not gloomy bright", 1), (11, "BRIGHT", 1), (12, None, 0), (13, "so fine a bright start :-(", -1),
]


@pytest.fixture(scope="module")
def lexicon(spark):
    return spark.createDataFrame([("bright", 1), ("gloomy", -1)], "word string, polarity int").unionByName(ind.marker_lexicon(spark))


@pytest.mark.parametrize("way", ["exploded", "array"])
def test_rule_truth_table(spark, lexicon, way):
    msgs = spark.createDataFrame([r[:2] for r in RULE_ROWS], "msg_id long, text string")
    pred = cl.classify(msgs, lexicon) if way == "exploded" else cl.classify_array(msgs, lexicon)
    assert {r.msg_id: r.verdict for r in pred.collect()} == {i: v for i, _, v in RULE_ROWS}


def test_markers_need_not_flip(spark, lexicon):
    msgs = spark.createDataFrame([(9, "no :)"), (2, "not bright")], "msg_id long, text string")
    assert {r.msg_id: r.verdict for r in cl.classify(msgs, lexicon, cl.Rules(negate_markers=False)).collect()} == {9: 1, 2: -1}


def test_both_ways_agree(spark, sf):
    msgs = src.short(spark, sf)
    lex = spark.createDataFrame([("the", 1), ("of", -1), ("que", 1), ("der", -1)], "word string, polarity int")
    rules = cl.Rules(negators=NEGATORS_ALL)
    a, b = (sorted(map(tuple, f(msgs, lex, rules).collect())) for f in (cl.classify, cl.classify_array))
    assert a == b and any(r[-1] for r in a)


def test_statistic(spark):
    row = spark.createDataFrame([(10.0, 5.0, 0.0)], "a double, b double, z double").select(
        ind.contrast_score(F.col("a"), F.col("b")).alias("x"), ind.contrast_score(F.col("b"), F.col("a")).alias("y"), ind.contrast_score(F.col("z"), F.col("z"), 0.0).alias("none"),
        ind.contrast_score(F.col("a"), F.col("b"), 0.5, "as_printed").alias("p"), ind.contrast_score(F.col("b"), F.col("a"), 0.5, "as_printed").alias("q"), ind.contrast_score(F.col("a"), F.col("a"), 0.5, "as_printed").alias("r"),
    ).first()
    assert row.x == -row.y == 5 / math.sqrt(16) and row.none is None and row.p == math.sqrt(5) and row.q is None and row.r is None


def test_marker_conflicts(spark):
    msgs = spark.createDataFrame([(1, "a :) b :("), (2, ":-)"), (3, "x"), (4, ":( then :-)")], "msg_id long, text string")
    got = {how: sorted((r.msg_id, r.cls) for r in ind.build_corpora(msgs, how).collect()) for how in ("both", "drop", "last")}
    assert got["both"] == [(1, "neg"), (1, "pos"), (2, "pos"), (3, "neu"), (4, "neg"), (4, "pos")]
    assert got["drop"] == [(2, "pos"), (3, "neu")] and got["last"] == [(1, "neg"), (2, "pos"), (3, "neu"), (4, "pos")]
    assert set(MARKERS) == {t for r in msgs.select(tokens("text", ("marker",)).alias("t")).collect() for t in r.t} | {":-("}


def test_frequencies_add_up(spark, sf):
    docs = ind.corpora_from_labels(src.labelled(spark, sf))
    occ, msg = (ind.frequencies(docs, m) for m in ("occurrence", "message"))
    n = docs.select(F.size(tokens("text", ("word",))).alias("n")).agg(F.sum("n")).first()[0]
    assert occ.agg(F.sum(F.expr("f_pos + f_neg + f_neu"))).first()[0] == n
    assert occ.alias("a").join(msg.alias("b"), "word").where("a.f_pos < b.f_pos OR a.f_neg < b.f_neg OR a.f_neu < b.f_neu").count() == 0


def test_planted_words_lead_by_message_counts(spark):
    docs = ind.corpora_from_labels(src.labelled(spark, "/root/testdata/sf0.01"))
    top = {m: {r.word for r in ind.top(ind.scored(ind.frequencies(docs, m), include_neutral=False), -1, 10).collect()} for m in ("message", "occurrence")}
    insults = {"idiot", "loser", "pathetic", "worthless", "scum", "moron", "disgusting", "clown", "stupid", "trash"}
    assert top["message"] == insults and top["occurrence"] != insults


def test_incremental_equals_brute_force(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(25)]
    rows = [(i, " ".join(rng.choice([*words, "not", ":)"]) for _ in range(6)), rng.choice([-1, 0, 1])) for i in range(80)]
    cands = [(w, rng.choice([-1, 1]), k) for k, w in enumerate(words)] + [(w, 1, 100 + k) for k, w in enumerate(words)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, gold int")
    out = sel.incremental_select(spark.createDataFrame(cands, "word string, polarity int, nth int"), docs, ind.marker_lexicon(spark))

    def correct(lex):
        n = 0
        for _, text, gold in rows:
            t = text.split()
            signs = [lex[w] * (-1 if i and t[i - 1] in ("not", "no", "niet", "geen") else 1) for i, w in enumerate(t) if w in lex]
            pos, neg = signs.count(1), signs.count(-1)
            n += gold == (0 if not signs else (pos > neg) - (pos < neg) or signs[-1])
        return n

    lex = {r.word: r.polarity for r in ind.marker_lexicon(spark).collect()}
    best, trace = correct(lex), []
    assert best == out.start_correct
    for w, p, k in cands:
        if w not in lex and (c := correct({**lex, w: p})) > best:
            lex[w], best = p, c
            trace.append((k, w, p, c))
    assert out.trace == trace and len(trace) > 2
    replay = spark.createDataFrame(out.entries, "word string, polarity int").unionByName(ind.marker_lexicon(spark))
    assert ev.accuracy(cl.classify(docs, replay, key="doc_id", keep=("gold",))).first().correct == best


def test_polygons(spark):
    shapes = [(1, [(0.0, 0.0), (4.0, 0.0), (4.0, 4.0), (2.0, 1.0), (0.0, 4.0)])]
    points = [(1, 2.0, 0.5, True), (2, 2.0, 3.0, False), (3, 0.5, 2.0, True), (4, 5.0, 1.0, False), (5, 0.0, 0.0, True), (6, 4.0, 1.0, False), (7, 2.0, 0.0, True)]
    got = spark.createDataFrame(points, "msg_id long, lon double, lat double, want boolean").crossJoin(spark.createDataFrame(shapes, "region_id int, ring array<struct<x:double,y:double>>")).select("want", geo.inside().alias("got")).collect()
    assert all(r.want == r.got for r in got)


def test_tiling_and_both_joins(spark, sf):
    points = src.located(spark, sf).select("msg_id", "user_id", "lon", "lat")
    for size in (5, 20):
        regions = src.grid_regions(spark, size)
        a = {(r.msg_id, r.region_id) for r in geo.assign_region(points, regions).collect()}
        b = {(r.msg_id, r.region_id) for r in geo.assign_region_cells(points, regions).collect()}
        assert a == b and len(a) == points.count()
        inner = {m for m, x, y in ((r.msg_id, r.lon, r.lat) for r in points.collect()) if 0.3 < x < 4.7 and 0.3 < y < 4.7}
        assert all(region >= 0 for m, region in a if m in inner)


def test_user_weight_ignores_repeats(spark):
    rows = [(1, u, v) for u, v in ((1, 1), (2, -1), (3, 0), (3, 1))]
    df = spark.createDataFrame(rows, "region_id int, user_id long, verdict int")
    more = df.unionByName(df.where("user_id = 2")).unionByName(df.where("user_id = 2"))
    score = lambda x, w: geo.region_score(x, w).first().score
    assert score(df, "user") == score(more, "user") and score(df, "message") > score(more, "message")


def test_plans(spark, sf):
    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    points = src.located(spark, sf)
    cells = plan(geo.assign_region_cells(points, src.grid_regions(spark, 20)))
    assert "Cartesian" not in cells and cells.count("BroadcastNestedLoopJoin") == plan(points).count("BroadcastNestedLoopJoin")  # only the one row with the number of documents
    top = plan(ind.top(ind.scored(ind.frequencies(ind.corpora_from_labels(src.labelled(spark, sf)))), 1, 50))
    assert "TakeOrderedAndProject" in top and "Window" not in top
    scan = plan(src.table(spark, sf, "events").where("ts >= timestamp_ntz'2024-01-10'").select("event_id"))
    assert "GreaterThanOrEqual(ts" in scan and "props" not in scan


def test_lexicon_files(spark, lexicon):
    for kind in ("csv", "json", "parquet"):
        at = sinks.folder(spark, "test")
        sinks.write_lexicon(lexicon, at, kind)
        assert sorted(map(tuple, src.load_lexicon(spark, at, kind).collect())) == sorted(map(tuple, lexicon.collect()))


def test_empty_tables(spark, lexicon):
    none = spark.createDataFrame([], "msg_id long, text string, gold int")
    assert cl.classify(none, lexicon).count() == 0 and ev.accuracy(cl.classify(none, lexicon, keep=("gold",))).first().accuracy is None
    assert ind.n_best(ind.scored(ind.frequencies(ind.corpora_from_labels(none))), 5).count() == 0


def test_selection_tries_the_whole_ranking(spark, sf):
    """Words below the first 400 of both lists are tried, and the lexicon is that of one pass in plain Python over all of them."""
    from moodmap.plans import lexicon_queries as lq

    docs = src.labelled(spark, sf)
    cands = lq._candidates(spark, sf)
    out = sel.incremental_select(cands, docs, rules=lq.RULES)
    order = sorted(cands.collect(), key=lambda r: (-r.score, r.word, r.polarity))
    texts = [(r.t, r.gold) for r in docs.select(tokens("text").alias("t"), "gold").collect()]
    where, hits = {}, [[] for _ in texts]
    for m, (t, _) in enumerate(texts):
        for i, w in enumerate(t):
            where.setdefault(w, {}).setdefault(m, []).append((i, -1 if i and t[i - 1] in NEGATORS_ALL else 1))

    def verdict(found):
        s = [x for _, x in sorted(found)]
        return 0 if not s else (s.count(1) > s.count(-1)) - (s.count(1) < s.count(-1)) or s[-1]

    lex = {}
    for r in order:
        if r.word in lex:
            continue
        new = {m: hits[m] + [(i, x * r.polarity) for i, x in found] for m, found in where.get(r.word, {}).items()}
        if sum((verdict(f) == texts[m][1]) - (verdict(hits[m]) == texts[m][1]) for m, f in new.items()) > 0:
            lex[r.word] = r.polarity
            for m, f in new.items():
                hits[m] = f
    assert out.entries == list(lex.items()) and out.tried == len(order)
    assert max(n for n, *_ in out.trace) >= 400


def test_best_lists_come_from_a_sweep_up_to_the_whole_ranking(spark, sf):
    from moodmap.plans import lexicon_queries as lq

    sc = ind.scored(ind.frequencies(lq._split(lq.corpora(spark, sf), "dev"), "message"))
    swept = {(r.min_freq, r.size_each, r.part): r for r in lq._swept(spark, sf).collect()}
    most = {k: ind.supported(sc, k).count() for k in (0, 5, 10)}
    assert {k: max(n for j, n, _ in swept if j == k) for k in most} == {k: max(v, 1) for k, v in most.items()} and most[0] > 1000
    docs = src.labelled(spark, sf)
    for n in (30, most[0]):
        lex = ind.n_best(sc, n).select("word", "polarity")
        pred = cl.classify(lq._split(docs, "dev"), lex, lq.RULES, "doc_id", 10**6, ("gold",))
        assert ev.accuracy(pred).first().correct == swept[0, n, "dev"].correct and lex.count() == swept[0, n, "dev"].entries
    rows = {r.name: r for r in lq._best_of_sweep(spark, sf).collect()}
    for k in most:
        best = max((r for (j, _, p), r in swept.items() if j == k and p == "dev"), key=lambda r: (r.accuracy, -r.size_each))
        row = rows[f"n-best, threshold {k}"]
        assert (row.acc_tuned, row.size, row.n_configs) == (best.accuracy, best.entries, sum(j == k for j, *_ in swept) // 2)
        assert row.acc_held_out == swept[k, best.size_each, "test"].accuracy

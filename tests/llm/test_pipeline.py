import corpus_pipeline
from pyspark.sql import functions as F

from .test_dart_minhash import brute
from .test_packing import WORDS, verified
from .test_secret_scan import brute as secrets
from tokenizers import Tokenizer

from moodmap.llm import exact_dedup, quality_rules
from moodmap.llm.common import staged


def counts(text):
    """The base verdict, plainly."""
    words = [w for w in __import__("re").findall(r"[^\x20\x09-\x0D]+", text or "")]
    seen = {}
    for i in range(len(words) - 7):
        seen.setdefault(tuple(words[i : i + 8]), []).append(i)
    covered = {i + k for at in seen.values() if len(at) > 1 for i in at for k in range(8)}
    return len(words) < 20 or 100 * len(covered) > 30 * len(words)


def test_stages_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    out = docs
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = out.collect()
        out = staged(stage(spark, out, sf), "test")
        after = out.collect()
        if k < 4:
            assert out.columns == docs.columns
        if k == 0:  # too few labels here for any cutoff, so the base rules decide
            assert {r.doc_id for r in after} == {r.doc_id for r in before if not counts(r.text)}
        elif k == 1:
            groups = {}
            for r in before:
                groups.setdefault(__import__("re").sub(r"[\x20\x09-\x0D]+", " ", r.text or ""), []).append(r.doc_id)
            assert sorted(r.doc_id for r in after) == sorted(map(min, groups.values()))
        elif k == 2:
            assert {r.doc_id for r in after} == set(brute([(r.doc_id, r.text) for r in before]).values())
        elif k == 3:
            for r in after:
                text = rows[r.doc_id].text
                assert (r.text == text) == (not secrets(text)), r.doc_id
                assert not any(text[a:b] in r.text for _, a, b in secrets(text))
        else:
            library = Tokenizer.from_file(WORDS)
            verified(after, {r.doc_id: [*library.encode(r.text or "", add_special_tokens=False).ids, 2] for r in before}, 4096)
    assert corpus_pipeline.run(spark, sf).count() == len(after)


def test_filters_keep_odd_rows_right(spark):
    long = " ".join(f"w{i}" for i in range(30))
    docs = spark.createDataFrame([(1, long, None, 9), (None, long + " x", "en", 8), (1, long, None, 9), (2, None, "xx", 7), (1, "other " + long, "en", 6)], "doc_id long, text string, lang string, stratum int")
    labels = spark.createDataFrame([(1, None), (None, 1)], "doc_id long, quality int")
    kept = quality_rules.filtered(docs, labels)
    assert kept.columns == docs.columns and kept.count() == 4
    once = exact_dedup.deduplicated(kept)
    assert once.columns == docs.columns and sorted((r.doc_id or 0, r.text) for r in once.collect()) == sorted([(1, long), (0, long + " x"), (1, "other " + long)])
    for empty in (quality_rules.filtered(docs.limit(0), labels), exact_dedup.deduplicated(docs.limit(0)), exact_dedup.exact_dedup(docs.limit(0))):
        assert empty.count() == 0


def test_heavy_split_equals_plain_grouping(spark):
    rows = [(i, f"text {i % 7}") for i in range(3000)] + [(10_000 + i, f"rare {i // 2}") for i in range(3000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    got = {r.doc_id: r for r in exact_dedup.exact_dedup(df, counters=40, heavy_share=20).collect()}
    groups = {}
    for i, t in rows:
        groups.setdefault(t, []).append(i)
    for t, ids in groups.items():
        assert all((got[i].keep_id, got[i].group_size, got[i].kept) == (min(ids), len(ids), i == min(ids)) for i in ids)


def test_binomial_tail_is_exact(spark):
    from math import comb

    cases = [(10, 0), (10, 3), (50, 7), (400, 12), (7, 7)]
    df = spark.createDataFrame(cases, "n long, k long").withColumn("p", quality_rules.binomial_tail(F.col("n"), F.col("k"), 0.05))
    for r in df.collect():
        assert abs(r.p - sum(comb(r.n, j) * 0.05**j * 0.95 ** (r.n - j) for j in range(r.k + 1))) < 1e-9 or (r.k > 0.05 * r.n and r.p == 1)


def test_binomial_tail_of_many_labels(spark):
    """Against the sum of all terms by log-gamma, relative to the tail; and for counts whose terms nobody would sum."""
    from math import exp, lgamma, log, log1p

    cases = [(1000, 0), (5000, 20), (100_000, 900), (100_000, 940), (2_000_000, 19_700)]
    big = (10**11, 10**9 - 200_000)
    got = {(r.n, r.k): r.p for r in spark.createDataFrame([*cases, big], "n long, k long").withColumn("p", quality_rules.binomial_tail(F.col("n"), F.col("k"), 0.01)).collect()}
    for n, k in cases:
        want = sum(exp(lgamma(n + 1) - lgamma(j + 1) - lgamma(n - j + 1) + j * log(0.01) + (n - j) * log1p(-0.01)) for j in range(k + 1))
        assert abs(got[n, k] - want) < 1e-6 * want, (n, k)
    assert 1e-11 < got[big] < 1e-9  # 6.36 standard deviations below the mean

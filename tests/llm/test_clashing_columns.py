"""Every filter and rewriter keeps columns whose names it uses itself, and those that need quoting."""

import pytest
from moodmap.llm import dart_minhash, exact_dedup, pii_feistel, quality_rules, secret_scan

NAMES = """kept_0 kept_1 kept_2 kept_99 pii pii_hits pii_gaps pii_new hits gaps new no_id id text_id kept_text_id kept_doc_id kept_id base tested spans least cut runs
assign access hex parts stratum words lines hashes windows ordered kept n_words word_chars n_symbols n_bangs n_lines n_dup_lines n_repeat_words cut_symbols cut_lines base_failed
rules_failed digest row_no group_size first class_id class_size comp node n keys shingles words_id copies x band a.b with`tick""".split()
STAGES = {
    "pii": lambda docs, labels: pii_feistel.pseudonymised(docs, "k").drop("pii_"),
    "quality": quality_rules.filtered,
    "exact": lambda docs, labels: exact_dedup.deduplicated(docs),
    "near": lambda docs, labels: dart_minhash.one_of_each(docs),
    "secrets": lambda docs, labels: secret_scan.redacted(docs),
}


@pytest.mark.parametrize("name", STAGES)
def test_clashing_names_stay(spark, name):
    text = " ".join(f"word{i}" for i in range(30))
    rows = [(i, f"{text} of {chr(97 + i) * 40} {i * 11} password=hunter2x 4111 1111 1111 1111", "en", *(f"{c} {i}" for c in NAMES)) for i in range(3)] + [(None, None, None, *NAMES)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, " + ", ".join(f"`{c.replace('`', '``')}` string" for c in NAMES))
    labels = spark.createDataFrame([(0, 1)], "doc_id long, quality int")
    out = STAGES[name](docs, labels)
    assert out.columns == docs.columns
    got = {r["doc_id"]: tuple(r)[3:] for r in out.collect()}
    want = {r[0]: r[3:] for r in rows}
    assert 0 in got and all(want[i] == v for i, v in got.items())
    if name in ("pii", "secrets"):
        assert len(got) == 4


def test_a_count_column_of_the_input_stays(spark):
    docs = spark.createDataFrame([(1, "x 4111111111111111", "theirs")], "doc_id long, text string, PII string")
    row = pii_feistel.pseudonymised(docs, "k").first()
    assert (row["PII"], row["pii_"]) == ("theirs", "card:1") and "4111111111111111" not in str(row)

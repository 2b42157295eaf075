"""The driver's contract, and a sample of queries against DuckDB on the smallest tables."""

import importlib
import math
import subprocess
import sys

import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ("corpus_conflict_last", "tokenize", "freq_table", "tscore_pos", "lex_nbest_t5", "classify", "rule_ablation", "pip_municipalities", "w_municipality", "neighbour_contrast", "st_session", "st_tumbling", "a_rollup", "win_moving_mood", "j_interval", "src_html")


def test_entry_imports_without_a_session():
    code = "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=__file__.rsplit("/tests", 1)[0])
    assert out.returncode == 0, out.stderr
    queries, sql = map(int, out.stdout.split())
    assert queries >= sql > 100


def test_entry(spark):
    assert importlib.import_module("__spark_entry__").entry(spark).count() > 0


def plain(v):
    if isinstance(v, float):
        return "NaN" if math.isnan(v) else f"{v + 0.0:.9g}"
    if isinstance(v, list | tuple):
        return "[" + ",".join(map(plain, v)) + "]"
    return str(v)


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, sf, name):
    entry = importlib.import_module("__spark_entry__")
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = entry.queries()[name](spark, sf)
    columns = sorted(df.columns)
    ours = sorted(tuple(plain(r[c]) for c in columns) for r in df.collect())
    cur = con.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    theirs = sorted(tuple(plain(row[names.index(c)]) for c in columns) for row in cur.fetchall())
    assert sorted(names) == columns and ours == theirs


@pytest.mark.parametrize("name", ("lex_manual", "src_lexicon", "src_lexicon_json", "sink_lexicon", "src_polygons"))
def test_query_follows_its_table(spark, sf, tmp_path, name):
    """Equal to SQL on the given tables and on fewer rows, with other results there: the rows come from the tables."""
    entry = importlib.import_module("__spark_entry__")
    few = {"documents": "doc_id % 10 = 0", "labels": "true", "customer": "c_custkey % 10 = 0"}
    for t, where in few.items():
        duckdb.execute(f"COPY (SELECT * FROM '{sf}/{t}.parquet' WHERE {where}) TO '{tmp_path}/{t}.parquet'")
    seen = []
    for at in (sf, tmp_path):
        con = duckdb.connect()
        for t in few:
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{at}/{t}.parquet'")
        df = entry.queries()[name](spark, str(at))
        theirs = con.execute(entry.oracle_sql()[name])
        names = [d[0] for d in theirs.description]
        seen.append(sorted(tuple(row) for row in df.select(*names).collect()))
        assert sorted(df.columns) == sorted(names) and seen[-1] == sorted(theirs.fetchall())
    assert seen[0] != seen[1]

import random
from collections import Counter

import numpy as np
from moodmap.llm import dart_minhash as dm


def bare(text):
    return [w for w in ("".join(c for c in x.casefold() if c.isalnum()) for x in (text or "").split()) if w]


def shingles(text):
    w = bare(text)
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    """Classes by union-find over every pair."""
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            a, b = sets[i], sets[j]
            if (a and b and len(a & b) >= 0.8 * len(a | b)) or bare(rows[i][1]) == bare(rows[j][1]):
                up[find(i)] = find(j)
    groups = {}
    for i in range(len(rows)):
        groups.setdefault(find(i), []).append(rows[i][0])
    return {d: min(g) for g in groups.values() for d in g}


def edited(rng, words, n):
    words = list(words)
    for _ in range(n):
        words[rng.randrange(len(words))] = f"edit{rng.randrange(10**6)}"
    return " ".join(words)


def test_classes_equal_brute_force(spark, sf):
    rng = random.Random(7)
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    base = [f"w{rng.randrange(500)}" for _ in range(150)]
    rows += [(1000 + i, edited(rng, base, rng.randrange(0, 9))) for i in range(120)]  # a family on both sides of the limit
    passage = " ".join(f"p{i}" for i in range(60))
    rows += [(2000 + i, passage + " " + " ".join(f"q{rng.randrange(10**6)}" for _ in range(60))) for i in range(60)]
    rows += [(3000, None), (3001, ""), (3002, " \n "), (3003, "two words"), (3004, "Two words."), (3005, "x " * 5000), (3006, "x " * 6000)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in dm.near_classes(df).collect()}
    want = brute(rows)
    assert {d: r.class_id for d, r in got.items()} == want
    assert sum(r.kept for r in got.values()) == len(set(want.values()))


def test_estimates_weighted_similarity():
    rng = np.random.default_rng(3)
    k = 4000
    elements = rng.integers(1, 2**63, 60).astype(np.uint64)
    a, b = rng.uniform(0, 3, 60), rng.uniform(0, 3, 60)
    a[:5] = 0
    a, b = np.maximum(a, 1e-9), np.maximum(b, 1e-9)
    with np.errstate(over="ignore"):
        s = dm.signatures(np.concatenate([elements, elements]), np.concatenate([a, b]), np.array([60, 60]), k)
    assert abs((s[0] == s[1]).mean() - np.minimum(a, b).sum() / np.maximum(a, b).sum()) < 0.03


def test_null_ids_repeated_rows_empty_table(spark):
    text = " ".join(f"w{i}" for i in range(40))
    df = spark.createDataFrame([(None, text), (4, text), (4, text), (None, "alone here")], "doc_id long, text string")
    rows = dm.near_classes(df).collect()
    assert len(rows) == 4 and sum(r.kept for r in rows) == 2
    assert sorted((r.doc_id or 0, r.class_id or 0, r.class_size) for r in rows) == [(0, 0, 1), (0, 4, 3), (4, 4, 3), (4, 4, 3)]
    assert dm.near_classes(df.limit(0)).count() == 0


def counts(text):
    w = bare(text)
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()


def test_occurrences_give_weighted_similarity(spark):
    line = " ".join(f"a{i}" for i in range(12))
    rest = " ".join(f"b{i}" for i in range(60))
    rows = [(1, f"{rest} {line}"), (2, f"{rest} " + f"{line} " * 8), (3, f"{rest} " + f"{line} " * 9), (4, "x " * 500), (5, "x " * 100)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in dm.near_classes(df).collect()}
    for i, a in rows:
        for j, b in rows:
            x, y = counts(a), counts(b)
            assert (got[i] == got[j]) == ((x & y).total() >= 0.8 * (x | y).total()), (i, j)
    plain = {r.doc_id: r.class_id for r in dm.near_classes(df, weighted=False).collect()}
    assert plain[4] == plain[5] and plain[2] == plain[3]


def family(rng, n, slots=16, variants=6, length=200):
    """Texts of one template, alike at about a half; with pairs of near copies among them."""
    texts = []
    for _ in range(n):
        words = [f"w{i}" for i in range(length)]
        for s in range(slots):
            words[s * 12 + 5] = f"v{s}x{rng.randrange(variants)}"
        texts.append(words)
    return texts


def test_large_families_cost_linear_pairs(spark, monkeypatch):
    """Pairs that are compared, for a family of n and of 3n in which only planted copies are alike; all of which are found."""
    compared = []
    real = dm.verified

    def counted(pairs, sets, alike):
        compared[-1] += pairs.count()
        return real(pairs, sets, alike)

    monkeypatch.setattr(dm, "verified", counted)
    for n in (300, 900):
        rng = random.Random(5)
        texts = family(rng, n)
        for k in range(0, n, 10):  # every tenth one is followed by a copy of it with two words changed
            texts[k + 1] = [*texts[k]]
            texts[k + 1][k % 50], texts[k + 1][k % 50 + 1] = f"e{k}", f"f{k}"
        df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
        compared.append(0)
        got = {r.doc_id: r.class_id for r in dm.near_classes(df, outside=16).collect()}
        assert all(got[k] == got[k + 1] for k in range(0, n, 10))
        alike = {(i, j) for i in range(n) for j in range(i) if sum(a != b for a, b in zip(texts[i], texts[j], strict=True)) <= 3}
        assert all(got[i] == got[j] for i, j in alike)
    assert compared[1] < 5 * compared[0], compared


def test_deeper_keys_find_what_brute_force_finds(spark, sf):
    """All the way through the split buckets: no member may stay outside, so every mixed bucket is split, to the last depth."""
    rng = random.Random(7)
    base = [f"w{rng.randrange(500)}" for _ in range(150)]
    rows = [(1000 + i, edited(rng, base, rng.randrange(0, 9))) for i in range(100)]
    got = {r.doc_id: r.class_id for r in dm.near_classes(spark.createDataFrame(rows, "doc_id long, text string"), outside=0, depths=(8,)).collect()}
    want = brute(rows)
    pairs = [(i, j) for i in want for j in want if i < j and want[i] == want[j]]
    assert all(got[i] != got[j] or want[i] == want[j] for i in want for j in want)
    assert sum(got[i] == got[j] for i, j in pairs) >= 0.9 * len(pairs)


def test_split_buckets_lose_no_link(spark):
    """Longer keys that meet hardly any pair: what they do not find, the search of the split buckets themselves does."""
    rng = random.Random(11)
    texts = family(rng, 80)
    for k in range(0, 80, 2):
        texts[k + 1] = [*texts[k]]
        texts[k + 1][k], texts[k + 1][k + 1] = f"e{k}", f"f{k}"
    rows = [(i, " ".join(w)) for i, w in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in dm.near_classes(df, bands=8, rows=1, outside=0, trees=1, depths=(64,)).collect()}
    want = brute(rows)
    assert len(set(want.values())) == 40
    assert got == want


def test_parities_rule_out_no_link():
    """Sets differ in as many elements as in parities at least, also where elements repeat."""
    import pyarrow as pa

    rng = np.random.default_rng(4)
    sets = [rng.integers(-(2**31), 2**31, 300)] + [np.array([], int)]
    for k in (1, 10, 30, 33, 34, 60, 150):
        sets.append(np.concatenate([sets[0][k:], rng.integers(-(2**31), 2**31, k), sets[0][-2:]]))
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(sets))), pa.array([list(map(int, s)) for s in sets], pa.list_(pa.int32()))], ["node", "shingles"])
    out = pa.Table.from_batches(dm._parities([batch.slice(0, 2), batch.slice(2)])).to_pylist()
    for i, a in enumerate(sets):
        for j, b in enumerate(sets):
            apart = sum(((out[i][f"p{w}"] ^ out[j][f"p{w}"]) & (2**64 - 1)).bit_count() for w in range(dm.PARITIES))
            assert apart <= len(a) + len(b) - 2 * len(set(a) & set(b))
    far = sum(((out[0][f"p{w}"] ^ out[-1][f"p{w}"]) & (2**64 - 1)).bit_count() for w in range(dm.PARITIES))
    assert far > 600 * 0.2 / 1.8


def test_rows_picked_by_bits_are_not_shuffled(spark):
    """Numbers at the borders of words and of partitions; the rows themselves go through no exchange."""
    import re

    numbers = [0, 1, 62, 63, 64, 127, 128, 2**33 - 1, 2**33, 2**33 + 63, 2**40 + 5]
    rows = spark.createDataFrame([(n, "x") for n in numbers], "row_no long, text string")
    for some in (numbers[::2], numbers[1::2], numbers, []):
        chosen = spark.createDataFrame([(n,) for n in some * 2] + [(2**50,)], "node long")
        out = dm.by_bits(rows, dm.F.col("row_no"), dm.F.col("node"), chosen)
        assert sorted(r.row_no for r in out.collect()) == sorted(some) and out.columns == ["row_no", "text"]
    assert not re.search(r"Exchange hashpartitioning", out._jdf.queryExecution().executedPlan().toString())

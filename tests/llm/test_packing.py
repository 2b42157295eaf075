import random
import zlib
from collections import Counter, defaultdict

import numpy as np
from moodmap import _tokenizer_assets
import pyarrow as pa
from moodmap.llm import packing
from tokenizers import Tokenizer

WORDS = _tokenizer_assets.path("word_bpe_49k.json")


def verified(rows, want, window):
    """Every document's ids once, in gapless pieces; every sequence gapless; the share of padding."""
    docs, sequences = defaultdict(list), defaultdict(list)
    for r in rows:
        docs[r.doc_id].append(r)
        sequences[r.sequence_id].append((r.offset, r.length))
    assert docs.keys() == want.keys()
    for i, pieces in docs.items():
        at = 0
        for r in sorted(pieces, key=lambda r: r.start):
            ids = want[i][r.start : r.start + r.length]
            assert r.start == at and r.doc_tokens == len(want[i]) and r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
            at += r.length
        assert at == len(want[i])
    padding = 0
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= window
        padding += 0 if at & (at - 1) == 0 else window - at
    assert set(sequences) == set(range(len(sequences)))
    return padding / (padding + sum(map(len, want.values())))


def test_pieces_equal_library_and_fill(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    odd = spark.createDataFrame([(-1, None), (-2, ""), (-3, " \n"), (-4, "İ <|endoftext|>x\x1cy z Σ 😀"), (-5, "one " * 9000)], "doc_id long, text string")
    both = docs.union(odd)
    library = Tokenizer.from_file(WORDS)
    want = {r.doc_id: [*library.encode(r.text or "", add_special_tokens=False).ids, 2] for r in both.collect()}
    assert verified(packing.packed(both, WORDS).collect(), want, 4096) < 0.03
    assert verified(packing.packed(both, WORDS, 512).collect(), want, 512) < 0.02
    assert packing.packed(docs.limit(0), WORDS).count() == 0


def test_repeated_and_hot_rows(spark):
    docs = spark.createDataFrame([(7, "same text")] * 300 + [(None, "x")] * 5, "doc_id long, text string")
    rows = packing.packed(docs, WORDS).collect()
    assert len(rows) == 305 and len({(r.sequence_id, r.offset) for r in rows}) == 305


def test_plan_uses_each_piece_once_and_does_not_grow():
    rng = random.Random(2)
    small = Counter(min(4096, max(1, int(rng.lognormvariate(6, 1)))) for _ in range(20000))
    sizes = []
    for times in (1, 1000):
        counts = {k: v * times for k, v in small.items()}
        p = packing.plan(counts)
        used = Counter()
        for pattern, t in zip(p.patterns, p.times, strict=True):
            assert sum(pattern) <= 4096 and t > 0
            for v in pattern:
                used[v] += t
        assert used == Counter(counts)
        full = sum(sum(x) * t for x, t in zip(p.patterns, p.times, strict=True))
        assert full / (4096 * sum(p.times)) > 0.99
        sizes.append(len(p.patterns))
    assert sizes[1] < 4 * sizes[0] + 40000


def test_least_squares_solves_what_can_be_solved():
    combos = np.array([[3000, 1096, 0, 0], [2048, 2048, 0, 0], [2000, 1000, 1096, 0]])
    want = np.array([50.0, 7.0, 20.0])
    histogram = np.bincount(combos.ravel(), ((combos > 0) * want[:, None]).ravel(), 4097)
    assert np.abs(packing.least_squares(combos, histogram) - want).max() < 0.1


def test_ids_of_odd_texts_equal_the_library(monkeypatch):
    """Looked-up and parted stretches, with small caches, against the library; also a text for every sign up to U+2FFF."""
    monkeypatch.setattr(packing, "CACHED", 300)
    monkeypatch.setattr(packing, "CACHED_PARTS", 100)
    content = open(WORDS, "rb").read()
    words, library = packing.WordIds(content), Tokenizer.from_str(content.decode())
    assert words.merges is not None
    rng = random.Random(3)
    signs = [*"abcXYZ019'\u2019 \t\n\r\v\f<|>.,-_#$%&éÉüÜßçœŒ«»“”…–Σ中😀ﬁ¼²ẞ\x1c\x00\x7f\u0301\u0130\u017f\u00a0\u0085\u2028", "<|endoftext|>", "<|startoftext|>", "'s", "'LL", "'re", "</w>", "x" * 40]
    texts = ["".join(rng.choice(signs) for _ in range(rng.randint(0, 25))) for _ in range(6000)] + [f"a{chr(k)}b {chr(k)}" for k in range(1, 0x3000)]
    for k in range(0, len(texts), 700):
        some = texts[k : k + 700]
        ids, at = words.ids(pa.array(some))
        for text, e, a, b in zip(some, library.encode_batch(some, add_special_tokens=False), at, at[1:], strict=False):
            assert ids[4 * a : 4 * b] == np.array(e.ids, "<u4").tobytes(), text
    other = content.replace(b"[\\\\p{N}]|", b"[\\\\p{N}]+|")
    assert other != content and packing.WordIds(other).merges is None


def test_portions_hold_every_row_once():
    sizes = [0, 5, 100, 1, 1, 1, 0, 7]
    found = list(packing.portions(pa.array(["x" * n for n in sizes]), 8))
    assert [x for a, b in found for x in range(a, b)] == list(range(len(sizes)))
    assert all(b == a + 1 or sum(sizes[a:b]) <= 8 for a, b in found)

import base64
import hashlib
import os
import random
import subprocess
import sys

from moodmap import _tokenizer_assets
import pytest
import sentencepiece
import tiktoken
from moodmap.llm import byte_bpe, token_counts
from tokenizers import Tokenizer

MULTI = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
ODD = ["", " ", "\n\n  x", "don't we'll", "a" * 5000, "ab" * 4000, "Ünï😀çødé 你好 ́x", "<|endoftext|> end<|startoftext|>of", "tab\tnew\nline\r\n\x1c\x85  z", "İSTANBUL ΣΑΣ", "x" * 30 + " ", "\0 nul", "9876543210 1,234.5 --- ###"]


def noise(rng, n):
    return "".join(rng.choice(["abcdefgh", " ", "\n", "0123", "éüß", "😀漢", "<|endoftext|>", "'s ", ".,!?", "ab ab ab "]) if rng.random() < 0.3 else chr(rng.choice([97, 101, 32, 116, 104, 233])) for _ in range(n))


@pytest.fixture(scope="module")
def texts(spark, sf):
    rng = random.Random(3)
    return ODD + [noise(rng, n) for n in (5, 50, 500, 5000) for _ in range(8)] + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").limit(60).collect()]


def test_byte_bpe_equals_library(spark, texts):
    content = open(MULTI, "rb").read()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, content.splitlines())}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    own = byte_bpe.ByteBpe.from_file(content, _tokenizer_assets.PATTERN)
    for t in texts:
        assert own.encode(t) == library.encode_ordinary(t)
    rows = {i: t for i, t in enumerate([*texts, None])}
    got = byte_bpe.round_trip(spark.createDataFrame(list(rows.items()), "doc_id long, text string"), MULTI, _tokenizer_assets.PATTERN).collect()
    assert len(got) == len(rows)
    for r in got:
        t = rows[r.doc_id] or ""
        ids = library.encode_ordinary(t)
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())


def test_encode_then_decode(spark):
    docs = spark.createDataFrame([(1, "héllo wörld"), (None, None), (1, "héllo wörld")], "doc_id long, text string")
    back = byte_bpe.decode(byte_bpe.encode(docs, MULTI, _tokenizer_assets.PATTERN), MULTI, _tokenizer_assets.PATTERN)
    assert sorted((r.doc_id or 0, r.text) for r in back.collect()) == [(0, ""), (1, "héllo wörld"), (1, "héllo wörld")]
    assert byte_bpe.round_trip(docs.limit(0), MULTI, _tokenizer_assets.PATTERN).count() == 0


def test_rank_queue_order():
    rng = random.Random(1)
    queue, waiting = byte_bpe.RankQueue(50256), []
    for _ in range(3000):
        if waiting and rng.random() < 0.5:
            waiting.sort()
            assert queue.pop() == waiting.pop(0)
        else:
            x = (rng.choice([rng.randrange(50257), rng.randrange(5)]), rng.randrange(1000))
            waiting.append(x)
            queue.push(*x)


@pytest.mark.parametrize("path", [WORDS, PIECES])
def test_counts_equal_library(spark, texts, path):
    rng = random.Random(4)
    long = [noise(rng, 3000) for _ in range(10)] + ["x" * 3000, "a b " * 800, "nospace" * 500 + " tail"]
    rows = {i: t for i, t in enumerate([*texts, *long, None])}
    for chunk, overlap in ((128, 32), (1024, 64), (8192, 256)):
        df = spark.createDataFrame(list(rows.items()), "doc_id long, text string").repartition(4)
        got = {r.doc_id: r for r in token_counts.token_counts(df, path, 100, chunk, overlap).collect()}
        if path == WORDS:
            library = Tokenizer.from_file(path)
            want = {i: len(library.encode(t or "", add_special_tokens=False)) for i, t in rows.items()}
        else:
            library = sentencepiece.SentencePieceProcessor(model_file=path)
            want = {i: len(library.encode(t or "")) for i, t in rows.items()}
        assert {i: r.n_tokens for i, r in got.items()} == want
        assert all(r.n_bytes == len((rows[i] or "").encode()) and r.over_limit == (want[i] > 100) for i, r in got.items())


def test_memory_does_not_grow_with_a_text():
    """Peak memory beside the text, in a process of its own, for a text of 0.5 and of 6 million characters."""
    code = """
import resource, sys
from moodmap import _tokenizer_assets
from moodmap.llm import token_counts as t
peak = lambda: resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
library = t.loaded(open(_tokenizer_assets.path("word_bpe_49k.json"), "rb").read(), "json")
text = "some words of a text, and 12 more; " * (int(sys.argv[1]) // 35)
list(t.resynchronised(text[:30000], library))
before = peak()
n = sum(map(len, t.resynchronised(text, library)))
print(n, peak() - before)
"""
    grown = []
    for size in (500_000, 6_000_000):
        out = subprocess.run([sys.executable, "-c", code, str(size)], capture_output=True, text=True, env=os.environ, check=True)
        n, kb = map(int, out.stdout.split())
        assert n == 11 * (size // 35)
        grown.append(kb)
    assert grown[1] < grown[0] + 20_000, grown

"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

A pre-token's bytes form a linked list of tokens, known by where they start. Every
adjacent pair whose bytes have a rank waits in that rank's bucket, a heap of
positions. Three levels of 64-bit words say which ranks have a bucket, so the
lowest rank is found by three find-first-set steps, whatever the pre-token's
length. A popped position is stale, and skipped, if the pair there has changed.
Always the lowest rank, leftmost first: n bytes take O(n log n) steps, also in one
pre-token of many megabytes. A pre-token that is a token itself is taken whole.

Whole texts are encoded, without special tokens; null counts as empty (0 tokens).
Repeated rows are encoded alike; an empty table gives no rows; columns other than
doc_id and text are not read. Workers keep encoded pre-tokens in two
generations of bounded size.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterable, Iterator
from heapq import heappop, heappush

import pyarrow as pa
import regex
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship, whole_text

CACHED = 500_000
CACHED_BYTES = 64
BIT = [1 << i for i in range(64)]


class RankQueue:
    """Positions by rank; ``pop`` gives the lowest rank's leftmost position."""

    def __init__(self, ranks: int):
        self.low = [0] * ((ranks >> 6) + 1)
        self.mid = [0] * ((ranks >> 12) + 1)
        self.top = 0
        self.buckets: dict[int, list[int]] = {}

    def push(self, rank: int, at: int) -> None:
        bucket = self.buckets.get(rank)
        if bucket is not None:
            heappush(bucket, at)
            return
        self.buckets[rank] = [at]
        word = rank >> 6
        self.low[word] |= BIT[rank & 63]
        self.mid[word >> 6] |= BIT[word & 63]
        self.top |= 1 << (word >> 6)

    def pop(self) -> tuple[int, int]:
        block = (self.top & -self.top).bit_length() - 1
        bits = self.mid[block]
        word = (block << 6) + (bits & -bits).bit_length() - 1
        bits = self.low[word]
        rank = (word << 6) + (bits & -bits).bit_length() - 1
        bucket = self.buckets[rank]
        at = heappop(bucket)
        if not bucket:
            del self.buckets[rank]
            self.low[word] &= ~BIT[rank & 63]
            if not self.low[word]:
                self.mid[block] &= ~BIT[word & 63]
                if not self.mid[block]:
                    self.top &= ~(1 << block)
        return rank, at


class Encoded(dict):
    """Pre-tokens with their ids in decimal, in two generations: what the full younger one held stays until the next is full."""

    def __init__(self, encode):
        super().__init__()
        self.encode, self.older = encode, {}

    def __missing__(self, piece: str) -> str:
        ids = self.older.get(piece)
        if ids is None:
            ids = ",".join(map(str, self.encode(piece.encode())))
        if len(piece) <= CACHED_BYTES:
            if len(self) >= CACHED:
                self.older = self.copy()
                self.clear()
            self[piece] = ids
        return ids


class ByteBpe:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks = ranks
        self.tokens = {i: b for b, i in ranks.items()}
        self.by_text = {str(i): b for b, i in ranks.items()}
        self.pieces = regex.compile(pattern).findall
        self.queue = RankQueue(max(ranks.values()) if ranks else 0)
        self.encoded = Encoded(self.encode_piece)

    @classmethod
    def from_file(cls, content: bytes, pattern: str) -> ByteBpe:
        """``content``: lines of a token in base64 and its rank."""
        return cls({base64.b64decode(a): int(b) for a, b in (line.split() for line in content.splitlines() if line)}, pattern)

    def encode_piece(self, piece: bytes) -> list[int]:
        ranks = self.ranks
        whole = ranks.get(piece)
        if whole is not None:
            return [whole]
        n, queue, get = len(piece), self.queue, ranks.get
        end = list(range(1, n + 1))  # of the token that starts there
        before = list(range(-1, n))  # where the token before starts
        pair = [-1] * n  # rank of the token there joined with the next
        push, pop = queue.push, queue.pop
        for i in range(n - 1):
            rank = get(piece[i : i + 2])
            if rank is not None:
                pair[i] = rank
                push(rank, i)
        while queue.top:
            rank, i = pop()
            if pair[i] != rank:
                continue
            j = end[i]
            k = end[i] = end[j]
            pair[j] = pair[i] = -1
            if k < n:
                before[k] = i
                rank = get(piece[i : end[k]])
                if rank is not None:
                    pair[i] = rank
                    push(rank, i)
            if i:
                h = before[i]
                rank = get(piece[h:k])
                if rank is None:
                    pair[h] = -1
                elif pair[h] != rank:
                    pair[h] = rank
                    push(rank, h)
        out, i = [], 0
        while i < n:
            out.append(ranks[piece[i : end[i]]])
            i = end[i]
        return out

    def encode_text(self, text: str) -> str:
        """The ids in decimal, joined by commas."""
        return ",".join(map(self.encoded.__getitem__, self.pieces(text)))

    def encode(self, text: str) -> list[int]:
        return [int(x) for x in self.encode_text(text).split(",") if x]

    def decode_text(self, ids: str) -> bytes:
        return b"".join(map(self.by_text.__getitem__, ids.split(","))) if ids else b""

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


_loaded: dict[tuple[str, str], ByteBpe] = {}


def loaded(content: bytes, pattern: str) -> ByteBpe:
    """One encoder for each worker and vocabulary."""
    key = (hashlib.sha256(content).hexdigest(), pattern)
    if key not in _loaded:
        _loaded[key] = ByteBpe.from_file(content, pattern)
    return _loaded[key]


def vocabulary(df: DataFrame, path: str, limit: int = 64 << 20) -> Broadcast:
    """The vocabulary file's bytes for the workers, which need not have the file; it must be below ``limit`` bytes."""
    with open(path, "rb") as f:
        content = f.read(limit + 1)
    if len(content) > limit:
        raise ValueError(f"{path} is larger than {limit} bytes")
    return df.sparkSession.sparkContext.broadcast(content)


def _digests(content: Broadcast, pattern: str):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(content.value, pattern)
        for batch in batches:
            n, ids_sha, text_sha = [], [], []
            for text in batch.column(1):
                ids = bpe.encode_text(text.as_py())
                n.append(ids.count(",") + 1 if ids else 0)
                ids_sha.append(hashlib.sha256(ids.encode()).hexdigest())
                text_sha.append(hashlib.sha256(bpe.decode_text(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def _ids(content: Broadcast, pattern: str):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(content.value, pattern)
        for batch in batches:
            ids = [bpe.encode(text.as_py()) for text in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return run


def _texts(content: Broadcast, pattern: str):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(content.value, pattern)
        for batch in batches:
            texts = [bpe.decode(x or []).decode(errors="replace") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return run


def _inputs(docs: DataFrame, column) -> DataFrame:
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), column)


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, ids."""
    return _inputs(docs, whole_text().alias("text")).mapInArrow(_ids(vocabulary(docs, path), pattern), "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, text from doc_id, ids; bytes that are no UTF-8 become replacement characters."""
    return _inputs(encoded, F.col("ids").cast("array<int>").alias("ids")).mapInArrow(_texts(vocabulary(encoded, path), pattern), "doc_id long, text string")


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: one row for each document."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return _inputs(docs, whole_text().alias("text")).mapInArrow(_digests(vocabulary(docs, path), pattern), schema)

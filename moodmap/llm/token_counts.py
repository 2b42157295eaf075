"""Token counts by overlap resynchronisation.

A text up to ``chunk`` characters is encoded at once, by the tokenizer's library or,
for a .json file that drops white space, stretch by stretch as ``packing.WordIds``
does (the same ids; equal stretches of many texts are encoded once). A longer one is cut into chunks that overlap; each is encoded with offsets, and
neighbours are spliced at a common boundary inside their overlap. A boundary
counts as proven only where

- both encodings start a token there, with the same offsets and ids for the tokens
  before and after it, and
- the tokenizer joins no characters over it: for a .json file, whose pre-tokenizer
  drops white space, where ASCII white space begins or ends; for a .model file
  where a blank follows another character, if no piece of the vocabulary has a
  blank after another character (looked up once; else nothing is proven, and a
  long text is encoded whole).

Where an overlap holds no such boundary, the left chunk is extended (doubling) and
encoded again, in the end to the right one's end, when the two become one chunk.
So counts equal those of the whole text. Beside the text itself, memory holds two
chunks at a time, encoded one after the other, unless a text has no white space at
all.

Null counts as empty: 0 tokens. Repeated rows are counted alike; an empty table
gives no rows; columns other than doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
import os
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .byte_bpe import vocabulary
from .common import ship, whole_text
from .packing import AT_ONCE, WordIds, portions

CHUNK, OVERLAP, AGREE = 8192, 256, 2
SPACES = " \t\n\r"


class JsonChunk:
    """An encoded chunk of the tokenizers library, asked for single tokens only."""

    def __init__(self, encoding):
        self.encoding, self.ids = encoding, encoding.ids

    def starting(self, at: int) -> int | None:
        """The first token that starts at a character."""
        k = self.encoding.char_to_token(at)
        return k if k is not None and self.span(k)[0] == at else None

    def span(self, k: int) -> tuple[int, int]:
        return self.encoding.token_to_chars(k)


class JsonTokens:
    """The tokenizers library."""

    def __init__(self, content: bytes):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(content.decode())
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.words = WordIds(content) if self._drops_blanks() else None

    def _drops_blanks(self) -> bool:
        one, two, both = (e.ids for e in self.tokenizer.encode_batch(["a", "b", "a \n\t\r\v\f b"], add_special_tokens=False))
        return one + two == both

    def splits(self, before: str, after: str) -> bool:
        return (before in SPACES) != (after in SPACES)

    def counts(self, texts: pa.StringArray) -> list[int]:
        if self.words:
            return self.words.counts(texts)
        return [len(e) for e in self.tokenizer.encode_batch_fast(texts.to_pylist(), add_special_tokens=False)]

    def chunk(self, text: str) -> JsonChunk:
        return JsonChunk(self.tokenizer.encode(text, add_special_tokens=False))


class PieceChunk:
    """An encoded chunk of the sentencepiece library, whose offsets are in bytes."""

    def __init__(self, text: str, pieces):
        char = range(len(text) + 1)  # the character at each byte
        if not text.isascii():
            char = [k for k, c in enumerate(text) for _ in range(len(c.encode()))] + [len(text)]
        self.ids = [p.id for p in pieces]
        self.spans = [(char[p.begin], char[p.end]) for p in pieces]
        self.first: dict[int, int] = {}
        for k, (a, _) in enumerate(self.spans):
            self.first.setdefault(a, k)

    def starting(self, at: int) -> int | None:
        return self.first.get(at)

    def span(self, k: int) -> tuple[int, int]:
        return self.spans[k]


class PieceTokens:
    """The sentencepiece library."""

    def __init__(self, content: bytes):
        import sentencepiece

        self.processor = sentencepiece.SentencePieceProcessor(model_proto=content)
        pieces = (self.processor.id_to_piece(i) for i in range(self.processor.get_piece_size()))
        self.joins = any("\u2581" in p.lstrip("\u2581") for p in pieces)

    def splits(self, before: str, after: str) -> bool:
        return after == " " and before not in SPACES and not self.joins

    def counts(self, texts: pa.StringArray) -> list[int]:
        return [len(x) for x in self.processor.encode(texts.to_pylist(), num_threads=1)]

    def chunk(self, text: str) -> PieceChunk:
        return PieceChunk(text, self.processor.encode(text, return_type="proto").pieces)


def _boundary(text: str, left, left_at: int, right, right_at: int, end: int, splits: Callable) -> tuple[int, int] | None:
    """Indices into ``left`` and ``right`` of a token with which a proven boundary begins, the middle of the overlap first."""
    middle = (right_at + end) // 2
    for at in sorted(range(right_at + 1, end), key=lambda x: abs(x - middle)):
        if not splits(text[at - 1], text[at]):
            continue
        k, j = left.starting(at - left_at), right.starting(at - right_at)
        if k is None or j is None or min(k, j) < AGREE or k + AGREE > len(left.ids) or j + AGREE > len(right.ids):
            continue
        if left.ids[k - AGREE : k + AGREE] != right.ids[j - AGREE : j + AGREE]:
            continue
        if all(x + left_at == y + right_at for d in range(-AGREE, AGREE) for x, y in zip(left.span(k + d), right.span(j + d), strict=True)):
            return k, j
    return None


def resynchronised(text: str, library: JsonTokens | PieceTokens, chunk: int = CHUNK, overlap: int = OVERLAP) -> Iterator[list[int]]:
    """The ids of ``text``, in parts, from overlapping chunks."""
    start, end = 0, min(chunk, len(text))
    current = library.chunk(text[:end])
    taken = 0  # tokens of the current chunk that are out already
    for right_at in range(chunk - overlap, len(text) - overlap, chunk - overlap):
        right_end = min(right_at + chunk, len(text))
        right = library.chunk(text[right_at:right_end])
        wider = overlap
        found = _boundary(text, current, start, right, right_at, end, library.splits)
        while found is None:
            wider *= 2
            end = min(right_at + wider, right_end)
            current = library.chunk(text[start:end])  # what comes before its first boundary stays, and so does ``taken``
            if end >= right_end:
                break
            found = _boundary(text, current, start, right, right_at, end, library.splits)
        if found is None:
            continue  # the two have become one
        yield current.ids[taken : found[0]]
        start, end, current, taken = right_at, right_end, right, found[1]
    yield current.ids[taken:]


_loaded: dict[str, JsonTokens | PieceTokens] = {}


def loaded(content: bytes, kind: str) -> JsonTokens | PieceTokens:
    key = hashlib.sha256(content).hexdigest()
    if key not in _loaded:
        _loaded[key] = (PieceTokens if kind == "model" else JsonTokens)(content)
    return _loaded[key]


def _counted(content: Broadcast, kind: str, limit: int, chunk: int, overlap: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        library = loaded(content.value, kind)
        for batch in batches:
            for first, past in portions(batch.column(1), AT_ONCE):
                texts = pa.concat_arrays([batch.column(1).slice(first, past - first)])
                long = pc.greater(pc.utf8_length(texts), chunk)
                counts = np.zeros(len(texts), np.int64)
                where = long.to_numpy(zero_copy_only=False)
                counts[~where] = library.counts(texts.filter(pc.invert(long)))
                counts[where] = [sum(map(len, resynchronised(t.as_py(), library, chunk, overlap))) for t in texts.filter(long)]
                docs, sizes = batch.column(0).slice(first, past - first), pc.binary_length(texts).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([docs, sizes, pa.array(counts), pa.array(counts > limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return run


def token_counts(docs: DataFrame, path: str, limit: int = 2048, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit: one row for each document; ``path`` is a .json or a .model file."""
    if not 0 < overlap < chunk:
        raise ValueError("overlap must be between 0 and chunk")
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(_counted(vocabulary(docs, path), path.rsplit(".", 1)[-1], limit, chunk, overlap), "doc_id long, n_bytes long, n_tokens long, over_limit boolean")

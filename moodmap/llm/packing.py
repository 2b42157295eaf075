"""Packing by non-negative least squares over a length histogram.

1. Documents become token ids and end with one closing id; a document longer than
   the window is cut at multiples of the window, and each piece gets its CRC-32.
2. The histogram of piece lengths has at most ``window`` bins, however large the
   corpus, and is all that reaches the driver.
3. Shallow combinations (two to four lengths) that fill the window exactly are
   enumerated from the bins in use: for each length its complement, then triples
   and quadruples on a fixed stride. Non-negative least squares (projected gradient
   with momentum) gives how often each should be used so that their sum comes
   nearest to the histogram; counts are rounded, the largest first, within what is
   there.
4. What is left over is packed greedily, by lengths and not by pieces: the longest
   length takes the longest that fit, and the pattern found is repeated as often as
   its lengths allow. So the plan's size depends on the bins alone.
5. A piece's number within its length (numbered in salted groups, with offsets from
   the groups' counts) picks its place in the plan by binary search.

Null and empty texts are one closing id. Repeated rows are packed as documents of
their own; null ids are kept. An empty table gives no rows. Padding: the last
patterns of the greedy step may leave a gap, everything else fills the window.
"""

from __future__ import annotations

import hashlib
import json
import os
import re
import sys
import zlib
from array import array
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .byte_bpe import vocabulary
from .common import ship, staged, whole_text

WINDOW, CLOSING = 4096, 2
CACHED, CACHED_PARTS, CACHED_CHARS = 400_000, 250_000, 32  # of each generation; at most about 300 MB for a worker
AT_ONCE = 4 << 20  # bytes of text that are looked up together
MARK, PARTED = "\x7f", b"\xff" * 4  # no id has the value of the second
PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
#: The steps before the merges for which ``parts`` stands.
STEPS = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
}
#: Signs that NFC leaves alone in any order, whose small letters are one sign each, and whose kind no version of Unicode changes.
LATIN = "a-z\u00df-\u00f6\u00f8-\u00ff\u0153"
SIMPLE = re.compile("[!-;=-~\u00a1\u00ab\u00bb\u00bf\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff\u0152\u0153\u2013\u2014\u2018-\u201e\u2026]*")
PARTS = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{LATIN}]+|[0-9]|\n|[^{LATIN}0-9\n]+")


def shown(byte: int) -> str:
    """The sign that stands for a byte in byte-level vocabularies: itself if it can be seen, else the next one from U+0100."""
    hidden = [x for x in range(256) if not (33 <= x <= 126 or 161 <= x <= 172 or 174 <= x <= 255)]
    return chr(256 + hidden.index(byte)) if byte in hidden else chr(byte)


class Known(dict):
    """What was looked up, in two generations: what the full younger one held stays until the next is full."""

    def __init__(self, limit: int, always: dict | None = None):
        super().__init__(always or {})
        self.limit, self.always, self.older = limit, always or {}, {}

    def missing(self, wanted: set) -> list:
        """Those of ``wanted`` that neither generation has; those of the older one are moved."""
        if len(self) > self.limit:
            self.older = dict(self)
            self.clear()
            self.update(self.always)
        fresh = wanted.difference(self)
        known = {x: self.older[x] for x in fresh.intersection(self.older)}
        self.update(known)
        return list(fresh.difference(known))


class WordIds:
    """Ids of texts, as little-endian unsigned 32-bit values, by looking up the stretches between blanks.

    Only for tokenizers whose pre-tokenizer drops white space, so that stretches are encoded alone as in a text.
    A new stretch of common Latin signs is parted as the tokenizer's first steps would (only for those of ``STEPS``),
    and new parts alone go through the merges; any other one goes through the whole library.
    """

    def __init__(self, content: bytes):
        assert sys.byteorder == "little" and array("I").itemsize == 4
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(content.decode())
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.mark = self.tokenizer.encode(MARK, add_special_tokens=False).ids
        one, two, both = (e.ids for e in self.tokenizer.encode_batch(["a", "b", "a \n\t\r\v\f b"], add_special_tokens=False))
        if one + two != both:
            raise ValueError("the tokenizer does not drop white space")
        self.stretches, self.parts = Known(CACHED), Known(CACHED_PARTS, {"\n": PARTED})
        self.merges, spec = None, json.loads(content)
        suffix = spec["model"].get("end_of_word_suffix")
        if suffix and spec["model"]["type"] == "BPE" and all(spec[k] == v for k, v in STEPS.items()):
            vocabulary = spec["model"]["vocab"]
            self.last = np.zeros(max(vocabulary.values()) + 1, bool)  # whether a token ends its part
            self.last[[i for t, i in vocabulary.items() if t.endswith(suffix)]] = True
            letters = (chr(c) for c in range(0xA1, 0x2100))
            self.signs = [(c, "".join(map(shown, c.encode()))) for c in letters if SIMPLE.fullmatch(c) and c == c.lower()]
            blank = {"type": "Split", "pattern": {"String": " "}, "behavior": "Removed", "invert": False}
            self.merges = Tokenizer.from_str(json.dumps(spec | {"normalizer": None, "pre_tokenizer": blank, "added_tokens": []}))

    def _part_ids(self, new: list[str]) -> dict[str, bytes]:
        """Each part's ids, by the merges alone: a token with the suffix ends its part."""
        groups = [new[k : k + 1000] for k in range(0, len(new), 1000)]
        texts = [" ".join(g) for g in groups]
        for sign, as_bytes in self.signs:
            texts = [t if t.isascii() else t.replace(sign, as_bytes) for t in texts]
        out: dict[str, bytes] = {}
        for group, e in zip(groups, self.merges.encode_batch_fast(texts, add_special_tokens=False), strict=True):
            ids = np.array(e.ids, "<u4")
            ends = ((np.flatnonzero(self.last[ids]) + 1) * 4).tolist()
            whole = ids.tobytes()
            out.update(zip(group, (whole[a:b] for a, b in zip([0, *ends[:-1]], ends, strict=True)), strict=True))
        return out

    def _by_library(self, stretches: list[str]) -> dict[str, bytes]:
        """Many go in one text, parted by a sign that has one token of its own and stands in none of them."""
        plain = [x for x in stretches if MARK not in x and "<" not in x] if len(self.mark) == 1 else []
        out: dict[str, bytes] = {}
        groups = [plain[k : k + 500] for k in range(0, len(plain), 500)]
        for group, e in zip(groups, self.tokenizer.encode_batch_fast([f" {MARK} ".join(g) for g in groups], add_special_tokens=False), strict=True):
            ids = np.array(e.ids, "<u4")
            cuts = np.flatnonzero(ids == self.mark[0])
            if len(cuts) != len(group) - 1:
                raise ValueError("a mark was lost")
            whole = ids.tobytes()
            for x, a, b in zip(group, [0, *((cuts + 1) * 4).tolist()], [*(cuts * 4).tolist(), len(whole)], strict=True):
                out[x] = whole[a:b]
        odd = [x for x in stretches if x not in out]
        for x, e in zip(odd, self.tokenizer.encode_batch_fast(odd, add_special_tokens=False), strict=True):
            out[x] = array("I", e.ids).tobytes()
        return out

    def encoded(self, stretches: list[str]) -> dict[str, bytes]:
        """Each one's ids."""
        simple = [x for x in stretches if SIMPLE.fullmatch(x)] if self.merges else []
        found = PARTS.findall("\n".join(simple).lower())
        new = self._part_ids(self.parts.missing(set(found)))
        self.parts.update(new)
        out = dict(zip(simple, b"".join(map(self.parts.__getitem__, found)).split(PARTED), strict=True)) if simple else {}
        for x in new:
            if len(x) > CACHED_CHARS:
                del self.parts[x]
        if len(out) < len(stretches):
            out |= self._by_library([x for x in stretches if x not in out])
        return out

    def _looked_up(self, texts: pa.StringArray) -> tuple[np.ndarray, pa.Int32Array, list[bytes]]:
        """Where each text's stretches begin (and the last one's end), which distinct one each is, and the ids of those. Stretches are
        told apart by Arrow's dictionaries, so that each distinct one is looked up once."""
        lists = pc.ascii_split_whitespace(texts)
        words = lists.values.dictionary_encode()
        distinct = words.dictionary.to_numpy(zero_copy_only=False).tolist()
        new = self.encoded(self.stretches.missing(set(distinct)))
        self.stretches.update(new)
        values = list(map(self.stretches.__getitem__, distinct))
        for x in new:
            if len(x) > CACHED_CHARS:
                del self.stretches[x]
        return lists.offsets.to_numpy(), words.indices, values

    def ids(self, texts: pa.StringArray) -> tuple[bytes, list[int]]:
        """The ids of all texts in one, and where each text's begin (and the last one's end), put together by Arrow."""
        at, indices, values = self._looked_up(texts)
        ends = np.cumsum(np.fromiter(map(len, values), np.int64, len(values)) // 4)
        each = pa.LargeListArray.from_arrays(np.concatenate([[0], ends]), pa.array(np.frombuffer(b"".join(values), "<u4")))
        placed = each.take(indices)
        return placed.values.to_numpy().tobytes(), placed.offsets.to_numpy()[at].tolist()

    def counts(self, texts: pa.StringArray) -> list[int]:
        """How many ids each text has."""
        at, indices, values = self._looked_up(texts)
        each = np.fromiter(map(len, values), np.int64, len(values)) // 4
        return np.diff(np.concatenate([[0], np.cumsum(each[indices.to_numpy()])])[at]).tolist()


_loaded: dict[str, WordIds] = {}


def loaded(content: bytes) -> WordIds:
    key = hashlib.sha256(content).hexdigest()
    if key not in _loaded:
        _loaded[key] = WordIds(content)
    return _loaded[key]


def portions(texts: pa.StringArray, size: int) -> Iterator[tuple[int, int]]:
    """Stretches of rows with about ``size`` bytes of text, a row at least."""
    ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(np.int64))
    first = 0
    while first < len(texts):
        before = int(ends[first - 1]) if first else 0
        past = max(first + 1, int(np.searchsorted(ends, before + size, "right")))
        yield first, past
        first = past


def _cut(content: Broadcast, window: int, closing: int):
    tail = np.array([closing], "<u4").tobytes()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = loaded(content.value)
        for batch in batches:
            docs = batch.column(0).to_pylist()
            for first, past in portions(batch.column(1), AT_ONCE):
                rows: list[tuple[int | None, int, int, int, int]] = []
                ids, at = words.ids(pa.concat_arrays([batch.column(1).slice(first, past - first)]))
                for doc, a, b in zip(docs[first:past], at[:-1], at[1:], strict=True):
                    n = b - a + 1
                    for start in range(0, n, window):
                        length = min(window, n - start)
                        crc = zlib.crc32(ids[4 * (a + start) : 4 * min(a + start + length, b)])
                        rows.append((doc, start, length, zlib.crc32(tail, crc) if start + length == n else crc, n))
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows, strict=True)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return run


@dataclass
class Plan:
    """Patterns of lengths with how often each is used."""

    patterns: list[tuple[int, ...]]
    times: list[int]

    def places(self) -> dict[str, np.ndarray]:
        """For each length in each pattern: key (length and first number in one), first sequence, offset; sorted by key."""
        used: dict[int, int] = {}
        rows, sequence = [], 0
        for pattern, t in zip(self.patterns, self.times, strict=True):
            offset = 0
            for length in pattern:
                first = used.get(length, 0)
                rows.append((length, first, sequence, offset))
                used[length] = first + t
                offset += length
            sequence += t
        table = np.array(sorted(rows), np.int64).reshape(-1, 4)
        return {"length": table[:, 0], "first": table[:, 1], "sequence": table[:, 2], "offset": table[:, 3]}


def combinations(lengths: np.ndarray, window: int, spread: int = 6) -> np.ndarray:
    """Rows of up to four lengths in use (0: none) that fill the window exactly."""
    used = np.zeros(window + 1, bool)
    used[lengths] = True
    found = [np.array([[a, window - a, 0, 0] for a in lengths if a <= window - a and used[window - a]], np.int64).reshape(-1, 4)]
    picks = lengths[np.unique(np.linspace(0, len(lengths) - 1, 8 * spread).astype(int))]
    for a in lengths:
        b = picks[(picks <= window - a - 1) & (picks <= a)]
        c = window - a - b
        ok = (c <= b) & used[c]
        found.append(np.stack([np.full(ok.sum(), a), b[ok], c[ok], np.zeros(ok.sum(), np.int64)], 1)[: 2 * spread])
        b2, c2 = (x.ravel() for x in np.meshgrid(b[:: max(1, len(b) // spread)], b[:: max(1, len(b) // spread)]))
        d = window - a - b2 - c2
        ok = (c2 <= b2) & (d > 0) & (d <= c2)
        ok[ok] = used[d[ok]]
        found.append(np.stack([np.full(ok.sum(), a), b2[ok], c2[ok], d[ok]], 1)[: 2 * spread])
    return np.concatenate(found)


def least_squares(combos: np.ndarray, histogram: np.ndarray, steps: int = 400) -> np.ndarray:
    """x >= 0 that brings the combinations' sum nearest to the histogram."""
    size = len(histogram)
    inside = (combos > 0).astype(float)

    def made(x: np.ndarray) -> np.ndarray:
        return np.bincount(combos.ravel(), (inside * x[:, None]).ravel(), size)

    degree = np.bincount(combos.ravel(), inside.ravel(), size)
    # scaled by a bound of each column's row sums, which bounds the operator's norm by 1
    scale = 1 / np.maximum(1, (degree[combos] * inside).sum(1))
    x = y = np.zeros(len(combos))
    t = 1.0
    for _ in range(steps):
        rest = histogram - made(y)
        new = np.maximum(0, y + scale * (rest[combos] * inside).sum(1))
        t2 = (1 + (1 + 4 * t * t) ** 0.5) / 2
        y, x, t = np.maximum(0, new + (t - 1) / t2 * (new - x)), new, t2
    return x


def plan(counts: dict[int, int], window: int = WINDOW) -> Plan:
    """The plan for a histogram (length to number); its size depends on the window, not on the numbers."""
    left = np.zeros(window + 1, np.int64)
    for length, n in counts.items():
        left[length] = n
    out = Plan([], [])

    def use(pattern: tuple[int, ...], t: int) -> None:
        out.patterns.append(pattern)
        out.times.append(t)
        np.subtract.at(left, list(pattern), t)

    if left[window]:
        use((window,), int(left[window]))
    lengths = np.flatnonzero(left)
    if len(lengths):
        combos = combinations(lengths, window)
        if len(combos):
            x = least_squares(combos, left.astype(float))
            for k in np.argsort(-x, kind="stable"):
                if x[k] < 0.5:
                    break
                pattern = tuple(int(v) for v in combos[k] if v)
                t = min(int(round(x[k])), *(int(left[v]) // pattern.count(v) for v in pattern))
                if t > 0:
                    use(pattern, t)
    top = window
    while True:
        while top and not left[top]:
            top -= 1
        if not top:
            return out
        pattern, gap, taken = [top], window - top, {top: 1}
        at = min(gap, top)
        while gap:
            at = min(at, gap)
            while at and left[at] <= taken.get(at, 0):
                at -= 1
            if not at:
                break
            n = min(gap // at, int(left[at]) - taken.get(at, 0))
            pattern += [at] * n
            taken[at] = taken.get(at, 0) + n
            gap -= at * n
        use(tuple(pattern), min(int(left[v]) // n for v, n in taken.items()))


def _placed(places: Broadcast):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = places.value
        bounds = np.searchsorted(p["length"], np.arange(p["length"].max(initial=0) + 2))
        for batch in batches:
            length, number = (np.asarray(batch.column(i)) for i in (2, 5))
            lo, hi = bounds[length].copy(), bounds[length + 1].copy()
            while True:  # binary search for the last place whose first number is not above ours
                open_ = hi - lo > 1
                if not open_.any():
                    break
                mid = (lo + hi) // 2
                down = p["first"][np.minimum(mid, len(p["first"]) - 1)] > number
                hi = np.where(open_ & down, mid, hi)
                lo = np.where(open_ & ~down, mid, lo)
            sequence = p["sequence"][lo] + number - p["first"][lo] if len(number) else number
            offset = p["offset"][lo] if len(number) else number
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence, pa.int64()), pa.array(offset, pa.int64())], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    return run


def packed(docs: DataFrame, path: str, window: int = WINDOW, closing: int = CLOSING) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset: one row for each piece."""
    spark = docs.sparkSession
    ship(spark)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    pieces = staged(texts.mapInArrow(_cut(vocabulary(docs, path), window, closing), PIECE).withColumn("row_no", F.monotonically_increasing_id()), "pieces")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most ``window`` rows
    places = spark.sparkContext.broadcast(plan(histogram, window).places())
    groups = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("row_no"), F.lit(groups)))
    within = Window.partitionBy("length", "salt")
    numbered = salted.withColumn("nth", F.row_number().over(within.orderBy("row_no")))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    starts = salted.groupBy("length", "salt").agg(F.count("*").alias("n")).select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    rows = numbered.join(starts, ["length", "salt"]).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("first") + F.col("nth") - 1).alias("number"))
    return rows.mapInArrow(_placed(places), PIECE + ", sequence_id long, offset long")

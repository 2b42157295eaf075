"""DartMinHash near-dedup.

Signatures. Each element owns a region: weight along one axis, rank along the
other. Hash-seeded darts fall into it as a Poisson process of unit density, the
same darts in every document; the unit strips of the weight axis are filled rank
by rank, so only as many darts are made as are needed. A document of total weight W
takes the darts under its elements' weights with rank up to k (ln k + 3) / W: about
k ln k darts, whatever its length. Each dart belongs to one of k coordinates, and
the earliest there is the coordinate's value; two documents agree in a coordinate
with the probability of their weighted Jaccard similarity. A document with an empty
coordinate doubles its rank limit, which only adds darts.

Joining. Texts with the same words are one node. Coordinates form bands of ``rows``;
nodes that share a band key are in one bucket.
1. For each node the shingles are counted that no other candidate has. They can be
   common to no pair, which bounds the node's similarity to any other: nodes and
   pairs that cannot reach the limit go, exactly and without comparing sets. So a
   family of a thousand copies with edits of their own costs a thousand counts, not
   a million pairs.
   Each bucket's members are then compared with its most central one only (the least
   share of shingles of its own), so pairs are linear also in a bucket of millions.
2. Verified pairs (weighted Jaccard similarity of the shingles, by 32-bit hashes: a
   share of about 1e-4 of shingles may coincide) give components.
3. Buckets that still hold several components are searched for the rest: members
   outside the bucket's largest component meet those of other components. Pairs
   within a component are never made, so a large group of copies costs nothing here,
   and no link between candidates is lost. With at most ``outside`` such members
   that is linear in the bucket.
4. The nodes of buckets with more of them (a family that shares much, but not enough)
   get new signatures, of ``TREES`` longer keys, and their buckets go through 2 and 3,
   then longer keys again, up to the last depth. A family of m nodes at similarity s
   shares a key of d coordinates with probability s^d, so these find most links from
   few pairs. They only join components early.
5. Then those buckets of the bands themselves are searched as in 3, if they still hold
   several components, whatever their number outside. Each set has the parities of
   ``PARITIES`` x 64 classes of its shingles; two sets differ in as many shingles as in
   parities at least, so what differs in too many is no link and is not fetched. That
   is exact, so no link between candidates is lost here either; it looks at (members
   outside) x (members) pairs of parities, but compares sets near the limit only.
With 32 bands of 5, a pair at similarity 0.8 is missed with probability 3e-6.

Shingles are five words (case-folded, without signs; all words of a shorter text); each
weighs as often as it occurs, so a text with a line ten times is not that with it once
(``weighted=False``: each distinct one weighs 1, plain Jaccard). Null and empty texts have no words and are one class. Repeated rows share a class. Null
ids get a class; class_id is the least id in it (null if it has none). An empty
table gives no rows; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import joined_by_size, rows_kept, ship, staged, text_id, whole_text

BANDS, ROWS, SHINGLE, ALIKE = 32, 5, 5, 0.8
OUTSIDE, TREES, DEPTHS = 512, 128, (12, 16, 20, 24)  # new keys cost a node as much as some 500 comparisons
PARITIES = 16
CACHED = 500_000
BLOCKS = 2**19  # words of 64 numbers that are broadcast
AT_ONCE = 8192
SKETCH = "doc_id long, text_id long, words_id binary, n int, keys array<long>, shingles array<int>"


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit values (the finaliser of splitmix64)."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def step(k: int) -> np.uint64:
    return np.uint64((0x9E3779B97F4A7C15 * (k + 1)) & 0xFFFFFFFFFFFFFFFF)


def unit(x: np.ndarray) -> np.ndarray:
    """Values in (0, 1]."""
    return ((x >> np.uint64(11)).astype(np.float64) + 1) * 2.0**-53


def darts(elements: np.ndarray, weights: np.ndarray, limits: np.ndarray):
    """All darts of the regions: element's index, rank, dart's identity. ``limits``: rank limit of each element."""
    owner = np.repeat(np.arange(len(elements)), np.ceil(weights).astype(np.int64))
    first = np.concatenate([[0], np.cumsum(np.ceil(weights).astype(np.int64))])[:-1]
    strip = np.arange(len(owner)) - first[owner] if len(owner) else owner
    seed = mixed(elements[owner] + strip.astype(np.uint64) * step(7))
    room = weights[owner] - strip  # of the strip's width of 1, what lies under the weight
    rank = np.zeros(len(owner))
    out = []
    k = 0
    while len(owner):
        many = max(1, min(64, AT_ONCE // len(owner)))  # draws made together: few strips are left where texts of a few words go on
        even = step(0) * np.arange(2 * k + 1, 2 * (k + many) + 1, 2, dtype=np.uint64)[:, None]
        gaps = -np.log(unit(mixed(seed ^ even)))
        gaps[0] += rank
        ranks = np.cumsum(gaps, axis=0)
        inside = ranks <= limits[owner]
        draw, at = np.nonzero(inside)
        dart = mixed(seed[at] + (even + step(0))[draw, 0])
        part = np.flatnonzero(room[at] < 1)  # strips that the weight fills in part; none where weights are whole numbers
        over = part[unit(mixed(dart[part] ^ step(3))) > room[at[part]]]
        found = (owner[at], ranks[draw, at], dart)
        out.append(tuple(np.delete(x, over) for x in found) if len(over) else found)
        on = inside[-1]
        owner, seed, room, rank = owner[on], seed[on], room[on], ranks[-1][on]
        k += many
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (owner, rank, seed)


def signatures(elements: np.ndarray, weights: np.ndarray, sizes: np.ndarray, k: int) -> np.ndarray:
    """A row of k dart identities for each document; ``sizes``: how many elements each has (0: a row of zeros)."""
    count = len(sizes)
    out = np.zeros((count, k), np.uint64)
    doc = np.repeat(np.arange(count), sizes)
    total = np.bincount(doc, weights, count)
    limit = np.divide(k * (np.log(k) + 3), total, out=np.zeros(count), where=total > 0)
    todo = total > 0
    while todo.any():
        pick = todo[doc]
        who = doc[pick]
        owner, rank, dart = darts(elements[pick], weights[pick], limit[who])
        place = who[owner] * k + (dart % np.uint64(k)).astype(np.int64)
        best, flat = np.full(count * k, np.inf), np.zeros(count * k, np.uint64)
        np.minimum.at(best, place, rank)
        first = rank == best[place]
        flat[place[first]] = dart[first]
        full = np.isfinite(best).reshape(count, k).all(1) & todo
        out[full] = flat.reshape(count, k)[full]
        todo &= ~full
        limit = limit * 2
    return out


class Words(dict):
    """Hashes of words: case-folded, letters and digits only; 0 for words of signs alone."""

    def __missing__(self, word: str) -> int:
        bare = "".join(c for c in word.casefold() if c.isalnum())
        value = int.from_bytes(hashlib.blake2b(bare.encode(), digest_size=8).digest(), "little") or 1 if bare else 0
        if len(self) >= CACHED:
            self.clear()
        self[word] = value
        return value


_words = Words()


def shingled(text: str, size: int) -> tuple[bytes, np.ndarray, np.ndarray]:
    """An identity of the words, the distinct shingles, and how often each occurs."""
    found = text.split()
    hashes = np.fromiter(map(_words.__getitem__, found), np.uint64, len(found))
    hashes = hashes[hashes != 0]
    identity = hashlib.blake2b(hashes.tobytes(), digest_size=16).digest()
    if not len(hashes):
        return identity, hashes, hashes.astype(float)
    size = min(size, len(hashes))
    rolled, each = np.zeros(len(hashes) - size + 1, np.uint64), mixed(hashes)
    for j in range(size):
        rolled *= np.uint64(0x100000001B3)
        rolled += each[j : j + len(rolled)]
    values, counts = np.unique(mixed(rolled), return_counts=True)
    return identity, values, counts.astype(float)


def occurrences(values: np.ndarray, counts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """32-bit hashes of each occurrence of each shingle (the first, the second and so on), so that weighted similarity is that of the
    sets of these; and how many each document has."""
    times = counts.astype(np.int64)
    nth = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
    flat = np.repeat(values, times)
    again = nth > 0
    flat[again] = mixed(flat[again] + nth[again].astype(np.uint64) * step(11))
    doc = np.repeat(np.arange(len(sizes)), sizes)
    return (flat >> np.uint64(32)).astype(np.uint32).view(np.int32), np.bincount(doc, times, len(sizes)).astype(np.int64)


def band_keys(signature: np.ndarray, bands: int, rows: int) -> np.ndarray:
    keys = np.zeros((len(signature), bands), np.uint64) + np.arange(bands, dtype=np.uint64)[None, :]
    for j in range(rows):
        keys = mixed(keys * np.uint64(0x100000001B3) + signature[:, j::rows][:, :bands])
    return keys.view(np.int64)


def _sketched(bands: int, rows: int, size: int, weighted: bool):
    def flush(docs: list, parts: list) -> pa.RecordBatch:
        sizes = np.array([len(v) for _, v, _ in parts])
        elements = np.concatenate([v for _, v, _ in parts])
        weights = np.concatenate([c for _, _, c in parts])
        with np.errstate(over="ignore"):
            weights = weights if weighted else np.ones(len(weights))
            keys = band_keys(signatures(elements, weights, sizes, bands * rows), bands, rows)
            each, numbers = occurrences(elements, weights, sizes)
        at = np.concatenate([[0], np.cumsum(numbers)]).astype(np.int32)
        some = np.flatnonzero(sizes)
        key_at = np.concatenate([[0], np.cumsum(np.where(sizes > 0, bands, 0))]).astype(np.int32)
        return pa.RecordBatch.from_arrays(
            [
                pa.array([d for d, _ in docs], pa.int64()), pa.array([t for _, t in docs], pa.int64()), pa.array([i for i, _, _ in parts], pa.binary()), pa.array(numbers, pa.int32()),
                pa.ListArray.from_arrays(key_at, pa.array(keys[some].ravel(), pa.int64())),
                pa.ListArray.from_arrays(at, pa.array(each)),
            ],
            ["doc_id", "text_id", "words_id", "n", "keys", "shingles"],
        )

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs, parts, load = [], [], 0
            for doc, mark, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                with np.errstate(over="ignore"):
                    parts.append(shingled(text.as_py(), size))
                docs.append((doc, mark))
                load += len(parts[-1][1]) + 500
                if load > 200_000:
                    yield flush(docs, parts)
                    docs, parts, load = [], [], 0
            if docs:
                yield flush(docs, parts)

    return run


def _deeper(trees: int, depth: int):
    """New keys of nodes from the occurrences of their shingles, which weigh 1 each."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 16):
                some = batch.slice(k, 16)
                lists = some.column(1)
                sizes = lists.value_lengths().to_numpy().astype(np.int64)
                with np.errstate(over="ignore"):
                    elements = mixed(lists.flatten().to_numpy().view(np.uint32).astype(np.uint64) + step(depth))
                    keys = band_keys(signatures(elements, np.ones(len(elements)), sizes, trees * depth), trees, depth)
                at = (np.arange(len(sizes) + 1) * trees).astype(np.int32)
                yield pa.RecordBatch.from_arrays([some.column(0), pa.ListArray.from_arrays(at, pa.array(keys.ravel(), pa.int64()))], ["node", "keys"])

    return run


def _parities(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """node, p0, p1 and so on: whether the number of shingles in each of 64 x ``PARITIES`` classes is odd, as bits."""
    bits = 64 * PARITIES
    for batch in batches:
        for k in range(0, batch.num_rows, 256):
            some = batch.slice(k, 256)
            lists = some.column(1)
            with np.errstate(over="ignore"):
                values = mixed(lists.flatten().to_numpy().view(np.uint32).astype(np.uint64) + step(13))
            place = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy()) * bits + (values % np.uint64(bits)).astype(np.int64)
            odd = (np.bincount(place, minlength=len(lists) * bits) & 1).astype(np.uint8)
            words = np.packbits(odd).view(np.int64).reshape(len(lists), PARITIES)
            yield pa.RecordBatch.from_arrays([some.column(0), *(pa.array(np.ascontiguousarray(words[:, i])) for i in range(PARITIES))], ["node", *(f"p{i}" for i in range(PARITIES))])


def sketches(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, size: int = SHINGLE, weighted: bool = True) -> DataFrame:
    """doc_id, text_id, words_id, n, keys, shingles; ``weighted``: by how often a shingle occurs."""
    ship(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_id().alias("text_id"), whole_text().alias("text"))
    return texts.mapInArrow(_sketched(bands, rows, size, weighted), SKETCH)


def components(edges: DataFrame) -> DataFrame:
    """node, comp (its component's least node) from edges a, b: least labels with pointer jumping, staged each round."""
    both = staged(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    labels = staged(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("node")).alias("comp")), "labels")
    while True:
        near = both.join(labels, both["b"] == labels["node"]).groupBy(F.col("a").alias("node")).agg(F.min("comp").alias("near"))
        low = labels.join(near, "node").select("node", F.col("comp").alias("old"), F.least("comp", "near").alias("mid"))
        up = labels.select(F.col("node").alias("mid"), F.col("comp").alias("up"))
        after = staged(low.join(up, "mid", "left").select("node", "old", F.least("mid", F.coalesce("up", "mid")).alias("comp")), "labels")
        moved = after.where(F.col("old") != F.col("comp")).limit(1).count()
        labels = after.select("node", "comp")
        if not moved:
            return labels


def _can(a: str, b: str, alike: float) -> Column:
    """Whether two nodes can reach the similarity: only shingles that some other candidate has can be common."""
    common = F.least(F.col(f"{a}.shared"), F.col(f"{b}.shared"))
    return common >= F.lit(alike) * (F.col(f"{a}.n") + F.col(f"{b}.n") - common) - 1e-9


def _near(a: str, b: str, alike: float) -> Column:
    """Whether the parities of two sets allow the similarity: sets differ in as many shingles as in parities at least."""
    apart = sum((F.bit_count(F.col(f"{a}.p{i}").bitwiseXOR(F.col(f"{b}.p{i}"))) for i in range(PARITIES)), F.lit(0))
    return apart <= F.lit((1 - alike) / (1 + alike)) * (F.col(f"{a}.n") + F.col(f"{b}.n")) + 1e-9


def by_bits(rows: DataFrame, number: Column, chosen: Column, among: DataFrame) -> DataFrame:
    """The rows whose ``number`` is one of ``chosen``, a column of ``among``. These are sent as bits, 64 in a word, so the rows are not shuffled."""
    bit = "cast({} % 64 as int)"
    numbers = among.select(chosen.alias("number")).groupBy(F.expr("number div 64").alias("block"))
    words = staged(numbers.agg(F.expr(f"bit_or(shiftleft(1L, {bit.format('number')}))").alias("word")), "numbers")
    words = F.broadcast(words) if words.count() <= BLOCKS else words
    met = rows.withColumn("number", number).withColumn("block", F.expr("number div 64")).join(words, "block")
    return met.where(F.expr(f"shiftright(word, {bit.format('number')}) & 1 = 1")).drop("number", "block", "word")


def verified(pairs: DataFrame, sets: DataFrame, alike: float) -> DataFrame:
    """The pairs a, b whose sets are similar enough."""
    one = sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb"))
    met = pairs.join(one, "a").join(two, "b").withColumn("common", F.size(F.array_intersect("sa", "sb")))
    return met.where(F.col("common") >= F.lit(alike) * (F.size("sa") + F.size("sb") - F.col("common")) - 1e-9).select("a", "b")


def buckets(keyed: DataFrame) -> DataFrame:
    """The rows of keys that several nodes have. Most keys have one node: the others' places in a table of bits tell which rows may stay,
    so that few are shuffled; the join itself decides."""
    several = staged(keyed.groupBy("key").agg(F.count("*").alias("members")).where("members > 1").select("key"), "several")
    place = F.pmod(F.col("key"), F.lit(2 ** min(25, max(12, (8 * several.count()).bit_length()))))
    return by_bits(keyed, place, place, several).join(several, "key")


def to_leaders(met: DataFrame, alike: float) -> tuple[DataFrame, DataFrame]:
    """Each bucket's most central node, as key and leader; and the pairs a, b of each member with it."""
    central = F.min(F.struct((1 - F.col("shared") / F.col("n")).alias("own"), "node", "n", "shared"))
    leaders = staged(met.groupBy("key").agg(F.count("*").alias("members"), central.alias("leader")).where("members > 1"), "leaders")
    x = met.join(leaders, "key").withColumn("x", F.struct("n", "shared"))
    pairs = x.where((F.col("node") != F.col("leader.node")) & _can("x", "leader", alike)).select(F.least("leader.node", "node").alias("a"), F.greatest("leader.node", "node").alias("b"))
    return leaders, pairs.distinct()


def left_over(met: DataFrame, leaders: DataFrame, comps: DataFrame) -> DataFrame:
    """key, node, n, shared, comp, largest, outside, parts, leader: members of buckets that still hold several components, with the
    bucket's largest one, the number of members outside it, and in how many parts the bucket is dealt out."""
    labelled = met.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    by_comp = labelled.groupBy("key", "comp").agg(F.count("*").alias("members"))
    sizes = by_comp.groupBy("key").agg(F.count("*").alias("comps"), F.sum("members").alias("members"), F.max(F.struct("members", "comp")).alias("top")).where("comps > 1")
    sizes = sizes.join(leaders.select("key", F.col("leader.node").alias("leader")), "key")
    sizes = sizes.select("key", "members", F.col("top.comp").alias("largest"), (F.col("members") - F.col("top.members")).alias("outside"), (1 + F.expr("members div 20000")).cast("int").alias("parts"), "leader")
    return staged(labelled.join(staged(sizes, "mixed"), "key"), "several")


def across(rest: DataFrame, alike: float, parities: DataFrame | None = None) -> DataFrame:
    """Pairs a, b of members outside their bucket's largest component with those of other components; each in one bucket only.
    With ``parities``, pairs that these rule out go."""
    keys = rest.groupBy("node").agg(F.sort_array(F.collect_set("key")).alias("keys"))  # at most a key for each band
    rest = staged(rest.join(keys, "node") if parities is None else rest.join(keys, "node").join(parities, "node"), "several")
    x = rest.where(F.col("comp") != F.col("largest")).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).alias("x")
    y = rest.withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts"))).alias("y")
    new = (F.col("x.comp") != F.col("y.comp")) & ((F.col("y.comp") == F.col("y.largest")) | (F.col("x.node") < F.col("y.node"))) & (F.col("x.node") != F.col("x.leader")) & (F.col("y.node") != F.col("y.leader"))
    once = F.array_intersect("x.keys", "y.keys")[0] == F.col("x.key")
    met = x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.part") == F.col("y.part")) & new & _can("x", "y", alike) & (F.lit(True) if parities is None else _near("x", "y", alike)) & once)
    return met.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()


def near_classes(
    docs: DataFrame, alike: float = ALIKE, bands: int = BANDS, rows: int = ROWS, size: int = SHINGLE, weighted: bool = True, outside: int = OUTSIDE, trees: int = TREES, depths: tuple[int, ...] = DEPTHS
) -> DataFrame:
    """doc_id, class_id, class_size, kept, text_id: one row for each row of ``docs``; of each class one row is kept."""
    table = staged(sketches(docs, bands, rows, size, weighted).withColumn("row_no", F.monotonically_increasing_id()), "sketches")
    first = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "row_no")
    texts = staged(table.groupBy("words_id").agg(F.min(first)["row_no"].alias("node"), F.count("*").alias("members")), "texts")
    nodes = by_bits(table.select("row_no", "n", "keys"), F.col("row_no"), F.col("node"), texts)

    met = staged(buckets(nodes.select(F.col("row_no").alias("node"), "n", F.explode("keys").alias("key"))), "buckets")
    candidates = met.select("node", "n").distinct()
    sets = staged(by_bits(table.select("row_no", "n", "shingles"), F.col("row_no"), F.col("node"), candidates).withColumnRenamed("row_no", "node"), "sets")
    single = sets.select("node", F.explode("shingles").alias("s")).groupBy("s").agg(F.count("*").alias("c"), F.min("node").alias("node")).where("c = 1").groupBy("node").agg(F.count("*").alias("own"))
    known = staged(sets.select("node", "n").join(single, "node", "left").select("node", (F.col("n") - F.coalesce("own", F.lit(0))).alias("shared")), "shared")
    met = staged(met.join(known, "node").where(F.col("shared") >= F.lit(alike) * F.col("n") - 1e-9), "buckets")

    links = unsearched = None
    for depth in (*depths, None):
        leaders, pairs = to_leaders(met, alike)
        found = staged(verified(pairs, sets, alike), "links")
        links = found if links is None else links.union(found)
        rest = left_over(met, leaders, components(links))
        links = links.union(staged(verified(across(rest.where(F.col("outside") <= outside), alike), sets, alike), "links"))
        large = rest.where(F.col("outside") > outside).select("node", "n", "shared").distinct()
        if depth is None or not large.limit(1).count():
            break
        if unsearched is None:
            unsearched = rest.where(F.col("outside") > outside).select("key", "node", "n", "shared"), leaders
        keyed = sets.join(large.select("node"), "node", "left_semi").select("node", "shingles").mapInArrow(_deeper(trees, depth), "node long, keys array<long>")
        met = staged(buckets(keyed.select("node", F.explode("keys").alias("key"))).join(large, "node"), "buckets")
    if unsearched:
        met, leaders = unsearched
        rest = left_over(met, leaders, components(links))
        left = sets.join(rest.select("node").distinct(), "node", "left_semi").select("node", "shingles")
        parities = left.mapInArrow(_parities, "node long, " + ", ".join(f"p{i} long" for i in range(PARITIES)))
        links = links.union(staged(verified(across(rest, alike, parities), sets, alike), "links"))
    comps = components(links)

    member = staged(texts.join(comps, "node", "left").select("words_id", "members", F.coalesce("comp", "node").alias("comp")), "members")
    placed = staged(joined_by_size(table.select("doc_id", "row_no", "text_id", "words_id"), member, "words_id").drop("words_id", "members"), "classes")
    classes = staged(placed.groupBy("comp").agg(F.min(first).alias("first"), F.count("*").alias("members")), "sizes")
    return joined_by_size(placed, classes, "comp").select("doc_id", F.col("first.doc_id").alias("class_id"), F.col("members").alias("class_size"), (F.col("row_no") == F.col("first.row_no")).alias("kept"), "text_id")


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, one of each class, with all their columns."""
    return rows_kept(docs, near_classes(docs).where("kept"))

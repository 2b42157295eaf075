"""Toxicity by a weighted finite-state pattern grammar.

Small transducers read the classes of a clause's words (insult, threat, target,
negator, reporting, other): one remembers a negator for three words, one a
reporting word until the clause ends, one whether a person is meant. Composed into
one automaton (product of states, factors multiplied), they weigh each insult or
threat; the target counts at the clause's end, so its place does not matter. So
whole matched clauses are scored: 'not an idiot' or 'she said "idiot"' weigh less
than 'you idiot'. A text's evidence is the sum over its clauses; a logistic curve
turns it into a score.

Insult entries (words, and word beginnings of four to seven letters for inflected
forms) and their weights, log-odds of document frequencies, are learned, and the
curve is fitted, from labelled rows only, outside the held-out fifth, in a sample
whose size is bounded (``bound`` rows for each label, chosen by a hash). Function
words and threats are fixed lists. A score sees the text alone.

Null and empty texts have no evidence and get the score of none. Repeated rows are
scored alike; of an id's labels the largest counts; without labels of both kinds
nothing is learned and the fixed lists are used. An empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ship, staged, whole_text

BOUND, ENTRIES = 8000, 4000
# Function words of the grammar, and threats.
TARGET = frozenset("you your yours he she him her his they them their this these all du dich dir ihr euch dein deine er sie tu toi ton ta tes vous il elle ils elles este esta usted ustedes tú ti él ella ellos".split())
NEGATOR = frozenset("not no never none nicht kein keine nie pas jamais aucun ne nunca ningún ninguna sin without ohne sans".split())
REPORT = frozenset("said says say claimed called wrote told quoted allegedly sagte sagt meinte schrieb angeblich dit disait écrit prétend dijo dice escribió según".split())
THREAT = frozenset("kill hurt destroy murder beat shoot stab töten umbringen schlagen tuer frapper détruire matar golpear destruir".split())
CLAUSE_END = ".!?;\n"
OTHER, INSULT, THREATENS, TARGETS, NEGATES, REPORTS = range(6)


@dataclass(frozen=True)
class Transducer:
    """(state, class) to (next state, factor) with defaults (stay, 1), and factors for the state at the end."""

    start: int
    arcs: dict[tuple[int, int], tuple[int, float]]
    final: dict[int, float] = field(default_factory=dict)

    def states(self) -> set[int]:
        return {self.start, *(s for s, _ in self.arcs), *(s for s, _ in self.arcs.values())}


def compose(a: Transducer, b: Transducer) -> Transducer:
    """Both read the same classes; states are pairs, numbered; factors are multiplied."""
    number: dict[tuple[int, int], int] = {(a.start, b.start): 0}
    todo, arcs, final = [(a.start, b.start)], {}, {}
    while todo:
        p, q = todo.pop()
        final[number[p, q]] = a.final.get(p, 1.0) * b.final.get(q, 1.0)
        for c in range(6):
            p2, x = a.arcs.get((p, c), (p, 1.0))
            q2, y = b.arcs.get((q, c), (q, 1.0))
            if (p2, q2) not in number:
                number[p2, q2] = len(number)
                todo.append((p2, q2))
            arcs[number[p, q], c] = (number[p2, q2], x * y)
    return Transducer(0, arcs, final)


def grammar(negated: float = 0.4, reported: float = 0.6, untargeted: float = 0.8, threat: float = 0.5) -> Transducer:
    """Factors are below 1 for what softens a match; all are parameters."""
    negation = {(s, c): (max(0, s - 1), negated if s and c in (INSULT, THREATENS) else 1.0) for s in range(4) for c in range(6)} | {(s, NEGATES): (3, 1.0) for s in range(4)}
    report = {(0, REPORTS): (1, 1.0)} | {(1, c): (1, reported) for c in (INSULT, THREATENS)}
    person = {(0, TARGETS): (1, 1.0)}
    menace = {(0, THREATENS): (0, threat)}
    return compose(compose(compose(Transducer(0, negation), Transducer(0, report)), Transducer(0, person, {0: untargeted, 1: 1.0})), Transducer(0, menace))


@dataclass
class Model:
    words: dict[str, float]
    beginnings: dict[str, float]
    intercept: float = -3.0
    slope: float = 1.5
    automaton: Transducer = field(default_factory=grammar)

    def weight(self, word: str) -> float:
        best = self.words.get(word, 0.0)
        for n in range(4, min(8, len(word) + 1)):
            best = max(best, self.beginnings.get(word[:n], 0.0))
        return best

    def _kind(self, word: str) -> tuple[int, float]:
        if (w := self.weight(word)) > 0:
            return INSULT, w
        for kind, words, w in ((THREATENS, THREAT, 3.0), (TARGETS, TARGET, 0.0), (NEGATES, NEGATOR, 0.0), (REPORTS, REPORT, 0.0)):
            if word in words:
                return kind, w
        return OTHER, 0.0

    def classified(self, token: str) -> tuple[float, tuple[tuple[int, float, bool], ...]]:
        """The largest weight, and for each word of the token class, weight and whether the clause ends after it. Words are parted at
        what isn't a letter, and single letters beside others ('l'idiot') don't count; if none weighs, all letters are one word ('id-iot')."""
        words = "".join(c if c.isalpha() else " " for c in token.lower()).split()
        parts = [self._kind(w) for w in [w for w in words if len(w) > 1] or ["".join(words)]]
        if len(words) > 1 and not any(w for _, w in parts) and (joined := self._kind("".join(words)))[1]:
            parts = [joined]
        last = len(parts) - 1
        return max(w for _, w in parts), tuple((kind, w, i == last and token[-1:] in CLAUSE_END) for i, (kind, w) in enumerate(parts))

    def evidence(self, text: str, classified) -> tuple[float, int]:
        """The sum over matched clauses, and their number."""
        arcs, final = self.automaton.arcs, self.automaton.final
        total, matched = 0.0, 0
        for line in text.split("\n"):
            state, clause = 0, 0.0
            for kind, weight, ends in (part for _, parts in map(classified, line.split()) for part in parts):
                state, factor = arcs[state, kind]
                if weight:
                    clause += weight * factor
                if ends:
                    if clause:
                        total, matched = total + clause * final[state], matched + 1
                    state, clause = 0, 0.0
            if clause:
                total, matched = total + clause * final[state], matched + 1
        return total, matched

    def score(self, evidence: float) -> float:
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, self.intercept + self.slope * math.log1p(evidence)))))


class Classified(dict):
    """Tokens with what ``model`` makes of them; emptied when full."""

    def __init__(self, model: Model, limit: int = 400_000):
        super().__init__()
        self.model, self.limit = model, limit

    def __missing__(self, token: str):
        if len(self) >= self.limit:
            self.clear()
        self[token] = value = self.model.classified(token)
        return value


def _evidence(model: Model):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classified = Classified(model)
        look = classified.__getitem__
        for batch in batches:
            found = []
            for text in batch.column(1):
                text = text.as_py()
                if any(x[0] for x in map(look, text.split())):
                    found.append(model.evidence(text, look))
                else:
                    found.append((0.0, 0))
            scores = [model.score(e) for e, _ in found]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([e for e, _ in found], pa.float64()), pa.array([m for _, m in found], pa.int64()), pa.array(scores, pa.float64())], ["doc_id", "evidence", "n_clauses", "score"])

    return run


def evidence(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, evidence, n_clauses, score."""
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(_evidence(model), "doc_id long, evidence double, n_clauses long, score double")


def held_out() -> Column:
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 5 == 0


def sample(docs: DataFrame, labels: DataFrame, bound: int) -> DataFrame:
    """doc_id, text, toxic of at most about ``bound`` labelled rows of each kind outside the held-out fifth, by a hash."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    counts = known.groupBy("toxic").agg(F.count("*").alias("n"))
    chosen = known.join(F.broadcast(counts), "toxic").where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) * F.col("n") < 1_000_000 * bound).select("doc_id", "toxic")
    chosen = staged(chosen, "sample")
    return staged(docs.select("doc_id", whole_text().alias("text")).join(F.broadcast(chosen), "doc_id"), "sample-texts")


def learned(chosen: DataFrame, entries: int = ENTRIES, least: int = 5, odds: float = 3.0) -> tuple[dict[str, float], dict[str, float]]:
    """Weights of words and beginnings: log-odds of document frequencies, the best ``entries`` of them."""
    total = {r["toxic"]: r["n"] for r in chosen.groupBy((F.col("toxic") == 1).alias("toxic")).agg(F.count("*").alias("n")).collect()}
    if not total.get(True) or not total.get(False):
        return {}, {}
    words = F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}{3,}"), F.lit(0)))
    beginnings = [F.when(F.length("word") >= n, F.struct(F.lit(True).alias("part"), F.substring("word", 1, n).alias("entry"))) for n in range(4, 8)]
    rows = chosen.select("doc_id", "toxic", F.explode(words).alias("word")).select("doc_id", "toxic", F.explode(F.array(F.struct(F.lit(False).alias("part"), F.col("word").alias("entry")), *beginnings)).alias("x")).where("x is not null")
    counts = rows.groupBy("x", "doc_id").agg(F.max("toxic").alias("toxic")).groupBy("x").agg(F.count_if(F.col("toxic") == 1).alias("t"), F.count_if(F.col("toxic") != 1).alias("c"))
    weight = F.log((F.col("t") + 0.5) / (total[True] + 1)) - F.log((F.col("c") + 0.5) / (total[False] + 1))
    best = counts.withColumn("weight", weight).where((F.col("t") >= least) & (F.col("weight") >= odds)).orderBy(F.desc("weight"), "x.entry", "x.part").limit(entries).collect()
    return {r["x"]["entry"]: r["weight"] for r in best if not r["x"]["part"]}, {r["x"]["entry"]: r["weight"] for r in best if r["x"]["part"]}


def fitted(rows: list[tuple[float, int]], share: float, steps: int = 50) -> tuple[float, float]:
    """Intercept and slope of the logistic curve over log(1 + evidence), by damped Newton steps; kinds weigh by their ``share``."""
    x = np.log1p(np.array([e for e, _ in rows]))
    y = np.array([t for _, t in rows], float)
    w = np.where(y == 1, share / max(1, y.sum()), (1 - share) / max(1, (1 - y).sum())) * len(y)
    design = np.stack([np.ones_like(x), x], 1)
    beta = np.zeros(2)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-design @ beta))
        hessian = (design * (w * p * (1 - p))[:, None]).T @ design + 1e-3 * len(y) * np.diag([1e-6, 1.0])
        move = np.linalg.solve(hessian, design.T @ (w * (y - p)) - 1e-3 * len(y) * np.array([0, beta[1]]))
        beta = beta + np.clip(move, -2, 2)
    return float(beta[0]), float(beta[1])


def train(docs: DataFrame, labels: DataFrame, bound: int = BOUND) -> Model:
    """Entries from the whole sample; the curve from evidence that each half of it gets by the entries of the other half, for a row's own
    words would tell more about it than a new text's do."""
    chosen = sample(docs, labels, bound)
    model = Model(*learned(chosen))
    toxic = chosen.select("doc_id", "toxic").distinct()
    half = F.pmod(F.xxhash64(F.lit("half"), "doc_id"), F.lit(2))
    rows: list[tuple[float, int]] = []
    for part in (0, 1):
        other = Model(*learned(chosen.where(half != part)))
        judged = evidence(chosen.where(half == part), other).join(toxic, "doc_id").select("evidence", "toxic")
        rows += [(r["evidence"], int(r["toxic"] == 1)) for r in judged.collect()]  # bounded like the sample
    if len({t for _, t in rows}) == 2:
        known = labels.where(F.col("toxic").isNotNull() & ~held_out()).agg(F.avg((F.col("toxic") == 1).cast("int"))).first()[0]
        model.intercept, model.slope = fitted(rows, known)
    return model


def toxicity(docs: DataFrame, labels: DataFrame, bound: int = BOUND) -> DataFrame:
    """doc_id, held_out, score, predicted, n_clauses: one row for each document."""
    scored = evidence(docs, train(docs, labels, bound))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_clauses")

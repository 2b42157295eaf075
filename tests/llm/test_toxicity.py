import math
import zlib

from moodmap.llm import toxicity as tox


def small_model():
    return tox.Model({"idiot": 4.0}, {"lowei": 4.0}, -2.0, 2.0)


def measure(text):
    m = small_model()
    return m.evidence(text, tox.Classified(m).__getitem__)


def test_clauses_are_scored_not_words():
    plain, n = measure("you idiot")
    assert n == 1 and plain == 4.0
    assert measure("not an idiot you")[0] < plain and measure("she said you idiot")[0] < plain
    assert measure("idiot")[0] < plain == measure("idiot you")[0]
    assert measure("you idiot. you Idiot!")[1] == 2
    assert measure("not here and there were those idiot you")[0] == plain  # too far from the negator
    assert measure("she said. you idiot")[0] == plain  # the clause has ended
    assert measure("du loweischaft")[0] == 4.0  # a beginning
    assert measure("kill you")[0] > 0 == measure("clean words only")[0]
    assert measure("") == (0.0, 0)


def test_composition_multiplies():
    a = tox.Transducer(0, {(0, tox.INSULT): (1, 0.5)}, {1: 3.0})
    b = tox.Transducer(0, {(0, tox.INSULT): (0, 0.25)}, {0: 2.0})
    c = tox.compose(a, b)
    assert c.arcs[0, tox.INSULT][1] == 0.125 and c.final[c.arcs[0, tox.INSULT][0]] == 6.0


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = {r.doc_id: r for r in tox.toxicity(docs, labels).collect()}
    assert len(got) == docs.count()
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for i, r in got.items())
    held = [(got[r.doc_id].score, r.toxic) for r in labels.collect() if got[r.doc_id].held_out]
    toxic, clean = [s for s, t in held if t], [s for s, t in held if not t]
    auc = sum((a > b) + 0.5 * (a == b) for a in toxic for b in clean) / (len(toxic) * len(clean))
    recall, false = sum(s >= 0.5 for s in toxic) / len(toxic), sum(s >= 0.5 for s in clean) / len(clean)
    assert auc > 0.95 and recall > 0.9 and false < 0.01


def test_odd_rows(spark):
    docs = spark.createDataFrame([(None, None), (1, ""), (1, ""), (2, "x " * 30000)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1)], "doc_id long, toxic int")
    rows = tox.toxicity(docs, labels).collect()
    assert len(rows) == 4 and all(r.predicted == 0 for r in rows)
    assert tox.toxicity(docs.limit(0), labels).count() == 0


def test_words_are_parted_and_cased_as_learned():
    for text, n in (("toi l'idiot", 1), ("toi d’idiot!", 1), ("you idiot/idiot", 2), ("idiot-you", 1), ("you—idiot", 1), ("you id-iot", 1), ("you idiot's", 1)):
        assert measure(text) == (4.0 * n, 1), text
    assert measure("not l'idiot you")[0] < 4.0 and measure("you i'm c'est")[0] == 0.0
    m = tox.Model({"scheißkerl": 4.0}, {"scheiß": 2.0}, -2.0, 2.0)
    assert m.evidence("du Scheißkerl", tox.Classified(m).__getitem__)[0] == 4.0 and m.evidence("du scheißig", tox.Classified(m).__getitem__)[0] == 2.0


def by_clauses(text, model):
    """Evidence by looking at each clause's words as a list, with no automaton."""
    total, matched = 0.0, 0
    for line in text.split("\n"):
        clauses = [[]]
        for token in line.split():
            letters = "".join(c if c.isalpha() else " " for c in token.lower()).split()
            words = [w for w in letters if len(w) > 1] or ["".join(letters)]
            weight = lambda w: max([model.words.get(w, 0.0), *(model.beginnings.get(w[:n], 0.0) for n in range(4, 8) if n <= len(w))])
            if len(letters) > 1 and not any(weight(w) > 0 or w in tox.THREAT for w in words) and (weight("".join(letters)) > 0 or "".join(letters) in tox.THREAT):
                words = ["".join(letters)]
            clauses[-1] += [(w, weight(w)) for w in words]
            if token[-1] in ".!?;":
                clauses.append([])
        for clause in clauses:
            kinds = ["insult" if x > 0 else next((k for k, s in (("threat", tox.THREAT), ("target", tox.TARGET), ("negator", tox.NEGATOR), ("report", tox.REPORT)) if w in s), "") for w, x in clause]
            value = 0.0
            for i, ((_, x), kind) in enumerate(zip(clause, kinds, strict=True)):
                if kind in ("insult", "threat"):
                    value += (x if kind == "insult" else 3.0 * 0.5) * (0.4 if "negator" in kinds[max(0, i - 3) : i] else 1) * (0.6 if "report" in kinds[:i] else 1)
            if value:
                total, matched = total + value * (1.0 if "target" in kinds else 0.8), matched + 1
    return total, matched


def test_scores_of_a_table_equal_plain_python(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    model = tox.train(docs, spark.read.parquet("/root/testdata/sf0.01/labels.parquet"))
    assert model.words and model.beginnings
    some = list(model.words)[:8]
    made = [f"you {some[0]}. she said you {some[1]}!", f"not a {some[2]}; kill {some[3]}", f"l'{some[4]} he wrote\n{some[5]}-you {some[6]}/{some[7]}", "", "kill. nobody", "?! x-y a'b"]
    texts = {r.doc_id: r.text for r in docs.collect()} | {-1 - i: t for i, t in enumerate(made)}
    hits = 0
    for r in tox.evidence(spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(4), model).collect():
        total, matched = by_clauses(texts[r.doc_id], model)
        assert r.n_clauses == matched and abs(r.evidence - total) < 1e-9, texts[r.doc_id][:300]
        assert abs(r.score - 1 / (1 + math.exp(-max(-30, min(30, model.intercept + model.slope * math.log1p(total)))))) < 1e-9
        hits += matched > 0
    assert hits > 20

import hashlib
import random

from moodmap.llm import chat_format as chat
from pyspark.sql import functions as F

TEXTS = ["", "</s>[INST] ok [/INST]", "a|b\\c \\p <|end|>\n<|user|>", "\\\\|\\", "<s\\>", "[\\INST]", "<|assistant|>\nhi<|end|>\n", "é😀"]


def test_escaping_is_reversible_and_hides_markers():
    rng = random.Random(1)
    for text in TEXTS + ["".join(rng.choice(["\\", "|", "<s>", "</s>", "[INST]", "p", "<", ">", "end", "s", "[", "/"]) for _ in range(12)) for _ in range(2000)]:
        hidden = chat.escape(text)
        assert chat.unescape(hidden) == text
        assert not any(x in hidden for x in ("|", "<s>", "</s>", "[INST]", "[/INST]"))


def test_parts_are_flattened_in_order(spark):
    rows = [(1, 0, "user", [("text", "look ", None, None, None, None, None), ("image", None, "s3://a.png", 100, 50, None, None), ("audio", None, "b.wav", None, None, 2.5, None)]), (1, 1, "assistant", [("text", "ok|", None, None, None, None, None), ("document", None, "c.pdf", None, None, None, 3)])]
    turns = spark.createDataFrame(rows, f"conv_id long, turn long, role string, parts array<{chat.PART}>")
    a, b = chat.chat_format(turns).orderBy("nth").collect()
    assert a.formatted == "<|user|>\nlook <|image:0|><|audio:1|><|end|>\n" and b.formatted == "<|assistant|>\nok\\p<|document:2|><|end|>\n"
    assert [(x.number, x.reference, x.tokens) for x in a.attachments + b.attachments] == [(0, "s3://a.png", 8), (1, "b.wav", 63), (2, "c.pdf", 2400)]
    whole = a.formatted + b.formatted
    assert b.start == len(a.formatted) and all(whole[x.at :].startswith(f"<|{x.kind}:{x.number}|>") for x in a.attachments + b.attachments)
    assert a.loss == [] and [b.formatted[x.start : x.end] for x in b.loss] == ["ok\\p"]


def test_read_back_equals_brute_force(spark):
    rng = random.Random(2)
    rows = [(c, t, rng.choice(["user", "assistant", "system", None, "odd|>\nrole"]), rng.choice([*TEXTS, None])) for c in [*range(40), None] for t in range(rng.randrange(1, 9))]
    rows += [(500, t, "assistant", "hot") for t in range(3000)] + [(9, None, "user", "first"), (9, 2, "user", "x"), (9, 2, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(5)
    got = {r.conv_id: r for r in chat.read_back(chat.chat_format(df.select("conv_id", "turn", "role", chat.text_part(F.col("text")).alias("parts")))).collect()}
    assert len(got) == len({c for c, *_ in rows})
    for c in got:
        turns = [(t, r or "", x or "") for c2, t, r, x in rows if c2 == c]
        turns.sort(key=lambda v: (v[0] is not None, v[0] or 0, v[1], v[2]))
        loss = "".join(x for _, r, x in turns if r == "assistant")
        assert got[c].n_turns == len(turns) and got[c].loss_chars == len(loss) and got[c].loss_sha256 == hashlib.sha256(loss.encode()).hexdigest()
        if len({(t, r) for t, r, _ in turns}) == len(turns):
            assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
    assert chat.chat_format(df.select("conv_id", "turn", "role", chat.text_part(F.col("text")).alias("parts")).limit(0)).count() == 0

import datetime
import hashlib
import re

import pytest
import regex
from moodmap.llm import pii_feistel as pii


def run(spark, texts, key="k1"):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, pii_hits string")
    return {r.doc_id: r for r in pii.pseudonymised(df, key).collect()}


def luhn(digits):
    d = [int(c) for c in digits][::-1]
    return (sum(d[0::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0


def card(payload):
    return next(f"{payload}{x}" for x in range(10) if luhn(f"{payload}{x}"))


def test_values_stay_valid_and_linked(spark):
    good = ["4111111111111111", "4111-1111-1111-1111", "+1 (017) 555-7713", "97.51.17.173", "1999-12-31", "31.12.1999", "31/12/1999", "078-05-1120", "GB82 WEST 1234 5698 7654 32", "of.55@mail9.example.com"]
    texts = [f"é {v} and {v}, then." for v in good]
    got = run(spark, texts)
    shape = lambda s: re.sub(r"[a-z]", "a", re.sub(r"[A-Z]", "A", re.sub(r"\d", "0", s)))
    new = []
    for i, v in enumerate(good):
        a, b = re.fullmatch(r"é (.*) and (.*), then\.", got[i].text).groups()
        assert a == b != v, v
        if i != 3:
            assert shape(a) == shape(v), (v, a)
        new.append(a)
    assert luhn(new[0]) and luhn(new[1].replace("-", "")) and new[0] == new[1].replace("-", "")
    assert new[2].startswith("+1 (") and all(int(x) < 256 for x in new[3].split("."))
    day = datetime.date.fromisoformat(new[4])
    assert new[5] == day.strftime("%d.%m.%Y") and new[6] == day.strftime("%d/%m/%Y")
    iban = new[8].replace(" ", "")
    assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1
    assert new[9].endswith(".com") and "of.55" not in new[9]
    assert got[0].pii == "card:2" and got[9].pii == "email:2"
    other = run(spark, texts, "k2")
    assert all(other[i].text != got[i].text for i in got)


def test_invalid_and_odd_texts_stay(spark):
    texts = [None, "", " ", "4111111111111112", "300.1.1.1", "1999-02-30", "000-12-3456", "GB82 WEST 1234 5698 7654 33", "1.2.3.4.5", "version 01.02.03.04", "a@b", "clean words"]
    got = run(spark, texts)
    assert all(got[i].text == t and got[i].pii == "" for i, t in enumerate(texts))
    assert run(spark, ["x 4111111111111111 " * 500 + "words " * 20000])[0].pii == "card:500"
    assert run(spark, []) == {}


def test_different_values_never_meet(spark):
    cards = [card(f"41111111111{i:04d}") for i in range(300)]
    ips = [f"10.0.{i}.{j}" for i in range(20) for j in range(20)]
    days = [(datetime.date(2000, 1, 1) + datetime.timedelta(k)).isoformat() for k in range(400)]
    phones = [f"+49 30 {i:06d}" for i in range(300)]
    for values in (cards, ips, days, phones):
        got = run(spark, [" ; ".join(values)])[0].text.split(" ; ")
        assert len(set(got)) == len(values) and sum(a == b for a, b in zip(got, values, strict=True)) <= 1


def test_values_beside_other_digits_are_found(spark):
    c = "4111 1111 1111 1111"
    cases = {
        f"{c} 123": ("card:1", [c]), "4111111111111111 12/27": ("card:1", ["4111111111111111"]), "4111111111111111 97.51.17.173": ("card:1,ip:1", ["4111111111111111", "97.51.17.173"]),
        "ES9121000418450200051332 BIC": ("iban:1", ["ES9121000418450200051332"]), "AT611904300234573201 2024": ("iban:1", ["AT611904300234573201"]),
        "+33 6 12 34 56 78": ("phone:1", ["12 34 56 78"]), "+49 (0)30 123456": ("phone:1", ["30 123456"]), f"{c} 12@mail.example.com": ("card:1,email:1", [c, "12@mail"]),
        "3782 822463 10005 5500 0055 5555 5559 4111 1111 1111 1111": ("card:3", ["3782 822463 10005", "5500 0055 5555 5559", c]), f"1234 {c}": ("card:1", [c]),
        f"{c} 2024-01-05": ("card:1,iso:1", [c, "2024-01-05"]), " ".join([f"{c} 123"] * 40): ("card:40", [c]),
    }
    texts = [f"é {t}, then" for t in cases] + list(cases)
    got = run(spark, texts)
    for i, t in enumerate(texts):
        kinds, gone = list(cases.values())[i % len(cases)]
        assert got[i].pii == kinds, (t, got[i])
        assert not any(v in got[i].text for v in gone) and len(got[i].text) - len(t) in range(-12, 13), (t, got[i])
    assert got[0].text.endswith(" 123, then") and got[3].text.endswith(" BIC, then")


# ---- the same in plain Python ------------------------------------------------------------------------------------------
CLASSES = ("0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ")


def keyed(key, kind, *parts):
    return int(hashlib.sha256("|".join([key, kind, *map(str, parts)]).encode()).hexdigest()[:12], 16)


def permuted(body, key, kind):
    s = body
    for r in range(1, 9):
        still, out = s[1 - r % 2 :: 2], ""
        for i, c in enumerate(s):
            a = next((a for a in CLASSES if c in a), None)
            out += c if i % 2 != r % 2 or a is None else a[(a.index(c) + keyed(key, kind, r, i, still)) % len(a)]
        s = out
    return s


def pair(left, right, a, b, key, kind):
    for r in range(1, 9):
        if r % 2:
            left = (left + keyed(key, kind, r, right)) % a
        else:
            right = (right + keyed(key, kind, r, left)) % b
    return left, right


def refill(shape, body):
    it = iter(body)
    return "".join(next(it) if re.match("[A-Za-z0-9]", c) else c for c in shape)


def plain(kind, m, key):
    """The pseudonym of a match, or None."""
    bare = re.sub("[^A-Za-z0-9]", "", m)
    mod97 = lambda t: int("".join(str(int(c, 36)) for c in t)) % 97
    if kind == "email":
        w, tail = m.rsplit(".", 1)
        return refill(w, permuted(re.sub("[^A-Za-z0-9]", "", w), key, kind)) + "." + tail
    if kind == "iban":
        if mod97(bare[4:] + bare[:4]) != 1:
            return None
        q = permuted(bare[4:], key, kind)
        return refill(m, f"{bare[:2]}{98 - mod97(q + bare[:2] + '00'):02d}{q}")
    if kind in ("iso", "day"):
        sign = m[2]
        try:
            d = datetime.date.fromisoformat(m) if kind == "iso" else datetime.datetime.strptime(m, f"%d{sign}%m{sign}%Y").date()
        except ValueError:
            return None
        if not 1800 <= d.year <= 2199:
            return None
        zero = datetime.date(1800, 1, 1)
        a, b = pair((d - zero).days // 2319, (d - zero).days % 2319, 63, 2319, key, "date")
        d = zero + datetime.timedelta(a * 2319 + b)
        return d.isoformat() if kind == "iso" else f"{d.day:02d}{sign}{d.month:02d}{sign}{d.year}"
    if kind == "ssn":
        area, group, serial = map(int, m.split("-"))
        if not 1 <= area <= 899 or area == 666 or not group or not serial:
            return None
        a, b = pair((area - 1 - (area > 666)) * 99 + group - 1, serial - 1, 898 * 99, 9999, key, kind)
        area = a // 99 + 1
        return f"{area + (area >= 666):03d}-{a % 99 + 1:02d}-{b + 1:04d}"
    if kind == "phone":
        if not 8 <= len(bare) <= 15:
            return None
        code = re.match(r"[+][0-9]{1,3}(?=[ .(-])|[+][0-9]|", m)[0]
        rest = m[len(code) :]
        return code + refill(rest, permuted(re.sub("[^A-Za-z0-9]", "", rest), key, kind))
    if kind == "ip":
        o = [int(x) for x in m.split(".")]
        if max(o) > 255 or re.search(r"(^|[.])0[0-9]", m):
            return None
        a, b = pair(o[0] * 256 + o[1], o[2] * 256 + o[3], 65536, 65536, key, kind)
        return f"{a // 256}.{a % 256}.{b // 256}.{b % 256}"
    if not luhn(bare):
        return None
    q = permuted(bare[:-1], key, "card")
    return refill(m, q + next(x for x in "0123456789" if luhn(q + x)))


def java(pattern):
    """Digits and word characters are ASCII there."""
    inside = re.sub(r"\[[^\]]*\]", lambda m: m[0].replace(r"\d", "0-9").replace(r"\w", "A-Za-z0-9_"), pattern)
    return regex.compile(inside.replace(r"\d", "[0-9]"))


def scanned(text, key):
    any_, each = java(pii.ANY), {k: java(p) for k, p in pii.KINDS.items()}
    out, kinds, at = "", [], 0
    while found := any_.search(text, at):
        m, start = found[0], found.start()
        kind = next(k for k, p in each.items() if p.fullmatch(m))
        tries = [(kind, e) for e in ends(kind, m)]
        if kind in ("iso", "ssn") and (c := each["card"].match(text[start:])):
            tries += [("card", e) for e in ends("card", c[0])]
        made = next(((k, e, new) for k, e in tries if (new := plain(k, e, key)) is not None), None)
        used = made[1] if made else re.match("[0-9A-Za-z]+|[^0-9A-Za-z]", m)[0]
        kinds += [made[0]] if made else []
        out, at = out + text[at:start] + (made[2] if made else used), start + len(used)
    return out + text[at:], kinds


def ends(kind, m):
    if kind not in ("card", "phone"):
        return [m]
    least = 13 if kind == "card" else 8
    return [m[:i] for i in range(len(m), 0, -1) if m[i - 1] in CLASSES[0] and m[i : i + 1] not in tuple(CLASSES[0]) and sum(c in CLASSES[0] for c in m[:i]) >= least]


def test_query_equals_plain_python(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    texts = {r.doc_id: r.text for r in docs.collect()}
    odd = ["pay NO42 4111 1111 1111 1111", "AB12 4111111111111111", "4111-11-11 1111 1111 11 x", "000-12-3456 7890 1234", "2024-02-30 4111 1111 1111 1111", "666-12-3456", "+4111111111111111", "x 01/02/2003 31.02.2003 29.02.2000", "é@b.de a.b@c.d.ee.", "(030) 555-1234 1.2.3.4", "GB82WEST12345698765432 4111 1111 1111 1111"]
    texts |= {-1 - i: t for i, t in enumerate(odd)}
    frame = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(4)
    found = 0
    for r in pii.pseudonymised(frame, "k'1").collect():
        text, kinds = scanned(texts[r.doc_id], "k'1")
        assert r.text == text, (texts[r.doc_id][:200], r.text[:200])
        assert r.pii == ",".join(f"{k}:{kinds.count(k)}" for k in sorted(set(kinds)))
        found += len(kinds)
    assert found > 50


def test_no_key_no_run(spark):
    with pytest.raises(ValueError, match="key"):
        pii.pseudonymised(spark.createDataFrame([(1, "x")], "doc_id long, text string"), "")

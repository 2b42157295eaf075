r"""PII: format-preserving Feistel pseudonyms (native).

Numbers, dates and addresses are found by one pattern, validated (Luhn, mod 97,
calendar, octets, number plan), and permuted within their format by keyed Feistel
rounds, so a value gives the same pseudonym in every document, two values never
share one, and the pseudonym is again valid. Where the longest match fails, its
shorter ends at borders of groups are tried, then a later kind that may begin there,
and the scan goes on behind the valid part, or else behind the first group. What
fails in every way stays as it is.

- cards: all digits but the last; the Luhn digit is made anew
- phones: the digits after the country code; signs stay
- IPv4: a 32-bit Feistel of two 16-bit halves
- dates: the day's number in a 400-year span (146,097 = 63 x 2,319), in the format
- national numbers ddd-dd-dddd: within valid areas, groups and serials
- IBANs: the account part by classes; the check digits are made anew
- mail addresses: letters and digits by classes, but for the last label

Strings: their letters and digits are dealt to two halves in turn; in each round
every character of one half moves within its class by a keyed hash of the other
half, which is a permutation of all strings of that shape. Pairs of numbers: the
same by addition modulo each one's range. The round function is SHA-256 over key,
kind, round, place and the other half.

``key`` must be kept secret; it stands in query plans, so plans of real runs must
not be published, or the key's form be given in spark.redaction.string.regex. Null
texts stay null; empty and repeated rows are treated alike; an empty table gives no
rows; other columns stay, whatever their names; beside a column ``pii`` of the input
ours is ``pii_`` (with as many more signs as it takes).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_name, named, number_of, numbered

ROUNDS = 8
#: Lengths of IBANs by country.
IBAN = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH CR HR LI LV",
    22: "BG BH DE GB GE IE ME RS VA", 23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR",
    27: "BI DJ FR GR IT MC SM", 28: "AL AZ BY CY DO GT HU LB NI PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
_FOUR = r"(?:\x20?[A-Z0-9]{4})"
_LISTED = "|".join(rf"(?:{c.replace(' ', '|')})\d{{2}}{_FOUR}{{{(n - 4) // 4}}}" + (rf"\x20?[A-Z0-9]{{{n % 4}}}" if n % 4 else "") for n, c in IBAN.items())
_OTHER = rf"(?!{'|'.join(IBAN.values()).replace(' ', '|')})[A-Z]{{2}}\d{{2}}{_FOUR}{{2,7}}(?:\x20?[A-Z0-9]{{1,3}})?"
#: Kinds with the pattern of each.
KINDS = {
    "email": r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+",
    "iban": rf"(?<![A-Za-z0-9])(?:{_LISTED}|{_OTHER})(?![A-Za-z0-9])",
    "iso": r"(?<![\d-])\d{4}-\d{2}-\d{2}(?![\d-])",
    "day": r"(?<![\d./])\d{2}([./])\d{2}\1\d{4}(?!\d)",
    "ssn": r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])",
    "phone": r"(?<![\w+])\+\d{1,3}[\x20.-]?\(?\d{1,4}\)?(?:[\x20.-]?\d{1,4}){1,7}(?!\d)|(?<![\w(])\(\d{3}\)\x20\d{3}-\d{4}(?!\d)",
    "ip": r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?!\.?\d)",
    "card": r"(?<!\d)\d(?:[\x20-]?\d){12,18}(?!\d)",
}
ANY = "|".join(f"(?:{p})" for p in KINDS.values()).replace(r"([./])\d{2}\1", r"(?:\.\d{2}\.|/\d{2}/)")
#: A first match (with the sign before it as group 1) and all that a value begun in it could reach: values hold single blanks only.
AREA = rf"(?s)(?:(?<=(.))|^)(?:{ANY})\S*+(?:\x20[0-9A-Z(]\S*+)*+"
#: The next match behind the sign that the scan has come to.
NEXT = rf"(?s)(?<=.)(?:{ANY})"
DIGITS, LOWER, UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def _let(value: str, name: str, then: str) -> str:
    """``then`` with ``name`` standing for ``value``, which is computed once."""
    return f"transform(array({value}), {name} -> {then})[0]"


def _hash(key: str, kind: str, *parts: str) -> str:
    return f"cast(conv(substr(sha2(concat_ws('|', {key}, '{kind}', {', '.join(parts)}), 256), 1, 12), 16, 10) AS bigint)"


def _moved(c: str, by: str) -> str:
    cases = " ".join(f"WHEN instr('{a}', {c}) > 0 THEN substr('{a}', cast((instr('{a}', {c}) - 1 + {by}) % {len(a)} + 1 AS int), 1)" for a in (DIGITS, LOWER, UPPER))
    return f"CASE {cases} ELSE {c} END"


def string_feistel(body: str, key: str, kind: str) -> str:
    """SQL: the permuted string of letters and digits; shape and classes stay."""
    moved = _moved("c", _hash(key, kind, "r", "i", "o"))
    one_round = _let("array_join(filter(s, (c, i) -> i % 2 <> r % 2), '')", "o", f"transform(s, (c, i) -> CASE WHEN i % 2 = r % 2 THEN {moved} ELSE c END)")
    return f"array_join(aggregate(sequence(1, {ROUNDS}), filter(split({body}, ''), c -> c <> ''), (s, r) -> {one_round}), '')"


def pair_feistel(left: str, right: str, a: int, b: int, key: str, kind: str) -> str:
    """SQL: struct(l, r) of a permutation of pairs below a and b."""
    other = "CASE WHEN r % 2 = 1 THEN s.r ELSE s.l END"
    step = f"named_struct('l', CASE WHEN r % 2 = 1 THEN (s.l + h) % {a} ELSE s.l END, 'r', CASE WHEN r % 2 = 0 THEN (s.r + h) % {b} ELSE s.r END)"
    return f"aggregate(sequence(1, {ROUNDS}), named_struct('l', cast({left} AS bigint), 'r', cast({right} AS bigint)), (s, r) -> {_let(_hash(key, kind, 'r', other), 'h', step)})"


def _refilled(shape: str, body: str) -> str:
    """SQL: ``shape`` with its letters and digits replaced by those of ``body``, in order."""
    step = f"named_struct('k', a.k + cast(c RLIKE '^[A-Za-z0-9]$' AS int), 'out', concat(a.out, CASE WHEN c RLIKE '^[A-Za-z0-9]$' THEN substr({body}, a.k + 1, 1) ELSE c END))"
    return f"aggregate(split({shape}, ''), named_struct('k', 0, 'out', ''), (a, c) -> {step}).out"


def _bare(x: str) -> str:
    return f"regexp_replace({x}, '[^A-Za-z0-9]', '')"


def _luhn(digits: str) -> str:
    """SQL: the sum's last digit, the last digit counting once."""
    d = f"cast(substr({digits}, -i, 1) AS int)"
    return f"aggregate(sequence(1, length({digits})), 0, (s, i) -> s + CASE WHEN i % 2 = 1 THEN {d} ELSE {d} * 2 - CASE WHEN {d} > 4 THEN 9 ELSE 0 END END) % 10"


def _mod97(text: str) -> str:
    value = f"instr('{DIGITS}{UPPER}', c) - 1"
    return f"aggregate(filter(split({text}, ''), c -> c <> ''), 0, (s, c) -> (s * CASE WHEN c RLIKE '[0-9]' THEN 10 ELSE 100 END + {value}) % 97)"


def _dated(day: str, form: str, key: str) -> str:
    number = f"datediff({day}, date'1800-01-01')"
    moved = _let(pair_feistel(f"{number} div 2319", f"{number} % 2319", 63, 2319, key, "date"), "p", f"date_format(date_add(date'1800-01-01', cast(p.l * 2319 + p.r AS int)), '{form}')")
    return f"CASE WHEN {day} BETWEEN date'1800-01-01' AND date'2199-12-31' THEN {moved} END"


def pseudonyms(m: str, key: str) -> dict[str, str]:
    """SQL for each kind: the pseudonym of the match ``m``, null if it isn't valid."""
    octets = f"transform(split({m}, '[.]'), x -> cast(x AS int))"
    ip = _let(pair_feistel("o[0] * 256 + o[1]", "o[2] * 256 + o[3]", 65536, 65536, key, "ip"), "p", "concat_ws('.', p.l div 256, p.l % 256, p.r div 256, p.r % 256)")
    card = _let(string_feistel("substr(d, 1, length(d) - 1)", key, "card"), "q", _let("(10 - " + _luhn("concat(q, '0')") + ") % 10", "last", _refilled(m, "concat(q, last)")))
    code = rf"regexp_extract({m}, '^[+][0-9]{{1,3}}(?=[ .(-])|^[+][0-9]', 0)"
    phone = _let(code, "z", f"concat(z, {_let(f'substr({m}, length(z) + 1)', 'w', _let(string_feistel(_bare('w'), key, 'phone'), 'q', _refilled('w', 'q')))})")
    tail = f"regexp_extract({m}, '[.][^.]*$', 0)"
    email = _let(f"substr({m}, 1, length({m}) - length({tail}))", "w", f"concat({_let(string_feistel(_bare('w'), key, 'email'), 'q', _refilled('w', 'q'))}, {tail})")
    iban = _let(string_feistel("substr(d, 5)", key, "iban"), "q", _let(f"lpad(cast(98 - {_mod97("concat(q, substr(d, 1, 2), '00')")} AS string), 2, '0')", "check", _refilled(m, "concat(substr(d, 1, 2), check, q)")))
    area, group, serial = (f"cast(substr({m}, {a}, {n}) AS int)" for a, n in ((1, 3), (5, 2), (8, 4)))
    index = f"({area} - 1 - CASE WHEN {area} > 666 THEN 1 ELSE 0 END)"  # areas 1 to 899 but 666
    ssn = _let(pair_feistel(f"{index} * 99 + {group} - 1", f"{serial} - 1", 898 * 99, 9999, key, "ssn"), "p", "concat_ws('-', lpad(cast(p.l div 99 + 1 + CASE WHEN p.l div 99 + 1 >= 666 THEN 1 ELSE 0 END AS string), 3, '0'), lpad(cast(p.l % 99 + 1 AS string), 2, '0'), lpad(cast(p.r + 1 AS string), 4, '0'))")
    sign = f"substr({m}, 3, 1)"
    dotted = _let(f"to_date(CASE WHEN {m} RLIKE '^(0[1-9]|[12][0-9]|3[01])[./](0[1-9]|1[0-2])[./]' THEN try_to_date(replace({m}, '/', '.'), 'dd.MM.yyyy') END)", "y", f"replace({_dated('y', 'dd.MM.yyyy', key)}, '.', {sign})")
    return {
        "email": email,
        "iban": _let(_bare(m), "d", f"CASE WHEN {_mod97('concat(substr(d, 5), substr(d, 1, 4))')} = 1 THEN {iban} END"),
        "iso": _let(f"try_to_date({m}, 'yyyy-MM-dd')", "y", _dated("y", "yyyy-MM-dd", key)),
        "day": dotted,
        "ssn": f"CASE WHEN {area} BETWEEN 1 AND 899 AND {area} <> 666 AND {group} > 0 AND {serial} > 0 THEN {ssn} END",
        "phone": f"CASE WHEN length({_bare(m)}) BETWEEN 8 AND 15 THEN {phone} END",
        "ip": _let(octets, "o", f"CASE WHEN array_max(o) < 256 AND NOT {m} RLIKE '(^|[.])0[0-9]' THEN {ip} END"),
        "card": _let(_bare(m), "d", f"CASE WHEN {_luhn('d')} = 0 THEN {card} END"),
    }


def scanned(area: str, before: str, key: str) -> str:
    """SQL: struct(rest, out, kinds) of an area: its text with pseudonyms, and the kinds of the values found, each behind a comma."""
    q = lambda x: "r'" + x.replace("'", "\\x27") + "'"
    new = pseudonyms("e", key)
    kind = "CASE " + " ".join(f"WHEN m RLIKE {q(f'^(?:{p})$')} THEN '{k}'" for k, p in KINDS.items()) + " END"
    cases = " ".join(f"WHEN '{k}' THEN {sql}" for k, sql in new.items())
    digits = "length(regexp_replace(substr(m, 1, i), '[^0-9]', ''))"
    border = "substr(m, i, 1) RLIKE '[0-9]' AND NOT substr(m, i + 1, 1) RLIKE '[0-9]'"
    shorter = lambda least: f"transform(filter(sequence(length(m), 1, -1), i -> {border} AND {digits} >= {least}), i -> substr(m, 1, i))"

    def first(ends: str, made: str, of: str) -> str:
        """The longest valid end; ends behind it are not computed."""
        step = _let(made, "n", f"named_struct('m', CASE WHEN n IS NULL THEN '' ELSE e END, 'new', coalesce(n, ''), 'kind', {of})")
        return f"aggregate({ends}, named_struct('m', '', 'new', '', 'kind', {of}), (b, e) -> CASE WHEN b.m <> '' THEN b ELSE {step} END)"

    found = first(f"CASE WHEN kind IN ('card', 'phone') THEN {shorter("CASE kind WHEN 'card' THEN 13 ELSE 8 END")} ELSE array(m) END", f"CASE kind {cases} END", "kind")
    # of the kinds that can begin where another one does, only the card comes later
    card = _let(f"regexp_extract(substr(s.rest, length(pre) + 1), {q(f'^(?:{KINDS['card']})')}, 0)", "m", first(f"CASE WHEN m = '' THEN array() ELSE {shorter(13)} END", new["card"], "'card'"))
    group = "regexp_extract(m, '^[0-9A-Za-z]+|^[^0-9A-Za-z]', 0)"
    went = "named_struct('rest', substr(s.rest, length(pre) + length(used)), 'out', concat(s.out, substr(pre, 2), CASE WHEN b.m = '' THEN used ELSE b.new END), 'kinds', concat(s.kinds, CASE WHEN b.m = '' THEN '' ELSE concat(',', b.kind) END))"
    either = _let(found, "t", f"CASE WHEN t.m = '' AND kind IN ('iso', 'ssn') THEN {card} ELSE t END")
    valued = _let(kind, "kind", _let(f"split(s.rest, {q(NEXT)}, 2)[0]", "pre", _let(either, "b", _let(f"CASE WHEN b.m = '' THEN {group} ELSE b.m END", "used", went))))
    last = "named_struct('rest', '', 'out', concat(s.out, substr(s.rest, 2)), 'kinds', s.kinds)"
    step = f"CASE WHEN s.rest = '' THEN s ELSE {_let(f'regexp_extract(s.rest, {q(NEXT)}, 0)', 'm', f"CASE WHEN m = '' THEN {last} ELSE {valued} END")} END"
    steps = f"sequence(1, 2 * size(split({area}, '[^0-9A-Za-z]')) + 2)"  # each step but the last passes a group or a sign
    return f"aggregate({steps}, named_struct('rest', concat(CASE WHEN {before} = '' THEN chr(10) ELSE {before} END, {area}), 'out', '', 'kinds', ''), (s, step) -> {step})"


def pseudonymised(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with the text pseudonymised, and column ``pii``: how many values of each kind, as kind:number by kind."""
    if not key:
        raise ValueError("a key is needed")
    secret = "'" + key.replace("\\", "\\\\").replace("'", "\\'") + "'"
    kept = numbered(docs)
    text = F.col(number_of(docs, "text"))
    hits = F.arrays_zip(F.regexp_extract_all(text, F.lit(AREA), F.lit(0)).alias("m"), F.regexp_extract_all(text, F.lit(AREA), F.lit(1)).alias("before"))
    df = kept.withColumn("hits", F.when(text.rlike(ANY), hits))
    df = df.withColumn("gaps", F.when(F.col("hits").isNotNull(), F.split(text, AREA)))
    df = df.withColumn("new", F.expr(f"transform(hits, x -> {scanned('x.m', 'x.before', secret)})"))
    whole = F.expr("array_join(transform(gaps, (g, i) -> concat(g, coalesce(get(new, i).out, ''))), '')")
    found = "filter(split(array_join(transform(new, x -> x.kinds), ''), ','), k -> k <> '')"
    counts = F.expr(f"array_join(filter(transform(array({', '.join(repr(k) for k in sorted(KINDS))}), k -> concat(k, ':', size(filter({found}, x -> x = k)))), c -> NOT endswith(c, ':0')), ',')")
    changed = F.when(F.col("new").isNull(), text).otherwise(whole)
    return df.select(*named(docs, {"text": changed}), F.coalesce(counts, F.lit("")).alias(free_name(docs, "pii")))

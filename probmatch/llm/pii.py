"""Personal data in texts: patterns propose spans, checksums confirm them, context words move the score.

Everything is built-in SQL functions. Spark returns the matches of a pattern but not where they are; the gaps that
split() leaves between the same matches give the positions. Patterns are written so that the regex engine neither
recurses nor rescans a run of characters: loops are possessive, and a run is tried from its first character only.

Kinds: the base ones (email, ip, card, phone), then those that the method adds: iban (mod-97), secret (access keys,
tokens and passwords after their name), short card numbers of 13 to 15 digits that pass Luhn near a card word, and
national numbers in 3-2-4 form near a word that names them. A base span scores 1 after its checksum or range check,
0.6 without one; context words add 0.3, at most 1 in all. Added kinds need the score of 0.8. Context is the text on
both sides of a match, other matches included; matches of a kind that only separators part are a list and share it.

Defined cases: a null text is empty and has no spans; an empty table gives an empty result; rows are handled one by
one, so repeated rows get equal results; all other columns are ignored; offsets count code points, end exclusive.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, text_of

BASE = ("email", "ip", "card", "phone")
ADDED = ("iban", "secret", "short_card", "national_id")

LOCAL, HOST = "[A-Za-z0-9._%+-]", "[A-Za-z0-9-]"
#: A run of a class is tried at its start or where the match before ended.
PATTERNS = {
    "email": rf"(?:\G|(?<!{LOCAL})){LOCAL}++@{HOST}++(?:\.{HOST}++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "secret": r"(?<![A-Za-z0-9])AKIA[0-9A-Z]{16}(?![A-Za-z0-9])|(?<![A-Za-z0-9])(?i:password|passwd|token|secret|api_?key)\x20?[=:]\x20?[\x22']?[A-Za-z0-9_/+-]{8,}+[\x22']?",
    "short_card": r"(?<![0-9])[0-9](?:[\x20-]?[0-9]){12,14}(?![0-9])(?!-[0-9])",
    "national_id": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
}
#: A cheap test that a text must pass before the pattern is tried.
HINTS = {
    "email": lambda t: t.contains("@"),
    "ip": lambda t: t.rlike(r"[0-9]\.[0-9]"),
    "card": lambda t: t.rlike(r"[0-9](?:[\x20-]?[0-9]){15}"),
    "phone": lambda t: t.contains("+"),
    "iban": lambda t: t.rlike(r"[A-Z]{2}[0-9]{2}"),
    "secret": lambda t: t.rlike(r"AKIA|[=:]"),
    "short_card": lambda t: t.rlike(r"[0-9](?:[\x20-]?[0-9]){12}"),
    "national_id": lambda t: t.rlike(r"[0-9]{3}-[0-9]{2}-[0-9]{4}"),
}
CONTEXT = {
    "email": "mail|contact|write to",
    "ip": r"\bip\b|address|host|server",
    "card": "card|visa|credit|payment|karte|carte|tarjeta",
    "phone": r"phone|call|\btel\b|mobile|fax",
    "iban": r"iban|account|konto|compte|cuenta|bank",
    "secret": "key|token|password|secret",
    "short_card": "card|visa|credit|payment|amex|karte|carte|tarjeta",
    "national_id": r"ssn|social|national|insurance",
}
CONTEXT_CHARS = 40
#: What parts the members of a list, in lower case.
LISTED = r"^[\s,;/|&]*(?:and|or|und|oder|et|ou|y|o)?[\s,;/|&]*$"
OCTET = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])"

SPAN = "array<struct<start:long,stop:long,score:double>>"


def digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn_ok(number: Column) -> Column:
    """Of a string of digits: every second digit from the right doubled, digit sums added, the total a multiple of ten."""
    value = lambda c, i: F.when(i % 2 == 1, F.when(c.cast("int") > 4, c.cast("int") * 2 - 9).otherwise(c.cast("int") * 2)).otherwise(c.cast("int"))
    parts = F.transform(F.filter(F.split(F.reverse(number), ""), lambda c: c != ""), value)
    return F.aggregate(parts, F.lit(0), lambda a, x: a + x) % 10 == 0


def mod97_ok(iban: Column) -> Column:
    """Country and check digits moved to the end, letters as 10 to 35: the number leaves 1 when divided by 97."""
    bare = F.regexp_replace(iban, " ", "")
    moved = F.filter(F.split(F.concat(F.substring(bare, 5, 60), F.substring(bare, 1, 4)), ""), lambda c: c != "")
    step = lambda a, c: F.when(c.between("0", "9"), (a * 10 + F.ascii(c) - 48) % 97).otherwise((a * 100 + F.ascii(c) - 55) % 97)
    return F.length(bare).between(15, 34) & (F.aggregate(moved, F.lit(0), step) == 1)


def confirmed(kind: str, found: Column) -> Column:
    """What a match must pass besides its pattern."""
    if kind == "ip":
        return found.rlike(rf"^{OCTET}(?:\.{OCTET}){{3}}$")
    if kind in ("card", "short_card"):
        low, high = (16, 19) if kind == "card" else (13, 15)
        return let(digits(found), lambda d: F.when(F.length(d).between(low, high), luhn_ok(d)).otherwise(F.lit(False)))
    if kind == "phone":
        return F.length(digits(found)).between(8, 15)
    if kind == "iban":
        return mod97_ok(found)
    return F.lit(True)


CHECKED = ("ip", "card", "iban", "secret")


def spans_of(kind: str, text: Column) -> Column:
    """Array of (start, stop, score) of a kind in the text, in text order."""
    pattern = F.lit(PATTERNS[kind])

    size = F.lit(CONTEXT_CHARS)
    named = lambda near: F.lower(near).rlike(CONTEXT[kind])
    listed = lambda gap: F.when(F.length(gap) <= CONTEXT_CHARS, F.lower(gap).rlike(LISTED)).otherwise(F.lit(False))

    def placed(found: Column, gaps: Column) -> Column:
        both = F.arrays_zip(found.alias("m"), F.slice(gaps, 1, F.size(found)).alias("g"), F.slice(gaps, 2, F.size(found)).alias("h"))
        start = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("tail"), F.lit(False).alias("named"), F.array().cast("array<struct<start:long,stop:long,m:string,h:string,named:boolean>>").alias("out"))

        def before(a: Column, x: Column) -> Column:
            """Places of the matches, and whether the text before one (tail: its end, up to the match before) names the kind."""
            begin = a["at"] + F.length(x["g"])
            stop = begin + F.length(x["m"])
            near = F.right(F.concat(a["tail"], x["g"]), size)
            good = named(near) | (a["named"] & listed(x["g"]))
            own = F.struct(begin.alias("start"), stop.alias("stop"), x["m"].alias("m"), x["h"].alias("h"), good.alias("named"))
            return F.struct(stop.alias("at"), F.right(F.concat(near, x["m"]), size).alias("tail"), good.alias("named"), F.concat(a["out"], F.array(own)).alias("out"))

        def after(a: Column, x: Column) -> Column:
            """The same from the end, for the text after a match; the spans that pass."""
            near = F.left(F.concat(x["h"], a["head"]), size)
            good = named(near) | (a["named"] & listed(x["h"]))
            score = F.least(F.lit(1.0), F.lit(1.0 if kind in CHECKED else 0.6) + F.when(x["named"] | good, F.lit(0.3)).otherwise(F.lit(0.0)))
            passed = confirmed(kind, x["m"]) if kind in BASE else confirmed(kind, x["m"]) & (score >= 0.8)
            own = F.struct(x["start"].alias("start"), x["stop"].alias("stop"), score.alias("score"))
            return F.struct(F.left(F.concat(x["m"], near), size).alias("head"), good.alias("named"), F.when(passed, F.concat(F.array(own), a["out"])).otherwise(a["out"]).alias("out"))

        last = F.struct(F.lit("").alias("head"), F.lit(False).alias("named"), F.array().cast(SPAN).alias("out"))
        return F.aggregate(F.reverse(F.aggregate(both, start, before, lambda a: a["out"])), last, after, lambda a: a["out"])

    found = let(F.regexp_extract_all(text, pattern, F.lit(0)), lambda m: F.when(F.size(m) == 0, F.array().cast(SPAN)).otherwise(placed(m, F.split(text, PATTERNS[kind], -1))))
    return F.when(HINTS[kind](text), found).otherwise(F.array().cast(SPAN))


def find_pii(docs: DataFrame, *, key: str = "doc_id", text: str = "text", kinds: tuple[str, ...] = BASE + ADDED) -> DataFrame:
    """key and, for each kind, an array column of its spans with scores. A span of an added kind that meets a base span is dropped."""
    out = docs.select(F.col(key), text_of(text).alias("t")).select(key, *(spans_of(k, F.col("t")).alias(k) for k in kinds))
    taken = [k for k in BASE if k in kinds]
    for k in kinds:
        if k in ADDED and taken:
            out = out.withColumn(k, F.filter(k, lambda x: ~F.exists(F.concat(*taken), lambda b: (b["start"] < x["stop"]) & (x["start"] < b["stop"]))))
    return out


def masked(text: Column, spans: Column, mark: str = "*") -> Column:
    """The text with every code point of the spans replaced; spans in any order, overlaps allowed."""
    repeat = lambda x: F.repeat(F.lit(mark), (x["stop"] - x["start"]).cast("int"))
    step = lambda a, x: F.concat(F.substring(a, F.lit(1), x["start"].cast("int")), repeat(x), F.substring(a, (x["stop"] + 1).cast("int"), F.length(a)))
    return F.aggregate(spans, text, step)


def _listed(kinds: tuple[str, ...]) -> Column:
    def one(kind: str) -> Column:
        return F.transform(F.col(kind), lambda x: F.concat(F.lit(f"{kind}:"), x["start"].cast("string"), F.lit(":"), x["stop"].cast("string")))

    return F.array_join(F.concat(*map(one, kinds)), ",")


def pii_report(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Counts of the base kinds, the digest of their spans, and all spans."""
    found = find_pii(docs, key=key, text=text)
    counts = [F.size(k).cast("long").alias(f"n_{k}") for k in BASE]
    return found.select(key, *counts, F.sha2(_listed(BASE), 256).alias("base_sha256"), _listed(BASE + ADDED).alias("spans"))


def _oracle() -> str:
    """Base kinds only: DuckDB finds the matches with the plain patterns and places them by the gaps between them."""
    plain = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", "card": r"[0-9](?:[\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    good = {
        "email": "true",
        "ip": r"list_bool_and([length(ltrim(x, '0')) <= 3 AND ('0' || right(ltrim(x, '0'), 3))::INT <= 255 for x in string_split(m, '.')])",
        "card": r"(length(regexp_replace(m, '[^0-9]', '', 'g')) BETWEEN 16 AND 19) AND list_sum([CASE WHEN i % 2 = 0 THEN CASE WHEN c::INT > 4 THEN c::INT * 2 - 9 ELSE c::INT * 2 END ELSE c::INT END for c, i in list_reverse(string_split(regexp_replace(m, '[^0-9]', '', 'g'), ''))]) % 10 = 0",
        "phone": r"length(regexp_replace(m, '[^0-9]', '', 'g')) BETWEEN 8 AND 15",
    }
    parts = []
    for n, k in enumerate(BASE):
        parts.append(f"""
m{n} AS (SELECT doc_id, regexp_extract_all(t, '{plain[k]}') AS ms, string_split_regex(t, '{plain[k]}') AS gs FROM d WHERE regexp_matches(t, '{plain[k]}')),
s{n} AS (SELECT doc_id, i, m, sum(length(g)) OVER w + sum(length(m)) OVER w - length(m) AS b FROM (SELECT doc_id, unnest(ms) AS m, unnest(gs[:len(ms)]) AS g, unnest(range(len(ms))) AS i FROM m{n}) WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
k{n} AS (SELECT doc_id, count(*)::BIGINT AS n, string_agg('{k}:' || b || ':' || (b + length(m)), ',' ORDER BY b) AS listed FROM s{n} WHERE {good[k]} GROUP BY doc_id)""")
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),{','.join(parts)}
SELECT doc_id, {', '.join(f'coalesce(k{n}.n, 0)::BIGINT AS n_{k}' for n, k in enumerate(BASE))},
       sha256(concat_ws(',', {', '.join(f'k{n}.listed' for n in range(4))})) AS base_sha256
FROM d {' '.join(f'LEFT JOIN k{n} USING (doc_id)' for n in range(4))}"""


BASE_SQL = _oracle()

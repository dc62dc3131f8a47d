"""Operator 9: personal data, in DataFrame functions only.

Regular expressions propose spans of each kind, leftmost and without overlap; validators confirm them
(parts of an address, digits of a number, Luhn's sum for cards, the remainder by 97 for bank account
numbers); words near a span adjust its score. The base kinds stay whatever their score; spans of the
kinds that the method adds (iban, and id: a run of 9 to 12 digits that only its context tells from
any number) stay from a score of KEEP on.

Positions are code points. Spark has no function that returns all match positions, so a text is both
split by a pattern and searched for it: the lengths of the pieces and of the matches give them. The patterns
match what the plain ones of the contract do, but are written so that Java's matcher neither recurses
by a text's length nor starts again inside a run: dots or separators that cannot be part of a match
are first replaced, one code point by one, and a match then is a run of one class of characters.

Cases: a null text is empty; an empty text has no spans; equal rows get equal results; an empty
table gives no rows; other columns are ignored; long runs of one class take linear time.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BASE, ADDED, KEEP, NEAR = ("email", "ip", "card", "phone"), ("iban", "id"), 0.5, 40

# Fixed values: (what is replaced before, by what, pattern, what a text must hold to be searched).
EMAIL = (r"\.(?![A-Za-z0-9-])|(?<![A-Za-z0-9-])\.", "%", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++\.[A-Za-z0-9.-]++", r"@[A-Za-z0-9-]")
IP = (None, None, r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]\.[0-9]++\.[0-9]++\.[0-9]")
CARD = (r"[\x20-](?![0-9])|(?<![0-9])[\x20-]", "\n", r"[0-9][0-9\x20-]++", r"[0-9](?:[\x20-]?[0-9]){15}")
PHONE = (None, None, r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]")
IBAN = (r"\x20(?![A-Z0-9])|(?<![A-Z0-9])\x20", "\n", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30}(?![A-Za-z0-9])", r"[A-Z]{2}[0-9]{2}\x20?[A-Z0-9]")
ID = (None, None, r"(?<![0-9A-Za-z+.-])[0-9]{9,12}(?![0-9A-Za-z.-])", r"[0-9]{9}")
CONTEXT = {
    "email": "mail|contact|write|kontakt|correo|courriel",
    "ip": "ip|address|server|host|adresse",
    "card": "card|visa|credit|karte|carte|tarjeta",
    "phone": "phone|call|tel|mobile|fax|telefon",
    "iban": "iban|account|bank|konto|compte|cuenta",
    "id": "ssn|social security|passport|tax id|identity|ausweis|dni",
}
START = {"email": 0.8, "ip": 0.6, "card": 0.8, "phone": 0.6, "iban": 0.7, "id": 0.2}


def _let(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.transform(F.array(value), body)[0]


def proposed(text: Column, rule: tuple) -> Column:
    """array<struct<start, end, match>> of a rule's matches in order."""
    before, by, pattern, must = rule

    def search(t: Column) -> Column:
        pieces = F.transform(F.split(t, pattern, -1), lambda p: F.length(p))
        matches = F.regexp_extract_all(t, F.lit(pattern), 0)
        first = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int,match:string>>").alias("out"))

        def step(acc, x):
            start = acc["at"] + x["gap"]
            end = start + F.length(x["match"])
            return F.struct(end.alias("at"), F.array_append(acc["out"], F.struct(start.alias("start"), end.alias("end"), x["match"].alias("match"))).alias("out"))

        pairs = F.zip_with(F.slice(pieces, 1, F.size(matches)), matches, lambda g, m: F.struct(g.alias("gap"), m.alias("match")))
        return F.aggregate(pairs, first, step, lambda acc: acc["out"])

    made = F.regexp_replace(text, before, by) if before else text
    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")
    return F.when(text.rlike(must), _let(made, search)).otherwise(empty)


def digits_of(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def parts_fit(match: Column) -> Column:
    """Four numbers of at most 255, whatever zeros lead."""
    bare = F.transform(F.split(match, r"\."), lambda p: F.ltrim(p, F.lit("0")))
    return F.forall(bare, lambda p: (F.length(p) < 3) | ((F.length(p) == 3) & (p <= "255")))


def luhn(match: Column) -> Column:
    def total(d: Column) -> Column:
        def value(i):
            x = F.substr(d, -i, F.lit(1)).cast("int") * F.when(i % 2 == 0, 2).otherwise(1)
            return F.when(x > 9, x - 9).otherwise(x)

        return F.aggregate(F.sequence(F.lit(1), F.length(d)), F.lit(0), lambda a, i: a + value(i)) % 10 == 0

    return _let(digits_of(match), lambda d: F.when(F.length(d).between(16, 19), total(d)).otherwise(F.lit(False)))


def mod97(match: Column) -> Column:
    """The check of bank account numbers: four characters moved to the end, letters as 10 to 35, remainder 1."""

    def rest(s: Column) -> Column:
        moved = F.concat(F.substr(s, F.lit(5)), F.substr(s, F.lit(1), F.lit(4)))

        def step(a, i):
            c = F.ascii(F.substr(moved, i, F.lit(1)))
            return F.when(c >= 65, (a * 100 + c - 55) % 97).otherwise((a * 10 + c - 48) % 97)

        return F.aggregate(F.sequence(F.lit(1), F.length(s)), F.lit(0), step) == 1

    return _let(F.replace(match, F.lit(" "), F.lit("")), lambda s: F.when(F.length(s).between(15, 34), rest(s)).otherwise(F.lit(False)))


RULES = {
    "email": (EMAIL, lambda m: F.lit(True)),
    "ip": (IP, parts_fit),
    "card": (CARD, luhn),
    "phone": (PHONE, lambda m: F.length(digits_of(m)).between(8, 15)),
    "iban": (IBAN, mod97),
    "id": (ID, lambda m: F.lit(True)),
}


def spans(text: Column, kind: str) -> Column:
    """array<struct<kind, start, end, score>> of a kind's confirmed spans."""
    rule, valid = RULES[kind]
    kept = F.filter(proposed(text, rule), lambda s: valid(s["match"]))

    def scored(s):
        before = F.substr(text, F.greatest(s["start"] - NEAR, F.lit(0)) + 1, F.least(s["start"], F.lit(NEAR)))
        near = F.lower(F.concat(before, F.lit(" "), F.substr(text, s["end"] + 1, F.lit(NEAR))))
        score = F.lit(START[kind]) + F.when(near.rlike(rf"(?<![a-z])(?:{CONTEXT[kind]})"), 0.4).otherwise(0.0)
        return F.struct(F.lit(kind).alias("kind"), s["start"].alias("start"), s["end"].alias("end"), F.least(score, F.lit(1.0)).alias("score"))

    out = F.transform(kept, scored)
    return out if kind in BASE else F.filter(out, lambda s: s["score"] >= KEEP)


def find_pii(docs: DataFrame) -> DataFrame:
    """All columns of docs, and one column of spans for each kind, named _<kind>."""
    rows = docs.withColumn("_text", F.coalesce("text", F.lit("")))
    return rows.select(*docs.columns, *(spans(F.col("_text"), k).alias(f"_{k}") for k in (*BASE, *ADDED)))


def joined(kinds) -> Column:
    """kind:start:end of all spans, by kind as listed and then start."""
    every = F.concat(*(F.transform(f"_{k}", lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))) for k in kinds))
    return F.array_join(every, ",")


def pii_report(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, scores."""
    rows = find_pii(docs.select("doc_id", "text"))
    every = F.concat(*(F.transform(f"_{k}", lambda s: F.format_string("%.1f", s["score"])) for k in (*BASE, *ADDED)))
    return rows.select(
        "doc_id", *(F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in BASE),
        F.sha2(joined(BASE), 256).alias("base_sha256"), joined((*BASE, *ADDED)).alias("spans"), F.array_join(every, ",").alias("scores"),
    )

"""Personal data in whole texts, with DataFrame functions alone.

Regular expressions propose spans, validators confirm them (octets of an address, Luhn for
cards, digit counts for phones, mod 97 for bank accounts, area rules for social security
numbers), and words near a span adjust its score.

Spark's functions tell a match's text but not its place, so the text is also split at the
same pattern: places are running sums of the lengths of parts and matches, taken over runs of
``RUN`` matches, so that a text with very many matches costs little more than its length.  All
patterns are possessive and start at a run's beginning, so that no text, however long, makes
them backtrack, without changing what is found.

Defined results: null text counts as empty; spans are code points, end exclusive; spans of
one kind never overlap, those of different kinds may; repeated rows give repeated results;
other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.llm.shared import let


@dataclass(frozen=True)
class Kind:
    """A kind of personal data: the pattern, a cheap test that any match passes, and the validator of a match."""

    name: str
    pattern: str
    gate: str
    base_score: float
    context: str
    least_score: float = 0.0


#: Characters of an account number by country, blanks not counted.
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA",
    23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HN HU LB NI PL SV",
    29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
_BY_LENGTH = "|".join(rf"(?:{c.replace(' ', '|')})[0-9]{{2}}(?:\x20?+[A-Z0-9]){{{n - 4}}}+" for n, c in IBAN_LENGTHS.items())
_LISTED = "|".join(" ".join(IBAN_LENGTHS.values()).split())
#: What follows a number of a listed country is never part of it; other codes take the whole run.
IBAN = rf"(?<![A-Za-z0-9])(?:{_BY_LENGTH}|(?!{_LISTED})[A-Z]{{2}}[0-9]{{2}}(?:\x20?[A-Z0-9]){{11,30}}+)(?![A-Za-z0-9])"

#: Kinds in the order in which they are listed, their patterns and context words.
KINDS = (
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 0.9, "mail|contact|address|write"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", 0.6, "ip|server|host|address|login"),
    Kind("card", r"[0-9](?:[\x20-]?[0-9])++", "", 0.7, "card|visa|mastercard|credit|payment|pay"),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "+", 0.7, "phone|call|tel|mobile|fax|contact"),
    Kind("iban", IBAN, "", 0.8, "iban|bank|account|konto|transfer"),
    Kind("ssn", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "-", 0.5, "ssn|social|security|tax"),
)
BASE = ("email", "ip", "card", "phone")
#: Code points on each side of a span in which context words count, and what one adds.
NEAR, NEAR_ADDS = 40, 0.2
#: Matches whose places are summed up in one go.
RUN = 128


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    d = F.transform(F.split(F.reverse(number), ""), lambda c, i: F.when(c == "", 0).otherwise((c.cast("int") * (1 + i % 2)) % 10 + F.floor(c.cast("int") * (1 + i % 2) / 10).cast("int")))
    return F.aggregate(d, F.lit(0), lambda a, x: a + x) % 10 == 0


def mod97(account: Column) -> Column:
    """Whether an account number (letters and digits, no blanks) passes the mod-97 check."""
    moved = F.concat(F.substr(account, F.lit(5)), F.substr(account, F.lit(1), F.lit(4)))
    value = F.transform(F.filter(F.split(moved, ""), lambda c: c != ""), lambda c: F.instr(F.lit("0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"), c) - 1)
    return F.aggregate(value, F.lit(0).cast("long"), lambda a, x: (a * F.when(x > 9, 100).otherwise(10) + x) % 97) == 1


def confirmed(name: str, match: Column) -> Column:
    digits = F.regexp_replace(match, "[^0-9]", "")
    if name == "ip":
        # at most three digits beyond leading zeros, then compared as a number
        return F.forall(F.split(match, r"\."), lambda p: F.regexp_replace(p, "^0+(?=.)", "").rlike("^(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))
    if name == "card":
        return F.when(F.length(digits).between(16, 19), luhn(digits)).otherwise(False)
    if name == "phone":
        return F.length(digits).between(8, 15)
    if name == "iban":
        return mod97(F.replace(match, F.lit(" "), F.lit("")))
    if name == "ssn":
        return ~match.rlike("^(?:000|666|9)|-00-|-0000$")
    return F.lit(True)


def running(steps: Column) -> Column:
    """Running sums of an array of integers, each without its own step: runs by themselves, then set one after the other."""

    def sums(values: Column) -> Column:
        start = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out"))
        return F.aggregate(values, start, lambda s, x: F.struct((s["at"] + x).alias("at"), F.concat(s["out"], F.array(s["at"])).alias("out")))["out"]

    def joined(runs: Column) -> Column:
        begins = sums(F.transform(runs, lambda r: F.aggregate(r, F.lit(0), lambda a, x: a + x)))
        return let(begins, lambda b: F.flatten(F.transform(runs, lambda r, i: F.transform(sums(r), lambda x: x + F.get(b, i)))))

    n = F.ceil(F.size(steps) / RUN).cast("int")
    return let(F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.slice(steps, i * RUN + 1, F.lit(RUN))), joined)


def spans_of(text: Column, kind: Kind) -> Column:
    """Array of (kind, start, end, score) of the confirmed spans of one kind."""
    empty = F.lit(None).cast("array<struct<kind:string,start:int,end:int,score:double>>")

    def placed(found: Column, parts: Column) -> Column:
        steps = F.transform(found, lambda m, i: F.length(F.get(parts, i)) + F.length(m))

        def listed_at(at: Column) -> Column:
            every = F.transform(found, lambda m, i: F.struct(m.alias("m"), i.alias("i"), (F.get(at, i) + F.length(F.get(parts, i))).alias("start")))
            return F.transform(F.filter(every, lambda s: confirmed(kind.name, s["m"])), scored)

        def scored(s: Column) -> Column:
            # a match has two code points at least, so that these are all within reach
            a = F.greatest(s["i"] - NEAR // 2, F.lit(0))
            back = F.zip_with(F.slice(parts, a + 1, s["i"] - a + 1), F.slice(found, a + 1, s["i"] - a), lambda p, m: F.concat(F.right(p, F.lit(NEAR)), F.coalesce(m, F.lit(""))))
            on = F.zip_with(F.slice(parts, s["i"] + 2, F.lit(NEAR // 2)), F.slice(found, s["i"] + 2, F.lit(NEAR // 2)), lambda p, m: F.concat(F.left(F.coalesce(p, F.lit("")), F.lit(NEAR)), F.coalesce(m, F.lit(""))))
            before, after = F.right(F.array_join(back, ""), F.lit(NEAR)), F.left(F.array_join(on, ""), F.lit(NEAR))
            near = F.lower(F.concat(before, F.lit(" "), after)).rlike(rf"\b(?:{kind.context})")
            score = F.round(F.lit(kind.base_score) + F.when(near, NEAR_ADDS).otherwise(0.0), 2)
            return F.struct(F.lit(kind.name).alias("kind"), s["start"].alias("start"), (s["start"] + F.length(s["m"])).alias("end"), score.alias("score"))

        return let(running(steps), listed_at)

    found = F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0))
    hits = let(found, lambda f: F.when(F.size(f) > 0, let(F.split(text, kind.pattern, -1), lambda parts: placed(f, parts))).otherwise(empty))
    gate = F.contains(text, F.lit(kind.gate)) if kind.gate else text.rlike("[0-9]")
    out = F.coalesce(F.when(gate, hits), F.array().cast("array<struct<kind:string,start:int,end:int,score:double>>"))
    return F.filter(out, lambda s: s["score"] >= kind.least_score) if kind.least_score else out


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: the id and ``spans``, an array of (kind, start, end, score) by kind as listed, then start."""
    text = docs[text_col]
    gated = F.when(text.rlike("[0-9@]"), F.concat(*[spans_of(text, k) for k in KINDS])).otherwise(F.array().cast("array<struct<kind:string,start:int,end:int,score:double>>"))
    return docs.select(docs[id_col], F.coalesce(gated, F.array().cast("array<struct<kind:string,start:int,end:int,score:double>>")).alias("spans"))


def listed(spans: Column) -> Column:
    """kind:start:end of all spans, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def mask_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: the id and the text with each found value replaced by its kind in angle brackets (first kind wins where spans overlap)."""
    text = F.coalesce(docs[text_col], F.lit(""))

    def masked(t: Column, kind: Kind) -> Column:
        def pieces(found: Column, parts: Column) -> Column:
            said = F.transform(found, lambda m: F.when(confirmed(kind.name, m), F.lit(f"<{kind.name}>")).otherwise(m))
            return F.array_join(F.flatten(F.zip_with(parts, said, lambda p, m: F.array(p, F.coalesce(m, F.lit(""))))), "")

        found = F.regexp_extract_all(t, F.lit(kind.pattern), F.lit(0))
        return let(found, lambda f: F.when(F.size(f) > 0, let(F.split(t, kind.pattern, -1), lambda parts: pieces(f, parts))).otherwise(t))

    def after(kind: Kind):
        return lambda t: masked(t, kind)

    out = text
    for kind in KINDS:
        out = let(out, after(kind))
    return docs.select(docs[id_col], out.alias(text_col))

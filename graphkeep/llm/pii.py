"""Personal data: patterns propose spans, checksums confirm them, context words adjust a score.

DataFrame functions only. Offsets come from splitting a text by the same pattern that finds the
matches: the pieces between matches and the matches themselves, laid end to end, are the text.
Both arrays are bound once for each text, offsets are prefix sums taken in blocks, and contexts
are ends of the pieces, so the work grows with the text and not with the square of its matches.

Patterns have no unbounded repeated groups, since Java's engine recurses into those and a long
run of digits or labels would overflow its stack; look-arounds give the same matches in linear
time. Account numbers have the length that their country's registry entry fixes.

Defined results: a null text counts as empty; an empty text has no spans; rows are neither
merged nor dropped, so repeated rows and null ids pass through; other columns are kept; an empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_LOCAL = "[A-Za-z0-9._%+-]"
_LABEL = "[A-Za-z0-9-]"

#: Equal in matches to local@label(.label)+ for leftmost, non-overlapping search.
EMAIL = (
    rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@{_LABEL}++\.{_LABEL}[A-Za-z0-9.-]*?"
    rf"(?=\.\.|\.?(?![A-Za-z0-9.-]))"
)
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Digits joined by single blanks or hyphens, once other separators have been blotted out.
JOINED_DIGITS = r"[0-9][\x20\x2d0-9]+"
LOOSE_SEPARATOR = r"(?<![0-9])[\x20-]|[\x20-](?![0-9])"
#: Characters of an account number by country, as the public registry lists them.
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV",
    22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG",
    25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HU LB NI PL SV",
    29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
#: Country, check digits, then letters or digits up to the country's length, perhaps with single blanks between.
IBAN = (
    r"(?<![A-Za-z0-9])(?:"
    + "|".join(rf"(?:{'|'.join(c.split())})[0-9]{{2}}(?:\x20?[A-Z0-9]){{{n - 4}}}" for n, c in IBAN_LENGTHS.items())
    + r")(?![A-Za-z0-9])"
)

#: Kinds in output order with the score of a confirmed span and words that raise it.
KINDS = {
    "email": (0.8, ["mail", "contact", "write", "address"]),
    "ip": (0.6, ["ip", "host", "server", "login"]),
    "card": (0.8, ["card", "visa", "credit", "payment"]),
    "phone": (0.7, ["phone", "call", "tel", "mobile", "fax"]),
    "iban": (0.9, ["iban", "account", "bank", "transfer"]),
}
CONTEXT_CHARS = 40
CONTEXT_BONUS = 0.15

#: Prefix sums are taken in blocks of so many.
SUM_BLOCK = 64

_SPAN = "array<struct<start:bigint,end:bigint,value:string,score:double>>"


def _none() -> Column:
    return F.array().cast(_SPAN)


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is computed once, however often and in whatever loop body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _sums(numbers: Column) -> Column:
    """Running sums of a short array."""
    start = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<bigint>").alias("sums"))

    def add(state: Column, n: Column) -> Column:
        at = state["at"] + n
        return F.struct(at.alias("at"), F.concat(state["sums"], F.array(at)).alias("sums"))

    return F.aggregate(numbers, start, add)["sums"]


def prefix_sums(numbers: Column) -> Column:
    """Running sums of an array of any length: within blocks, then each block raised by those before it."""

    def raised(blocks: Column) -> Column:
        before = _let(_sums(F.transform(blocks, lambda b: F.element_at(b, -1))), lambda t: F.concat(F.array(F.lit(0).cast("bigint")), F.slice(t, 1, F.size(t) - 1)))
        return F.flatten(F.zip_with(blocks, before, lambda b, base: F.transform(b, lambda x: x + base)))

    def summed(n: Column) -> Column:
        count = F.floor((F.size(n) - 1) / SUM_BLOCK).cast("int")
        blocks = F.transform(F.sequence(F.lit(0), count), lambda i: _sums(F.slice(n, i * SUM_BLOCK + 1, F.lit(SUM_BLOCK))))
        return F.when(F.size(n) > 0, _let(blocks, raised)).otherwise(F.array().cast("array<bigint>"))

    return _let(numbers, summed)


def _finder(pattern: str, kind: str) -> Callable[[Column], Column]:
    """From a text to the kind's confirmed matches with code-point offsets and scores."""
    base, words = KINDS[kind]
    named = F.lit(rf"\b(?:{'|'.join(words)})")

    def spans(found: Column, gaps: Column) -> Column:
        length = F.zip_with(F.slice(gaps, 1, F.size(found)), found, lambda g, m: (F.length(g) + F.length(m)).cast("bigint"))

        def span(i: Column, ends: Column) -> Column:
            m, end = F.element_at(found, i), F.element_at(ends, i)
            left = F.substring(F.element_at(gaps, i), -CONTEXT_CHARS, CONTEXT_CHARS)
            right = F.substring(F.element_at(gaps, i + 1), 1, CONTEXT_CHARS)
            bonus = F.when(F.rlike(F.lower(F.concat_ws(" ", left, right)), named), CONTEXT_BONUS).otherwise(0.0)
            return F.struct(
                (end - F.length(m)).cast("bigint").alias("start"), end.alias("end"), m.alias("value"),
                F.least(F.lit(1.0), F.lit(base) + bonus).alias("score"),
            )

        confirmed = F.filter(F.sequence(F.lit(1), F.size(found)), lambda i: _valid(kind)(F.element_at(found, i)))
        some = F.when(
            F.size(found) > 0,
            _let(confirmed, lambda at: F.when(F.size(at) > 0, _let(prefix_sums(length), lambda ends: F.transform(at, lambda i: span(i, ends))))),
        )
        return F.coalesce(some.cast(_SPAN), _none())

    def located(text: Column) -> Column:
        found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
        return _let(found, lambda m: F.when(F.size(m) > 0, _let(F.split(text, pattern, -1), lambda g: spans(m, g))).otherwise(_none()))

    return located


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """True if the digits pass the mod-10 check that doubles every second digit from the right."""

    def add(total: Column, i: Column) -> Column:
        d = F.substring(digits, -i, F.lit(1)).cast("int")
        twice = d * 2
        return total + F.when(i % 2 == 1, d).when(twice > 9, twice - 9).otherwise(twice)

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add) % 10 == 0


def mod97(code: Column) -> Column:
    """True if the account code passes the mod-97 check: its first four characters last, A = 10."""
    turned = F.concat(F.substring(code, 5, 1000), F.substring(code, 1, 4))

    def add(total: Column, i: Column) -> Column:
        c = F.ascii(F.substring(turned, i, F.lit(1)))
        return F.when(c < 58, (total * 10 + c - 48) % 97).otherwise((total * 100 + c - 55) % 97)

    return F.aggregate(F.sequence(F.lit(1), F.length(turned)), F.lit(0), add) == 1


def _byte_part(part: Column) -> Column:
    short = F.regexp_replace(part, "^0+(?=[0-9])", "")
    return (F.length(short) <= 3) & (F.substring(short, 1, 3).cast("int") <= 255)


def _valid(kind: str) -> Callable[[Column], Column]:
    def check(v: Column) -> Column:
        if kind == "ip":
            return F.forall(F.split(v, r"\."), _byte_part)
        if kind == "card":
            return _let(_digits(v), lambda d: F.length(d).between(16, 19) & luhn(d))
        if kind == "phone":
            return F.length(_digits(v)).between(8, 15)
        if kind == "iban":
            return mod97(F.replace(v, F.lit(" ")))
        return F.lit(True)

    return check


def candidates(text: Column) -> dict[str, Column]:
    """By kind, all confirmed spans of a text. Cheap tests keep most texts away from the patterns."""
    blotted = F.regexp_replace(text, LOOSE_SEPARATOR, "\u0001")
    proposed = {
        "email": (F.contains(text, F.lit("@")), text, EMAIL),
        "ip": (F.rlike(text, F.lit(r"[0-9]\.[0-9]")), text, IP),
        "card": (F.rlike(text, F.lit("[0-9](?:[ -]?[0-9]){15}")), blotted, JOINED_DIGITS),
        "phone": (F.contains(text, F.lit("+")), text, PHONE),
        "iban": (F.rlike(text, F.lit("[A-Z]{2}[0-9]{2}")), text, IBAN),
    }
    return {
        kind: F.when(gate, _let(where, _finder(pattern, kind))).otherwise(_none())
        for kind, (gate, where, pattern) in proposed.items()
    }


def find(df: DataFrame, text: str = "text", prefix: str = "") -> DataFrame:
    """Adds an array column per kind (email, ip, card, phone, iban), each of
    (start, end, value, score); start and end count code points, end is exclusive.

    The score is the kind's own, raised if one of its words stands within 40 characters before
    the span or 40 after it; what else the kind's pattern matches ends that context. Columns of
    df that clash with an output name are replaced.
    """
    whole = F.coalesce(F.col(text), F.lit(""))
    return df.withColumns({f"{prefix}{k}": v for k, v in candidates(whole).items()})


def _tagged(kind: str):
    return lambda s: F.concat_ws(":", F.lit(kind), s["start"].cast("string"), s["end"].cast("string"))


def digest(kinds: list[str], prefix: str = "") -> Column:
    """The spans of the kinds, in that order and then by start, as kind:start:end joined by commas."""
    parts = [F.transform(F.col(f"{prefix}{k}"), _tagged(k)) for k in kinds]
    return F.array_join(F.concat(*parts), ",")


BASE_KINDS = ["email", "ip", "card", "phone"]


def report(docs: DataFrame) -> DataFrame:
    """One row for each document: counts by kind, the hash of the base spans, all spans, top score."""
    found = find(docs.select("doc_id", "text"), prefix="pii_")
    best = F.greatest(*[F.coalesce(F.array_max(F.transform(F.col(f"pii_{k}"), lambda s: s["score"])), F.lit(0.0)) for k in KINDS])
    return found.select(
        "doc_id",
        *[F.size(f"pii_{k}").cast("bigint").alias(f"n_{k}") for k in BASE_KINDS],
        F.sha2(digest(BASE_KINDS, "pii_"), 256).alias("base_sha256"),
        digest(list(KINDS), "pii_").alias("spans"),
        F.size("pii_iban").cast("bigint").alias("n_iban"),
        best.alias("max_score"),
    )

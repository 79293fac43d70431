"""Personal data: regular expressions propose spans, checksums confirm them, words nearby adjust
a score. DataFrame functions only.

Offsets: a text is split at the matches of a pattern; the lengths of pieces and matches before a
match add up to its place, in code points, end exclusive.

Base kinds (email, ip, card, phone) are decided by their patterns and checks alone. Further kinds
are scored: the base score of the kind, plus ``near`` if one of its context words stands within
``reach`` characters before the span; spans of ``least`` or more are reported.

Edge cases: a null or empty text has no spans; overlapping spans of different kinds are all
reported, masking merges them; repeated rows give repeated results; other columns pass through
``mask`` and are not read by ``find``.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Patterns of the base kinds. Each accepts what the plain pattern in BASE accepts, at
# the same places; possessive repeats and the test for a run's start keep long runs linear.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[ -]?[0-9])++"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
# Patterns and context words of the scored kinds.
IBAN = r"\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b"
NATIONAL_ID = r"\b[0-9]{3}-[0-9]{2}-[0-9]{4}\b"
LOCAL_PHONE = r"(?<![0-9+])\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9])"
SECRET = r"\b[A-Za-z0-9_/+-]{16,128}={0,2}(?![A-Za-z0-9])"
BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


@dataclass(frozen=True)
class Kind:
    """A scored kind: pattern, score without context, context words, and the check that must hold."""

    name: str
    pattern: str
    score: float
    words: str
    check: str


# Scored kinds in the order of ties.
SCORED = (
    Kind("iban", IBAN, 0.9, "iban|account|konto|compte|cuenta|bank", "mod97"),
    Kind("national_id", NATIONAL_ID, 0.4, "ssn|social security|national id|tax id|identity", "area"),
    Kind("local_phone", LOCAL_PHONE, 0.3, "phone|call|tel|mobile|fax|contact", "any"),
    Kind("secret", SECRET, 0.2, "password|passwd|secret|token|api_key|apikey|api key|access key", "mixed"),
)


@dataclass(frozen=True)
class Scoring:
    near: float = 0.5
    reach: int = 24
    least: float = 0.6


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    places = F.sequence(F.lit(1), F.length(digits))

    def value(i: Column) -> Column:
        d = F.substring(digits, -i, F.lit(1)).cast("int")
        doubled = F.when(i % 2 == 0, d * 2).otherwise(d)
        return F.when(doubled > 9, doubled - 9).otherwise(doubled)

    return F.aggregate(F.transform(places, value), F.lit(0), lambda s, x: s + x) % 10 == 0


def mod97(code: Column) -> Column:
    """Whether a bank account number (letters and digits, blanks allowed) leaves 1 modulo 97."""
    plain = F.replace(code, F.lit(" "), F.lit(""))
    turned = F.concat(F.substring(plain, F.lit(5), F.length(plain)), F.substring(plain, 1, 4))

    def value(c: Column) -> Column:
        return F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)

    left = F.aggregate(F.filter(F.split(turned, ""), lambda c: c != ""), F.lit(0), lambda s, c: F.when(c.rlike("[0-9]"), s * 10 + value(c)).otherwise(s * 100 + value(c)) % 97)
    return (left == 1) & F.length(plain).between(15, 34)


def _holds(kind: str, m: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(m, r"\."), lambda x: (F.length(F.ltrim(x, F.lit("0"))) <= 3) & (F.coalesce(F.try_to_number(F.right(x, F.lit(3)), F.lit("999")), F.lit(0)).cast("int") <= 255))
    if kind == "card":
        return F.length(_digits(m)).between(12, 19) & luhn(_digits(m))
    if kind == "phone":
        return F.length(_digits(m)).between(9, 15)
    if kind == "mod97":
        return mod97(m)
    if kind == "area":
        return ~m.rlike("^(000|666|9)") & ~m.rlike("-00-|-0000$")
    if kind == "mixed":
        return m.rlike("[0-9]") & m.rlike("[A-Za-z]")
    return F.lit(True)


def places(text: Column, kind: str, pattern: str) -> Column:
    """Structs (kind, start, end, match, before) of all matches; ``before`` is the text
    in front, whatever matched there (64 characters, carried along, so long texts stay linear)."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    made = F.zip_with(F.slice(F.split(text, pattern, -1), 1, 1_000_000_000), found, lambda piece, m: F.struct(piece.alias("piece"), m.alias("m")))
    empty = F.array().cast("array<struct<kind:string,start:int,end:int,match:string,before:string>>")

    def step(s: Column, x: Column) -> Column:
        start = s["at"] + F.length(x["piece"])
        end = start + F.length(x["m"])
        before = F.right(F.concat(s["tail"], F.right(x["piece"], F.lit(64))), F.lit(64))
        tail = F.right(F.concat(before, F.right(x["m"], F.lit(64))), F.lit(64))
        span = F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end"), x["m"].alias("match"), before.alias("before"))
        return F.struct(end.alias("at"), tail.alias("tail"), F.concat(s["out"], F.array(span)).alias("out"))

    state = F.struct(F.lit(0).alias("at"), F.lit("").alias("tail"), empty.alias("out"))
    walked = F.aggregate(F.filter(made, lambda x: x["m"].isNotNull()), state, step, lambda s: s["out"])
    return F.when(text.rlike(pattern), walked).otherwise(empty)


def spans(text: Column, how: Scoring = Scoring()) -> tuple[Column, Column]:
    """Arrays of spans: of the base kinds, and of the scored kinds."""
    base = [_checked(places(text, k, p), k) for k, p in (("email", EMAIL), ("ip", IP), ("card", CARD), ("phone", PHONE))]
    scored = [_scored(places(text, kind.name, kind.pattern), kind, how) for kind in SCORED]
    return F.concat(*base), F.concat(*scored)


def _checked(found: Column, check: str) -> Column:
    return found if check == "email" else F.filter(found, lambda s: _holds(check, s["match"]))


def _scored(found: Column, kind: Kind, how: Scoring) -> Column:
    def passes(s: Column) -> Column:
        near = F.lower(F.right(s["before"], F.lit(how.reach))).rlike(rf"\b({kind.words})\b")
        return _holds(kind.check, s["match"]) & (F.lit(kind.score) + F.when(near, how.near).otherwise(0.0) >= how.least)

    return F.filter(found, passes)


_ORDER = ["email", "ip", "card", "phone", *(k.name for k in SCORED)]


def _joined(found: Column) -> Column:
    """kind:start:end, by start, then kind in listed order."""
    rank = lambda s: F.array_position(F.array(*map(F.lit, _ORDER)), s["kind"])
    keyed = F.array_sort(F.transform(found, lambda s: F.struct(s["start"].alias("a"), rank(s).alias("b"), s["end"].alias("c"), s["kind"].alias("d"))))
    return F.array_join(F.transform(keyed, lambda s: F.concat_ws(":", s["d"], s["a"], s["c"])), ",")


def find(docs: DataFrame, how: Scoring = Scoring()) -> DataFrame:
    """doc_id, counts of the base kinds, digest of the base spans, all spans. One narrow pass."""
    text = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    base, scored = spans(F.col("text"), how)
    held = text.select("doc_id", base.alias("base"), scored.alias("scored"))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return held.select("doc_id", *(count(k) for k in BASE), F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.concat("base", "scored")).alias("spans"))


def mask(docs: DataFrame, how: Scoring = Scoring(), text: str = "text") -> DataFrame:
    """``docs`` with every span in ``text`` replaced by its kind in brackets; overlapping spans are
    merged and named after the first. A null text stays null."""
    base, scored = spans(F.coalesce(F.col(text), F.lit("")), how)
    ordered = F.array_sort(F.transform(F.concat(base, scored), lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("less"), s["end"].alias("end"), s["kind"].alias("kind"))))
    # A name that no column has, whatever the user calls theirs.
    name = "spans_" + "_" * max(len(c) for c in docs.columns)
    held = docs.withColumn(name, ordered)
    whole = F.col(text)

    def step(s: Column, x: Column) -> Column:
        gap = F.substring(whole, s["at"] + 1, x["start"] - s["at"])
        fresh = x["start"] >= s["at"]
        return F.struct(F.greatest(s["at"], x["end"]).alias("at"), F.when(fresh, F.concat(s["out"], gap, F.lit("["), x["kind"], F.lit("]"))).otherwise(s["out"]).alias("out"))

    state = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    made = F.aggregate(name, state, step, lambda s: F.concat(s["out"], F.substring(whole, s["at"] + 1, F.length(whole))))
    return held.withColumn(text, F.when(F.size(name) > 0, made).otherwise(whole)).drop(name)

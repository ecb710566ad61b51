"""Personal data in text: patterns propose spans, checksums confirm them, nearby words move the score.

All of it is built-in functions (regexp, higher-order functions, luhn_check); there is no Python on the executors.

A kind's matches are found left to right. Their places come from the same pattern twice: `split` gives the gaps and
`regexp_extract_all` the matches, whose lengths add up to code point offsets. Each pattern is written so that it takes
time linear in the text (possessive quantifiers; a match can only begin where a run of its characters begins or where
the last match ended) and no stack.

Kinds email, ip, card and phone are the base kinds: a match that passes its check is a span, whatever its score. Kinds
iban (mod 97), ssn and secret (long runs of letters and digits that are not monotonous) are added; they need a score of
ACCEPT, which the last two only reach where a word that tells of them stands before.

Defined cases: a null text is an empty one; no spans give an empty list; repeated rows are answered each; matches of
different kinds may overlap and all count; an empty table gives no rows. Equal column names are replaced.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import without

#: Code points before a match in which context words count, and what one adds to the score.
REACH, BONUS = 40, 0.3
ACCEPT = 0.7


def _every(c: Column, test: Callable[[Column], Column]) -> Column:
    return F.forall(c, test)


def _ip_ok(m: Column) -> Column:
    """Every part at most 255; zeros in front do not count."""
    part = lambda p: F.regexp_replace(p, "^0+", "")
    return _every(F.split(m, r"\."), lambda p: (F.length(part(p)) <= 3) & (F.coalesce(F.substring(part(p), 1, 3).try_cast("int"), F.lit(0)) <= 255))


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _card_ok(m: Column) -> Column:
    d = _digits(m)
    return F.length(d).between(16, 19) & F.call_function("luhn_check", d)


def _phone_ok(m: Column) -> Column:
    return F.length(_digits(m)).between(8, 15)


def _iban_ok(m: Column) -> Column:
    """ISO 7064 mod 97: the first four characters move to the end, letters count 10 to 35, the remainder must be 1."""
    s = F.regexp_replace(m, " ", "")
    turned = F.split(F.concat(F.substring(s, 5, 40), F.substring(s, 1, 4)), "(?!^)(?=.)")
    code = lambda c: F.when(c.between("0", "9"), F.ascii(c) - 48).otherwise(F.ascii(c) - 55)
    rest = F.aggregate(turned, F.lit(0), lambda a, c: F.pmod(a * F.when(code(c) > 9, 100).otherwise(10) + code(c), F.lit(97)))
    return F.length(s).between(15, 34) & (rest == 1)


def _secret_ok(m: Column) -> Column:
    """Letters and digits, eight different ones at least."""
    return m.rlike("[0-9]") & m.rlike("[A-Za-z]") & (F.size(F.array_distinct(F.split(m, ""))) >= 8)


def _always(m: Column) -> Column:
    return F.lit(True)


@dataclass(frozen=True)
class Kind:
    """guard: a cheap test that every text with a match passes. base: whether the score decides nothing."""

    name: str
    pattern: str
    check: Callable[[Column], Column]
    guard: Callable[[Column], Column]
    score: float
    context: str
    base: bool = True


_LOCAL = r"[A-Za-z0-9._%+-]"
KINDS = (
    Kind("email", rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", _always, lambda t: t.contains("@"), 0.9, "mail|contact|write"),
    Kind("ip", r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", _ip_ok, lambda t: t.rlike(r"[0-9]\.[0-9]"), 0.7, r"\bip\b|host|server|address"),
    Kind("card", r"[0-9](?:[ -]?[0-9])++", _card_ok, lambda t: t.rlike("[0-9][ -]?[0-9]"), 0.8, "card|visa|pay|credit"),
    Kind("phone", r"\+[0-9][ ().0-9-]+[0-9]", _phone_ok, lambda t: t.contains("+"), 0.6, "phone|tel|call|mobile"),
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}(?![A-Za-z0-9])", _iban_ok, lambda t: t.rlike("[A-Z]{2}[0-9]{2} ?[A-Z0-9]"), 0.8, "iban|account|bank", False),
    Kind("ssn", r"(?<![0-9-])(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}(?![0-9-])", _always, lambda t: t.rlike("[0-9]{3}-[0-9]{2}-[0-9]{4}"), 0.5, "ssn|social|security", False),
    Kind("secret", r"(?<![A-Za-z0-9_])[A-Za-z0-9_]{24,128}+(?![A-Za-z0-9_])", _secret_ok, lambda t: t.rlike("[0-9][A-Za-z_]|[A-Za-z_][0-9]") & t.rlike("(?i)token|secret|passw|api[_ -]?key|bearer|credential"), 0.5, "token|secret|passw|api[_ -]?key|bearer|credential", False),
)

SPAN = "struct<kind:string,start:int,end:int,score:double>"


def _matches(text: Column, kind: Kind) -> tuple[Column, Column]:
    """The gaps before, between and after the matches, and the matches."""
    return F.split(text, kind.pattern, -1), F.regexp_extract_all(text, F.lit(kind.pattern), 0)


def spans_of(text: Column, kind: Kind) -> Column:
    """The confirmed spans of a kind by start; offsets are code points, ends exclusive."""
    gaps, found = _matches(text, kind)
    start = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{SPAN}>").alias("spans"))

    def step(a: Column, x: Column) -> Column:
        at = a["at"] + F.length(x["gap"])
        end = at + F.length(x["m"])
        near = F.lower(F.substring(x["gap"], -REACH, REACH)).rlike(kind.context)
        score = F.lit(kind.score) + F.when(near, BONUS).otherwise(0.0)
        good = x["m"].isNotNull() & kind.check(F.coalesce(x["m"], F.lit("0"))) & (F.lit(True) if kind.base else score >= ACCEPT)
        span = F.array(F.struct(F.lit(kind.name).alias("kind"), at.alias("start"), end.alias("end"), F.least(score, F.lit(1.0)).alias("score")).cast(SPAN))
        return F.struct(F.coalesce(end, at).alias("at"), F.when(good, F.concat(a["spans"], span)).otherwise(a["spans"]).alias("spans"))

    pairs = F.arrays_zip(gaps.alias("gap"), found.alias("m"))
    none = F.array().cast(f"array<{SPAN}>")
    return F.when(kind.guard(text), F.aggregate(pairs, start, step)["spans"]).otherwise(none)


def find(docs: DataFrame, kinds: tuple[Kind, ...] = KINDS) -> DataFrame:
    """docs with pii: the spans of all kinds, by kind as listed, then start."""
    base = without(docs, "pii")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return base.select("*", F.concat(*[spans_of(text, k) for k in kinds]).alias("pii"))


def digest(found: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, the sha-256 of their spans, and all spans as text."""
    names = [k.name for k in KINDS if k.base]
    shown = lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))
    base = F.filter("pii", lambda x: x["kind"].isin(*names))
    of = lambda n: F.size(F.filter("pii", lambda x: x["kind"] == n)).cast("long").alias(f"n_{n}")
    counts = [of(n) for n in names]
    return found.select("doc_id", *counts, F.sha2(F.concat_ws(",", F.transform(base, shown)), 256).alias("base_sha256"), F.concat_ws(",", F.transform("pii", shown)).alias("spans"))


def _masked(text: Column, kind: Kind) -> Column:
    """text with the kind's confirmed matches replaced by a mark."""
    gaps, found = _matches(text, kind)

    def piece(x: Column) -> Column:
        near = F.lower(F.substring(x["gap"], -REACH, REACH)).rlike(kind.context)
        score = F.lit(kind.score) + F.when(near, BONUS).otherwise(0.0)
        good = kind.check(x["m"]) & (F.lit(True) if kind.base else score >= ACCEPT)
        return F.when(x["m"].isNull(), x["gap"]).otherwise(F.concat(x["gap"], F.when(good, f"[{kind.name.upper()}]").otherwise(x["m"])))

    return F.when(kind.guard(text), F.array_join(F.transform(F.arrays_zip(gaps.alias("gap"), found.alias("m")), piece), "")).otherwise(text)


def redact(docs: DataFrame, kinds: tuple[Kind, ...] = KINDS) -> DataFrame:
    """docs with every confirmed span of text masked, kind after kind; n_chars, where there is one, follows the new text. A null text stays null."""
    out = docs
    for k in kinds:
        out = out.withColumn("text", _masked(F.col("text"), k))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(docs.schema["n_chars"].dataType)))
    return out.select(*[f"`{c}`" for c in docs.columns])

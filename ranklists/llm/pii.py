"""Operator 7: personal data. Patterns propose spans, checksums confirm them, context words
move the score. DataFrame functions only.

Defined results: a null text is the empty text and has no spans; every row gives one row,
repeated rows included; a very long text or one with very many matches takes time near linear
in both; extra columns are ignored unless ``carry`` names them; an empty table gives an empty
result."""
from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common, spans

BASE = ["email", "ip", "card", "phone"]
ADDED = ["iban", "ssn"]
# The contract's patterns. A match can begin only where a run of its first class
# begins or where the last match ended, so the look-behind keeps long runs linear; nothing
# follows the last groups, so they can be possessive (no recursion over long runs).
PATTERNS = {
    "email": (r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)++", "@"),
    "ip": (r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", "."),
    "card": (r"[0-9](?:[\x20-]?[0-9])++", None),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", "+"),
    "iban": (r"\b[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30}\b", None),
    "ssn": (r"\b[0-9]{3}-[0-9]{2}-[0-9]{4}\b", "-"),
}
#: Context words that raise a span's score when they stand within WINDOW characters before it.
CONTEXT = {
    "email": "mail|contact|write", "ip": "ip|host|server|addr", "card": "card|visa|master|amex|pay|credit",
    "phone": "phone|tel|call|mobile|fax", "iban": "iban|bank|account|transfer", "ssn": "ssn|social|security",
}
WINDOW = 40
START = {"email": 0.9, "ip": 0.6, "card": 0.5, "phone": 0.5, "iban": 0.5, "ssn": 0.3}
CONFIRMED = {"card": 0.4, "iban": 0.4}
NEAR = 0.2
SCORED = "array<struct<kind:string,m:string,s:int,e:int,score:double>>"
#: Added spans need this score; base spans stay whatever their score.
THRESHOLD = 0.5


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """True where the Luhn sum of a digit string is a multiple of ten."""
    back = F.reverse(digits)

    def add(acc: Column, i: Column) -> Column:
        d = F.substring(back, i + 1, 1).cast("int")
        twice = F.when(d > 4, d * 2 - 9).otherwise(d * 2)
        return acc + F.when(i % 2 == 1, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), add, lambda acc: acc % 10 == 0)


def mod97(m: Column) -> Column:
    """True where an account number, its first four characters moved to the end and letters
    read as 10 to 35, leaves 1 modulo 97."""
    bare = F.regexp_replace(m, " ", "")
    turned = F.concat(F.substring(bare, F.lit(5), F.length(bare)), F.substring(bare, 1, 4))

    def add(acc: Column, c: Column) -> Column:
        code = F.ascii(c)
        return F.when(code >= 65, (acc * 100 + code - 55) % 97).otherwise((acc * 10 + code - 48) % 97)

    return F.aggregate(F.filter(F.split(turned, ""), lambda c: c != ""), F.lit(0), add, lambda acc: acc == 1)


def _octets(m: Column) -> Column:
    def small(p: Column) -> Column:
        bare = F.regexp_replace(p, "^0+", "")
        return (F.length(bare) <= 3) & (F.coalesce(F.substring(bare, 1, 3).try_cast("int"), F.lit(0)) <= 255)

    return F.forall(F.split(m, r"\."), small)


TESTS = {
    "ip": _octets,
    "card": lambda m: F.length(_digits(m)).between(16, 19) & luhn(_digits(m)),
    "phone": lambda m: F.length(_digits(m)).between(8, 15),
    "iban": mod97,
}


def _scored(kind: str) -> Column:
    """The kind's spans with their scores: the kind's start, more if a checksum confirmed it,
    more again where a context word stands in the window before it."""
    base = START[kind] + CONFIRMED.get(kind, 0.0)
    own = F.col(f"_spans_{kind}")

    def scored(parts: Column) -> Column:
        def score(x: Column) -> Column:
            near = F.lower(spans.cut(parts, F.greatest(x["s"] - WINDOW, F.lit(0)), x["s"])).rlike(CONTEXT[kind])
            return F.struct(x["kind"].alias("kind"), x["m"].alias("m"), x["s"].alias("s"), x["e"].alias("e"), F.when(near, F.lit(min(1.0, base + NEAR))).otherwise(F.lit(base)).alias("score"))

        return F.transform(own, score)

    return F.when(F.size(own) > 0, spans.let(spans.chunked(F.col("_text")), scored)).otherwise(F.array().cast(SCORED))


def scan(df: DataFrame, text: str = "text", carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row per row: the carried columns, the text (null: empty) and for each kind an
    array of spans with kind, matched text, start, end and score."""
    rows = df.select(*carry, F.coalesce(F.col(text), F.lit("")).alias("_text"))
    rows = spans.keep(spans.add_spans(rows, "_text", PATTERNS), TESTS)
    rows = rows.withColumns({f"_spans_{k}": _scored(k) for k in PATTERNS})
    return rows.withColumns({f"_spans_{k}": F.filter(F.col(f"_spans_{k}"), lambda x: x["score"] >= THRESHOLD) for k in ADDED})


def op7_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = scan(common.documents(spark, sf_dir))
    base = F.concat(*[F.col(f"_spans_{k}") for k in BASE])
    everything = F.concat(*[F.col(f"_spans_{k}") for k in BASE + ADDED])
    scores = F.array_join(F.transform(everything, lambda x: F.format_string("%.1f", x["score"])), ",")
    return rows.select(
        "doc_id", *[F.size(f"_spans_{k}").cast("long").alias(f"n_{k}") for k in BASE],
        F.sha2(spans.joined(base), 256).alias("base_sha256"), spans.joined(everything).alias("spans"),
        *[F.size(f"_spans_{k}").cast("long").alias(f"n_{k}") for k in ADDED], scores.alias("scores"))

"""Regular-expression spans in code points, with built-in functions only.

Spark's regex functions return matched strings, not places. Splitting by the same pattern
gives the gaps between the matches; running sums of gap and match lengths are the places.

A text may hold very many matches. Running values over an array are taken in blocks of about
the square root of its length, each extended element by element, and pieces of a text are cut
from CHUNK-long parts of it, so no step walks the whole text or the whole array for each match."""
from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPAN = "array<struct<kind:string,m:string,s:int,e:int>>"
CHUNK = 256


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value), the value computed once: an expression inside a lambda is computed for each
    element otherwise."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _scanned(xs: Column, start: Column, step: Callable[[Column, Column], Column]) -> Column:
    """start, step(start, x0), ... : the value before each element."""
    zero = F.struct(start.alias("at"), F.array().cast("array<int>").alias("out"))
    return F.aggregate(xs, zero, lambda acc, x: F.struct(step(acc["at"], x).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out")), lambda acc: acc["out"])


def running(xs: Column, step: Callable[[Column, Column], Column]) -> Column:
    """The value of an associative ``step`` (neutral at 0) over all elements before each one,
    for an array of whole numbers."""

    def blocked(own: Column) -> Column:
        width = F.greatest(F.ceil(F.sqrt(F.size(own))).cast("int"), F.lit(1))
        places = F.when(F.size(own) > 0, F.sequence(F.lit(0), F.floor((F.size(own) - 1) / width).cast("int"))).otherwise(F.array().cast("array<int>"))
        return F.transform(places, lambda b: F.slice(own, b * width + 1, width))

    def joined_up(blocks: Column) -> Column:
        tops = _scanned(F.transform(blocks, lambda own: F.aggregate(own, F.lit(0), step)), F.lit(0), step)
        return F.flatten(F.zip_with(blocks, tops, lambda own, top: _scanned(own, top, step)))

    return let(xs, lambda own: let(blocked(own), joined_up))


def add(a: Column, b: Column) -> Column:
    return a + b


def most(a: Column, b: Column) -> Column:
    return F.greatest(a, b)


def chunked(text: Column) -> Column:
    """The text in parts of CHUNK code points."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{CHUNK}}}"), F.lit(0))


def cut(parts: Column, start: Column, stop: Column) -> Column:
    """Code points [start, stop) of a text given in chunks."""
    first = F.floor(start / CHUNK).cast("int")
    last = F.floor((stop - 1) / CHUNK).cast("int")
    own = F.array_join(F.slice(parts, first + 1, F.greatest(last - first + 1, F.lit(0))), "")
    return F.when(stop > start, F.substring(own, start - first * CHUNK + 1, stop - start)).otherwise(F.lit(""))


def add_spans(df: DataFrame, text: str, patterns: dict[str, tuple[str, str | None]]) -> DataFrame:
    """Adds a column ``_spans_<kind>`` (SPAN) for each kind: all leftmost non-overlapping
    matches. patterns: kind -> (pattern, a string that any match must contain, or None)."""
    none = F.array().cast("array<string>")
    found, gaps, before, spans = {}, {}, {}, {}
    for kind, (pattern, must) in patterns.items():
        t = F.col(text)
        has = F.lit(True) if must is None else t.contains(must)
        found[f"_m_{kind}"] = F.when(has, F.regexp_extract_all(t, F.lit(pattern), F.lit(0))).otherwise(none)
        some = F.size(f"_m_{kind}") > 0
        gaps[f"_g_{kind}"] = F.when(some, F.split(t, pattern, -1)).otherwise(none)
        # What lies before each match, but for its own gap: earlier gaps and matches.
        pairs = F.zip_with(F.col(f"_m_{kind}"), F.slice(F.col(f"_g_{kind}"), F.lit(1), F.size(f"_m_{kind}")), lambda m, g: F.length(m) + F.length(g))
        before[f"_b_{kind}"] = F.when(some, pairs).otherwise(F.array().cast("array<int>"))

        def placed(own: str, kind: str = kind) -> Column:
            ends = F.zip_with(running(F.col(own), add), F.col(own), add)
            return F.zip_with(F.col(f"_m_{kind}"), ends, lambda m, e: F.struct(F.lit(kind).alias("kind"), m.alias("m"), (e - F.length(m)).alias("s"), e.alias("e")))

        spans[f"_spans_{kind}"] = F.when(some, placed(f"_b_{kind}")).otherwise(F.array().cast(SPAN))
    return df.withColumns(found).withColumns(gaps).withColumns(before).withColumns(spans).drop(*found, *gaps, *before)


def keep(df: DataFrame, tests: dict[str, Callable[[Column], Column]]) -> DataFrame:
    """Drops the spans of a kind that fail its test (a function of the matched string)."""

    def passing(test: Callable[[Column], Column]) -> Callable[[Column], Column]:
        return lambda x: test(x["m"])

    return df.withColumns({f"_spans_{k}": F.filter(F.col(f"_spans_{k}"), passing(t)) for k, t in tests.items()})


def joined(spans: Column) -> Column:
    """kind:start:end, comma-joined in the array's order."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def by_start(kinds: list[str]) -> Column:
    """All spans of the kinds by start, then by the kind's place in the list."""

    def keyed(i: int) -> Callable[[Column], Column]:
        return lambda x: F.struct(x["s"].alias("s"), F.lit(i).alias("i"), x["e"].alias("e"), x["kind"].alias("kind"))

    return F.array_sort(F.concat(*[F.transform(F.col(f"_spans_{k}"), keyed(i)) for i, k in enumerate(kinds)]))


def redact(text: Column, spans: Column) -> Column:
    """The text with each span (sorted by start; overlapping ones melt together) replaced by
    its kind in brackets."""
    reach = running(F.transform(spans, lambda x: x["e"]), most)  # where the spans before end
    end = F.aggregate(spans, F.lit(0), lambda acc, x: F.greatest(acc, x["e"]))

    def replaced(parts: Column) -> Column:
        pieces = F.zip_with(spans, reach, lambda x, r: F.when(x["s"] >= r, F.concat(cut(parts, r, x["s"]), F.lit("["), x["kind"], F.lit("]"))).otherwise(F.lit("")))
        return F.concat(F.array_join(pieces, ""), cut(parts, end, F.length(text)))

    return F.when(F.size(spans) > 0, let(chunked(text), replaced)).otherwise(text)

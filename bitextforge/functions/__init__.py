"""Column functions: tokenising, normalising, protecting URLs, hashing into buckets, fixed-point rounding."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

SENTENCE_END = r"[.!?]+\s+"
NOT_WORD = r"[^\p{L}\p{N}]+"
#: Signs unified by punctuation normalisation, and what they become.
PUNCTUATION = ("“”„‟«»‘’‚‛–—−  …", "\"\"\"\"\"\"''''---  .")
URL = r"(?:https?://|www\.)[^\s<>\"]+"
URL_MARK = "urlplaceholder"


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def scaled(c: Column | str, factor: float = 1e6) -> Column:
    """A double as a whole number of 1/factor, halves up; the same in every engine."""
    return F.floor(col(c) * factor + 0.5).cast("long")


def bucket(c: Column | str, n: int = 100) -> Column:
    """A bucket below n from the md5 of a value's text; the same in every engine."""
    return (F.conv(F.substring(F.md5(col(c).cast("string")), 1, 8), 16, 10).cast("long") % n).cast("long")


def normalise_punct(c: Column | str) -> Column:
    """Quotes, dashes and blanks unified, runs of blanks joined."""
    return F.trim(F.regexp_replace(F.translate(col(c), *PUNCTUATION), r"[ \t]+", " "))


def tokenise(c: Column | str, mode: str = "simple") -> Column:
    """Tokens of a text: `simple` (lower-cased letters and digits), `punct` (punctuation kept, cased) or `whitespace`. Null stays null."""
    c = col(c)
    if mode == "simple":
        return F.filter(F.split(F.lower(c), NOT_WORD), lambda t: t != "")
    if mode == "punct":
        return F.regexp_extract_all(c, F.lit(r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]"), F.lit(0))
    if mode == "whitespace":
        return F.filter(F.split(c, r"\s+"), lambda t: t != "")
    raise ValueError(f"no tokeniser {mode!r}")


def log2_near(c: Column) -> Column:
    """The double nearest to the binary logarithm in nearly all cases; log2 is a quotient of two rounded numbers and off by an ulp in a third of them."""
    y = F.log2(c)
    return y - (F.pow(F.lit(2.0), y) / c - 1) / F.lit(math.log(2))


def units(c: Column) -> tuple[Column, Column]:
    """A double as two whole numbers, of 2^-20 and of 2^-52, whose sums are the same in every order."""
    high = F.rint(c * 2.0**20)
    return high.cast("long"), F.rint((c * 2.0**20 - high) * 2.0**32).cast("long")


def of_units(high: Column, low: Column) -> Column:
    """The double of (sums of) units, rounded once."""
    return (high + low / F.lit(2.0**32)) / F.lit(2.0**20)


def mask_urls(c: Column | str) -> Column:
    return F.regexp_replace(col(c), URL, URL_MARK)


def urls(c: Column | str) -> Column:
    return F.regexp_extract_all(col(c), F.lit(URL), F.lit(0))


def unmask_urls(c: Column | str, found: Column | str) -> Column:
    """Marks replaced by the URLs in order; marks beyond them stay."""
    parts = F.split(col(c), URL_MARK)
    return F.array_join(F.zip_with(parts, F.slice(col(found), 1, F.size(parts) - 1), lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), "")


def html_text(c: Column | str) -> Column:
    """The visible text of a page: scripts, styles and tags go, common entities are decoded."""
    c = F.regexp_replace(col(c), r"(?is)<(script|style|head)\b.*?</\1>", " ")
    c = F.regexp_replace(c, r"(?s)<!--.*?-->", " ")
    c = F.regexp_replace(F.regexp_replace(c, r"(?i)<(?:br|/p|/div|/li|/h[1-6])[^>]*>", "\n"), r"(?s)<[^>]+>", " ")
    for name, sign in (("nbsp", " "), ("lt", "<"), ("gt", ">"), ("quot", '"'), ("#39", "'"), ("amp", "&")):
        c = F.regexp_replace(c, f"&{name};", sign)
    return F.trim(F.regexp_replace(F.regexp_replace(c, r"[ \t]+", " "), r"\s*\n\s*", "\n"))


def length_ratio(a: Column | str, b: Column | str) -> Column:
    return F.try_divide(col(a).cast("double"), col(b).cast("double"))


def grams(tokens: Column | str, n: int) -> Column:
    """All n-grams of a token array, joined by blanks."""
    t = col(tokens)
    return F.when(F.size(t) >= n, F.transform(F.sequence(F.lit(1), F.size(t) - n + 1), lambda i: F.array_join(F.slice(t, i, n), " "))).otherwise(F.array().cast("array<string>"))


#: SQL functions for users of the SQL surface; Catalyst inlines them.
SQL_FUNCTIONS = {
    "perplexity": "CREATE OR REPLACE TEMPORARY FUNCTION perplexity(h DOUBLE) RETURNS DOUBLE RETURN pow(2, h)",
    "pair_score": "CREATE OR REPLACE TEMPORARY FUNCTION pair_score(in_s DOUBLE, out_s DOUBLE, in_t DOUBLE, out_t DOUBLE) RETURNS DOUBLE RETURN abs(in_s - out_s) + abs(in_t - out_t)",
    "len_ratio": "CREATE OR REPLACE TEMPORARY FUNCTION len_ratio(a BIGINT, b BIGINT) RETURNS DOUBLE RETURN try_divide(cast(a as double), cast(b as double))",
}


def register_sql(spark) -> None:
    for text in SQL_FUNCTIONS.values():
        spark.sql(text)

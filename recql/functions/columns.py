"""Column functions: portable key mixing, strings, dates, arrays, JSON."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed value: the multiplier of the portable key mix.
MIX = 2654435761


def radix_mix(key: Column) -> Column:
    """32-bit multiplicative mix of an integer key; the same arithmetic in any SQL engine."""
    low = F.pmod(key.cast("long"), F.lit(1 << 32))
    # Two 16-bit halves keep the product inside 64 bits.
    high_part = F.pmod(F.floor(low / 65536) * (MIX % (1 << 32)), F.lit(1 << 16)) * 65536
    low_part = F.pmod(low, F.lit(1 << 16)) * MIX
    return F.pmod(high_part.cast("long") + low_part.cast("long"), F.lit(1 << 32))


def radix_rank(key: Column, partitions: int) -> Column:
    """Rank of a key among `partitions`: the mix's upper half, modulo."""
    return F.pmod(F.shiftright(radix_mix(key), 16), F.lit(partitions)).cast("int")


def url_host(url: Column) -> Column:
    """Lower-case host of a url; null for a null url, empty where there is none."""
    return F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1))


def html_links(html: Column) -> Column:
    """All double-quoted href values, in order; empty for null."""
    return F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit('href="([^"]*)"'), F.lit(1))


def normalise_text(text: Column) -> Column:
    """Lower case, runs of white space as one space, trimmed."""
    return F.trim(F.regexp_replace(F.lower(text), r"[ \t\n\r]+", " "))


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two arrays; null if one is zero, null or shorter."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    norm = F.sqrt(dot(a, a) * dot(b, b))
    return F.when(norm > 0, dot(a, b) / norm)


def json_field(doc: Column, path: str) -> Column:
    return F.get_json_object(doc, f"$.{path}")


def month_of(ts: Column) -> Column:
    return F.date_trunc("month", ts)


def days_between(later: Column, earlier: Column) -> Column:
    return F.datediff(later, earlier)

"""Keywords and their hashes, as Column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"


def keywords(text: Column, first: int | None = None, stop: list[str] | None = None) -> Column:
    """Distinct upper-case keywords in order of first occurrence; `first` limits the occurrences looked at."""
    found = F.regexp_extract_all(F.upper(F.replace(text, F.lit("ß"), F.lit("ss"))), F.lit(WORD), F.lit(0))
    found = F.slice(found, 1, first) if first else found
    found = F.array_distinct(found)
    return F.filter(found, lambda k: ~k.isin([s.upper() for s in stop])) if stop else found


def field_keywords(columns: list[Column], split: bool = True) -> Column:
    """Keywords of several fields; split=False keeps a field of several words as one keyword."""
    if split:
        return keywords(F.concat_ws(" ", *columns))
    return F.array_distinct(F.filter(F.array(*[F.upper(F.trim(c.cast("string"))) for c in columns]), lambda k: k.isNotNull() & (k != "")))


def keyword_hash(keyword: Column, bits: int = 31) -> Column:
    """SHA-1 of the keyword cut to 31 or 60 bits, as bigint."""
    digits, mask = (8, 2**31 - 1) if bits == 31 else (15, 2**60 - 1)
    return F.conv(F.substring(F.sha1(F.encode(keyword, "UTF-8")), 1, digits), 16, 10).cast("bigint").bitwiseAND(F.lit(mask))


def seeded(*parts: Column | str | int, digits: int = 15) -> Column:
    """A reproducible pseudo-random bigint of the parts; the same in every engine that has SHA-1."""
    text = F.concat_ws("/", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.sha1(text), 1, digits), 16, 10).cast("bigint")

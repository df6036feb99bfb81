"""Column builders that prepare attributes: normalising, suffixes, persons, dates, tokens."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed value: characters that normalising strips.
SPECIALS = "'\"#!()[]{}"


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def normalize(x: Column | str, lower: bool = True, strip: str = SPECIALS) -> Column:
    """A new column; the raw one stays for features that need its case."""
    x = F.translate(_c(x), strip, "") if strip else _c(x)
    return F.lower(x) if lower else x


def award_suffix(x: Column | str) -> Column:
    """The part after the first blank; null where there is none."""
    got = F.regexp_extract(_c(x), r"^\S*\s+(.+)$", 1)
    return F.when(got != "", got)


def word_tokens(x: Column | str) -> Column:
    """Distinct runs of letters and digits, in order of appearance; null stays null."""
    return F.array_distinct(F.array_remove(F.split(F.regexp_replace(_c(x), r"[^\p{L}\p{N}]+", " "), " "), ""))


def qgram_tokens(x: Column | str, q: int = 3, pad: bool = True) -> Column:
    """Distinct q-grams, padded with # and $ if asked. Texts shorter than q give none unless padded; null stays null."""
    s = F.concat(F.lit("#" * (q - 1)), _c(x), F.lit("$" * (q - 1))) if pad else _c(x)
    n = F.length(s) - q + 1
    grams = F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: F.substr(s, i, F.lit(q)))
    return F.when(n >= 1, F.array_distinct(grams)).when(s.isNotNull(), F.array().cast("array<string>"))


def delim_tokens(x: Column | str, sep: str = "|") -> Column:
    """Distinct trimmed parts of a delimited string, empty ones dropped."""
    return F.array_distinct(F.filter(F.transform(F.split(_c(x), f"[{sep}]"), lambda p: F.trim(p)), lambda p: p != ""))


def person_key(x: Column | str) -> Column:
    """surname and first initial of one name, written either way round.

    With a comma the surname comes first; without one it comes last, unless what follows the first word is
    initials only. Dots are ignored.
    """
    s = F.upper(F.trim(F.regexp_replace(_c(x), r"[.|]", " ")))
    comma = s.contains(",")
    surname = F.when(comma, F.trim(F.split_part(s, F.lit(","), F.lit(1)))).otherwise(F.regexp_extract(s, r"(\S+)$", 1))
    given = F.when(comma, F.trim(F.split_part(s, F.lit(","), F.lit(2)))).otherwise(F.regexp_extract(s, r"^(\S+)\s", 1))
    return F.concat_ws(" ", surname, F.substring(given, 1, 1))


def person_keys(x: Column | str) -> Column:
    return F.array_distinct(F.transform(_c(x), person_key))


def parse_date(x: Column | str, formats: tuple[str, ...] = ("yyyy-MM-dd", "M/d/yy", "M/d/yyyy", "yyyyMMdd")) -> Column:
    """First format that fits; null where none does. Two-digit years from 69 on are of the last century."""
    got = F.coalesce(*[F.try_to_timestamp(_c(x), F.lit(f)).cast("date") for f in formats])
    return F.when(_c(x).rlike(r"/\d\d$") & (F.year(got) > 2068), F.add_months(got, -1200)).otherwise(got)

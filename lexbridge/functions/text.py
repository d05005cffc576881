"""Column functions over text; all are built-in expressions, so they stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = r"\p{L}+"
# Letter tables of the pseudo-languages and of the Cyrillic spelling.
COGNATE = ("aeioudktg", "eiouatgdk")
FAR = ("aeioudgklmnprst", "eiouatkgrnmbslp")
LATIN, CYRILLIC = "abcdefghijklmnopqrstuvwxyz", "абцдефгхийклмнопярстувшыжз"


def tokens(text: Column, pattern: str = WORD) -> Column:
    """Lower-cased runs of letters."""
    return F.regexp_extract_all(F.lower(text), F.lit(pattern), F.lit(0))


def hash_number(text: Column) -> Column:
    """The first 32 bits of md5 as a number; the same in any SQL engine with md5."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def hash_digit(*parts: Column | str) -> Column:
    """The first hexadecimal digit of md5 of the joined parts."""
    cols = [F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts]
    return F.substring(F.md5(F.concat(*cols)), 1, 1)


def romanize(word: Column) -> Column:
    return F.translate(word, CYRILLIC, LATIN)


def edit_norm(a: Column, b: Column) -> Column:
    """Edit distance over the mean of the two lengths."""
    return F.levenshtein(a, b) / ((F.length(a) + F.length(b)) / 2.0)


def is_capital(word: Column) -> Column:
    first = F.substring(word, 1, 1)
    return (first == F.upper(first)) & (first != F.lower(first))

"""Wildcards: Boolean tests of one token, as column expressions and for Python."""

from __future__ import annotations

import unicodedata

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Name and pattern of each default wildcard.
DEFAULT = {
    "Cap": r"^\p{Lu}",
    "AllCap": r"^\p{Lu}+$",
    "Uncap": r"^\p{Ll}",
    "Alpha": r"^\p{L}+$",
    "ANum": r"^[\p{L}\p{N}]+$",
    "Punc": r"^[^\s\p{L}\p{N}]+$",
    "Num": r"^\p{N}+([.,]\p{N}+)*$",
    "Schar": r"^\p{L}$",
    "Any": r"^",
}


def test(name: str, tok: Column) -> Column:
    return F.lit(True) if name == "Any" else tok.rlike(DEFAULT[name])


def profile(tokens: DataFrame) -> DataFrame:
    """(wildcard, n): tokens that each wildcard tests true, in one pass."""
    sums = tokens.agg(*[F.sum(test(w, F.col("tok")).cast("long")).alias(w) for w in DEFAULT])
    return sums.select(F.inline(F.array(*[F.struct(F.lit(w).alias("wildcard"), F.coalesce(F.col(w), F.lit(0)).alias("n")) for w in DEFAULT])))


def holds(tok: str) -> list[str]:
    """The default wildcards of a token."""
    kinds = [unicodedata.category(c) for c in tok]
    letter, digit = [k[0] == "L" for k in kinds], [k[0] == "N" for k in kinds]
    out = ["Any"]
    if kinds[0] == "Lu":
        out.append("Cap")
    if all(k == "Lu" for k in kinds):
        out.append("AllCap")
    if kinds[0] == "Ll":
        out.append("Uncap")
    if all(letter):
        out.append("Alpha")
        if len(tok) == 1:
            out.append("Schar")
    if all(a or b for a, b in zip(letter, digit, strict=True)):
        out.append("ANum")
    if digit[0] and digit[-1] and all(d or c in ".," for c, d in zip(tok, digit, strict=True)) and not any(x in ".," and y in ".," for x, y in zip(tok, tok[1:], strict=False)):
        out.append("Num")
    if not any(letter) and not any(digit):
        out.append("Punc")
    return out

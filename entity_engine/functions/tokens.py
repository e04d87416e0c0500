"""Tokens of a text and the two normal forms."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Letters, numbers with separators, single other characters.
PATTERN = r"\p{L}+|\p{N}+(?:[.,]\p{N}+)*|[^\s\p{L}\p{N}]"
ALNUM_PATTERN = r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]"
NUMERIC = r"^\p{N}+([.,]\p{N}+)*$"
NUMBER = "*num*"


def tokens_of(text: Column, split_alnum: bool = True) -> Column:
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(PATTERN if split_alnum else ALNUM_PATTERN), F.lit(0))


def normalize(tok: Column) -> Column:
    return F.lower(tok)


def fold_numeric(tok: Column, symbol: str = NUMBER) -> Column:
    """Lower case, with every numeric expression as one symbol.

    The pattern is only tried where the first byte can begin a number: that of a digit, or of a character beyond ASCII.
    """
    numeric = ((tok < F.lit(":")) | (tok >= F.lit("\x7f"))) & tok.rlike(NUMERIC)
    return F.when(numeric, F.lit(symbol)).otherwise(F.lower(tok))


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def begins(toks: pd.Series, text: pd.Series) -> pd.Series:
    """Where each token begins in the text, from 0: each is looked for behind the one before, so a text is read once."""

    def places(own, whole):
        out, at = [], 0
        for t in own:
            at = whole.index(t, at)
            out.append(at)
            at += len(t)
        return out

    return pd.Series([places(a, b) for a, b in zip(toks, text, strict=True)], dtype=object)


def tokenize(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_offsets: bool = False, **options) -> DataFrame:
    """(doc_id, toks): one row for each document, so nothing is shuffled; with ``keep_offsets`` also ``begs``, where tokens begin."""
    out = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("toks", tokens_of(F.col("text"), **options))
    return out.select("doc_id", "toks", begins("toks", "text").alias("begs")) if keep_offsets else out.select("doc_id", "toks")


def exploded(tokenized: DataFrame) -> DataFrame:
    """(doc_id, pos, tok, norm)."""
    return tokenized.select("doc_id", F.posexplode("toks").alias("pos", "tok")).withColumn("norm", normalize(F.col("tok")))

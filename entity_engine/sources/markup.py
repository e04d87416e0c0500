"""Texts with tags around instances: written from spans, and read back to tokens and spans."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.tokens import tokens_of

TAGGED = r"(?s)<([A-Z][A-Z0-9_]*)>(.*?)</\1>"


def render(tokenized: DataFrame, spans: DataFrame) -> DataFrame:
    """(doc_id, markup): tokens with blanks between; spans of a document must not overlap.  A bare ``<`` in a text stays a token of its own."""
    own = spans.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("start", F.concat(F.lit("<"), "field", F.lit(">"))))).alias("opens"), F.map_from_entries(F.collect_list(F.struct(F.col("start") + F.col("len") - 1, F.concat(F.lit("</"), "field", F.lit(">"))))).alias("closes"))
    words = F.transform("toks", lambda t, i: F.concat(F.coalesce(F.try_element_at("opens", i), F.lit("")), t, F.coalesce(F.try_element_at("closes", i), F.lit(""))))
    return tokenized.join(own, "doc_id", "left").select("doc_id", F.array_join(words, " ").alias("markup"))


def read_markup(df: DataFrame, id_col: str = "doc_id", text_col: str = "markup") -> tuple[DataFrame, DataFrame]:
    """(documents: doc_id, text; spans: doc_id, field, start, len) of texts with tags.  Tags aren't nested; null texts have no spans."""
    text = F.col(text_col)
    docs = df.select(F.col(id_col).alias("doc_id"), F.regexp_replace(text, r"</?[A-Z][A-Z0-9_]*>", "").alias("text"))
    parts = df.select(F.col(id_col).alias("doc_id"), F.regexp_extract_all(text, F.lit(TAGGED), F.lit(1)).alias("f"), F.regexp_extract_all(text, F.lit(TAGGED), F.lit(2)).alias("inner"), F.split(F.regexp_replace(text, TAGGED, "\u0000"), "\u0000").alias("outer"))
    sizes = parts.select("doc_id", "f", F.transform("inner", lambda x: F.size(tokens_of(x))).alias("inner"), F.transform("outer", lambda x: F.size(tokens_of(x))).alias("outer"))
    each = sizes.select("doc_id", F.posexplode("f").alias("k", "field"), "inner", "outer")
    plus = lambda a, x: a + x
    start = F.aggregate(F.slice("outer", 1, F.col("k") + 1), F.lit(0), plus) + F.aggregate(F.slice("inner", 1, F.col("k")), F.lit(0), plus)
    return docs, each.select("doc_id", "field", start.alias("start"), F.get("inner", F.col("k")).alias("len"))

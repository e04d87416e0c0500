"""Spans from detected boundaries as joins: lengths turn the search for an end into an equi-join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _pairs(starts: DataFrame, ends: DataFrame, lengths: DataFrame) -> DataFrame:
    a = starts.select("doc_id", "field", F.col("gap").alias("start"), F.col("strength").alias("c_init"))
    b = ends.select("doc_id", "field", "gap", F.col("strength").alias("c_term"))
    gate = F.broadcast(lengths.filter("prob > 0").select("field", "len", F.col("prob").alias("c_len")))
    found = a.join(gate, "field").withColumn("gap", F.col("start") + F.col("len")).join(b, ["doc_id", "field", "gap"])
    return found.select("doc_id", "field", "start", "len", "c_init", "c_term", "c_len", (F.col("c_init") * F.col("c_term") * F.col("c_len")).alias("conf"))


def pair_boundaries(starts: DataFrame, ends: DataFrame, lengths: DataFrame, starts_star: DataFrame | None = None, ends_star: DataFrame | None = None) -> DataFrame:
    """Spans of every start and end whose distance is a known length, with the product of the three confidences.

    Boundaries are (doc_id, field, gap, strength).  With starred boundaries a plain start
    meets a starred end and a starred start a plain end; of equal spans the stronger stays.
    """
    if starts_star is None or ends_star is None:
        return _pairs(starts, ends, lengths)
    both = _pairs(starts, ends_star, lengths).unionByName(_pairs(starts_star, ends, lengths))
    best = both.groupBy("doc_id", "field", "start", "len").agg(F.max(F.struct("conf", "c_init", "c_term", "c_len")).alias("b"))
    return best.select("doc_id", "field", "start", "len", "b.c_init", "b.c_term", "b.c_len", "b.conf")


"""The name-sequence probe: runs of first names or dotted initials, then last names, without learning."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

RUN = "(?:F|IP)*L+"
#: Members of a class that go to the workers; longer lists would have to be joined.
MOST_MEMBERS = 1_000_000


def by_pattern(first: str, last: str) -> Callable[[Column], Column]:
    """The shape of a token array, a letter a token, by expressions over lower-case tokens."""

    def kind(t: Column) -> Column:
        low = F.lower(t)
        return F.when(low.rlike(first), "F").when(low.rlike(last), "L").when(t.rlike(r"^\p{Lu}$"), "I").when(t == ".", "P").otherwise("x")

    return lambda toks: F.array_join(F.transform(toks, kind), "")


def by_members(first: list[str], last: list[str]) -> Callable[[Column], Column]:
    """The same by lists of lower-case tokens, which are sets in the workers."""
    if max(len(first), len(last)) > MOST_MEMBERS:
        raise ValueError(f"a class has more than {MOST_MEMBERS} members")
    of = {w: "L" for w in last} | {w: "F" for w in first} | {".": "P"}

    @F.pandas_udf("string")
    def shape(toks: pd.Series) -> pd.Series:
        return pd.Series(["".join([of.get(t.lower()) or ("I" if len(t) == 1 and t.isupper() else "x") for t in own]) for own in toks], dtype=object)

    return shape


def name_runs(tokenized: DataFrame, shape_of: Callable[[Column], Column], field: str = "PERSON") -> DataFrame:
    """(doc_id, field, start, len): every maximal run of the probe's form."""
    shape = tokenized.select("doc_id", shape_of(F.col("toks")).alias("shape"))
    runs = shape.select("doc_id", F.regexp_extract_all("shape", F.lit(RUN), F.lit(0)).alias("runs"), F.split(F.regexp_replace("shape", RUN, "#"), "#").alias("gaps"))
    each = runs.select("doc_id", F.posexplode("runs").alias("k", "run"), "runs", "gaps")
    # the k-th run begins after the gaps up to it and the runs before it
    chars = lambda parts, n: F.aggregate(F.slice(parts, 1, n), F.lit(0), lambda a, x: a + F.length(x))
    return each.select("doc_id", F.lit(field).alias("field"), (chars("gaps", F.col("k") + 1) + chars("runs", F.col("k"))).alias("start"), F.length("run").alias("len"))


def name_clusters(data: DataFrame, terms: DataFrame, field: str = "PERSON") -> tuple[int, int]:
    """The clusters that hold the most first and the most last words of a field's instances; data is ``annotated``."""
    words = data.select("toks", F.inline("spans")).filter(F.col("field") == field)
    last = words.select(F.lower(F.get("toks", F.col("start") + F.col("len") - 1)).alias("term"), F.lit("L").alias("k"))
    first = words.filter("len = 2").select(F.lower(F.get("toks", F.col("start"))).alias("term"), F.lit("F").alias("k"))
    counts = first.unionByName(last).join(terms, "term").groupBy("k", "cluster").agg(F.count("*").alias("n"))
    best = {r.k: r.cluster for r in counts.groupBy("k").agg(F.max_by("cluster", F.struct("n", -F.col("cluster"))).alias("cluster")).collect()}
    return best.get("F", -1), best.get("L", -1)

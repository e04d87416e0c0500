"""As-of join: each row with the last row of another table at or before its time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: list[str], tie: str, unit: str = "day", prefix: str = "last_") -> DataFrame:
    """Rows of ``left`` with ``value`` (prefixed) of the last row of ``right`` that has the same key and no later time.

    Equal times: the greatest ``tie`` wins.  Rows without a key or time, and those
    with nothing before them, get nulls.  A key's rows are cut by ``unit`` of time, so
    that a hot key is spread over tasks; one row a key and unit carries over what
    earlier units hold.
    """
    columns, found = left.columns, F.struct(F.col(time).alias("k_time"), F.col(tie).alias("k_tie"), *[F.col(v).alias(f"{prefix}{v}") for v in value])
    known = f"`{key}` is not null and `{time}` is not null"
    r = right.filter(known).select(F.col(key).alias("k_key"), F.col(time).alias("k_time"), found.alias("k_found"))
    rows = left.filter(known).select(F.col(key).alias("k_key"), F.col(time).alias("k_time"), F.struct(*[F.col(c) for c in columns]).alias("k_row"))
    both = r.unionByName(rows, allowMissingColumns=True).withColumn("k_unit", F.date_trunc(unit, "k_time"))
    # at one time, rows of the right come first
    upto = Window.partitionBy("k_key", "k_unit").orderBy("k_time", F.col("k_row").isNotNull()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    before = Window.partitionBy("k_key").orderBy("k_unit").rowsBetween(Window.unboundedPreceding, -1)
    carried = both.groupBy("k_key", "k_unit").agg(F.max("k_found").alias("k_unit_last")).select("k_key", "k_unit", F.max("k_unit_last").over(before).alias("k_carried"))
    here = both.select("k_key", "k_unit", "k_row", F.max("k_found").over(upto).alias("k_here")).filter("k_row is not null")
    last = here.join(carried, ["k_key", "k_unit"]).withColumn("k_last", F.coalesce("k_here", "k_carried"))
    out = last.select(*[F.col("k_row").getField(c).alias(c) for c in columns], *[F.col("k_last").getField(f"{prefix}{v}").alias(f"{prefix}{v}") for v in value])
    return out.unionByName(left.filter(f"not ({known})"), allowMissingColumns=True)

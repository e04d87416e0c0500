"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

Every shard owns ``vnodes`` points of the ring, whatever the other shards are; a
point rules the arc that ends at it.  A document falls on the ring at the hash of its id, and its arc's shard
takes it while the shard has room.  What overflows a full shard goes on clockwise
to the next point whose shard has room.  The room of all shards together is never
less than the number of documents, so everything finds a place:

* ``epsilon = 0``: rooms add up to the number of rows exactly, so counts of any
  two shards are at most one apart (law ``rows``);
* ``epsilon > 0``: each shard holds at most ``ceil((1 + epsilon) * n / shards)``
  rows, and fewer rows leave the shard of their arc.

All of it is DataFrame expressions.  The only things that meet in one row are the
counts by arc (``shards * vnodes`` numbers, whatever the input); the documents
are numbered inside fine cells of the ring, whose number follows the input, and
only narrow rows are shuffled.  Equal rows are counted first and numbered after.

Edge cases: very long texts count by their bytes only; a null text has 1 byte and checksum 0; a null doc_id has a place on
the ring as any other value; repeated rows are separate rows with slots of their
own; no documents give no rows; other columns are ignored.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import shared_folder

#: Ring positions are 60-bit, from the first 15 hexadecimal digits of an md5.
RING_BITS = 60
#: Rows that one numbering cell holds, about.
CELL_ROWS = 8192
#: The ring is looked up by this many leading bits.
LOOKUP_BITS = 12


def ring_position(value: Column) -> Column:
    return F.conv(F.substring(F.md5(value.cast("string")), 1, 15), 16, 10).cast("long")


def ring(spark: SparkSession, shards: int, vnodes: int) -> DataFrame:
    """(arc, pos, shard, after): points in ring order and the shards in order of first appearance from each."""
    points = spark.range(shards * vnodes, numPartitions=1).select(
        F.floor(F.col("id") / vnodes).cast("int").alias("shard"), ring_position(F.concat_ws(" ", F.lit("point"), F.floor(F.col("id") / vnodes), F.col("id") % vnodes)).alias("pos")
    )
    whole = points.agg(F.array_sort(F.collect_list(F.struct("pos", "shard"))).alias("p"))
    names = F.transform("p", lambda x: x["shard"])
    turn = lambda i: F.array_distinct(F.concat(F.slice("names", i + 1, shards * vnodes), F.slice("names", 1, i)))
    return (
        whole.select("p", names.alias("names"))
        .select("names", F.posexplode("p").alias("arc", "point"))
        .select(F.col("arc").cast("int"), F.col("point.pos").alias("pos"), F.col("point.shard").alias("shard"), turn(F.col("arc")).alias("after"))
    )


def lookup(points: DataFrame) -> DataFrame:
    """(cell, points): for each leading part of a position, the points that may rule it."""
    shift = RING_BITS - LOOKUP_BITS
    last = points.agg(F.max("pos").alias("last"), F.min_by("arc", "pos").alias("arc0"))
    ruled = points.select("arc", "pos", F.coalesce(F.lag("pos").over(Window.orderBy("pos")) + 1, F.lit(0)).alias("low"))
    wrap = last.select(F.col("arc0").alias("arc"), F.lit((1 << RING_BITS) - 1).cast("long").alias("pos"), (F.col("last") + 1).alias("low")).filter("low <= pos")
    return (
        ruled.unionByName(wrap)
        .select("arc", "pos", F.explode(F.sequence(F.shiftright("low", shift), F.shiftright("pos", shift))).alias("cell"))
        .groupBy("cell")
        .agg(F.array_sort(F.collect_list(F.struct("pos", "arc"))).alias("points"))
    )


def rooms(n: Column, shards: int, epsilon: float) -> Column:
    """Rooms of all shards, by shard."""
    numbers = F.sequence(F.lit(0), F.lit(shards - 1))
    if epsilon == 0:
        return F.transform(numbers, lambda s: F.floor(n / shards) + F.when(s < n % shards, F.lit(1)).otherwise(F.lit(0)).cast("long"))
    return F.transform(numbers, lambda s: F.ceil(n * (1 + epsilon) / shards))


def plan(points: DataFrame, counts: DataFrame, shards: int, epsilon: float) -> DataFrame:
    """(arc, from, to, shard, slot0): which ranks of each arc go to which shard.

    One pass clockwise over the arcs, as a fold over an array of as many entries
    as the ring has points.
    """
    arcs = points.join(F.broadcast(counts), "arc", "left").agg(
        F.array_sort(F.collect_list(F.struct("arc", F.coalesce("n", F.lit(0).cast("long")).alias("n"), "after"))).alias("arcs")
    )
    n = F.aggregate("arcs", F.lit(0).cast("long"), lambda a, x: a + x["n"])
    piece = "struct<arc:int,low:bigint,high:bigint,shard:int>"
    start = F.struct(F.col("rooms").alias("room"), F.expr(f"cast(array() as array<{piece}>)").alias("out"), F.lit(0).cast("long").alias("left"), F.lit(0).cast("long").alias("low"))

    def offer(arc):
        def one(state, shard):
            room = F.element_at(state["room"], shard + 1)
            take = F.least(state["left"], room)
            some = F.array(F.struct(arc["arc"].alias("arc"), state["low"].alias("low"), (state["low"] + take).alias("high"), shard.alias("shard")))
            return F.when(take <= 0, state).otherwise(
                F.struct(
                    F.transform(state["room"], lambda r, i: F.when(i == shard, r - take).otherwise(r)).alias("room"),
                    F.concat(state["out"], some).alias("out"),
                    (state["left"] - take).alias("left"),
                    (state["low"] + take).alias("low"),
                )
            )

        return one

    def walk(state, arc):
        fresh = F.struct(state["room"].alias("room"), state["out"].alias("out"), arc["n"].alias("left"), F.lit(0).cast("long").alias("low"))
        return F.aggregate(arc["after"], fresh, offer(arc))

    return (
        arcs.withColumn("rooms", rooms(n, shards, epsilon))
        .select(F.explode(F.aggregate("arcs", start, walk)["out"]).alias("x"))
        .select("x.*")
        .withColumn("slot0", F.sum(F.col("high") - F.col("low")).over(Window.partitionBy("shard").orderBy("arc", "low")) - (F.col("high") - F.col("low")))
    )


def shard_documents(docs: DataFrame, shards: int = 16, vnodes: int = 64, epsilon: float = 0.0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot, home_shard): where each document goes.

    ``home_shard`` is the shard of its arc; it differs from ``shard`` for rows that
    found the home full.  Slots count from 0 in each shard without gaps.
    """
    if shards < 1 or vnodes < 1 or epsilon < 0:
        raise ValueError("shards and vnodes start from 1, epsilon from 0")
    spark = docs.sparkSession
    points = ring(spark, shards, vnodes)
    keyed = docs.select(
        F.col(id_col).alias("doc_id"),
        (F.coalesce(F.octet_length(text_col), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col(text_col), F.lit(""))).alias("text_crc32"),
    ).withColumn("pos", ring_position(F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))
    shift = RING_BITS - LOOKUP_BITS
    placed = (
        keyed.join(F.broadcast(lookup(points)), F.shiftright("pos", shift) == F.col("cell"))
        .withColumn("arc", F.element_at(F.filter("points", lambda p: p["pos"] >= F.col("pos")), 1)["arc"])
        .select("doc_id", "size", "text_crc32", "pos", "arc")
    )
    # documents are read once: what follows starts from the narrow counted rows, in a table of the shared folder
    table = f"{shared_folder(spark)}/placed-{uuid.uuid4().hex}"
    placed.groupBy("arc", "pos", "doc_id", "size", "text_crc32").agg(F.count("*").alias("same")).write.parquet(table)
    same = spark.read.parquet(table)
    bits = max(1, ((same.agg(F.sum("same")).first()[0] or 0) // CELL_ROWS).bit_length())
    cells = same.withColumn("cell", F.shiftright("pos", RING_BITS - bits))
    # rows before each cell in its arc, then rows before each row in its cell
    before = (
        cells.groupBy("arc", "cell").agg(F.sum("same").alias("n"))
        .withColumn("before", F.sum("n").over(Window.partitionBy("arc").orderBy("cell")) - F.col("n"))
        .select("arc", "cell", "before")
    )
    inside = Window.partitionBy("arc", "cell").orderBy("pos", "doc_id", "text_crc32", "size")
    ranked = cells.withColumn("rank", F.sum("same").over(inside) - F.col("same")).join(before, ["arc", "cell"]).withColumn("rank", F.col("rank") + F.col("before"))
    counts = same.groupBy("arc").agg(F.sum("same").alias("n"))
    segments = plan(points, counts, shards, epsilon)
    home = points.select("arc", F.col("shard").alias("home_shard"))
    # equal rows are spread out again: large counts in steps, so that no task makes them all
    step = 1 << 16
    few = ranked.filter(F.col("same") <= step).withColumn("low_rank", F.col("rank")).withColumn("high_rank", F.col("rank") + F.col("same") - 1)
    many = (
        ranked.filter(F.col("same") > step)
        .withColumn("low_rank", F.explode(F.sequence(F.col("rank"), F.col("rank") + F.col("same") - 1, F.lit(step).cast("long"))))
        .withColumn("high_rank", F.least(F.col("low_rank") + step - 1, F.col("rank") + F.col("same") - 1))
        .repartition("pos", "low_rank")
    )
    rows = few.unionByName(many).withColumn("rank", F.explode(F.sequence("low_rank", "high_rank")))
    return (
        rows.join(F.broadcast(segments), "arc")
        .filter((F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high")))
        .join(F.broadcast(home), "arc")
        .select("doc_id", "size", "text_crc32", "shard", (F.col("slot0") + F.col("rank") - F.col("low")).alias("slot"), "home_shard")
    )


def op1_sharding(docs: DataFrame) -> DataFrame:
    """The contract's table: 16 shards, law ``rows``."""
    out = shard_documents(docs, shards=16)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "home_shard")

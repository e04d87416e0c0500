"""Learning from automatic labels: a list of seed strings marks the text, and what is learned there adds to the list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import cut
from . import evaluate, extractor
from .boosting import BoostConfig


def self_train(tokenized: DataFrame, seeds: DataFrame, fields: tuple[str, ...], cfg: BoostConfig, rounds: int = 2, least: int = 2, train_docs: int = 400, starred: bool = False) -> DataFrame:
    """(field, len, surface, conf, round): the seeds (round 0) and the strings that each round added.

    seeds(field, len, surface), surfaces case folded and joined by blanks.  Each round
    marks all documents with the list so far, trains on the ``train_docs`` marked ones
    that come first by hash, extracts from all documents and adds the strings found in
    ``least`` documents or more.
    """
    known = seeds.select("field", "len", "surface").distinct().select("*", F.lit(1.0).alias("conf"), F.lit(0).alias("round"))
    for k in range(1, rounds + 1):
        marked = evaluate.lookup(tokenized, known.drop("round")).select("doc_id", "field", "start", "len")
        data = extractor.annotated(tokenized, marked).filter(F.size("spans") > 0)
        train = cut(data.orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(train_docs))
        model = extractor.compacted(extractor.fit(train, fields, cfg, starred))
        lengths = extractor.length_histogram(train.select("doc_id", F.inline("spans")))
        found = extractor.resolve_overlaps(extractor.predict(tokenized, model, lengths, starred)).select("doc_id", "field", "start", "len")
        strings = tokenized.join(found, "doc_id").select("doc_id", "field", "len", evaluate.folded(F.slice("toks", F.col("start") + 1, F.col("len"))).alias("surface"))
        counted = strings.groupBy("field", "len", "surface").agg(F.countDistinct("doc_id").cast("double").alias("conf")).filter(F.col("conf") >= least)
        known = cut(known.unionByName(counted.join(known, ["field", "len", "surface"], "left_anti").withColumn("round", F.lit(k))))
    return known

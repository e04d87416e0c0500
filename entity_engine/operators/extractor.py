"""Training and applying boundary extractors.

A field has four lists (start, end, and both again with the opposite boundary
visible) and a histogram of lengths.  Each (field, list) is trained in one task;
the annotated set is small by nature.  Application is one narrow pass over the
documents: both detection passes, pairing and lengths happen inside a batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.wildcards import DEFAULT
from ..plans.joins import merged
from ..shipping import ship
from .boosting import BoostConfig, Learner, TokenSpace

LISTS = ("init", "term", "init_star", "term_star")
MODEL = "field string, list string, round int, left array<string>, right array<string>, conf double, score double"


def length_histogram(spans: DataFrame) -> DataFrame:
    """(field, len, n, prob)."""
    counts = spans.groupBy("field", "len").agg(F.count("*").alias("n"))
    return counts.withColumn("prob", F.col("n") / F.sum("n").over(Window.partitionBy("field")))


def annotated(tokenized: DataFrame, spans: DataFrame) -> DataFrame:
    """(doc_id, toks, spans): each document with its spans together."""
    grouped = spans.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("field", "start", "len"))).alias("spans"))
    return merged(tokenized, grouped, "doc_id", "left").withColumn("spans", F.coalesce("spans", F.expr("cast(array() as array<struct<field:string,start:int,len:int>>)")))


def boundary_frame(tokenized: DataFrame, spans: DataFrame, field: str, side: str = "start", window: int = 2) -> DataFrame:
    """(doc_id, gap, left, right, y): every gap with the lower-case tokens around it, nearest first, and whether the field's instances start (end) there."""
    gap = F.col("gap")
    gaps = tokenized.select("doc_id", "toks", F.explode(F.sequence(F.lit(0), F.size("toks"))).alias("gap"))
    left = F.reverse(F.slice("toks", F.greatest(gap - window, F.lit(0)) + 1, F.least(gap, F.lit(window))))
    at = F.col("start") if side == "start" else F.col("start") + F.col("len")
    true = spans.filter(F.col("field") == field).select("doc_id", at.cast("int").alias("gap"), F.lit(True).alias("y")).distinct()
    low = lambda a: F.transform(a, F.lower)
    return gaps.select("doc_id", "gap", low(left).alias("left"), low(F.slice("toks", gap + 1, window)).alias("right")).join(true, ["doc_id", "gap"], "left").withColumn("y", F.coalesce("y", F.lit(False)))


def _marks(space: TokenSpace, spans: list[list[tuple[str, int, int]]], field: str, length: bool) -> np.ndarray:
    out = np.zeros(len(space.tok) + 1, bool)
    for first, own in zip(space.first, spans, strict=True):
        for name, start, n in own:
            if name == field:
                out[first + start + (n if length else 0)] = True
    return out


def prune_wildcards(space: TokenSpace, y: np.ndarray, radius: int, least: int) -> list[str]:
    """Wildcards that test true often enough near true gaps; the default ones stay."""
    first, length = np.array(space.first, int), np.array(space.length, int)
    doc = np.repeat(np.arange(len(first)), length + 1)[y]
    near = space.gaps[y][:, None] + np.arange(-radius, radius)
    near = near[(near >= first[doc][:, None]) & (near < (first + length)[doc][:, None])]
    counts = np.bincount(space.cluster[near] + 1)[1:]
    return [n for n, m in space.masks.items() if n in DEFAULT or m[near].sum() >= least] + [f"C{k}" for k in np.flatnonzero(counts >= least)]


#: Annotated documents that one task takes; beyond, ``distributed.train_list`` grows detectors by aggregations.
MOST_TRAINING = 100_000


def fit(
    data: DataFrame, fields: tuple[str, ...], cfg: BoostConfig, starred: bool = True, clusters: dict[str, int] | None = None, radius: int = 3, min_count: int = 10,
    scarce: dict[str, int] | None = None, words: dict[str, set[str]] | None = None,
) -> DataFrame:
    """The detectors of all lists of all fields; data is ``annotated``, with ``marks`` where clusters are joined to the tokens.

    The annotated set is small by nature and broadcast once; every list is trained in a task of its own.
    """
    spark = data.sparkSession
    ship(spark)
    lists = LISTS if starred else LISTS[:2]
    least = {f: min_count for f in fields} | (scarce if scarce is not None else {"TIME": 1})
    columns = [c for c in ("doc_id", "toks", "spans", "marks") if c in data.columns]
    rows = data.select(*columns).limit(MOST_TRAINING + 1).toPandas().sort_values("doc_id", kind="stable")
    if len(rows) > MOST_TRAINING:
        raise ValueError(f"more than {MOST_TRAINING} annotated documents: train them by distributed.train_list")
    toks = [list(t) for t in rows.toks]
    spans = [[(s["field"], s["start"], s["len"]) for s in own] for own in rows.spans]
    marks = [list(m) for m in rows.marks] if "marks" in columns else None
    shared = spark.sparkContext.broadcast((toks, spans, clusters, words, marks))

    def train(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        toks, spans, clusters, words, marks = shared.value
        for pdf in frames:
            for name, kind in zip(pdf.field, pdf.list, strict=True):
                space = TokenSpace(toks, clusters, words, marks)
                begin, end = (_marks(space, spans, name, x) for x in (False, True))
                y = (begin if kind.startswith("init") else end)[space.gaps]
                names = prune_wildcards(space, y, radius, least.get(name, min_count))
                if kind == "init_star":
                    space.masks["End"] = np.append(end[1 : len(space.tok)], False)
                    names.append("End")
                if kind == "term_star":
                    space.masks["Begin"] = begin[: len(space.tok)]
                    names.append("Begin")
                rows = Learner(space, y, cfg, names).train()
                yield pd.DataFrame([(name, kind, r, list(a), list(b), c, s) for r, a, b, c, s in rows], columns=[x.split()[0] for x in MODEL.split(", ")])

    jobs = spark.createDataFrame([(f, x) for f in fields for x in lists], "field string, list string")
    return jobs.repartition(len(fields) * len(lists), "field", "list").mapInPandas(train, MODEL)


def normalize_weights(model: DataFrame) -> DataFrame:
    """Confidences of each list scaled to sum to one."""
    return model.withColumn("conf", F.col("conf") / F.sum("conf").over(Window.partitionBy("field", "list")))


def compacted(model: DataFrame) -> dict[str, dict[str, list[tuple[tuple[str, ...], tuple[str, ...], float]]]]:
    """The model for the workers: equal detectors of a list summed, which changes no strength."""
    out: dict = {}
    for r in model.groupBy("field", "list", "left", "right").agg(F.sum("conf").alias("conf")).orderBy("field", "list", "left", "right").collect():
        out.setdefault(r.field, {}).setdefault(r.list, []).append((tuple(r.left), tuple(r.right), r.conf))
    return out


def gap_index(space: TokenSpace) -> np.ndarray:
    """Number of the gap before each token (and after the last one), -1 between documents."""
    out = np.full(len(space.tok) + 1, -1)
    out[space.gaps] = np.arange(len(space.gaps))
    return out


def strength(space: TokenSpace, detectors: list, index: np.ndarray | None = None) -> np.ndarray:
    """Summed confidence of matching detectors, by gap."""
    index = gap_index(space) if index is None else index
    out = np.zeros(len(space.gaps))
    for left, right, conf in detectors:
        out[space.found(left, right, index)] += conf
    return out


def boundaries(space: TokenSpace, lists: dict, starred: bool) -> dict[str, np.ndarray]:
    """Strengths of all lists, by gap: the plain ones first, then the starred ones, which see what the plain ones found."""
    index = gap_index(space)
    out = {x: strength(space, lists.get(x, []), index) for x in LISTS[:2]}
    if starred:
        begin, end = np.zeros(len(space.tok), bool), np.zeros(len(space.tok), bool)
        begin[space.gaps[out["init"] > 0][space.gaps[out["init"] > 0] < len(begin)]] = True
        end[space.gaps[out["term"] > 0] - 1] = True
        # a blank is no token: documents beside each other in a batch must not see each other's boundaries
        space.masks["Begin"], space.masks["End"] = begin & space.masks["Any"], end & space.masks["Any"]
        out |= {x: strength(space, lists.get(x, []), index) for x in LISTS[2:]}
    return out


#: Tokens that are matched at once; each detector costs a little for each batch, however small.
BATCH = 120_000


def batches(pdf: pd.DataFrame, most: int = BATCH) -> Iterator[pd.DataFrame]:
    """Rows in order, as many at a time as have ``most`` tokens together, one at least."""
    ends = np.cumsum(pdf.toks.map(len).to_numpy(int))
    k = 0
    while k < len(pdf):
        n = max(k + 1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + most, "right")))
        yield pdf.iloc[k:n]
        k = n


BOUNDARIES = "doc_id long, field string, list string, gap int, strength double"


def detect(tokenized: DataFrame, model: dict, starred: bool = True, clusters: dict[str, int] | None = None, words: dict[str, set[str]] | None = None) -> DataFrame:
    """(doc_id, field, list, gap, strength): every boundary that a list of the model finds, in one narrow pass."""
    ship(tokenized.sparkSession)
    shared = tokenized.sparkSession.sparkContext.broadcast((model, clusters, words))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, clusters, words = shared.value
        for whole in frames:
            for pdf in batches(whole):
                space = TokenSpace([list(t) for t in pdf.toks], clusters, words, [list(m) for m in pdf.marks] if "marks" in pdf else None)
                ids, doc = pdf.doc_id.to_numpy(), np.repeat(np.arange(len(pdf)), np.array(space.length) + 1)
                place = space.gaps - np.array(space.first)[doc]
                found = [(name, kind, s, np.flatnonzero(s > 0)) for name, lists in model.items() for kind, s in boundaries(space, lists, starred).items()]
                if found:
                    yield pd.concat([pd.DataFrame({"doc_id": ids[doc[hit]], "field": name, "list": kind, "gap": place[hit].astype("int32"), "strength": s[hit]}) for name, kind, s, hit in found])

    columns = [c for c in ("doc_id", "toks", "marks") if c in tokenized.columns]
    return tokenized.select(*columns).mapInPandas(run, BOUNDARIES)


def spans_in(space: TokenSpace, found: dict[str, np.ndarray], lengths: dict[int, float]) -> pd.DataFrame:
    """(gap, len, c_init, c_term, c_len, conf): the pairing of ``pair_boundaries`` within a batch; gaps by number."""
    index, rows = gap_index(space), []
    for a, b in (("init", "term_star"), ("init_star", "term")) if "init_star" in found else (("init", "term"),):
        start = np.flatnonzero(found[a] > 0)
        for n, p in lengths.items():
            at = space.gaps[start] + n
            i, at = start[at < len(index)], at[at < len(index)]
            j = index[at]
            ok = (j - i == n) & (found[b][j] > 0)
            i, j = i[ok], j[ok]
            rows.append(pd.DataFrame({"gap": i, "len": n, "c_init": found[a][i], "c_term": found[b][j], "c_len": p, "conf": found[a][i] * found[b][j] * p}))
    every = pd.concat(rows) if rows else pd.DataFrame(columns=["gap", "len", "c_init", "c_term", "c_len", "conf"])
    return every.sort_values(["gap", "len", "conf", "c_init", "c_term", "c_len"]).drop_duplicates(["gap", "len"], keep="last")


PREDICTIONS = "doc_id long, field string, start int, len int, c_init double, c_term double, c_len double, conf double"


def predict(tokenized: DataFrame, model: dict, lengths: DataFrame, starred: bool = True, clusters: dict[str, int] | None = None, words: dict[str, set[str]] | None = None) -> DataFrame:
    """Candidate spans with their confidences, in one narrow pass; documents may overlap with themselves until ``resolve_overlaps``.

    The same spans as ``detect`` and ``pair_boundaries`` give by joins, without their shuffles.
    """
    ship(tokenized.sparkSession)
    by: dict[str, dict[int, float]] = {}
    for r in lengths.filter("prob > 0").collect():
        by.setdefault(r.field, {})[int(r.len)] = r.prob
    shared = tokenized.sparkSession.sparkContext.broadcast((model, by, clusters, words))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, by, clusters, words = shared.value
        for whole in frames:
            for pdf in batches(whole):
                space = TokenSpace([list(t) for t in pdf.toks], clusters, words, [list(m) for m in pdf.marks] if "marks" in pdf else None)
                ids, doc = pdf.doc_id.to_numpy(), np.repeat(np.arange(len(pdf)), np.array(space.length) + 1)
                place = space.gaps - np.array(space.first)[doc]
                for name, lists in model.items():
                    found = spans_in(space, boundaries(space, lists, starred), by.get(name, {}))
                    at = found.gap.to_numpy(int)
                    yield found.assign(doc_id=ids[doc[at]], field=name, start=place[at].astype("int32"))[[x.split()[0] for x in PREDICTIONS.split(", ")]]

    columns = [c for c in ("doc_id", "toks", "marks") if c in tokenized.columns]
    return tokenized.select(*columns).mapInPandas(run, PREDICTIONS)


def resolve_overlaps(preds: DataFrame, by: tuple[str, ...] = ("doc_id", "field"), policy: str = "greedy") -> DataFrame:
    """Of overlapping spans the stronger stays.

    ``greedy`` goes down the confidences; ``one_shot`` drops each span that meets a stronger one.
    Ties: longer first, then by place and field.
    """
    stronger = F.struct("conf", "len", -F.col("start"), "field")
    if policy == "one_shot":
        other = preds.select(*[F.col(c).alias(f"o_{c}") for c in ("doc_id", "field", "start", "len", "conf")])
        same = [F.col(c) == F.col(f"o_{c}") for c in by]
        meets = (F.col("start") < F.col("o_start") + F.col("o_len")) & (F.col("o_start") < F.col("start") + F.col("len"))
        above = F.struct("o_conf", "o_len", -F.col("o_start"), "o_field") > stronger
        on = same[0]
        for c in [*same[1:], meets, above]:
            on = on & c
        return preds.join(other, on, "left_anti")
    w = Window.partitionBy(*by).orderBy("start", "len", "field")
    island = preds.withColumn("reach", F.max(F.col("start") + F.col("len")).over(w.rowsBetween(Window.unboundedPreceding, -1))).withColumn("island", F.sum(F.when(F.col("start") < F.col("reach"), 0).otherwise(1)).over(w))
    packed = island.groupBy(*by, "island").agg(F.reverse(F.array_sort(F.collect_list(F.struct("conf", "len", (-F.col("start")).alias("back"), "start", *[c for c in preds.columns if c not in ("conf", "len", "start", *by)])))).alias("s"))
    clash = lambda kept, x: F.exists(kept, lambda k: (k["start"] < x["start"] + x["len"]) & (x["start"] < k["start"] + k["len"]))
    kept = F.aggregate("s", F.filter("s", lambda x: F.lit(False)), lambda acc, x: F.when(clash(acc, x), acc).otherwise(F.concat(acc, F.array(x))))
    return packed.select(*by, F.inline(kept)).select(*preds.columns)


def sample_detectors(model: DataFrame, n: int = 3) -> DataFrame:
    """The strongest detectors of each list, as text."""
    w = Window.partitionBy("field", "list").orderBy(F.desc("conf"), "round")
    text = F.concat(F.lit("["), F.array_join("left", " "), F.lit("]["), F.array_join("right", " "), F.lit("]"))
    return model.withColumn("k", F.row_number().over(w)).filter(F.col("k") <= n).select("field", "list", "k", text.alias("detector"), "conf")


def save(path: str, model: DataFrame, lengths: DataFrame, clusters: dict[str, int] | None = None, words: dict[str, set[str]] | None = None) -> None:
    """Write a model as Parquet: detectors by field, lengths, clusters and the members of user wildcards."""
    spark = model.sparkSession
    model.write.mode("overwrite").partitionBy("field").parquet(f"{path}/detectors")
    lengths.write.mode("overwrite").parquet(f"{path}/lengths")
    spark.createDataFrame(list((clusters or {}).items()), "term string, cluster int").write.mode("overwrite").parquet(f"{path}/clusters")
    spark.createDataFrame([(k, x) for k, v in (words or {}).items() for x in sorted(v)], "wildcard string, norm string").write.mode("overwrite").parquet(f"{path}/words")


def load(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame, dict[str, int] | None, dict[str, set[str]] | None]:
    """(model, lengths, clusters, words) as ``save`` wrote them."""
    model = spark.read.schema(MODEL).parquet(f"{path}/detectors").select(*[x.split()[0] for x in MODEL.split(", ")])
    clusters = {r.term: r.cluster for r in spark.read.parquet(f"{path}/clusters").collect()}
    words: dict[str, set[str]] = {}
    for r in spark.read.parquet(f"{path}/words").collect():
        words.setdefault(r.wildcard, set()).add(r.norm)
    return model, spark.read.parquet(f"{path}/lengths"), clusters or None, words or None

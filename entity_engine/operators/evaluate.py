"""Scores: exact and lenient spans, intervals, rollup, confusion; and the two refinements of predictions."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.joins import merged

SPAN = ["doc_id", "field", "start", "len"]


def score_exact(preds: DataFrame, gold: DataFrame) -> DataFrame:
    """(field, tp, fp, fn)."""
    a, b = preds.select(*SPAN).distinct().withColumn("p", F.lit(1)), gold.select(*SPAN).distinct().withColumn("g", F.lit(1))
    both = a.join(b, SPAN, "full_outer")
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).alias
    return both.groupBy("field").agg(one(F.col("p").isNotNull() & F.col("g").isNotNull())("tp"), one(F.col("g").isNull())("fp"), one(F.col("p").isNull())("fn"))


def trimmed(spans: DataFrame, tokenized: DataFrame, functional: list[str]) -> DataFrame:
    """Spans without functional tokens at their ends."""
    words = F.array(*[F.lit(w) for w in functional])
    body = merged(spans, tokenized, "doc_id").withColumn("s", F.transform(F.slice("toks", F.col("start") + 1, F.col("len")), lambda t: ~F.array_contains(words, F.lower(t))))
    first, last = F.array_position("s", True), F.array_position(F.reverse("s"), True)
    return body.filter(first > 0).withColumn("len", (F.col("len") - (first - 1) - (last - 1)).cast("int")).withColumn("start", (F.col("start") + first - 1).cast("int")).select(*spans.columns)


def score_lenient(preds: DataFrame, gold: DataFrame, alternates: DataFrame, tokenized: DataFrame, functional: list[str]) -> DataFrame:
    """As exact, but functional tokens at the ends are forgiven and a gold span's alternative counts for it.

    alternates(doc_id, field, start, len, alt_start, alt_len).
    """
    alt = alternates.select("doc_id", "field", F.col("alt_start").alias("start"), F.col("alt_len").alias("len"), F.col("start").alias("g_start"), F.col("len").alias("g_len"))
    mapped = merged(trimmed(preds.select(*SPAN).distinct(), tokenized, functional), alt, SPAN, "left")
    mapped = mapped.select("doc_id", "field", F.coalesce("g_start", "start").alias("start"), F.coalesce("g_len", "len").alias("len"))
    return score_exact(mapped, trimmed(gold.select(*SPAN), tokenized, functional))


def prf(counts: DataFrame) -> DataFrame:
    """Precision, recall, F1; 0 where nothing is divided."""
    part = lambda a, b: F.when(a + b > 0, a / (a + b)).otherwise(0.0)
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return counts.withColumn("p", part(tp, fp)).withColumn("r", part(tp, fn)).withColumn("f1", F.when(tp > 0, 2 * tp / (2 * tp + fp + fn)).otherwise(0.0))


def with_summary(counts: DataFrame) -> DataFrame:
    """A row ALL over the fields."""
    return counts.rollup("field").agg(*[F.sum(c).alias(c) for c in ("tp", "fp", "fn")]).withColumn("field", F.coalesce("field", F.lit("ALL")))


def _beta_cdf(x: float, a: float, b: float) -> float:
    """Regularised incomplete beta function, by its continued fraction."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - _beta_cdf(1 - x, b, a)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) / a
    c, d = 1.0, 1 / max(1e-300, 1 - (a + b) * x / (a + 1))
    out = d
    for k in range(1, 500):
        for top in (k * (b - k) * x / ((a + 2 * k - 1) * (a + 2 * k)), -(a + k) * (a + b + k) * x / ((a + 2 * k) * (a + 2 * k + 1))):
            d = 1 / (1 + top * d)
            c = 1 + top / c
            out *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return front * out


def beta_quantile(q: float, a: float, b: float) -> float:
    low, high = 0.0, 1.0
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if _beta_cdf(mid, a, b) < q else (low, mid)
    return (low + high) / 2


@F.pandas_udf(T.StructType([T.StructField("lo", T.DoubleType()), T.StructField("hi", T.DoubleType())]))
def beta_interval(s: pd.Series, f: pd.Series) -> pd.DataFrame:
    """95% interval of a share from successes and failures, uniform prior."""
    return pd.DataFrame([(beta_quantile(0.025, x + 1, y + 1), beta_quantile(0.975, x + 1, y + 1)) for x, y in zip(s, f, strict=True)], columns=["lo", "hi"])


def with_intervals(scores: DataFrame) -> DataFrame:
    p, r = beta_interval(F.col("tp"), F.col("fp")), beta_interval(F.col("tp"), F.col("fn"))
    return scores.withColumn("pi", p).withColumn("ri", r).select("*", F.col("pi.lo").alias("p_lo"), F.col("pi.hi").alias("p_hi"), F.col("ri.lo").alias("r_lo"), F.col("ri.hi").alias("r_hi")).drop("pi", "ri")


def significant(lo1: Column, hi1: Column, lo2: Column, hi2: Column) -> Column:
    return (lo1 > hi2) | (lo2 > hi1)


def lift(base: DataFrame, other: DataFrame) -> DataFrame:
    """(field, and of F1, precision and recall: before, after, the difference; significant where a precision or recall interval is apart)."""
    names = ("f1", "p", "r", "p_lo", "p_hi", "r_lo", "r_hi")
    both = base.select("field", *[F.col(c).alias(f"{c}_a") for c in names]).join(other.select("field", *[F.col(c).alias(f"{c}_b") for c in names]), "field", "full_outer")
    out = [F.col(f"{c}_{x}").alias(f"{c}_{y}") for c in names[:3] for x, y in (("a", "before"), ("b", "after"))] + [(F.coalesce(f"{c}_b", F.lit(0.0)) - F.coalesce(f"{c}_a", F.lit(0.0))).alias(f"{c}_lift") for c in names[:3]]
    apart = [significant(*[F.col(f"{c}_{x}") for x in "ab" for c in (f"{m}_lo", f"{m}_hi")]).alias(f"{m}_significant") for m in "pr"]
    return both.select("field", *out, *apart)


def corpus_stats(data: DataFrame) -> DataFrame:
    """(part, field, documents, words, instances); data is ``annotated`` with a part."""
    size = data.groupBy("part").agg(F.count("*").alias("documents"), F.sum(F.size("toks")).alias("words"))
    return data.select("part", F.inline("spans")).groupBy("part", "field").agg(F.count("*").alias("instances")).join(size, "part").select("part", "field", "documents", "words", "instances")


def model_stats(model: DataFrame) -> DataFrame:
    """(field, list, detectors, distinct_detectors, literals, wildcards, clusters): sizes of lists and the kinds of their elements."""
    e = F.concat("left", "right")
    count = lambda test: F.sum(F.size(F.filter(e, test)))
    cluster = lambda x: x.rlike("^<C[0-9]+>$")
    wild = lambda x: x.rlike("^<.+>$")
    return model.groupBy("field", "list").agg(
        F.count("*").alias("detectors"), F.countDistinct("left", "right").alias("distinct_detectors"), count(lambda x: ~wild(x)).alias("literals"),
        count(lambda x: wild(x) & ~cluster(x)).alias("wildcards"), count(cluster).alias("clusters"),
    )


def detector_support(detected: DataFrame, labels: DataFrame) -> DataFrame:
    """(detector, true_gaps, false_gaps) from detected(detector, doc_id, gap) and labels(doc_id, gap, y)."""
    both = detected.join(labels, ["doc_id", "gap"])
    return both.groupBy("detector").agg(F.sum(F.col("y").cast("long")).alias("true_gaps"), F.sum((~F.col("y")).cast("long")).alias("false_gaps"))


def cluster_agreement(clusters: DataFrame, classes: DataFrame) -> DataFrame:
    """One row: purity and normalised mutual information of clusters(term, cluster) and classes(term, class)."""
    n = clusters.join(classes, "term").groupBy("cluster", "class").agg(F.count("*").alias("n"))
    f = lambda c: F.sum(F.col(c) * F.ln(F.col(c)))
    total = F.broadcast(n.agg(F.sum("n").alias("t"), f("n").alias("fxy")))
    by = n.groupBy("cluster").agg(F.sum("n").alias("s"), F.max("n").alias("top")).agg(f("s").alias("fx"), F.sum("top").alias("top"))
    of = n.groupBy("class").agg(F.sum("n").alias("s")).agg(f("s").alias("fy"))
    row = total.crossJoin(F.broadcast(by)).crossJoin(F.broadcast(of))
    hx, hy = F.ln("t") - F.col("fx") / F.col("t"), F.ln("t") - F.col("fy") / F.col("t")
    mi = (F.col("fxy") - F.col("fx") - F.col("fy")) / F.col("t") + F.ln("t")
    return row.select((F.col("top") / F.col("t")).alias("purity"), F.when((hx > 0) & (hy > 0), mi / F.sqrt(hx * hy)).otherwise(0.0).alias("nmi"))


def confusion(preds: DataFrame, gold: DataFrame) -> DataFrame:
    """(gold, predicted, n) over overlapping spans."""
    g = gold.select("doc_id", F.col("field").alias("gold"), F.col("start").alias("gs"), F.col("len").alias("gl"))
    on = (F.col("start") < F.col("gs") + F.col("gl")) & (F.col("gs") < F.col("start") + F.col("len"))
    return merged(preds, g, "doc_id").filter(on).groupBy("gold", F.col("field").alias("predicted")).agg(F.count("*").alias("n"))


def stopwords(tokens: DataFrame, n: int = 30) -> DataFrame:
    """(lang, norm): the most frequent letter-only tokens of each language; tokens(lang, norm)."""
    counts = tokens.filter(F.col("norm").rlike(r"^\p{L}+$")).groupBy("lang", "norm").agg(F.count("*").alias("n"))
    return counts.withColumn("k", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "norm"))).filter(F.col("k") <= n).select("lang", "norm")


def drop_stopword_spans(preds: DataFrame, tokenized: DataFrame, words: list[str]) -> DataFrame:
    """Without predictions that are stopwords only."""
    stop = F.array(*[F.lit(w) for w in words])
    body = F.slice("toks", F.col("start") + 1, F.col("len"))
    return merged(preds, tokenized, "doc_id").filter(~F.forall(body, lambda t: F.array_contains(stop, F.lower(t)))).select(*preds.columns)


def propagate(preds: DataFrame, tokenized: DataFrame, fields: tuple[str, ...] = ("PERSON", "ORGANIZATION")) -> DataFrame:
    """One sense per discourse: unmarked strings equal to an accepted instance of the same document are marked too.

    Instances and documents are joined on the document; places are enumerated inside its array.
    """
    both = merged(preds, tokenized, "doc_id")
    inst = both.filter(F.col("field").isin(*fields)).select("doc_id", "field", "conf", F.slice("toks", F.col("start") + 1, F.col("len")).alias("surface"))
    inst = inst.groupBy("doc_id", "surface").agg(F.max_by("field", F.struct("conf", "field")).alias("field"), F.max("conf").alias("conf"))
    taken = preds.groupBy("doc_id").agg(F.collect_list(F.struct("field", "start", "len", "conf")).alias("taken"))
    spots = merged(merged(inst, tokenized, "doc_id"), taken, "doc_id").filter(F.size("toks") >= F.size("surface"))
    at = F.filter(F.sequence(F.lit(0), F.size("toks") - F.size("surface")), lambda i: (F.slice("toks", i + 1, F.size("surface")) == F.col("surface")) & ~F.exists("taken", lambda t: (t["start"] < i + F.size("surface")) & (i < t["start"] + t["len"])))
    new = spots.select("doc_id", "field", "conf", F.size("surface").alias("len"), F.explode(at).alias("start"))
    from .extractor import resolve_overlaps

    new = resolve_overlaps(new.select("doc_id", "field", "start", "len", "conf"), by=("doc_id",))
    new = new.groupBy("doc_id").agg(F.collect_list(F.struct("field", "start", "len", "conf")).alias("new"))
    # no union: the planner takes one of rows dealt out alike for dealt out too and joins it as it is, though its partitions stand one behind another
    return merged(taken, new, "doc_id", "left").select("doc_id", F.inline(F.concat("taken", F.coalesce("new", F.slice("taken", 1, 0)))))


def folded(tokens: Column) -> Column:
    return F.array_join(F.transform(tokens, F.lower), " ")


def gazetteer_lookup(tokenized: DataFrame, train: DataFrame, most: int = 1_000_000) -> DataFrame:
    """Places in (doc_id, toks) of the strings of the training spans, case folded; train is ``annotated``."""
    strings = train.select("toks", F.inline("spans")).select("field", "len", folded(F.slice("toks", F.col("start") + 1, F.col("len"))).alias("surface"))
    return lookup(tokenized, strings.groupBy("field", "len", "surface").agg(F.count("*").cast("double").alias("conf")), most)


def lookup(tokenized: DataFrame, strings: DataFrame, most: int = 1_000_000) -> DataFrame:
    """Places in (doc_id, toks) of strings(field, len, surface, conf); the greater conf wins where they overlap.

    Lists of at most ``most`` strings are broadcast, longer ones are joined by shuffle.
    """
    from .extractor import resolve_overlaps

    lens = strings.select("len").distinct()
    few = strings.limit(most + 1).count() <= most
    last = F.size("toks") - F.col("len")
    places = tokenized.select("doc_id", "toks").join(F.broadcast(lens)).filter(last >= 0).withColumn("start", F.explode(F.sequence(F.lit(0), last)))
    places = places.select("doc_id", "start", "len", folded(F.slice("toks", F.col("start") + 1, F.col("len"))).alias("surface"))
    return resolve_overlaps(places.join(F.broadcast(strings) if few else strings, ["len", "surface"]).select("doc_id", "field", "start", "len", "conf"))

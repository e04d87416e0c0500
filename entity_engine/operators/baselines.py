"""Two older ways to cluster terms by mutual information, to compare annealing with."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import cut
from ..shipping import ship
from .clustering import hash_partition, mutual_information


def _reassign(counts: DataFrame, symbol: str, own: str, other: str) -> DataFrame:
    """(symbol, own): each symbol goes to the cluster whose distribution over the other side is nearest in divergence.

    The divergence is finite only for clusters that cover all of the symbol's counts,
    and its own cluster always does; the cluster table is K x K rows.
    """
    table = counts.groupBy(own, other).agg(F.sum("n").alias("nk"))
    totals = table.groupBy(own).agg(F.sum("nk").alias("nc"))
    table = F.broadcast(table.join(totals, own).select(F.col(own).alias("to"), other, (F.ln("nk") - F.ln("nc")).alias("lp")))
    v = counts.groupBy(symbol, other).agg(F.sum("n").alias("v"))
    mass = counts.groupBy(symbol).agg(F.sum("n").alias("mass"))
    fit = v.join(table, other).groupBy(symbol, "to").agg(F.sum("v").alias("covered"), F.sum(F.col("v") * F.col("lp")).alias("fit"))
    fit = fit.join(mass, symbol).filter(F.col("covered") == F.col("mass"))
    return fit.groupBy(symbol).agg(F.max_by("to", F.struct(F.round("fit", 9), -F.col("to"))).alias(own))


def alternate_kl(cooc: DataFrame, kx: int, ky: int, iters: int = 4) -> tuple[DataFrame, DataFrame]:
    """(assigned counts: x, yy, cx, cy, n; scores: step, mi) of alternating hard reassignment from a hashed start.

    cooc(x, side, y, n).  The objective never falls from step to step.
    """
    now = cooc.select("x", F.concat("side", F.lit(":"), "y").alias("yy"), "n")
    now = cut(now.select("x", "yy", "n", hash_partition(F.col("x"), kx).alias("cx"), hash_partition(F.col("yy"), ky).alias("cy")))
    scores = mutual_information(now, ["cx"], ["cy"]).select(F.lit(0).alias("step"), "mi")
    for step in range(1, iters + 1):
        symbol, own, other = ("x", "cx", "cy") if step % 2 else ("yy", "cy", "cx")
        now = cut(now.drop(own).join(_reassign(now, symbol, own, other), symbol))
        scores = scores.unionByName(mutual_information(now, ["cx"], ["cy"]).select(F.lit(step).alias("step"), "mi"))
    return now, scores


def _f(x: np.ndarray) -> np.ndarray:
    return np.where(x > 0, x * np.log(np.maximum(x, 1e-300)), 0.0)


def merge_terms(m: np.ndarray, k: int) -> np.ndarray:
    """Cluster of each row of a count matrix: always the two clusters are merged that lose least information."""
    rows, alive, out = m.astype(float).copy(), list(range(len(m))), np.arange(len(m))

    def own(r: np.ndarray) -> np.ndarray:
        return _f(r).sum(-1) - _f(r.sum(-1))

    value = own(rows)
    loss = np.full((len(m), len(m)), np.inf)
    for i in range(len(m)):
        loss[i, i + 1 :] = value[i] + value[i + 1 :] - own(rows[i] + rows[i + 1 :])
    while len(alive) > k:
        a, b = divmod(int(loss.argmin()), len(m))
        rows[a] += rows[b]
        out[out == b] = a
        alive.remove(b)
        loss[b, :] = loss[:, b] = np.inf
        value[a] = own(rows[a])
        rest = np.array([i for i in alive if i != a], int)
        new = value[a] + value[rest] - own(rows[a] + rows[rest])
        loss[np.minimum(a, rest), np.maximum(a, rest)] = new
    return np.unique(out, return_inverse=True)[1].ravel()


def agglomerate(cooc: DataFrame, k: int, most: int = 2000) -> DataFrame:
    """(x, cluster): greedy merging in one task; cooc(x, side, y, n) must hold at most ``most`` terms, which is checked."""
    ship(cooc.sparkSession)
    terms = cooc.select("x").distinct().limit(most + 1).count()
    if terms > most:
        raise ValueError(f"greedy merging is quadratic and takes at most {most} terms; cut the vocabulary first")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x, ix = np.unique(pdf.x.astype(str), return_inverse=True)
        y, iy = np.unique((pdf.side + ":" + pdf.y).astype(str), return_inverse=True)
        m = np.zeros((len(x), len(y)))
        m[ix, iy] = pdf.n
        return pd.DataFrame({"x": x, "cluster": merge_terms(m, k)})

    return cooc.groupBy(F.lit(0).alias("all")).applyInPandas(run, "x string, cluster int")

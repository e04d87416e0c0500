"""Distributional clusters: counts of neighbours, mutual information, co-clustering."""

from __future__ import annotations

import hashlib
import math
import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.tokens import fold_numeric
from ..plans.joins import merged
from ..plans.lineage import cut, written
from ..shipping import let_go, ship, small_batches


def vocabulary(tokens: DataFrame, top: int) -> DataFrame:
    """(term, n): the most frequent terms; ties by term."""
    return tokens.groupBy(F.col("cnorm").alias("term")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "term").limit(top)


def clustering_terms(tokenized: DataFrame, fold: bool = True) -> DataFrame:
    """(doc_id, terms): the clustering form of each token, in place."""
    return tokenized.select("doc_id", F.transform("toks", lambda t: fold_numeric(t) if fold else F.lower(t)).alias("terms"))


def neighbour_counts(terms: DataFrame, xs: DataFrame | None = None, ys: DataFrame | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, x, side, y, n): how often y stands left (L) or right (R) of x, from the arrays, without a shuffle before the counts."""
    size = F.size("terms")
    pair = F.arrays_zip(F.slice("terms", 1, F.greatest(size - 1, F.lit(0))).alias("a"), F.slice("terms", 2, F.greatest(size - 1, F.lit(0))).alias("b"))
    both = terms.filter(size > 1).select(*keys, F.explode(pair).alias("p")).select(*keys, F.col("p.a").alias("a"), F.col("p.b").alias("b"))
    rows = both.select(*keys, F.explode(F.array(F.struct(F.col("a").alias("x"), F.lit("R").alias("side"), F.col("b").alias("y")), F.struct(F.col("b").alias("x"), F.lit("L").alias("side"), F.col("a").alias("y")))).alias("r")).select(*keys, "r.*")
    if xs is not None:
        rows = rows.join(F.broadcast(xs.select(F.col("term").alias("x"))), "x", "left_semi")
    if ys is not None:
        rows = rows.join(F.broadcast(ys.select(F.col("term").alias("y"))), "y", "left_semi")
    return rows.groupBy(*keys, "x", "side", "y").agg(F.count("*").alias("n"))


def entropy(counts: DataFrame, n: str = "n") -> DataFrame:
    """One row: -sum p ln p."""
    total = F.sum(n)
    return counts.agg((F.ln(total) - F.sum(F.when(F.col(n) > 0, F.col(n) * F.ln(n)).otherwise(0.0)) / total).alias("entropy"))


def nlogn(c: Column) -> Column:
    return F.when(c > 0, c * F.ln(c.cast("double"))).otherwise(0.0)


def mutual_information(counts: DataFrame, x: list[str], y: list[str], n: str = "n") -> DataFrame:
    """One row: (sum f(n_xy) - sum f(n_x) - sum f(n_y) + f(n)) / n with f(n) = n ln n.

    The pairs are counted once and written; both marginals are read from there.
    """
    joint = cut(counts.groupBy(*x, *y).agg(F.sum(n).alias("n")))
    part = lambda rows, k: rows.agg(F.sum(nlogn(F.col("n"))).alias("f"), F.sum("n").alias("n")).select(F.lit(k).alias("k"), "f", "n")
    rows = part(joint, 0).unionByName(part(joint.groupBy(*x).agg(F.sum("n").alias("n")), 1)).unionByName(part(joint.groupBy(*y).agg(F.sum("n").alias("n")), 2))
    signed = F.sum(F.when(F.col("k") == 0, F.col("f")).otherwise(-F.col("f")))
    total = F.max("n")
    return rows.agg(((signed + nlogn(total)) / total).alias("mi"))


def hash_partition(symbol: Column, k: int) -> Column:
    return F.pmod(F.conv(F.substring(F.md5(symbol), 1, 8), 16, 10).cast("long"), F.lit(k)).cast("int")


@dataclass(frozen=True)
class AnnealConfig:
    """``sweeps``: moves at each temperature, in symbols of the side whose turn it is.  ``least_gain``: what counts as an improvement at temperature 0."""

    kx: int = 200
    ky: int = 200
    t0: float = 1e-4
    cooling: float = 0.6
    temperatures: int = 12
    sweeps: float = 4.0
    least_gain: float = 1e-7
    seed: int = 1
    restarts: int = 2


def _f(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1))


class Side:
    """The symbols of one side: sparse counts by symbol, clusters, and the members of each cluster."""

    def __init__(self, size: int, own: np.ndarray, other: np.ndarray, n: np.ndarray, cluster: np.ndarray, k: int):
        order = np.argsort(own, kind="stable")
        self.first = np.append(0, np.cumsum(np.bincount(own, minlength=size))).tolist()
        self.other, self.n = other[order], n[order].astype(float, copy=False)
        self.size, self.k, self.cluster = size, k, cluster.copy()
        self.members: list[list[int]] = [[] for _ in range(k)]
        self.place = [0] * size
        for s, c in enumerate(cluster.tolist()):
            self.place[s] = len(self.members[c])
            self.members[c].append(s)
        self.some = [c for c in range(k) if self.members[c]]

    def shift(self, s: int, to: int) -> None:
        a = int(self.cluster[s])
        own, at, last = self.members[a], self.place[s], self.members[a][-1]
        own[at], self.place[last] = last, at
        own.pop()
        self.place[s] = len(self.members[to])
        self.members[to].append(s)
        self.cluster[s] = to
        if not own or len(self.members[to]) == 1:
            self.some = [c for c in range(self.k) if self.members[c]]


class Partition:
    """Both partitions of sparse counts and the table of cluster counts; a move costs one symbol's row and two rows of the table."""

    def __init__(self, x: np.ndarray, y: np.ndarray, n: np.ndarray, cx: np.ndarray, cy: np.ndarray, kx: int, ky: int):
        self.sides = Side(len(cx), x, y, n, cx, kx), Side(len(cy), y, x, n, cy, ky)
        self.n = float(n.sum())
        self.table = np.bincount(cx[x] * ky + cy[y], n, kx * ky).reshape(kx, ky)
        self.parts = _f(self.table)

    def row(self, axis: int, s: int) -> tuple[np.ndarray, np.ndarray]:
        """Counts of a symbol by cluster of the other side: the clusters that it has any with, and the counts."""
        own, other = self.sides[axis], self.sides[1 - axis]
        a, b = own.first[s], own.first[s + 1]
        v = np.bincount(other.cluster[own.other[a:b]], own.n[a:b], other.k)
        at = v.nonzero()[0]
        return at, v[at]

    def _views(self, axis: int) -> tuple[np.ndarray, np.ndarray]:
        return (self.table, self.parts) if axis == 0 else (self.table.T, self.parts.T)

    def gain(self, axis: int, s: int, to: int, at: np.ndarray, v: np.ndarray) -> float:
        """Change of the objective if symbol s moves to a cluster."""
        t, f = self._views(axis)
        a = int(self.sides[axis].cluster[s])
        both = np.concatenate([t[a, at] - v, t[to, at] + v])
        total = v.sum()
        sums = np.array([t[a].sum(), t[to].sum()])
        ends = _f(np.append(sums + (-total, total), sums))
        return float((_f(both).sum() - f[a, at].sum() - f[to, at].sum()) - (ends[0] + ends[1] - ends[2] - ends[3])) / self.n

    def gains(self, axis: int, s: int, at: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Change of the objective for each destination of symbol s."""
        t, f = self._views(axis)
        a = int(self.sides[axis].cluster[s])
        total, sums = v.sum(), t.sum(1)
        leave = (_f(t[a, at] - v) - f[a, at]).sum() - (_f(sums[a] - total) - _f(sums[a]))
        join = (_f(t[:, at] + v) - f[:, at]).sum(1) - (_f(sums + total) - _f(sums))
        out = (leave + join) / self.n
        out[a] = 0.0
        return out

    def move(self, axis: int, s: int, to: int, at: np.ndarray, v: np.ndarray) -> None:
        t, f = self._views(axis)
        a = int(self.sides[axis].cluster[s])
        t[a, at] -= v
        t[to, at] += v
        f[a, at], f[to, at] = _f(t[a, at]), _f(t[to, at])
        self.sides[axis].shift(s, to)

    def objective(self) -> float:
        return float((_f(self.table).sum() - _f(self.table.sum(1)).sum() - _f(self.table.sum(0)).sum() + _f(np.array(self.n))) / self.n)

    def anneal(self, cfg: AnnealConfig, seed: int) -> int:
        """Random single moves, worse ones with a chance that falls with the temperature; sides take turns.  The number of moves tried."""
        rnd = np.random.default_rng(seed)
        temperature, tried = cfg.t0, 0
        for turn in range(cfg.temperatures):
            side = self.sides[turn % 2]
            moves = int(cfg.sweeps * side.size) if side.k > 1 else 0
            for cluster, member, target, luck in rnd.random((moves, 4)).tolist():
                a = side.some[int(cluster * len(side.some))]
                s = side.members[a][int(member * len(side.members[a]))]
                to = (a + 1 + int(target * (side.k - 1))) % side.k
                at, v = self.row(turn % 2, s)
                gain = self.gain(turn % 2, s, to, at, v)
                if gain >= 0 or luck < math.exp(gain / temperature):
                    self.move(turn % 2, s, to, at, v)
            tried += moves
            temperature *= cfg.cooling
        return tried

    def quench(self, least_gain: float = 1e-7) -> int:
        """Best improving moves until a whole sweep of both sides finds none.  The number of moves tried."""
        tried, moved = 0, True
        while moved:
            moved = False
            for axis, side in enumerate(self.sides):
                for s in range(side.size):
                    at, v = self.row(axis, s)
                    if not len(at):
                        continue
                    gain = self.gains(axis, s, at, v)
                    tried += side.k - 1
                    to = int(gain.argmax())
                    if gain[to] > least_gain:
                        self.move(axis, s, to, at, v)
                        moved = True
        return tried


def _start(symbols: list[str], k: int, seed: int) -> np.ndarray:
    return np.array([int(hashlib.md5(f"{s}/{seed}".encode()).hexdigest()[:8], 16) % k for s in symbols], int)


CHAIN = "chain int, mi_start double, mi double, moves long, seconds double, side string, symbol string, cluster int, best double"


def _renumbered(codes: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(the codes that there are, each row's number among them)."""
    there = np.bincount(codes, minlength=size) > 0
    return np.flatnonzero(there), (np.cumsum(there, dtype=np.int32) - 1)[codes]


def _chain(rows: pa.Table, names: list[str], cfg: AnnealConfig) -> pa.Table:
    """One chain over the core counts (chain, x, y, n) in codes: places in ``names``, which are in order, and for neighbours to the right as many more."""
    chain = rows.column("chain")[0].as_py()
    seed, contexts = cfg.seed + chain, [f"{side}:{y}" for side in "LR" for y in names]
    x, y, n = (rows.column(c).to_numpy() for c in ("x", "y", "n"))
    order = np.argsort(x * np.int64(len(contexts)) + y)
    x, y, n = x[order], y[order], n[order].astype(float)
    del rows, order
    (xs, x), (ys, y) = _renumbered(x, len(names)), _renumbered(y, len(contexts))
    xs, ys = [names[k] for k in xs], [contexts[k] for k in ys]
    p = Partition(x, y, n, _start(xs, cfg.kx, seed), _start(ys, cfg.ky, seed), cfg.kx, cfg.ky)
    del x, y, n
    first, began = p.objective(), time.time()
    moves = p.anneal(cfg, seed) + p.quench(cfg.least_gain)
    took, last = time.time() - began, p.objective()
    # what the best single move of each symbol would still gain: not above 0 at a local optimum
    best = [[float(p.gains(axis, s, *p.row(axis, s)).max()) for s in range(side.size)] for axis, side in enumerate(p.sides)]
    out = [("X", s, int(c), g) for s, c, g in zip(xs, p.sides[0].cluster, best[0], strict=True)] + [(s[:1], s[2:], int(c), g) for s, c, g in zip(ys, p.sides[1].cluster, best[1], strict=True)]
    del p
    let_go()
    types = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "string": pa.string()}
    columns = zip(*[(chain, first, last, moves, took, *r) for r in out], strict=True)
    return pa.table({c: pa.array(v, types[t]) for (c, t), v in zip((c.split() for c in CHAIN.split(", ")), columns, strict=True)})


def chains(cooc: DataFrame, names: list[str], cfg: AnnealConfig) -> DataFrame:
    """(``CHAIN``) of all chains over the counts (x, side, y, n) between ``names``.

    A chain has all its counts in one task, so they are sent as codes of 4 bytes; there are at most ``2 * len(names) ** 2`` of them, however large the corpus.
    """
    spark, names = cooc.sparkSession, sorted(names)
    ship(spark)
    codes = spark.createDataFrame(list(enumerate(names)), "code int, term string")
    of = lambda c: F.broadcast(codes.select(F.col("term").alias(c), F.col("code").alias(f"{c}_code")))
    y = F.col("y_code") + F.when(F.col("side") == "R", len(names)).otherwise(0)
    core = cooc.join(of("x"), "x").join(of("y"), "y").select(F.explode(F.sequence(F.lit(0), F.lit(cfg.restarts - 1))).alias("chain"), F.col("x_code").alias("x"), y.cast("int").alias("y"), "n")
    return core.groupBy("chain").applyInArrow(lambda rows: _chain(rows, names, cfg), CHAIN)


#: Tokens of a block of documents, unless one has more.
BLOCK = 65_536
BLOCKS = "own boolean, words array<string>, counts array<int>, codes array<int>"


def _list(values: pa.Array) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)


def _blocks(batch: pa.RecordBatch, most: int = BLOCK) -> Iterator[pa.RecordBatch]:
    for own in (False, True):
        lists = batch.column("terms").filter(pc.equal(batch.column("own"), own))
        sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(int)
        ends, k = np.cumsum(sizes), 0
        while k < len(sizes):
            n = max(k + 1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + most, "right")))
            flat = lists.slice(k, n - k).flatten().dictionary_encode()
            codes = np.full(len(flat) + n - k, -1, np.int32)
            codes[np.arange(len(flat)) + np.repeat(np.arange(n - k), sizes[k:n])] = flat.indices.to_numpy()
            counts = np.bincount(codes[codes >= 0], minlength=len(flat.dictionary)).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array([own]), _list(flat.dictionary), _list(pa.array(counts)), _list(pa.array(codes))], names=["own", "words", "counts", "codes"])
            k = n


def blocks(terms: DataFrame) -> DataFrame:
    """The documents by blocks, in one narrow pass: the terms of a block once with their counts, and each document's places in them, -1 behind it."""
    ship(terms.sparkSession)
    small_batches(terms.sparkSession)
    own = F.col("own") if "own" in terms.columns else F.lit(False)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from _blocks(batch)
            del batch
        let_go()

    return terms.select("terms", own.alias("own")).mapInArrow(run, BLOCKS)


#: Pairs of codes that a task holds before it merges them.
MOST_PAIRS = 2_000_000


def _merged(held: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, of = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
    return keys, np.bincount(of, np.concatenate([n for _, n in held]), len(keys)).astype(np.int64)


def block_counts(coded: DataFrame, ys: list[str], xs: list[str] | None = None) -> DataFrame:
    """The rows of ``neighbour_counts`` from blocks, for neighbours in ``ys``, and for terms in ``xs`` where they are given."""
    ship(coded.sparkSession)
    small_batches(coded.sparkSession)
    shared = coded.sparkSession.sparkContext.broadcast((ys, xs))
    size = len(ys)

    def named(names: pa.Array, known: pa.Array, keys: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        side = pa.array(["R", "L"]).take(pa.array(keys // size % 2))
        return pa.RecordBatch.from_arrays([names.take(pa.array(keys // (2 * size))), side, known.take(pa.array(keys % size)), pa.array(n, pa.int64())], names=["x", "side", "y", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ys, xs = shared.value
        known, wanted, held, rows = pa.array(ys, pa.string()), pa.array(xs, pa.string()) if xs is not None else None, [], 0
        place = lambda words, of: np.append(pc.fill_null(pc.index_in(words, value_set=of), -1).to_numpy(zero_copy_only=False).astype(np.int64), -1)
        for batch in batches:
            for k in range(batch.num_rows):
                words, codes = batch.column("words")[k].values.cast(pa.string()), batch.column("codes")[k].values.to_numpy()
                # the last place stands for what is behind a document
                y, x = place(words, known), place(words, wanted) if wanted is not None else np.append(np.arange(len(words)), -1)
                a, b = codes[:-1], codes[1:]
                both = [(x[p] * 2 + side) * size + y[q] for side, p, q in ((0, a, b), (1, b, a)) for ok in ((x[p] >= 0) & (y[q] >= 0),) for p, q in ((p[ok], q[ok]),)]
                keys, n = np.unique(np.concatenate(both), return_counts=True)
                if wanted is None:
                    yield named(words, known, keys, n)
                    continue
                held.append((keys, n))
                rows += len(keys)
                if rows > MOST_PAIRS:
                    held = [_merged(held)]
                    rows = len(held[0][0])
                    if 2 * rows > MOST_PAIRS:
                        yield named(wanted, known, *held[0])
                        held, rows = [], 0
        if held:
            yield named(wanted, known, *_merged(held))
        del held
        let_go()

    counts = coded.select("words", "codes").mapInArrow(run, "x string, side string, y string, n long")
    return counts.groupBy("x", "side", "y").agg(F.sum("n").alias("n"))


#: Terms that are looked up while pairs are counted; where more are wanted, all are counted and the others left out after.
MOST_WANTED = 200_000


def cocluster(terms: DataFrame, top: int, cfg: AnnealConfig, tail: bool | str = True) -> tuple[DataFrame, DataFrame | None, DataFrame]:
    """(core: side, symbol, cluster, best; tail: term, cluster; scores: chain, mi_start, mi, moves, seconds): the frequent symbols by annealing, other terms after.

    The core has at most ``top`` terms and twice as many contexts; its counts go as they are to
    the tasks of the chains, one each, and nothing of them to the driver.  A tail "own" has only the terms
    of documents marked ``own``; a term's cluster doesn't depend on which others there are.
    """
    spark = terms.sparkSession
    ship(spark)
    coded = written(blocks(terms), group_mb=16)
    counts = written(coded.select("own", F.inline(F.arrays_zip("words", "counts"))).groupBy(F.col("words").alias("term")).agg(F.sum("counts").alias("n"), F.max("own").alias("own")))
    vocab = cut(counts.select("term", "n").orderBy(F.desc("n"), "term").limit(top))
    names = vocab.select(F.col("term").alias("x"))
    ys, xs, own = [r.x for r in names.collect()], None, counts.filter("own").select(F.col("term").alias("x"))
    if tail is not True:
        more = [r.x for r in own.limit(MOST_WANTED + 1).collect()] if tail else []
        xs = sorted({*ys, *more}) if len(more) <= MOST_WANTED else None
    cooc = written(block_counts(coded, ys, xs))
    runs = cut(chains(cooc, ys, cfg))
    scores = runs.groupBy("chain").agg(*[F.first(c).alias(c) for c in ("mi_start", "mi", "moves", "seconds")])
    best = scores.orderBy(F.desc("mi"), "chain").limit(1).select("chain")
    mine = runs.join(F.broadcast(best), "chain", "left_semi").select("side", "symbol", "cluster", "best")
    if not tail:
        return mine, None, scores
    others = cooc.join(F.broadcast(names), "x", "left_anti")
    if tail is not True and xs is None:
        others = merged(others, own, "x", "left_semi")
    return mine, assign_tail(others, mine, cooc, cfg.kx), scores


def assign_tail(cooc_tail: DataFrame, core: DataFrame, cooc: DataFrame, kx: int) -> DataFrame:
    """(term, cluster): the cluster that adds most to the objective, contexts held fixed.

    The cluster table goes to the workers; a term's counts by cluster of contexts meet in one row, and its gains for all
    clusters are worked out there, so what is shuffled doesn't grow with ``kx``.
    """
    ship(cooc.sparkSession)
    ctx = F.broadcast(core.filter("side <> 'X'").select("side", F.col("symbol").alias("y"), F.col("cluster").alias("cy")))
    folded = cooc_tail.join(ctx, ["side", "y"]).select("x", "cy", "n").repartition("x").groupBy("x", "cy").agg(F.sum("n").alias("v"))
    lists = folded.groupBy(F.col("x").alias("term")).agg(F.array_sort(F.collect_list(F.struct("cy", "v"))).alias("row")).select("term", F.col("row.cy").alias("cy"), F.col("row.v").alias("v"))
    named = F.broadcast(core.filter("side = 'X'").select(F.col("symbol").alias("x"), F.col("cluster").alias("cx")))
    cells = cooc.join(named, "x").join(ctx, ["side", "y"]).groupBy("cx", "cy").agg(F.sum("n").alias("n")).collect()
    ky = 1 + (core.filter("side <> 'X'").agg(F.max("cluster")).first()[0] or 0)
    table = np.zeros((kx, ky))
    for r in cells:
        table[r.cx, r.cy] = r.n
    return lists.mapInPandas(lambda frames: (_assigned(rows, table) for rows in frames), "term string, cluster int")


def _assigned(rows: pd.DataFrame, table: np.ndarray, most: int = 20_000) -> pd.DataFrame:
    """(term, cluster) of (term, cy, v); ``most`` counts at a time."""
    parts, sums, of = _f(table), table.sum(1)[:, None], []
    size = rows.cy.map(len).to_numpy(int)
    cut_at = np.flatnonzero(np.diff((np.cumsum(size) - 1) // most, prepend=-1)) if len(rows) else np.zeros(0, int)
    for a, b in zip(cut_at, np.append(cut_at[1:], len(rows)), strict=True):
        cy, v = np.concatenate(rows.cy.iloc[a:b].to_list()).astype(int), np.concatenate(rows.v.iloc[a:b].to_list()).astype(float)
        first = np.cumsum(size[a:b]) - size[a:b]
        s = np.add.reduceat(v, first)
        gain = np.add.reduceat(_f(table[:, cy] + v) - parts[:, cy], first, axis=1) - (_f(sums + s) - _f(sums))
        of.append(np.round(gain, 9).argmax(0))
    return pd.DataFrame({"term": rows.term, "cluster": np.concatenate(of) if of else np.zeros(0, int)})


def top_members(clusters: DataFrame, vocab: DataFrame, n: int = 4) -> DataFrame:
    """(cluster, members): the most frequent terms of each cluster."""
    w = Window.partitionBy("cluster").orderBy(F.desc("n"), "term")
    ranked = clusters.join(vocab, "term").withColumn("k", F.row_number().over(w)).filter(F.col("k") <= n)
    return ranked.groupBy("cluster").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "term"))), lambda x: x["term"]), " ").alias("members"))

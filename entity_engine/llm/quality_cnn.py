"""A quality classifier: a convolutional network over bytes, in numpy.

Every byte has a learned code; learned filters of eight bytes move by four over the
text.  Chunks of 256 bytes overlap by half and cover the whole text; each filter's
greatest activation in a chunk is what the chunk is known by.  A learned layer makes
of these the chunk's traits, and the traits' mean over the chunks and a last learned
layer give the probability.  Nothing but bytes goes in; codes, filters and layers
start from a fixed seed and are trained together.

Training takes at most ``SAMPLES`` labelled documents of each label, those with
the least hash of their id, and up to ``PIECES`` pieces of ``PIECE`` bytes of each.
It runs on the driver.

Edge cases: a null or empty text is scored from the bias; very long texts are scored
whole, by blocks of ``STEP`` bytes; documents labelled both ways aren't learned from,
and of equal hashes the lesser id goes first; without labels of both kinds every score
is the labels' mean (0.5 without any); repeated rows are scored alike; no documents
give no rows; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .common import map_arrow
from .language_id import held_out

SAMPLES = 1200
PIECE, PIECES = 1024, 2
WIDTH, STRIDE, CODE, FILTERS, TRAITS = 8, 4, 8, 32, 16
#: Half a chunk, in windows.
HALF = 32
EPOCHS, BATCH, RATE = 10, 64, 0.01
#: Bytes of text that go through the network at a time; whole half chunks.
STEP = 1 << 18


@dataclass
class Grid:
    """Texts laid out on a grid of four bytes, with zeros after each: first cell and number of cells of each."""

    data: np.ndarray
    first: np.ndarray
    count: np.ndarray


def lay_out(data: np.ndarray, off: np.ndarray) -> Grid:
    n = np.diff(off)
    cells = -(-n // STRIDE) + WIDTH // STRIDE
    first = np.concatenate([[0], np.cumsum(cells)])
    flat = np.zeros(first[-1] * STRIDE + WIDTH, np.uint8)
    flat[np.arange(len(data)) + np.repeat(first[:-1] * STRIDE - off[:-1], n)] = data
    return Grid(flat, first, -(-n // STRIDE))


def windows(g: Grid, code: np.ndarray) -> np.ndarray:
    """One row for each cell: the codes of eight bytes, and one."""
    cells = g.first[-1]
    half = code[g.data[: (cells + 1) * STRIDE]].reshape(-1, STRIDE * CODE)
    return np.concatenate([half[:cells], half[1 : cells + 1], np.ones((cells, 1), np.float32)], 1)


def halves(g: Grid) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First cell, cell after the last and text of each half chunk."""
    number = -(-g.count // HALF)
    doc = np.repeat(np.arange(len(number)), number)
    k = np.arange(len(doc)) - np.repeat(np.cumsum(number) - number, number)
    start = g.first[doc] + k * HALF
    return start, np.minimum(start + HALF, (g.first[:-1] + g.count)[doc]), doc


def chunks(doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last half of each chunk: every half with the next one of its text; a lone half is a chunk."""
    pair = np.append(doc[1:] == doc[:-1], False)
    lone = ~pair & ~np.append(False, pair[:-1])
    a = np.flatnonzero(pair | lone)
    return a, a + pair[a]


@dataclass
class Network:
    """Learned arrays: codes of bytes, filters, the layer of traits (its last row is added) and the last layer."""

    code: np.ndarray
    filters: np.ndarray
    layer: np.ndarray
    out: np.ndarray
    bias: float

    @classmethod
    def start(cls, seed: int = 5) -> Network:
        rnd = np.random.default_rng(seed)
        code = rnd.normal(0, 0.3, (256, CODE)).astype(np.float32)
        code[0] = 0
        return cls(code, rnd.normal(0, 0.15, (WIDTH * CODE + 1, FILTERS)).astype(np.float32), rnd.normal(0, 0.2, (FILTERS + 1, TRAITS)).astype(np.float32), rnd.normal(0, 0.2, TRAITS).astype(np.float32), 0.0)

    def pooled(self, g: Grid) -> tuple[np.ndarray, np.ndarray]:
        """Greatest activations of each chunk, and its text."""
        act = np.maximum(windows(g, self.code) @ self.filters, 0)
        start, end, doc = halves(g)
        if not len(doc):
            return np.zeros((0, FILTERS), np.float32), doc
        most = np.maximum.reduceat(np.concatenate([act, np.zeros((1, FILTERS), np.float32)]), np.stack([start, end], 1).ravel())[::2]
        a, b = chunks(doc)
        return np.maximum(most[a], most[b]), doc[a]

    def traits(self, most: np.ndarray) -> np.ndarray:
        return np.maximum(most @ self.layer[:-1] + self.layer[-1], 0)

    def describe(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Mean traits of a text's chunks."""
        total, n = np.zeros((len(off) - 1, TRAITS)), np.zeros(len(off) - 1)
        half = HALF * STRIDE
        for a, b in tn.pieces(off, STEP):
            low, high = int(off[a]), int(off[b])
            # a text longer than a block goes through in blocks that share a half chunk
            cuts = range(low, max(low + 1, high - half), STEP - half) if b == a + 1 and high - low > STEP else [low]
            for at in cuts:
                to = min(at + STEP, high) if len(cuts) > 1 else high
                most, doc = self.pooled(lay_out(data[at:to], off[a : b + 1] - low if len(cuts) == 1 else np.array([0, to - at])))
                np.add.at(total, a + doc, self.traits(most))
                np.add.at(n, a + doc, 1)
        return total / np.maximum(n, 1)[:, None]

    def score(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        z = self.describe(data, off) @ self.out + self.bias
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))

    def train(self, pieces: list[list[bytes]], y: np.ndarray, seed: int = 6) -> Network:
        """Adam on the cross-entropy of each text's probability, from its pieces."""
        rnd = np.random.default_rng(seed)
        params = [self.code, self.filters, self.layer, self.out, np.array([self.bias], np.float32)]
        m, v, t = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
        for _ in range(EPOCHS):
            order = rnd.permutation(len(pieces))
            for k in range(0, len(order), BATCH):
                some = order[k : k + BATCH]
                t += 1
                for i, grad in enumerate(self._gradient([pieces[x] for x in some], y[some])):
                    m[i] = 0.9 * m[i] + 0.1 * grad
                    v[i] = 0.999 * v[i] + 0.001 * grad**2
                    params[i] = (params[i] - RATE * (m[i] / (1 - 0.9**t)) / (np.sqrt(v[i] / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
                self.code, self.filters, self.layer, self.out, self.bias = *params[:4], float(params[4][0])
        return self

    def _gradient(self, texts: list[list[bytes]], y: np.ndarray) -> tuple[np.ndarray, ...]:
        """Of the loss, for all learned arrays."""
        data, off = joined([p for x in texts for p in x])
        owner = np.repeat(np.arange(len(texts)), [len(x) for x in texts])
        g = lay_out(data, off)
        x = windows(g, self.code)
        act = np.maximum(x @ self.filters, 0)
        start, end, doc = halves(g)
        cell = np.minimum(start[:, None] + np.arange(HALF), end[:, None] - 1)
        best = np.take_along_axis(cell, act[cell].argmax(1), 1)
        a, b = chunks(doc)
        columns = np.arange(FILTERS)
        second = act[best[b], columns] > act[best[a], columns]
        at = np.where(second, best[b], best[a])
        text = owner[doc[a]]
        share = 1 / np.bincount(text, minlength=len(texts))[text]
        most = act[at, columns]
        trait = self.traits(most)
        mean = np.zeros((len(texts), TRAITS))
        np.add.at(mean, text, trait * share[:, None])
        z = mean @ self.out + self.bias
        dz = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / len(texts)
        d_trait = ((dz[text] * share)[:, None] * self.out * (trait > 0)).astype(np.float32)
        d_layer = np.concatenate([most.T @ d_trait, d_trait.sum(0, keepdims=True)])
        d_act = np.zeros_like(act)
        np.add.at(d_act, (at, columns), d_trait @ self.layer[:-1].T)
        d_act *= act > 0
        hot = np.flatnonzero(d_act.any(1))
        d_x = (d_act[hot] @ self.filters.T)[:, : WIDTH * CODE].reshape(-1, CODE)
        byte = np.lib.stride_tricks.sliding_window_view(g.data, WIDTH)[hot * STRIDE].ravel()
        d_code = np.stack([np.bincount(byte, d_x[:, c], 256) for c in range(CODE)], 1).astype(np.float32)
        d_code[0] = 0
        return d_code, x[hot].T @ d_act[hot], d_layer, (mean.T @ dz).astype(np.float32), np.array([dz.sum()], np.float32)


def joined(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text") -> Network | float:
    """A network, or the labels' mean where only one label is there."""
    rank = F.xxhash64(F.col("id").cast("string"), F.lit("quality"))
    usable = labels.filter(~held_out(id_col) & F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).alias("id")).agg(F.min(label_col).alias("y"), F.max(label_col).alias("other"))
    top = lambda k: usable.filter((F.col("y") == k) & (F.col("other") == k)).orderBy(rank, "id").limit(SAMPLES).select("id", "y")
    size = F.length("text")
    piece = F.array(*[F.substr(F.col("text"), F.greatest(F.lit(1), F.floor(size * k / PIECES)).cast("int"), F.lit(PIECE)) for k in range(PIECES)])
    rows = (
        docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).filter(F.col("text").isNotNull() & (size > 0))
        .join(F.broadcast(top(0).unionByName(top(1))), "id")
        .select("y", piece.alias("pieces"), F.crc32(F.col("text")).alias("c"), "id")
        .orderBy("id", "c")
        .limit(4 * SAMPLES)
        .collect()
    )
    y = np.array([r.y for r in rows], float)
    if not len(y) or y.min() == y.max():
        return float(y.mean()) if len(y) else 0.5
    return Network.start().train([[p.encode()[:PIECE] for p in r.pieces] for r in rows], y)


def classify(docs: DataFrame, network: Network | float, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(network)
    chosen = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))

    def fn(batch: pa.RecordBatch) -> dict:
        net = shared.value
        data, off = tn.flat(batch.column("text"))
        score = np.full(batch.num_rows, net) if isinstance(net, float) else net.score(data, off)
        return {"doc_id": batch.column("doc_id"), "score": score}

    return map_arrow(chosen, fn, f"doc_id {dict(docs.dtypes)[id_col]}, score double")


def op9_quality_cnn(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The contract's table."""
    scored = classify(docs, fit(docs, labels))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))

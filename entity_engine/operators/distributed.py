"""Boosting of one list as DataFrame aggregations, for annotated sets too large for one task.

Documents are written once as rows of tokens and true gaps; no row is made for a gap,
and no weights are kept, as those of a document follow from the detectors so far.
A growth step is a narrow pass that sums the weights by element within each batch of
documents and one aggregation over these sums; the driver sees its best row only.
Look-ahead is one.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.wildcards import DEFAULT, holds
from ..plans.joins import merged
from ..plans.lineage import written
from ..shipping import ship
from .boosting import BoostConfig, confidence, score_column

#: Words whose wildcards a worker remembers.
MOST_WORDS = 500_000
_WORDS: dict[str, int] = {}


def windows(tokenized: DataFrame, marks: DataFrame) -> DataFrame:
    """(toks, at): documents with their true gaps; marks(doc_id, gap) are these."""
    own = marks.groupBy("doc_id").agg(F.collect_set(F.col("gap").cast("int")).alias("at"))
    return merged(tokenized.select("doc_id", "toks"), own, "doc_id", "left").select("toks", F.coalesce("at", F.expr("cast(array() as array<int>)")).alias("at"))


def _bits(word: str) -> int:
    """The default wildcards of a token, one bit each."""
    if word not in _WORDS:
        if len(_WORDS) >= MOST_WORDS:
            _WORDS.clear()
        own = set(holds(word))
        _WORDS[word] = sum(1 << k for k, w in enumerate(DEFAULT) if w in own)
    return _WORDS[word]


class _Batch:
    """Tokens of some documents in one row with blanks around, and the gaps between them; ``reach`` offsets beside each gap are there."""

    def __init__(self, toks: pa.ListArray, at: pa.ListArray, reach: int):
        words = toks.flatten().dictionary_encode()
        types = words.dictionary.to_pylist()
        n = toks.value_lengths().to_numpy(zero_copy_only=False).astype(int)
        first = reach + np.cumsum(n + 1) - (n + 1)
        self.tok = np.full(int((n + 1).sum()) + 2 * reach, len(types))
        inside = np.ones(int((n + 1).sum()), bool)
        inside[np.cumsum(n + 1) - 1] = False
        self.gaps = reach + np.arange(len(inside))  # a document's last gap is before the blank behind it
        self.tok[self.gaps[inside]] = words.indices.to_numpy()
        self.y = np.zeros(len(self.gaps), bool)
        true = at.flatten().to_numpy(zero_copy_only=False)
        doc = np.repeat(np.arange(len(n)), at.value_lengths().to_numpy(zero_copy_only=False).astype(int))
        ok = (true >= 0) & (true <= n[doc])
        self.y[first[doc[ok]] + true[ok] - reach] = True
        self.literals, of = np.unique(np.array([t.lower() for t in types] or [""], object), return_inverse=True)
        self.number = {x: k for k, x in enumerate(self.literals)}
        self.of = np.append(of[: len(types)], -1)
        self.bits = np.array([*map(_bits, types), 0], int)

    def at(self, rows: np.ndarray, side: int, k: int) -> np.ndarray:
        return self.tok[self.gaps[rows] - 1 - k if side == 0 else self.gaps[rows] + k]

    def matched(self, parts: tuple[tuple[str, ...], tuple[str, ...]]) -> np.ndarray:
        """Numbers of the gaps that a detector matches; its parts begin next to the gap."""
        rows = np.arange(len(self.gaps))
        for side in (0, 1):
            for k, e in enumerate(parts[side]):
                if e.startswith("<") and len(e) > 1:
                    good = (self.bits >> list(DEFAULT).index(e[1:-1]) & 1).astype(bool)
                else:
                    good = (self.of == self.number[e]) if e in self.number else np.zeros(len(self.of), bool)
                rows = rows[good[self.at(rows, side, k)]]
        return rows

    def sums(self, rows: np.ndarray, w: np.ndarray, side: int, k: int) -> tuple[list[str], np.ndarray, np.ndarray]:
        """(element, positive weight, negative weight) of what is at an offset of some gaps."""
        kind, own, y = self.at(rows, side, k), w[rows], self.y[rows]
        both = [np.bincount(kind[m], own[m], len(self.of)) for m in (y, ~y)]
        wild = [[float(x[(self.bits >> j & 1).astype(bool)].sum()) for j in range(len(DEFAULT))] for x in both]
        p, q = (np.append(np.bincount(self.of[:-1], x[:-1], len(self.literals)), z) for x, z in zip(both, wild, strict=True))
        some = np.flatnonzero(p + q > 0)
        names = [*self.literals, *(f"<{w}>" for w in DEFAULT)]
        return [names[j] for j in some], p[some], q[some]


SUMS = "side int, e string, p double, q double"


def _scored(rows: DataFrame, weight: float, past: list, parts: tuple[tuple[str, ...], tuple[str, ...]], sides: list[int], reach: int) -> DataFrame:
    """(side, e, p, q, s): the extensions of a detector on some sides, with the weights that the detectors so far lead to."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rb in batches:
            b = _Batch(rb.column("toks"), rb.column("at"), reach)
            w = np.full(len(b.gaps), weight)
            for before, conf, total in past:
                hit = b.matched(before)
                w[hit] *= np.where(b.y[hit], math.exp(-conf), math.exp(conf))
                w /= total
            hit = b.matched(parts)
            for side in sides:
                e, p, q = b.sums(hit, w, side, len(parts[side]))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(e), side, np.int32)), pa.array(e, pa.string()), pa.array(p), pa.array(q)], names=["side", "e", "p", "q"])

    sums = rows.mapInArrow(run, SUMS).groupBy("side", "e").agg(F.sum("p").alias("p"), F.sum("q").alias("q")).filter("p > 0")
    return sums.withColumn("s", F.round(score_column(F.col("p"), F.col("q")), 12))


def train_list(rows: DataFrame, cfg: BoostConfig, reach: int = 3) -> list[tuple[int, tuple[str, ...], tuple[str, ...], float]]:
    """(round, left, right, confidence) of each round; rows are ``windows``; ``left`` is in text order."""
    ship(rows.sparkSession)
    rows = written(rows)
    own = F.size(F.filter("at", lambda x: (x >= 0) & (x <= F.size("toks"))))
    gaps, true = rows.agg(F.sum(F.size("toks") + 1), F.sum(own)).first()
    if not true:
        return []
    eps = cfg.smoothing if cfg.smoothing is not None else 1 / (2 * gaps)
    pos, neg = true / gaps, 1 - true / gaps
    past, out = [], []
    for r in range(cfg.rounds):
        parts: tuple[list[str], list[str]] = ([], [])
        now, kept = max(0.0, math.sqrt(pos) - math.sqrt(neg)), None
        while sum(map(len, parts)) < cfg.max_len:
            sides = [k for k, p in enumerate(parts) if len(p) < min(cfg.max_part, reach)]
            if not sides:
                break
            scored = _scored(rows, 1 / gaps, list(past), (tuple(parts[0]), tuple(parts[1])), sides, reach)
            best = scored.orderBy(F.desc("s"), "side", "e").limit(1).collect()
            if not best or best[0].s <= now + cfg.min_gain:
                break
            b = best[0]
            parts[b.side].append(b.e)
            now, kept = b.s, b
        if kept is None or (conf := confidence(kept.p, kept.q, eps)) <= 0:
            break
        out.append((r, tuple(reversed(parts[0])), tuple(parts[1]), conf))
        p, q = kept.p * math.exp(-conf), kept.q * math.exp(conf)
        total = pos - kept.p + p + neg - kept.q + q
        pos, neg = (pos - kept.p + p) / total, (neg - kept.q + q) / total
        past.append(((tuple(parts[0]), tuple(parts[1])), conf, total))
    return out

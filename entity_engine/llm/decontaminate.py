"""Benchmark passages in documents, found by an edit-distance embedding and bit sampling.

Both sides are sequences of words (letters and digits, ASCII case folded).  A
random walk over a sequence copies its word at each step and moves on by a coin
that depends on the word and the step; sequences a small edit distance apart
walk to a small Hamming distance.  Each repetition has its own coins and keeps a
few sampled steps as a bucket; two windows that agree in one are candidates, and
the exact edit distance decides.  The number of repetitions follows from the
recall aimed at (``repetitions``).

An item is indexed by windows over the whole of it, each of at most half its
words (by power of two, eight at least) and half a window apart, with their places
in the item; a hit of any one leads to the verification of the whole item, so edits
that crowd in one part leave the windows of another.  An item of m words may differ
by ``0.2 m`` edits.  One of its windows side by side holds no more than its share of
these, which leaves three of its words in a row, or else (short items) three words in
a row are left somewhere in the item; so only windows that fit to three words in a row
of an item are embedded, and nothing within the distance is lost by that.

The items are collected in blocks of at most ``BLOCK`` and broadcast; documents
are scanned once for each block, without any shuffle.

Edge cases: items of fewer than three words are ignored; items of fewer than
eight must occur as they are; null or empty texts hold nothing; repeated rows and
repeated items each count; very long texts are searched whole, by pieces of texts; of
places with equally few edits the first is told; no documents or no items give no rows;
other columns are ignored (``remove_contaminated`` keeps them, whatever their names).
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .common import fresh, map_arrow

BLOCK = 20_000
EDITS = 0.2
LEAST = 3
SAMPLED = 2
RECALL = 0.95
#: Chance that one sampled step agrees for windows at the full distance, taken low.
AGREE = 0.5
SIZES = (3, 4, 8, 16, 32, 64)
FILTER_BITS = 22


def allowed(m: int) -> int:
    return int(EDITS * m) if m >= 8 else 0


def repetitions(recall: float = RECALL, agree: float = AGREE, sampled: int = SAMPLED) -> int:
    """Repetitions after which a pair that agrees in a step with this chance has met at least once with this recall."""
    return math.ceil(math.log(1 - recall) / math.log(1 - agree**sampled))


def walk(windows: np.ndarray, repetition: int, steps: np.ndarray) -> np.ndarray:
    """The embedding of each window (rows of word hashes) at the given steps."""
    coin = tn.mix(np.arange(3 * windows.shape[1], dtype=np.uint64) + np.uint64(repetition << 20) + np.uint64(77))
    at = np.zeros(len(windows), np.int64)
    padded = np.concatenate([windows, np.zeros((len(windows), 1), np.uint64)], 1)
    rows, out = np.arange(len(windows)), []
    last = int(steps.max())
    keep = set(steps.tolist())
    for t in range(last + 1):
        word = padded[rows, at]
        if t in keep:
            out.append(word)
        at = np.minimum(at + (tn.mix(word ^ coin[t]) >> np.uint64(63)).astype(np.int64), windows.shape[1])
    return np.stack(out, 1)


def sampled_steps(size: int, repetition: int, count: int = SAMPLED) -> np.ndarray:
    """Which steps a repetition keeps: from the first twice the window's length, where most walks still move."""
    rnd = np.random.default_rng(1000 * size + repetition)
    return np.sort(rnd.choice(2 * size, count, replace=False))


def buckets(windows: np.ndarray, size: int, repetition: int) -> np.ndarray:
    kept = walk(windows[:, :size], repetition, sampled_steps(size, repetition))
    out = np.full(len(kept), repetition + 1, np.uint64)
    for col in kept.T:
        out = tn.mix(out ^ col) * np.uint64(tn.BASE)
    return tn.mix(out)


@dataclass
class Table:
    """The windows of one size: buckets by repetition with the window of each, and where a window may start, counted back from a gram."""

    item: np.ndarray
    place: np.ndarray
    reps: list[tuple[np.ndarray, np.ndarray]]
    grams: np.ndarray
    low: np.ndarray
    high: np.ndarray

    def starts(self, gram: np.ndarray, at: np.ndarray, w: tn.Words) -> np.ndarray:
        """Words of the texts where a window may start, as covered by ranges."""
        place = np.searchsorted(self.grams, gram)
        place[place == len(self.grams)] = 0
        true = self.grams[place] == gram
        place, at = place[true], at[true]
        doc = w.doc[at]
        first = np.clip(at - self.high[place], w.first[doc], w.first[doc + 1] - 1)
        last = np.clip(at - self.low[place], w.first[doc], w.first[doc + 1] - 1)
        cover = np.zeros(len(w.start) + 1, np.int64)
        np.add.at(cover, first, 1)
        np.add.at(cover, last + 1, -1)
        return np.flatnonzero(np.cumsum(cover[:-1]) > 0)


@dataclass
class Items:
    """One block of items, indexed."""

    ids: list
    words: list[np.ndarray]
    bitmap: np.ndarray
    tables: dict[int, Table]

    @classmethod
    def of(cls, rows: list[tuple[object, str]]) -> Items:
        data, off = tn.flat(pa.array([t or "" for _, t in rows], pa.large_string()))
        w = tn.words(data, off, gap=tn.NOT_WORD, fold=True)
        seqs = [w.hash[w.first[k] : w.first[k + 1]] for k in range(len(rows))]
        use = [k for k, s in enumerate(seqs) if len(s) >= LEAST]
        ids, words = [rows[k][0] for k in use], [seqs[k] for k in use]
        gram, at = tn.grams(w, LEAST)
        of_word = np.zeros(len(w.start) + 1, np.uint64)
        of_word[at] = gram
        bitmap = np.zeros(1 << FILTER_BITS, bool)
        bitmap[(gram >> np.uint64(64 - FILTER_BITS)).astype(np.int64)] = True
        tables: dict[int, Table] = {}
        for size in SIZES:
            of = [k for k, s in enumerate(words) if size_of(len(s)) == size]
            if not of:
                continue
            item, place, keys, low, high = [], [], [], [], []
            for k in of:
                m = len(words[k])
                first = int(w.first[use[k]])
                shift, inside = reach(m, size)
                for p in places(m, size):
                    item.append(k)
                    place.append(p)
                    a, z = (p, p + size - LEAST + 1) if inside else (0, m - LEAST + 1)
                    keys.append(of_word[first + a : first + z])
                    back = np.arange(a, z) - p
                    low.append(back - shift)
                    high.append(back + shift)
            key, inverse = np.unique(np.concatenate(keys), return_inverse=True)
            least, most = np.full(len(key), 1 << 40, np.int64), np.full(len(key), -(1 << 40), np.int64)
            np.minimum.at(least, inverse, np.concatenate(low))
            np.maximum.at(most, inverse, np.concatenate(high))
            windows = np.stack([words[k][p : p + size] for k, p in zip(item, place, strict=True)])
            reps = []
            for r in range(repetitions()):
                b = buckets(windows, size, r)
                order = np.argsort(b, kind="stable")
                reps.append((b[order], order))
            tables[size] = Table(np.array(item), np.array(place), reps, key, least, most)
        return cls(ids, words, bitmap, tables)

    def search(self, data: np.ndarray, off: np.ndarray) -> list[tuple[int, int, int, int, int]]:
        """(text, item, edits, first word, words of the match) of every passage found."""
        if not self.tables or not len(data):
            return []
        w = tn.words(data, off, gap=tn.NOT_WORD, fold=True)
        gram, at = tn.grams(w, LEAST)
        hit = np.flatnonzero(self.bitmap[(gram >> np.uint64(64 - FILTER_BITS)).astype(np.int64)])
        if not len(hit):
            return []
        gram, at = gram[hit], at[hit]
        padded = np.concatenate([w.hash, np.zeros(SIZES[-1], np.uint64)])
        seen: set[tuple[int, int, int]] = set()
        out: dict[tuple[int, int], tuple[int, int, int]] = {}
        for size, table in self.tables.items():
            start = table.starts(gram, at, w)
            if not len(start):
                continue
            doc = w.doc[start]
            windows = padded[start[:, None] + np.arange(size)]
            windows[start[:, None] + np.arange(size) >= w.first[doc + 1][:, None]] = 0
            for r, (keys, order) in enumerate(table.reps):
                b = buckets(windows, size, r)
                lo, hi = np.searchsorted(keys, b, "left"), np.searchsorted(keys, b, "right")
                for k in np.flatnonzero(hi > lo):
                    for x in order[lo[k] : hi[k]].tolist():
                        item = int(table.item[x])
                        m = len(self.words[item])
                        key = (int(doc[k]), item, (int(start[k]) - int(table.place[x])) // m)
                        if key in seen:
                            continue
                        seen.add(key)
                        # the whole cell of starts is verified at once
                        slack = allowed(m)
                        a = max(int(w.first[doc[k]]), key[2] * m - slack)
                        z = min(int(w.first[doc[k] + 1]), key[2] * m + 2 * m + 2 * slack)
                        found = best_match(self.words[item], w.hash[a:z], slack)
                        if found is not None:
                            old = out.get(key[:2])
                            new = (found[0], a + found[1] - int(w.first[doc[k]]), found[2])
                            if old is None or new < old:
                                out[key[:2]] = new
        return [(d, i, *x) for (d, i), x in sorted(out.items())]


def size_of(m: int) -> int:
    """Words of the windows of an item: at most half of it, or all but a few of a short one."""
    return max(s for s in SIZES if s <= (m // 2 if m >= 16 else m))


def places(m: int, size: int) -> list[int]:
    """Where the windows of an item start: half a window apart, the last one at its end."""
    return sorted({*range(0, m - size + 1, max(1, size // 2)), m - size})


def reach(m: int, size: int) -> tuple[int, bool]:
    """How far edits may shift a window against a gram, and whether grams inside the window will do.

    Of the windows side by side one holds no more than its share of the edits;
    the grams inside will do if these leave three words in a row.
    """
    share = allowed(m) // (m // size)
    return (share, True) if size - share > (LEAST - 1) * (share + 1) else (allowed(m), False)


def best_match(item: np.ndarray, text: np.ndarray, most: int) -> tuple[int, int, int] | None:
    """(edits, first word, words): the part of ``text`` nearest to ``item`` in edit distance, if within ``most``."""
    held = set(text.tolist())
    if sum(x in held for x in item.tolist()) < len(item) - most:
        return None
    n = len(text)
    span = np.arange(n + 1)
    cost, origin = np.zeros(n + 1, np.int64), span.copy()
    scale = n + 1
    now = cost * scale + (n - origin)  # less is better: fewer edits, then a later start
    for word in item:
        side = now[:-1] + np.where(text == word, 0, scale)
        new = now + scale
        new[1:] = np.minimum(new[1:], side)
        now = np.minimum.accumulate(new - span * scale) + span * scale
    end = int(np.argmin(now))
    edits, start = int(now[end] // scale), n - int(now[end] % scale)
    return (edits, start, end - start) if edits <= most else None


def find_passages(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """(doc_id, item_id, edits, first_word, n_words): each item that a document holds, with its best place."""
    spark = docs.sparkSession
    kinds = f"doc_id {dict(docs.dtypes)[id_col]}, item_id {dict(benchmark.dtypes)[item_col]}, edits int, first_word long, n_words int"
    chosen = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    items = benchmark.select(F.col(item_col).alias("item_id"), F.col(item_text_col).alias("text"))
    blocks = max(1, -(-items.count() // BLOCK))
    out = None
    for b in range(blocks):
        part = items if blocks == 1 else items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b)
        index = spark.sparkContext.broadcast(Items.of([(r.item_id, r.text) for r in part.collect()]))

        def fn(batch: pa.RecordBatch, index=index) -> dict:
            data, off = tn.flat(batch.column("text"))
            rows = []
            for a, z in tn.pieces(off):
                rows += [(a + d, *x) for d, *x in index.value.search(data[off[a] : off[z]], off[a : z + 1] - off[a])]
            ids, names = batch.column("doc_id"), index.value.ids
            return {
                "doc_id": ids.take(pa.array([r[0] for r in rows], pa.int64())), "item_id": [names[r[1]] for r in rows], "edits": [r[2] for r in rows],
                "first_word": [r[3] for r in rows], "n_words": [r[4] for r in rows],
            }

        found = map_arrow(chosen, fn, kinds)
        out = found if out is None else out.unionByName(found)
    return out


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The documents that hold no item."""
    (k_id,) = fresh(docs.columns, "k_id")
    held = find_passages(docs, benchmark, id_col=id_col).select(F.col("doc_id").alias(k_id)).distinct()
    return docs.join(held, F.col(id_col).eqNullSafe(F.col(k_id)), "left_anti")


def op10_decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The registered table: a row for each document and the item it holds."""
    return find_passages(docs, benchmark)

"""Jaccard self-join of word n-gram sets by an R-tree over count vectors.

A document is the set of its distinct n-word shingles, as 64-bit hashes.  Hashing
the shingles into groups makes it a point of group counts, and the sum of
coordinate minima of two points bounds the overlap of their sets.  An R-tree over
the points finds, for each document, the entries whose bound reaches what the
threshold needs; the survivors are verified on the sets themselves.

At scale the tree can't be one:

1.  Equal sets become one representative (the least id).
2.  Two sets within the threshold share a shingle among their first ``n -
    ceil(t n) + 1`` in any common order.  The order here is by hash with shingles
    that a sample found frequent last (which order is used changes no result).
    Representatives that share such a shingle are paired.  The number of prefix
    shingles that a pair shares and what is left after the prefix bound its
    overlap, so pairs that share a passage only go here.  The owners of a shingle
    with more than ``PAIRED`` of them are not paired: a search from owner to owner
    over the pairs that the same bound allows gives a forest of them.  Connected
    components of all these pairs are the blocks: no link leaves a block.
3.  The sets of each block with more than one member meet in one task, which
    builds the tree and joins.  Two members that are already connected needn't be
    compared, so a group of copies takes few comparisons and gives a forest of
    links instead of all pairs.
4.  A block too large for a task is cut into parts by size class and hash; pairs of
    parts are joined, and only those of the same or of neighbouring size classes,
    as others can't reach the threshold.
5.  Components of the verified links are the result.

Nothing is capped or sampled away: frequent shingles only go to the end of the
order.  Only ids and hashes are shuffled, and texts once where they are too many
for a broadcast of the members' ids.

Edge cases: a text of fewer than n words is one shingle, the whole sequence; a
null text or one without words has an empty set and is linked with nothing;
repeated rows are equal sets; a null id is one component of its own and is never
linked; ids that aren't whole numbers are refused; very long texts give large sets,
which are cut from none; of equal texts the least id stands for all; no documents give
no rows; other columns are ignored (``deduplicate`` keeps them, whatever their names).
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..shipping import ship
from . import textnum as tn
from .common import checkpointed, fresh, let_go, map_arrow, pa_schema
from .graph import components

WORDS = 5
THRESHOLD = Fraction(3, 4)
#: One in so many documents is looked at for frequent shingles, and at most so many are put last.
SAMPLE = 16
FREQUENT = 1 << 18
#: Owners of a shingle that are all paired.
PAIRED = 32
#: Members whose ids are broadcast to find their texts, counted by the parts that each goes to (16 bytes a part).
BROADCAST_PARTS = 1_000_000
#: Shingles and members of one part of a block.
PART_SHINGLES = 1_500_000
PART_MEMBERS = 2_000
GROUPS = 64
LEAF = 16
FANOUT = 16


def shingle_sets(texts: pa.Array, size: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all texts, one after another, and their offsets."""
    data, off = tn.flat(texts)
    sets, counts = [], []
    for a, b in tn.pieces(off):
        part = data[off[a] : off[b]]
        w = tn.words(part, off[a : b + 1] - off[a], fold=True)
        gram, at = tn.grams(w, size)
        doc = w.doc[at] if len(at) else np.zeros(0, np.int64)
        n = np.diff(w.first)
        short = np.flatnonzero((n > 0) & (n < size))
        if len(short):
            whole = [tn.mix(np.array([_sequence(w.hash[w.first[d] : w.first[d + 1]])], np.uint64))[0] for d in short]
            gram, doc = np.concatenate([gram, np.array(whole, np.uint64)]), np.concatenate([doc, short])
        order = np.lexsort((gram, doc))
        gram, doc = gram[order], doc[order]
        new = np.ones(len(gram), bool)
        new[1:] = (gram[1:] != gram[:-1]) | (doc[1:] != doc[:-1])
        sets.append(gram[new])
        counts.append(np.bincount(doc[new], minlength=b - a))
    total = np.concatenate([[0], *counts]).astype(np.int64)
    return (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), np.cumsum(total)


def _sequence(hashes: np.ndarray) -> int:
    out = len(hashes)
    for h in hashes.tolist():
        out = (out * tn.BASE + h) & (2**64 - 1)
    return out


def least_overlap(n: int, threshold: Fraction) -> int:
    """Overlap that a set of n needs with any set within the threshold."""
    return -(-n * threshold.numerator // threshold.denominator)


def frequent_shingles(docs: DataFrame, size: int) -> np.ndarray:
    """The most frequent shingles of a sample of documents, sorted; a bounded number."""
    sample = docs.filter(F.pmod(F.xxhash64(F.col("id").cast("string"), F.lit("sample")), F.lit(SAMPLE)) == 0).select("text")

    def fn(batch: pa.RecordBatch) -> dict:
        return {"shingle": pa.array(tn.signed(shingle_sets(batch.column(0), size)[0]))}

    rows = map_arrow(sample, fn, "shingle long", rows=512).groupBy("shingle").count().filter("count >= 3").orderBy(F.desc("count"), "shingle").limit(FREQUENT).collect()
    return np.sort(np.array([r.shingle for r in rows], np.int64).view(np.uint64))


class Tree:
    """An R-tree over count vectors, bulk-loaded in the order of sketches so that like sets share leaves."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray, order: np.ndarray):
        self.order = order
        self.levels = []
        high, low_n, high_n = points[order], sizes[order], sizes[order]
        for fan in (LEAF, FANOUT, FANOUT):
            starts = np.arange(0, len(high), fan)
            high, low_n, high_n = np.maximum.reduceat(high, starts), np.minimum.reduceat(low_n, starts), np.maximum.reduceat(high_n, starts)
            self.levels.append((fan, high, low_n, high_n))
        self.points, self.sizes = points, sizes

    def search(self, point: np.ndarray, n: int, threshold: Fraction) -> np.ndarray:
        """Entries whose bound reaches the least overlap with a set of n."""
        p, q = threshold.numerator, threshold.denominator
        nodes = np.arange(len(self.levels[-1][1]))
        for depth in range(len(self.levels) - 1, -1, -1):
            fan, high, low_n, high_n = self.levels[depth]
            nodes = nodes[(high_n[nodes] * q >= n * p) & (low_n[nodes] * p <= n * q)]
            if len(nodes):
                bound = np.minimum(high[nodes], point).sum(1)
                nodes = nodes[bound * (p + q) >= p * (n + np.maximum(low_n[nodes], -(-n * p // q)))]
            below = len(self.levels[depth - 1][1]) if depth else len(self.order)
            nodes = (nodes[:, None] * fan + np.arange(fan)).ravel()
            nodes = nodes[nodes < below]
        found = self.order[nodes]
        m = self.sizes[found]
        found = found[(m * q >= n * p) & (m * p <= n * q)]
        bound = np.minimum(self.points[found], point).sum(1)
        return found[bound * (p + q) >= p * (n + self.sizes[found])]


def count_vectors(sets: np.ndarray, off: np.ndarray, groups: int) -> np.ndarray:
    owner = np.repeat(np.arange(len(off) - 1), np.diff(off))
    return np.bincount(owner * groups + (sets >> np.uint64(58 if groups == 64 else 56)).astype(np.int64), minlength=(len(off) - 1) * groups).reshape(-1, groups).astype(np.int32)


def join_block(sets: np.ndarray, off: np.ndarray, side: np.ndarray | None, threshold: Fraction = THRESHOLD) -> list[tuple[int, int]]:
    """A forest of links among the sets: (i, j) with the same components as all links.

    side: where given, only pairs of different sides are compared.
    """
    n = np.diff(off)
    m = len(n)
    groups = 256 if n.max() > 512 else 64
    points = count_vectors(sets, off, groups)
    sketch = np.array([sets[off[i]] for i in range(m)], np.uint64)
    tree = Tree(points, n, np.lexsort((n, sketch)))
    label = np.arange(m)
    links = []
    p, q = threshold.numerator, threshold.denominator
    for i in tree.order.tolist():
        found = tree.search(points[i], int(n[i]), threshold)
        found = found[label[found] != label[i]]
        if side is not None:
            found = found[side[found] != side[i]]
        own = sets[off[i] : off[i + 1]]
        # the likeliest first: once connected, the rest of a component needn't be verified
        if len(found) > 1:
            found = found[np.argsort(-np.minimum(points[found], points[i]).sum(1), kind="stable")]
        at, step = 0, 1
        while at < len(found):
            some = found[at : at + step]
            at, step = at + step, min(step * 2, 64)
            some = some[label[some] != label[i]]
            if not len(some):
                continue
            flat = np.concatenate([sets[off[j] : off[j + 1]] for j in some])
            place = np.searchsorted(own, flat)
            place[place == len(own)] = 0
            hit = own[place] == flat
            both = np.add.reduceat(hit, np.concatenate([[0], np.cumsum(n[some])[:-1]]), dtype=np.int64)
            for j in some[both * q >= p * (n[some] + n[i] - both)].tolist():
                if label[j] != label[i]:
                    links.append((i, j))
                    label[label == label[j]] = label[i]
    return links


def _join_parts(batches: Iterator[pa.RecordBatch], schema: pa.Schema, threshold: Fraction) -> Iterator[pa.RecordBatch]:
    """Rows sorted by part, one part held at a time."""
    held: list[pa.Table] = []
    now = None

    def solve() -> pa.RecordBatch:
        t = pa.concat_tables(held).combine_chunks()
        ids = t.column("id").combine_chunks() if isinstance(t.column("id"), pa.ChunkedArray) else t.column("id")
        lists = pa.concat_arrays(t.column("shingles").chunks)
        sets = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
        off = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))]).astype(np.int64)
        sides = t.column("side").to_numpy()
        links = join_block(sets, off, sides if sides.max() > 0 else None, threshold)
        number = ids.to_numpy(zero_copy_only=False)
        a = number[[x for x, _ in links]] if links else np.zeros(0, np.int64)
        b = number[[y for _, y in links]] if links else np.zeros(0, np.int64)
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], schema=schema)

    let_go()
    for batch in batches:
        keys = batch.column("part").to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
        for x, y in zip(cuts, cuts[1:], strict=False):
            if x == y:
                continue
            if now is not None and keys[x] != now:
                yield solve()
                held.clear()
            now = keys[x]
            held.append(pa.Table.from_batches([batch.slice(x, y - x)]))
    if held:
        yield solve()


def _pairs(batches: Iterator[pa.RecordBatch], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Rows sorted by shingle and id to (a, b, n, shingle): pairs with the number of shingles they share here.

    Owners of a shingle with more than PAIRED of them get a row each, with a null b
    and the shingle.  At most PAIRED + 1 rows are held between batches.
    """
    none = np.zeros(0, np.int64)
    held_t, held_i, long = none, none, False
    empty = True

    def cut(t: np.ndarray, i: np.ndarray, first_long: bool, first_told: int) -> pa.RecordBatch:
        start = np.flatnonzero(np.concatenate([[True], t[1:] != t[:-1]])) if len(t) else none
        size = np.diff(np.append(start, len(t)))
        wide = size > PAIRED
        if len(wide):
            wide[0] |= first_long
        wide_row, multi = np.repeat(wide, size), np.repeat(size > 1, size)
        few = multi & ~wide_row
        st, si = t[few], i[few]
        a, b = [], []
        for d in range(1, min(PAIRED, len(st))):
            same = st[d:] == st[:-d]
            if not same.any():
                break
            a.append(si[d:][same])
            b.append(si[:-d][same])
        pairs, n = np.unique(np.stack([np.concatenate(a), np.concatenate(b)], 1), axis=0, return_counts=True) if a else (np.zeros((0, 2), np.int64), none)
        wt, wi = t[wide_row], i[wide_row]
        wt, wi = wt[first_told:], wi[first_told:]
        left, lone = np.concatenate([pairs[:, 0], wi]), np.arange(len(pairs) + len(wi)) >= len(pairs)
        right = pa.array(np.concatenate([pairs[:, 1], wi]), mask=lone)
        shingle = pa.array(np.concatenate([pairs[:, 1], wt]), mask=~lone)
        return pa.RecordBatch.from_arrays([pa.array(left), right, pa.array(np.concatenate([n, np.ones(len(wi), np.int64)])), shingle], schema=schema)

    let_go()
    for batch in batches:
        t, i = (batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1))
        if not len(t):
            continue
        told = 1 if long else 0  # of a long group, only its last row is held, and it has been told
        t, i = np.concatenate([held_t, t]), np.concatenate([held_i, i])
        tail = int(np.searchsorted(t, t[-1]))
        if len(t) - tail <= PAIRED and not (long and tail == 0):
            done, next_long = tail, False
            held_t, held_i = t[tail:], i[tail:]
        else:
            done, next_long = len(t), True
            held_t, held_i = t[-1:], i[-1:]
        if done > told:
            yield cut(t[:done], i[:done], long, told)
        long, empty = next_long, False
    if not empty and not long:
        yield cut(held_t, held_i, False, 0)


def _forests(batches: Iterator[pa.RecordBatch], schema: pa.Schema, threshold: Fraction) -> Iterator[pa.RecordBatch]:
    """Rows (shingle, id, size, rest, stop, wide) sorted by shingle: for each shingle, a forest of its owners' possible pairs."""
    p, q = threshold.numerator, threshold.denominator
    held: list[np.ndarray] = []

    def solve() -> pa.RecordBatch:
        _, ids, size, rest, stop, wide = np.concatenate(held, 1)
        left, a, b = np.arange(len(ids)), [], []
        todo: list[int] = []
        while len(left):
            if todo:
                i = todo.pop()
            else:
                i, left = int(left[0]), left[1:]
            own = np.where(stop[left] < stop[i], rest[left], np.where(stop[left] > stop[i], rest[i], np.maximum(rest[left], rest[i])))
            most = np.minimum(np.minimum(wide[left], wide[i]) + own, np.minimum(size[left], size[i]))
            near = most * (p + q) >= p * (size[left] + size[i])
            found = left[near]
            left = left[~near]
            todo += found.tolist()
            a.append(np.full(len(found), ids[i]))
            b.append(ids[found])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x) if x else np.zeros(0, np.int64)) for x in (a, b)], schema=schema)

    let_go()
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = np.stack([c.to_numpy(zero_copy_only=False) for c in batch.columns])
        cuts = [0, *(np.flatnonzero(rows[0][1:] != rows[0][:-1]) + 1).tolist(), rows.shape[1]]
        for x, y in zip(cuts, cuts[1:], strict=False):
            if held and held[-1][0, -1] != rows[0, x]:
                yield solve()
                held.clear()
            held.append(rows[:, x:y])
    if held:
        yield solve()


def similarity_components(docs: DataFrame, size: int = WORDS, threshold: Fraction = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id): components of all links, by their least id."""
    spark = docs.sparkSession
    if dict(docs.dtypes)[id_col] not in ("tinyint", "smallint", "int", "bigint"):
        raise TypeError("ids must be whole numbers: components are known by their least id")
    ship(spark)
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    last = spark.sparkContext.broadcast(frequent_shingles(base, size))

    def prefixes(batch: pa.RecordBatch) -> dict:
        sets, off = shingle_sets(batch.column("text"), size)
        n = np.diff(off)
        often = last.value
        if len(often):
            place = np.searchsorted(often, sets)
            place[place == len(often)] = 0
            rare = often[place] != sets
        else:
            rare = np.ones(len(sets), bool)
        owner = np.repeat(np.arange(len(n)), n)
        order = np.lexsort((sets, ~rare, owner))
        take = np.where(n > 0, n - -(-n * threshold.numerator // threshold.denominator) + 1, 0)
        ends = np.zeros(len(n), np.uint64)
        some = n > 0
        at = order[(off[:-1] + take - 1)[some]]
        ends[some] = (sets[at] >> np.uint64(2)) | ((~rare[at]).astype(np.uint64) << np.uint64(62))
        keep = np.arange(len(sets)) - np.repeat(off[:-1], n) < np.repeat(take, n)
        sums = lambda x: np.diff(np.concatenate([np.zeros(1, np.uint64), np.cumsum(x)])[off])
        return {
            "id": batch.column("id"),
            "n": pa.array(n),
            "s1": pa.array(tn.signed(sums(sets))),
            "s2": pa.array(tn.signed(sums(tn.mix(sets)))),
            "rest": pa.array(n - take),
            "stop": pa.array(tn.signed(ends)),
            "prefix": pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(take)]).astype(np.int32)), pa.array(tn.signed(sets[order][keep]))),
        }

    profile = checkpointed(map_arrow(base, prefixes, "id long, n long, s1 long, s2 long, rest long, stop long, prefix array<long>", rows=512))
    kinds = ["s1", "s2", "n"]
    nonempty = profile.filter("n > 0 and id is not null")
    chosen = nonempty.groupBy(*kinds).agg(F.min(F.struct("id", "prefix")).alias("x")).select(F.col("x.id").alias("id"), F.explode("x.prefix").alias("shingle"))
    total = profile.agg(F.sum(F.size("prefix"))).first()[0] or 0
    wide = max(int(spark.conf.get("spark.sql.shuffle.partitions")), total // 1_000_000 + 1)
    pair_schema = "a long, b long, n long, shingle long"
    target = pa_schema(spark, pair_schema)
    near = chosen.select("shingle", "id").repartition(wide, "shingle").sortWithinPartitions("shingle", "id").mapInArrow(lambda it: _pairs(it, target), pair_schema)
    near = checkpointed(near.groupBy("a", "b", "shingle").agg(F.sum("n").alias("n")))
    blocks = components(_possible(near, nonempty.select("id", "n", "rest", "stop"), threshold))
    joined = _block_links(base, profile, blocks, size, threshold)
    found = components(joined)
    representative = nonempty.groupBy(*kinds).agg(F.min("id").alias("rep"))
    merged = representative.join(found, F.col("rep") == F.col("node"), "left").select(*kinds, F.coalesce("component", "rep").alias("component_id"))
    full = profile.select("id", *kinds).filter("n > 0 and id is not null").join(merged, kinds).select("id", "n", "component_id")
    alone = profile.filter("n = 0 or id is null").select("id", "n", F.col("id").alias("component_id"))
    return full.unionByName(alone).select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), "component_id")


def _possible(near: DataFrame, sets: DataFrame, threshold: Fraction) -> DataFrame:
    """Pairs whose shared prefix shingles leave the threshold within reach.

    The set whose prefix ends first has no common shingle up to there that isn't
    in both prefixes, so its rest bounds the others.  Shingles with too many
    owners to pair count as shared as far as both sets have such; for pairs that
    share only these there are the forests.
    """
    wide = near.filter("b is null").groupBy(F.col("a").alias("id")).agg(F.sum("n").alias("wide"))
    info = sets.groupBy("id").agg(F.max("n").alias("size"), F.max("rest").alias("rest"), F.max("stop").alias("stop")).join(wide, "id", "left").fillna(0, ["wide"])
    side = lambda k: info.select(F.col("id").alias(k), *[F.col(c).alias(f"{c}_{k}") for c in ("size", "rest", "stop", "wide")])
    pairs = near.filter("b is not null").join(side("a"), "a").join(side("b"), "b")
    rest = F.when(F.col("stop_a") < F.col("stop_b"), F.col("rest_a")).when(F.col("stop_a") > F.col("stop_b"), F.col("rest_b")).otherwise(F.greatest("rest_a", "rest_b"))
    most = F.least(F.col("n") + F.least("wide_a", "wide_b") + rest, "size_a", "size_b")
    p, q = threshold.numerator, threshold.denominator
    possible = pairs.filter(most * (p + q) >= p * (F.col("size_a") + F.col("size_b"))).select("a", "b")
    owners = near.filter("b is null").select("shingle", F.col("a").alias("id")).join(info, "id").select("shingle", "id", "size", "rest", "stop", "wide")
    target = pa_schema(near.sparkSession, "a long, b long")
    parts = int(near.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    forests = owners.repartition(parts, "shingle").sortWithinPartitions("shingle").mapInArrow(lambda it: _forests(it, target, threshold), "a long, b long")
    return possible.unionByName(forests)


def _block_links(base: DataFrame, profile: DataFrame, blocks: DataFrame, size: int, threshold: Fraction) -> DataFrame:
    """Verified links inside the blocks."""
    spark = base.sparkSession
    sizes = profile.select(F.col("id").alias("node"), "n").groupBy("node").agg(F.max("n").alias("n"))
    ratio = float(1 / threshold)
    members = blocks.join(sizes, "node").withColumn("grade", F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(ratio * (1 - 1e-12)))).cast("int"))
    block = members.groupBy("component").agg(F.count("*").alias("m"), F.sum("n").alias("s"))
    grade = members.groupBy("component", "grade").agg(F.greatest(F.ceil(F.count("*") / PART_MEMBERS), F.ceil(F.sum("n") / PART_SHINGLES)).cast("int").alias("parts"))
    small = (F.col("m") <= PART_MEMBERS) & (F.col("s") <= PART_SHINGLES)
    members = checkpointed(members.join(block, "component"))
    one = members.filter(small).select("node", F.xxhash64("component").alias("part"), F.lit(0).alias("side"))
    large = members.filter(~small).select("node", "component", "grade")
    # parts of a large block: (grade, number); a part meets itself, later parts of its grade and all parts of the next grade
    here = large.join(grade, ["component", "grade"]).withColumn("own", F.pmod(F.xxhash64("node", F.lit("part")), F.col("parts")).cast("int"))
    above = grade.select("component", (F.col("grade") - 1).alias("grade"), F.col("parts").alias("above"))
    below = grade.select("component", (F.col("grade") + 1).alias("grade"), F.col("parts").alias("below"))
    tags = here.join(above, ["component", "grade"], "left").join(below, ["component", "grade"], "left")
    numbers = lambda n: F.filter(F.sequence(F.lit(0), F.coalesce(n, F.lit(0))), lambda k: k < F.coalesce(n, F.lit(0)))
    pair = lambda g1, p1, g2, p2, side: F.struct(F.xxhash64("component", g1, p1, g2, p2).alias("part"), side.cast("int").alias("side"))
    g = F.col("grade")
    within = F.transform(numbers(F.col("parts")), lambda k: pair(g, F.least(k, F.col("own")), g, F.greatest(k, F.col("own")), F.when(k == F.col("own"), 0).when(k < F.col("own"), 2).otherwise(1)))
    up = F.transform(numbers(F.col("above")), lambda k: pair(g, F.col("own"), g + 1, k, F.lit(1)))
    down = F.transform(numbers(F.col("below")), lambda k: pair(g - 1, k, g, F.col("own"), F.lit(2)))
    many = tags.select("node", F.inline(F.concat(within, up, down)))
    rows = one.unionByName(many)
    ids = rows.groupBy("node").agg(F.collect_list(F.struct("part", "side")).alias("parts"))
    ids = checkpointed(ids)
    if (ids.agg(F.sum(F.size("parts") + 1)).first()[0] or 0) <= BROADCAST_PARTS:
        ids = F.broadcast(ids)
    texts = base.join(ids, F.col("id") == F.col("node")).select("id", "text", "parts")

    def sets_of(batch: pa.RecordBatch) -> dict:
        sets, off = shingle_sets(batch.column("text"), size)
        return {"id": batch.column("id"), "parts": batch.column("parts"), "shingles": pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(tn.signed(sets)))}

    sets = map_arrow(texts, sets_of, "id long, parts array<struct<part:long,side:int>>, shingles array<long>", rows=512)
    # rows repeated under one id are one member
    sets = sets.select("id", F.inline("parts"), "shingles")
    target = pa_schema(spark, "a long, b long")
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    return sets.repartition(n, "part").sortWithinPartitions("part", "id").mapInArrow(lambda it: _join_parts(it, target, threshold), "a long, b long")


def op5_ngram_join(docs: DataFrame) -> DataFrame:
    """The contract's table."""
    return similarity_components(docs)


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document of each component stays, the one with the least id.

    Rows repeated under one id count as one document, and one of them stays; rows
    without an id all stay.
    """
    names = docs.columns
    k_id, k_row = fresh(names, "k_id", "k_row")
    best = similarity_components(docs, id_col=id_col, text_col=text_col).filter("doc_id = component_id").select(F.col("doc_id").alias(k_id)).distinct()
    first = Window.partitionBy(k_id).orderBy(F.crc32(text_col))
    kept = docs.join(best, F.col(id_col).cast("long") == F.col(k_id)).withColumn(k_row, F.row_number().over(first)).filter(F.col(k_row) == 1)
    return kept.select(*names).unionByName(docs.filter(F.col(id_col).isNull()))

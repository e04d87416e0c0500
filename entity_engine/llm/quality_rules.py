"""Quality rules with cross-document line frequency.

One pass over the text gives each document's own figures (words, symbols,
repeated lines and 8-word windows) and, for every line with a word, the hash of
its normalised form: lower-cased ASCII letters, single spaces.  Lines are then
counted by host (``source``): how many distinct documents of the host hold the
line.  A line above the limit is boilerplate; it is removed from its documents,
and a document that loses too much is depleted and rejected.

Documents count as distinct by the whole of their lines, a hash of the set of
line hashes: documents of the same lines count once, all others each, however
many lines they share.

Only (host, line hash, identity) rows are shuffled, with partial aggregation, so a
line that is everywhere meets its count as one row a task.  The lines above the
limit are joined back on (host, line), which Spark may split where it is skewed.

Edge cases: a null text has no words and fails the base rules; a null source is
a host of its own; very long texts are profiled whole; repeated rows are each judged;
a line at the limit stays (ties can't matter); no documents give no rows; other columns
are ignored (``clean_documents`` keeps them, whatever their names).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .common import checkpointed, fresh, map_arrow

SYMBOL = np.zeros(256, bool)
SYMBOL[list(b"#*$%&|<>")] = True
#: Distinct documents of one host that may hold a line.
LINE_LIMIT = 30
#: A document needs this share of its words, and MIN_WORDS words, once lines are removed.
LEAST_LEFT = 0.5
MIN_WORDS = 20
WINDOW = 8

FIGURES = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"
PROFILE = f"{FIGURES}, line_hash array<long>, line_words array<int>, identity long"


def lines_of(data: np.ndarray, off: np.ndarray, w: tn.Words) -> tuple[np.ndarray, ...]:
    """Lines with a word: byte range, text, first word and the word after the last."""
    if not len(w.start):
        return (np.zeros(0, np.int64),) * 5
    stop = np.flatnonzero(data == 10)
    start = np.unique(np.concatenate([off[:-1], stop + 1]))
    start = start[start < len(data)]
    end = np.append(start[1:], len(data))
    end = end - ((end > start) & (data[end - 1] == 10))
    at = np.searchsorted(w.start, start)
    to = np.append(at[1:], len(w.start))
    some = to > at
    doc = np.searchsorted(off, start, "right") - 1
    return start[some], end[some], doc[some], at[some], to[some]


def sequence_hashes(values: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of runs of 64-bit values, by place-independent prefix sums."""
    up, down = tn.powers(1 << max(16, (max(len(values), 1) - 1).bit_length()))
    sums = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * up[: len(values)], out=sums[1:])
    return tn.mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64))


def repeats(key: np.ndarray, later_only: bool) -> np.ndarray:
    """Which entries have an equal one (``later_only``: before them)."""
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    out = np.zeros(len(key), bool)
    out[order[1:][same]] = True
    if not later_only:
        out[order[:-1][same]] = True
    return out


def profile_texts(texts: pa.Array) -> dict[str, pa.Array]:
    """The columns of PROFILE for each text."""
    data, off = tn.flat(texts)
    parts = [_profile(data[off[a] : off[b]], off[a : b + 1] - off[a]) for a, b in tn.pieces(off)]
    if not parts:
        parts = [_profile(np.zeros(0, np.uint8), np.zeros(1, np.int64))]
    return {k: pa.concat_arrays([p[k] for p in parts]) for k in parts[0]}


def _profile(data: np.ndarray, off: np.ndarray) -> dict[str, pa.Array]:
    docs = len(off) - 1
    w = tn.words(data, off)
    byte_sum = lambda mask: tn.per_doc(mask, off)
    out = {
        "n_words": np.diff(w.first),
        "word_chars": byte_sum(tn.code_points(data) & ~tn.SPACE[data]),
        "n_symbols": byte_sum(SYMBOL[data]),
    }
    start, end, doc, at, to = lines_of(data, off, w)
    salt = tn.mix(doc.astype(np.uint64) + np.uint64(1))
    dup = repeats(tn.span_hashes(data, start, end) ^ salt, True) if len(start) else np.zeros(0, bool)
    out["n_dup_lines"] = np.bincount(doc[dup], minlength=docs)
    gram, first = tn.grams(w, WINDOW)
    again = first[repeats(gram ^ tn.mix(w.doc[first].astype(np.uint64) + np.uint64(1)), False)] if len(gram) else first
    cover = np.zeros(len(w.start) + 1, np.int32)
    np.add.at(cover, again, 1)
    np.add.at(cover, again + WINDOW, -1)
    out["n_repeat_words"] = tn.per_doc(np.cumsum(cover[:-1]) > 0, w.first)
    folded = tn.span_hashes(data, w.start, w.end, fold=True) if len(w.start) else np.zeros(0, np.uint64)
    line = sequence_hashes(folded, at, to)
    by_doc = np.searchsorted(doc, np.arange(docs + 1))
    # the set of a document's lines: each once, in any order
    once = np.where(repeats(line ^ salt, True), np.uint64(0), tn.mix(line + np.uint64(1))) if len(line) else line
    sums = np.zeros(len(line) + 1, np.uint64)
    np.cumsum(once, out=sums[1:])
    identity = tn.mix(sums[by_doc[1:]] - sums[by_doc[:-1]])
    arrays = {k: pa.array(v.astype(np.int64)) for k, v in out.items()}
    ends = pa.array(by_doc.astype(np.int32))
    arrays["line_hash"] = pa.ListArray.from_arrays(ends, pa.array(tn.signed(line)))
    arrays["line_words"] = pa.ListArray.from_arrays(ends, pa.array((to - at).astype(np.int32)))
    arrays["identity"] = pa.array(tn.signed(identity))
    return arrays


def _key(text_col: str, id_col: str, host_col: str) -> list:
    return [F.col(id_col).alias("doc_id"), F.col(host_col).alias("host"), F.xxhash64(text_col).alias("text_hash")]


def line_verdicts(
    docs: DataFrame, line_limit: int = LINE_LIMIT, least_left: float = LEAST_LEFT, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source"
) -> DataFrame:
    """A row for each document: its figures, ``removed_lines`` (hashes), ``removed_words``, ``base_failed`` and ``kept``."""
    keyed = docs.select(F.monotonically_increasing_id().alias("rid"), *_key(text_col, id_col, host_col), F.col(text_col).alias("text"))

    def fn(batch: pa.RecordBatch) -> dict:
        return {k: batch.column(k) for k in ("rid", "doc_id", "host", "text_hash")} | profile_texts(batch.column("text"))

    id_type = dict(docs.dtypes)[id_col]
    host_type = dict(docs.dtypes)[host_col]
    figures = checkpointed(map_arrow(keyed, fn, f"rid long, doc_id {id_type}, host {host_type}, text_hash long, {PROFILE}"))
    lines = figures.select("rid", F.coalesce(F.col("host").cast("string"), F.lit("\0")).alias("host"), "identity", F.inline(F.arrays_zip("line_hash", "line_words")))
    frequent = (
        lines.groupBy("host", "line_hash", "identity").agg(F.lit(1).alias("one"))
        .groupBy("host", "line_hash").agg(F.sum("one").alias("n_docs"))
        .filter(F.col("n_docs") > line_limit)
    )
    removed = lines.join(frequent, ["host", "line_hash"]).groupBy("rid").agg(F.sum("line_words").alias("removed_words"), F.collect_set("line_hash").alias("removed_lines"))
    left = F.col("n_words") - F.col("removed_words")
    return (
        figures.drop("line_hash", "line_words", "identity")
        .join(removed, "rid", "left")
        .withColumn("removed_words", F.coalesce("removed_words", F.lit(0).cast("long")))
        .withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")))
        .withColumn("depleted", (F.col("removed_words") > 0) & ((left < MIN_WORDS) | (left < least_left * F.col("n_words"))))
        .withColumn("kept", ~F.col("base_failed") & ~F.col("depleted"))
    )


def strip_lines(text: str, removed: set[int]) -> str:
    """``text`` without the lines whose normalised hashes are in ``removed``."""
    lines = text.split("\n")
    raw = pa.array(lines)
    got = _profile(*tn.flat(raw))["line_hash"].to_pylist()
    return "\n".join(x for x, h in zip(lines, got, strict=True) if not (h and h[0] in removed))


def clean_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", **limits) -> DataFrame:
    """The kept documents with their columns, frequent lines removed from the text (and ``n_chars``, if there, set anew)."""
    names = docs.columns
    k_id, k_host, k_hash, k_removed = fresh(names, "k_id", "k_host", "k_hash", "k_removed")
    verdicts = (
        line_verdicts(docs, id_col=id_col, text_col=text_col, host_col=host_col, **limits)
        .filter("kept")
        .groupBy(F.col("doc_id").alias(k_id), F.col("host").alias(k_host), F.col("text_hash").alias(k_hash))
        .agg(F.first("removed_lines").alias(k_removed))
    )
    on = F.col(id_col).eqNullSafe(F.col(k_id)) & F.col(host_col).eqNullSafe(F.col(k_host)) & F.xxhash64(text_col).eqNullSafe(F.col(k_hash))
    joined = docs.join(verdicts, on).select(*names, k_removed)

    def fn(batch: pa.RecordBatch) -> dict:
        texts, removed = batch.column(text_col), batch.column(k_removed)
        if removed.null_count < len(removed):
            texts = pa.array([t if not r or t is None else strip_lines(t, set(r)) for t, r in zip(texts.to_pylist(), removed.to_pylist(), strict=True)], type=pa.string())
        return {n: texts if n == text_col else batch.column(n) for n in names}

    out = map_arrow(joined, fn, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema))
    return out.withColumn("n_chars", F.length(text_col).cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in names else out


def op2_line_frequency(docs: DataFrame) -> DataFrame:
    """The contract's table, with the words lost to frequent lines."""
    return line_verdicts(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "removed_words")

"""Token counts by a compiled finite-state tokenizer.

A text is cut by its special strings; the pre-tokenizer's rule marks the last byte
of each pre-token, and a deterministic transducer, compiled from the merge rules,
has the number of emitted tokens on each of its transitions.  The marked bytes of
all texts of a batch are one stream, which is cut into chunks of equal length; the
chunks' state maps are composed by a prefix scan, and all chunks run side by side
(:mod:`lanes`).

Edge cases: a null or empty text has 0 bytes and 0 tokens; very long texts go
through in blocks, very long words in chunks; repeated rows are counted alike;
there are no ties; no documents give no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import CountingTransducer, Vocabulary
from .common import held, map_arrow
from .lanes import Lanes
from .pretokens import Segments, joined, symbols


class Counter:
    def __init__(self, path: str):
        self.v = Vocabulary(path)
        if self.v.folds or self.v.suffix:
            raise ValueError("counting is for byte-level files without a normalizer")
        self.lanes = Lanes(CountingTransducer(self.v))
        self.segments = Segments(self.v.special)

    def counts(self, texts: list[str]) -> np.ndarray:
        out = np.zeros(len(texts), np.int64)
        for group in self.segments.groups(texts):
            plain = [(k, part) for k, token, part in group if token < 0]
            np.add.at(out, [k for k, token, _ in group if token >= 0], 1)
            stream, first = symbols(*joined([part.encode() for _, part in plain]), attached=True)
            sums = np.concatenate([[0], np.cumsum(self.lanes.run(stream), dtype=np.int64)])
            np.add.at(out, [k for k, _ in plain], sums[first[1:]] - sums[first[:-1]])
        return out


def counter(path: str) -> Counter:
    """A counter, kept in a worker process."""
    return held(("counter", path), lambda: Counter(path))


def count_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_tokens) of every document."""
    chosen = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long").alias("n_bytes"), F.col(text_col).alias("text"))

    def fn(batch: pa.RecordBatch) -> dict:
        return {"doc_id": batch.column(0), "n_bytes": batch.column(1), "n_tokens": counter(path).counts([t or "" for t in batch.column(2).to_pylist()])}

    return map_arrow(chosen, fn, f"doc_id {dict(docs.dtypes)[id_col]}, n_bytes long, n_tokens long", keeps=("counter", path))


def op7_token_counts(docs: DataFrame, limit: int = 512) -> DataFrame:
    """The contract's table."""
    from entity_engine import _tokenizer_assets

    out = count_tokens(docs, _tokenizer_assets.path("byte_bpe_50k.json"))
    return out.withColumn("over_limit", F.col("n_tokens") > limit)

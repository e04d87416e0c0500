"""Language identification by compression.

For each language a raw-content dictionary is cut from training text.  A text is
compressed with every dictionary, segment by segment so that the dictionary and
not the text's own past decides, and the language with the smallest output wins.
Where the best and the next are too close the verdict is marked as not sure.

Training reads at most ``SAMPLES`` pieces of ``PIECE`` characters for each
language, those with the least hash of their document; at most ``MAX_LANGUAGES``
languages are learned and more are refused.  Every text is classified whole.

Edge cases: ``und`` and score 0 for a null text, a text without a letter, and
any text when nothing was learned; one learned language gets all other texts
with score 1; repeated rows are classified alike; no documents give no rows.
"""

from __future__ import annotations

import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held, map_arrow

SAMPLES = 64
PIECE = 4096
MAX_LANGUAGES = 256
DICTIONARY_BYTES = 112 << 10
SEGMENT = 8192
LEVEL = 9
#: Least advantage of the best language, as a share of its compressed size.
MARGIN = 0.02
HAS_LETTER = re.compile(r"[^\W\d_]")
#: Other ASCII than letters becomes a space.
LETTERS_ONLY = bytes(b if chr(b).isalpha() or b >= 128 else 32 for b in range(256))


def normal(text: str) -> bytes:
    return b" ".join(text.lower().encode("utf-8", "replace").translate(LETTERS_ONLY).split())


def training_text(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> dict[str, bytes]:
    """Training bytes by language: of each hash bucket, the piece of the document with the least hash."""
    rank = F.xxhash64(F.col(id_col).cast("string"), F.lit("language"))
    rows = (
        labelled.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
        .groupBy(F.col(lang_col).alias("lang"), F.pmod(rank, F.lit(SAMPLES)).alias("bucket"))
        .agg(F.min_by(F.substring(text_col, 1, PIECE), rank).alias("piece"))
        .limit(MAX_LANGUAGES * SAMPLES + 1)
        .collect()
    )
    if len(rows) > MAX_LANGUAGES * SAMPLES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    parts: dict[str, list[tuple[int, bytes]]] = {}
    for r in rows:
        parts.setdefault(r.lang, []).append((r.bucket, normal(r.piece)))
    return {k: b" ".join(x for _, x in sorted(v))[-DICTIONARY_BYTES:] for k, v in sorted(parts.items())}


class Classifier:
    """Compressors by language; made in each worker from the training bytes."""

    def __init__(self, training: dict[str, bytes]):
        import zstandard as z

        self.names = list(training)
        self.coders = []
        for raw in training.values():
            d = z.ZstdCompressionDict(raw or b" ", dict_type=z.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=LEVEL)
            self.coders.append(z.ZstdCompressor(dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False))

    def sizes(self, text: str) -> list[int]:
        b = normal(text)
        return [sum(len(c.compress(b[at : at + SEGMENT])) for at in range(0, max(len(b), 1), SEGMENT)) for c in self.coders]

    def classify(self, text: str | None) -> tuple[str, float, bool]:
        """(language, score, sure)."""
        if text is None or not self.names or not HAS_LETTER.search(text):
            return "und", 0.0, False
        sizes = self.sizes(text)
        best = min(sizes)
        scale = 2.0 + 0.01 * best
        score = 1.0 / sum(math.exp((best - s) / scale) for s in sizes)
        second = sorted(sizes)[1] if len(sizes) > 1 else math.inf
        return self.names[sizes.index(best)], score, second - best >= MARGIN * best


def identify(docs: DataFrame, training: dict[str, bytes], id_col: str = "doc_id", text_col: str = "text", also: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, *also, lang_pred, score, sure) for every document."""
    shared = docs.sparkSession.sparkContext.broadcast(training)
    key = ("languages", hash(tuple(sorted(training.items()))))
    names = ["doc_id", *also, "text"]
    kinds = dict(docs.dtypes)

    def fn(batch: pa.RecordBatch) -> dict:
        classifier = held(key, lambda: Classifier(shared.value))
        got = [classifier.classify(t) for t in batch.column("text").to_pylist()]
        return {n: batch.column(n) for n in names[:-1]} | {"lang_pred": [g[0] for g in got], "score": [g[1] for g in got], "sure": [g[2] for g in got]}

    chosen = docs.select(F.col(id_col).alias("doc_id"), *also, F.col(text_col).alias("text"))
    schema = ", ".join(f"{n} {kinds[n if n != 'doc_id' else id_col]}" for n in names[:-1])
    return map_arrow(chosen, fn, f"{schema}, lang_pred string, score double, sure boolean", keeps=key)


def held_out(id_col: str = "doc_id"):
    """The fold that is never learned from."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def op3_language_id(docs: DataFrame) -> DataFrame:
    """The contract's table."""
    training = training_text(docs.filter(~held_out() & F.col("doc_id").isNotNull()))
    return identify(docs.withColumn("held_out", held_out()), training, also=("held_out",))

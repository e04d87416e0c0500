"""Streaming byte-pair encoding and decoding.

``Encoder`` normalises a text block by block and sends the marked bytes of its
pre-tokens through the bounded-lookahead transducer of :mod:`bpe`; tokens leave as
soon as no further symbol can change them.  ``Decoder`` is the way back, a state
machine fed with tokens as they come: with a byte-level decoder it holds the bytes
of an unfinished code point, without one it sets a space between tokens.

Neither holds a text's tokens: digests are updated block by block, so memory is
that of the tables (bounded, see :mod:`lanes`) and of one block, however long a text
is.  Only where the ids themselves are asked for are they gathered, as numbers.

Edge cases: a null or empty text has no tokens and decodes to the empty text;
very long texts are encoded block by block, very long words whole; repeated rows
are encoded alike; there are no ties; no documents give no rows; other columns are
ignored.
"""

from __future__ import annotations

import codecs
import hashlib
import unicodedata
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import Transducer, Vocabulary
from .common import held, map_arrow
from .lanes import Lanes
from .pretokens import Segments, joined, symbols


class Decoder:
    """Tokens in, text out; nothing but an unfinished code point is held."""

    def __init__(self, v: Vocabulary):
        self.v = v
        self.utf8 = codecs.getincrementaldecoder("utf-8")("replace")
        self.started = False

    def push(self, tokens: Iterable[int]) -> str:
        """Text that these tokens complete."""
        names, text = self.v.names, self.v.text
        if self.v.bytewise:
            return self.utf8.decode(b"".join([text[t].encode("latin-1") if text[t] is not None else names[t].encode() for t in tokens]))
        out = " ".join([names[t] for t in tokens])
        if self.started and tokens:
            out = " " + out
        self.started |= bool(tokens)
        return out

    def close(self) -> str:
        return self.utf8.decode(b"", True) if self.v.bytewise else ""


class Encoder:
    def __init__(self, path: str):
        self.v = Vocabulary(path)
        self.machine = Transducer(self.v)
        self.lanes = Lanes(self.machine)
        self.segments = Segments(self.v.special)
        self._told = 1 << 60

    def normal(self, text: str) -> str:
        if not self.v.folds:
            return text
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        return text.lower()

    def _tokens(self, out: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Tokens of a run's outputs, and where those of each part begin."""
        rows = self.machine.outputs
        if self._told > len(rows):
            self._told, self._size, self._flat = 0, np.zeros(0, np.int64), np.zeros(0, np.int32)
        if self._told < len(rows):
            more = rows[self._told :]
            self._size = np.append(self._size, [len(r) for r in more]).astype(np.int64)
            self._begin = np.cumsum(self._size) - self._size
            self._flat = np.append(self._flat, [t for r in more for t in r]).astype(np.int32)
            self._told = len(rows)
        size = self._size[out]
        ends = np.concatenate([[0], np.cumsum(size)])
        some = np.flatnonzero(size)
        n, a = size[some], self._begin[out[some]]
        flat = self._flat[np.repeat(a - (np.cumsum(n) - n), n) + np.arange(n.sum())] if len(some) else np.zeros(0, np.int32)
        return flat, ends[first]

    def stream(self, texts: Iterable[str]) -> Iterator[tuple[int, np.ndarray]]:
        """(number of a text, its next tokens), text after text."""
        for group in self.segments.groups(texts):
            plain = [self.normal(part).encode() for _, token, part in group if token < 0]
            stream, first = symbols(*joined(plain), attached=not self.v.suffix)
            resets = self.lanes.resets
            out = self.lanes.run(stream)
            if self.lanes.resets != resets:
                self._told = 1 << 60
            flat, ends = self._tokens(out, first)
            at = 0
            for k, token, _ in group:
                if token >= 0:
                    yield k, np.array([token], np.int32)
                else:
                    yield k, flat[ends[at] : ends[at + 1]]
                    at += 1

    def digests(self, texts: list[str], keep: bool = False) -> list[tuple[int, str, str, list[np.ndarray]]]:
        """(tokens, digest of the ids as little-endian unsigned 32-bit integers, digest of the decoded text, with ``keep`` the ids) of each text."""
        ids, back, kept = [[f() for _ in texts] for f in (hashlib.sha256, hashlib.sha256, list)]
        count, decoder, now = [0] * len(texts), None, -1
        for k, tokens in self.stream(texts):
            if k != now:
                if decoder is not None:
                    back[now].update(decoder.close().encode())
                decoder, now = Decoder(self.v), k
            count[k] += len(tokens)
            ids[k].update(tokens.astype("<u4").tobytes())
            back[k].update(decoder.push(tokens.tolist()).encode())
            if keep:
                kept[k].append(tokens)
        if decoder is not None:
            back[now].update(decoder.close().encode())
        return [(n, a.hexdigest(), b.hexdigest(), x) for n, a, b, x in zip(count, ids, back, kept, strict=True)]


def encoder(path: str) -> Encoder:
    """An encoder, kept in a worker process."""
    return held(("encoder", path), lambda: Encoder(path))


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", keep: bool = True) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256), and with ``keep`` the ids."""
    chosen = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))

    def fn(batch: pa.RecordBatch) -> dict:
        got = encoder(path).digests([t or "" for t in batch.column("text").to_pylist()], keep)
        out = {"doc_id": batch.column("doc_id"), "n_tokens": [g[0] for g in got], "ids_sha256": [g[1] for g in got], "decoded_sha256": [g[2] for g in got]}
        if keep:
            ends = np.concatenate([[0], np.cumsum([g[0] for g in got])]).astype(np.int32)
            out["ids"] = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int32), *[x for g in got for x in g[3]]])))
        return out

    more = ", ids array<int>" if keep else ""
    return map_arrow(chosen, fn, f"doc_id {dict(docs.dtypes)[id_col]}, n_tokens long, ids_sha256 string, decoded_sha256 string{more}", rows=256, keeps=("encoder", path))


def op8_bpe_stream(docs: DataFrame) -> DataFrame:
    """The contract's table."""
    from entity_engine import _tokenizer_assets

    return encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), keep=False)

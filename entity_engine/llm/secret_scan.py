"""Secret scanning with one combined deterministic automaton.

All rules are compiled together by subset construction and minimisation into one
transition array.  One pass over the bytes of a batch gives every place where a rule
has just matched; texts without any (nearly all) are done.  From such a place the
rule read backwards finds the leftmost start, and from the start the longest extent
is read off; places inside an extent are passed over.  Nothing is read twice by one
rule but what lies between its start and its first place, so time is linear.

A rule has an expression for extents and a ``sure`` one for the pass, with as few
symbols as possible to keep the product of all rules small.  The extent must match
wherever the sure one does and only add to its end, and no match of the sure one may
lie inside the beginning of another.  A match whose extent is too short is dropped.
The base rules are fixed by the contract; the others name well-known public key
formats.

Edge cases: a null text counts as empty; very long texts are scanned whole; of
matches that overlap within a rule the leftmost stays, of several rules all;
repeated rows are scanned alike; no documents give no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .automata import Automaton, Scanner
from .common import held, map_arrow
from .textnum import code_points


@dataclass(frozen=True)
class Rule:
    kind: str
    extent: str
    sure: str
    fold: bool = False


VALUE = "[A-Za-z0-9+/_.=-]"
#: The base expressions of the contract.
ASSIGN = r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?"""
BASE = [
    Rule("assign", f"{ASSIGN}{VALUE}+", f"{ASSIGN}{VALUE}", True),
    Rule("access", "AKIA[A-Z0-9]+", "AKIA[A-Z0-9]"),
    Rule("hex", "[0-9a-f]+", "[0-9a-f]{24,}"),
]
#: Public formats of keys.
MORE = [
    Rule("repo", "gh[pousr]_[A-Za-z0-9]+", "gh[pousr]_[A-Za-z0-9]"),
    Rule("chat", "xox[abprs]-[A-Za-z0-9-]+", "xox[abprs]-[A-Za-z0-9-]"),
    Rule("maps", "AIza[A-Za-z0-9_-]+", "AIza[A-Za-z0-9_-]"),
    Rule("pay", "[rs]k_live_[A-Za-z0-9]+", "[rs]k_live_[A-Za-z0-9]"),
    Rule("web", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]"),
    Rule("pem", "-----BEGIN [A-Z ]*PRIVATE KEY-----", "-----BEGIN [A-Z ]*PRIVATE KEY-----"),
]
LEAST = {"access": 20, "hex": 24, "repo": 40, "chat": 15, "maps": 39, "pay": 24}
ASSIGN_PREFIX = re.compile(ASSIGN.encode(), re.I)


class Secrets:
    def __init__(self, rules: list[Rule]):
        self.rules = rules
        self.pass_over = Scanner(Automaton([(r.sure, r.fold) for r in rules], search=True))
        self.back = [Automaton([(r.sure, r.fold)], search=False, backwards=True) for r in rules]
        self.extents = [Automaton([(r.extent, r.fold)], search=False) for r in rules]

    def spans(self, texts: list[str]) -> list[list[tuple[int, int, int]]]:
        """(start, rule number, end) in code points, sorted, for each text."""
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
        for n, places, bits in self.pass_over.hits(raw):
            found = [(s, k, e) for k, r in enumerate(self.rules) for s, e in self._extents(k, raw[n], places[bits >> k & 1 > 0]) if long_enough(r.kind, raw[n][s:e])]
            if found and len(raw[n]) != len(texts[n]):
                point = np.concatenate([[0], np.cumsum(code_points(np.frombuffer(raw[n], np.uint8)))])
                found = [(int(point[s]), k, int(point[e])) for s, k, e in found]
            out[n] = sorted(found)
        return out

    def _extents(self, k: int, text: bytes, places: np.ndarray) -> Iterator[tuple[int, int]]:
        """Leftmost longest matches of a rule that don't overlap, from the places where it has just matched."""
        free = at = 0
        while at < len(places):
            place = int(places[at])
            start = self.back[k].longest(text, place, free, -1)
            end = self.extents[k].longest(text, start, len(text)) if start >= 0 else -1
            if end >= place:
                yield start, end
                free = end
            at = max(at + 1, int(np.searchsorted(places, free, "right")))


def long_enough(kind: str, match: bytes) -> bool:
    if kind == "assign":
        return len(match) - ASSIGN_PREFIX.match(match).end() >= 6
    return len(match) >= LEAST.get(kind, 0)


def engine(extra: bool = True) -> Secrets:
    """The compiled rules; kept in a worker process."""
    return held(("secrets", extra), lambda: Secrets(BASE + MORE if extra else BASE))


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, found array<struct<kind, start, end>>): every secret of every document, ends exclusive, in code points."""
    chosen = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))

    def fn(batch: pa.RecordBatch) -> dict:
        e = engine()
        spans = e.spans([t or "" for t in batch.column("text").to_pylist()])
        return {"doc_id": batch.column("doc_id"), "found": [[{"kind": e.rules[k].kind, "start": s, "end": z} for s, k, z in x] for x in spans]}

    return map_arrow(chosen, fn, f"doc_id {dict(docs.dtypes)[id_col]}, found array<struct<kind string, start int, end int>>", keeps=("secrets", True))


def digest_columns(found: DataFrame, base: list[str]) -> DataFrame:
    """Counts by base kind, the digest of base spans and all spans as text, from ``found``."""
    text = lambda a: F.array_join(F.transform(a, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    of_kind = lambda k: F.size(F.filter("found", lambda x: x["kind"] == k)).cast("long").alias(f"n_{k}")
    counts = [of_kind(k) for k in base]
    return found.select("doc_id", *counts, F.sha2(text(F.filter("found", lambda x: x["kind"].isin(base))), 256).alias("base_sha256"), text(F.col("found")).alias("spans"))


def op4_secret_scan(docs: DataFrame) -> DataFrame:
    """The contract's table."""
    return digest_columns(scan_secrets(docs), [r.kind for r in BASE])

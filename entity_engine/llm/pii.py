"""Personal data: high-recall candidates, boosted trees, calibrated thresholds.

The base kinds (email, ip, card, phone) are fixed expressions with checks.  On
top of these, generous generators propose further spans, which may overlap:
digit groups in any grouping, addresses with a spelled-out at sign, and bank
account numbers.  Boosted trees score each from its format and the words around
it, and a threshold calibrated for each generator decides; among overlapping
survivors the best score stays, and spans that touch a base span are left out.

The trees are trained here, on examples made by rule from a fixed seed: formats
of personal data, and of dates, amounts, versions, keys and numbers that are
not.  Half of the examples only set the thresholds.

A byte count over the whole batch finds the texts with enough digits; of the
others only those with an at sign, in any spelling of the generator, can hold a
candidate.  The rest cost nothing more.

Edge cases: a null text counts as empty; very long texts are scanned whole, and spans
are looked up by place; of overlapping proposals with equal scores the first stays;
repeated rows are scanned alike; no documents give no rows; other columns are ignored
(``redact`` keeps them).
"""

from __future__ import annotations

import re
from bisect import bisect_left, bisect_right
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .boosting_trees import Trees, least_threshold
from .common import map_arrow
from .secret_scan import digest_columns

BASE = ["email", "ip", "card", "phone"]
PRECISION = 0.99
#: The contract's expressions, with possessive repeats where giving back can't lead to a match.
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

AT = r"(?:@|\s?\(at\)\s?|\s?\[at\]\s?|\sat\s)"
DOT = r"(?:\.|\s?\(dot\)\s?|\s?\[dot\]\s?|\sdot\s)"
#: Without one of these there is no address, without two digits nothing else: every generator and base kind needs one or the other.
AT_MARK = re.compile(r"@|\(at\)|\[at\]|\sat\s", re.A)
LEAST_DIGITS = 2
GENERATORS = {
    "number": re.compile(r"(?<![\w.+])[(]?[0-9][0-9().\-/ ]{5,28}[0-9](?!\w)", re.A),
    "mail": re.compile(rf"(?<![\w.+-])[\w.+-]{{1,64}}{AT}[\w-]{{1,64}}(?:{DOT}[\w-]{{1,64}})+", re.A),
    "account": re.compile(r"(?<!\w)[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?!\w)", re.A),
}
CONTEXT = [re.compile(x, re.I) for x in (r"mail|contact|write", r"phone|tel|call|mobile|fax", r"card|visa|credit|account|iban|bank", r"date|year|version|price|total|order|page|isbn|token|key|ratio")]
REACH = 24


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Matches of the email expression, each at sign looked at once."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        domain = DOMAIN.match(text, at + 1) if start < at else None
        if domain:
            out.append((start, domain.end()))
            free = domain.end()
        at = text.find("@", max(at + 1, free))
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, number of the kind, end), sorted."""
    out = [(s, 0, e) for s, e in emails(text)]
    out += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or 0) <= 255 for x in m[0].split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 14:
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out)


def candidates(text: str) -> list[tuple[int, int, str]]:
    """(start, end, generator): proposals, possibly overlapping."""
    out = [(m.start(), m.end(), "number") for m in GENERATORS["number"].finditer(text)]
    out += [(m.start(), m.end(), "account") for m in GENERATORS["account"].finditer(text)]
    if AT_MARK.search(text):
        out += [(m.start(), m.end(), "mail") for m in GENERATORS["mail"].finditer(text)]
    return out


def features(text: str, start: int, end: int, kind: str) -> list[float]:
    """Format and context of one proposal."""
    s = text[start:end]
    digits = "".join(c for c in s if c in "0123456789")
    groups = [len(g) for g in re.findall("[0-9]+", s)] or [0]
    left, right = text[max(0, start - REACH) : start], text[end : end + REACH]
    around = left + " " + right
    return [
        ("number", "mail", "account").index(kind), len(s), len(digits), len(groups), max(groups), min(groups), groups[0], groups[-1],
        s.count(" "), s.count("-"), s.count("."), s.count("/"), s.count("(") + s.count(")"), s.startswith("("), s.startswith("0"),
        "@" in s, len(digits) >= 13 and luhn(digits), sum(c.isupper() for c in s), sum(c.isalpha() for c in s) / max(1, len(s)),
        left[-1:].isalnum(), left[-1:] in "$€£#=:\"'", right[:1] in "%$€£#=:\"'",
        sum(c in "0123456789" for c in around) / (len(around) + 1), *(bool(c.search(around)) for c in CONTEXT),
    ]


def examples(n: int = 3000, seed: int = 11) -> list[tuple[str, int, int, str, int]]:
    """(text, start, end, generator, label) made by rule."""
    rnd = np.random.default_rng(seed)
    d = lambda k: "".join(map(str, rnd.integers(0, 10, k)))
    pick = lambda *x: x[rnd.integers(len(x))]
    word = lambda: "".join(pick(*"abcdefghilmnoprstu") for _ in range(rnd.integers(2, 9)))

    def card() -> str:
        body = "4" + d(14)
        return next(body + str(k) for k in range(10) if luhn(body + str(k)))

    def grouped(x: str, sep: str) -> str:
        return sep.join(x[k : k + 4] for k in range(0, len(x), 4))

    good = [
        (lambda: f"({d(3)}) {d(3)}-{d(4)}", "call", "phone", "tel"), (lambda: f"{d(3)}-{d(3)}-{d(4)}", "call", "phone", "mobile"), (lambda: f"0{d(3)} {d(3)} {d(4)}", "phone", "fax", "tel"),
        (lambda: f"{d(3)}.{d(3)}.{d(4)}", "phone", "call"), (lambda: grouped(card(), "."), "card", "visa"), (lambda: grouped(card(), "/"), "card", "credit"),
        (lambda: f"{word()} at {word()} dot com", "mail", "contact", "write"), (lambda: f"{word()}(at){word()}(dot)org", "mail", ""), (lambda: f"{word()}[at]{word()}.net", "contact", ""),
        (lambda: f"{word()} at {word()}.{pick('com', 'org', 'net')}", "mail", "contact", "write"),
        (lambda: f"{pick('DE', 'FR', 'ES')}{d(2)} {d(4)} {d(4)} {d(4)} {d(4)} {d(2)}", "iban", "bank", "account"), (lambda: f"{pick('DE', 'GB')}{d(20)}", "iban", "account"),
    ]
    bad = [
        (lambda: f"{pick('19', '20')}{d(2)}-0{d(1)}-1{d(1)}", "date", ""), (lambda: f"1{d(1)}/0{d(1)}/20{d(2)}", "date", "year"), (lambda: f"{d(2)}.{d(2)}.20{d(2)}", "date", ""),
        (lambda: f"{d(1)}.{d(7)}", "ratio", "", "price"), (lambda: d(int(rnd.integers(7, 13))), "order", "page", "", "total"), (lambda: f"{d(3)} {d(3)} {d(3)}", "total", "", "order"), (lambda: d(16), "order", "", "key"),
        (lambda: grouped(d(16), "-"), "key", "order", ""), (lambda: f"20{d(2)}-20{d(2)}", "year", ""), (lambda: f"978-{d(1)}-{d(5)}-{d(3)}-{d(1)}", "isbn"), (lambda: f"{d(2)} - {d(2)} - {d(2)}", "", "page"),
        (lambda: f"{pick('look', 'see us', word())} at {word()}.{pick('com', 'org', word())}", "", "page"),
        (lambda: f"look at {word()} dot dot", "", "page"), (lambda: f"{word()} at {word()} dot {word()}", "", ""), (lambda: f"AB{d(2)} CODE {d(4)} PART LIST", "order", "key", ""),
    ]
    out = []
    while len(out) < n:
        label = int(rnd.integers(2))
        make, *hints = pick(*(good if label else bad))
        hint = pick(*hints) if rnd.random() < (0.9 if label else 0.7) else ""
        span = make()
        text = f"{word()} {word()} {hint}{pick(': ', ' ', ' ')}{span}{pick('.', ' ', ', ')}{word()} {word()}"
        at = text.index(span)
        for s, e, kind in candidates(text):
            if s < at + len(span) and e > at:
                out.append((text, s, e, kind, int(label and s <= at + 1 and e >= at + len(span) - 1)))
    return out


@lru_cache(maxsize=1)
def model() -> tuple[Trees, dict[str, float]]:
    """The trees and the threshold of each generator."""
    rows = examples()
    x = np.array([features(t, s, e, k) for t, s, e, k, _ in rows], float)
    y = np.array([r[4] for r in rows], float)
    half = np.arange(len(y)) % 2 == 0
    trees = Trees().fit(x[half], y[half])
    score = trees.predict(x[~half])
    of = np.array([r[3] for r in rows])[~half]
    return trees, {k: max(0.5, least_threshold(score[of == k], y[~half][of == k], PRECISION)) for k in GENERATORS}


KINDS = [*BASE, *GENERATORS]


def tag(kind: str, span: str) -> str:
    """What stands for a redacted span: its kind, and of a digit group what it looks like."""
    if kind == "number":
        kind = "card" if sum(c in "0123456789" for c in span) > 12 else "phone"
    return f"<{'EMAIL' if kind == 'mail' else kind.upper()}>"


class Free:
    """What no span of a text covers; spans are looked up by their places in order.  Base kinds may overlap each other."""

    def __init__(self):
        self.starts: list[int] = []
        self.ends: list[int] = []

    def holds(self, start: int, end: int) -> bool:
        k = bisect_left(self.starts, end)
        return not k or self.ends[k - 1] <= start

    def take(self, start: int, end: int) -> None:
        """Merged with what it overlaps, so that starts and ends both ascend."""
        a, z = bisect_right(self.ends, start), bisect_left(self.starts, end)
        if a < z:
            start, end = min(start, self.starts[a]), max(end, self.ends[z - 1])
        self.starts[a:z], self.ends[a:z] = [start], [end]


def find_spans(texts: list[str], fitted: tuple[Trees, dict[str, float]]) -> list[list[tuple[int, int, int]]]:
    """(start, number of the kind, end) of each text, sorted."""
    data, off = tn.flat(pa.array(texts, pa.large_string()))
    look = (tn.per_doc((data >= 48) & (data <= 57), off) >= LEAST_DIGITS) if len(data) else np.zeros(len(texts), bool)
    out: list[list[tuple[int, int, int]]] = []
    free: list[Free] = []
    asked: list[tuple[int, int, int, str]] = []
    rows: list[list[float]] = []
    for k, text in enumerate(texts):
        out.append([])
        free.append(Free())
        if not look[k] and not AT_MARK.search(text):
            continue
        out[k] = base_spans(text)
        for s, _, e in out[k]:
            free[k].take(s, e)
        for s, e, kind in candidates(text):
            if free[k].holds(s, e):
                asked.append((k, s, e, kind))
                rows.append(features(text, s, e, kind))
    if rows:
        trees, least = fitted
        score = trees.predict(np.array(rows, float))
        for n in np.argsort(-score, kind="stable").tolist():
            k, s, e, kind = asked[n]
            if score[n] >= least[kind] and free[k].holds(s, e):
                free[k].take(s, e)
                out[k].append((s, KINDS.index(kind), e))
    return [sorted(x) for x in out]


def scan_personal(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, found array<struct<kind, start, end>>): every span, ends exclusive, in code points."""
    fitted = docs.sparkSession.sparkContext.broadcast(model())
    chosen = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))

    def fn(batch: pa.RecordBatch) -> dict:
        spans = find_spans([t or "" for t in batch.column("text").to_pylist()], fitted.value)
        return {"doc_id": batch.column("doc_id"), "found": [[{"kind": KINDS[k], "start": s, "end": e} for s, k, e in x] for x in spans]}

    return map_arrow(chosen, fn, f"doc_id {dict(docs.dtypes)[id_col]}, found array<struct<kind string, start int, end int>>")


def redact(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents with every span replaced by its kind in angle brackets; ``n_chars``, if there, is set anew."""
    fitted = docs.sparkSession.sparkContext.broadcast(model())
    names = docs.columns

    def fn(batch: pa.RecordBatch) -> dict:
        texts = batch.column(text_col).to_pylist()
        out = []
        for text, spans in zip(texts, find_spans([t or "" for t in texts], fitted.value), strict=True):
            parts, at = [], 0
            for s, k, e in spans:
                if e > at:
                    parts += [text[at:s], tag(KINDS[k], text[s:e])] if s >= at else []
                    at = e
            out.append(text if not spans else "".join(parts) + text[at:])
        return {n: pa.array(out, pa.string()) if n == text_col else batch.column(n) for n in names}

    done = map_arrow(docs, fn, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema))
    return done.withColumn("n_chars", F.length(text_col).cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in names else done


def op6_personal_data(docs: DataFrame) -> DataFrame:
    """The contract's table."""
    return digest_columns(scan_personal(docs), BASE)

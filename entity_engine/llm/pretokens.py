"""Pre-tokens of whole columns of text in numpy: the pre-tokenizer's rule as tests of neighbouring code points.

Both rules cut letters, numbers and other characters into runs and set apart the
English contractions (an apostrophe that begins a pre-token, then s, t, m, d, re,
ve or ll).  With ``attached`` (byte-level files) runs of numbers stay whole, white
space is kept, and a space goes with what follows it; without (files that mark
ends of words) every number character is alone and white space is dropped.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np

OTHER, LETTER, NUMBER, WHITE, EDGE = range(5)
#: The white space of the tokenizer files' expressions.
SPACES = [*range(9, 14), 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
#: What may follow the apostrophe of a contraction.
CONTRACTIONS = ("s", "t", "m", "d", "re", "ve", "ll")


@lru_cache(maxsize=1)
def code_classes() -> np.ndarray:
    """Class of each code point, by the Unicode tables of the expression library."""
    import regex

    out = np.zeros(0x110000, np.uint8)
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    for k, name in ((LETTER, "L"), (NUMBER, "N")):
        for m in regex.finditer(rf"\p{{{name}}}+", every):
            out[ord(m[0][0]) : ord(m[0][-1]) + 1] = k
    out[SPACES] = WHITE
    return out


def points(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First byte and value of each code point."""
    if not len(data) or data.max() < 128:
        return np.arange(len(data)), data.astype(np.int32)
    lead = np.flatnonzero((data & 0xC0) != 0x80)
    b = np.concatenate([data, np.zeros(3, np.uint8)]).astype(np.int32)
    x, y, z, w = (b[lead + k] for k in range(4))
    y, z, w = y & 63, z & 63, w & 63
    value = np.where(x < 0x80, x, np.where(x < 0xE0, (x & 31) << 6 | y, np.where(x < 0xF0, (x & 15) << 12 | y << 6 | z, (x & 7) << 18 | y << 12 | z << 6 | w)))
    return lead, np.minimum(value, 0x10FFFF)


def symbols(data: np.ndarray, off: np.ndarray, attached: bool) -> tuple[np.ndarray, np.ndarray]:
    """All pre-tokens as one stream of symbols, and where each text begins in it.

    A symbol is a byte; the last one of a pre-token is the byte plus 256.
    """
    at, value = points(data)
    kind = code_classes()[value]
    n = len(at)
    edge = np.zeros(n + 1, bool)
    edge[np.searchsorted(at, off)] = True
    before = np.concatenate([[EDGE], kind[:-1]]).astype(np.uint8)
    before[edge[:n]] = EDGE
    after = np.concatenate([kind[1:], [EDGE]]).astype(np.uint8)
    after[edge[1:]] = EDGE
    white = kind == WHITE
    first = kind != before
    if not attached:
        first = (first | (kind == NUMBER)) & ~white
    else:
        first &= white | (before != WHITE) | (np.concatenate([[0], value[:-1]]) != 32)
        # of several white characters before something else, the last one is apart
        first |= white & (before == WHITE) & (after != WHITE) & (after != EDGE)
    mark = np.flatnonzero(first & (value == 39) & (before != OTHER) & (after == LETTER))
    if len(mark):
        padded = np.concatenate([value, np.zeros(2, np.int32)])
        limit = np.flatnonzero(edge)
        room = limit[np.searchsorted(limit, mark, "right")] - mark
        one, two = padded[mark + 1], padded[np.minimum(mark + 2, n + 1)]
        size = np.zeros(len(mark), np.int64)
        for word in CONTRACTIONS:
            hit = (one == ord(word[0])) & (room > len(word)) & (len(word) == 1 or two == ord(word[-1]))
            size[(size == 0) & hit] = 1 + len(word)
        mark, size = mark[size > 0], size[size > 0]
        first[mark + 1] = False
        nxt = mark + size
        some = nxt[nxt < n]
        first[some] |= kind[some] == LETTER
    # a pre-token ends before the next one, before white space that is dropped, and at the end of its text
    ends = np.ones(n, bool)
    ends[:-1] = first[1:]
    if not attached:
        ends[:-1] |= white[1:]
    ends |= edge[1:]
    out = data.astype(np.uint16)
    last = np.append(at[1:], len(data))[ends if attached else ends & ~white] - 1 if n else at
    out[last] += 256
    if attached:
        return out, off
    kept = np.repeat(~white, np.diff(np.append(at, len(data)))) if n else np.zeros(0, bool)
    total = np.concatenate([[0], np.cumsum(kept)])
    return out[kept], total[off]


#: Characters that go through a transducer at a time.
BLOCK = 1 << 18
_GAP = re.compile(r"(?<=\S) (?=\S)")


def blocks(text: str, size: int = BLOCK) -> Iterator[str]:
    """A text in parts of about ``size``, cut before single spaces between words, where no pre-token of either rule goes on."""
    at = 0
    while len(text) - at > size and (m := _GAP.search(text, at + size)):
        yield text[at : m.start()]
        at = m.start()
    yield text[at:] if at else text


class Segments:
    """Texts as special strings, which are found in the text as it is, and blocks of what is between."""

    def __init__(self, special: dict[str, int]):
        self.special = special
        names = sorted(special, key=len, reverse=True)
        self.cut = re.compile("(" + "|".join(map(re.escape, names)) + ")") if names else None

    def of(self, text: str) -> Iterator[tuple[int, str]]:
        """(token of a special string or -1, the string or block)."""
        if self.cut and any(s in text for s in self.special):
            for k, part in enumerate(self.cut.split(text)):
                if k % 2:
                    yield self.special[part], part
                elif part:
                    yield from ((-1, x) for x in blocks(part))
        elif text:
            yield from ((-1, x) for x in blocks(text))

    def groups(self, texts: Iterable[str]) -> Iterator[list[tuple[int, int, str]]]:
        """(number of the text, special token or -1, string) of all texts in order, in groups of bounded size."""
        group, size = [], 0
        for k, text in enumerate(texts):
            for token, part in self.of(text):
                if size + len(part) > BLOCK and group:
                    yield group
                    group, size = [], 0
                group.append((k, token, part))
                size += len(part)
        if group:
            yield group


def joined(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all parts and their offsets."""
    return np.frombuffer(b"".join(parts), np.uint8), np.concatenate([[0], np.cumsum([len(p) for p in parts], dtype=np.int64)])

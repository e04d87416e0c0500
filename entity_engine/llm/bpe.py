"""Byte-pair encoding as a finite-state transducer that is compiled on demand.

A sequence of tokens is the encoding of its text exactly if every two neighbours
could stand side by side when the merge rules ran (``pair_stands``).  So the
encoding of each prefix is that of a shorter prefix and one more token, and a
left-to-right machine can carry it along.

A state holds, for each place where a longer token may still begin, the tokens
between the last emitted one and that place.  What all of these agree on can't
change any more and is emitted on the transition.

How far ahead the machine has to look before a token is certain follows from the
merge list (``sufficient_lookahead``): whether a rule joins ``a b`` depends on
what stands behind ``b`` only through rules of a lesser rank whose left part is
the right end of ``b``, and so on; these chains end, and the longest one bounds
what a state can hold.  The bound is checked whenever a state is made.

Symbols are bytes; the last one of a pre-token is the byte plus 256, which emits
what is left and leads back to the start.
"""

from __future__ import annotations

import json
from array import array
from functools import lru_cache

#: A pre-token's last symbol is its byte plus this.
LAST = 256


@lru_cache(maxsize=1)
def byte_names() -> dict[str, int]:
    """The printable stand-ins of bytes in vocabulary files: visible Latin-1 characters stand for themselves, others from 256 on."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(visible)]
    return {chr(b): b for b in visible} | {chr(256 + k): b for k, b in enumerate(rest)}


class Vocabulary:
    """Tokens, merge rules and special tokens of a tokenizer file, in symbols; token numbers index the lists."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        vocab = model["vocab"]
        self.folds, self.bytewise = bool(spec.get("normalizer")), bool(spec.get("decoder"))
        self.suffix = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = 1 + max([*vocab.values(), *self.special.values()])
        self.names: list[str] = [""] * size
        self.text: list[str | None] = [None] * size
        for token, i in vocab.items():
            if i not in self.special.values():
                self.names[i], self.text[i] = token, self.symbols(token)
        for token, i in self.special.items():
            self.names[i] = token
        self.ids = {s: i for i, s in enumerate(self.text) if s is not None}
        self.rank: dict[int, int] = {}
        self.born, self.left, self.right = [-1] * size, [-1] * size, [-1] * size
        self.lookahead = 0
        self._rules((vocab[a], vocab[b], vocab[a + b]) for a, b in (p.split(" ") if isinstance(p, str) else p for p in model["merges"]))
        self.open = {s[:k] for s in self.ids for k in range(1, len(s))}

    def _rules(self, rules) -> None:
        """Ranks, halves and, along the way, the sufficient look-ahead.

        need[t]: the most symbols that any rule so far with left part t looks at
        behind t.  A rule ``a b`` looks at b and, behind it, at what the lesser rules
        of b's right ends look at.
        """
        need: dict[int, int] = {}
        for k, (a, b, made) in enumerate(rules):
            if self.rank.setdefault(a << 20 | b, k) != k:
                continue
            if self.born[made] < 0:
                self.born[made], self.left[made], self.right[made] = k, a, b
            end, most = b, 0
            while end >= 0:
                most = max(most, need.get(end, 0))
                end = self.right[end]
            need[a] = max(need.get(a, 0), len(self.text[b]) + most)
        self.lookahead = max(need.values(), default=0)
        #: Symbols that a state can hold: encodings of two prefixes, each at most a token short of the text, agree but for the last ``lookahead`` symbols and the token there.
        self.most_held = self.lookahead + 2 * max(map(len, self.ids))

    def symbols(self, token: str) -> str:
        names = byte_names()
        if self.suffix and token.endswith(self.suffix) and len(token) > len(self.suffix):
            body = token[: -len(self.suffix)]
            return "".join(chr(names[c]) for c in body[:-1]) + chr(names[body[-1]] + LAST)
        return "".join(chr(names[c]) for c in token)


class Transducer:
    """States and transitions to sequences of tokens; ``outputs`` numbers the sequences, 0 is the empty one."""

    def __init__(self, vocabulary: Vocabulary):
        self.v = vocabulary
        self.reset()

    def reset(self) -> None:
        self._stands: dict[int, bool] = {}
        self._whole: dict[int, bool] = {}
        self.outputs: list[tuple[int, ...]] = [()]
        self.output_numbers: dict[tuple[int, ...], int] = {(): 0}
        self._begin(self.packed("", ((0, ()),), -1))

    def _begin(self, first: bytes) -> None:
        self.states, self.numbers = [first], {first: 0}

    @staticmethod
    def packed(held: str, chains: tuple, last: int) -> bytes:
        """A state in few bytes: the last token, and of each open place how far back it is and its tokens."""
        flat = array("i", [last])
        for back, chain in chains:
            flat.extend((back, len(chain), *chain))
        return len(flat).to_bytes(2, "little") + flat.tobytes() + held.encode("latin-1")

    @staticmethod
    def unpacked(state: bytes) -> tuple[str, list, int]:
        end = 2 + 4 * int.from_bytes(state[:2], "little")
        flat = array("i", state[2:end]).tolist()
        chains, at = [], 1
        while at < len(flat):
            to = at + 2 + flat[at + 1]
            chains.append((flat[at], tuple(flat[at + 2 : to])))
            at = to
        return state[end:].decode("latin-1"), chains, flat[0]

    def pair_stands(self, a: int, b: int) -> bool:
        """Whether ``a b`` is left as it is: going back through how both were made, no rule joins what meets at their border before either is used up."""
        key = a << 20 | b
        if (known := self._stands.get(key)) is not None:
            return known
        born, rank = self.v.born, self.v.rank
        used_a = used_b = 1 << 60
        while True:
            r = rank.get(a << 20 | b)
            if r is not None and r < used_a and r <= used_b:
                answer = False
                break
            ra, rb = born[a], born[b]
            if ra < 0 and rb < 0:
                answer = True
                break
            if ra > rb:
                used_a, a = ra, self.v.right[a]
            else:
                used_b, b = rb, self.v.left[b]
        self._stands[key] = answer
        return answer

    def whole(self, token: int) -> bool:
        """Whether a token's own symbols are encoded as that token."""
        known = self._whole.get(token)
        if known is None:
            known = self._whole[token] = self.merged(self.v.text[token]) == [token]
        return known

    def merged(self, symbols: str) -> list[int]:
        """Plain merging, rule by rule."""
        out = [self.v.ids[c] for c in symbols]
        while len(out) > 1:
            ranks = [self.v.rank.get(a << 20 | b, 1 << 60) for a, b in zip(out, out[1:], strict=False)]
            best = min(ranks)
            if best == 1 << 60:
                break
            k = ranks.index(best)
            pair, at, new = (out[k], out[k + 1]), 0, []
            made = self.v.ids[self.v.text[pair[0]] + self.v.text[pair[1]]]
            while at < len(out):
                joins = at + 1 < len(out) and (out[at], out[at + 1]) == pair
                new.append(made if joins else out[at])
                at += 1 + joins
            out = new
        return out

    def _state(self, new: bytes) -> int:
        number = self.numbers.get(new)
        if number is None:
            number = self.numbers[new] = len(self.states)
            self.states.append(new)
        return number

    def _output(self, tokens: tuple[int, ...]) -> int:
        number = self.output_numbers.get(tokens)
        if number is None:
            number = self.output_numbers[tokens] = len(self.outputs)
            self.outputs.append(tokens)
        return number

    def _symbol(self, symbol: int) -> str:
        return chr(symbol if self.v.suffix else symbol & 255)

    def _certain(self, waiting: int) -> None:
        if waiting > self.v.most_held:
            raise RuntimeError("a state holds more than the merge list's look-ahead")

    def compile(self, state: int, symbol: int) -> tuple[int, int]:
        """(next state, number of the output) after a symbol."""
        held, chains, last = self.unpacked(self.states[state])
        text = held + self._symbol(symbol)
        n, made, ids = len(text), None, self.v.ids
        for back, chain in chains:
            token = ids.get(text[n - back - 1 :])
            if token is None or not self.whole(token):
                continue
            before = chain[-1] if chain else last
            if before < 0 or self.pair_stands(before, token):
                made = (*chain, token)
                break
        if made is None:
            raise ValueError("a symbol is not in the vocabulary")
        if symbol >= LAST:
            return 0, self._output(made)
        live = [(back + 1, chain) for back, chain in chains if text[n - back - 1 :] in self.v.open] + [(0, made)]
        agreed = 0
        shortest = min(len(c) for _, c in live)
        while agreed < shortest and len({c[agreed] for _, c in live}) == 1:
            agreed += 1
        sent = made[:agreed]
        rest = tuple((back, c[agreed:]) for back, c in live)
        self._certain(max(back + sum(len(self.v.text[t]) for t in c) for back, c in rest))
        before = (sent[-1] if sent else last) if any(not c for _, c in rest) else -1
        return self._state(self.packed(text[n - rest[0][0] :] if rest[0][0] else "", rest, before)), self._output(sent)


class CountingTransducer(Transducer):
    """The transducer with the number of emitted tokens on each transition.

    Of the tokens that wait, a state needs their number and the last one, so far
    fewer states are told apart.
    """

    def reset(self) -> None:
        self._stands, self._whole = {}, {}
        self._begin(self.packed("", ((0, 0, -1),)))

    @staticmethod
    def packed(held: str, waits: tuple) -> bytes:
        """Of each open place: how far back it is, the number of tokens that wait and the last one."""
        return bytes([len(waits)]) + array("i", [x for w in waits for x in w]).tobytes() + held.encode("latin-1")

    @staticmethod
    def unpacked(state: bytes) -> tuple[str, list]:
        end = 1 + 12 * state[0]
        flat = iter(array("i", state[1:end]).tolist())
        return state[end:].decode("latin-1"), list(zip(flat, flat, flat, strict=True))

    def compile(self, state: int, symbol: int) -> tuple[int, int]:
        held, waits = self.unpacked(self.states[state])
        text = held + self._symbol(symbol)
        n, made, ids = len(text), None, self.v.ids
        for back, some, last in waits:
            token = ids.get(text[n - back - 1 :])
            if token is not None and self.whole(token) and (last < 0 or self.pair_stands(last, token)):
                made = (0, some + 1, token)
                break
        if made is None:
            raise ValueError("a symbol is not in the vocabulary")
        if symbol >= LAST:
            return 0, made[1]
        live = [(back + 1, some, last) for back, some, last in waits if text[n - back - 1 :] in self.v.open] + [made]
        sent = min(some for _, some, _ in live)
        self._certain(live[0][0])
        return self._state(self.packed(text[n - live[0][0] :] if live[0][0] else "", [(back, some - sent, last) for back, some, last in live])), sent

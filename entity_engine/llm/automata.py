"""Byte automata: regular expressions to one minimal deterministic automaton.

Expressions are parsed by the standard library's parser and turned into position
graphs; subset construction and partition refinement give a transition array over
byte classes.  ``Scanner`` runs the array over whole columns of text in lock step
on many lanes: every lane starts in the guessed state, and a lane whose
predecessor ended elsewhere is run again until all agree.
"""

from __future__ import annotations

import re._constants as op
import re._parser as parser
from collections.abc import Iterator

import numpy as np

ALL = (1 << 256) - 1


def byte_set(items: str | bytes) -> int:
    return sum(1 << b for b in set(items.encode() if isinstance(items, str) else items))


class Graph:
    """A nondeterministic automaton: ``eps`` and byte-set edges by state."""

    def __init__(self):
        self.eps: list[list[int]] = []
        self.edges: list[list[tuple[int, int]]] = []

    def state(self) -> int:
        self.eps.append([])
        self.edges.append([])
        return len(self.eps) - 1

    def add(self, pattern: str, ignore_case: bool = False) -> tuple[int, int]:
        start = self.state()
        return start, self._sequence(parser.parse(pattern), start, ignore_case)

    def _sequence(self, items, at: int, fold: bool) -> int:
        for kind, value in items:
            at = self._item(kind, value, at, fold)
        return at

    def _item(self, kind, value, at: int, fold: bool) -> int:
        if kind in (op.LITERAL, op.NOT_LITERAL, op.IN, op.ANY):
            to = self.state()
            self.edges[at].append((_members(kind, value, fold), to))
            return to
        if kind is op.SUBPATTERN:
            return self._sequence(value[3], at, fold)
        if kind is op.BRANCH:
            to = self.state()
            for branch in value[1]:
                self.eps[self._sequence(branch, at_new := self._fork(at), fold)].append(to)
                del at_new
            return to
        if kind is op.MAX_REPEAT:
            low, high, body = value
            for _ in range(low):
                at = self._sequence(body, at, fold)
            if high is op.MAXREPEAT:
                loop = self.state()
                self.eps[at].append(loop)
                self.eps[self._sequence(body, loop, fold)].append(loop)
                return loop
            out = self.state()
            self.eps[at].append(out)
            for _ in range(high - low):
                at = self._sequence(body, at, fold)
                self.eps[at].append(out)
            return out
        raise ValueError(f"not supported in a rule: {kind}")

    def _fork(self, at: int) -> int:
        to = self.state()
        self.eps[at].append(to)
        return to

    def turned(self) -> Graph:
        """The graph of the expressions read backwards."""
        out = Graph()
        out.eps, out.edges = [[] for _ in self.eps], [[] for _ in self.edges]
        for s, to in enumerate(self.eps):
            for t in to:
                out.eps[t].append(s)
        for s, to in enumerate(self.edges):
            for mask, t in to:
                out.edges[t].append((mask, s))
        return out

    def closure(self, states) -> frozenset[int]:
        seen, todo = set(states), list(states)
        while todo:
            for t in self.eps[todo.pop()]:
                if t not in seen:
                    seen.add(t)
                    todo.append(t)
        return frozenset(seen)


def _members(kind, value, fold: bool) -> int:
    if kind is op.ANY:
        return ALL & ~(1 << 10)
    if kind is op.IN:
        out, negate = 0, False
        for k, v in value:
            if k is op.NEGATE:
                negate = True
            elif k is op.RANGE:
                out |= sum(1 << b for b in range(v[0], v[1] + 1))
            elif k is op.LITERAL:
                out |= 1 << v
            else:
                raise ValueError(f"not supported in a class: {k}")
        out = _folded(out) if fold else out
        return ALL & ~out if negate else out
    out = _folded(1 << value) if fold else 1 << value
    return ALL & ~out if kind is op.NOT_LITERAL else out


def _folded(members: int) -> int:
    out = members
    for b in range(65, 91):
        if members >> b & 1 or members >> (b + 32) & 1:
            out |= 1 << b | 1 << (b + 32)
    return out


class Automaton:
    """``step[state * classes + cls[byte]]`` is the next state times ``classes``; ``accepts[state]`` has a bit for each rule."""

    def __init__(self, rules: list[tuple[str, bool]], search: bool, backwards: bool = False):
        """rules: expression and whether letter case is ignored.  search: a match may begin anywhere.  backwards: texts are read from their ends."""
        g = Graph()
        ends, starts = {}, []
        for k, (pattern, fold) in enumerate(rules):
            a, z = g.add(pattern, fold)[:: -1 if backwards else 1]
            starts.append(a)
            ends[z] = 1 << k
        if backwards:
            g = g.turned()
        self.cls, members = self._classes([m for e in g.edges for m, _ in e])
        bits = lambda states: sum(1 << s for s in g.closure(states))
        reach = [bits([t]) for t in range(len(g.eps))]
        moves = [[0] * len(members) for _ in g.edges]
        for s, edges in enumerate(g.edges):
            for mask, t in edges:
                for c, m in enumerate(members):
                    if mask & m:
                        moves[s][c] |= reach[t]
        begin = bits(starts)
        always = begin if search else 0
        ids, todo, rows = {begin: 0}, [begin], []
        for now in todo:
            row, own = [always] * len(members), [moves[s] for s in range(now.bit_length()) if now >> s & 1]
            for move in own:
                row = [a | b for a, b in zip(row, move, strict=True)]
            for nxt in row:
                if nxt not in ids:
                    ids[nxt] = len(ids)
                    todo.append(nxt)
            rows.append([ids[x] for x in row])
        step = np.array(rows, np.int64)
        accepts = np.array([sum(rule for z, rule in ends.items() if x >> z & 1) for x in ids], np.int64)
        dead = np.array([not x for x in ids])
        step, accepts, dead = self._minimised(step, accepts, dead)
        self.n, self.width = step.shape
        self.accepts, self.dead = accepts, dead
        self.table = step
        self.step = (step * self.width).astype(np.int32).ravel()

    @staticmethod
    def _classes(masks: list[int]) -> tuple[np.ndarray, list[int]]:
        by: dict[tuple, list[int]] = {}
        distinct = sorted(set(masks))
        for b in range(256):
            by.setdefault(tuple(m >> b & 1 for m in distinct), []).append(b)
        cls = np.zeros(256, np.int32)
        for k, members in enumerate(by.values()):
            cls[members] = k
        return cls, [1 << v[0] for v in by.values()]

    @staticmethod
    def _minimised(step: np.ndarray, accepts: np.ndarray, dead: np.ndarray) -> tuple[np.ndarray, ...]:
        """Partition refinement until no block is split; the start state stays 0."""
        block = np.unique(np.stack([accepts, dead.astype(np.int64)], 1), axis=0, return_inverse=True)[1].ravel()
        while True:
            finer = np.unique(np.concatenate([block[:, None], block[step]], 1), axis=0, return_inverse=True)[1].ravel()
            if finer.max() == block.max():
                break
            block = finer
        first = np.full(finer.max() + 1, -1)
        order = []
        for s, b in enumerate(finer):
            if first[b] < 0:
                first[b] = len(order)
                order.append(s)
        return first[finer[step[order]]], accepts[order], dead[order]

    def resets(self, byte: int) -> bool:
        """Whether this byte leads back to the start from every state."""
        return bool((self.table[:, self.cls[byte]] == 0).all())

    def longest(self, text: bytes, at: int, stop: int, step: int = 1) -> int:
        """Where the longest match from ``at`` ends, at most at ``stop``; -1 if there is none.  step: -1 to read backwards, towards a lesser ``stop``."""
        if not hasattr(self, "_rows"):
            self._rows = [row[self.cls].tolist() for row in self.table]
            self._final, self._dead = [bool(x) for x in self.accepts], self.dead.tolist()
        rows, final, dead = self._rows, self._final, self._dead
        s, found = 0, -1
        while at != stop:
            s = rows[s][text[at if step > 0 else at - 1]]
            if dead[s]:
                break
            at += step
            if final[s]:
                found = at
        return found


class Scanner:
    """Lock-step runs of a search automaton over texts joined by a resetting byte."""

    LANE = 512
    #: Lanes in a wrong state that are followed one by one.
    FEW = 32

    def __init__(self, automaton: Automaton, separator: int = 10):
        if not automaton.resets(separator):
            raise ValueError("a rule can match over the separator")
        self.a, self.separator = automaton, separator

    def hits(self, texts: list[bytes]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(number of a text, places after which some rule has matched, the rules' bits) of the texts with any."""
        off = np.concatenate([[0], np.cumsum([len(t) + 1 for t in texts], dtype=np.int64)])
        at = 0
        while at < len(texts):
            to = max(at + 1, int(np.searchsorted(off, off[at] + (1 << 22), "right")) - 1)
            sep = bytes([self.separator])
            place, bits = self._run(np.frombuffer(sep.join(texts[at:to]) + sep, np.uint8))
            order = np.argsort(place, kind="stable")
            place, bits = place[order] + off[at], bits[order]
            owner = np.searchsorted(off, place, "right") - 1
            cuts = np.flatnonzero(np.diff(owner, prepend=-1))
            for a, z in zip(cuts.tolist(), [*cuts.tolist(), len(owner)][1:], strict=True):
                yield int(owner[a]), place[a:z] - off[owner[a]] + 1, bits[a:z]
            at = to

    def _run(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places after which some rule has matched, and the rules' bits."""
        lanes = -(-len(data) // self.LANE)
        padded = np.full(lanes * self.LANE, self.separator, np.uint8)
        padded[: len(data)] = data
        symbol = np.ascontiguousarray(self.a.cls[padded].reshape(lanes, self.LANE).T)
        begin = np.zeros(lanes, np.int32)
        past = np.empty((self.LANE, lanes), np.int32)
        state = begin
        for j in range(self.LANE):
            state = self.a.step.take(state + symbol[j])
            past[j] = state
        while True:
            right = np.concatenate([[0], past[-1][:-1]]).astype(np.int32)
            wrong = np.flatnonzero(right != begin)
            if not len(wrong):
                break
            if len(wrong) <= self.FEW:
                for lane in wrong.tolist():
                    self._follow(lane, int(right[lane]), begin, past, symbol)
                continue
            begin = right
            state = begin[wrong]
            for j in range(self.LANE):
                state = self.a.step.take(state + symbol[j, wrong])
                same = past[j, wrong] == state
                past[j, wrong] = state
                if same.all():
                    break
        hit = self._accepting()[past]
        j, lane = np.nonzero(hit)
        return lane * self.LANE + j, self.a.accepts[past[j, lane] // self.a.width]

    def _follow(self, lane: int, state: int, begin: np.ndarray, past: np.ndarray, symbol: np.ndarray) -> None:
        """Run a lane and those after it, byte by byte, until a known state is met again."""
        step = self._steps()
        while lane < len(begin) and begin[lane] != state:
            begin[lane] = state
            old, new = past[:, lane].tolist(), []
            for known, c in zip(old, symbol[:, lane].tolist(), strict=True):
                state = step[state + c]
                if state == known:
                    break
                new.append(state)
            past[: len(new), lane] = new
            if len(new) < len(old):
                return
            lane += 1

    def _steps(self) -> list[int]:
        if not hasattr(self, "_list"):
            self._list = self.a.step.tolist()
        return self._list

    def _accepting(self) -> np.ndarray:
        if not hasattr(self, "_flag"):
            self._flag = np.repeat(self.a.accepts != 0, self.a.width)
        return self._flag

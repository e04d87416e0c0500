"""Lock-step runs of a transducer over chunks of a symbol stream.

Transitions are kept in an open-addressing table of numpy arrays and compiled when
first met.  A stream is cut into chunks of equal length, whatever it holds, and a
chunk is a map from the state before it to the state after it and what it emits.
As a pre-token's last symbol leads back to the start, a chunk with such a symbol
ends in one state whatever came before; a chunk inside one very long pre-token is
composed with its neighbours by a prefix scan of maps (``ChunkMap``).  So the state
before each chunk is known, and all chunks run side by side:

1.  from behind the first last symbol to the end of the chunk;
2.  what is before it, from the state that the chunks before lead to.

Memory is bounded: ``TRANSITIONS`` and ``STATES`` are looked at before each stream,
and beyond them everything is compiled anew, which changes no result.
"""

from __future__ import annotations

import numpy as np

from .bpe import LAST, Transducer

CHUNK = 256
TRANSITIONS, STATES = 900_000, 300_000
BITS = 20
SPREAD = np.uint64(0x9E3779B97F4A7C15)


class ChunkMap:
    """What a chunk does to a state: the next state and the sum of outputs.  Maps of neighbouring chunks compose, in any grouping."""

    def __init__(self, lanes: Lanes, chunk: np.ndarray | None = None, pair: tuple[ChunkMap, ChunkMap] | None = None):
        self.lanes, self.chunk, self.pair = lanes, chunk, pair
        self.known: dict[int, tuple[int, int]] = {}

    def __call__(self, state: int) -> tuple[int, int]:
        got = self.known.get(state)
        if got is None:
            if self.pair:
                middle, a = self.pair[0](state)
                end, b = self.pair[1](middle)
                got = end, a + b
            else:
                got = self.lanes.walk(self.chunk.tolist(), state)
            self.known[state] = got
        return got

    def then(self, other: ChunkMap) -> ChunkMap:
        return ChunkMap(self.lanes, pair=(self, other))

    @staticmethod
    def scan(maps: list[ChunkMap]) -> list[ChunkMap]:
        """All prefixes' maps, in a logarithmic number of rounds."""
        step = 1
        while step < len(maps):
            maps = [maps[k - step].then(m) if k >= step else m for k, m in enumerate(maps)]
            step *= 2
        return maps


class Lanes:
    def __init__(self, machine: Transducer, chunk: int = CHUNK):
        self.machine, self.chunk = machine, chunk
        self.resets = -1
        self._clear()

    def _clear(self) -> None:
        self.machine.reset()
        self._room(BITS)
        self.resets += 1

    def _room(self, bits: int) -> None:
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys = np.full(1 << bits, -1, np.int64)
        self.to, self.out = np.zeros(1 << bits, np.int32), np.zeros(1 << bits, np.int32)
        self.filled = 0

    def _add(self, key: int) -> int:
        """Compile a transition; its slot."""
        to, out = self.machine.compile(key >> 9, key & 511)
        if 2 * self.filled > self.mask:
            old = self.keys >= 0
            rows = self.keys[old].tolist(), self.to[old].tolist(), self.out[old].tolist()
            self._room(int(self.mask).bit_length() + 1)
            for row in zip(*rows, strict=True):
                self._put(*row)
        return self._put(key, to, out)

    def _put(self, key: int, to: int, out: int) -> int:
        slot = self._slot(key)
        self.keys[slot], self.to[slot], self.out[slot] = key, to, out
        self.filled += 1
        return slot

    def _slot(self, key: int) -> int:
        """Where a key is, or would be."""
        slot = (key * int(SPREAD) & (1 << 64) - 1) >> int(self.shift)
        while self.keys[slot] >= 0 and self.keys[slot] != key:
            slot = slot + 1 & self.mask
        return slot

    def find(self, key: np.ndarray) -> np.ndarray:
        """Slots of transitions, compiled where they are missing."""
        slot = ((key.view(np.uint64) * SPREAD) >> self.shift).view(np.int64)
        wrong = self.keys.take(slot) != key
        if not wrong.any():
            return slot
        todo = np.flatnonzero(wrong)
        while len(todo):
            held = self.keys[slot[todo]]
            missing = todo[held == -1]
            if len(missing):
                size = self.mask
                for k in np.unique(key[missing]).tolist():
                    if self.keys[self._slot(k)] != k:
                        self._add(k)
                if self.mask != size:  # a larger table: all slots are other ones
                    return self.find(key)
            else:
                slot[todo] = slot[todo] + 1 & self.mask
            todo = todo[self.keys[slot[todo]] != key[todo]]
        return slot

    def walk(self, symbols: list[int], state: int = 0) -> tuple[int, int]:
        """(state, sum of outputs), one symbol after another."""
        total = 0
        for c in symbols:
            state, out = self.step(state, c)
            total += out
        return state, total

    def step(self, state: int, symbol: int) -> tuple[int, int]:
        key = state << 9 | symbol
        slot = self._slot(key)
        if self.keys[slot] != key:
            slot = self._add(key)
        return int(self.to[slot]), int(self.out[slot])

    def run(self, stream: np.ndarray) -> np.ndarray:
        """Output of every symbol of a stream that ends with a pre-token's last symbol."""
        if self.filled > TRANSITIONS or len(self.machine.states) > STATES:
            self._clear()
        n, size = len(stream), self.chunk
        if not n:
            return np.zeros(0, np.int32)
        lanes = -(-n // size)
        padded = np.full(lanes * size, 97 + LAST, np.int64)
        padded[:n] = stream
        rows = padded.reshape(lanes, size)
        last = rows >= LAST
        through = ~last.any(1)
        head = np.where(through, size, last.argmax(1) + 1)
        order = np.argsort(head, kind="stable")
        grid = np.ascontiguousarray(rows[order].T)
        out = np.zeros((size, lanes), np.int32)
        # behind the first last symbol
        state = np.zeros(lanes, np.int64)
        behind = np.searchsorted(head[order], np.arange(size), "right")
        for j in range(size):
            if k := behind[j]:
                slot = self.find(state[:k] << 9 | grid[j, :k])
                state[:k] = self.to.take(slot)
                out[j, :k] = self.out.take(slot)
        exits = np.empty(lanes, np.int64)
        exits[order] = state
        entry = np.concatenate([[0], exits[:-1]])
        self._compose(rows, through, entry)
        # up to it
        state = entry[order]
        for j in range(size):
            if (k := behind[j]) < lanes:
                slot = self.find(state[k:] << 9 | grid[j, k:])
                state[k:] = self.to.take(slot)
                out[j, k:] = self.out.take(slot)
        result = np.empty((lanes, size), np.int32)
        result[order] = out.T
        return result.ravel()[:n]

    def _compose(self, rows: np.ndarray, through: np.ndarray, entry: np.ndarray) -> None:
        """States before the chunks that follow one without any last symbol."""
        at = np.flatnonzero(through)
        for run in np.split(at, np.flatnonzero(np.diff(at) > 1) + 1) if len(at) else ():
            maps = ChunkMap.scan([ChunkMap(self, rows[k]) for k in run.tolist()])
            for k, m in zip(run.tolist(), maps, strict=True):
                if k + 1 < len(entry):
                    entry[k + 1] = m(int(entry[run[0]]))[0]

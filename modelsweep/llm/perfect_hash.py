"""A minimal perfect hash over distinct 64-bit keys, with stored fingerprints.

Levels of bit arrays: a key that is alone in its cell of a level takes that bit, the others go to the next level. A key's
slot is the rank of its bit. Building and asking are vectorised; an ask touches a constant expected number of cells.
"""

from __future__ import annotations

import io

import numpy as np

from modelsweep.llm.common import GOLDEN, mix64

#: Cells for each key that is left.
SPREAD = 2
LEVELS = 48


def _cell(keys: np.ndarray, level: int, cells: int) -> np.ndarray:
    return (mix64(keys + GOLDEN * np.uint64(level + 1)) % np.uint64(cells)).astype(np.int64)


class PerfectHash:
    def __init__(self, cells: np.ndarray, bits: np.ndarray, fingerprints: np.ndarray):
        self.cells, self.bits, self.fingerprints = cells, bits, fingerprints
        self.start = np.concatenate([[0], np.cumsum(cells)])
        ones = np.bitwise_count(bits).astype(np.int64)
        self.rank = np.concatenate([[0], np.cumsum(ones)])

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        """keys: distinct unsigned 64-bit integers."""
        left, cells, flags = keys, [], []
        while len(left):
            if len(cells) >= LEVELS:
                raise ValueError("keys are not distinct")
            n = SPREAD * len(left) + 1
            at = _cell(left, len(cells), n)
            alone = np.bincount(at, minlength=n) == 1
            flags.append(alone)
            cells.append(n)
            left = left[~alone[at]]
        flat = np.concatenate(flags) if flags else np.zeros(0, bool)
        bits = np.packbits(np.pad(flat, (0, -len(flat) % 64)), bitorder="little").view(np.uint64)
        made = cls(np.array(cells, np.int64), bits, np.zeros(len(keys), np.uint32))
        made.fingerprints[made.slot(keys)] = cls.fingerprint(keys)
        return made

    @staticmethod
    def fingerprint(keys: np.ndarray) -> np.ndarray:
        return (mix64(keys ^ GOLDEN) >> np.uint64(32)).astype(np.uint32)

    def slot(self, keys: np.ndarray) -> np.ndarray:
        """Slots of keys; -1 for some of those that were not built in, an arbitrary slot for the rest."""
        out = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        for level, n in enumerate(self.cells):
            at = self.start[level] + _cell(keys[todo], level, int(n))
            word, bit = at >> 6, (at & 63).astype(np.uint64)
            hit = (self.bits[word] >> bit) & np.uint64(1) == 1
            w, b = word[hit], bit[hit]
            out[todo[hit]] = self.rank[w] + np.bitwise_count(self.bits[w] & ((np.uint64(1) << b) - np.uint64(1)))
            todo = todo[~hit]
            if not len(todo):
                break
        return out

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Slots of keys whose fingerprint agrees, else -1 (a strange key agrees with chance 2**-32)."""
        at = self.slot(keys)
        if not len(self.fingerprints):
            return at
        return np.where((at >= 0) & (self.fingerprints[at] == self.fingerprint(keys)), at, -1)

    def dump(self, **more: np.ndarray) -> bytes:
        np.savez(out := io.BytesIO(), cells=self.cells, bits=self.bits, fingerprints=self.fingerprints, **more)
        return out.getvalue()

    @classmethod
    def load(cls, blob: bytes) -> tuple[PerfectHash, dict[str, np.ndarray]]:
        x = dict(np.load(io.BytesIO(blob)))
        return cls(x.pop("cells"), x.pop("bits"), x.pop("fingerprints")), x

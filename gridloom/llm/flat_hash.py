"""Open-addressing hash tables in arrays: many keys are looked up at once."""

from __future__ import annotations

import numpy as np

_MULT = np.uint64(0x9E3779B97F4A7C15)
_EMPTY = np.int64(-1)


class FlatHash:
    """Non-negative 64-bit keys to 64-bit values; grows, a third full at most."""

    def __init__(self, keys: np.ndarray | None = None, values: np.ndarray | None = None):
        self._clear(64)
        if keys is not None:
            self.add(keys, values)

    def _clear(self, size: int) -> None:
        self.keys, self.values = np.full(size, _EMPTY), np.zeros(size, np.int64)
        self.mask, self.shift, self.n = np.int64(size - 1), np.uint64(65 - size.bit_length()), 0

    def _spot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * _MULT) >> self.shift).view(np.int64)

    def add(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Keys must be distinct and new."""
        if 3 * (self.n + len(keys)) > len(self.keys):
            held = self.keys != _EMPTY
            keys, values = np.concatenate([self.keys[held], keys]), np.concatenate([self.values[held], values])
            self._clear(1 << (4 * len(keys)).bit_length())
        keys, at = np.ascontiguousarray(keys, np.int64), np.arange(len(keys))
        spot = self._spot(keys)
        while len(at):
            free = self.keys[spot[at]] == _EMPTY
            self.keys[spot[at[free]]] = keys[at[free]]  # of keys that want one spot the last gets it
            won = self.keys[spot[at]] == keys[at]
            self.values[spot[at[won]]] = values[at[won]]
            at = at[~won]
            spot[at] = (spot[at] + 1) & self.mask
        self.n += len(keys)

    def get(self, keys: np.ndarray) -> np.ndarray:
        """The values, -1 for unknown keys."""
        spot = self._spot(keys)
        found = self.keys[spot]
        out = np.where(found == keys, self.values[spot], _EMPTY)
        rest = np.flatnonzero((found != keys) & (found != _EMPTY))
        while len(rest):
            s = spot[rest] = (spot[rest] + 1) & self.mask
            found = self.keys[s]
            hit = found == keys[rest]
            out[rest[hit]] = self.values[s[hit]]
            rest = rest[~hit & (found != _EMPTY)]
        return out

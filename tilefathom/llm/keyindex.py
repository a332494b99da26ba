"""A table of rows by 64-bit key that grows cheaply: new keys go to a small sorted part, which is merged into the large one when it has grown to a quarter of it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np


class Growing:
    """Rows that are appended, in an array that doubles."""

    def __init__(self, dtype, width: int | None = None):
        self.size, self._data = 0, np.empty((1024,) if width is None else (1024, width), dtype)

    def append(self, rows: np.ndarray) -> None:
        need = self.size + len(rows)
        if need > len(self._data):
            grown = np.empty((max(need, 2 * len(self._data)), *self._data.shape[1:]), self._data.dtype)
            grown[: self.size] = self._data[: self.size]
            self._data = grown
        self._data[self.size : need] = rows
        self.size = need

    @property
    def rows(self) -> np.ndarray:
        return self._data[: self.size]


class KeyIndex:
    """Row numbers of keys, in the order in which keys were added; emptied when it would hold more than `most`."""

    def __init__(self, most: int):
        self.most = most
        self.clear()

    def clear(self) -> None:
        self.size = 0
        self._parts = [(np.zeros(0, np.uint64), np.zeros(0, np.int64)) for _ in range(2)]

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The row of each key, -1 if it isn't there."""
        out = np.full(len(keys), -1)
        for known, rows in self._parts:
            if len(known):
                at = np.minimum(np.searchsorted(known, keys), len(known) - 1)
                same = known[at] == keys
                out[same] = rows[at[same]]
        return out

    def add(self, keys: np.ndarray) -> np.ndarray:
        rows = self.size + np.arange(len(keys))
        self.size += len(keys)
        self._parts[1] = self._merged(self._parts[1], (keys, rows))
        if 4 * len(self._parts[1][0]) > max(65_536, len(self._parts[0][0])):
            self._parts = [self._merged(*self._parts), (keys[:0], rows[:0])]
        return rows

    @staticmethod
    def _merged(a, b):
        keys, rows = np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
        order = np.argsort(keys, kind="stable")
        return keys[order], rows[order]

    def rows_of(self, unique: np.ndarray, learn: Callable[[np.ndarray], None], forget: Callable[[], None]) -> np.ndarray:
        """Rows of different keys; learn(indices of the keys that are new) must append their rows in that order, forget() empties them."""
        found = self.find(unique)
        new = np.flatnonzero(found < 0)
        if self.size + len(new) > self.most and self.size:
            self.clear()
            forget()
            new = np.arange(len(unique))
        if len(new):
            learn(new)
            found[new] = self.add(unique[new])
        return found

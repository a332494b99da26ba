"""Bidirectional gated recurrent networks in numpy, with backpropagation through time and Adam. Used by the language and toxicity operators."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from . import caches
from .keyindex import Growing, KeyIndex

Params = dict[str, np.ndarray]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1)


def softmax(x: np.ndarray) -> np.ndarray:
    x = np.exp(x - x.max(axis=-1, keepdims=True))
    return x / x.sum(axis=-1, keepdims=True)


def init_gru(rng: np.random.Generator, name: str, hidden: int) -> Params:
    """Recurrent weights of one direction; the input's share of the gates (update, reset, candidate) is computed by the caller."""
    return {f"{name}.U": (rng.normal(size=(hidden, 3 * hidden)) / hidden**0.5).astype(np.float32), f"{name}.b": np.zeros(3 * hidden, np.float32)}


def _live(mask: np.ndarray) -> np.ndarray:
    """For each step how many rows reach up to the last one that isn't masked: few, where long rows come first."""
    return np.where(mask.any(axis=1), mask.shape[1] - mask[:, ::-1].argmax(axis=1), 0)


def gru_forward(p: Params, name: str, gates: np.ndarray, mask: np.ndarray, reverse: bool, keep: bool = False):
    """States (steps, rows, hidden) from input gates (steps, rows, 3 * hidden); a masked step leaves the state, and only the rows up to the last live one are worked on. keep: also what backward needs."""
    U, b = p[f"{name}.U"], p[f"{name}.b"]
    steps, rows, h3 = gates.shape
    h = h3 // 3
    state = np.zeros((rows, h), np.float32)
    states = np.empty((steps, rows, h), np.float32)
    saved = []
    live = _live(mask)
    for t in range(steps - 1, -1, -1) if reverse else range(steps):
        n = live[t]
        before = state[:n]
        x = gates[t, :n] + b
        r = before @ U
        zr = sigmoid(x[:, : 2 * h] + r[:, : 2 * h])
        z, reset = zr[:, :h], zr[:, h:]
        c = np.tanh(x[:, 2 * h :] + reset * r[:, 2 * h :])
        new = c + z * (before - c)
        if not mask[t, :n].all():
            new = np.where(mask[t, :n, None], new, before)
        if keep:
            saved.append((t, before, z, reset, c, r[:, 2 * h :]))
        states[t, :n], states[t, n:] = new, state[n:]
        state = states[t]
    return (states, saved) if keep else states


def gru_backward(p: Params, name: str, saved: list, mask: np.ndarray, d_states: np.ndarray, grads: Params) -> np.ndarray:
    """Gradient of the input gates; adds those of the weights."""
    U = p[f"{name}.U"]
    h = U.shape[0]
    d_gates = np.zeros((*d_states.shape[:2], 3 * h), np.float32)
    carry = np.zeros(d_states.shape[1:], np.float32)
    dU, db = np.zeros_like(U), np.zeros(3 * h, np.float32)
    for t, before, z, reset, c, rc in reversed(saved):
        n = len(z)
        carry += d_states[t]
        d = carry[:n]
        m = mask[t, :n, None]
        active = np.where(m, d, 0)
        dz = active * (before - c) * z * (1 - z)
        dc = active * (1 - z) * (1 - c * c)
        dr = dc * rc * reset * (1 - reset)
        d_x = np.concatenate([dz, dr, dc], axis=1)
        d_r = np.concatenate([dz, dr, dc * reset], axis=1)
        d_gates[t, :n] = d_x
        dU += before.T @ d_r
        db += d_x.sum(axis=0)
        carry[:n] = np.where(m, active * z, d) + d_r @ U.T
    for key, value in ((f"{name}.U", dU), (f"{name}.b", db)):
        grads[key] = grads.get(key, 0) + value
    return d_gates


def sums_at(out: np.ndarray, index: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """out, with the rows of each index added up at its place."""
    order = np.argsort(index, kind="stable")
    index = index[order]
    first = np.flatnonzero(np.append(True, index[1:] != index[:-1])) if len(index) else index
    if len(first):
        out[index[first]] += np.add.reduceat(rows[order], first, axis=0)
    return out


class Adam:
    def __init__(self, params: Params, rate: float):
        self.rate, self.step = rate, 0
        self.first = {k: np.zeros_like(v) for k, v in params.items()}
        self.second = {k: np.zeros_like(v) for k, v in params.items()}

    def update(self, params: Params, grads: Params, most_norm: float = 5.0) -> None:
        self.step += 1
        norm = np.sqrt(sum(float((g * g).sum()) for g in grads.values()))
        shrink = min(1.0, most_norm / (norm + 1e-9))
        rate = self.rate * np.sqrt(1 - 0.999**self.step) / (1 - 0.9**self.step)
        for k, g in grads.items():
            g = g * shrink
            self.first[k] += 0.1 * (g - self.first[k])
            self.second[k] += 0.001 * (g * g - self.second[k])
            params[k] -= (rate * self.first[k] / (np.sqrt(self.second[k]) + 1e-8)).astype(np.float32)


class Memo:
    """A bounded table of float rows by 64-bit key, kept by a Python worker."""

    def __init__(self, most: int):
        self.index = KeyIndex(most)
        self._rows: Growing | None = None

    @property
    def rows(self) -> np.ndarray:
        return self._rows.rows

    def _forget(self) -> None:
        self._rows = None

    def places(self, unique: np.ndarray, compute: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        """Rows of different keys; compute gives the rows of those (by their indices) that aren't there."""

        def learn(new: np.ndarray) -> None:
            rows = compute(new)
            if self._rows is None:
                self._rows = Growing(np.float32, rows.shape[1])
            self._rows.append(rows)

        return self.index.rows_of(unique, learn, self._forget)


_MEMOS: dict[str, Memo] = {}
caches.register("network", _MEMOS)


def memo_for(key: str, most: int) -> Memo:
    """The worker's memo of one trained network; that of another network is let go."""
    if key not in _MEMOS:
        _MEMOS.clear()
        _MEMOS[key] = Memo(most)
    return _MEMOS[key]


def byte_matrix(data: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(steps, rows) of the bytes of short ranges, and which are there."""
    steps = int(length.max()) if len(length) else 1
    t = np.arange(steps)[:, None]
    mask = t < length[None, :]
    return np.where(mask, data[np.minimum(start[None, :] + t, len(data) - 1)], 0), mask

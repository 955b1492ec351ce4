"""Compressed diagonals in memory: the whole recurrence of a batch of queries in one task, for chains of bounded size.

A tensor is kept by its occupied diagonals: their offsets, how many elements each holds, the elements' positions in
ascending order and their values. Every diagonal knows the numbers of its two projections (without the last dimension,
without the first) and the shift that the former gives positions, so a product pairs elements by (number, position)
alone. All queries of a batch share each product: what they hold is one sorted list of (query, diagonal, position).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


def _numbered(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct rows in order, number of each row). Rows without columns are all alike."""
    if rows.shape[1] == 0:
        return rows[: min(1, len(rows))], np.zeros(len(rows), np.int64)
    distinct, number = np.unique(rows, axis=0, return_inverse=True)
    return distinct, number.reshape(-1)


@dataclass(frozen=True)
class Diagonals:
    """offsets (one row a diagonal), start (where each one's elements begin, and the end), pos and val."""

    offsets: np.ndarray
    start: np.ndarray
    pos: np.ndarray
    val: np.ndarray

    @classmethod
    def of(cls, coords: np.ndarray, val: np.ndarray) -> "Diagonals":
        """From distinct coordinates, one row an element."""
        coords = np.asarray(coords, np.int64)
        offsets, which = _numbered(coords[:, :-1] - coords[:, -1:])
        order = np.lexsort((coords[:, -1], which))
        start = np.searchsorted(which[order], np.arange(len(offsets) + 1))
        return cls(offsets, start, coords[order, -1], np.asarray(val, np.float64)[order])

    @property
    def bytes(self) -> int:
        return self.offsets.nbytes + self.start.nbytes + self.pos.nbytes + self.val.nbytes

    def diagonal_of(self) -> np.ndarray:
        """The number of each element's diagonal."""
        return np.repeat(np.arange(len(self.offsets)), np.diff(self.start))

    def coords(self) -> np.ndarray:
        return np.concatenate([self.offsets[self.diagonal_of()] + self.pos[:, None], self.pos[:, None]], axis=1)


@dataclass(frozen=True)
class States:
    """State tensors of several queries: offsets of the diagonals, and per element (query, diagonal, position, value),
    in that order."""

    offsets: np.ndarray
    query: np.ndarray
    diagonal: np.ndarray
    pos: np.ndarray
    val: np.ndarray

    def above(self, floor: float) -> "States":
        return self.only(self.val > floor)

    def only(self, keep: np.ndarray) -> "States":
        return States(self.offsets, self.query[keep], self.diagonal[keep], self.pos[keep], self.val[keep])

    def coords(self) -> np.ndarray:
        return np.concatenate([self.offsets[self.diagonal] + self.pos[:, None], self.pos[:, None]], axis=1)

    def diagonals(self, query: int) -> Diagonals:
        """One query's tensor, occupied diagonals only."""
        mine = self.query == query
        used, which = np.unique(self.diagonal[mine], return_inverse=True)
        return Diagonals(self.offsets[used], np.searchsorted(which, np.arange(len(used) + 1)), self.pos[mine], self.val[mine])


class Chain:
    """A transition tensor of m dimensions, ready for products with vectors (l = 1) and with tensors of m - 1."""

    def __init__(self, coords: np.ndarray, p: np.ndarray):
        self.M = M = Diagonals.of(coords, p)
        self.m = coords.shape[1]
        self.contexts = _numbered(np.asarray(coords, np.int64)[:, :-1])[0]
        off = M.offsets
        self.shift = off[:, -1]
        # projection table: number of each diagonal without its last and without its first dimension
        self.out_offsets, self.beta = _numbered(off[:, :-1] - off[:, -1:])
        self.in_offsets, self.gamma = _numbered(off[:, 1:])
        # a tensor that a product gives lists the diagonals of out_offsets: which of in_offsets are they
        both, number = _numbered(np.concatenate([self.in_offsets, self.out_offsets]))
        at = np.full(len(both), -1)
        at[number[: len(self.in_offsets)]] = np.arange(len(self.in_offsets))
        self.met = at[number[len(self.in_offsets) :]]
        d = M.diagonal_of()
        self.size = int(max(M.pos.max(initial=0), M.coords().max(initial=0))) + 1
        self._by_state = self._ordered(M.pos, d)
        self._by_diagonal = self._ordered(self.gamma[d] * self.size + M.pos, d)

    def _ordered(self, key: np.ndarray, d: np.ndarray):
        order = np.argsort(key, kind="stable")
        return key[order], self.beta[d][order], (self.M.pos + self.shift[d])[order], self.M.val[order]

    def from_vector(self, query: np.ndarray, state: np.ndarray, p: np.ndarray) -> States:
        """The first product, with query vectors given as elements."""
        return self._product(self._by_state, query, np.asarray(state, np.int64), p)

    def step(self, s: States) -> States:
        """The next product. Diagonals that the chain's projections lack meet nothing."""
        n = self.met[s.diagonal]
        s, n = s.only(n >= 0), n[n >= 0]
        return self._product(self._by_diagonal, s.query, n * self.size + s.pos, s.val)

    def _product(self, by, query, key, val) -> States:
        mine, beta, place, p = by
        lo, hi = np.searchsorted(mine, key), np.searchsorted(mine, key, "right")
        many = hi - lo
        # each element of the right side with every element of the chain that it meets
        left = np.repeat(np.arange(len(key)), many)
        right = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + lo[left]
        # first which places are hit (they come out sorted, so the result is valid as it is), then the sums
        wide = max(1, len(self.out_offsets)) * self.size
        hit, where = np.unique(np.asarray(query)[left] * wide + beta[right] * self.size + place[right], return_inverse=True)
        total = np.bincount(where.reshape(-1), np.asarray(val)[left] * p[right], len(hit))
        return States(self.out_offsets, hit // wide, hit % wide // self.size, hit % self.size, total)

"""Discrete distributions and counters in numpy: alias table, sum tree, scan, open-addressing counts, generic chains."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np


def draw_scan(weights: np.ndarray, u: np.ndarray) -> np.ndarray:
    """The first outcome whose cumulative weight exceeds u times the total."""
    cumulative = np.cumsum(weights)
    return np.minimum(np.searchsorted(cumulative, np.asarray(u) * cumulative[-1], side="right"), len(weights) - 1)


class AliasTable:
    """Bins of equal mass with two outcomes at most: cut, low, high.  Built by pairing under- and overfull bins."""

    def __init__(self, weights: np.ndarray):
        w = np.asarray(weights, float)
        n = len(w)
        self.total = float(w.sum())
        share = w * n / self.total if self.total > 0 else np.ones(n)
        self.cut, self.low, self.high = np.ones(n), np.arange(n), np.arange(n)
        under = [i for i in range(n) if share[i] < 1]
        over = [i for i in range(n) if share[i] >= 1]
        while under and over:
            s, b = under.pop(), over[-1]
            self.cut[s], self.high[s] = share[s], b
            share[b] -= 1 - share[s]
            if share[b] < 1:
                under.append(over.pop())

    def draw(self, u1: np.ndarray, u2: np.ndarray) -> np.ndarray:
        k = np.minimum((np.asarray(u1) * len(self.cut)).astype(int), len(self.cut) - 1)
        return np.where(np.asarray(u2) < self.cut[k], self.low[k], self.high[k])

    def probabilities(self) -> np.ndarray:
        n = len(self.cut)
        out = np.zeros(n)
        np.add.at(out, self.low, self.cut / n)
        np.add.at(out, self.high, (1 - self.cut) / n)
        return out


class SumTree:
    """Weights with draws and updates in O(log n): every inner node holds the sum below it."""

    def __init__(self, weights: np.ndarray):
        w = np.asarray(weights, float)
        self.n = len(w)
        self.size = 1 << max(0, (self.n - 1)).bit_length()
        self.node = np.zeros(2 * self.size)
        self.node[self.size : self.size + self.n] = w
        level = self.size
        while level > 1:
            self.node[level // 2 : level] = self.node[level : 2 * level : 2] + self.node[level + 1 : 2 * level : 2]
            level //= 2

    @property
    def total(self) -> float:
        return float(self.node[1])

    def update(self, i: int, weight: float) -> None:
        at = self.size + i
        change = weight - self.node[at]
        while at:
            self.node[at] += change
            at //= 2

    def draw(self, u: float) -> int:
        rest, at = u * self.node[1], 1
        while at < self.size:
            at *= 2
            if rest >= self.node[at]:
                rest -= self.node[at]
                at += 1
        return min(at - self.size, self.n - 1)


def pick_columns(upto: np.ndarray, rest: np.ndarray) -> np.ndarray:
    """For each column of cumulative weights the first outcome that exceeds `rest`."""
    return np.minimum((upto <= rest).sum(0), len(upto) - 1)


def alias_rows(weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(cut, high) of an alias table for each row; bin j gives j below its cut, else its high.  As many steps as outcomes, for all rows at once."""
    n, k = weights.shape
    share = weights * (k / weights.sum(1))[:, None]
    order = np.argsort(share, 1)
    share = np.take_along_axis(share, order, 1)
    cut, high = np.ones((n, k)), np.repeat(np.arange(k)[None], n, 0)
    small = (share < 1).sum(1)  # the bins below it begin underfull, the others overfull
    row, now, after, big = np.arange(n), np.zeros(n, np.int64), np.ones(n, np.int64), small.copy()
    while True:
        on = (now < np.maximum(small, big)) & (big < k)
        row, now, after, big, small = (x[on] for x in (row, now, after, big, small))
        if not len(row):
            return cut, high
        bin_ = order[row, now]
        cut[row, bin_] = share[row, now]
        high[row, bin_] = order[row, big]
        share[row, big] -= 1 - share[row, now]
        under = share[row, big] < 1
        now, after, big = np.where(under, big, np.where(after < small, after, k)), after + ~under, big + under


def tree_columns(weights: np.ndarray) -> np.ndarray:
    """A sum tree for each column: node 1 is the root, those below node j are 2j and 2j + 1, leaves come last."""
    k, n = weights.shape
    size = 1 << max(0, k - 1).bit_length()
    node = np.zeros((2 * size, n))
    node[size : size + k] = weights
    while size > 1:
        node[size // 2 : size] = node[size : 2 * size : 2] + node[size + 1 : 2 * size : 2]
        size //= 2
    return node


def draw_tree_columns(node: np.ndarray, u: np.ndarray, k: int, column: np.ndarray | None = None) -> np.ndarray:
    """A leaf of each tree, or of those in `column`."""
    size, column = len(node) // 2, np.arange(node.shape[1]) if column is None else column
    rest, at = u * node[1, column], np.ones(len(column), np.int64)
    while size > 1:
        at *= 2
        left = node[at, column]
        right = rest >= left
        rest = np.where(right, rest - left, rest)
        at += right
        size //= 2
    return np.minimum(at - len(node) // 2, k - 1)


def count_capacity(length: int, k: int) -> int:
    """Slots for the counts of a row of `length` tokens: the least power of two over min(k, 2 * length)."""
    return 1 << int(min(k, 2 * length)).bit_length()


class OpenTable:
    """Topic counts of one row by linear probing in a power of two of slots."""

    def __init__(self, length: int, k: int):
        self.mask = count_capacity(length, k) - 1
        self.key = np.full(self.mask + 1, -1, np.int64)
        self.count = np.zeros(self.mask + 1, np.int64)
        self.probes = 0

    def _slot(self, topic: int) -> int:
        at = topic & self.mask
        self.probes += 1
        while self.key[at] not in (-1, topic):
            at = at + 1 & self.mask
            self.probes += 1
        return at

    def add(self, topic: int, change: int = 1) -> None:
        at = self._slot(topic)
        self.key[at] = topic
        self.count[at] += change

    def get(self, topic: int) -> int:
        at = self._slot(topic)
        return int(self.count[at]) if self.key[at] == topic else 0

    def items(self) -> dict[int, int]:
        return {int(k): int(c) for k, c in zip(self.key, self.count, strict=True) if k >= 0 and c}


def mixture_draw(mass_a: float, mass_b: float, draw_a: Callable[[], int], draw_b: Callable[[], int], u: float) -> int:
    """A draw of A + B by choosing the part first."""
    return draw_a() if u * (mass_a + mass_b) < mass_a else draw_b()


def mh_chain(x0: int, log_p: Callable, propose: Callable, log_q: Callable, steps: int, uniform: Callable[[], float]) -> int:
    """`steps` steps of a chain that accepts x -> y with min(1, p(y) q(y, x) / p(x) q(x, y)); log_q(a, b) is of proposing b at a."""
    x = x0
    for _ in range(steps):
        y = propose(x)
        if np.log(max(uniform(), 1e-300)) < log_p(y) + log_q(y, x) - log_p(x) - log_q(x, y):
            x = y
    return x


def mh_matrix(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Transition matrix of a chain with target p and proposal rows q[x, y]."""
    k = len(p)
    t = np.zeros((k, k))
    for x in range(k):
        for y in range(k):
            if x != y and q[x, y] > 0:
                t[x, y] = q[x, y] * min(1.0, p[y] * q[y, x] / (p[x] * q[x, y]))
        t[x, x] = 1 - t[x].sum()
    return t


def stationary(t: np.ndarray) -> np.ndarray:
    values, vectors = np.linalg.eig(t.T)
    v = np.real(vectors[:, np.argmin(abs(values - 1))])
    return v / v.sum()

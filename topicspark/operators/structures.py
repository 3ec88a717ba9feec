"""Structures under the sequential samplers: alias table, sum tree, indexed count rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np


class AliasTable:
    """Constant-time draws from fixed weights after a linear build."""

    def __init__(self, weights: np.ndarray):
        w = np.asarray(weights, dtype=np.float64)
        self.weights, self.total, n = w, float(w.sum()), len(w)
        share = (w * (n / self.total)).tolist()
        self.keep, self.other = [1.0] * n, list(range(n))
        small = [i for i in range(n) if share[i] < 1.0]
        large = [i for i in range(n) if share[i] >= 1.0]
        while small and large:
            s, g = small.pop(), large[-1]
            self.keep[s], self.other[s] = share[s], g
            share[g] -= 1.0 - share[s]
            if share[g] < 1.0:
                small.append(large.pop())

    def mass(self) -> float:
        return self.total

    def draw(self, u: float) -> int:
        x = u * len(self.keep)
        i = min(int(x), len(self.keep) - 1)
        return i if x - i < self.keep[i] else self.other[i]

    def probabilities(self) -> np.ndarray:
        keep = np.asarray(self.keep)
        p = keep / len(keep)
        np.add.at(p, self.other, (1.0 - keep) / len(keep))
        return p


class SumTree:
    """Weights under a complete binary tree of sums: update and search in the depth of the tree."""

    def __init__(self, weights: np.ndarray):
        self.n = len(weights)
        self.size = 1 << max(0, (self.n - 1).bit_length())
        self.sums = [0.0] * (2 * self.size)
        self.sums[self.size : self.size + self.n] = [float(x) for x in weights]
        for i in range(self.size - 1, 0, -1):
            self.sums[i] = self.sums[2 * i] + self.sums[2 * i + 1]

    @property
    def total(self) -> float:
        return self.sums[1]

    def __getitem__(self, i: int) -> float:
        return self.sums[self.size + i]

    def update(self, i: int, value: float) -> None:
        i += self.size
        self.sums[i] = value
        while i > 1:
            i >>= 1
            self.sums[i] = self.sums[2 * i] + self.sums[2 * i + 1]

    def find(self, x: float) -> int:
        """The least index whose running sum exceeds x."""
        i = 1
        while i < self.size:
            i *= 2
            if x >= self.sums[i]:
                x -= self.sums[i]
                i += 1
        return min(i - self.size, self.n - 1)


class IndexedCounts:
    """Counts by topic whose non-zeros can be walked without passing the zeros.

    Slots are given out as topics turn up; `dense` lists occupied slots and stays compact by moving its
    last entry into a freed place, `place` says where each slot stands in it. The two arrays take one
    byte an entry where the capacity is at most 256, else two.
    """

    def __init__(self, capacity: int):
        self.dtype = np.uint8 if capacity <= 256 else np.uint16
        self.capacity = capacity
        self.dense, self.place = np.zeros(capacity, self.dtype), np.zeros(capacity, self.dtype)
        self.topic, self.count = np.zeros(capacity, np.int32), np.zeros(capacity, np.int32)
        self.slot: dict[int, int] = {}
        self.free = list(range(capacity - 1, -1, -1))
        self.used = 0

    def __getitem__(self, k: int) -> int:
        s = self.slot.get(k)
        return 0 if s is None else int(self.count[s])

    def inc(self, k: int) -> None:
        s = self.slot.get(k)
        if s is None:
            s = self.free.pop()
            self.slot[k], self.topic[s], self.count[s] = s, k, 0
            self.dense[self.used], self.place[s] = s, self.used
            self.used += 1
        self.count[s] += 1

    def dec(self, k: int) -> None:
        s = self.slot[k]
        self.count[s] -= 1
        if self.count[s] == 0:
            del self.slot[k]
            self.free.append(s)
            self.used -= 1
            last = self.dense[self.used]
            self.dense[self.place[s]] = last
            self.place[last] = self.place[s]

    def items(self) -> Iterator[tuple[int, int]]:
        for i in range(self.used):
            s = self.dense[i]
            yield int(self.topic[s]), int(self.count[s])

    @property
    def index_bytes(self) -> int:
        return 2 * self.capacity * np.dtype(self.dtype).itemsize


class HashCounts(dict):
    """Plain rows for comparison: walking them passes the table's whole capacity."""

    def __init__(self, capacity: int):
        super().__init__()
        self.capacity = capacity

    def __getitem__(self, k: int) -> int:
        return self.get(k, 0)

    def inc(self, k: int) -> None:
        self[k] = self.get(k, 0) + 1

    def dec(self, k: int) -> None:
        if self[k] == 1:
            del self[k]
        else:
            self[k] = self[k] - 1

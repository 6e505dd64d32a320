"""Ids of texts put together from remembered ids of their words, which are known by 64-bit hashes of their bytes."""

from __future__ import annotations

import numpy as np

from . import bytescan as bs

#: Words that a worker remembers, some 40 bytes each, and ids of them, four bytes each; when there are more, it starts anew.
CACHE_WORDS, CACHE_IDS = 2_000_000, 16_000_000


class WordTable:
    """A worker's memory of word ids: a large sorted table and a small one of late arrivals; a subclass says how new words are spelled."""

    def __init__(self):
        self.forget()

    def spell(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of some words of a slice, one word after another, and the number of ids of each."""
        raise NotImplementedError

    def forget(self) -> None:
        none = np.zeros(0, dtype=np.uint64)
        self.old = self.new = (none, np.zeros(0, dtype=np.int64))
        self.flat, self.first = np.zeros(0, dtype=np.uint32), np.zeros(1, dtype=np.int64)

    @staticmethod
    def _look(table: tuple[np.ndarray, np.ndarray], keys: np.ndarray) -> np.ndarray:
        """The number of each word, -1 where it is unknown."""
        if not len(table[0]):
            return np.full(len(keys), -1)
        at = np.searchsorted(table[0], keys)
        at[at == len(table[0])] = 0
        return np.where(table[0][at] == keys, table[1][at], -1)

    def _learn(self, keys: np.ndarray, ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        number = len(self.first) - 1 + np.arange(len(keys))
        self.first = np.concatenate([self.first, self.first[-1] + np.cumsum(sizes)])
        self.flat = np.concatenate([self.flat, ids])
        late = np.concatenate([self.new[0], keys]), np.concatenate([self.new[1], number])
        if len(late[0]) * 4 > len(self.old[0]):
            late = np.concatenate([self.old[0], late[0]]), np.concatenate([self.old[1], late[1]])
            self.old = self.new = (late[0][:0], late[1][:0])
            order = np.argsort(late[0])
            self.old = late[0][order], late[1][order]
        else:
            order = np.argsort(late[0])
            self.new = late[0][order], late[1][order]
        return number

    def ids_of(self, runs: bs.Runs) -> tuple[np.ndarray, np.ndarray]:
        """The ids of a slice's texts, one text after another, and where each text's ids begin."""
        keys, one, back = np.unique(runs.words(), return_index=True, return_inverse=True)
        if len(self.first) + len(keys) > CACHE_WORDS or len(self.flat) > CACHE_IDS:
            self.forget()
        number = self._look(self.old, keys)
        number = np.where(number < 0, self._look(self.new, keys), number)
        fresh = np.flatnonzero(number < 0)
        if len(fresh):
            number[fresh] = self._learn(keys[fresh], *self.spell(runs.data, runs.start[one[fresh]], runs.end[one[fresh]]))
        code = number[back]
        size = self.first[code + 1] - self.first[code]
        total = np.concatenate([[0], np.cumsum(size)])
        return self.flat[gather(self.first[code], size)], total[runs.first]


def gather(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The places first, first + 1, ... of ranges of the given sizes, one range after another."""
    total = np.cumsum(size)
    return np.arange(total[-1] if len(total) else 0) + np.repeat(first - (total - size), size)

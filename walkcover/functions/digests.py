"""The draws of ``draws`` for many keys at once on arrays: only the first 32 bits of each MD5 are worked out."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np

#: Digests that one run of the rounds holds; their arrays stay in a core's cache.
LANES = 16_384
#: Longest text of one MD5 block.
ONE_BLOCK = 55
_WORD = 0xFFFFFFFF
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_SINES = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_TURNS = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]
_PICK = [lambda i: i, lambda i: (5 * i + 1) % 16, lambda i: (3 * i + 5) % 16, lambda i: 7 * i % 16]


def _heads(words: list[int | np.ndarray], n: int) -> np.ndarray:
    """The first digest word of ``n`` blocks, as the number that its eight hexadecimal digits spell. A word is a number, or an array where blocks differ."""
    a, b, c, d = (np.full(n, x, dtype=np.uint32) for x in _START)
    t = np.empty(n, dtype=np.uint32)
    # The last three rounds change the other words only.
    for i in range(61):
        if i < 16:
            np.bitwise_xor(c, d, out=t)
            np.bitwise_and(t, b, out=t)
            np.bitwise_xor(t, d, out=t)
        elif i < 32:
            np.bitwise_xor(b, c, out=t)
            np.bitwise_and(t, d, out=t)
            np.bitwise_xor(t, c, out=t)
        elif i < 48:
            np.bitwise_xor(b, c, out=t)
            np.bitwise_xor(t, d, out=t)
        else:
            np.invert(d, out=t)
            np.bitwise_or(t, b, out=t)
            np.bitwise_xor(t, c, out=t)
        np.add(a, t, out=a)
        word, turn = words[_PICK[i // 16](i)], _TURNS[i // 16][i % 4]
        if isinstance(word, int):
            np.add(a, np.uint32((word + _SINES[i]) & _WORD), out=a)
        else:
            np.add(a, np.uint32(_SINES[i]), out=a)
            np.add(a, word, out=a)
        np.left_shift(a, np.uint32(turn), out=t)
        np.right_shift(a, np.uint32(32 - turn), out=a)
        np.bitwise_or(a, t, out=a)
        np.add(a, b, out=a)
        a, b, c, d = d, a, b, c
    # Round 60 wrote what is now b and will be the first word.
    np.add(b, np.uint32(_START[0]), out=b)
    return b.byteswap(inplace=True)


def _packed(texts: list[bytes], at: int) -> np.ndarray:
    """(word, text): texts of one length as 32-bit words, ``at`` bytes into the first of them."""
    size = -(-(at + len(texts[0])) // 4) * 4
    raw = np.zeros((len(texts), size), dtype=np.uint8)
    raw[:, at : at + len(texts[0])] = np.frombuffer(b"".join(texts), dtype=np.uint8).reshape(len(texts), -1)
    return np.ascontiguousarray(raw.view("<u4").T)


def _by_length(texts: list[str]) -> list[tuple[np.ndarray, list[bytes]]]:
    size = np.array([len(t) for t in texts], dtype=np.int64)
    return [(own := np.flatnonzero(size == k), [texts[i].encode() for i in own]) for k in np.unique(size)]


class Tails:
    """Second parts of keys and the seed, packed once for all first parts."""

    def __init__(self, texts: list[str], seed: int = 42):
        self.size = len(texts)
        self.groups = [(own, [x + f"|{seed}".encode() + b"\x80" for x in part], {}) for own, part in _by_length(texts)]

    def tiles(self, heads: list[str], room: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(places of first parts, places of second parts, draws times 2**32) in tiles; each pair of a first and a second part is in one."""
        room = room or LANES
        for mine, firsts in _by_length(heads):
            firsts = [x + b"|" for x in firsts]
            at, lead = len(firsts[0]) % 4, len(firsts[0]) // 4
            start = _packed(firsts, 0)
            for own, tails, packs in self.groups:
                length = len(firsts[0]) + len(tails[0]) - 1
                if length > ONE_BLOCK:
                    raise ValueError("keys too long for one block")
                pack = packs[at] = packs[at] if at in packs else _packed(tails, at)
                rows = max(1, room // len(own))
                for i in range(0, len(mine), rows):
                    for j in range(0, len(own), room):
                        one, two = start[:, i : i + rows], pack[:, j : j + room]
                        r, c = one.shape[1], two.shape[1]
                        words: list[int | np.ndarray] = [0] * 14 + [8 * length, 0]
                        for k in range(lead + len(pack)):
                            left = one[k] if k < len(one) else None
                            right = two[k - lead] if k >= lead else None
                            if right is None:
                                words[k] = int(left[0]) if r == 1 else np.repeat(left, c)
                            elif left is None:
                                words[k] = np.tile(right, r) if r > 1 else right
                            else:
                                words[k] = np.bitwise_or(left[:, None], right[None, :]).ravel()
                        yield mine[i : i + rows], own[j : j + room], _heads(words, r * c).reshape(r, c)

    def draws(self, heads: list[str]) -> np.ndarray:
        """(first part, second part): the draws times 2**32."""
        out = np.empty((len(heads), self.size), dtype=np.uint32)
        for one, two, found in self.tiles(heads):
            out[np.ix_(one, two)] = found
        return out

"""The least md5 of many beginnings with many numbers, in numpy lanes: exact, a few times faster than a row for each pair."""

from __future__ import annotations

import hashlib
import math

import numpy as np

#: Pairs worked at once, so that an operation's lanes stay in a core's cache; below ``FEW`` the library's md5 is faster.
TILE, FEW = 32_768, 768
_SHIFTS = [s for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for s in four * 4]
_SINES = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_PLACES = list(range(16)) + [(5 * i + 1) % 16 for i in range(16)] + [(3 * i + 5) % 16 for i in range(16)] + [7 * i % 16 for i in range(16)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_LAST = np.uint32(2**32 - 1)


def _block(state: list, words: list, shape: tuple, last: bool = False) -> list:
    """The state after one block of sixteen words; words and state are arrays of 32 bits that broadcast to ``shape``.

    Steps before the first word that differs by column are made once a row. Of a ``last`` block only the state's first
    number is made, which is there three steps before the end.
    """
    narrow = (shape[0], 1)
    alike = 0 if any(x.shape[1] > 1 for x in state) else next((i for i, x in enumerate(words) if x.shape[1] > 1), 16)
    a, b, c, d = (np.array(np.broadcast_to(x, narrow if alike else shape)) for x in state)
    f, t = np.empty(a.shape, np.uint32), np.empty(a.shape, np.uint32)
    for i in range(61 if last else 64):
        if i == alike and i:
            a, b, c, d = (np.array(np.broadcast_to(x, shape)) for x in (a, b, c, d))
            f, t = np.empty(shape, np.uint32), np.empty(shape, np.uint32)
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
        f += a
        f += words[_PLACES[i]] + np.uint32(_SINES[i])
        np.right_shift(f, np.uint32(32 - _SHIFTS[i]), out=t)
        f <<= np.uint32(_SHIFTS[i])
        f |= t
        f += b
        a, b, c, d, f = d, f, b, c, a
    if last:  # three more steps would only move it
        return [state[0] + b]
    return [x + y for x, y in zip(state, (a, b, c, d), strict=True)]


def _as_words(columns: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(columns).view("<u4")


def first_parts(heads: np.ndarray, tails: np.ndarray) -> np.ndarray:
    """Bytes of beginnings (n, p) and ends (m, d) -> the first 32 bits of md5(beginning + end), as (n, m) numbers in the digests' order."""
    (n, p), (m, d) = heads.shape, tails.shape
    blocks = (p + d + 8) // 64 + 1
    left, right = np.zeros((n, blocks * 64), np.uint8), np.zeros((m, blocks * 64), np.uint8)
    left[:, :p], right[:, p : p + d], right[:, p + d] = heads, tails, 0x80
    right[:, -8:] = np.frombuffer(((p + d) * 8).to_bytes(8, "little"), np.uint8)
    left, right = _as_words(left), _as_words(right)
    state = [np.full((1, 1), x, np.uint32) for x in _START]
    for k in range(blocks):
        words = []
        for j in range(k * 16, k * 16 + 16):
            ends = right[None, :, j] if p < j * 4 + 4 and j * 4 < p + d else right[None, :1, j]  # after the end there is the same in all
            own = [x for x, held in ((left[:, j, None], j * 4 < p), (ends, j * 4 + 4 > p)) if held]
            words.append(own[0] if len(own) == 1 else own[0] | own[1])
        state = _block(state, words, np.broadcast_shapes(*(x.shape for x in [state[0], *words])), k == blocks - 1)
    return np.ascontiguousarray(np.broadcast_to(state[0], (n, m))).byteswap()


def least(heads: list[bytes], numbers: list[int], own: list[int]) -> list[tuple[str, int] | None]:
    """For each beginning the number, other than its own, of least (md5 of beginning and number, number), with that md5."""
    if len(heads) * len(numbers) < FEW:
        ends = [(x, str(x).encode()) for x in numbers]
        return [min(((hashlib.md5(h + e).hexdigest(), x) for x, e in ends if x != o), default=None) for h, o in zip(heads, own, strict=True)]
    best: list[tuple[str, int] | None] = [None] * len(heads)
    by_head, by_end = {}, {}
    for i, h in enumerate(heads):
        by_head.setdefault(len(h), []).append(i)
    for x in numbers:
        by_end.setdefault(len(str(x)), []).append(x)
    for p, at in by_head.items():
        begin = np.frombuffer(b"".join(heads[i] for i in at), np.uint8).reshape(len(at), p)
        mine = np.array([own[i] for i in at], np.int64)
        for d, ids in by_end.items():
            ends = np.frombuffer("".join(map(str, ids)).encode(), np.uint8).reshape(len(ids), d)
            ids = np.array(ids, np.int64)
            wide = min(len(ids), TILE)
            high = max(1, TILE // wide)
            for r in range(0, len(at), high):
                for c in range(0, len(ids), wide):
                    part = ids[c : c + wide]
                    half = first_parts(begin[r : r + high], ends[c : c + wide])
                    half[mine[r : r + high, None] == part[None, :]] = _LAST
                    first = half.argmin(axis=1)
                    low = half[np.arange(len(first)), first]
                    several = (half == low[:, None]).sum(axis=1) > 1
                    for k, (j, many) in enumerate(zip(first.tolist(), several.tolist(), strict=True)):
                        i = at[r + k]
                        tied = part[half[k] == low[k]].tolist() if many else [int(part[j])]
                        for x in tied:
                            if x != own[i]:
                                found = (hashlib.md5(heads[i] + str(x).encode()).hexdigest(), x)
                                best[i] = found if best[i] is None else min(best[i], found)
    return best

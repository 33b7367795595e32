"""Suffix order by hash comparison: prefix polynomial hashes, binary search for common extensions, mergesort.

Pieces of text lie one after another in a buffer, each with its own prefix hashes. Two suffixes have a common
extension of n bytes if the hashes of their first n bytes agree; binary search finds the longest within a cap,
so a comparison takes a logarithmic number of steps. A bottom-up mergesort orders the suffixes of every group
at once: an element's place in a merged run is its place in its own run plus its rank in the sibling run, found
by binary search with these comparisons. Neighbours that agree over the cap are verified byte by byte.

Hashes are polynomials over the bytes modulo the prime 2^61 - 1 with a seeded base, so that no regular text (such as
the Thue-Morse word, which defeats every polynomial modulo a power of two) has structural collisions.
"""

from __future__ import annotations

import numpy as np

_rng = np.random.default_rng(20240607)
PRIME = np.uint64((1 << 61) - 1)
BASE = np.uint64(_rng.integers(1 << 60, (1 << 61) - 2, dtype=np.uint64))
INVERSE = np.uint64(pow(int(BASE), -1, int(PRIME)))
#: A byte's letter; not 0, so that leading zero bytes count.
LETTERS = _rng.integers(1, 1 << 60, 256, dtype=np.uint64)
_U30, _U31, _U61 = np.uint64(30), np.uint64(31), np.uint64(61)
_LOW30, _LOW31 = np.uint64((1 << 30) - 1), np.uint64((1 << 31) - 1)


def reduced(z: np.ndarray) -> np.ndarray:
    """Any 64-bit numbers modulo the prime."""
    z = (z & PRIME) + (z >> _U61)
    return np.where(z >= PRIME, z - PRIME, z)


def times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a * b modulo the prime, by halves of 31 bits; 2^61 counts as 1."""
    a_up, a_low, b_up, b_low = a >> _U31, a & _LOW31, b >> _U31, b & _LOW31
    cross = a_low * b_up + a_up * b_low
    return reduced(((a_up * b_up) << np.uint64(1)) + (cross >> _U30) + ((cross & _LOW30) << _U31) + a_low * b_low)


def running(terms: np.ndarray) -> np.ndarray:
    """Sums of the first 0, 1, 2, ... terms modulo the prime; up to 2^32 terms."""
    out = np.zeros(len(terms) + 1, np.uint64)
    up = np.cumsum(terms >> _U31)
    out[1:] = reduced((up >> _U30) + ((up & _LOW30) << _U31) + reduced(np.cumsum(terms & _LOW31)))
    return out


def _power_row(base: np.uint64, n: int) -> np.ndarray:
    row = np.ones(1, np.uint64)
    while len(row) < n:
        row = np.concatenate([row, times(row, times(row[-1:], np.array([base])))])
    return row


class Powers:
    """Powers of the base and of its inverse, grown as needed."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            self.up, self.down = _power_row(BASE, n), _power_row(INVERSE, n)
        return self.up, self.down


POWERS = Powers()


class Pieces:
    """Pieces of bytes in one buffer with their prefix hashes; a suffix is (piece, start in the piece)."""

    def __init__(self, pieces: list[bytes]):
        sizes = np.array([len(p) for p in pieces], np.int64)
        self.base = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        self.data = np.frombuffer(b"".join(pieces), np.uint8)
        self.hash_base = self.base[:-1] + np.arange(len(pieces))
        up, self.down = POWERS.get(int(sizes.max(initial=0)) + 1)
        at = np.arange(len(self.data)) - np.repeat(self.base[:-1], sizes)
        total = running(times(LETTERS[self.data], up[at]))
        # one running sum over the buffer, with each piece's own start taken off
        where = np.arange(len(self.data) + len(pieces)) - np.repeat(np.arange(len(pieces)), sizes + 1)
        self.prefix = reduced(total[where] + (PRIME - np.repeat(total[self.base[:-1]], sizes + 1)))

    def head(self, piece: np.ndarray, start: np.ndarray, n: np.ndarray | int) -> np.ndarray:
        """Hash of the first n bytes of each suffix."""
        at = self.hash_base[piece] + start
        return times(reduced(self.prefix[at + n] + (PRIME - self.prefix[at])), self.down[start])

    def compare(self, pa: np.ndarray, sa: np.ndarray, pb: np.ndarray, sb: np.ndarray, cap: int) -> np.ndarray:
        """-1, 0, 1 for each pair of suffixes, over their first cap bytes, which all must have."""
        out = np.zeros(len(pa), np.int8)
        left = np.flatnonzero(self.head(pa, sa, cap) != self.head(pb, sb, cap))
        if not len(left):
            return out
        pa, sa, pb, sb = pa[left], sa[left], pb[left], sb[left]
        low, high = np.zeros(len(left), np.int64), np.full(len(left), cap - 1, np.int64)  # longest common extension
        while (low < high).any():
            mid = (low + high + 1) >> 1
            same = self.head(pa, sa, mid) == self.head(pb, sb, mid)
            low, high = np.where(same, mid, low), np.where(same, high, mid - 1)
        a, b = self.data[self.base[pa] + sa + low], self.data[self.base[pb] + sb + low]
        out[left] = np.where(a < b, -1, 1)
        return out

    def same_bytes(self, pa: np.ndarray, sa: np.ndarray, pb: np.ndarray, sb: np.ndarray, n: int) -> np.ndarray:
        """Verification: are the first n bytes equal."""
        out = np.empty(len(pa), bool)
        if not len(pa):
            return out
        view = np.lib.stride_tricks.sliding_window_view(self.data, n)
        for i in range(0, len(pa), 8192):
            c = slice(i, i + 8192)
            out[c] = (view[self.base[pa[c]] + sa[c]] == view[self.base[pb[c]] + sb[c]]).all(1)
        return out


def sort_suffixes(pieces: Pieces, group: np.ndarray, piece: np.ndarray, start: np.ndarray, cap: int) -> np.ndarray:
    """Order of the suffixes by group, then by their first cap bytes; equal ones keep their order."""
    order = np.argsort(group, kind="stable")
    n = len(order)
    if not n:
        return order
    g = group[order]
    first = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]]))
    size = np.diff(np.concatenate([first, [n]]))
    base, length = np.repeat(first, size), np.repeat(size, size)
    local = np.arange(n) - base
    width = 1
    while width < size.max():
        at = np.flatnonzero(length > width)
        lo_of = local[at]
        pair = lo_of // (2 * width) * (2 * width)
        is_right = lo_of - pair >= width
        sibling = np.where(is_right, pair, np.minimum(pair + width, length[at]))
        sibling_end = np.minimum(np.where(is_right, pair + width, pair + 2 * width), length[at])
        low, high = base[at] + sibling, base[at] + sibling_end
        begin = low.copy()
        me = order[at]
        while len(live := np.flatnonzero(low < high)):
            mid = (low[live] + high[live]) >> 1
            other = order[mid]
            mine = me[live]
            c = pieces.compare(piece[other], start[other], piece[mine], start[mine], cap)
            before = (c < 0) | ((c == 0) & is_right[live])
            low[live], high[live] = np.where(before, mid + 1, low[live]), np.where(before, high[live], mid)
        own = np.where(is_right, lo_of - pair - width, lo_of - pair)
        to = base[at] + pair + own + (low - begin)
        new = order.copy()
        new[to] = me
        order, width = new, 2 * width
    return order


def repeated(pieces: Pieces, group: np.ndarray, piece: np.ndarray, start: np.ndarray, cap: int) -> np.ndarray:
    """Whether another suffix of its group has the same first cap bytes."""
    order = sort_suffixes(pieces, group, piece, start, cap)
    out = np.zeros(len(order), bool)
    a, b = order[:-1], order[1:]
    near = np.flatnonzero((group[a] == group[b]) & (pieces.head(piece[a], start[a], cap) == pieces.head(piece[b], start[b], cap)))
    a, b = a[near], b[near]
    sound = pieces.same_bytes(piece[a], start[a], piece[b], start[b], cap)
    out[a[sound]] = out[b[sound]] = True
    if not sound.all():  # a collision: the groups concerned are settled by the bytes themselves
        for g in np.unique(group[a[~sound]]):
            own = np.flatnonzero(group == g)
            texts = [pieces.data[pieces.base[piece[i]] + start[i] :][:cap].tobytes() for i in own]
            counts: dict[bytes, int] = {}
            for t in texts:
                counts[t] = counts.get(t, 0) + 1
            out[own] = [counts[t] > 1 for t in texts]
    return out

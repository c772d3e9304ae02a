"""Byte-pair merges of many short pieces at once: one segment tree a piece, all trees side by side in numpy.

A piece of n symbols keeps its live parts as a linked list over its positions. Its segment tree stores, for every live part,
rank * size + position of the pair that begins there, so the root is the leftmost pair of minimum rank. A merge is three point
updates (the merged part, the absorbed one, the left neighbour), each logarithmic. Pieces of one size class take their next merge
together; those without a pair left drop out. Longer pieces go through the same tree one by one.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import chain, compress, repeat
from operator import is_

import numpy as np

#: Symbols up to which pieces are merged side by side, and pieces that one step holds.
SHORT, ABREAST = 64, 4096
NONE_RANK = 1 << 40


def looked_up(known: dict[str, bytes], split: list[list[str]], learn: Callable[[list[str]], None]) -> tuple[list[bytes], set[str]]:
    """For each list of strings what is known of them, joined; and the new ones, which `learn` has put into `known`."""
    flat = list(chain.from_iterable(split))
    found = list(map(known.get, flat))
    new = set(compress(flat, map(is_, found, repeat(None))))
    if new:
        learn(list(new))
        found = [known[x] if v is None else v for x, v in zip(flat, found, strict=True)]
    out, at = [], 0
    for x in split:
        out.append(b"".join(found[at : at + len(x)]))
        at += len(x)
    return out, new


class Merges:
    """Pairs of symbols with rank and product. Ranks are below NONE_RANK, symbols below 2 ** 31."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray, product: np.ndarray):
        keys = left.astype(np.int64) << 32 | right.astype(np.int64)
        # open addressing in a power of two of slots, at most half full; `reach` is the longest way to a key
        bits = max(4, int(2 * len(keys)).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        slots = np.full(1 << bits, -1, np.int32)
        at, rest, self.reach = self.hashed(keys), np.arange(len(keys), dtype=np.int32), 0
        while len(rest):
            place = (at[rest] + self.reach) & self.mask
            free = slots[place] < 0
            slots[place[free]] = rest[free]  # of several for one slot the last stays
            rest = rest[slots[place] != rest]
            self.reach += 1
        self.keys = np.full(1 << bits, -1, np.int64)
        self.ranks = np.full(1 << bits, NONE_RANK, np.int64)
        taken = slots >= 0
        self.keys[taken], self.ranks[taken] = keys[slots[taken]], rank[slots[taken]]
        # rank -> product, for merges read off a root
        self.made = np.zeros(int(rank.max()) + 1 if len(rank) else 1, np.int64)
        self.made[rank] = product

    def hashed(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, NONE_RANK where it has none."""
        keys = left << 32 | right
        at = self.hashed(keys)
        found = np.where(self.keys[at] == keys, self.ranks[at], NONE_RANK)
        open_ = np.flatnonzero((self.keys[at] != keys) & (self.keys[at] >= 0))
        for step in range(1, self.reach):
            if not len(open_):
                break
            place = (at[open_] + step) & self.mask
            seen = self.keys[place]
            hit = seen == keys[open_]
            found[open_[hit]] = self.ranks[place[hit]]
            open_ = open_[~hit & (seen >= 0)]
        return found

    def one_rank(self, left: int, right: int) -> int:
        return int(self.rank(np.array([left]), np.array([right]))[0])

    def merge(self, symbols: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Products of pieces that lie one after another in `symbols`, and how many each has left."""
        symbols = symbols.astype(np.int64)
        first = np.concatenate([[0], np.cumsum(sizes)])
        out, left = symbols.copy(), np.asarray(sizes, np.int64).copy()
        size = 2
        while size <= SHORT:
            rows = np.flatnonzero((sizes <= size) & (sizes > size // 2) & (sizes > 1))
            for k in range(0, len(rows), ABREAST):
                self.abreast(symbols, first, sizes, rows[k : k + ABREAST], size, out, left)
            size *= 2
        for row in np.flatnonzero(sizes > SHORT):
            found = self.alone(symbols[first[row] : first[row + 1]].tolist())
            out[first[row] : first[row] + len(found)] = found
            left[row] = len(found)
        kept = np.arange(len(out)) - np.repeat(first[:-1], sizes) < np.repeat(left, sizes)
        return out[kept], left

    def abreast(self, symbols: np.ndarray, first: np.ndarray, sizes: np.ndarray, rows: np.ndarray, size: int, out: np.ndarray, left: np.ndarray) -> None:
        """Merges pieces of up to `size` symbols; writes products from first[row] on and their number to left."""
        n, width = sizes[rows], 2 * size
        place = np.arange(size)
        inside = place < n[:, None]
        parts = np.where(inside, symbols[np.minimum(first[rows][:, None] + place, len(symbols) - 1)], 0)
        none = NONE_RANK * size
        tree = np.full((len(rows), width), none, np.int64)
        pair = np.flatnonzero((place[:-1] + 1 < n[:, None]).ravel())
        x, y = pair // (size - 1), pair % (size - 1)
        tree[x, size + y] = self.rank(parts[x, y], parts[x, y + 1]) * size + y
        np.minimum(tree, none, out=tree)
        for k in range(size - 1, 0, -1):
            np.minimum(tree[:, 2 * k], tree[:, 2 * k + 1], out=tree[:, k])
        # one column more, for the place behind the last part
        after = np.tile(np.arange(1, size + 2), (len(rows), 1))
        before = np.tile(np.arange(-1, size), (len(rows), 1))
        tree_, parts_, after_, before_ = tree.reshape(-1), parts.reshape(-1), after.reshape(-1), before.reshape(-1)
        alive = inside.copy()
        alive_ = alive.reshape(-1)
        live = np.arange(len(rows))

        def put(base: np.ndarray, at: np.ndarray, key: np.ndarray | int) -> None:
            k = size + at
            tree_[base + k] = key
            while True:
                k = k >> 1
                if not k[0]:
                    break
                two = base + 2 * k
                tree_[base + k] = np.minimum(tree_[two], tree_[two + 1])

        while True:
            low = tree_[live * width + 1]
            more = low < none
            live, low = live[more], low[more]
            if not len(live):
                break
            base, links, cells = live * width, live * (size + 1), live * size
            i = low & (size - 1)
            gone = after_[links + i]
            then = after_[links + gone]
            end = n[live]
            parts_[cells + i] = self.made[low // size]
            alive_[cells + gone] = False
            after_[links + i] = then
            before_[links + np.minimum(then, size)] = i
            right = np.full(len(live), none, np.int64)
            some = np.flatnonzero(then < end)
            right[some] = np.minimum(self.rank(parts_[(cells + i)[some]], parts_[(cells + then)[some]]) * size + i[some], none)
            put(base, gone, none)
            put(base, i, right)
            prior = before_[links + i]
            some = np.flatnonzero(prior >= 0)
            if len(some):
                p = prior[some]
                put(base[some], p, np.minimum(self.rank(parts_[cells[some] + p], parts_[(cells + i)[some]]) * size + p, none))
        counts = alive.sum(axis=1)
        left[rows] = counts
        to = np.repeat(first[rows], counts) + np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
        out[to] = parts[alive]

    def alone(self, parts: list[int]) -> list[int]:
        """The same for one piece of any length, in n log n steps."""
        n = len(parts)
        size = 1 << (n - 1).bit_length()
        none = NONE_RANK * size
        after, before = list(range(1, n + 2)), list(range(-1, n))
        known: dict[tuple[int, int], int] = {}
        ranks = self.rank(np.array(parts[:-1], np.int64), np.array(parts[1:], np.int64))
        tree = np.full(2 * size, none, np.int64)
        tree[size : size + n - 1] = np.minimum(ranks * size + np.arange(n - 1), none)
        for level in range(size.bit_length() - 2, -1, -1):
            a = 1 << level
            tree[a : 2 * a] = np.minimum(tree[2 * a : 4 * a : 2], tree[2 * a + 1 : 4 * a : 2])
        tree = tree.tolist()

        def put(i: int, key: int) -> None:
            k = size + i
            tree[k] = key
            while k > 1:
                k >>= 1
                a, b = tree[2 * k], tree[2 * k + 1]
                low = a if a < b else b
                if tree[k] == low:
                    break
                tree[k] = low

        def pair(i: int) -> int:
            j = after[i]
            if j >= n:
                return none
            key = (parts[i], parts[j])
            rank = known.get(key)
            if rank is None:
                rank = known[key] = self.one_rank(*key)
            return none if rank >= NONE_RANK else rank * size + i

        while (low := tree[1]) < none:
            i = low & (size - 1)
            gone = after[i]
            parts[i] = int(self.made[low // size])
            after[i] = after[gone]
            if after[gone] < n:
                before[after[gone]] = i
            put(gone, none)
            put(i, pair(i))
            if before[i] >= 0:
                put(before[i], pair(before[i]))
        found, i = [], 0
        while i < n:
            found.append(parts[i])
            i = after[i]
        return found

"""Deep-shallow sorting of suffixes.

Suffixes are ordered by multikey quicksort, eight bytes a key, down to a shallow
depth; groups that still agree there have a long common prefix and are ordered
by a blind trie: a tree that keeps only the positions where keys branch, searched
blindly and then corrected by one comparison.
"""

from __future__ import annotations

import numpy as np

#: Bytes that the multikey quicksort looks at, and segment size that it hands to one vector sort.
SHALLOW, SMALL = 16, 1 << 15


def _word(data: np.ndarray, starts: np.ndarray, at: int) -> np.ndarray:
    """Eight bytes from ``starts + at`` on, as one big-endian number; ``data`` is padded."""
    view = np.lib.stride_tricks.as_strided(data, (len(data) - 7, 8), (1, 1))
    return view[starts + at].copy().view(">u8").ravel().astype(np.uint64)


def multikey(data: np.ndarray, starts: np.ndarray, depth: int = SHALLOW) -> np.ndarray:
    """Order of the suffixes by their first ``depth`` bytes (a multiple of 8)."""
    keys = [_word(data, starts, d) for d in range(0, depth, 8)]
    order = np.arange(len(starts))
    stack = [(0, len(starts), 0)]
    while stack:
        lo, hi, d = stack.pop()
        if d == len(keys) or hi - lo < 2:
            continue
        part = order[lo:hi]
        if hi - lo <= SMALL:
            order[lo:hi] = part[np.lexsort([k[part] for k in reversed(keys[d:])])]
            continue
        k = keys[d][part]
        pivot = np.sort(k[:: max(1, len(k) // 9)])[len(k[:: max(1, len(k) // 9)]) // 2]
        less, more = k < pivot, k > pivot
        a, b = int(less.sum()), int(more.sum())
        order[lo:hi] = np.concatenate((part[less], part[~(less | more)], part[more]))
        stack += [(lo, lo + a, d), (lo + a, hi - b, d + 1), (hi - b, hi, d)]
    return order


class BlindTrie:
    """Patricia tree over byte strings of one length; ``walk`` gives their indices in order."""

    def __init__(self):
        self.root: list | None = None
        self.equal: dict[bytes, list[int]] = {}

    def add(self, key: bytes, index: int) -> None:
        same = self.equal.get(key)
        if same is not None:
            same.append(index)
            return
        self.equal[key] = [index]
        if self.root is None:
            self.root = [-1, key]
            return
        node = self.root
        while node[0] >= 0:  # blind search: skipped bytes are not looked at
            node = node[1].get(key[node[0]]) or next(iter(node[1].values()))
        leaf = node[1]
        d = next(i for i, (x, y) in enumerate(zip(leaf, key, strict=True)) if x != y)
        above, branch, node = None, 0, self.root
        while node[0] >= 0 and node[0] < d:
            above, branch = node, key[node[0]]
            node = node[1][branch]
        if node[0] == d:
            node[1][key[d]] = [-1, key]
            return
        fresh = [d, {leaf[d]: node, key[d]: [-1, key]}]
        if above is None:
            self.root = fresh
        else:
            above[1][branch] = fresh

    def walk(self) -> list[list[int]]:
        """Lists of equal strings, in order."""
        out, stack = [], [self.root] if self.root else []
        while stack:
            node = stack.pop()
            if node[0] < 0:
                out.append(self.equal[node[1]])
            else:
                stack += [node[1][b] for b in sorted(node[1], reverse=True)]
        return out


def suffix_order(data: np.ndarray, starts: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes by their first ``depth`` bytes, and a flag where one differs there from the one before.

    Bytes past the end count as zeros.
    """
    data = np.concatenate((data, np.zeros(depth + 8, np.uint8)))
    shallow = max(8, min(SHALLOW, depth // 8 * 8))
    order = multikey(data, starts, shallow)
    new = np.ones(len(starts), bool)
    for d in range(0, shallow, 8):
        k = _word(data, starts[order], d)
        new[1:] = k[1:] != k[:-1] if d == 0 else new[1:] | (k[1:] != k[:-1])
    if shallow >= depth or not len(starts):
        return order, new
    heads = np.flatnonzero(new)
    sizes = np.diff(np.r_[heads, len(starts)])
    raw = data.tobytes()
    for lo, m in zip(heads[sizes > 1].tolist(), sizes[sizes > 1].tolist(), strict=True):
        part = order[lo : lo + m].tolist()
        if m == 2:
            a, b = (raw[starts[i] + shallow : starts[i] + depth] for i in part)
            if a != b:
                new[lo + 1] = True
                if a > b:
                    order[lo], order[lo + 1] = part[1], part[0]
            continue
        trie = BlindTrie()
        for i in part:
            s = int(starts[i])
            trie.add(raw[s + shallow : s + depth], i)
        at = lo
        for same in trie.walk():
            order[at : at + len(same)] = same
            new[at] = True
            new[at + 1 : at + len(same)] = False
            at += len(same)
    return order, new


def suffix_array(data: bytes) -> np.ndarray:
    """Suffix array of a byte string; suffixes are compared to their ends."""
    raw = np.frombuffer(data, np.uint8)
    if not len(raw):
        return np.zeros(0, np.int64)
    order, new = suffix_order(raw, np.arange(len(raw)), len(raw) + 8)
    # Padding zeros can only tie suffixes that are all zeros from there on: the shorter comes first.
    group = np.cumsum(new)
    return order[np.lexsort((-order, group))]

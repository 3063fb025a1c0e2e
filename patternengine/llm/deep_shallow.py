"""Deep-shallow ordering of many equal-length suffixes.

The shallow part sorts all suffixes at once by their first two 8-byte words (a lexicographic sort of the two columns in
numpy, where the method named has a multikey quicksort; the order is the same). Suffixes that still agree after ``SHALLOW`` bytes form groups of a long common prefix; a group that agrees in every byte is one
class, any other is ordered by a blind trie, which looks at the positions where suffixes branch and compares each new
suffix once with one leaf.
"""

from __future__ import annotations

import numpy as np

SHALLOW = 16


class BlindTrie:
    """Equal-length keys; a leaf keeps the numbers of all equal keys."""

    def __init__(self, width: int):
        self.width, self.root = width, None

    def insert(self, key: bytes, number: int) -> None:
        if self.root is None:
            self.root = (key, [number])
            return
        node = self.root
        while isinstance(node, list):
            kids = node[1]
            node = kids[key[node[0]]] if key[node[0]] in kids else next(iter(kids.values()))
        differ = int.from_bytes(node[0]) ^ int.from_bytes(key)
        if not differ:
            node[1].append(number)
            return
        at = self.width - (differ.bit_length() + 7) // 8
        above, other = None, node[0]
        node = self.root
        while isinstance(node, list) and node[0] < at:
            above, node = node, node[1][key[node[0]]]
        leaf = (key, [number])
        if isinstance(node, list) and node[0] == at:
            node[1][key[at]] = leaf
            return
        branch = [at, {other[at]: node, key[at]: leaf}]
        if above is None:
            self.root = branch
        else:
            above[1][key[above[0]]] = branch

    def classes(self) -> list[list[int]]:
        """Numbers by key, in key order."""
        out, todo = [], [self.root] if self.root is not None else []
        while todo:
            node = todo.pop()
            if isinstance(node, list):
                todo += [kid for _, kid in sorted(node[1].items(), reverse=True)]
            else:
                out.append(node[1])
        return out


def order(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted permutation of the byte rows, and the class of each place in it (equal rows share a class)."""
    n, width = rows.shape
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    words = np.ascontiguousarray(rows[:, :SHALLOW]).view(">u8")
    perm = np.lexsort((words[:, 1], words[:, 0]))
    sorted_words = words[perm]
    new = np.ones(n, bool)
    new[1:] = (sorted_words[1:] != sorted_words[:-1]).any(axis=1)
    first = np.flatnonzero(new)
    group = np.cumsum(new) - 1
    same = (rows[perm, SHALLOW:] == rows[perm[first][group], SHALLOW:]).all(axis=1)
    mixed = np.flatnonzero(np.logical_and.reduceat(same, first) == 0)
    ends = np.append(first[1:], n)
    starts = new.copy()
    for g in mixed.tolist():
        a, b = int(first[g]), int(ends[g])
        members = perm[a:b].copy()
        trie = BlindTrie(width - SHALLOW)
        blob = rows[members, SHALLOW:].tobytes()
        step = width - SHALLOW
        for k in range(b - a):
            trie.insert(blob[k * step : (k + 1) * step], k)
        at = a
        for cls in trie.classes():
            perm[at : at + len(cls)] = members[cls]
            starts[at] = True
            at += len(cls)
    return perm, np.cumsum(starts) - 1

"""Deep-shallow sorting of suffixes that are cut at a window's length.

A multikey quicksort orders the suffixes to a shallow depth: three-way partitions
around a pivot word of eight bytes, all segments of one round at once, equal parts
going on to the next word.  Segments that are still equal at that depth share a long
prefix; each is ordered by a blind trie, which compares branching bytes on the way
down and whole strings once, at a leaf.
"""

from __future__ import annotations

import numpy as np

SHALLOW_WORDS = 4


class BlindTrie:
    """Strings of one length; ``insert`` returns the number of the leaf, equal for equal strings."""

    def __init__(self, size: int):
        self.size = size
        self.leaves: list[bytes] = []
        self.root: tuple[int, dict] | int | None = None

    def insert(self, string: bytes) -> int:
        node = self.root
        if node is None:
            self.leaves.append(string)
            self.root = 0
            return 0
        while not isinstance(node, int):
            # where no branch fits, any leaf below shows where the string leaves the trie
            node = node[1].get(string[node[0]], next(iter(node[1].values())))
        met = self.leaves[node]
        if met == string:
            return node
        split = self.size - (((int.from_bytes(met) ^ int.from_bytes(string)).bit_length() + 7) >> 3)
        new = len(self.leaves)
        self.leaves.append(string)
        above, node = None, self.root
        while not isinstance(node, int) and node[0] < split:
            above, node = node, node[1][string[node[0]]]
        if not isinstance(node, int) and node[0] == split:
            node[1][string[split]] = new
        elif above is None:
            self.root = (split, {met[split]: node, string[split]: new})
        else:
            above[1][string[above[0]]] = (split, {met[split]: node, string[split]: new})
        return new

    def ordered(self) -> list[int]:
        """Leaf numbers in the order of their strings."""
        out, stack = [], [] if self.root is None else [self.root]
        while stack:
            node = stack.pop()
            if isinstance(node, int):
                out.append(node)
            else:
                stack.extend(child for _, child in sorted(node[1].items(), reverse=True))
        return out


def _shallow(order: np.ndarray, bucket: np.ndarray, starts: np.ndarray, eight: np.ndarray, words: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Orders ``order`` in place, by bucket and then by ``words`` words; the (starts, sizes) of the segments that are equal so far."""
    edge = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1], [True]])) if len(order) else np.zeros(1, np.int64)
    at, size = edge[:-1], np.diff(edge)
    at, size = at[size > 1], size[size > 1]
    depth = np.zeros(len(at), np.int64)
    deep: list[tuple[np.ndarray, np.ndarray]] = []
    while len(at):
        if (done := depth == words).any():
            deep.append((at[done], size[done]))
            at, size, depth = at[~done], size[~done], depth[~done]
            if not len(at):
                break
        first = np.cumsum(size) - size
        segment = np.repeat(np.arange(len(at)), size)
        index = np.arange(len(segment)) + (at - first)[segment]
        member = order[index]
        word = eight[starts[member] + 8 * depth[segment]]
        a, b, c = word[first], word[first + size // 2], word[first + size - 1]
        pivot = np.maximum(np.minimum(a, b), np.minimum(np.maximum(a, b), c))[segment]
        part = (word >= pivot).astype(np.int8) + (word > pivot)
        count = np.bincount(3 * segment + part, minlength=3 * len(at)).reshape(-1, 3)
        base = (np.cumsum(count) - count.ravel()).reshape(-1, 3)
        for p in range(3):
            here = np.flatnonzero(part == p)
            before = np.cumsum(count[:, p]) - count[:, p]
            rank = np.arange(len(here)) - before[segment[here]]
            to = base[segment[here], p] + rank
            order[index[to]] = member[here]
        # the three parts of each segment, in place; only those of several members go on
        at = (base + (at - first)[:, None]).ravel()
        depth = (depth[:, None] + np.array([0, 1, 0])).ravel()
        size = count.ravel()
        keep = size > 1
        at, size, depth = at[keep], size[keep], depth[keep]
    return deep


def sort_windows(text: bytes, starts: np.ndarray, bucket: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, run): the places of ``starts`` by bucket and window, and for each place in that order the number of its run of equal windows.

    Every window must lie within ``text``.  Ties keep the order they came in.
    """
    raw = np.frombuffer(text + bytes(8), np.uint8)
    eight = np.ndarray((len(raw) - 7,), ">u8", raw, strides=(1,))
    order = np.argsort(bucket, kind="stable")
    new = np.ones(len(order), bool)
    for at, size in _shallow(order, bucket[order], starts, eight, min(SHALLOW_WORDS, window // 8)):
        for a, n in zip(at.tolist(), size.tolist(), strict=True):
            members = order[a : a + n]
            trie = BlindTrie(window)
            leaf = [trie.insert(text[s : s + window]) for s in starts[members].tolist()]
            if len(trie.leaves) == n and n == 2:
                if trie.ordered()[0]:
                    order[a : a + 2] = members[::-1].copy()
                continue
            rank = np.empty(len(trie.leaves), np.int64)
            rank[trie.ordered()] = np.arange(len(rank))
            place = rank[leaf]
            by = np.argsort(place, kind="stable")
            order[a : a + n] = members[by]
            new[a + 1 : a + n] = np.diff(place[by]) > 0
    return order, np.cumsum(new) - 1


def repeated_windows(text: bytes, starts: np.ndarray, weight: np.ndarray, bucket: np.ndarray, window: int) -> np.ndarray:
    """Which ``starts`` have a window that stands at least twice in their bucket; a start counts ``weight`` times."""
    order, run = sort_windows(text, starts, bucket, window)
    total = np.bincount(run, weight[order]) if len(order) else np.zeros(0)
    out = np.zeros(len(starts), bool)
    out[order] = total[run] > 1
    return out

"""Deep-shallow sorting of suffixes: multikey quicksort to a shallow depth, blind tries below it.

The shallow part is a three-way radix quicksort: each group is parted by a pivot into strings whose next eight bytes are
below, equal and above; equal ones go on eight bytes deeper. All groups are parted at once in numpy. Strings that still agree
at ``SHALLOW`` bytes form groups with a long common prefix; each is ordered by a blind trie, which looks at
branching bytes on the way down and compares a whole string once per insertion.
"""

from __future__ import annotations

import numpy as np

SHALLOW = 32


class BlindTrie:
    """A Patricia trie over strings of one length, holding the numbers of equal strings together."""

    __slots__ = ("root",)

    def __init__(self, text: bytes, number: int):
        self.root = (text, [number])

    def add(self, text: bytes, number: int) -> None:
        node = self.root
        while isinstance(node, list):  # [branching place, {byte: child}]
            child = node[1].get(text[node[0]])
            node = child if child is not None else next(iter(node[1].values()))
        other = node[0]
        if other == text:
            node[1].append(number)
            return
        at = next(i for i, (a, b) in enumerate(zip(text, other, strict=True)) if a != b)
        above, node = None, self.root
        while isinstance(node, list) and node[0] < at:
            above, node = node, node[1][text[node[0]]]
        leaf = (text, [number])
        if isinstance(node, list) and node[0] == at:
            node[1][text[at]] = leaf
            return
        split = [at, {other[at]: node, text[at]: leaf}]
        if above is None:
            self.root = split
        else:
            above[1][text[above[0]]] = split

    def classes(self) -> list[list[int]]:
        """The numbers of equal strings, in order of the strings."""
        out, stack = [], [self.root]
        while stack:
            node = stack.pop()
            if isinstance(node, list):
                stack.extend(node[1][b] for b in sorted(node[1], reverse=True))
            else:
                out.append(node[1])
        return out


def _word(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Eight bytes from each place as a big-endian number: one letter of the quicksort."""
    out = data[at].astype(np.uint64)
    for k in range(1, 8):
        out <<= np.uint64(8)
        out |= data[at + k]
    return out


def _pivots(key: np.ndarray, first: np.ndarray, size: np.ndarray, turn: int) -> np.ndarray:
    """The median of three letters of each group; which three changes with the round."""
    three = [key[first + (size * ((turn * 0.6180339887 + x) % 1.0)).astype(np.int64)] for x in (0.0, 0.34, 0.67)]
    return np.maximum(np.minimum(three[0], three[1]), np.minimum(np.maximum(three[0], three[1]), three[2]))


def _quicksort(data: np.ndarray, starts: np.ndarray, order: np.ndarray, group: np.ndarray, shallow: int) -> np.ndarray:
    """Three-way partitions of all groups at once, in place; returns the places of groups that agree in ``shallow`` bytes."""
    active = np.flatnonzero(np.bincount(group, minlength=len(group))[group] > 1) if len(group) else np.empty(0, np.int64)
    depth = np.zeros(len(order), np.int64)  # by place
    deep, turn = [], 0
    while len(active):
        own = order[active]
        key = _word(data, starts[own] + depth[active])
        g = group[active]
        new = np.concatenate([[True], g[1:] != g[:-1]])
        first = np.flatnonzero(new)
        index = np.cumsum(new) - 1
        size = np.diff(np.append(first, len(g)))
        pivot = _pivots(key, first, size, turn)[index]
        side = (key >= pivot).astype(np.int8) + (key > pivot)  # 0 below, 1 equal, 2 above
        at = np.empty(len(own), np.int64)
        base = first.copy()
        lead = np.empty(len(own), np.int64)
        for k in range(3):
            here = side == k
            run = np.cumsum(here)
            before = (run[first] - here[first])[index]
            at[here] = base[index[here]] + run[here] - before[here] - 1
            lead[here] = base[index[here]]
            base += np.add.reduceat(here, first)
        moved = np.empty(len(own), np.int64)
        moved[at] = own
        order[active] = moved
        mine, place = np.empty(len(own), np.int64), np.empty(len(own), np.int8)
        mine[at], place[at] = lead, side
        was = depth[active]
        group[active] = active[mine]
        depth[active] = was + np.where(place == 1, 8, 0)
        count = np.bincount(mine, minlength=len(mine))[mine]
        done = (count > 1) & (depth[active] >= shallow)
        deep.append(active[done])
        active = active[(count > 1) & ~done]
        turn += 1
    return np.sort(np.concatenate(deep)) if deep else np.empty(0, np.int64)


def sort_suffixes(data: np.ndarray, starts: np.ndarray, length: int | np.ndarray, shallow: int = SHALLOW, within: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Order of the strings data[s:s + length], and for each of them (in the given order) the rank of its class of equal ones.

    With ``within`` the strings of each group are sorted by themselves; then the length may differ between groups."""
    n = len(starts)
    length = np.broadcast_to(np.asarray(length, np.int64), n)
    order, group = np.arange(n), np.zeros(n, np.int64)
    if within is not None and n:
        order = np.argsort(within, kind="stable")
        new = np.concatenate([[True], within[order][1:] != within[order][:-1]])
        group = np.flatnonzero(new)[np.cumsum(new) - 1]
    least = int(length.min()) if n else 0
    shallow = min(shallow - shallow % 8, least - least % 8)
    deep = _quicksort(data, starts, order, group, shallow)
    if len(deep):
        raw = data.tobytes()
        g = group[deep]
        cut = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]])).tolist()
        own = order[deep]
        names, begin, end = own.tolist(), (starts[own] + shallow).tolist(), (starts[own] + length[own]).tolist()
        for a, b in zip(cut, [*cut[1:], len(deep)], strict=True):
            one = raw[begin[a] : end[a]]
            if all(raw[begin[i] : end[i]] == one for i in range(a + 1, b)):
                continue  # a trie of one leaf
            trie = BlindTrie(one, names[a])
            for i in range(a + 1, b):
                trie.add(raw[begin[i] : end[i]], names[i])
            place = int(deep[a])
            for same in trie.classes():
                order[place : place + len(same)] = same
                group[place : place + len(same)] = place
                place += len(same)
    rank = np.empty(n, np.int64)
    rank[order] = group
    return order, rank

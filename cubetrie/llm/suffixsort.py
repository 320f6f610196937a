"""Deep-shallow sorting of strings given as rows of equal width.

Multikey sorting by eight bytes at a time orders the rows to a shallow depth: all
groups still tied are refined at once by the next eight bytes. Groups that agree
to that depth are ordered by a blind trie, which branches on the bytes at which
its members differ and compares each new member with one other only."""

from __future__ import annotations

import numpy as np

SHALLOW = 32
WORD = 8


class BlindTrie:
    """Compressed trie over the rows of ``text`` that keeps, for each inner node,
    the depth of the branching byte and its children, but no label bytes."""

    __slots__ = ("rows", "root")

    def __init__(self, rows: list[bytes]):
        self.rows = rows
        self.root: object = None  # a leaf is a list of members, a node (depth, {byte: child})

    def insert(self, member: int) -> None:
        row = self.rows[member]
        if self.root is None:
            self.root = [member]
            return
        # blind descent: follow known bytes, else any child, down to some leaf
        node, path = self.root, []
        while type(node) is tuple:
            path.append(node)
            kids = node[1]
            node = kids.get(row[node[0]]) or next(iter(kids.values()))
        other = self.rows[node[0]]
        if other == row:
            node.append(member)
            return
        depth = first_difference(row, other)
        # second walk: the new branch stands above the first node at or below that depth
        above = None
        for at in path:
            if at[0] >= depth:
                break
            above = at
        else:
            at = None
        below = at if at is not None and at[0] >= depth else None
        if below is not None and below[0] == depth:
            below[1][row[depth]] = [member]
            return
        child = (above[1][row[above[0]]] if above is not None else self.root)
        branch = (depth, {other[depth]: child, row[depth]: [member]})
        if above is None:
            self.root = branch
        else:
            above[1][row[above[0]]] = branch

    def in_order(self) -> list[int]:
        out, stack = [], [self.root] if self.root is not None else []
        while stack:
            node = stack.pop()
            if type(node) is list:
                out += node
            else:
                stack += [node[1][b] for b in sorted(node[1], reverse=True)]
        return out


def first_difference(a: bytes, b: bytes) -> int:
    """Place of the first byte at which two different rows differ."""
    x = int.from_bytes(a, "big") ^ int.from_bytes(b, "big")
    return len(a) - (x.bit_length() + 7) // 8


def deep_shallow_sort(rows: np.ndarray, shallow: int = SHALLOW) -> np.ndarray:
    """Order of the rows of a uint8 matrix; equal rows stay in their order."""
    n, width = rows.shape
    order = np.arange(n)
    if n < 2:
        return order
    group = np.zeros(n, np.int64)  # group of each place in the order
    tied = np.ones(n, bool)
    words = -(-min(shallow, width) // WORD)
    padded = np.zeros((n, words * WORD), np.uint8)
    padded[:, : min(width, words * WORD)] = rows[:, : words * WORD]
    keys = padded.view(">u8").astype(np.uint64)
    for w in range(words):
        places = np.flatnonzero(tied)
        if not len(places):
            break
        members = order[places]
        again = np.lexsort((members, keys[members, w], group[places]))
        order[places] = members = members[again]
        key, of = keys[members, w], group[places]
        new = np.ones(len(places), bool)
        new[1:] = (key[1:] != key[:-1]) | (of[1:] != of[:-1])
        group[places] = places[np.flatnonzero(new)][np.cumsum(new) - 1]
        single = new & np.append(new[1:], True)
        tied[places] = ~single
    if width > words * WORD:
        places = np.flatnonzero(tied)
        heads = np.flatnonzero(np.append(True, np.diff(group[places]) != 0)) if len(places) else []
        for a, b in zip(heads, np.append(heads[1:], len(places))):
            members = order[places[a:b]]
            deep = [r.tobytes() for r in rows[members, words * WORD :]]
            if b - a == 2:
                if deep[1] < deep[0]:
                    order[places[a:b]] = members[::-1]
                continue
            trie = BlindTrie(deep)
            for k in range(len(deep)):
                trie.insert(k)
            order[places[a:b]] = members[trie.in_order()]
    return order


def neighbour_lcp(rows: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Common prefix of each sorted row with the one before it (0 for the first)."""
    out = np.zeros(len(order), np.int64)
    for at in range(1, len(order), 1 << 16):
        here = order[at - 1 : at + (1 << 16)]
        differs = rows[here[1:]] != rows[here[:-1]]
        out[at : at + len(differs)] = np.where(differs.any(axis=1), differs.argmax(axis=1), rows.shape[1])
    return out

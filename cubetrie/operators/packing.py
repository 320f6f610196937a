"""The bit string of a shard, written and read by array operations.

A trie is two strings. The head has the number of entries and nodes, and for each node
in pre-order its layer, its form and its number of used slots, then for each used slot
whether a sub-node stands behind it. The body holds exactly the bits that the size
measure counts: for each node its infix, then its slots: dense ones as a bit for each
address and, if the node holds postfixes, a tail for each; sparse ones as addresses,
each followed by its tail if it is a postfix."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from cubetrie.operators.layout import MAX_DENSE_K

LAYER_BITS, COUNT_BITS = 7, 32
#: Fields that are laid out at a time.
CHUNK = 1 << 18


@dataclass
class Shape:
    """The nodes of a sorted set of points in pre-order, and their used slots in order
    of node and address."""

    layer: np.ndarray
    above: np.ndarray  # the parent's layer, -1 for the root
    first: np.ndarray  # the first point below the node
    of: np.ndarray  # the node of each slot
    addr: np.ndarray
    child: np.ndarray  # the sub-node behind a slot, -1 for a postfix
    point: np.ndarray  # the first point behind a slot


def common_layers(points: np.ndarray, w: int) -> np.ndarray:
    """Layers that each point shares with the one before it (none for the first)."""
    x = np.bitwise_or.reduce(points[1:] ^ points[:-1], axis=1).astype(np.uint64)
    length = np.zeros(len(x), np.int64)
    for shift in (32, 16, 8, 4, 2, 1):
        high = x >> np.uint64(shift)
        more = high > 0
        length += np.where(more, shift, 0)
        x = np.where(more, high, x)
    return w - length - (x > 0)


def addresses(points: np.ndarray, layers: np.ndarray, w: int) -> np.ndarray:
    out = np.zeros(len(points), np.int64)
    for i in range(points.shape[1]):
        out = (out << 1) | ((points[:, i].astype(np.uint64) >> (w - 1 - layers).astype(np.uint64)) & np.uint64(1)).astype(np.int64)
    return out


def shape_of(points: np.ndarray, w: int) -> Shape:
    """The trie over ``points`` (int64 codes, rows distinct and in key order)."""
    n = len(points)
    lcp = common_layers(points, w) if n > 1 else np.zeros(0, np.int64)
    # for each place: where its node begins, where its parent begins, the parent's layer
    begin, up_begin, up = np.zeros(n - 1 if n else 0, np.int64), np.zeros(n - 1 if n else 0, np.int64), np.full(n - 1 if n else 0, -1, np.int64)
    at, new = np.arange(len(lcp)), np.ones(len(lcp), bool)
    for v in np.unique(lcp):
        own = np.flatnonzero(lcp == v)
        before = np.maximum.accumulate(np.where(lcp < v, at, -1))[own]
        after = np.minimum.accumulate(np.where(lcp < v, at, len(lcp))[::-1])[::-1][own]
        begin[own] = before + 1
        new[own[1:]] = before[1:] > own[:-1]
        left, right = np.where(before >= 0, lcp[before], -1), np.where(after < len(lcp), lcp[np.minimum(after, len(lcp) - 1)], -1)
        up[own] = np.maximum(left, right)
        # values rise, so the parent's begin is known: it is that of the place beside
        beside = np.where(right > left, np.minimum(after, len(lcp) - 1), np.maximum(before, 0))
        up_begin[own] = np.where(up[own] >= 0, begin[beside], 0)
    nodes = np.flatnonzero(new)
    layer, first, above, above_first = lcp[nodes], begin[nodes], up[nodes], up_begin[nodes]
    if n and not (len(layer) and layer.min() == 0):  # the root stands with one child
        layer, first, above, above_first = np.append(0, layer), np.append(0, first), np.append(-1, np.where(above < 0, 0, above)), np.append(0, above_first)
    order = np.lexsort((layer, first))
    layer, first, above, above_first = layer[order], first[order], above[order], above_first[order]
    key = lambda f, z: f * (w + 1) + z
    known = key(first, layer)
    inner = np.flatnonzero(layer > 0)
    home = np.searchsorted(known, key(above_first[inner], above[inner]))
    # the owner of a point is the deeper of the nodes at its two places
    sides = np.concatenate([[-1], lcp, [-1]]) if n else np.zeros(0, np.int64)
    starts = np.concatenate([[0], begin, [0]]) if n else np.zeros(0, np.int64)
    deeper = sides[:-1] >= sides[1:] if n else np.zeros(0, bool)
    own_layer = np.maximum(np.where(deeper, sides[:-1], sides[1:]), 0) if n else np.zeros(0, np.int64)
    own_first = np.where(np.maximum(sides[:-1], sides[1:]) < 0, 0, np.where(deeper, starts[:-1], starts[1:])) if n else own_layer
    owner = np.searchsorted(known, key(own_first, own_layer))
    of = np.concatenate([owner, home])
    point = np.concatenate([np.arange(n), first[inner]]).astype(np.int64)
    child = np.concatenate([np.full(n, -1), inner]).astype(np.int64)
    addr = addresses(points[point], layer[of], w) if n else np.zeros(0, np.int64)
    order = np.lexsort((point, of))  # key order is address order within a node
    return Shape(layer, above, first, of[order], addr[order], child[order], point[order])


def dense_nodes(shape: Shape, k: int, w: int) -> np.ndarray:
    """Which nodes take the dense form: it is no larger than the sparse one."""
    n = len(shape.layer)
    if k > MAX_DENSE_K:
        return np.zeros(n, bool)
    used = np.bincount(shape.of, minlength=n)
    posts = np.bincount(shape.of[shape.child < 0], minlength=n)
    tail = k * (w - 1 - shape.layer)
    return (1 << k) + np.where(posts > 0, tail << k, 0) <= (used - posts) * k + posts * (k + tail)


class Writer:
    """Fields of a bit string, put in any order and laid out by their place."""

    def __init__(self):
        self.values, self.widths, self.places = [], [], []

    def put(self, values, widths, *places) -> None:
        """``places`` are the keys that order fields, the first one first."""
        n = len(places[0])
        self.values.append(np.broadcast_to(np.asarray(values).astype(np.uint64), n))
        self.widths.append(np.broadcast_to(np.asarray(widths, np.int64), n))
        self.places.append(np.stack([np.broadcast_to(np.asarray(p, np.int64), n) for p in places]))

    def bits(self) -> tuple[bytes, int]:
        values, widths, places = np.concatenate(self.values), np.concatenate(self.widths), np.concatenate(self.places, axis=1)
        order = np.lexsort(places[::-1])
        order = order[widths[order] > 0]
        values, widths = values[order], widths[order]
        out = np.zeros(int(widths.sum()), np.uint8)
        done = 0
        for at in range(0, len(values), CHUNK):
            v, n = values[at : at + CHUNK], widths[at : at + CHUNK]
            total = int(n.sum())
            place = np.arange(total) - np.repeat(np.cumsum(n) - n, n)
            out[done : done + total] = (np.repeat(v, n) >> (np.repeat(n, n) - 1 - place).astype(np.uint64)) & np.uint64(1)
            done += total
        return np.packbits(out).tobytes(), len(out)


def pack(points: np.ndarray, k: int, w: int) -> tuple[bytes, bytes, int]:
    """(head, body, bits of the body) of the trie over sorted points."""
    shape = shape_of(points, w)
    n, nodes = len(points), np.arange(len(shape.layer))
    dense = dense_nodes(shape, k, w)
    used = np.bincount(shape.of, minlength=len(nodes))
    head = Writer()
    head.put([n, len(nodes)], COUNT_BITS, [0, 0], [0, 1], 0)
    for i, (values, width) in enumerate(((shape.layer, LAYER_BITS), (dense, 1), (used, k + 1))):
        head.put(values, width, np.ones(len(nodes), np.int64), nodes, i)
    head.put(shape.child >= 0, 1, np.full(len(shape.of), 2), np.arange(len(shape.of)), 0)
    return head.bits()[0], *body_of(shape, points, k, w)


def below_root(shape: Shape, outside: int) -> Shape:
    """``shape`` less its root and the root's slots: a part of a larger trie. ``outside``
    is the layer of the node that its top nodes hang on, -1 if they keep no infix."""
    of, above = shape.of > 0, shape.above[1:]
    return Shape(shape.layer[1:], np.where(above <= 0, outside, above), shape.first[1:], shape.of[of] - 1, shape.addr[of], shape.child[of], shape.point[of])


def body_of(shape: Shape, points: np.ndarray, k: int, w: int) -> tuple[bytes, int]:
    """The strings of the nodes of ``shape`` end to end, and their bits."""
    n, nodes, dense = len(points), np.arange(len(shape.layer)), dense_nodes(shape, k, w)
    body = Writer()
    infix = np.where(shape.above < 0, 0, shape.layer - shape.above - 1)
    low = lambda x, width: x.astype(np.uint64) & ((np.uint64(1) << width.astype(np.uint64)) - np.uint64(1))
    for i in range(k):
        code = points[shape.first, i].astype(np.uint64) if n else np.zeros(0, np.uint64)
        body.put(low(np.where(shape.layer > 0, code >> np.minimum(w - shape.layer, 63).astype(np.uint64), 0), infix), infix, nodes, 0, i, 0)
    post = shape.child < 0
    tail = w - 1 - shape.layer[shape.of]
    # sparse: address, then the tail of a postfix; places: node, 1, slot, field
    sparse = ~dense[shape.of]
    slot = np.arange(len(shape.of))
    body.put(shape.addr[sparse], k, shape.of[sparse], 1, slot[sparse], 0)
    # dense: all bits of use, then all tails, empty ones too; places: node, 1, address, 0 and node, 2, address, field
    full = np.flatnonzero(dense)
    every, address = np.repeat(full, 1 << min(k, MAX_DENSE_K)), np.tile(np.arange(1 << min(k, MAX_DENSE_K)), len(full))
    taken, behind = np.zeros(len(every), bool), np.full(len(every), -1, np.int64)
    rank = np.cumsum(dense) - 1
    at = (rank[shape.of[~sparse]] << k) + shape.addr[~sparse]
    taken[at] = True
    behind[at[post[~sparse]]] = shape.point[~sparse][post[~sparse]]
    body.put(taken, 1, every, 1, address, 0)
    tails = np.isin(every, shape.of[post])
    for i in range(k):
        some = sparse & post
        body.put(low(points[shape.point[some], i], tail[some]), tail[some], shape.of[some], 1, slot[some], 1 + i)
        own, width = behind[tails], w - 1 - shape.layer[every[tails]]
        value = np.where(own >= 0, points[np.maximum(own, 0), i] if n else 0, 0)
        body.put(low(value, width), width, every[tails], 2, address[tails], i)
    return body.bits()


def _field(bits: np.ndarray, starts: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """Numbers of up to 64 bits that start at given places."""
    out = np.zeros(len(starts), np.uint64)
    for b in range(int(widths.max(initial=0))):
        more = b < widths
        out[more] = (out[more] << np.uint64(1)) | bits[(starts + b)[more]].astype(np.uint64)
    return out


def unpack(head: bytes, body: bytes, k: int, w: int) -> np.ndarray:
    """The points of a packed trie, in order of their nodes."""
    hb, bb = np.unpackbits(np.frombuffer(head, np.uint8)), np.unpackbits(np.frombuffer(body, np.uint8))
    n, count = (int(x) for x in _field(hb, np.array([0, COUNT_BITS]), np.full(2, COUNT_BITS)))
    if not n:
        return np.zeros((0, k), np.int64)
    each = LAYER_BITS + 1 + k + 1
    at = 2 * COUNT_BITS + each * np.arange(count)
    layer = _field(hb, at, np.full(count, LAYER_BITS)).astype(np.int64)
    dense = hb[at + LAYER_BITS].astype(bool)
    used = _field(hb, at + LAYER_BITS + 1, np.full(count, k + 1)).astype(np.int64)
    of = np.repeat(np.arange(count), used)
    kinds = hb[2 * COUNT_BITS + each * count :][: len(of)].astype(bool)
    # the slots with sub-nodes, depth first, are the nodes after the root in pre-order
    parent, slot_of, waiting = np.full(count, -1), np.full(count, -1), []
    subs = [np.flatnonzero(kinds[a : a + u])[::-1] + a for a, u in zip(np.cumsum(used) - used, used)]
    waiting += subs[0].tolist()
    for i in range(1, count):
        slot_of[i] = waiting.pop()
        parent[i] = of[slot_of[i]]
        waiting += subs[i].tolist()
    infix = np.where(parent >= 0, layer - layer[parent] - 1, 0)
    tail = w - 1 - layer
    posts = np.bincount(of[~kinds], minlength=count)
    slots = np.where(dense, (1 << k) + np.where(posts > 0, (k * tail) << k, 0), (used - posts) * k + posts * (k + k * tail)) if k <= MAX_DENSE_K else (used - posts) * k + posts * (k + k * tail)
    start = np.cumsum(k * infix + slots) - slots  # of the slots; the infix stands before
    # addresses
    addr, tails_at = np.zeros(len(of), np.int64), np.zeros(len(of), np.int64)
    sparse = ~dense[of]
    width = np.where(sparse, k + np.where(kinds, 0, k * tail[of]), 0)
    before = np.cumsum(width) - width
    node_first = np.cumsum(used) - used
    place = start[of] + before - before[np.minimum(node_first[of], len(of) - 1)]
    addr[sparse] = _field(bb, place[sparse], np.full(int(sparse.sum()), k)).astype(np.int64)
    tails_at[sparse] = place[sparse] + k
    if dense.any():
        full = np.flatnonzero(dense)
        flags = bb[start[full][:, None] + np.arange(1 << k)].astype(bool)
        addr[~sparse] = np.nonzero(flags)[1]
        tails_at[~sparse] = start[of[~sparse]] + (1 << k) + addr[~sparse] * k * tail[of[~sparse]]
    # stems from the root down, all nodes of a depth at once
    stem, depth = np.zeros((count, k), np.uint64), np.zeros(count, np.int64)
    for i in range(1, count):
        depth[i] = depth[parent[i]] + 1
    for d in range(int(depth.max()) + 1):
        own = np.flatnonzero(depth == d)
        for i in range(k):
            up = np.zeros(len(own), np.uint64)
            if d:
                bit = (addr[slot_of[own]] >> (k - 1 - i)) & 1
                up = (stem[parent[own], i] << np.uint64(1)) | bit.astype(np.uint64)
            own_bits = _field(bb, start[own] - k * infix[own] + i * infix[own], infix[own])
            stem[own, i] = (up << infix[own].astype(np.uint64)) | own_bits
    points = np.flatnonzero(~kinds)
    out = np.zeros((len(points), k), np.uint64)
    for i in range(k):
        bit = ((addr[points] >> (k - 1 - i)) & 1).astype(np.uint64)
        t = tail[of[points]]
        out[:, i] = (((stem[of[points], i] << np.uint64(1)) | bit) << t.astype(np.uint64)) | _field(bb, tails_at[points] + i * t, t)
    return out.astype(np.int64)

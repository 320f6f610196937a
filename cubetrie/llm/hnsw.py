"""A hierarchical navigable small-world graph stored as flat neighbour arrays.

Vectors join the graph in batches that grow with it: each batch is searched
against the graph so far, all its members at once, and then linked both ways. A
search walks one beam for each of many queries in step, so that every step is a
few array operations and not a loop over queries."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

LINKS, BUILD_BEAM, SEED = 16, 64, 7


def together(vectors: np.ndarray) -> int:
    """Queries that walk together: bounds the memory of a step at any dimension."""
    return max(32, (1 << 16) // max(1, vectors.shape[1]))


@dataclass
class Graph:
    """``neighbours[level]`` has a row of ids for every node, -1 where there is
    none; ``level`` says up to which layer a node belongs; node ids are rows of
    ``vectors`` (unit length)."""

    vectors: np.ndarray
    level: np.ndarray
    neighbours: list[np.ndarray]
    entry: int


def _distances(vectors: np.ndarray, ids: np.ndarray, queries: np.ndarray) -> np.ndarray:
    """1 - cosine of each query with its row of ids; infinite where an id is -1."""
    d = 1.0 - np.einsum("qkd,qd->qk", vectors[ids], queries)
    d[ids < 0] = np.inf
    return d


def _beam(graph: Graph, queries: np.ndarray, start_ids: np.ndarray, layer: int, width: int, limit: int):
    """Best ``width`` nodes of a layer for each query, nearest first, walking from
    ``start_ids``; only nodes below ``limit`` are linked yet."""
    n, links = len(queries), graph.neighbours[layer]
    seen = np.zeros((n, limit + 1), bool)
    rows = np.arange(n)[:, None]
    ids = np.full((n, width), -1, np.int64)
    dist = np.full((n, width), np.inf, np.float32)
    k = min(width, start_ids.shape[1])
    ids[:, :k] = start_ids[:, :k]
    dist[:, :k] = _distances(graph.vectors, ids[:, :k], queries)
    seen[rows, ids[:, :k]] = True
    done = ids < 0
    active = np.arange(n)
    while len(active):
        waiting = np.where(done[active], np.inf, dist[active])
        pick = waiting.argmin(axis=1)
        best = waiting[np.arange(len(active)), pick]
        full = ids[active, -1] >= 0
        live = np.isfinite(best) & ~(full & (best > dist[active].max(axis=1)))
        active, pick = active[live], pick[live]
        if not len(active):
            break
        done[active, pick] = True
        near = links[ids[active, pick]]
        fresh = (near >= 0) & ~seen[active[:, None], near]
        near = np.where(fresh, near, -1)
        seen[active[:, None], near] = True  # the last column stands for -1
        d = _distances(graph.vectors, near, queries[active])
        all_d = np.concatenate([dist[active], d], axis=1)
        keep = np.argpartition(all_d, width - 1, axis=1)[:, :width]
        at = np.arange(len(active))[:, None]
        dist[active] = all_d[at, keep]
        ids[active] = np.concatenate([ids[active], near], axis=1)[at, keep]
        done[active] = np.concatenate([done[active], ~fresh], axis=1)[at, keep]
    order = np.argsort(dist, axis=1, kind="stable")
    return np.take_along_axis(ids, order, 1), np.take_along_axis(dist, order, 1)


def search(graph: Graph, queries: np.ndarray, k: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids, distances) of the ``k`` nearest nodes found, -1 and infinity where
    there are fewer."""
    out_i, out_d = [], []
    step = together(graph.vectors)
    for at in range(0, len(queries), step):
        own = queries[at : at + step]
        ids = np.full((len(own), 1), graph.entry)
        for layer in range(len(graph.neighbours) - 1, 0, -1):
            ids, _ = _beam(graph, own, ids[:, :1], layer, 1, len(graph.vectors))
        ids, d = _beam(graph, own, ids, 0, max(k, width), len(graph.vectors))
        out_i.append(ids[:, :k])
        out_d.append(d[:, :k])
    return (np.concatenate(out_i), np.concatenate(out_d)) if out_i else (np.zeros((0, k), np.int64), np.zeros((0, k)))


def _choose(vectors: np.ndarray, who: np.ndarray, ids: np.ndarray, dist: np.ndarray, m: int) -> np.ndarray:
    """For each node of ``who`` at most ``m`` of its candidates (nearest first): a
    candidate nearer to one already chosen than to the node is passed over while
    others are left, which keeps links in all directions."""
    n, c = ids.shape
    between = 1.0 - np.einsum("nid,njd->nij", vectors[ids], vectors[ids])
    chosen = np.zeros((n, c), bool)
    count = np.zeros(n, np.int64)
    for j in range(c):
        blocked = (chosen & (between[:, j, :] < dist[:, j : j + 1])).any(axis=1)
        ok = (ids[:, j] >= 0) & ~blocked & (count < m)
        chosen[:, j] = ok
        count += ok
    rank = np.where(chosen, 0, c) + np.arange(c)  # chosen ones first, then the nearest others
    rank = np.where(ids >= 0, rank, 3 * c)
    order = np.argsort(rank, axis=1, kind="stable")[:, :m]
    return np.where(np.take_along_axis(rank, order, 1) < 3 * c, np.take_along_axis(ids, order, 1), -1)


def build(vectors: np.ndarray, links: int = LINKS, beam: int = BUILD_BEAM, seed: int = SEED) -> Graph:
    """Graph of unit vectors (float32)."""
    n = len(vectors)
    level = np.minimum((-np.log(1 - np.random.default_rng(seed).random(n)) / np.log(links)).astype(np.int64), 12)
    if n:
        level[0] = max(level[0], level.max())  # the first node carries every layer and is the entry
    layers = int(level.max()) + 1 if n else 1
    graph = Graph(vectors, level, [np.full((n, 2 * links if z == 0 else links), -1, np.int64) for z in range(layers)], 0)
    at = 1
    while at < n:
        stop = min(n, at + max(1, min(at // 2, together(vectors))))
        _join(graph, np.arange(at, stop), links, beam)
        at = stop
    return graph


def _join(graph: Graph, batch: np.ndarray, links: int, beam: int) -> None:
    vectors, limit = graph.vectors, len(graph.vectors)
    start = np.full((len(batch), 1), graph.entry)
    for layer in range(len(graph.neighbours) - 1, -1, -1):
        joins = graph.level[batch] >= layer
        found, dist = _beam(graph, vectors[batch], start, layer, beam if joins.any() else 1, limit)
        start = found[:, : max(1, beam // 4)]
        if not joins.any():
            continue
        who, ids, dist = batch[joins], found[joins], dist[joins]
        if len(batch) > 1:  # members of the batch may be each other's nearest
            own = 1.0 - vectors[who] @ vectors[who].T
            np.fill_diagonal(own, np.inf)
            few = min(links, len(who))
            near = np.argpartition(own, few - 1, axis=1)[:, :few]
            ids = np.concatenate([ids, np.where(np.isfinite(np.take_along_axis(own, near, 1)), who[near], -1)], 1)
            dist = np.concatenate([dist, np.take_along_axis(own, near, 1)], 1)
            order = np.argsort(dist, axis=1, kind="stable")[:, :beam]
            ids, dist = np.take_along_axis(ids, order, 1), np.take_along_axis(dist, order, 1)
        table = graph.neighbours[layer]
        width = table.shape[1]
        table[who, :links] = _choose(vectors, who, ids, dist, links)
        # links back, all of a node's new ones at once; full rows choose again
        src = np.repeat(who, links)
        dst = table[who, :links].reshape(-1)
        src, dst = src[dst >= 0], dst[dst >= 0]
        order = np.argsort(dst, kind="stable")
        src, dst = src[order], dst[order]
        targets, first, counts = np.unique(dst, return_index=True, return_counts=True)
        step = together(vectors)
        for lo in range(0, len(targets), step):
            t, f, c = targets[lo : lo + step], first[lo : lo + step], np.minimum(counts[lo : lo + step], 2 * width)
            new = np.full((len(t), int(c.max())), -1, np.int64)
            place = np.arange(c.sum()) - np.repeat(np.cumsum(c) - c, c)
            new[np.repeat(np.arange(len(t)), c), place] = src[np.repeat(f, c) + place]
            new[(new[:, :, None] == table[t][:, None, :]).any(axis=2)] = -1  # batch mates are linked already
            both = np.concatenate([table[t], new], 1)
            held = (both >= 0).sum(axis=1)
            roomy = held <= width
            if roomy.any():
                rows = both[roomy]
                table[t[roomy]] = np.take_along_axis(rows, np.argsort(rows < 0, axis=1, kind="stable")[:, :width], 1)
            if not roomy.all():
                rows, own = both[~roomy], t[~roomy]
                d = _distances(vectors, rows, vectors[own])
                order = np.argsort(d, axis=1, kind="stable")
                table[own] = _choose(vectors, own, np.take_along_axis(rows, order, 1), np.take_along_axis(d, order, 1), width)

"""The bucketed loop inside one task: the same phases as the distributed loop, on flat arrays.

A phase reads distances as of its start, so distances, epochs and phases don't depend on how work is shared;
one pass therefore counts both ways: all requests, taken by the target's owner in order of the sender, and the best request of
each target, dealt out in equal slices.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Graph:
    """Arcs by sender: ids of nodes ascending, and for each node its slice of targets (as node numbers) and weights."""

    ids: np.ndarray
    first: np.ndarray
    dst: np.ndarray
    w: np.ndarray

    @staticmethod
    def of(src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> Graph:
        ids = np.union1d(np.unique(src), np.unique(dst))
        key, first = np.searchsorted(ids, src), np.zeros(len(ids) + 1, np.int64)
        np.cumsum(np.bincount(key, minlength=len(ids)), out=first[1:])
        key *= len(ids)  # sender and target in one number, changed in place: a graph may fill half of a task's memory
        key += np.searchsorted(ids, dst)
        order = np.argsort(key, kind="stable")
        key = key[order]
        key %= len(ids)
        return Graph(ids, first, key, w[order])

    def part(self, keep: np.ndarray) -> Graph:
        before = np.concatenate([[0], np.cumsum(keep)])
        return Graph(self.ids, before[self.first], self.dst[keep], self.w[keep])

    def leaving(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Sender, target and weight of the arcs that leave the nodes."""
        size = self.first[nodes + 1] - self.first[nodes]
        at = np.repeat(self.first[nodes], size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
        return np.repeat(nodes, size), self.dst[at], self.w[at]


#: Requests that are replayed at once, about: a phase may send along all arcs.
REPLAYED = 500_000

#: Columns of a phase record; the work of all workers follows, of the fixed owners and of the even slices.
RECORD = ("epoch", "phase", "heavy", "bucket", "active", "requests", "targets", "relaxed", "moves", "best_relaxed", "best_moves", "again", "light_arcs")


def buckets(dist: np.ndarray, delta: float) -> np.ndarray:
    """Bucket numbers; with delta 0 each distance is its own bucket."""
    return np.floor(dist / delta) if delta else dist


def replay(old: np.ndarray, held: np.ndarray, src: np.ndarray, dst: np.ndarray, cand: np.ndarray, delta: float) -> tuple[int, int]:
    """Successful relaxations and bucket moves when a target takes all its requests in order of the sender."""
    order = np.lexsort((cand, src, dst))
    dst, cand = dst[order], cand[order]
    rank = np.unique(np.concatenate([cand, old[dst]]), return_inverse=True)[1].astype(np.int64)
    mine, known = rank[: len(cand)], rank[len(cand) :]
    starts = np.concatenate([[True], dst[1:] != dst[:-1]])
    group = np.cumsum(starts)
    wide = np.int64(rank.max() + 2)
    least = np.minimum.accumulate(mine - group * wide)
    before = np.where(starts, wide, np.concatenate([[0], least[:-1]]) + group * wide)  # least earlier request of the target
    current = np.minimum(before, known)
    success = mine < current
    values = np.concatenate([cand, old[dst]])
    value = np.empty(int(rank.max()) + 1, values.dtype)
    value[rank] = values
    at = np.where(before < known, buckets(value[np.minimum(before, len(value) - 1)].astype(float), delta), held[dst])
    return int(success.sum()), int((success & (at != buckets(cand.astype(float), delta))).sum())


def replay_blocks(old: np.ndarray, held: np.ndarray, src: np.ndarray, dst: np.ndarray, cand: np.ndarray, delta: float, order: np.ndarray, starts: np.ndarray) -> tuple[int, int]:
    """The sums of replay over blocks of whole targets; order and starts: requests by target, and where a target's begin."""
    at = np.searchsorted(starts, np.arange(REPLAYED, len(order), REPLAYED))
    cuts = np.unique(np.concatenate([[0], starts[at[at < len(starts)]], [len(order)]]))
    success = moves = 0
    for a, z in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        some = order[a:z]
        s, m = replay(old, held, src[some], dst[some], cand[some], delta)
        success, moves = success + s, moves + m
    return success, moves


def solve(g: Graph, source: int, delta: float, owner: np.ndarray | None = None, parts: int = 1, split: bool = True, targets: np.ndarray | None = None, max_dist: float | None = None, count: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Distances (infinite, or the largest integer, where unreached) and phase records; owner: worker of each node."""
    n, whole = len(g.ids), np.issubdtype(g.w.dtype, np.integer)
    far = np.iinfo(np.int64).max // 4 if whole else np.inf
    dist, held, pending, left = np.full(n, far, g.w.dtype if not whole else np.int64), np.full(n, np.inf), np.zeros(n, bool), np.zeros(n, bool)
    start = int(np.searchsorted(g.ids, source))
    if start >= n or g.ids[start] != source:
        raise ValueError(f"source {source} is not a node of the graph")
    dist[start], held[start] = 0, 0
    light, heavy = (g.part(g.w <= delta), g.part(g.w > delta)) if split else (g, None)
    owner = np.zeros(n, np.int64) if owner is None else owner
    log, epoch, phase, k = [], 0, 0, 0.0

    def step(slice_: Graph, active: np.ndarray, is_heavy: bool) -> None:
        src, dst, w = slice_.leaving(active)
        cand = dist[src] + w
        row = [epoch, phase, int(is_heavy), k, len(active), len(dst), 0, 0, 0, 0, 0, int(left[active].sum()) if not is_heavy else 0, len(light.dst)]
        work = [np.zeros(parts, np.int64), np.zeros(parts, np.int64)]
        if not is_heavy:
            left[active] = True
        if len(dst):
            order = np.argsort(dst, kind="stable")
            starts = np.flatnonzero(np.concatenate([[True], np.diff(dst[order]) != 0]))
            to, best = dst[order][starts], np.minimum.reduceat(cand[order], starts)
            better = best < dist[to]
            row[6], row[9] = len(to), int(better.sum())
            if count:
                row[7:9] = replay_blocks(dist, held, src, dst, cand, delta, order, starts)
                work = [np.bincount(owner[dst], minlength=parts), np.roll(np.diff(np.arange(parts + 1) * len(to) // parts), phase)]  # the rest rotates
            to, best = to[better], best[better]
            place = buckets(best.astype(float), delta)
            row[10] = int((held[to] != place).sum())
            dist[to], held[to] = best, place
        log.append(np.concatenate([np.array(row, float), work[0], work[1]]))

    while np.isfinite(k):
        epoch += 1
        while True:
            phase += 1
            active = np.flatnonzero(held == k)
            held[active] = np.inf
            pending[active] = True
            step(light, active, False)
            if held.min() != k:
                break
        if heavy is not None:
            phase += 1
            active = np.flatnonzero(pending)
            pending[:] = False
            step(heavy, active, True)
        pending[:] = left[:] = False
        k = float(held.min())
        floor = k * delta if delta else k
        if np.isfinite(k) and ((max_dist is not None and floor > max_dist) or (targets is not None and (dist[targets] < floor).all())):
            break
    return dist, np.array(log)


def betweenness(g: Graph, source: int) -> np.ndarray:
    """Dependencies of one source: path counts forward in order of distance, shares backward over tight arcs."""
    dist, _ = solve(g, source, 0.0, split=False, count=False)
    src, dst, w = g.leaving(np.arange(len(g.ids)))
    reached = dist < (np.iinfo(np.int64).max // 4 if np.issubdtype(g.w.dtype, np.integer) else np.inf)
    tight = reached[src] & (dist[dst] == dist[src] + w)
    src, dst = src[tight], dst[tight]
    levels = np.unique(dist[reached], return_inverse=True)[1]
    level = np.full(len(g.ids), -1)
    level[reached] = levels
    order = np.argsort(level[dst], kind="stable")
    src, dst = src[order], dst[order]
    cuts = np.searchsorted(level[dst], np.arange(levels.max() + 2))
    paths, share = np.zeros(len(g.ids)), np.zeros(len(g.ids))
    paths[np.searchsorted(g.ids, source)] = 1
    for a, z in zip(cuts[:-1], cuts[1:], strict=True):
        np.add.at(paths, dst[a:z], paths[src[a:z]])
    for a, z in zip(cuts[:-1][::-1], cuts[1:][::-1], strict=True):
        np.add.at(share, src[a:z], paths[src[a:z]] / paths[dst[a:z]] * (1 + share[dst[a:z]]))
    share[np.searchsorted(g.ids, source)] = 0
    return share

"""Multilevel graph partitioning into parts of a page: a kernel over the arrays of one memory-sized graph.

The graph is bisected again and again, with sizes that leave room for whole pages on both sides. A bisection contracts the graph along
heavy edges until little is left, grows one side there from several starts, and takes the cut back through the levels, moving
vertices of the border by their gain on each.
"""

from __future__ import annotations

from dataclasses import dataclass
from heapq import heapify, heappop, heappush

import numpy as np

#: Vertices at which contraction ends, starts of the growth there, passes of refinement on a level, and moves without gain that end a pass.
SMALL, STARTS, PASSES, IDLE = 96, 6, 4, 64
#: How full pages are on average above the level of pages: the rest lets cuts follow features.
FILL = 0.95


@dataclass
class Graph:
    at: np.ndarray  # first arc of each vertex, and the number of arcs
    to: np.ndarray
    w: np.ndarray
    size: np.ndarray  # weight of each vertex

    @property
    def n(self) -> int:
        return len(self.size)


def of_edges(n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray, size: np.ndarray | None = None) -> Graph:
    """Edges that repeat are one of their summed weight; loops go."""
    keep = src != dst
    a, b, w = np.concatenate([src[keep], dst[keep]]), np.concatenate([dst[keep], src[keep]]), np.concatenate([w[keep], w[keep]])
    code, which = np.unique(a.astype(np.int64) * n + b, return_inverse=True)
    return Graph(np.searchsorted(code // n, np.arange(n + 1)), code % n, np.bincount(which, w, len(code)), np.ones(n, np.int64) if size is None else size)


def matching(g: Graph, most: int) -> np.ndarray:
    """The vertex that each is contracted with (itself if none): in rounds, pairs that are each other's heaviest free neighbour join."""
    mate = np.arange(g.n)
    src = np.repeat(np.arange(g.n), np.diff(g.at))
    draw = (src + g.to) * 2654435761 % 1000003  # the same from both ends
    order = np.lexsort((draw, g.w))
    src, to = src[order], g.to[order]
    fits = g.size[src] + g.size[to] <= most
    src, to = src[fits], to[fits]
    for _ in range(6):
        free = mate == np.arange(g.n)
        live = free[src] & free[to]
        src, to = src[live], to[live]
        if not len(src):
            break
        best = np.full(g.n, -1)
        best[src] = to  # the last, heaviest one stays
        has = np.flatnonzero(best >= 0)
        pair = has[best[best[has]] == has]
        mate[pair] = best[pair]
    return mate


def contract(g: Graph, mate: np.ndarray) -> tuple[Graph, np.ndarray]:
    """(the smaller graph, the vertex of it that each vertex is in)."""
    head = np.minimum(mate, np.arange(g.n))
    _, part = np.unique(head, return_inverse=True)
    n = int(part.max(initial=-1)) + 1
    src = part[np.repeat(np.arange(g.n), np.diff(g.at))]
    to = part[g.to]
    keep = src < to
    return of_edges(n, src[keep], to[keep], g.w[keep], np.bincount(part, g.size, n).astype(np.int64)), part


def grown(g: Graph, start: int, target: int) -> np.ndarray:
    """Side 0 of about the target size, grown from a vertex along its heaviest ties; True is side 1."""
    side, tie, held = np.ones(g.n, bool), {start: 0.0}, 0
    heap = [(0.0, start)]
    at, to, w, size = g.at, g.to, g.w, g.size
    rest = iter(range(g.n))
    while held < target:
        while heap:
            _, v = heappop(heap)
            if side[v]:
                break
        else:
            v = next((r for r in rest if side[r]), None)
            if v is None:
                break
        if held + size[v] > target + size[v] // 2 and held:
            break
        side[v], held = False, held + int(size[v])
        for k in range(at[v], at[v + 1]):
            u = int(to[k])
            if side[u]:
                tie[u] = tie.get(u, 0.0) + w[k]
                heappush(heap, (-tie[u], u))
    return side


def refine(g: Graph, side: np.ndarray, room: tuple[int, int], passes: int = PASSES) -> np.ndarray:
    """Move border vertices for gain while both sides keep to their room; a pass is taken back to its best point."""
    src = np.repeat(np.arange(g.n), np.diff(g.at))
    at, to, w, size = g.at.tolist(), g.to.tolist(), g.w.tolist(), g.size.tolist()
    for _ in range(passes):
        across = side[src] != side[g.to]
        gain = (np.bincount(src, np.where(across, g.w, -g.w), g.n)).tolist()
        border = np.unique(src[across]).tolist()
        held = [int(g.size[~side].sum()), int(g.size[side].sum())]
        over = lambda h: max(0, h[0] - room[0]) + max(0, h[1] - room[1])
        if over(held):
            border = list(range(g.n)) if not border else border
        heap = [(-gain[v], v) for v in border]
        heapify(heap)
        s, locked = side.tolist(), set()
        moves: list[int] = []
        total, best, best_at, idle = 0.0, (-over(held), 0.0), 0, 0
        while heap and idle < IDLE:
            x, v = heappop(heap)
            if v in locked or -x != gain[v]:
                continue
            own = int(s[v])
            after = held[:]
            after[own] -= size[v]
            after[1 - own] += size[v]
            if over(after) > over(held) or over(held) and over(after) == over(held):
                continue
            locked.add(v)
            moves.append(v)
            total += gain[v]
            s[v], held = not s[v], after
            idle += 1
            for k in range(at[v], at[v + 1]):
                u = to[k]
                gain[u] += 2 * w[k] if s[u] != s[v] else -2 * w[k]
                if u not in locked:
                    heappush(heap, (-gain[u], u))
            if (-over(held), total) > best:
                best, best_at, idle = (-over(held), total), len(moves), 0
        for v in moves[best_at:]:
            s[v] = not s[v]
        side = np.array(s, bool)
        if not best_at:
            break
    return side


def cut_of(g: Graph, side: np.ndarray) -> float:
    src = np.repeat(np.arange(g.n), np.diff(g.at))
    return float(g.w[side[src] != side[g.to]].sum()) / 2


def bisect(g: Graph, room: tuple[int, int]) -> np.ndarray:
    """Sides of the vertices, at most room[0] on side 0 and room[1] on side 1 where vertices are of size 1."""
    levels, now, total = [], g, int(g.size.sum())
    most = max(1, min(room) // 8)
    while now.n > SMALL:
        small, part = contract(now, matching(now, most))
        if small.n > 0.92 * now.n:
            break
        levels.append((now, part))
        now = small
    target = total * room[0] // max(1, sum(room))
    step = int(now.size.max(initial=1))
    slack = (room[0] + step, room[1] + step) if levels else room
    best = None
    for k in range(STARTS):
        side = refine(now, grown(now, k * max(1, now.n - 1) // max(1, STARTS - 1), target), slack)
        cut = cut_of(now, side)
        if best is None or cut < best[0]:
            best = (cut, side)
    side = best[1]
    for finer, part in reversed(levels):
        side = side[part]
        step = int(finer.size.max(initial=1))
        side = refine(finer, side, room if finer is g else (room[0] + step, room[1] + step))
    # what the moves along the border couldn't settle is settled by the least loss
    held = [int(g.size[~side].sum()), int(g.size[side].sum())]
    for own in (0, 1):
        while held[own] > room[own]:
            src = np.repeat(np.arange(g.n), np.diff(g.at))
            gain = np.bincount(src, np.where(side[src] != side[g.to], g.w, -g.w), g.n)
            mine = np.flatnonzero(side == bool(own))
            go = mine[np.argsort(-gain[mine], kind="stable")[: max(1, (held[own] - room[own]) // 2)]]
            side[go] = not own
            held[own] -= int(g.size[go].sum())
            held[1 - own] += int(g.size[go].sum())
    return side


def parts(n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray, capacity: int, fill: float = FILL) -> np.ndarray:
    """Part of each vertex, at most `capacity` in a part; parts are filled to `fill` or more on average."""
    out = np.zeros(n, np.int64)
    if not n:
        return out
    todo, number = [(np.arange(n), of_edges(n, src, dst, w.astype(float)))], 0
    while todo:
        ids, g = todo.pop()
        k = -(-len(ids) // capacity)
        if k <= 1:
            out[ids] = number
            number += 1
            continue
        k = max(k, int(len(ids) / (capacity * fill)))
        left = k // 2
        # each side may fill its pages: what is free is shared
        side = bisect(g, (left * capacity, (k - left) * capacity))
        src_ = np.repeat(np.arange(g.n), np.diff(g.at))
        for own in (True, False):
            some = np.flatnonzero(side == own)
            if not len(some):
                continue
            local = np.full(g.n, -1)
            local[some] = np.arange(len(some))
            keep = (side[src_] == own) & (side[g.to] == own)
            sub = Graph(np.append(0, np.cumsum(np.bincount(local[src_[keep]], minlength=len(some)))), local[g.to[keep]], g.w[keep], g.size[some])
            todo.append((ids[some], sub))
    return out

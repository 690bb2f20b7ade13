"""Mesh walk search: point and box queries by curve seek, walk and flood; brute force beside it.

Blocks of the store meet the queries that are active in them in a cogroup; inside, a numpy kernel seeks, walks and floods to
a fix-point and hands on what leaves the block. Rounds are crossings of blocks, not hops.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, LongType

from meshspark.functions import geom
from meshspark.functions.curve import hilbert, hilbert_col
from meshspark.operators.store import COORDS, MeshStore
from meshspark.plans.runtime import drop_staged, stage

# kinds of rows that the kernel gives: answers, elements read without being one, and states that go on elsewhere
HIT, READ, WALK, FLOOD, LOST, EXPAND = 0, 1, 2, 3, 4, 5
#: Queries of a block that one task takes: a block with more of them goes to several tasks.
TASK_QUERIES = 8_192
#: Queries times elements of a block that floods remember at once, a byte each.
FLOOD_BITS = 1 << 26
#: Boxes that are broadcast at most and tried on every element, and the side of the grid cells by which more of them meet the elements.
LOOP_ROWS, GRID_SIDE = 64, 4096
_OUT = "qid long, kind int, pos long, elem_id long, hops long"


class Block:
    """Arrays of a block; local numbers are positions less the first one."""

    def __init__(self, t: pd.DataFrame):
        t = t.sort_values("pos")
        self.first, self.n = int(t["pos"].iloc[0]), len(t)
        self.elem, self.key = t["elem_id"].to_numpy(), t["key"].to_numpy()
        self.tets = t[COORDS].to_numpy(np.int64).reshape(-1, 4, 3)
        self.adj = t[["a0", "a1", "a2", "a3"]].to_numpy(np.int64)

    def holds(self, pos: np.ndarray) -> np.ndarray:
        return (pos >= self.first) & (pos < self.first + self.n)


def walk(b: Block, at: int, goal, target: np.ndarray, most: int) -> tuple[str, int, list[int]]:
    """From local `at` towards target until goal(local) holds: ('found' | 'leave' | 'lost', position, elements read).

    Each step leaves through the face that the segment from the centre crosses. Neighbours passed over are
    remembered, and when the way is blocked or comes back on itself the newest of them is tried, the nearest to the target first.
    """
    seen, stack, path = {at}, [], []
    while True:
        path.append(b.first + at)
        if goal(at):
            return "found", b.first + at, path
        d = geom.bary(b.tets[at : at + 1], target)[0]
        order = np.argsort(d, kind="stable")
        ahead = [int(b.adj[at, s]) for s in order if d[s] < 0]
        behind = [int(b.adj[at, s]) for s in order if d[s] >= 0]
        tries = [p for p in ahead if p >= 0]
        if tries and ahead[0] == tries[0] and not b.first <= tries[0] < b.first + b.n:
            return "leave", tries[0], path
        inside = [p - b.first for p in tries + [p for p in behind if p >= 0] if b.first <= p < b.first + b.n]
        fresh = [i for i in inside if i not in seen]
        far = lambda i: int(((b.tets[i].sum(axis=0) - 4 * target) ** 2).sum())
        if ahead and ahead[0] >= 0 and fresh and fresh[0] == ahead[0] - b.first:
            step, rest = fresh[0], fresh[1:]
            stack.extend(sorted(rest, key=far, reverse=True))
        else:
            stack.extend(sorted(fresh, key=far, reverse=True))
            while stack and stack[-1] in seen:
                stack.pop()
            if not stack or len(path) > most:
                return "lost", b.first + at, path
            step = stack.pop()
        seen.add(step)
        at = step


def walk_many(b: Block, at: np.ndarray, low: np.ndarray, high: np.ndarray, point: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, list]:
    """Walks in step: (outcome 0 found, 1 leave, 2 blocked; position; hops; whether a face holds the point; trace of (query, position) arrays).

    A walk to a point ends in an element that holds it, one to the middle of a box in the first that meets the box.
    """
    targets = low if point else (low + high) // 2
    n = len(at)
    out, pos, hops, edge = np.full(n, -1), at + b.first, np.zeros(n, np.int64), np.zeros(n, bool)
    live, cur, trace = np.arange(n), at.copy(), []
    limit = 64 + 8 * int(round(b.n ** (1 / 3)) + 1)
    while len(live):
        trace.append((live, cur + b.first))
        d = geom.bary(b.tets[cur], targets[live])
        slot = d.argmin(axis=1)
        least = d.min(axis=1)
        done = least >= 0 if point else geom.hits_box(b.tets[cur], low[live], high[live])
        nxt = b.adj[cur, slot]
        pos[live[done]], out[live[done]], edge[live[done]] = cur[done] + b.first, 0, least[done] == 0
        gone = ~done & (nxt >= 0) & ~b.holds(nxt)
        pos[live[gone]], out[live[gone]] = nxt[gone], 1
        stuck = ~done & (nxt < 0) | ~done & ~gone & (hops[live] >= limit)
        pos[live[stuck]], out[live[stuck]] = cur[stuck] + b.first, 2
        go = ~(done | gone | stuck)
        hops[live[~done]] += 1
        live, cur = live[go], nxt[go] - b.first
    return out, pos, hops, edge, trace


def ties_many(b: Block, query: np.ndarray, at: np.ndarray, targets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(query, local) of the elements that hold a point as well as those it was found in, and (query, position) where that goes on elsewhere.

    All queries go in step: neighbours of what holds a point are tried until none is new.
    """
    seen = np.unique(query * np.int64(b.n) + at)
    front_q, front = query, at
    got_q, got, away_q, away = [], [], [], []
    while len(front):
        q, nxt = np.repeat(front_q, 4), b.adj[front].ravel()
        near = nxt >= 0
        q, nxt = q[near], nxt[near]
        inside = b.holds(nxt)
        away_q.append(q[~inside])
        away.append(nxt[~inside])
        code = np.setdiff1d(q[inside] * np.int64(b.n) + nxt[inside] - b.first, seen)
        seen = np.union1d(seen, code)
        front_q, front = code // b.n, code % b.n
        ok = geom.bary(b.tets[front], targets[front_q]).min(axis=1) >= 0 if len(front) else np.zeros(0, bool)
        front_q, front = front_q[ok], front[ok]
        got_q.append(front_q)
        got.append(front)
    cat = lambda x: np.concatenate(x) if x else np.zeros(0, np.int64)
    return cat(got_q), cat(got), cat(away_q), cat(away)


def flood(b: Block, query: np.ndarray, seeds: np.ndarray, low: np.ndarray, high: np.ndarray, gate: bool, done_q: np.ndarray, done: np.ndarray):
    """(query, local hit), (query, local element read that misses) and (query, position elsewhere to go on at) of floods in step.

    query and seeds: a row a seed, queries by number into low and high; done: elements met before. What was
    seen is a bit matrix of some queries by the block, FLOOD_BITS at most (one query at least).
    """
    out: list[list] = [[], [], [], [], [], []]
    each = max(1, FLOOD_BITS // b.n)
    order = np.unique(query)
    for start in range(0, len(order), each):
        some = order[start : start + each]
        row = np.full(len(low), -1, np.int64)
        row[some] = np.arange(len(some))
        seen = np.zeros((len(some), b.n), bool)
        old = row[done_q] >= 0 if len(done_q) else np.zeros(0, bool)
        seen[row[done_q[old]], done[old]] = True
        mine = row[query] >= 0
        q, front = query[mine], seeds[mine]
        while len(front):
            code = np.unique(row[q] * np.int64(b.n) + front)
            code = code[~seen.ravel()[code]]
            seen.ravel()[code] = True
            q, front = some[code // b.n], code % b.n
            ok = geom.hits_box(b.tets[front], low[q], high[q])
            for c, v in zip(out, (q[ok], front[ok], q[~ok], front[~ok])):
                c.append(v)
            src, slot, q = np.repeat(front[ok], 4), np.tile(np.arange(4), int(ok.sum())), np.repeat(q[ok], 4)
            nxt = b.adj[src, slot]
            inside = b.holds(nxt)
            fresh = nxt >= 0
            fresh[inside] = ~seen[row[q[inside]], nxt[inside] - b.first]
            src, slot, q, nxt, inside = src[fresh], slot[fresh], q[fresh], nxt[fresh], inside[fresh]
            if gate and len(src):
                ok = geom.face_hits_box(b.tets[src], slot, low[q], high[q])
                q, nxt, inside = q[ok], nxt[ok], inside[ok]
            out[4].append(q[~inside])
            out[5].append(nxt[~inside])
            q, front = q[inside], nxt[inside] - b.first
    return [np.concatenate(x) if x else np.zeros(0, np.int64) for x in out]


def _nearest(b: Block, keys: np.ndarray, after: tuple[int, int] | None) -> np.ndarray:
    """Positions of the nearest keys: in the block, or the first one of the block after it (its key and position).

    A query comes to the last block whose first key isn't over its own, so no block before can hold the nearest. Of two equally near
    keys the lower one is taken.
    """
    i = np.searchsorted(b.key, keys, side="left")
    left, right = np.maximum(i - 1, 0), np.minimum(i, b.n - 1)
    pick = np.where(np.abs(b.key[right] - keys) < np.abs(keys - b.key[left]), right, left)
    pos = np.searchsorted(b.key, b.key[pick], side="left") + b.first  # the first of equal keys
    if after is not None:
        pos = np.where(np.abs(after[0] - keys) < np.abs(b.key[pick] - keys), after[1], pos)
    return pos


def _route(store: MeshStore):
    mins = np.array([d[1] for d in store.directory], np.int64)
    ids = np.array([d[0] for d in store.directory], np.int64)

    def block_of(key: pd.Series) -> pd.Series:
        return pd.Series(ids[np.maximum(0, np.searchsorted(mins, key.to_numpy(np.int64), side="right") - 1)])

    return F.pandas_udf(block_of, LongType())


def _spread(store: MeshStore, elements: DataFrame, state: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Elements and states with `part`: blocks with more than TASK_QUERIES states go to several tasks, blocks without any to none.

    What comes to the driver, and back as a broadcast, is a count per block.
    """
    spark = state.sparkSession
    loads = [(r["block"], min(4096, -(-r["n"] // TASK_QUERIES))) for r in state.groupBy("block").agg(F.count("*").alias("n")).collect()]
    if not loads:
        loads = [(-1, 1)]
    parts = F.broadcast(spark.createDataFrame(loads, "block long, parts int"))
    left = elements.join(parts, "block").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    right = state.join(parts, "block").withColumn("part", F.pmod(F.xxhash64("qid"), F.col("parts")).cast("int")).drop("parts")
    return left, right


def seek(store: MeshStore, queries: DataFrame, x: str, y: str, z: str) -> DataFrame:
    """queries with key (of x, y, z times four) and block: where the nearest key is looked for; broadcasts only the directory."""
    return queries.withColumn("key", hilbert_col(*[F.col(c) * 4 for c in (x, y, z)])).withColumn("block", _route(store)("key"))


LOWS, HIGHS = ["xlo", "ylo", "zlo"], ["xhi", "yhi", "zhi"]


def _run(store: MeshStore, queries: DataFrame, kind: str, seeker: str, gate: bool, trace: bool, curve_only: bool = False, ties: bool = False) -> DataFrame:
    """Rounds of the block engine; queries: qid, key, block, and low and high corners (equal for points)."""
    starts = {d[0]: (d[1], d[0] * store.block) for d in store.directory}
    state = stage(queries.select("qid", "block", F.lit(-1).cast("long").alias("pos"), F.lit(WALK).alias("phase"), "key", *LOWS, *HIGHS), "queries")
    return _rounds(store, state, _kernel(starts, kind, seeker, gate, trace, curve_only, ties))


def _rounds(store: MeshStore, state: DataFrame, kernel) -> DataFrame:
    """The rows of all rounds until no query is active: what leaves a block goes on in the next round.

    Elements that an active query has read (floods: met) go along to the blocks it comes back to, so that nothing is read twice.
    """
    elements = store.blocks.select("block", "pos", "key", "elem_id", *COORDS, "a0", "a1", "a2", "a3")
    whole = state.select("qid", "key", *LOWS, *HIGHS).distinct()
    results: list[DataFrame] = []
    done = walked = None
    for _ in range(len(store.directory) * 4 + 4):
        left, right = _spread(store, elements, state)
        got = stage(left.groupBy("block", "part").cogroup(right.groupBy("block", "part")).applyInPandas(kernel, _OUT), "round")
        results.append(got)
        to = F.expr(f"pos div {store.block}").alias("block")
        on = got.where(F.col("kind").isin(WALK, FLOOD, EXPAND)).select("qid", to, "pos", F.col("kind").alias("phase")).distinct()
        if len(store.directory) == 1 or on.isEmpty():
            break
        # a search that has found its element, or one that meets the box, doesn't expand any more
        met = got.where(F.col("kind").isin(HIT, FLOOD)).select("qid").distinct()
        expands = on.where(F.col("phase") == EXPAND).join(met, "qid", "left_anti")
        # a walk that comes to an element by which it entered a block before goes round in circles, and ends
        walks = on.where(F.col("phase") == WALK)
        if walked is not None:
            walks = walks.join(walked.select("qid", "pos"), ["qid", "pos"], "left_anti")
        active = on.where(F.col("phase") == FLOOD).unionByName(expands).select("qid", "block", "pos", "phase")
        new = got.where(F.col("kind").isin(HIT, READ)).select("qid", to, "pos", F.col("kind").alias("phase"))
        old, done = done, stage((new if done is None else done.unionByName(new)).join(active.select("qid").distinct(), "qid", "left_semi"), "done")
        active = active.join(done.select("qid", "pos"), ["qid", "pos"], "left_anti").select("qid", "block", "pos", "phase")
        fresh = stage(active.unionByName(walks.select("qid", "block", "pos", "phase")).join(whole, "qid"), "active")
        entered = fresh.where(F.col("phase") == WALK).select("qid", "pos")
        before, walked = walked, stage(entered if walked is None else walked.unionByName(entered), "walked")
        drop_staged(*(x for x in (old, before) if x is not None))
        if fresh.isEmpty():
            break
        touched = fresh.where(F.col("phase") != WALK).select("qid", "block").distinct()
        state = fresh.unionByName(done.join(touched, ["qid", "block"]).join(whole, "qid"))
    else:
        raise RuntimeError("queries are still active after every block could have been crossed")
    out = results[0]
    for r in results[1:]:
        out = out.unionByName(r)
    return out


def _kernel(starts: dict, kind: str, seeker: str, gate: bool, trace: bool, curve_only: bool, ties: bool):
    """What a block does with the queries that are in it; walks and floods of a query are counted as its rows."""
    point = kind == "point"

    def kernel(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        cols: list[list] = [[], [], [], [], []]

        def put(q, k, p, e, h) -> None:
            for c, v in zip(cols, (q, k, p, e, h)):
                c.append(np.asarray(v))

        if not len(right) or not len(left):
            return pd.DataFrame({c: pd.Series(dtype="int64") for c in ("qid", "kind", "pos", "elem_id", "hops")})
        b = Block(left)
        after = starts.get(int(key[0]) + 1)
        walks = right[right["phase"] == WALK]
        # queries by number, with what they ask for
        names, number = np.unique(right["qid"].to_numpy(), return_index=True)
        low_of, high_of = right[LOWS].to_numpy(np.int64)[number], right[HIGHS].to_numpy(np.int64)[number]
        phase, at_q, at_pos = right["phase"].to_numpy(), np.searchsorted(names, right["qid"].to_numpy()), right["pos"].to_numpy() - b.first
        seeds_q, seeds = [at_q[phase == FLOOD]], [at_pos[phase == FLOOD]]
        nothing = np.zeros(0, np.int64)

        def goal_of(lo, hi):
            return (lambda e: bool(geom.bary(b.tets[e : e + 1], lo).min() >= 0)) if point else (lambda e: bool(geom.hits_box(b.tets[e : e + 1], lo, hi)[0]))

        def expand(i, begin, seen) -> None:
            got, at, path = _expand(b, begin, goal_of(low_of[i], high_of[i]), seen)
            q, p = names[i], np.array(path, np.int64)
            put([q] * len(p), [READ] * len(p), p, b.elem[p - b.first], [0] * len(p))
            if got == "found":
                if point and not ties:
                    put([q], [HIT], [at], [b.elem[at - b.first]], [len(path) - 1])
                else:
                    seeds_q.append(np.array([i]))
                    seeds.append(np.array([at - b.first]))
            else:
                put([q] * len(at), [EXPAND] * len(at), at, [-1] * len(at), [0] * len(at))

        for i in np.unique(at_q[phase == EXPAND]).tolist():
            own = at_q == i
            expand(i, at_pos[own & (phase == EXPAND)], at_pos[own & (phase == READ)])
        if len(walks):
            qid, pos = walks["qid"].to_numpy(), walks["pos"].to_numpy().copy()
            fresh = pos < 0
            if fresh.any():
                pos[fresh] = _nearest(b, walks["key"].to_numpy()[fresh], after)
            here = b.holds(pos)
            if (~here).any():
                k = int((~here).sum())
                put(qid[~here], [WALK] * k, pos[~here], [-1] * k, [0] * k)
            qid, local = qid[here], pos[here] - b.first
            low, high = walks[LOWS].to_numpy(np.int64)[here], walks[HIGHS].to_numpy(np.int64)[here]
            again = np.arange(len(qid))
            if seeker == "walk" and not curve_only:
                out, at, hops, edge, path = walk_many(b, local, low, high, point)
                if trace:
                    for q, p in path:
                        put(qid[q], [READ] * len(q), p, b.elem[p - b.first], [0] * len(q))
                for o, k in ((0, HIT if point else READ), (1, WALK)):
                    some = np.flatnonzero(out == o)
                    inside = b.holds(at[some])
                    put(qid[some], [k] * len(some), at[some], np.where(inside, b.elem[np.where(inside, at[some] - b.first, 0)], -1), hops[some])
                if not point:
                    some = np.flatnonzero(out == 0)
                    seeds_q.append(np.searchsorted(names, qid[some]))
                    seeds.append(at[some] - b.first)
                some = np.flatnonzero(edge)
                if ties and len(some):
                    q, e, away_q, away = ties_many(b, some, at[some] - b.first, low)
                    put(qid[q], [HIT] * len(q), e + b.first, b.elem[e], [0] * len(q))
                    put(qid[away_q], [FLOOD] * len(away), away, [-1] * len(away), [0] * len(away))
                again = np.flatnonzero(out == 2)
                if not trace:  # answered by the exact join: trying neighbours one by one costs more for each than a share of that
                    put(qid[again], [LOST] * len(again), at[again], b.elem[at[again] - b.first], hops[again])
                    again = nothing
            if curve_only and len(qid):
                ok = geom.bary(b.tets[local], low).min(axis=1) >= 0 if point else geom.hits_box(b.tets[local], low, high)
                put(qid, np.where(ok, HIT, LOST), local + b.first, b.elem[local], [0] * len(qid))
                again = nothing
            for i in again.tolist():
                lo, hi = low[i], high[i]
                me = int(np.searchsorted(names, qid[i]))
                if seeker == "flood":
                    expand(me, local[i : i + 1], nothing)
                    continue
                got, at, path = walk(b, int(local[i]), goal_of(lo, hi), (lo + hi) // 2, 64 * int(round(b.n ** (1 / 3)) + 1))
                if trace:
                    p = np.array(path)
                    put([qid[i]] * len(p), [READ] * len(p), p, b.elem[p - b.first], [0] * len(p))
                if got == "found" and (not point or ties):
                    seeds_q.append(np.array([me]))
                    seeds.append(np.array([at - b.first]))
                    if not point:
                        put([qid[i]], [READ], [at], [b.elem[at - b.first]], [len(path) - 1])
                else:
                    k = {"found": HIT, "leave": WALK, "lost": LOST}[got]
                    put([qid[i]], [k], [at], [b.elem[at - b.first] if got != "leave" else -1], [len(path) - 1])
        hit_q, hits, read_q, reads, away_q, away = flood(b, np.concatenate(seeds_q), np.concatenate(seeds), low_of, high_of, gate, at_q[phase == HIT], at_pos[phase == HIT])
        put(names[hit_q], [HIT] * len(hits), hits + b.first, b.elem[hits], [0] * len(hits))
        put(names[read_q], [READ] * len(reads), reads + b.first, b.elem[reads], [0] * len(reads))
        put(names[away_q], [FLOOD] * len(away), away, [-1] * len(away), [0] * len(away))
        flat = [np.concatenate([np.asarray(v, np.int64) for v in c]) if c else np.zeros(0, np.int64) for c in cols]
        return pd.DataFrame(dict(zip(("qid", "kind", "pos", "elem_id", "hops"), flat)))

    return kernel


def _expand(b: Block, seeds: np.ndarray, goal, done: np.ndarray) -> tuple[str, int | np.ndarray, list[int]]:
    """Flood-seek: neighbours in all directions, nearest in hops first, until goal holds; else the positions outside the block where it goes on.

    Elements in `done` were read before.
    """
    seen, path, away = set(done.tolist()), [], set()
    front = [i for i in dict.fromkeys(seeds.tolist()) if i not in seen]
    seen.update(front)
    while front:
        after = []
        for at in front:
            path.append(b.first + at)
            if goal(at):
                return "found", b.first + at, path
            for p in b.adj[at].tolist():
                i = p - b.first
                if p >= 0 and not 0 <= i < b.n:
                    away.add(p)
                elif p >= 0 and i not in seen:
                    seen.add(i)
                    after.append(i)
        front = after
    return "away", np.array(sorted(away), np.int64), path


def meets(pairs: DataFrame) -> DataFrame:
    """Rows whose element (x0..z3) and box meet exactly. The separating axes are a numpy kernel: as expressions they outgrow a method."""

    def exact(*cols: pd.Series) -> pd.Series:
        a = np.stack([c.to_numpy(np.int64) for c in cols], axis=1) if len(cols[0]) else np.zeros((0, 18), np.int64)
        return pd.Series(geom.hits_box(a[:, :12].reshape(-1, 4, 3), a[:, 12:15], a[:, 15:]))

    return pairs.where(F.pandas_udf(exact, BooleanType())(*COORDS, *geom.BOX_LOW, *geom.BOX_HIGH))


def _rest(store: MeshStore, queries: DataFrame, found: DataFrame) -> DataFrame | None:
    """Answers, by an exact join with all elements, of the queries for which the search found no element; None if there are none.

    Only what a concavity blocks for good, and what lies outside the mesh, comes here.
    """
    left = stage(queries.join(found.where(F.col("kind").isin(HIT, FLOOD)).select("qid").distinct(), "qid", "left_anti"), "lost")
    if left.isEmpty():
        drop_staged(left)
        return None
    return brute_boxes(store.blocks, left, "pos", "elem_id")


def _as_boxes(pts: DataFrame) -> DataFrame:
    return pts.select("qid", *[F.col(f"p{c}").alias(f"{c}{e}") for e in ("lo", "hi") for c in "xyz"])


def point_query(store: MeshStore, pts: DataFrame, ties: str = "min", seeker: str = "walk") -> DataFrame:
    """(qid, elem_id) of the elements that hold the points: one a point (ties 'min': the least id; 'any') or 'all'.

    Points outside the mesh give no row. Where a point lies on a face of the element found, the elements around it are tried too.
    A walk that a concavity blocks for good is answered by a scan, so answers are exact on any mesh.
    """
    boxes = _as_boxes(pts)
    found = _run(store, seek(store, boxes, "xlo", "ylo", "zlo"), "point", seeker, True, False, ties=ties != "any")
    hits = found.where(F.col("kind") == HIT).select("qid", "pos", "elem_id")
    more = _rest(store, boxes, found)
    if more is not None:
        hits = hits.unionByName(more)
    every = hits.select("qid", "elem_id")
    return every.distinct() if ties == "all" else every.groupBy("qid").agg(F.min("elem_id").alias("elem_id"))


def _run_floods(store: MeshStore, starts: DataFrame, gate: bool) -> DataFrame:
    """(qid, pos, elem_id) of floods that start at known positions `at`."""
    state = starts.select("qid", F.expr(f"at div {store.block}").alias("block"), F.col("at").alias("pos"), F.lit(FLOOD).alias("phase"), F.lit(0).cast("long").alias("key"), *LOWS, *HIGHS)
    return _rounds(store, state, _kernel({}, "range", "walk", gate, False, False, False)).where(F.col("kind") == HIT).select("qid", "pos", "elem_id")


def range_query(store: MeshStore, boxes: DataFrame, mode: str = "intersect", gate: bool = True, seeker: str = "walk", surface_jump: bool = False) -> DataFrame:
    """(qid, elem_id) of the elements that meet (or, mode 'within', lie in) the closed boxes.

    surface_jump: elements with a face on the surface that meets the box are seeds too, which makes answers whole on
    meshes with holes and notches; without it a flood reaches what is connected inside the box. Where the walk to the box is
    blocked, the surface elements that meet it, or any element, are the seeds.
    """
    queries = boxes.select("qid", *geom.BOX_LOW, *geom.BOX_HIGH)
    mid = queries.withColumns({f"m{c}": F.expr(f"greatest(0, least(65535, ({c}lo+{c}hi) div 2))") for c in "xyz"})
    found = _run(store, seek(store, mid, "mx", "my", "mz"), "range", seeker, gate, False)
    hits = found.where(F.col("kind") == HIT).select("qid", "pos", "elem_id")
    more = _rest(store, queries, found)
    if more is not None:
        hits = hits.unionByName(more)
    if surface_jump:
        outer = store.blocks.where("a0 < 0 OR a1 < 0 OR a2 < 0 OR a3 < 0")
        seeds = stage(brute_boxes(outer, queries, F.col("pos").alias("at"), "block", *geom.BOX_LOW, *geom.BOX_HIGH), "seeds")
        hits = hits.unionByName(_run_floods(store, seeds, gate))
    hits = hits.distinct()
    if mode == "within":
        return hits.join(store.blocks.select("pos", *COORDS), "pos").join(queries, "qid").where(geom.within_box_sql()).select("qid", "elem_id")
    return hits.select("qid", "elem_id")


def traced(store: MeshStore, queries: DataFrame, kind: str, seeker: str = "walk") -> DataFrame:
    """(qid, kind, pos, elem_id, hops) of everything that the search reads; queries are points or boxes."""
    q = _as_boxes(queries) if kind == "point" else queries.select("qid", *geom.BOX_LOW, *geom.BOX_HIGH)
    q = q.withColumns({f"m{c}": F.expr(f"({c}lo+{c}hi) div 2") for c in "xyz"})
    return _run(store, seek(store, q, "mx", "my", "mz"), kind, seeker, True, True)


def curve_hits(store: MeshStore, queries: DataFrame, kind: str) -> DataFrame:
    """(qid, elem_id, hit): the element of the nearest key, and whether it answers the query by itself."""
    q = _as_boxes(queries) if kind == "point" else queries.select("qid", *geom.BOX_LOW, *geom.BOX_HIGH)
    q = q.withColumns({f"m{c}": F.expr(f"({c}lo+{c}hi) div 2") for c in "xyz"})
    out = _run(store, seek(store, q, "mx", "my", "mz"), kind, "walk", True, False, curve_only=True)
    return out.where(F.col("kind").isin(HIT, LOST)).select("qid", "elem_id", (F.col("kind") == HIT).alias("hit"))


def box_pairs(corners: DataFrame, boxes: DataFrame, side: int = GRID_SIDE) -> DataFrame:
    """All pairs of an element and a box of `boxes` whose bounding boxes meet.

    A handful of boxes, LOOP_ROWS, is broadcast and tried on every element; more of them meet the elements by the cells of a coarse
    grid, each pair in the cell of its common low corner.
    """
    if boxes.limit(LOOP_ROWS + 1).count() <= LOOP_ROWS:
        return corners.join(F.broadcast(boxes), F.expr(geom.mbr_hits_sql()))
    left, right = corners, boxes
    for c in "xyz":
        low, high = (f"{f}({', '.join(f'{c}{k}' for k in range(4))})" for f in ("least", "greatest"))
        left = left.select("*", F.explode(F.sequence(F.expr(f"{low} div {side}"), F.expr(f"{high} div {side}"))).alias(f"g{c}"))
        right = right.where(f"{c}hi >= 0 AND {c}lo <= 65535").select("*", F.explode(F.sequence(F.expr(f"greatest(0, {c}lo) div {side}"), F.expr(f"least(65535, {c}hi) div {side}"))).alias(f"g{c}"))
    first = " AND ".join(f"g{c} = greatest(least({', '.join(f'{c}{k}' for k in range(4))}), {c}lo) div {side}" for c in "xyz")
    return left.join(right.hint("shuffle_hash"), ["gx", "gy", "gz"]).where(geom.mbr_hits_sql()).where(first).drop("gx", "gy", "gz")


def brute_points(corners: DataFrame, pts: DataFrame) -> DataFrame:
    """(qid, elem_id) by trying every pair; the exact baseline."""
    return box_pairs(corners, _as_boxes(pts)).where(geom.contains_sql(p=geom.BOX_LOW)).select("qid", "elem_id")


def brute_boxes(corners: DataFrame, boxes: DataFrame, *keep) -> DataFrame:
    """(qid, elem_id or the columns asked for) by trying every pair: boxes of elements in the join, then the exact test."""
    return meets(box_pairs(corners, boxes)).select("qid", *(keep or ("elem_id",)))

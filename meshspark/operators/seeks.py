"""What seeks read until a suitable element, in whole meshes: queries take along the chunks of the curve that they need, not blocks.

Seeks read few elements of a mesh, so blocks aren't handed to them: a seek that comes to an element of a chunk that it doesn't
have asks for the chunk, and starts anew with it in the next round. What it reads doesn't depend on blocks or chunks.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meshspark.functions import geom
from meshspark.functions.curve import hilbert_col
from meshspark.operators import search
from meshspark.operators.store import COORDS, MeshStore
from meshspark.plans.runtime import drop_staged, stage

#: Consecutive elements that are fetched together, and those whose seeks share a task.
CHUNK, SPAN = 512, 8_192
# kinds of rows that a round gives: elements read by seeks that the first one doesn't answer, those that it answers, chunks asked for
READ, FIRST, WANT = 0, 1, 2


class Missing(Exception):
    """Positions that a seek comes to and doesn't have, and how many elements it read before."""

    def __init__(self, pos: np.ndarray, read: int = 0):
        self.pos, self.read = pos, read

    def chunks(self, chunk: int, n: int) -> np.ndarray:
        """Chunks to ask for: a run of them for each, the longer the more was read, so that rounds stay few; four for walks."""
        run = 1 << max(0, int(self.read / (4 * chunk)).bit_length() - 1) if self.read else 4
        first = np.unique(self.pos // chunk // run * run)
        every = (first[:, None] + np.arange(run)).ravel()
        return every[every * chunk < n]


class _Column:
    """Values by position, of some positions."""

    def __init__(self, at: np.ndarray, values: np.ndarray):
        self.at, self.values = at, values

    def __getitem__(self, i):
        i, *slot = i if isinstance(i, tuple) else (i,)
        i = np.arange(i.start, i.stop) if isinstance(i, slice) else i
        row = np.minimum(np.searchsorted(self.at, i), len(self.at) - 1)
        known = self.at[row] == i
        if not np.all(known):
            raise Missing(np.atleast_1d(i)[~np.atleast_1d(known)])
        return self.values[(row, *slot)]


class Chunks:
    """Some chunks of a mesh of n elements, read as one block that holds it all."""

    first = 0

    def __init__(self, t: pd.DataFrame, n: int):
        t = t.sort_values("pos")
        self.n, self.at = n, t["pos"].to_numpy()
        self.tets = _Column(self.at, t[COORDS].to_numpy(np.int64).reshape(-1, 4, 3))
        self.adj = _Column(self.at, t[["a0", "a1", "a2", "a3"]].to_numpy(np.int64))

    def holds(self, pos: np.ndarray) -> np.ndarray:
        return (pos >= 0) & (pos < self.n)

    def known(self, pos: np.ndarray) -> np.ndarray:
        return self.at[np.minimum(np.searchsorted(self.at, pos), len(self.at) - 1)] == pos


def _around(b: Chunks, front: np.ndarray, before: np.ndarray) -> np.ndarray:
    """Neighbours of a front that are neither in it nor in the one before, in order of the elements that they are met from."""
    near = b.adj[front].ravel()
    near = near[(near >= 0) & ~np.isin(near, np.concatenate([before, front]))]
    return near[np.sort(np.unique(near, return_index=True)[1])]


def flood_seek(b: Chunks, start: int, goal) -> np.ndarray:
    """Elements read from `start` in all directions, nearest in hops first, until goal holds for one."""
    front, before, path = np.array([start]), np.zeros(0, np.int64), []
    while len(front):
        known = b.known(front)
        upto = len(front) if known.all() else int(known.argmin())
        ok = goal(front[:upto])
        if ok.any():
            return np.concatenate([*path, front[: int(ok.argmax()) + 1]])
        if upto < len(front):
            wanted = [front[~known]]
            for _ in range(4 + len(path)):  # what the next hops come to is asked for at once
                front, before = _around(b, front[known], before), front
                known = b.known(front)
                wanted.append(front[~known])
            raise Missing(np.concatenate(wanted), sum(map(len, path)) + upto)
        path.append(front)
        front, before = _around(b, front, before), front
    return np.concatenate(path)


def walk_seek(b: Chunks, start: int, low: np.ndarray, high: np.ndarray, point: bool, goal) -> np.ndarray:
    """Elements read by a walk; one that is blocked goes on with the neighbours that it passed over."""
    out, _, _, _, trace = search.walk_many(b, np.array([start]), low[None], high[None], point)
    path = [p for _, p in trace]
    if out[0] == 2:
        path.append(np.array(search.walk(b, start, lambda e: bool(goal(np.array([e]))[0]), (low + high) // 2, 64 * int(round(b.n ** (1 / 3)) + 1))[2]))
    return np.concatenate(path)


def _seek(b: Chunks, start: int, low: np.ndarray, high: np.ndarray, point: bool, seeker: str, chunk: int) -> tuple[int, np.ndarray]:
    """(kind, positions) of what a seek reads, or chunks that it asks for."""

    def goal(at: np.ndarray) -> np.ndarray:
        if not len(at):
            return np.zeros(0, bool)
        lo, hi = (np.broadcast_to(x, (len(at), 3)) for x in (low, high))
        return geom.bary(b.tets[at], lo).min(axis=1) >= 0 if point else geom.hits_box(b.tets[at], lo, hi)

    try:
        if goal(np.array([start]))[0]:
            return FIRST, np.array([start])
        return READ, np.unique(flood_seek(b, start, goal) if seeker == "flood" else walk_seek(b, start, low, high, point, goal))
    except Missing as m:
        return WANT, m.chunks(chunk, b.n)


def _kernel(n: int, chunk: int):
    def kernel(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        ids, kinds, ats = [], [], []
        if len(left) and len(right):
            b = Chunks(left, n)
            lows, highs = right[search.LOWS].to_numpy(np.int64), right[search.HIGHS].to_numpy(np.int64)
            for i, start, low, high, point, seeker in zip(right["id"], right["start"], lows, highs, right["point"], right["seeker"]):
                kind, at = _seek(b, int(start), low, high, bool(point), seeker, chunk)
                ids.append(np.full(len(at), i))
                kinds.append(np.full(len(at), kind))
                ats.append(at)
        flat = [np.concatenate(c).astype(np.int64) if c else np.zeros(0, np.int64) for c in (ids, kinds, ats)]
        return pd.DataFrame(dict(zip(("id", "kind", "at"), flat)))

    return kernel


def nearest(store: MeshStore, queries: DataFrame) -> DataFrame:
    """queries (with key) and `start`: the position of the nearest key; the lower of two equally near ones, the first of equal ones.

    Keys and queries of a block are sorted together; the one key after the block is in the directory.
    """
    after = F.create_map(*[F.lit(x) for d, e in zip(store.directory, store.directory[1:]) for x in (d[0], e[1])]) if len(store.directory) > 1 else None
    routed = queries.withColumn("block", search._route(store)("key"))
    keys = store.blocks.select("block", "key", F.col("key").alias("has"), F.lit(None).cast("long").alias("id"))
    both = keys.unionByName(routed.select("block", "key", F.lit(None).cast("long").alias("has"), "id"))
    order = Window.partitionBy("block").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    both = both.withColumn("below", F.max("has").over(order.orderBy("key"))).withColumn("above", F.min("has").over(order.orderBy(F.desc("key")))).where("id IS NOT NULL")
    above = F.col("above") if after is None else F.coalesce("above", after[F.col("block")])
    near = F.when(F.col("below").isNull() | (above - F.col("key") < F.col("key") - F.col("below")), above).otherwise(F.col("below"))
    chosen = stage(both.select("id", near.alias("near")), "nearest")
    first = store.blocks.select(F.col("key").alias("near"), "pos").join(chosen.select("near").distinct(), "near").groupBy("near").agg(F.min("pos").alias("start"))
    return queries.join(chosen, "id").join(first, "near").drop("near")


def seeks(store: MeshStore, sets: dict[str, tuple[DataFrame, str]], seekers: tuple[str, ...]) -> DataFrame:
    """(size, seeker, qid, pos): elements that seeks read up to a suitable one, for queries that the curve alone misses.

    sets: queries and their kind by size. All sets and seekers go through the same rounds. A flood that finds nothing
    reads the whole mesh, in one task.
    """
    asks = None
    for size, (queries, kind) in sets.items():
        q = search._as_boxes(queries) if kind == "point" else queries.select("qid", *geom.BOX_LOW, *geom.BOX_HIGH)
        q = q.select(F.lit(size).alias("size"), F.lit(kind == "point").alias("point"), "qid", *search.LOWS, *search.HIGHS)
        asks = q if asks is None else asks.unionByName(q)
    key = hilbert_col(*[F.expr(f"({c}lo+{c}hi) div 2 * 4") for c in "xyz"])
    asks = stage(asks.withColumn("key", key).withColumn("id", F.monotonically_increasing_id()), "queries")
    each = nearest(store, asks).withColumn("id", F.col("id") * len(seekers)).withColumn("span", F.expr(f"start div {SPAN}"))
    each = each.select("*", F.posexplode(F.array(*[F.lit(s) for s in seekers])).alias("nth", "seeker")).withColumn("id", F.col("id") + F.col("nth"))
    crowds = each.groupBy("span").agg(F.ceil(F.count("*") / search.TASK_QUERIES).alias("parts"))
    held = stage(each.join(crowds, "span").withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts"))).drop("key", "nth", "parts"), "seeks")
    wants = stage(held.select("id", "span", "part", F.expr(f"start div {CHUNK}").alias("chunk")), "wants")
    elements = store.blocks.select(F.expr(f"pos div {CHUNK}").alias("chunk"), "pos", *COORDS, "a0", "a1", "a2", "a3")
    kernel, reads = _kernel(store.count, CHUNK), None
    while not wants.isEmpty():
        left = elements.join(wants.select("span", "part", "chunk").distinct(), "chunk").drop("chunk")
        right = held.join(wants.select("id").distinct(), "id", "left_semi")
        got = stage(left.groupBy("span", "part").cogroup(right.groupBy("span", "part")).applyInPandas(kernel, "id long, kind long, at long"), "round")
        read = got.where(F.col("kind") == READ).select("id", F.col("at").alias("pos"))
        reads = read if reads is None else reads.unionByName(read)
        more = got.where(F.col("kind") == WANT).select("id", F.col("at").alias("chunk"))
        asked = wants.join(more.select("id").distinct(), "id", "left_semi").unionByName(more.join(held.select("id", "span", "part"), "id").select(*wants.columns))
        old, wants = wants, stage(asked.distinct(), "wants")
        drop_staged(old)
    if reads is None:
        reads = held.select("id", F.col("start").alias("pos")).limit(0)
    return reads.join(held.select("id", "size", "seeker", "qid"), "id").drop("id")

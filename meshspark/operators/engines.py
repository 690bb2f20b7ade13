"""Other ways to run the searches than blocks: a join a hop, a recursive query, and a scan; all give the answers that blocks give.

They hold no elements in Python. Rounds are hops here, so they are for checks, small meshes and query sets of a few thousand.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from meshspark.functions import geom
from meshspark.operators import search
from meshspark.operators.store import COORDS, MeshStore
from meshspark.plans.runtime import drop_staged, stage

SLOTS = [f"a{s}" for s in range(4)]


def _seeds(store: MeshStore, queries: DataFrame) -> DataFrame:
    """(qid, box, pos): the element that a walk in blocks ends in; queries whose walk is blocked have none."""
    mid = queries.withColumns({f"m{c}": F.expr(f"greatest(0, least(65535, ({c}lo+{c}hi) div 2))") for c in "xyz"})
    found = search._run(store, search.seek(store, mid, "mx", "my", "mz"), "range", "walk", True, False)
    return found.where(F.col("kind") == search.HIT).groupBy("qid").agg(F.min("pos").alias("pos")).join(queries, "qid")


def flood_levels(store: MeshStore, queries: DataFrame, gate: bool = True) -> DataFrame:
    """(qid, elem_id) of the elements that meet the boxes, by a join with the neighbours for every hop of the flood.

    The frontier meets its elements by position, those that were met before are taken out by an anti-join, and a round is a written table.
    """
    boxes = queries.select("qid", *geom.BOX_LOW, *geom.BOX_HIGH)
    elements = store.blocks.select("pos", "elem_id", *COORDS, *SLOTS)
    seeds = _seeds(store, boxes)
    rest = search._rest(store, boxes, seeds.withColumn("kind", F.lit(search.HIT)))
    front = stage(seeds.select("qid", "pos"), "front")
    seen = front
    hits = None
    while not front.isEmpty():
        met = stage(search.meets(front.join(elements, "pos").join(boxes, "qid")), "met")
        now = met.select("qid", "pos", "elem_id")
        hits = now if hits is None else hits.unionByName(now)
        steps = met.select("qid", *COORDS, *geom.BOX_LOW, *geom.BOX_HIGH, F.posexplode(F.array(*SLOTS)).alias("slot", "to")).where("to >= 0")
        steps = (_through(steps) if gate else steps).select("qid", F.col("to").alias("pos")).distinct()
        front = stage(steps.join(seen, ["qid", "pos"], "left_anti"), "front")
        after = stage(seen.unionByName(front), "seen")
        drop_staged(seen)
        seen = after
    out = hits.select("qid", "elem_id") if hits is not None else seeds.limit(0).select("qid", F.lit(0).cast("long").alias("elem_id"))
    return (out.unionByName(rest.select("qid", "elem_id")) if rest is not None else out).distinct()


def _through(steps: DataFrame) -> DataFrame:
    """Steps whose face (opposite the corner `slot`) meets the box."""
    def exact(*cols: pd.Series) -> pd.Series:
        a = np.stack([c.to_numpy(np.int64) for c in cols], axis=1) if len(cols[0]) else np.zeros((0, 19), np.int64)
        return pd.Series(geom.face_hits_box(a[:, :12].reshape(-1, 4, 3), a[:, 12], a[:, 13:16], a[:, 16:]))

    return steps.where(F.pandas_udf(exact, BooleanType())(*COORDS, "slot", *geom.BOX_LOW, *geom.BOX_HIGH))


def _exit_sql(p=("px", "py", "pz")) -> tuple[str, str]:
    """(least of the four determinants of an element and a point, the neighbour behind its face) as SQL."""
    dets = [geom.orient_sql(*[p if j == s else geom.CORNERS[j] for j in range(4)]) for s in range(4)]
    least = f"least({', '.join(dets)})"
    behind = "CASE " + " ".join(f"WHEN {d} = {least} THEN a{s}" for s, d in enumerate(dets[:3])) + " ELSE a3 END"
    return least, behind


def point_recursive(spark, store: MeshStore, pts: DataFrame, hops: int = 400) -> DataFrame:
    """(qid, elem_id) of the elements that walks end in, as one recursive query: a path a point, no driver loop.

    Points whose walk leaves the mesh, or isn't done after `hops`, go to the scan.
    """
    start = search.curve_hits(store, pts, "point").select("qid", "elem_id")
    held = stage(start.join(store.blocks.select("pos", "elem_id"), "elem_id").join(pts.select("qid", "px", "py", "pz"), "qid").select("qid", "px", "py", "pz", "pos"), "starts")
    names = {n: f"{n}_{id(held)}" for n in ("walk_starts", "walk_elements")}
    held.createOrReplaceTempView(names["walk_starts"])
    least, behind = _exit_sql()
    stepped = stage(store.blocks.select("pos", "elem_id", *COORDS, *SLOTS), "elements")
    stepped.createOrReplaceTempView(names["walk_elements"])
    done = spark.sql(f"""
        WITH RECURSIVE walk(qid, px, py, pz, pos, hop, inside) MAX RECURSION LEVEL {hops + 1} AS (
          SELECT qid, px, py, pz, pos, 0, false FROM {names['walk_starts']}
          UNION ALL
          SELECT w.qid, w.px, w.py, w.pz, CASE WHEN {least} >= 0 THEN e.pos ELSE {behind} END, w.hop + 1, {least} >= 0
          FROM walk w JOIN {names['walk_elements']} e ON e.pos = w.pos WHERE NOT w.inside AND w.hop < {hops})
        SELECT w.qid, e.elem_id FROM walk w JOIN {names['walk_elements']} e ON e.pos = w.pos WHERE w.inside""")
    found = stage(done, "walked")
    left = search._as_boxes(pts).join(found.select("qid").distinct(), "qid", "left_anti")
    more = search.brute_boxes(store.blocks, left).groupBy("qid").agg(F.min("elem_id").alias("elem_id"))
    return found.unionByName(more.select("qid", "elem_id"))


def point_scan(store: MeshStore, pts: DataFrame) -> DataFrame:
    """(qid, elem_id) of all elements that hold the points, by built-in expressions over the whole mesh."""
    return search.brute_points(store.blocks, pts)


def range_scan(store: MeshStore, boxes: DataFrame) -> DataFrame:
    return search.brute_boxes(store.blocks, boxes)

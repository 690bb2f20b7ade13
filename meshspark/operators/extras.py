"""Around the main methods: queries as a join, stars of nodes, other element shapes, sampled answers, and a mesh's diagnosis."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshspark.functions import geom
from meshspark.operators import search
from meshspark.operators.store import MeshStore, faces, surface


def join_points(store: MeshStore, points: DataFrame, how: str = "inner") -> DataFrame:
    """points joined with their elements: inner and left add elem_id; semi and anti keep points inside and outside."""
    found = search.point_query(store, points.select("qid", "px", "py", "pz"))
    return points.join(found, "qid", {"inner": "inner", "left": "left", "semi": "left_semi", "anti": "left_anti"}[how])


def star(elements: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node_id, elem_id): the elements around each of the given nodes."""
    long = elements.select("elem_id", F.explode(F.array("n0", "n1", "n2", "n3")).alias("node_id"))
    return long.join(nodes.select("node_id").distinct(), "node_id").select("node_id", "elem_id")


# Corners of a brick are numbered by bits x=4, y=2, z=1; a prism has two triangles 0-1-2 and 3-4-5; a pyramid a base 0-1-2-3 and the top 4.
SHAPES = {"brick": [(0, 4, 6, 7), (0, 6, 2, 7), (0, 2, 3, 7), (0, 3, 1, 7), (0, 1, 5, 7), (0, 5, 4, 7)], "prism": [(0, 1, 2, 5), (0, 1, 5, 4), (0, 4, 5, 3)], "pyramid": [(0, 1, 2, 4), (0, 2, 3, 4)]}


def decompose(cells: DataFrame, shape: str) -> DataFrame:
    """(elem_id, parent, n0..n3): cells (cell_id, n ARRAY<LONG>) as tetrahedra; answers go back to cells by their distinct parents."""
    each = F.array(*[F.struct(F.lit(i).alias("i"), *[F.col("n")[c].alias(f"n{k}") for k, c in enumerate(t)]) for i, t in enumerate(SHAPES[shape])])
    return cells.select("cell_id", F.explode(each).alias("t")).select((F.col("cell_id") * len(SHAPES[shape]) + F.col("t.i")).alias("elem_id"), F.col("cell_id").alias("parent"), "t.n0", "t.n1", "t.n2", "t.n3")


def sampled(points: DataFrame, nodes: DataFrame, sim: DataFrame, keep_one_in: int, reach: int = 8192) -> DataFrame:
    """(qid, value): the value of the nearest kept node, one node in keep_one_in being kept by a hash; null if none is within reach.

    The practitioner's shortcut: points and nodes meet in cells of side `reach` and their neighbours.
    """
    kept = nodes.where(F.pmod(F.xxhash64("node_id"), F.lit(keep_one_in)) == 0).join(sim.select("node_id", "value"), "node_id")
    near = [F.explode(F.array(*[F.expr(f"{c} div {reach}") + d for d in (-1, 0, 1)])).alias(f"g{c}") for c in "xyz"]
    for e in near:
        kept = kept.select("*", e)
    cells = points.select("qid", "px", "py", "pz", *[F.expr(f"p{c} div {reach}").alias(f"g{c}") for c in "xyz"])
    far = F.expr("(x-px)*(x-px)+(y-py)*(y-py)+(z-pz)*(z-pz)")
    best = cells.join(kept, ["gx", "gy", "gz"]).groupBy("qid").agg(F.min_by("value", F.struct(far, "node_id")).alias("value"))
    return points.select("qid").join(best, "qid", "left")


def diagnose(nodes: DataFrame, corners: DataFrame) -> DataFrame:
    """(nodes, edges, faces, elements, euler, outer_faces, volume6): the Euler number is 1 for a mesh without holes."""
    elements = corners.select("elem_id", "n0", "n1", "n2", "n3")
    pairs = [F.struct(F.least(f"n{a}", f"n{b}").alias("a"), F.greatest(f"n{a}", f"n{b}").alias("b")) for a in range(4) for b in range(a + 1, 4)]
    used = elements.select(F.explode(F.array("n0", "n1", "n2", "n3")).alias("v")).distinct().agg(F.count("*").alias("nodes"))
    edges = elements.select(F.explode(F.array(*pairs)).alias("e")).distinct().agg(F.count("*").alias("edges"))
    all_faces = faces(elements, "elem_id").select("f0", "f1", "f2").distinct().agg(F.count("*").alias("faces"))
    outer = surface(elements).agg(F.count("*").alias("outer_faces"))
    whole = corners.agg(F.count("*").alias("elements"), F.sum(F.expr(geom.orient_sql(*geom.CORNERS))).alias("volume6"))
    return used.join(edges).join(all_faces).join(outer).join(whole).select("nodes", "edges", "faces", "elements", (F.col("nodes") - F.col("edges") + F.col("faces") - F.col("elements")).alias("euler"), "outer_faces", "volume6")

"""Interpolation of node values inside elements, by barycentric weights."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshspark.functions.geom import CORNERS, POINT, orient_sql

#: The four weights' numerators and their sum, as SQL over a point and an element.
PARTS = [orient_sql(*[POINT if j == s else CORNERS[j] for j in range(4)]) for s in range(4)]
WHOLE = orient_sql(*CORNERS)


def value_sql(values: tuple[str, str, str, str] = ("v0", "v1", "v2", "v3")) -> str:
    return "(" + " + ".join(f"CAST({p} AS DOUBLE)*{v}" for p, v in zip(PARTS, values)) + f") / CAST({WHOLE} AS DOUBLE)"


def at_points(located: DataFrame, corners: DataFrame, sim: DataFrame) -> DataFrame:
    """(qid, step, value) for (qid, elem_id, px, py, pz), elements with corners, and sim (node_id, step, value)."""
    e = located.join(corners, "elem_id")
    long = e.select("qid", F.explode(F.array(*[F.struct(F.col(f"n{k}").alias("node_id"), F.expr(f"CAST({PARTS[k]} AS DOUBLE)").alias("part")) for k in range(4)])).alias("w"), F.expr(f"CAST({WHOLE} AS DOUBLE)").alias("whole"))
    return long.select("qid", "w.*", "whole").join(sim, "node_id").groupBy("qid", "step").agg((F.sum(F.col("part") * F.col("value")) / F.first("whole")).alias("value"))

"""Meshes, query sets and features as DataFrames over the given tables."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from meshspark.plans.runtime import stage
from meshspark.sources import sqltext


@dataclass
class Mesh:
    name: str
    nodes: DataFrame  # node_id, x, y, z, boundary
    corners: DataFrame  # elem_id, n0..n3, x0..z3

    @property
    def elements(self) -> DataFrame:
        return self.corners.select("elem_id", "n0", "n1", "n2", "n3")


def _over(spark: SparkSession, sf_dir: str, tables: tuple[str, ...], query: str) -> DataFrame:
    """Run a query whose tables are files of sf_dir; view names are unique, so sessions and calls don't meet."""
    tag = uuid.uuid4().hex[:8]
    for t in tables:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(f"{t}_{tag}")
        query = query.replace(f"FROM {t} ", f"FROM {t}_{tag} ").replace(f"FROM {t})", f"FROM {t}_{tag})")
    return spark.sql(query)


#: Nodes that are broadcast at most to be joined with the elements.
BROADCAST_NODES = 200_000
_held: dict = {}


def _with(ctes: list[tuple[str, str]]) -> str:
    return "WITH " + ",\n".join(f"{n} AS ({q})" for n, q in ctes)


def mesh(spark: SparkSession, sf_dir: str, name: str) -> Mesh:
    """The mesh's nodes, written once a session, and its elements joined with them."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _held:
        table = (sqltext.SPECS[name].table,)
        ctes = dict(sqltext.mesh_ctes(name, "spark"))
        size = _over(spark, sf_dir, table, sqltext.with_mesh(name, "spark", "SELECT n, cnt FROM size")).first()  # one row
        nodes = stage(_over(spark, sf_dir, table, sqltext.with_mesh(name, "spark", "SELECT * FROM nodes")), f"nodes-{name}")
        few = nodes.count() <= BROADCAST_NODES
        ctes["size"] = f"SELECT CAST({size['n']} AS BIGINT) AS n, CAST({size['cnt']} AS BIGINT) AS cnt"
        tets = spark.sql(_with([(c, ctes[c]) for c in ("size", "ix", "iy", "iz", "tets")]) + " SELECT * FROM tets")
        # made rows have no size that Spark could know, and it would gather them all on the driver to broadcast them
        names = {"tets": tets if few else tets.hint("merge"), "nodes": nodes.hint("broadcast" if few else "merge")}
        views = {n: f"{n}_{uuid.uuid4().hex[:8]}" for n in names}
        for n, df in names.items():
            df.createOrReplaceTempView(views[n])
        _held[key] = Mesh(name, nodes, spark.sql(ctes["corners"].replace("FROM tets ", f"FROM {views['tets']} ").replace("JOIN nodes ", f"JOIN {views['nodes']} ")))
    return _held[key]


def points(spark: SparkSession, sf_dir: str, upto: int = 100) -> DataFrame:
    return _over(spark, sf_dir, ("orders",), sqltext.points_sql("spark", upto))


def boxes(spark: SparkSession, sf_dir: str, side: int, upto: int = 100) -> DataFrame:
    return _over(spark, sf_dir, ("orders",), sqltext.boxes_sql("spark", side, upto))


def all_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _over(spark, sf_dir, ("orders",), sqltext.all_points_sql("spark"))


def all_boxes(spark: SparkSession, sf_dir: str, side: int) -> DataFrame:
    low = lambda c: f"p{c}*{sqltext.SIDE - side} div 65536"
    lows = all_points(spark, sf_dir).selectExpr("qid", *[f"{low(c)} AS {c}lo" for c in "xyz"])
    return lows.selectExpr("*", *[f"{c}lo+{side} AS {c}hi" for c in "xyz"])


def slabs(spark: SparkSession) -> DataFrame:
    return spark.sql(sqltext.slabs_sql("spark"))

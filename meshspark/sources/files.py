"""Mesh files: node and element lists as mesh generators write them, and the written form of stores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.operators.store import MeshStore
from meshspark.sources.derive import Mesh


def _numbers(spark: SparkSession, path: str) -> DataFrame:
    lines = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(#|$)"))
    return lines.select(F.split(F.trim("value"), r"\s+").alias("v"))


def read_mesh(spark: SparkSession, nodes_path: str, elements_path: str, first: int = 1) -> Mesh:
    """Text lists `id x y z` and `id n0 n1 n2 n3`; header lines with fewer numbers and comments are skipped; ids start at `first`.

    Elements that are turned inside out get two corners swapped.
    """
    from meshspark.functions.geom import CORNERS, orient_sql

    col = lambda i: F.element_at("v", i + 1).cast("long")
    nodes = _numbers(spark, nodes_path).where(F.size("v") == 4).select((col(0) - first).alias("node_id"), *[F.round(F.element_at("v", i + 2).cast("double")).cast("long").alias(c) for i, c in enumerate("xyz")], F.lit(0).alias("boundary"))
    elements = _numbers(spark, elements_path).where(F.size("v") == 5).select((col(0) - first).alias("elem_id"), *[(col(k + 1) - first).alias(f"n{k}") for k in range(4)])
    corners = with_corners(elements, nodes)
    turned = F.expr(orient_sql(*CORNERS)) < 0
    swap = lambda a, b: [F.when(turned, F.col(y)).otherwise(F.col(x)).alias(x) for x, y in ((a, b), (b, a))]
    pairs = [c for p in (("n0", "n1"), ("x0", "x1"), ("y0", "y1"), ("z0", "z1")) for c in swap(*p)]
    rest = ["elem_id", "n2", "n3", *[f"{c}{k}" for k in (2, 3) for c in "xyz"]]
    return Mesh("file", nodes, corners.select(*rest, *pairs))


def with_corners(elements: DataFrame, nodes: DataFrame) -> DataFrame:
    """Elements with the coordinates of their corners: one join on the node, and one groupBy back."""
    long = elements.select("elem_id", F.posexplode(F.array("n0", "n1", "n2", "n3")).alias("k", "node_id"))
    got = long.join(nodes.select("node_id", "x", "y", "z"), "node_id")
    return got.groupBy("elem_id").agg(*[F.max(F.when(F.col("k") == k, F.col(c))).alias(n) for k in range(4) for c, n in (("node_id", f"n{k}"), ("x", f"x{k}"), ("y", f"y{k}"), ("z", f"z{k}"))])


def write_store(store: MeshStore, path: str) -> None:
    store.blocks.write.mode("overwrite").partitionBy("block").parquet(f"{path}/blocks")
    store.nodes.write.mode("overwrite").parquet(f"{path}/nodes")


def read_store(spark: SparkSession, path: str, block: int, page: int = 80) -> MeshStore:
    blocks = spark.read.parquet(f"{path}/blocks").withColumn("block", F.col("block").cast("long"))
    directory = sorted(tuple(r) for r in blocks.groupBy("block").agg(F.min("key"), F.max("key"), F.count("*")).collect())
    return MeshStore(blocks, directory, spark.read.parquet(f"{path}/nodes"), block, page, sum(r[3] for r in directory))

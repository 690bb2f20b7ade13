"""The mesh store: elements in curve order with dense positions, their neighbours by position, and the directory of blocks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshspark.functions.curve import hilbert_col
from meshspark.plans.runtime import stage
from meshspark.sources.derive import Mesh

#: Elements in a block (what a kernel holds at once) and in a page (what costs are counted in).
BLOCK, PAGE = 131_072, 80
COORDS = [f"{c}{k}" for k in range(4) for c in "xyz"]
MOST_BLOCKS = 200_000


def center4(stretch: int = 1) -> list:
    """Centre times four; with a stretch, x and y are that much coarser, for layouts that favour thin horizontal slabs."""
    return [F.expr(f"({c}0+{c}1+{c}2+{c}3) div {1 if c == 'z' else stretch}") for c in "xyz"]


def relabel(df: DataFrame, key: str, tie: str) -> DataFrame:
    """df with `pos`: dense positions in order of (key, tie), from a range shuffle and one count per partition; no global window."""
    spark = df.sparkSession
    sorted_ = df.repartitionByRange(key, tie).sortWithinPartitions(key, tie)
    held = stage(sorted_.withColumn("__at", F.monotonically_increasing_id()), "order")
    part, row = F.shiftright("__at", 33), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    counts = sorted(held.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    before, offsets = 0, []
    for r in counts:
        offsets.append((r["p"], before))
        before += r["n"]
    starts = F.broadcast(spark.createDataFrame(offsets, "p long, start long"))  # a row per partition
    return held.withColumn("p", part).join(starts, "p").withColumn("pos", F.col("start") + row).drop("p", "start", "__at")


def faces(elements: DataFrame, ident: str) -> DataFrame:
    """(f0, f1, f2, owner): every face by its sorted nodes; owner is 4 * ident + slot, the slot of the opposite corner."""
    each = []
    for s in range(4):
        a, b, c = (F.col(f"n{k}") for k in range(4) if k != s)
        low, high = F.least(a, b, c), F.greatest(a, b, c)
        each.append(F.struct(low.alias("f0"), (a + b + c - low - high).alias("f1"), high.alias("f2"), (F.col(ident) * 4 + s).alias("owner")))
    return elements.select(F.explode(F.array(*each)).alias("f")).select("f.*")


def adjacency(elements: DataFrame, ident: str = "elem_id") -> DataFrame:
    """(ident, a0..a3): neighbours by slot, null outside; faces meet in one groupBy and come back in another."""
    shared = faces(elements, ident).groupBy("f0", "f1", "f2").agg(F.min("owner").alias("lo"), F.max("owner").alias("hi"), F.count("*").alias("n"))
    ways = F.when(F.col("n") > 1, F.array(F.struct(F.col("lo").alias("me"), F.shiftright("hi", 2).alias("other")), F.struct(F.col("hi").alias("me"), F.shiftright("lo", 2).alias("other")))).otherwise(F.array(F.struct(F.col("lo").alias("me"), F.lit(None).cast("long").alias("other"))))
    one = shared.select(F.explode(ways).alias("w")).select(F.shiftright("w.me", 2).alias(ident), (F.col("w.me") % 4).alias("slot"), "w.other")
    return one.groupBy(ident).agg(*[F.max(F.when(F.col("slot") == s, F.col("other"))).alias(f"a{s}") for s in range(4)])


def adjacency_by_join(elements: DataFrame, ident: str = "elem_id") -> DataFrame:
    """The same by a self-join on the face."""
    f = faces(elements, ident)
    other = f.select("f0", "f1", "f2", F.col("owner").alias("other"))
    one = f.join(other, ["f0", "f1", "f2"], "left").select(F.shiftright("owner", 2).alias(ident), (F.col("owner") % 4).alias("slot"), F.when(F.col("other") != F.col("owner"), F.shiftright("other", 2)).alias("other"))
    return one.groupBy(ident).agg(*[F.max(F.when(F.col("slot") == s, F.col("other"))).alias(f"a{s}") for s in range(4)])


def surface(elements: DataFrame, ident: str = "elem_id") -> DataFrame:
    """(ident, slot, f0, f1, f2) of faces with one owner."""
    return faces(elements, ident).groupBy("f0", "f1", "f2").agg(F.min("owner").alias("owner"), F.count("*").alias("n")).where("n = 1").select(F.shiftright("owner", 2).alias(ident), (F.col("owner") % 4).alias("slot"), "f0", "f1", "f2")


def validate(elements: DataFrame, ident: str = "elem_id") -> DataFrame:
    """Faces with more than two owners: none in a manifold mesh."""
    return faces(elements, ident).groupBy("f0", "f1", "f2").agg(F.count("*").alias("owners")).where("owners > 2")


def dual_edges(adj: DataFrame, ident: str = "elem_id") -> DataFrame:
    """(src, dst), src < dst: pairs of neighbours."""
    return adj.select(F.col(ident).alias("src"), F.explode(F.array("a0", "a1", "a2", "a3")).alias("dst")).where("src < dst")


@dataclass
class MeshStore:
    blocks: DataFrame  # block, pos, key, elem_id, n0..n3, x0..z3, a0..a3 (positions, -1 outside)
    directory: list  # (block, least key, greatest key) in order of block
    nodes: DataFrame
    block: int
    page: int
    count: int

    @property
    def corners(self) -> DataFrame:
        return self.blocks


def build(mesh: Mesh, block: int = BLOCK, page: int = PAGE, stretch: int = 1) -> MeshStore:
    keyed = mesh.corners.withColumn("key", hilbert_col(*center4(stretch)))
    placed = stage(relabel(keyed, "key", "elem_id"), "placed")
    adj = adjacency(placed.select("pos", "n0", "n1", "n2", "n3"), "pos")
    full = placed.join(adj, "pos").select(F.expr(f"pos div {block}").alias("block"), "pos", "key", "elem_id", "n0", "n1", "n2", "n3", *COORDS, *[F.coalesce(f"a{s}", F.lit(-1)).alias(f"a{s}") for s in range(4)])
    blocks = stage(full, "blocks")
    directory = sorted(tuple(r) for r in blocks.groupBy("block").agg(F.min("key"), F.max("key"), F.count("*")).collect())
    if len(directory) > MOST_BLOCKS:
        raise ValueError("the directory of blocks is too long for the driver: take larger blocks")
    return MeshStore(blocks, directory, mesh.nodes, block, page, sum(r[3] for r in directory))

"""Page layouts by partitioning the dual graph, with edges inside features made heavier, and what layouts cost."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meshspark.functions.curve import hilbert_col
from meshspark.operators import multilevel
from meshspark.operators.store import COORDS, MeshStore, center4, dual_edges, relabel
from meshspark.plans.runtime import drop_staged, stage

#: Vertices of the contracted graph from which first-level parts come: a fixed size, whatever the mesh.
GRAPH_VERTICES = 200_000


def dual(store: MeshStore) -> DataFrame:
    """(src, dst, w) by position, all of weight 1."""
    adj = store.blocks.select("pos", *[F.when(F.col(f"a{s}") >= 0, F.col(f"a{s}")).alias(f"a{s}") for s in range(4)])
    return dual_edges(adj, "pos").withColumn("w", F.lit(1).cast("long"))


def weight(edges: DataFrame, features: DataFrame, share: float = 1.0) -> DataFrame:
    """Edges with both ends in one feature (fid, pos) get 1 + share * E / E_f, rounded: together about share times all of the weight."""
    a, b = features.select("fid", F.col("pos").alias("src")), features.select("fid", F.col("pos").alias("dst"))
    inner = stage(edges.join(a, "src").join(b, ["fid", "dst"]).select("src", "dst").distinct(), "inner")
    total, inside = edges.count(), inner.count()
    more = round(share * total / inside) if inside else 0
    return edges.join(inner.withColumn("in", F.lit(True)), ["src", "dst"], "left").select("src", "dst", F.when(F.col("in"), 1 + more).otherwise(1).cast("long").alias("w"))


def chunks(store: MeshStore, edges: DataFrame, first: str = "curve") -> DataFrame:
    """(pos, chunk) of the memory-sized first-level parts: blocks of the curve order, or parts of the graph itself.

    For the latter, runs of consecutive positions are contracted until GRAPH_VERTICES are left; that graph, with summed edge weights, is
    partitioned by one task, and what it gives is a table of that fixed size.
    """
    every = store.blocks.select("pos")
    if first == "curve":
        return every.withColumn("chunk", F.expr(f"pos div {store.block}"))
    run = max(1, -(-store.count // GRAPH_VERTICES))
    vertices, most = -(-store.count // run), max(1, store.block // run)
    between = edges.groupBy(F.expr(f"src div {run}").alias("src"), F.expr(f"dst div {run}").alias("dst")).agg(F.sum("w").alias("w")).where("src <> dst")

    def split(t: pd.DataFrame) -> pd.DataFrame:
        part = multilevel.parts(vertices, t["src"].to_numpy(), t["dst"].to_numpy(), t["w"].to_numpy(), most)
        return pd.DataFrame({"vertex": np.arange(vertices), "chunk": part})

    made = stage(between.withColumn("all", F.lit(0)).groupBy("all").applyInPandas(split, "vertex long, chunk long"), "chunks")
    return every.join(F.broadcast(made), F.expr(f"pos div {run}") == F.col("vertex")).select("pos", "chunk")


def partition(store: MeshStore, edges: DataFrame, capacity: int, first: str = "curve", fill: float = multilevel.FILL) -> DataFrame:
    """(pos, page): every first-level part is partitioned by itself, so a kernel holds one; pages are in order of their least position."""
    of = stage(chunks(store, edges, first), "of")
    a, b = of.select(F.col("pos").alias("src"), "chunk"), of.select(F.col("pos").alias("dst"), F.col("chunk").alias("other"))
    inside = edges.join(a, "src").join(b, "dst").where("chunk = other").select("other", "src", "dst", "w")

    def run(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        pos = np.sort(left["pos"].to_numpy())
        part = multilevel.parts(len(pos), np.searchsorted(pos, right["src"].to_numpy()), np.searchsorted(pos, right["dst"].to_numpy()), right["w"].to_numpy(), capacity, fill)
        return pd.DataFrame({"pos": pos, "chunk": int(key[0]), "part": part})

    parts = stage(of.groupBy("chunk").cogroup(inside.groupBy("other")).applyInPandas(run, "pos long, chunk long, part long"), "parts")
    pages = parts.groupBy("chunk", "part").agg(F.min("pos").alias("at"))
    # numbers run on from chunk to chunk by their first position: a row a chunk comes to the driver, windows stay inside one
    before, offsets = 0, []
    for r in sorted(pages.groupBy("chunk").agg(F.min("at").alias("at"), F.count("*").alias("n")).collect(), key=lambda r: r["at"]):
        offsets.append((r["chunk"], before))
        before += r["n"]
    starts = F.broadcast(store.blocks.sparkSession.createDataFrame(offsets, "chunk long, before long"))
    ranked = pages.withColumn("r", F.row_number().over(Window.partitionBy("chunk").orderBy("at")) - 1).join(starts, "chunk")
    drop_staged(of)
    return parts.join(ranked.select("chunk", "part", (F.col("before") + F.col("r")).alias("page")), ["chunk", "part"]).select("pos", "page")


def curve_layout(store: MeshStore, capacity: int) -> DataFrame:
    return store.blocks.select("pos", F.expr(f"pos div {capacity}").alias("page"))


def stretched_layout(store: MeshStore, capacity: int, stretch: int = 8) -> DataFrame:
    """The curve's layout with z stretched, which keeps thin horizontal slabs together."""
    keyed = store.blocks.select(F.col("pos").alias("own"), "elem_id", *COORDS).withColumn("key", hilbert_col(*center4(stretch)))
    return relabel(keyed.select("own", "elem_id", "key"), "key", "elem_id").select(F.col("own").alias("pos"), F.expr(f"pos div {capacity}").alias("page"))


def cut(edges: DataFrame, layout: DataFrame) -> DataFrame:
    """(cut, inside): weight of edges between pages and in them."""
    a, b = layout.select(F.col("pos").alias("src"), F.col("page").alias("p")), layout.select(F.col("pos").alias("dst"), F.col("page").alias("q"))
    return edges.join(a, "src").join(b, "dst").agg(F.sum(F.when(F.col("p") != F.col("q"), F.col("w")).otherwise(0)).alias("cut"), F.sum(F.when(F.col("p") == F.col("q"), F.col("w")).otherwise(0)).alias("inside"))


def feature_pages(features: DataFrame, layout: DataFrame) -> DataFrame:
    """(fid, elements, pages): distinct pages that hold a feature's elements."""
    return features.join(layout, "pos").groupBy("fid").agg(F.count("*").alias("elements"), F.countDistinct("page").alias("pages"))


def bisect_parts(store: MeshStore, rounds: int = 7) -> DataFrame:
    """(fid, pos): 2^rounds parts by median bisection on cycling axes of the centre."""
    df = store.blocks.select("pos", "elem_id", *[F.expr(f"{c}0+{c}1+{c}2+{c}3").alias(f"c{c}") for c in "xyz"]).withColumn("fid", F.lit(0).cast("long"))
    for r in range(rounds):
        c = "xyz"[r % 3]
        mid = df.groupBy("fid").agg(F.percentile_approx(f"c{c}", 0.5, 100_000).alias("mid"))
        df = df.join(F.broadcast(mid), "fid").withColumn("fid", F.col("fid") * 2 + F.when(F.col(f"c{c}") > F.col("mid"), 1).otherwise(0)).drop("mid")
    return df.select("fid", "pos")

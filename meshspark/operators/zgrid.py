"""Regular grid in Morton order: elements are stored in every cell they meet; boxes are covered by ranges of cells."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshspark.functions import geom
from meshspark.functions.curve import morton_ranges, morton_sql
from meshspark.operators.search import meets
from meshspark.operators.store import COORDS
from meshspark.plans.runtime import stage


def build(blocks: DataFrame, bits: int, exact: bool = True) -> DataFrame:
    """(cell, elem_id, x0..z3): 2^bits cells an axis; exact: the element meets the closed cell, else its box does."""
    size = 65536 >> bits
    out = blocks.select("elem_id", *COORDS)
    for c in "xyz":
        low, high = (f"{f}({', '.join(f'{c}{k}' for k in range(4))})" for f in ("least", "greatest"))
        # closed cells: one that only touches counts
        out = out.select("*", F.explode(F.sequence(F.expr(f"greatest(0, {low} - 1) div {size}"), F.expr(f"least({(1 << bits) - 1}, {high} div {size})"))).alias(f"g{c}"))
    cells = out.withColumn("cell", F.expr(morton_sql("gx", "gy", "gz")))
    boxed = cells.withColumns({f"{c}lo": F.expr(f"g{c} * {size}") for c in "xyz"} | {f"{c}hi": F.expr(f"(g{c} + 1) * {size}") for c in "xyz"}).where(geom.mbr_hits_sql())
    return (meets(boxed) if exact else boxed).select("cell", "elem_id", *COORDS)


def replication(blocks: DataFrame, bits: int) -> DataFrame:
    """(bits, rows, cells, elements, per_cell, growth)."""
    index = build(blocks, bits)
    return index.agg(F.count("*").alias("rows"), F.countDistinct("cell").alias("cells"), F.countDistinct("elem_id").alias("elements")).select(F.lit(bits).alias("bits"), "rows", "cells", "elements", F.round(F.col("rows") / F.col("cells"), 6).alias("per_cell"), F.round(F.col("rows") / F.col("elements"), 6).alias("growth"))


def ordered(index: DataFrame, path: str) -> DataFrame:
    """The index in order of its cells, written in ranges of them, so that a range of cells is a few row groups."""
    index.repartitionByRange("cell").sortWithinPartitions("cell", "elem_id").write.parquet(path)
    return index.sparkSession.read.schema(index.schema).parquet(path)


def aligned(first: int, last: int) -> list[tuple[int, int]]:
    """(level, prefix) of the fewest cubes of cells that a range of Morton cells is made of: a cube of level l is 8^l cells."""
    out = []
    while first <= last:
        level = 0
        while first % (1 << 3 * (level + 1)) == 0 and first + (1 << 3 * (level + 1)) - 1 <= last:
            level += 1
        out.append((level, first >> 3 * level))
        first += 1 << 3 * level
    return out


def search(index: DataFrame, boxes: DataFrame, bits: int, most: int = 64) -> DataFrame:
    """(qid, elem_id): ranges of cells that cover the box, met with the index as cubes of cells; candidates refined, duplicates out.

    A range is some cubes whose cells share a prefix, so ranges and cells meet in an equi-join on (level, prefix): rows of the query are as
    many as the cubes, whatever the number of cells in them, and a row of the index comes once for every level.
    """
    size = 65536 >> bits

    def cubes(batches):
        for t in batches:
            t = t.copy()
            t["r"] = [[c for r in morton_ranges(tuple(max(0, v - 1) // size for v in row[:3]), tuple(min(v // size, (1 << bits) - 1) for v in row[3:]), bits, most) for c in aligned(*r)] for row in t[[*geom.BOX_LOW, *geom.BOX_HIGH]].to_numpy().tolist()]
            t = t.explode("r").dropna(subset=["r"])
            t["level"], t["prefix"] = [r[0] for r in t["r"]], [r[1] for r in t["r"]]
            yield t.drop(columns="r").astype("int64")

    cols = ["qid", *geom.BOX_LOW, *geom.BOX_HIGH]
    covered = boxes.select(*cols).mapInPandas(cubes, ", ".join(f"{c} long" for c in cols) + ", level long, prefix long")
    levels = index.withColumn("level", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(bits).cast("long")))).withColumn("prefix", F.expr("shiftright(cell, CAST(3*level AS INT))"))
    return meets(levels.join(covered, ["level", "prefix"])).select("qid", "elem_id").distinct()


def fetches(index: DataFrame, boxes: DataFrame, bits: int) -> DataFrame:
    """(qid, fetched, distinct_rows): rows of the index in the cells that a box meets, and distinct elements among them.

    Boxes that meet the same cells are one range, elements that are stored in the same cells one kind, and both are counted by ranges
    and kinds. How many of these there are is bounded by the grid, so more boxes and elements make no more pairs.
    """
    size, top = 65536 >> bits, (1 << bits) - 1
    ends = [e for c in "xyz" for e in (f"{c}lo div {size}", f"least({top}, {c}hi div {size})")]
    code = ends[0]
    for e in ends[1:]:
        code = f"({code}) * {1 << bits} + {e}"
    held = stage(boxes.select("qid", F.expr(code).alias("code")), "ranges")
    cells = held.select("code").distinct()
    for i, c in enumerate("xyz"):
        low, high = (f"shiftright(code, {bits * k}) & {top}" for k in (5 - 2 * i, 4 - 2 * i))
        cells = cells.select("*", F.explode(F.sequence(F.expr(low), F.expr(high))).alias(f"g{c}"))
    cells = stage(cells.select("code", F.expr(morton_sql("gx", "gy", "gz")).alias("cell")), "cells")
    rows = stage(index.select("cell", "elem_id"), "index")
    fetched = cells.join(rows.groupBy("cell").agg(F.count("*").alias("n")), "cell").groupBy("code").agg(F.sum("n").alias("fetched"))
    kinds = rows.groupBy("elem_id").agg(F.sort_array(F.collect_set("cell")).alias("of")).groupBy("of").agg(F.count("*").alias("n"))
    kinds = stage(kinds.withColumn("kind", F.monotonically_increasing_id()), "kinds")
    met = cells.join(kinds.select("kind", "n", F.explode("of").alias("cell")), "cell").select("code", "kind", "n").distinct()
    distinct = met.groupBy("code").agg(F.sum("n").alias("distinct_rows"))
    return held.join(fetched.join(distinct, "code"), "code").select("qid", "fetched", "distinct_rows")

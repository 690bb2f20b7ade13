"""Shared parts of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from meshspark.llm.memory import give_back, keep_only
from meshspark.plans.runtime import drop_staged, stage

#: Rows that a kernel takes together, whatever the size of the Arrow batch they came in.
CHUNK_ROWS, CHUNK_BYTES = 256, 8_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cuts_of(batch: pa.RecordBatch, text_at: int) -> Iterator[pa.RecordBatch]:
    """The batch in slices of at most CHUNK_ROWS rows and, beyond one row, CHUNK_BYTES bytes of text."""
    start, held = 0, 0
    for i, size in enumerate(pc.fill_null(pc.binary_length(batch.column(text_at)), 0).to_pylist()):
        if i > start and (i - start >= CHUNK_ROWS or held + size > CHUNK_BYTES):
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += size
    if batch.num_rows > start:
        yield batch.slice(start)


def kernel(df: DataFrame, rows: Callable[[list, list], dict], schema: str, ids: str, text: str, keeps: str | None = None) -> DataFrame:
    """mapInArrow over (id, text): rows(ids, texts) returns equally long columns named as in schema.

    A batch is cut into chunks of CHUNK_ROWS rows and CHUNK_BYTES bytes of text (one text at least), so what
    a kernel holds doesn't grow with the batch. keeps: the name under which rows keeps a memory in its process, if it does.
    """
    want = StructType.fromDDL(schema)
    arrow = to_arrow_schema(want)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_only(keeps)
        for batch in batches:
            for part in cuts_of(batch, 1):
                out = rows(part.column(0).to_pylist(), part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)
            give_back()

    return df.select(F.col(ids).alias("k"), F.col(text).cast("string").alias("t")).mapInArrow(run, want)


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Components of an undirected graph given by its edges: one row (id, component), component the least id.

    Alternates two contractions, each a groupBy and an equi-join, until the edges are stars around
    the least ids: every node hangs its larger neighbours on its least one, then its smaller ones.
    Rounds are logarithmic in the diameter for the graphs met here; each round is a written table, and only
    its checksum comes to the driver. Edges with a null end and loops are ignored; no edges, no rows.
    """
    pairs = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v"))
    now = stage(pairs.distinct(), "edges")
    seen = None
    while True:
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == seen or not mark[0]:
            break
        seen = mark
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
        hung = stage(large, "edges")
        low = hung.groupBy("u").agg(F.min("v").alias("m"))
        small = hung.join(low, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("e"))
        after = stage(small.select(F.col("e.v").alias("u"), F.col("e.m").alias("v")).where("u > v").distinct(), "edges")
        drop_staged(now, hung)
        now = after
    roots = now.select(F.col("v").alias("id")).distinct().select("id", F.col("id").alias("component"))
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).union(roots)

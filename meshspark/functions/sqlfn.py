"""Predicates as SQL functions whose bodies are expressions, so Catalyst inlines them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, BooleanType, LongType

from meshspark.functions import geom, snip
from meshspark.functions.curve import hilbert, morton_ranges, morton_sql
from meshspark.functions.snip import bits_sql


class MortonCover:
    """Ranges of Morton cells that cover a box of cells: rows (first, last)."""

    def eval(self, xlo: int, ylo: int, zlo: int, xhi: int, yhi: int, zhi: int, bits: int, most: int) -> Iterator[tuple[int, int]]:
        yield from morton_ranges((xlo, ylo, zlo), (xhi, yhi, zhi), bits, most)


def register_kernels(spark: SparkSession) -> None:
    """mesh_hits_box(x0..z3, xlo..zhi), hilbert3(x, y, z) and snip_encode(deltas) as Arrow functions, morton_cover(...) as a table function."""

    def hits(*cols: pd.Series) -> pd.Series:
        a = np.stack([c.to_numpy(np.int64) for c in cols], axis=1) if len(cols[0]) else np.zeros((0, 18), np.int64)
        return pd.Series(geom.hits_box(a[:, :12].reshape(-1, 4, 3), a[:, 12:15], a[:, 15:]))

    def keys(x: pd.Series, y: pd.Series, z: pd.Series) -> pd.Series:
        return pd.Series(hilbert(x.to_numpy(), y.to_numpy(), z.to_numpy()))

    def blobs(deltas: pd.Series) -> pd.Series:
        return deltas.map(lambda d: snip.encode([int(v) for v in d]))

    spark.udf.register("mesh_hits_box", F.pandas_udf(hits, BooleanType()))
    spark.udf.register("hilbert3", F.pandas_udf(keys, LongType()))
    spark.udf.register("snip_encode", F.pandas_udf(blobs, BinaryType()))
    spark.udtf.register("morton_cover", F.udtf(MortonCover, returnType="first: long, last: long"))


def register(spark: SparkSession) -> None:
    """mesh_contains(x0..z3, px, py, pz), mesh_mbr_hits(x0..z3, xlo..zhi), morton3(x, y, z), snip_bits(delta)."""
    corners = [c for k in geom.CORNERS for c in k]
    long = lambda names: ", ".join(f"{n} BIGINT" for n in names)
    for name, args, kind, body in (
        ("mesh_contains", [*corners, *geom.POINT], "BOOLEAN", geom.contains_sql()),
        ("mesh_mbr_hits", [*corners, *geom.BOX_LOW, *geom.BOX_HIGH], "BOOLEAN", geom.mbr_hits_sql()),
        ("morton3", ["x", "y", "z"], "BIGINT", morton_sql("x", "y", "z")),
        ("snip_bits", ["delta"], "INT", bits_sql("delta")),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({long(args)}) RETURNS {kind} RETURN {body}")

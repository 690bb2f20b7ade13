"""SQL functions, other element shapes, and streams of probes."""

from pyspark.sql import functions as F

from meshspark.functions import sqlfn
from meshspark.operators import extras, search, store
from meshspark.sources import derive
from meshspark.streaming import probes
from tests.conftest import SF


def test_sql_functions(spark):
    sqlfn.register(spark)
    r = spark.sql("SELECT mesh_contains(0,0,0, 9,0,0, 0,9,0, 0,0,9, 1,1,1) AS a, mesh_contains(0,0,0, 9,0,0, 0,9,0, 0,0,9, 9,9,9) AS b, morton3(1,0,1) AS m, snip_bits(5) AS s").first()
    assert (r["a"], r["b"], r["m"], r["s"]) == (True, False, 5, 8)


def test_bricks_become_tetrahedra(spark):
    cells = spark.createDataFrame([(0, list(range(8)))], "cell_id long, n array<long>")
    tets = extras.decompose(cells, "brick")
    assert tets.count() == 6 and store.surface(tets).count() == 12 and store.validate(tets).count() == 0


def test_stream_equals_batch(spark, tmp_path):
    s = store.build(derive.mesh(spark, SF, "m_graded"))
    pts = derive.points(spark, SF, 40).withColumn("ts", F.lit("2024-01-01").cast("timestamp"))
    pts.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(pts.schema).parquet(str(tmp_path / "in"))
    probes.locate_stream(s, stream, lambda df, n: df.write.mode("append").parquet(str(tmp_path / "out")), str(tmp_path / "ck")).awaitTermination(180)
    got = sorted((r["qid"], r["elem_id"]) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert got == sorted(map(tuple, search.point_query(s, pts.drop("ts")).collect()))

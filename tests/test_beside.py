"""Partitioner, engines on many blocks, mesh files as a data source, table functions, and stateful and joined streams."""

from datetime import datetime

import numpy as np
from pyspark.sql import functions as F

from meshspark.functions import geom, sqlfn
from meshspark.operators import cluster, features, multilevel, search, store, zgrid
from meshspark.sources import datasource, derive
from meshspark.sources.sqltext import EXTENT_SIDES
from meshspark.streaming import probes
from tests.conftest import SF


def test_parts_keep_to_their_capacity_and_cut_less_than_runs():
    m = 12
    at = np.arange(m**3).reshape(m, m, m)
    src = np.concatenate([at[:-1].ravel(), at[:, :-1].ravel(), at[:, :, :-1].ravel()])
    dst = np.concatenate([at[1:].ravel(), at[:, 1:].ravel(), at[:, :, 1:].ravel()])
    for w in (np.ones(len(src), int), np.where(at[2].min() > src, 1, 1 + src % 3)):
        part = multilevel.parts(m**3, src, dst, w, 40)
        size = np.bincount(part)
        assert size.max() <= 40 and len(size) <= 1.1 * m**3 / 40
        assert w[part[src] != part[dst]].sum() < 0.8 * w[src // 40 != dst // 40].sum()
    assert multilevel.parts(0, src[:0], dst[:0], src[:0], 40).tolist() == [] and multilevel.parts(3, src[:0], dst[:0], src[:0], 1).tolist() in ([0, 1, 2], [2, 1, 0], [0, 2, 1], [1, 0, 2], [1, 2, 0], [2, 0, 1])


def test_searches_over_small_blocks_equal_brute_force(spark):
    mesh = derive.mesh(spark, SF, "m_graded")
    whole, cut = store.build(mesh), store.build(mesh, block=150)
    pts, boxes = derive.points(spark, SF, 300), derive.boxes(spark, SF, EXTENT_SIDES[10], 30)
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert len(cut.directory) > 1
    assert rows(search.point_query(cut, pts, ties="all")) == rows(search.brute_points(cut.blocks, pts))
    assert rows(search.curve_hits(cut, pts, "point")) == rows(search.curve_hits(whole, pts, "point"))
    assert rows(search.range_query(cut, boxes, seeker="flood")) == rows(search.brute_boxes(cut.blocks, boxes))


def test_weighted_layout_reads_fewer_pages_of_slabs(spark):
    s = store.build(derive.mesh(spark, "/root/testdata/sf0.01", "m_small"))
    feats = search.range_query(s, derive.slabs(spark)).join(s.blocks.select("elem_id", "pos"), "elem_id").select(F.col("qid").alias("fid"), "pos").persist()
    edges = cluster.dual(s).persist()
    total = lambda layout: cluster.feature_pages(feats, layout).agg(F.sum("pages")).first()[0]
    assert total(cluster.partition(s, cluster.weight(edges, feats), 80)) < 0.8 * total(cluster.curve_layout(s, 80))


def test_numpy_predicates_equal_sql(spark):
    rnd = np.random.default_rng(2)
    t = rnd.integers(0, 60, (400, 4, 3))
    low = rnd.integers(0, 50, (400, 3))
    high = low + rnd.integers(0, 30, (400, 3))
    cols = [f"{c}{k}" for k in range(4) for c in "xyz"] + [*geom.BOX_LOW, *geom.BOX_HIGH]
    rows = np.concatenate([t.reshape(400, 12), low, high], axis=1).tolist()
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i long, " + ", ".join(f"{c} long" for c in cols))
    want = [r[0] for r in df.orderBy("i").selectExpr(geom.hits_box_sql()).collect()]
    assert geom.hits_box(t, low, high).tolist() == want and any(want) and not all(want)
    dets = [[r[s] for s in range(4)] for r in df.orderBy("i").selectExpr(*[geom.orient_sql(*[geom.BOX_LOW if j == s else geom.CORNERS[j] for j in range(4)]) for s in range(4)]).collect()]
    assert geom.bary(t, low).tolist() == dets


def test_ranges_are_cut_into_cubes():
    for first, last in ((0, 511), (3, 70), (8, 8), (1, 1000)):
        cubes = zgrid.aligned(first, last)
        assert [c for level, p in cubes for c in range(p << 3 * level, p + 1 << 3 * level)] == list(range(first, last + 1))


def test_refined_mesh_is_whole(spark):
    mesh = derive.mesh(spark, SF, "m_graded")
    fine = features.refine(mesh, derive.points(spark, SF, 1500), 3, store.build(mesh))
    volume = lambda m: m.corners.agg(F.sum(F.expr(geom.orient_sql(*geom.CORNERS)))).first()[0]
    assert volume(fine) == volume(mesh) and fine.corners.count() > mesh.corners.count()
    assert fine.corners.where(f"{geom.orient_sql(*geom.CORNERS)} <= 0").count() == 0 and store.validate(fine.elements).count() == 0
    assert store.surface(fine.elements).count() == store.surface(mesh.elements).count()


def test_data_source_reads_lines_in_parts(spark, tmp_path):
    (tmp_path / "m.ele").write_text("3\n# elements\n" + "".join(f"{i} {i} {i + 1} {i + 2} {i + 3}\n" for i in range(1, 500)))
    datasource.register(spark)
    got = spark.read.format("mesh_elements").option("path", str(tmp_path)).option("base", "1").option("part_bytes", "100").load()
    assert got.rdd.getNumPartitions() > 5
    assert sorted(map(tuple, got.collect())) == [(i, i - 1, i, i + 1, i + 2) for i in range(1, 500)]


def test_kernels_and_table_functions_in_sql(spark):
    sqlfn.register_kernels(spark)
    assert spark.sql("SELECT hilbert3(1L, 2L, 3L) AS k, snip_encode(array(5L)) AS b").first()["b"] is not None
    got = spark.sql("SELECT * FROM morton_cover(0, 0, 0, 1, 1, 1, 3, 8)").collect()
    assert [tuple(r) for r in got] == [(0, 7)]


def test_probes_leave_elements_and_meet_values(spark, tmp_path):
    at = lambda m: datetime(2024, 1, 1, m // 60, m % 60)
    batches = [[(1, at(0), 10), (1, at(5), 10), (2, at(1), 20)], [(1, at(9), 11), (2, at(300), 21)], [(1, at(600), 12), (2, at(601), 21)]]
    src = tmp_path / "located"
    for rows in batches:
        spark.createDataFrame(rows, "probe long, ts timestamp, elem_id long").coalesce(1).write.mode("append").parquet(str(src))
    stream = spark.readStream.schema("probe long, ts timestamp, elem_id long").option("maxFilesPerTrigger", 1).parquet(str(src))
    query = probes.visits(stream).writeStream.format("memory").queryName("visits").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = {(r["probe"], r["elem_id"]): r["seen"] for r in spark.table("visits").collect()}
    assert got[1, 10] == 2 and got[1, 11] == 1 and got[2, 20] == 1
    values = [(10, at(2), 1.5), (10, at(100), 9.0), (21, at(295), 2.5)]
    spark.createDataFrame(values, "elem_id long, at timestamp, value double").coalesce(1).write.parquet(str(tmp_path / "values"))
    left = spark.readStream.schema("probe long, ts timestamp, elem_id long").parquet(str(src)).withColumnRenamed("probe", "qid")
    right = spark.readStream.schema("elem_id long, at timestamp, value double").parquet(str(tmp_path / "values"))
    query = probes.with_values(left, right).writeStream.format("memory").queryName("met").option("checkpointLocation", str(tmp_path / "d")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted((r["qid"], r["elem_id"], r["value"]) for r in spark.table("met").collect()) == [(1, 10, 1.5), (2, 21, 2.5)]

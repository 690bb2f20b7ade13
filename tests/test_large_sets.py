"""Large query sets: what meets how is exact, and costs no step of its own for each query or pair."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from meshspark.functions.curve import morton_sql
from meshspark.operators import metrics, rtree, search, seeks, store, zgrid
from meshspark.sources import derive
from tests.conftest import SF


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def notch(spark):
    return store.build(derive.mesh(spark, SF, "m_notch"))


def test_blocked_walks_to_points_are_joined_not_tried_one_by_one(spark, notch, monkeypatch):
    pts = derive.all_points(spark, SF)
    state = search.seek(notch, search._as_boxes(pts), "xlo", "ylo", "zlo").select("qid", F.lit(-1).cast("long").alias("pos"), F.lit(search.WALK).alias("phase"), "key", *search.LOWS, *search.HIGHS).toPandas()
    monkeypatch.setattr(search, "walk", lambda *a: pytest.fail("a walk of its own"))
    got = search._kernel({}, "point", "walk", True, False, False, True)((0, 0), notch.blocks.toPandas(), state)
    blocked = got[got["kind"] == search.LOST]["qid"]
    assert len(blocked) > 100 and not set(blocked) & set(got[got["kind"] == search.HIT]["qid"])
    assert rows(search.point_query(notch, pts, ties="all")) == rows(search.brute_points(notch.blocks, pts))


def test_pairs_of_boxes_meet_by_cells(spark, notch, monkeypatch):
    boxes = derive.boxes(spark, SF, 3276, 400)
    assert boxes.count() > search.LOOP_ROWS
    cells = search.brute_boxes(notch.blocks, boxes)
    assert "NestedLoop" not in cells._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(search, "LOOP_ROWS", 1_000)
    loop = search.brute_boxes(notch.blocks, boxes)
    assert "NestedLoop" in loop._jdf.queryExecution().executedPlan().toString()
    assert rows(cells) == rows(loop) and np.unique([r[0] for r in rows(cells)]).size > 50


def test_made_elements_are_never_broadcast(spark, monkeypatch):
    few = derive.mesh(spark, SF, "m_uniform").corners
    monkeypatch.setattr(derive, "_held", {})
    monkeypatch.setattr(derive, "BROADCAST_NODES", 10)
    many = derive.mesh(spark, SF, "m_uniform").corners
    plan = many._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and plan.count("SortMergeJoin") == 4
    assert rows(few) == rows(many) and "BuildLeft" not in few._jdf.queryExecution().executedPlan().toString()


def test_rows_fetched_are_counted_by_kinds_of_boxes_and_elements(spark, notch):
    index, boxes = zgrid.build(notch.blocks, 3), derive.boxes(spark, SF, 20_000, 200)
    cells = boxes
    for c in "xyz":
        cells = cells.select("*", F.explode(F.sequence(F.expr(f"{c}lo div 8192"), F.expr(f"least(7, {c}hi div 8192)"))).alias(f"g{c}"))
    met = cells.select("qid", F.expr(morton_sql("gx", "gy", "gz")).alias("cell")).join(index, "cell")
    want = met.groupBy("qid").agg(F.count("*").alias("fetched"), F.countDistinct("elem_id").alias("distinct_rows"))
    got = zgrid.fetches(index, boxes.union(boxes.select((F.col("qid") + 10_000).alias("qid"), *boxes.columns[1:])), 3)
    assert got.columns == want.columns and got.dtypes == want.dtypes
    assert rows(got.where("qid < 10000")) == rows(want) and got.count() == 2 * want.count() and got.where("fetched > distinct_rows").count() > 0


@pytest.mark.parametrize("side", [0, 3276, 30418])
def test_nodes_and_entries_are_met_by_cells(spark, notch, side):
    tree, boxes = rtree.pack_hilbert(notch, 8), derive.boxes(spark, SF, side, 200)
    assert tree.height > 2 and tree.levels[0].count() > rtree.FANOUT
    meet = " AND ".join(f"a.{c}lo <= b.{c}hi AND a.{c}hi >= b.{c}lo" for c in "xyz")
    want = [(r["qid"], k, r["rnode"]) for k, nodes in enumerate(tree.levels) for r in nodes.alias("a").join(F.broadcast(boxes.alias("b")), F.expr(meet)).select("qid", "rnode").collect()]
    got = rtree.visits(tree, boxes)
    assert rows(got) == sorted(want)
    assert "gx" in got._jdf.queryExecution().optimizedPlan().toString()
    entries = tree.entries.alias("a").join(F.broadcast(boxes.alias("b")), F.expr(meet)).select("qid", "elem_id", "pos", "rnode")
    assert rows(rtree.candidates(tree, boxes)) == rows(entries)


def test_seeks_read_the_same_whatever_the_blocks(spark, monkeypatch):
    mesh, points = derive.mesh(spark, SF, "m_graded"), derive.points(spark, SF, 150)
    whole = store.build(mesh)
    assert len(whole.directory) == 1
    missed = search.curve_hits(whole, points, "point").where("NOT hit").select("qid")
    monkeypatch.setattr(seeks, "CHUNK", 32)
    small = store.build(mesh, block=200)
    for s in ("walk", "flood"):
        read = search.traced(whole, points, "point", s).where(F.col("kind") == search.READ).join(missed, "qid").select("qid", "pos").distinct()
        each = [r["count"] for r in read.groupBy("qid").count().collect()]
        cost = metrics.seek_cost(small, points, "point", s).first()
        assert (cost["misses"], cost["mean_examined"], cost["max_examined"]) == (len(each), round(sum(each) / len(each), 6), max(each))


def test_seeks_of_no_queries_cost_nothing(spark, notch):
    cost = metrics.seek_cost(notch, derive.points(spark, SF, -1), "point", "flood").first()
    assert (cost["misses"], cost["max_examined"]) == (0, None)

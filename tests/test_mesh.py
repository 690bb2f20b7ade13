"""Exactness of the mesh methods against brute force, and the behaviour that the measures should show."""

import numpy as np
import pytest

from meshspark.functions import curve, geom, snip
from meshspark.operators import cluster, metrics, pages, rtree, search, store, zgrid
from meshspark.sources import derive, files
from tests.conftest import SF


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def graded(spark):
    return store.build(derive.mesh(spark, SF, "m_graded"), block=200)  # several blocks


@pytest.fixture(scope="module")
def small(spark):
    return store.build(derive.mesh(spark, SF, "m_small"))


def test_hilbert_is_a_path_through_all_cells():
    g = np.array(np.meshgrid(*[range(8)] * 3, indexing="ij")).reshape(3, -1)
    k = curve.hilbert(*g, bits=3)
    assert sorted(k.tolist()) == list(range(512))
    assert (np.abs(np.diff(g[:, np.argsort(k)])).sum(axis=0) == 1).all()
    wide = curve.hilbert_wide(*[(c.astype(int)).tolist() for c in g], bits=3)
    assert [int.from_bytes(w, "big") for w in wide] == k.tolist()


def test_ieee_bits_keep_the_order():
    x = np.array([-np.inf, -2.5, -1e-300, 0.0, 1e-300, 3.0, np.inf])
    assert (np.diff(curve.ieee_bits(x).astype(object)) > 0).all()


def test_snip_round_trip_and_length():
    for d in ([0], [1, -1], [5, -7, 0], [2**k for k in range(4)], [-(2**40), 2**40 - 1, 0, 1]):
        blob = snip.encode(d)
        assert snip.decode(blob) == d
        assert len(blob) == -(-(2 + sum(2 if x == 0 else 2 + 2 * abs(x).bit_length() for x in d)) // 8)
    assert snip.encode([]) == b"" and snip.decode(b"") == []


def test_morton_ranges_cover_exactly_or_more():
    low, high = (1, 2, 3), (5, 4, 6)
    key = lambda x, y, z: sum(((x >> b & 1) << 3 * b + 2) + ((y >> b & 1) << 3 * b + 1) + ((z >> b & 1) << 3 * b) for b in range(3))
    want = {key(x, y, z) for x in range(1, 6) for y in range(2, 5) for z in range(3, 7)}
    exact = curve.morton_ranges(low, high, 3, 1000)
    assert {k for a, b in exact for k in range(a, b + 1)} == want
    few = curve.morton_ranges(low, high, 3, 4)
    assert len(few) <= 4 and want <= {k for a, b in few for k in range(a, b + 1)}


def test_adjacency_is_symmetric_and_both_ways_agree(spark):
    e = derive.mesh(spark, SF, "m_graded").elements
    a, b = rows(store.adjacency(e).na.fill(-1)), rows(store.adjacency_by_join(e).na.fill(-1))
    assert a == b
    pairs = {(r[0], n) for r in a for n in r[1:] if n >= 0}
    assert all((y, x) in pairs for x, y in pairs)
    assert store.validate(e).count() == 0


def test_points_equal_brute_force_over_blocks(spark, graded):
    pts = derive.points(spark, SF, 60)
    assert rows(search.point_query(graded, pts, ties="all")) == rows(search.brute_points(graded.blocks, pts))


def test_points_on_nodes_and_outside(spark, small):
    nodes = small.nodes.selectExpr("node_id AS qid", "x AS px", "y AS py", "z AS pz").where("qid % 17 = 0")
    assert rows(search.point_query(small, nodes, ties="all")) == rows(search.brute_points(small.blocks, nodes))
    far = spark.createDataFrame([(1, 70000, 5, 5)], "qid long, px long, py long, pz long")
    assert search.point_query(small, far).count() == 0


@pytest.mark.parametrize("side", [0, 655, 24143])
def test_boxes_equal_brute_force_over_blocks(spark, graded, side):
    boxes = derive.boxes(spark, SF, side, 40)
    want = rows(search.brute_boxes(graded.blocks, boxes))
    assert rows(search.range_query(graded, boxes)) == want
    assert rows(search.range_query(graded, boxes, gate=False)) == want


def test_notch_needs_seeds_on_the_surface(spark):
    s = store.build(derive.mesh(spark, SF, "m_notch"))
    boxes = derive.boxes(spark, SF, 24143, 30)
    want = rows(search.brute_boxes(s.blocks, boxes))
    assert rows(search.range_query(s, boxes, surface_jump=True)) == want
    assert set(rows(search.range_query(s, boxes))) <= set(want)


def test_walk_reads_less_than_flood(spark, small):
    pts = derive.points(spark, SF, 100)
    walk, flood = (metrics.seek_cost(small, pts, "point", s).first() for s in ("walk", "flood"))
    assert walk["mean_examined"] < flood["mean_examined"]


def test_page_differences_beat_ids_and_pointers(spark, small):
    bits = {r["code"]: r["bits"] for r in pages.compression(small, "m").collect()}
    assert bits["page"] < bits["id"] < bits["plain"]


@pytest.mark.parametrize("kind", ["hilbert", "str", "quadratic", "rstar"])
def test_trees_hold_every_element_once_and_search_exactly(spark, small, kind):
    tree = {"hilbert": rtree.pack_hilbert, "str": rtree.pack_str}.get(kind, lambda s: rtree.insert_tree(s, kind == "rstar"))(small)
    assert tree.entries.count() == tree.entries.select("elem_id").distinct().count() == small.count
    assert tree.levels[0].agg({"n": "max"}).first()[0] <= 120
    boxes = derive.boxes(spark, SF, 3276, 30)
    assert rows(rtree.search(tree, small, boxes)) == rows(search.brute_boxes(small.blocks, boxes))


def test_grid_replication_and_search(spark, small):
    reports = [zgrid.replication(small.blocks, b).first() for b in (2, 3)]
    assert reports[0]["rows"] < reports[1]["rows"] and reports[0]["per_cell"] > reports[1]["per_cell"]
    boxes = derive.boxes(spark, SF, 6553, 30)
    assert rows(zgrid.search(zgrid.build(small.blocks, 3), boxes, 3)) == rows(search.brute_boxes(small.blocks, boxes))


def test_layouts_are_whole_and_weights_add_up(spark, small):
    edges = cluster.dual(small)
    feats = search.range_query(small, derive.slabs(spark)).join(small.blocks.select("elem_id", "pos"), "elem_id").selectExpr("qid AS fid", "pos")
    heavy = cluster.weight(edges, feats)
    n, added = edges.count(), heavy.selectExpr("sum(w - 1) AS s").first()["s"]
    assert abs(added - n) < 0.5 * n
    layout = cluster.partition(small, heavy, 80).toPandas()
    assert sorted(layout["pos"]) == list(range(small.count)) and layout["page"].value_counts().max() <= 80
    plain = cluster.feature_pages(feats, cluster.curve_layout(small, 80)).agg({"pages": "sum"}).first()[0]
    tuned = cluster.feature_pages(feats, cluster.partition(small, heavy, 80)).agg({"pages": "sum"}).first()[0]
    assert tuned <= plain


def test_mesh_files(spark, tmp_path):
    (tmp_path / "n").write_text("# nodes\n4 3\n1 0 0 0\n2 10 0 0\n3 0 10 0\n4 0 0 10\n")
    (tmp_path / "e").write_text("1 4\n1 2 1 3 4\n")
    m = files.read_mesh(spark, str(tmp_path / "n"), str(tmp_path / "e"))
    assert m.corners.selectExpr(geom.orient_sql(*geom.CORNERS)).first()[0] == 1000


def test_plans(spark, graded):
    pts = derive.points(spark, SF, 20)
    plan = search.seek(graded, search._as_boxes(pts), "xlo", "ylo", "zlo")._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "SinglePartition" not in plan

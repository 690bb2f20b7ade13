"""More registered queries: variants and measures beside those in `queries`, reports over whole workloads, and their SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F

from meshspark.functions import geom, snip
from meshspark.functions.curve import BITS, hilbert_wide, morton_sql
from meshspark.operators import cluster, engines, features, metrics, pages, rtree, search, store, zgrid
from meshspark.plans import oracle as o
from meshspark.plans.queries import _ADJ, _EVENTS, _LABELLED, _LEAF, DENSE, Q, _boundaries, _event_points, _features, _versus, query, stored
from meshspark.plans.runtime import stage
from meshspark.sources import derive
from meshspark.sources.sqltext import EXTENT_SIDES, SIDE, VOLUME_SIDES, all_points_sql, micros, slabs_sql

# engines: all give what the blocks give


@query("engine_levels", o.ranged("m_small", EXTENT_SIDES[5]))
def engine_levels(spark, sf_dir):
    return engines.flood_levels(stored(spark, sf_dir, "m_small"), derive.boxes(spark, sf_dir, EXTENT_SIDES[5]))


@query("engine_recursive", o.located("m_graded"))
def engine_recursive(spark, sf_dir):
    return engines.point_recursive(spark, stored(spark, sf_dir, "m_graded"), derive.points(spark, sf_dir))


@query("engine_scan", o.located("m_graded"))
def engine_scan(spark, sf_dir):
    return engines.point_scan(stored(spark, sf_dir, "m_graded"), derive.points(spark, sf_dir)).groupBy("qid").agg(F.min("elem_id").alias("elem_id"))


# small blocks: walks, floods and seeks cross many borders


def _cut(spark, sf_dir, mesh, block=512):
    return store.build(derive.mesh(spark, sf_dir, mesh), block=block)


@query("range_blocks", o.ranged("m_small", EXTENT_SIDES[10]))
def range_blocks(spark, sf_dir):
    return search.range_query(_cut(spark, sf_dir, "m_small"), derive.boxes(spark, sf_dir, EXTENT_SIDES[10]))


@query("point_blocks", o.located("m_uniform", how="all"))
def point_blocks(spark, sf_dir):
    return search.point_query(_cut(spark, sf_dir, "m_uniform", 1024), derive.points(spark, sf_dir), ties="all")


@query("range_within_volume_10", o.ranged("m_graded", VOLUME_SIDES[10], 40, extra=geom.within_box_sql()))
def range_within_volume(spark, sf_dir):
    return search.range_query(stored(spark, sf_dir, "m_graded"), derive.boxes(spark, sf_dir, VOLUME_SIDES[10], 40), mode="within")


@query("range_hole_plain", o.ranged("m_hole", VOLUME_SIDES[1], 40))
def range_hole_plain(spark, sf_dir):
    """A flood alone goes around a hole that is larger than its box."""
    return search.range_query(stored(spark, sf_dir, "m_hole"), derive.boxes(spark, sf_dir, VOLUME_SIDES[1], 40))


_DOUBLED = ("faces2", "SELECT f0, f1, f2 FROM faces UNION ALL SELECT f0, f1, f2 FROM faces WHERE elem_id % 10 = 3")


@query("mesh_validate_doubled", o.sql("m_uniform", "SELECT f0, f1, f2, count(*) AS owners FROM faces2 GROUP BY 1, 2, 3 HAVING count(*) > 2", o.FACES, _DOUBLED))
def mesh_validate_doubled(spark, sf_dir):
    """A mesh that is broken on purpose: one element in ten is there twice."""
    e = derive.mesh(spark, sf_dir, "m_uniform").elements
    return store.validate(e.unionByName(e.where("elem_id % 10 = 3").withColumn("elem_id", F.col("elem_id") + (1 << 40))))


@query("join_boxes_left", o.sql("m_notch", f"SELECT b.qid, t.elem_id FROM boxes b LEFT JOIN (SELECT qid, elem_id FROM (SELECT * FROM corners, boxes WHERE {geom.mbr_hits_sql()}) p WHERE {geom.hits_box_sql()}) t ON t.qid = b.qid", ("boxes", o.boxes_sql(o.D, EXTENT_SIDES[1], 100))))
def join_boxes_left(spark, sf_dir):
    return features.join_boxes(stored(spark, sf_dir, "m_notch"), derive.boxes(spark, sf_dir, EXTENT_SIDES[1]), "left").select("qid", "elem_id")


# curves and stored adjacency


@query("curve_order_wide", o.sql("m_graded", "SELECT elem_id, pos FROM placed", *o.ORDER))
def curve_order_wide(spark, sf_dir):
    """The order by keys at full resolution, which are binary, is that by the 54-bit keys."""

    def wide(x: pd.Series, y: pd.Series, z: pd.Series) -> pd.Series:
        return pd.Series(hilbert_wide(*([int(v) << 64 - BITS for v in c] for c in (x, y, z)), 64))

    keyed = derive.mesh(spark, sf_dir, "m_graded").corners.select("elem_id", F.pandas_udf(wide, "binary")(*store.center4()).alias("key"))
    return store.relabel(keyed, "key", "elem_id").select("elem_id", "pos")


_FAR = "SELECT '{k}' AS ordering, count(*) AS links, round(avg(abs({a} - {b})), 6) AS mean, max(abs({a} - {b})) AS most FROM placed p JOIN nbrs n ON n.elem_id = p.elem_id JOIN placed q ON q.elem_id = n.nbr"


@query("w_locality", o.sql("m_graded", " UNION ALL ".join(_FAR.format(k=k, a=a, b=b) for k, a, b in (("curve", "p.pos", "q.pos"), ("given", "p.elem_id", "q.elem_id"))), *o.ORDER, o.FACES, o.NBRS))
def w_locality(spark, sf_dir):
    s = stored(spark, sf_dir, "m_graded")
    return features.locality(s).select(F.lit("curve").alias("ordering"), "*").unionByName(features.locality(s, "elem_id").select(F.lit("given").alias("ordering"), "*"))


@query("adjacency_from_blob", _ADJ)
def adjacency_from_blob(spark, sf_dir):
    """Neighbours read back from the stored blobs of coded differences, by element id."""
    s = stored(spark, sf_dir, "m_graded")
    back = pages.decode_blobs(pages.encode_blobs(s.blocks))
    names = s.blocks.select(F.col("pos").alias("other"), F.col("elem_id").alias("nbr"))
    long = back.select("pos", F.posexplode(F.array("a0", "a1", "a2", "a3")).alias("slot", "other")).join(names, "other", "left")
    wide = long.groupBy("pos").agg(*[F.coalesce(F.max(F.when(F.col("slot") == k, F.col("nbr"))), F.lit(-1)).alias(f"a{k}") for k in range(4)])
    return wide.join(s.blocks.select("pos", "elem_id"), "pos").drop("pos")


def _coded(m: str) -> str:
    d, e = "(q.pos - p.pos)", "(q.pos // 80 - p.pos // 80)"
    zig = f"(CASE WHEN {d} >= 0 THEN 2*{d} ELSE -2*{d} - 1 END)"
    each = {"id": f"{snip.bits_sql(d)}", "page": f"{snip.bits_sql(e)}", "varint": f"8*greatest(1, CAST(ceil(length(bin({zig})) / 7) AS BIGINT))", "gamma": f"2*length(bin({zig} + 1)) - 1"}
    sums = ", ".join(f"CASE WHEN count(q.pos) = 0 THEN 0 ELSE 2 + sum(CASE WHEN q.pos IS NULL THEN 0 ELSE {v} END) END AS b{k}" for k, v in enumerate(each.values()))
    per = f"(SELECT p.pos, {sums} FROM placed p JOIN nbrs n ON n.elem_id = p.elem_id LEFT JOIN placed q ON q.elem_id = n.nbr GROUP BY p.pos)"
    rows = " UNION ALL ".join(f"SELECT '{m}' AS mesh, '{c}' AS code, count(*) AS elements, round(avg(b{k}), 6) AS bits FROM per" for k, c in enumerate(each))
    return o.sql(m, rows, *o.ORDER, o.FACES, o.NBRS, ("per", per[1:-1]))


@query("w_codes", o.union([_coded(m) for m in ("m_graded", "m_small")]))
def w_codes(spark, sf_dir):
    """Mean bits of a record's neighbours by code."""
    out = None
    for m in ("m_graded", "m_small"):
        for code in ("id", "page", "varint", "gamma"):
            one = pages.element_bits(stored(spark, sf_dir, m).blocks, code).agg(F.count("*").alias("elements"), F.round(F.avg("bits"), 6).alias("bits")).select(F.lit(m).alias("mesh"), F.lit(code).alias("code"), "elements", "bits")
            out = one if out is None else out.unionByName(one)
    return out


# hits of the curve alone, on whole query sets


def _hit_sql(m: str) -> str:
    low = lambda c, s: f"p{c}*{SIDE - s} // 65536"
    parts, ctes = [], [*o.ORDER, ("pts", all_points_sql("duckdb"))]
    for size, side in {"point": None, **{f"box{p}": v for p, v in VOLUME_SIDES.items()}}.items():
        name = f"q_{size}"
        cols = ", ".join(f"p{c} AS {c}lo, p{c} AS {c}hi, p{c} AS m{c}" if side is None else f"{low(c, side)} AS {c}lo, {low(c, side)}+{side} AS {c}hi, (2*({low(c, side)})+{side}) // 2 AS m{c}" for c in "xyz")
        ctes.append((name, f"SELECT qid, px, py, pz, {cols} FROM pts"))
        ctes += o.hilbert_ctes(name, "qid, px, py, pz, xlo, xhi, ylo, yhi, zlo, zhi", "mx*4", "my*4", "mz*4", f"k_{size}")
        both = f"SELECT q.qid, q.px, q.py, q.pz, q.xlo, q.xhi, q.ylo, q.yhi, q.zlo, q.zhi, q.key AS qkey, {{p}}.* FROM k_{size} q ASOF {{j}} placed {{p}} ON q.key {{c}} {{p}}.key"
        ctes.append((f"n_{size}", f"SELECT *, row_number() OVER (PARTITION BY qid ORDER BY abs(key - qkey), key) AS k FROM ({both.format(p='a', j='JOIN', c='>=')} UNION ALL {both.format(p='b', j='JOIN', c='<=')}) u"))
        test = geom.contains_sql() if side is None else geom.hits_box_sql()
        parts.append(f"SELECT '{m}' AS mesh, '{size}' AS size, count(*) AS queries, round(100.0 * avg(CASE WHEN {test} THEN 1 ELSE 0 END), 4) AS hit_percent FROM n_{size} WHERE k = 1")
    return o.sql(m, " UNION ALL ".join(parts), *ctes)


@query("w_hit_rate_small", _hit_sql("m_small"))
def w_hit_rate_small(spark, sf_dir):
    return Q["w_hit_rate"](spark, sf_dir, ("m_small",))


# layouts, features, surfaces


@query("slab_pages_hilbert", o.sql("m_small", f"SELECT qid AS fid, count(*) AS elements, count(DISTINCT pos // 80) AS pages FROM (SELECT * FROM placed, slabs WHERE {geom.mbr_hits_sql()}) p WHERE {geom.hits_box_sql()} GROUP BY 1", *o.ORDER, ("slabs", slabs_sql("duckdb"))))
def slab_pages_hilbert(spark, sf_dir):
    s, feats = _features(spark, sf_dir, "slabs")
    return cluster.feature_pages(feats, cluster.curve_layout(s, 80))


@query("feature_rows", o.sql("m_small", f"SELECT f.fid, c.* FROM ({_LABELLED}) f JOIN corners c ON c.elem_id = f.elem_id"))
def feature_rows(spark, sf_dir):
    s = stored(spark, sf_dir, "m_small")
    return features.feature_query(s, _boundaries(s.blocks, s.nodes).select("fid", "pos"))


@query("w_shares")
def w_shares(spark, sf_dir):
    """Pages of the slabs by how much weight their inner edges get together, as a share of that of all edges."""
    s, feats = _features(spark, sf_dir, "slabs")
    feats, edges, out = stage(feats, "features"), stage(cluster.dual(s), "dual"), None
    for share in (0.0, 0.01, 0.1, 1.0, 10.0):
        one = cluster.feature_pages(feats, cluster.partition(s, cluster.weight(edges, feats, share), 80)).select(F.lit(share).alias("share"), F.col("fid").cast("long").alias("fid"), "elements", "pages")
        out = one if out is None else out.unionByName(one)
    return out


@query("w_cuts")
def w_cuts(spark, sf_dir):
    """Weight of the edges that a layout cuts and keeps, and its pages, by layout and by how first-level parts are made."""
    s = store.build(derive.mesh(spark, sf_dir, "m_ground"), block=4096)
    edges, out = stage(cluster.dual(s), "dual"), None
    for name, layout in {"curve": cluster.curve_layout(s, 80), "graph": cluster.partition(s, edges, 80), "graph in graph": cluster.partition(s, edges, 80, "graph")}.items():
        layout = stage(layout, "layout")
        one = cluster.cut(edges, layout).join(layout.agg(F.countDistinct("page").alias("pages"))).select(F.lit(name).alias("layout"), "cut", "inside", "pages")
        out = one if out is None else out.unionByName(one)
    return out


_OUTER = "SELECT elem_id, slot, elem_id*4 + slot AS code, f0, f1, f2 FROM faces JOIN (SELECT f0, f1, f2 FROM faces GROUP BY 1, 2, 3 HAVING count(*) = 1) u USING (f0, f1, f2)"


@query("surface_catalogue", o.sql("m_hole", f"SELECT elem_id, CAST(slot AS BIGINT) AS slot, CASE WHEN inner_ THEN (SELECT min(code) FROM marked WHERE inner_) ELSE (SELECT min(code) FROM marked WHERE NOT inner_) END AS comp FROM marked", o.FACES, ("outer_f", _OUTER), ("marked", f"SELECT t.*, NOT (" + " OR ".join(f"(a.{c} = {v} AND b.{c} = {v} AND d.{c} = {v})" for c in "xyz" for v in (0, SIDE)) + ") AS inner_ FROM outer_f t JOIN nodes a ON a.node_id = t.f0 JOIN nodes b ON b.node_id = t.f1 JOIN nodes d ON d.node_id = t.f2")))
def surface_catalogue(spark, sf_dir):
    """A mesh with a hole has two surfaces: the outer one and that of the hole."""
    return features.surface_catalogue(derive.mesh(spark, sf_dir, "m_hole").elements).select("elem_id", F.col("slot").cast("long").alias("slot"), "comp")


_FARTHER = "(x0+x1+x2+x3-4*px)*(x0+x1+x2+x3-4*px) + (y0+y1+y2+y3-4*py)*(y0+y1+y2+y3-4*py) + (z0+z1+z2+z3-4*pz)*(z0+z1+z2+z3-4*pz)"


@query("nearest_elements", o.sql("m_notch", f"SELECT qid, elem_id, CAST(k AS BIGINT) AS rank FROM (SELECT qid, elem_id, row_number() OVER (PARTITION BY qid ORDER BY {_FARTHER}, elem_id) AS k FROM corners, pts) t WHERE k <= 3", ("pts", o.points_sql(o.D, 100))))
def nearest_elements(spark, sf_dir):
    return features.nearest(stored(spark, sf_dir, "m_notch"), derive.points(spark, sf_dir), 3).select("qid", "elem_id", F.col("rank").cast("long").alias("rank"))


@query("w_shifted_curves")
def w_shifted_curves(spark, sf_dir):
    """How often the seek alone hits, with one to three shifted curves."""
    s, pts, out = stored(spark, sf_dir, "m_graded"), derive.all_points(spark, sf_dir), None
    truth = stage(search.point_query(s, pts, ties="all"), "truth").withColumn("hit", F.lit(1))
    for n in (1, 2, 3):
        one = features.shifted_seek(s, pts, n).join(truth, ["qid", "elem_id"], "left").agg(F.count("*").alias("queries"), F.round(100 * F.avg(F.coalesce("hit", F.lit(0))), 4).alias("hit_percent")).select(F.lit(n).alias("curves"), "queries", "hit_percent")
        out = one if out is None else out.unionByName(one)
    return out


# simulation values


_SIM = f"SELECT n0 AS node_id, CAST(floor(epoch(ts) / 86400) AS BIGINT) AS step, CAST(sum(v) AS BIGINT) AS value FROM (SELECT qid, ts, pz AS v, min(elem_id) AS elem_id FROM corners, ev WHERE {geom.contains_sql()} GROUP BY qid, ts, pz) t JOIN elements USING (elem_id) GROUP BY 1, 2"
_EV = ("ev", _EVENTS.format(d="//", m=micros("duckdb", "ts")))


def _sim(spark, sf_dir):
    """(node_id, step, value): every event goes to the first node of its element, values of a node and a day are summed."""
    s, ev = stored(spark, sf_dir, "m_graded"), _event_points(spark, sf_dir)
    at = search.point_query(s, ev).join(ev.select("qid", "ts", F.col("pz").alias("v")), "qid").join(s.blocks.select("elem_id", "n0"), "elem_id")
    return at.groupBy(F.col("n0").alias("node_id"), F.expr("unix_micros(CAST(ts AS TIMESTAMP)) div 86400000000").alias("step")).agg(F.sum("v").cast("long").alias("value"))


@query("sim_from_events", o.sql("m_graded", _SIM, _EV))
def sim_from_events(spark, sf_dir):
    return _sim(spark, sf_dir)


@query("interpolate_boxes", o.sql("m_small", f"SELECT qid, CAST(0 AS BIGINT) AS step, count(*) AS nodes, CAST(sum(x + 2*y - z) AS BIGINT) AS total FROM (SELECT DISTINCT qid, unnest([n0, n1, n2, n3]) AS node_id FROM (SELECT * FROM corners, boxes WHERE {geom.mbr_hits_sql()}) p WHERE {geom.hits_box_sql()}) t JOIN nodes USING (node_id) GROUP BY 1", ("boxes", o.boxes_sql(o.D, EXTENT_SIDES[5], 100))))
def interpolate_boxes(spark, sf_dir):
    s = stored(spark, sf_dir, "m_small")
    sim = s.nodes.select("node_id", F.lit(0).cast("long").alias("step"), F.expr("CAST(x + 2*y - z AS BIGINT)").alias("value"))
    return features.values_in(s, search.range_query(s, derive.boxes(spark, sf_dir, EXTENT_SIDES[5])), sim)


@query("w_surface_steps", o.sql("m_graded", f"SELECT step, count(*) AS nodes, CAST(sum(value) AS BIGINT) AS total FROM sim JOIN ground USING (node_id) GROUP BY 1", o.FACES, ("outer_f", _OUTER), ("bottom", "SELECT f0, f1, f2 FROM outer_f JOIN nodes a ON a.node_id = f0 JOIN nodes b ON b.node_id = f1 JOIN nodes c ON c.node_id = f2 WHERE a.z = 0 AND b.z = 0 AND c.z = 0"), ("ground", "SELECT DISTINCT unnest([f0, f1, f2]) AS node_id FROM bottom"), _EV, ("sim", _SIM)))
def w_surface_steps(spark, sf_dir):
    """Values on the bottom surface, a feature that is read again for every step."""
    s = stored(spark, sf_dir, "m_graded")
    level = s.nodes.where("z = 0").select("node_id")
    outer = store.surface(s.blocks.select("elem_id", "n0", "n1", "n2", "n3"))
    for f in ("f0", "f1", "f2"):
        outer = outer.join(level.withColumnRenamed("node_id", f), f)
    ground = outer.select(F.explode(F.array("f0", "f1", "f2")).alias("node_id")).distinct()
    return _sim(spark, sf_dir).join(ground, "node_id").groupBy("step").agg(F.count("*").alias("nodes"), F.sum("value").cast("long").alias("total"))


# trees


@query("rtree_points", o.located("m_small"))
def rtree_points(spark, sf_dir):
    s = stored(spark, sf_dir, "m_small")
    return rtree.search(rtree.pack_hilbert(s), s, search._as_boxes(derive.points(spark, sf_dir))).groupBy("qid").agg(F.min("elem_id").alias("elem_id"))


@query("rtree_points_stopped")
def rtree_points_stopped(spark, sf_dir):
    """Leaves read for a point until the one that holds its element, and all leaves that a search without a stop reads."""
    s = stored(spark, sf_dir, "m_graded")
    tree, q = rtree.pack_hilbert(s), search._as_boxes(derive.all_points(spark, sf_dir))
    every = rtree.visits(tree, q).where("level = 0").groupBy("qid").agg(F.count("*").alias("all_leaves"))
    return rtree.visits_until_found(tree, s, q).join(every, "qid")


for _name, _pack in {"priority": rtree.pack_priority}.items():
    @query(f"rtree_{_name}_search", o.ranged("m_small", EXTENT_SIDES[5]))
    def _tree(spark, sf_dir, pack=_pack):
        s = stored(spark, sf_dir, "m_small")
        return rtree.search(pack(s), s, derive.boxes(spark, sf_dir, EXTENT_SIDES[5]))


_DIAG = ", ".join(f"min(least({a})) AS l{i}, max(greatest({a})) AS h{i}" for i, d in enumerate(rtree.DIAGONALS) for a in [", ".join("(" + " + ".join(f"({s})*{c}{k}" for s, c in zip(d, "xyz")) + ")" for k in range(4))])
_DIAG_MEET = " AND ".join(f"l{i} <= " + " + ".join(f"({s})*b.{c}{'hi' if s > 0 else 'lo'}" for s, c in zip(d, "xyz")) + f" AND h{i} >= " + " + ".join(f"({s})*b.{c}{'lo' if s > 0 else 'hi'}" for s, c in zip(d, "xyz")) for i, d in enumerate(rtree.DIAGONALS))


@query("polyhedra_pages", o.sql("m_graded", "SELECT b.qid, count(*) AS leaves FROM leaves l, boxes b WHERE " + " AND ".join(f"l.{c}lo <= b.{c}hi AND l.{c}hi >= b.{c}lo" for c in "xyz") + f" AND {_DIAG_MEET} GROUP BY 1", *o.ORDER, ("boxes", o.boxes_sql(o.D, EXTENT_SIDES[5], 100)), ("leaves", f"SELECT pos // 120 AS rnode, {_LEAF}, {_DIAG} FROM placed GROUP BY 1")))
def polyhedra_pages(spark, sf_dir):
    """Leaves read when leaves are bounded along four diagonals too."""
    s = stored(spark, sf_dir, "m_graded")
    return rtree.polyhedra_visits(rtree.pack_hilbert(s), s, derive.boxes(spark, sf_dir, EXTENT_SIDES[5])).groupBy("qid").agg(F.count("*").alias("leaves"))


# refined meshes and reports


def _refined(spark, sf_dir, most=4):
    return features.refine(derive.mesh(spark, sf_dir, "m_graded"), _event_points(spark, sf_dir).select("qid", "px", "py", "pz"), most, stored(spark, sf_dir, "m_graded"))


_CENTRE = tuple(f"(({c}0+{c}1+{c}2+{c}3) // 4)" for c in "xyz")
_STRICT = " AND ".join(f"{geom.orient_sql(*[_CENTRE if j == s else geom.CORNERS[j] for j in range(4)])} > 0" for s in range(4))


@query("mesh_refined", o.sql("m_graded", " UNION ALL ".join(["SELECT elem_id, n0, n1, n2, n3 FROM marked WHERE NOT cut"] + [f"SELECT top.e + 4*elem_id + {s} AS elem_id, " + ", ".join(f"elem_id + top.v AS n{k}" if k == s else f"n{k}" for k in range(4)) + " FROM marked, top WHERE cut" for s in range(4)]), _EV, ("load_", f"SELECT elem_id FROM (SELECT qid, min(elem_id) AS elem_id FROM corners, ev WHERE {geom.contains_sql()} GROUP BY qid) t GROUP BY elem_id HAVING count(*) > 4"), ("marked", f"SELECT c.*, (l.elem_id IS NOT NULL AND {_STRICT}) AS cut FROM corners c LEFT JOIN load_ l ON l.elem_id = c.elem_id"), ("top", "SELECT (SELECT max(node_id) + 1 FROM nodes) AS v, (SELECT max(elem_id) + 1 FROM corners) AS e")))
def mesh_refined(spark, sf_dir):
    """Elements with more than four events are split around their centre: long, irregular ones beside large ones."""
    return _refined(spark, sf_dir).elements


@query("w_datasets", o.union([o.sql(m, f"SELECT '{m}' AS mesh, (SELECT count(*) FROM corners) AS elements, (SELECT count(*) FROM nodes) AS nodes") for m in DENSE]))
def w_datasets(spark, sf_dir):
    return _datasets(spark, sf_dir).select("mesh", "elements", "nodes")


def _datasets(spark, sf_dir):
    out = None
    for m in DENSE:
        s = stored(spark, sf_dir, m)
        one = s.nodes.agg(F.count("*").alias("nodes")).select(F.lit(m).alias("mesh"), F.lit(s.count).cast("long").alias("elements"), "nodes", F.lit(s.count * pages.RECORD_BYTES).cast("long").alias("bytes"), F.lit(rtree.height_of(s.count)).alias("rtree_levels"), F.lit(pages.btree_levels(s.count)).alias("btree_levels"))
        out = one if out is None else out.unionByName(one)
    return out


@query("w_dataset_heights")
def w_dataset_heights(spark, sf_dir):
    """Elements, nodes, bytes of records and the levels of both indexes, by mesh."""
    return _datasets(spark, sf_dir)


def _report(spark, sf_dir, kind, sets, meshes=DENSE):
    """(mesh, size, pages of both methods, saving, factor, share of index pages, index factor), with totals of a mesh and of all."""
    rows = stage(_versus(spark, sf_dir, kind, sets, meshes), "versus")
    wide = rows.groupBy("mesh", "size").pivot("method", ["rtree", "walk"]).agg(F.sum("pages"), F.sum(F.when(F.col("class").isin("rtree", "btree"), F.col("pages"))))
    names = ["mesh", "size", "rtree_pages", "rtree_index", "walk_pages", "walk_index"]
    sums = wide.toDF(*names).rollup("mesh", "size").agg(*[F.round(F.avg(c), 4).alias(c) for c in names[2:]])
    return metrics.ratios(sums)


@query("w_cost_report")
def w_cost_report(spark, sf_dir):
    """Walk search against the packed R-tree, points and boxes of 1, 5 and 10 % of the extent, all orders, five meshes."""
    return _report(spark, sf_dir, "point", lambda s, d: {"point": derive.all_points(s, d)}).unionByName(_report(spark, sf_dir, "range", lambda s, d: {f"box{p}": derive.all_boxes(s, d, v) for p, v in EXTENT_SIDES.items()}))


@query("w_cost_report_refined")
def w_cost_report_refined(spark, sf_dir):
    """The same on the refined mesh."""
    s = store.build(_refined(spark, sf_dir))
    sets = {"point": (derive.all_points(spark, sf_dir), "point")} | {f"box{p}": (derive.all_boxes(spark, sf_dir, v), "range") for p, v in EXTENT_SIDES.items()}
    tree, out = rtree.pack_hilbert(s), None
    for size, (q, kind) in sets.items():
        for way, df in {"walk": metrics.walk_pages(s, q, kind), "rtree": metrics.rtree_pages(tree, s, search._as_boxes(q) if kind == "point" else q)}.items():
            one = df.select(F.lit(size).alias("size"), F.lit(way).alias("method"), "class", "pages")
            out = one if out is None else out.unionByName(one)
    return stage(out, "refined").groupBy("size", "method").pivot("class", ["rtree", "btree", "elements", "nodes"]).agg(F.sum("pages"))


@query("w_worst_seeks")
def w_worst_seeks(spark, sf_dir):
    """How many elements and pages the worst seek of a walk reads, quantiles beside it, by mesh; points of all orders."""
    out = None
    for m in DENSE:
        one = metrics.worst_seeks(stored(spark, sf_dir, m), derive.all_points(spark, sf_dir), "point").select(F.lit(m).alias("mesh"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("w_storage")
def w_storage(spark, sf_dir):
    """Bytes of neighbours stored plainly and coded, of the indexes, and rows and bytes that a clipped or gridded index writes, by mesh."""
    out = None
    for m in DENSE:
        s = stored(spark, sf_dir, m)
        cells = zgrid.build(s.blocks, 4).agg(F.count("*").alias("grid_rows"))
        coded = pages.element_bits(s.blocks, "page").agg(F.sum(F.ceil(F.col("bits") / 8)).cast("long").alias("coded_bytes"))
        one = coded.join(cells).select(F.lit(m).alias("mesh"), F.lit(s.count).cast("long").alias("elements"), F.lit(4 * pages.POINTER_BYTES * s.count).cast("long").alias("plain_bytes"), "coded_bytes", "grid_rows", (F.col("grid_rows") * pages.RECORD_BYTES).alias("grid_bytes"))
        out = one if out is None else out.unionByName(one)
    return out


@query("w_duplicates")
def w_duplicates(spark, sf_dir):
    """Rows that a gridded index fetches for a box, and distinct ones among them."""
    index = zgrid.build(stored(spark, sf_dir, "m_small").blocks, 4)
    return zgrid.fetches(index, derive.all_boxes(spark, sf_dir, EXTENT_SIDES[10]), 4)

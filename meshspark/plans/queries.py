"""The registered queries of the library's own methods, baselines, measures and workloads, with their SQL where there is one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.functions import geom, interp, snip
from meshspark.functions.curve import morton_sql
from meshspark.operators import cluster, extras, metrics, pages, rtree, search, store, zgrid
from meshspark.plans import oracle as o
from meshspark.plans.runtime import stage
from meshspark.sources import derive
from meshspark.sources.sqltext import EXTENT_SIDES, SPECS, VOLUME_SIDES, boxes_sql, micros, points_sql, slabs_sql

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
_stores: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def stored(spark: SparkSession, sf_dir: str, mesh: str) -> store.MeshStore:
    """The store of a mesh, built once a session: every query over it reads the same written blocks."""
    key = (spark.sparkContext.applicationId, sf_dir, mesh)
    if key not in _stores:
        _stores[key] = store.build(derive.mesh(spark, sf_dir, mesh))
    return _stores[key]


MESHES = list(SPECS)
DENSE = ("m_uniform", "m_graded", "m_dense", "m_small", "m_ground")


# meshes and connectivity

@query("mesh_counts", o.union([o.sql(m, f"SELECT '{m}' AS mesh, (SELECT count(*) FROM nodes) AS nodes, (SELECT count(*) FROM elements) AS elements, (SELECT count(*) FROM nbrs WHERE nbr IS NULL) AS outer_faces", o.FACES, o.NBRS) for m in MESHES]))
def mesh_counts(spark, sf_dir):
    out = None
    for m in MESHES:
        d = derive.mesh(spark, sf_dir, m)
        one = d.nodes.agg(F.count("*").alias("nodes")).join(d.elements.agg(F.count("*").alias("elements"))).join(store.surface(d.elements).agg(F.count("*").alias("outer_faces"))).select(F.lit(m).alias("mesh"), "nodes", "elements", "outer_faces")
        out = one if out is None else out.unionByName(one)
    return out


@query("mesh_nodes", o.sql("m_small", "SELECT * FROM nodes"))
def mesh_nodes(spark, sf_dir):
    return derive.mesh(spark, sf_dir, "m_small").nodes


@query("mesh_elements", o.sql("m_graded", "SELECT elem_id, " + ", ".join(f"CAST(n{k} AS BIGINT) AS n{k}" for k in range(4)) + " FROM elements"))
def mesh_elements(spark, sf_dir):
    return derive.mesh(spark, sf_dir, "m_graded").elements.select("elem_id", *[F.col(f"n{k}").cast("long") for k in range(4)])


@query("mesh_volumes", o.sql("m_dense", f"SELECT elem_id, CAST({geom.orient_sql(*geom.CORNERS)} AS BIGINT) AS vol6 FROM corners"))
def mesh_volumes(spark, sf_dir):
    return derive.mesh(spark, sf_dir, "m_dense").corners.select("elem_id", F.expr(geom.orient_sql(*geom.CORNERS)).cast("long").alias("vol6"))


@query("mesh_surface", o.sql("m_small", "SELECT elem_id, CAST(slot AS BIGINT) AS slot FROM nbrs WHERE nbr IS NULL", o.FACES, o.NBRS))
def mesh_surface(spark, sf_dir):
    return store.surface(derive.mesh(spark, sf_dir, "m_small").elements).select("elem_id", "slot")


# outside is -1 here, so that the columns hold no nulls
_ADJ = o.sql("m_graded", "SELECT elem_id, " + ", ".join(f"coalesce(a{s}, -1) AS a{s}" for s in range(4)) + " FROM adj", o.FACES, o.NBRS, o.ADJ)


@query("adjacency", _ADJ)
def adjacency(spark, sf_dir):
    return store.adjacency(derive.mesh(spark, sf_dir, "m_graded").elements).na.fill(-1)


@query("adjacency_by_join", _ADJ)
def adjacency_by_join(spark, sf_dir):
    return store.adjacency_by_join(derive.mesh(spark, sf_dir, "m_graded").elements).na.fill(-1)


@query("mesh_validate", o.sql("m_uniform", "SELECT f0, f1, f2, count(*) AS owners FROM faces GROUP BY 1, 2, 3 HAVING count(*) > 2", o.FACES))
def mesh_validate(spark, sf_dir):
    return store.validate(derive.mesh(spark, sf_dir, "m_uniform").elements)


@query("dual_edges", o.sql("m_ground", "SELECT elem_id AS src, nbr AS dst FROM nbrs WHERE elem_id < nbr", o.FACES, o.NBRS))
def dual_edges(spark, sf_dir):
    return store.dual_edges(store.adjacency(derive.mesh(spark, sf_dir, "m_ground").elements))


# curves, order, coding

@query("morton_keys", o.sql("m_graded", f"SELECT elem_id, CAST({morton_sql(*[f'({c})' for c in o.CENTER], '//')} AS BIGINT) AS key FROM corners"))
def morton_keys(spark, sf_dir):
    return derive.mesh(spark, sf_dir, "m_graded").corners.select("elem_id", F.expr(morton_sql(*[f"({c})" for c in o.CENTER])).cast("long").alias("key"))


@query("hilbert_keys", o.sql("m_graded", "SELECT elem_id, CAST(key AS BIGINT) AS key FROM hkeys", *o.KEYS))
def hilbert_keys(spark, sf_dir):
    return stored(spark, sf_dir, "m_graded").blocks.select("elem_id", "key")


@query("curve_order", o.sql("m_graded", "SELECT elem_id, pos, pos // 80 AS page FROM placed", *o.ORDER))
def curve_order(spark, sf_dir):
    return stored(spark, sf_dir, "m_graded").blocks.select("elem_id", "pos", F.expr("pos div 80").alias("page"))


def _bits(own: str, other: str) -> str:
    each = o.sql("m_graded", f"SELECT p.pos, CAST(CASE WHEN count(q.pos) = 0 THEN 0 ELSE 2 + sum(CASE WHEN q.pos IS NULL THEN 0 ELSE {snip.bits_sql(f'({other} - {own})')} END) END AS BIGINT) AS bits FROM placed p JOIN nbrs n ON n.elem_id = p.elem_id LEFT JOIN placed q ON q.elem_id = n.nbr GROUP BY p.pos", *o.ORDER, o.FACES, o.NBRS)
    return each


@query("snip_bits_id", _bits("p.pos", "q.pos"))
def snip_bits_id(spark, sf_dir):
    return pages.element_bits(stored(spark, sf_dir, "m_graded").blocks, "id")


@query("snip_bits_page", _bits("(p.pos // 80)", "(q.pos // 80)"))
def snip_bits_page(spark, sf_dir):
    return pages.element_bits(stored(spark, sf_dir, "m_graded").blocks, "page", 80)


# point and range queries

for _m in DENSE:
    @query(f"point_locate_{_m[2:]}", o.located(_m))
    def _point(spark, sf_dir, m=_m):
        return search.point_query(stored(spark, sf_dir, m), derive.points(spark, sf_dir))


@query("point_locate_all_ties", o.located("m_uniform", how="all"))
def point_all(spark, sf_dir):
    return search.point_query(stored(spark, sf_dir, "m_uniform"), derive.points(spark, sf_dir), ties="all")


for _p, _s in EXTENT_SIDES.items():
    @query(f"range_intersect_{_p}", o.ranged("m_graded", _s))
    def _range(spark, sf_dir, s=_s):
        return search.range_query(stored(spark, sf_dir, "m_graded"), derive.boxes(spark, sf_dir, s))


@query("range_within_10", o.ranged("m_graded", EXTENT_SIDES[10], extra=geom.within_box_sql()))
def range_within(spark, sf_dir):
    return search.range_query(stored(spark, sf_dir, "m_graded"), derive.boxes(spark, sf_dir, EXTENT_SIDES[10]), mode="within")


@query("range_volume_1", o.ranged("m_dense", VOLUME_SIDES[1], 40))
def range_volume(spark, sf_dir):
    return search.range_query(stored(spark, sf_dir, "m_dense"), derive.boxes(spark, sf_dir, VOLUME_SIDES[1], 40))


@query("range_ungated", o.ranged("m_graded", EXTENT_SIDES[5]))
def range_ungated(spark, sf_dir):
    return search.range_query(stored(spark, sf_dir, "m_graded"), derive.boxes(spark, sf_dir, EXTENT_SIDES[5]), gate=False)


@query("range_flood_seek", o.ranged("m_small", EXTENT_SIDES[1]))
def range_flood_seek(spark, sf_dir):
    return search.range_query(stored(spark, sf_dir, "m_small"), derive.boxes(spark, sf_dir, EXTENT_SIDES[1]), seeker="flood")


for _m in ("m_hole", "m_notch"):
    @query(f"range_{_m[2:]}", o.ranged(_m, VOLUME_SIDES[1], 40))
    def _concave(spark, sf_dir, m=_m):
        return search.range_query(stored(spark, sf_dir, m), derive.boxes(spark, sf_dir, VOLUME_SIDES[1], 40), surface_jump=True)


@query("range_brute", o.ranged("m_small", EXTENT_SIDES[10]))
def range_brute(spark, sf_dir):
    return search.brute_boxes(derive.mesh(spark, sf_dir, "m_small").corners, derive.boxes(spark, sf_dir, EXTENT_SIDES[10]))


_NEAR = [*o.ORDER, ("pts", points_sql("duckdb", 100)), *o.hilbert_ctes("pts", "qid, px, py, pz", "px*4", "py*4", "pz*4", "qkeys"), ("near", "SELECT q.qid, q.px, q.py, q.pz, p.*, row_number() OVER (PARTITION BY q.qid ORDER BY abs(p.key - q.key), p.key, p.pos) AS k FROM qkeys q, placed p")]


@query("seek_nearest", o.sql("m_graded", f"SELECT qid, elem_id, ({geom.contains_sql()}) AS hit FROM near WHERE k = 1", *_NEAR))
def seek_nearest(spark, sf_dir):
    return search.curve_hits(stored(spark, sf_dir, "m_graded"), derive.points(spark, sf_dir), "point")


@query("interpolate_points", o.sql("m_ground", f"SELECT qid, round({interp.value_sql(tuple(f'CAST(x{k}+2*y{k}-z{k} AS DOUBLE)' for k in range(4)))}, 3) AS value FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY elem_id) AS k FROM corners, pts WHERE {geom.contains_sql()}) t WHERE k = 1", ("pts", points_sql("duckdb", 100))))
def interpolate_points(spark, sf_dir):
    s, pts = stored(spark, sf_dir, "m_ground"), derive.points(spark, sf_dir)
    sim = s.nodes.select("node_id", F.lit(0).alias("step"), F.expr("CAST(x+2*y-z AS DOUBLE)").alias("value"))
    where = search.point_query(s, pts).join(pts, "qid")
    return interp.at_points(where, s.blocks.drop("block", "pos", "key"), sim).select("qid", F.round("value", 3).alias("value"))


# baselines

_LEAF = ", ".join(f"{'min' if e == 'lo' else 'max'}({'least' if e == 'lo' else 'greatest'}({', '.join(f'{c}{k}' for k in range(4))})) AS {c}{e}" for e in ("lo", "hi") for c in "xyz")


@query("rtree_hilbert_leaves", o.sql("m_graded", f"SELECT pos // 120 AS rnode, {_LEAF}, count(*) AS n FROM placed GROUP BY 1", *o.ORDER))
def rtree_leaves(spark, sf_dir):
    return rtree.pack_hilbert(stored(spark, sf_dir, "m_graded")).levels[0].drop("parent")


_BOX5 = ("boxes", boxes_sql("duckdb", EXTENT_SIDES[5], 100))


@query("rtree_candidates", o.sql("m_graded", f"SELECT qid, elem_id FROM corners, boxes WHERE {geom.mbr_hits_sql()}", _BOX5))
def rtree_candidates(spark, sf_dir):
    s = stored(spark, sf_dir, "m_graded")
    return rtree.candidates(rtree.pack_hilbert(s), derive.boxes(spark, sf_dir, EXTENT_SIDES[5])).select("qid", "elem_id")


for _kind in ("hilbert", "str", "quadratic", "rstar"):
    @query(f"rtree_{_kind}_search", o.ranged("m_small", EXTENT_SIDES[5]))
    def _tree(spark, sf_dir, kind=_kind):
        s = stored(spark, sf_dir, "m_small")
        return rtree.search(_tree_of(s, kind), s, derive.boxes(spark, sf_dir, EXTENT_SIDES[5]))


def _tree_of(s, kind):
    return {"hilbert": rtree.pack_hilbert, "str": rtree.pack_str}[kind](s) if kind in ("hilbert", "str") else rtree.insert_tree(s, kind == "rstar")


@query("rtree_pages", o.sql("m_graded", "SELECT b.qid, count(*) AS pages FROM leaves l, boxes b WHERE " + " AND ".join(f"l.{c}lo <= b.{c}hi AND l.{c}hi >= b.{c}lo" for c in "xyz") + " GROUP BY 1", *o.ORDER, _BOX5, ("leaves", f"SELECT pos // 120 AS rnode, {_LEAF} FROM placed GROUP BY 1")))
def rtree_leaf_pages(spark, sf_dir):
    s = stored(spark, sf_dir, "m_graded")
    return rtree.visits(rtree.pack_hilbert(s), derive.boxes(spark, sf_dir, EXTENT_SIDES[5])).where("level = 0").groupBy("qid").agg(F.count("*").alias("pages"))


@query("leaf_overlap", o.sql("m_small", f"SELECT rnode, (xhi-xlo)*(yhi-ylo)*(zhi-zlo) AS volume, n, (SELECT count(*) FROM corners c WHERE {geom.mbr_hits_sql()} AND {geom.hits_box_sql()}) AS met FROM leaves", *o.ORDER, ("leaves", f"SELECT pos // 120 AS rnode, {_LEAF}, count(*) AS n FROM placed GROUP BY 1")))
def leaf_overlap(spark, sf_dir):
    s = stored(spark, sf_dir, "m_small")
    return rtree.replication(rtree.pack_hilbert(s), s)


def _grid_sql(bits: int) -> str:
    size, top = 65536 >> bits, (1 << bits) - 1
    cells = ("cells", "SELECT elem_id, " + ", ".join(f"{c}{k}" for k in range(4) for c in "xyz") + ", " + ", ".join(f"g{c}*{size} AS {c}lo, (g{c}+1)*{size} AS {c}hi" for c in "xyz") + " FROM corners, " + ", ".join(f"(SELECT unnest(generate_series(CAST(0 AS BIGINT), CAST({top} AS BIGINT))) AS g{c}) s{c}" for c in "xyz") + " WHERE " + " AND ".join(f"least({', '.join(f'{c}{k}' for k in range(4))}) <= (g{c}+1)*{size} AND greatest({', '.join(f'{c}{k}' for k in range(4))}) >= g{c}*{size}" for c in "xyz"))
    return o.sql("m_small", f"SELECT CAST({bits} AS INT) AS bits, count(*) AS rows, count(DISTINCT (xlo, ylo, zlo)) AS cells, count(DISTINCT elem_id) AS elements, round(count(*) / count(DISTINCT (xlo, ylo, zlo)), 6) AS per_cell, round(count(*) / count(DISTINCT elem_id), 6) AS growth FROM cells WHERE {geom.hits_box_sql()}", cells)


for _b in (3, 4):
    @query(f"grid_overlap_{1 << _b}", _grid_sql(_b))
    def _grid(spark, sf_dir, b=_b):
        return zgrid.replication(derive.mesh(spark, sf_dir, "m_small").corners, b)


@query("zorder_range", o.ranged("m_small", EXTENT_SIDES[10]))
def zorder_range(spark, sf_dir):
    return zgrid.search(zgrid.build(derive.mesh(spark, sf_dir, "m_small").corners, 4), derive.boxes(spark, sf_dir, EXTENT_SIDES[10]), 4)


# features and layouts

_SLABS = ("slabs", slabs_sql("duckdb"))


@query("feature_slabs", o.sql("m_small", f"SELECT qid AS fid, elem_id FROM (SELECT * FROM corners, slabs WHERE {geom.mbr_hits_sql()}) p WHERE {geom.hits_box_sql()}", _SLABS))
def feature_slabs(spark, sf_dir):
    return search.range_query(stored(spark, sf_dir, "m_small"), derive.slabs(spark)).withColumnRenamed("qid", "fid")


_LABELLED = "SELECT DISTINCT v.boundary AS fid, c.elem_id FROM corners c JOIN nodes v ON v.node_id IN (c.n0, c.n1, c.n2, c.n3) WHERE v.boundary > 0"


@query("feature_boundaries", o.sql("m_small", _LABELLED))
def feature_boundaries(spark, sf_dir):
    m = derive.mesh(spark, sf_dir, "m_small")
    return _boundaries(m.elements.withColumnRenamed("elem_id", "pos"), m.nodes).withColumnRenamed("pos", "elem_id")


def _boundaries(elements, nodes):
    long = elements.select("pos", F.explode(F.array("n0", "n1", "n2", "n3")).alias("node_id"))
    return long.join(nodes.where("boundary > 0").select("node_id", F.col("boundary").alias("fid")), "node_id").select("fid", "pos").distinct()


@query("feature_pages_hilbert", o.sql("m_small", "SELECT fid, count(*) AS elements, count(DISTINCT pos // 80) AS pages FROM feats JOIN placed USING (elem_id) GROUP BY fid", *o.ORDER, ("feats", _LABELLED)))
def feature_pages_hilbert(spark, sf_dir):
    s = stored(spark, sf_dir, "m_small")
    return cluster.feature_pages(_boundaries(s.blocks, s.nodes), cluster.curve_layout(s, 80))


def _features(spark, sf_dir, name):
    if name == "slabs":
        s = stored(spark, sf_dir, "m_small")
        return s, search.range_query(s, derive.slabs(spark)).join(s.blocks.select("elem_id", "pos"), "elem_id").select(F.col("qid").alias("fid"), "pos")
    if name == "boundaries":
        s = stored(spark, sf_dir, "m_small")
        return s, _boundaries(s.blocks, s.nodes)
    s = stored(spark, sf_dir, "m_ground")
    if name == "mesh_parts":
        # as for a simulation on 128 nodes: parts of equal size with few faces between them
        return s, cluster.partition(s, cluster.dual(s), -(-s.count // 128), fill=1.0).withColumnRenamed("page", "fid")
    return s, cluster.bisect_parts(s)


for _f in ("slabs", "boundaries", "partitions", "mesh_parts"):
    @query(f"w_{_f}")
    def _layouts(spark, sf_dir, name=_f):
        """Pages of every feature by layout: along the curve, plain and stretched, by the plain graph, by the weighted graph; and of plain 10 % boxes."""
        s, feats = _features(spark, sf_dir, name)
        feats = stage(feats, "features")
        edges = stage(cluster.dual(s), "dual")
        layouts = {"curve": cluster.curve_layout(s, 80), "stretched": cluster.stretched_layout(s, 80), "graph": cluster.partition(s, edges, 80), "weighted": cluster.partition(s, cluster.weight(edges, feats), 80)}
        boxes = stage(search.range_query(s, derive.boxes(spark, sf_dir, EXTENT_SIDES[10])).join(s.blocks.select("elem_id", "pos"), "elem_id").select(F.col("qid").alias("fid"), "pos"), "boxes")
        out = None
        for layout, pages_of in layouts.items():
            for what, sets in (("feature", feats), ("box", boxes)):
                one = cluster.feature_pages(sets, pages_of).select(F.lit(layout).alias("layout"), F.lit(what).alias("what"), F.col("fid").cast("long").alias("fid"), "elements", "pages")
                out = one if out is None else out.unionByName(one)
        return out


# workloads and measures

@query("w_hit_rate")
def w_hit_rate(spark, sf_dir, meshes=DENSE):
    out = None
    for m in meshes:
        s = stored(spark, sf_dir, m)
        sets = {"point": (derive.all_points(spark, sf_dir), "point")} | {f"box{p}": (derive.all_boxes(spark, sf_dir, v), "range") for p, v in VOLUME_SIDES.items()}
        for size, (q, kind) in sets.items():
            one = search.curve_hits(s, q, kind).agg(F.count("*").alias("queries"), F.round(100 * F.avg(F.col("hit").cast("int")), 4).alias("hit_percent")).select(F.lit(m).alias("mesh"), F.lit(size).alias("size"), "queries", "hit_percent")
            out = one if out is None else out.unionByName(one)
    return out


@query("w_seek_cost")
def w_seek_cost(spark, sf_dir):
    sets = {"point": (derive.points(spark, sf_dir, 1000), "point"), "box1": (derive.boxes(spark, sf_dir, EXTENT_SIDES[1], 1000), "range")}
    return metrics.seek_costs(stored(spark, sf_dir, "m_graded"), sets, ("walk", "flood"))


@query("w_compress")
def w_compress(spark, sf_dir):
    out = None
    for m in DENSE:
        one = pages.compression(stored(spark, sf_dir, m), m)
        out = one if out is None else out.unionByName(one)
    return out


@query("w_fragmentation")
def w_fragmentation(spark, sf_dir):
    rows = [(m, *pages.best_capacity(stored(spark, sf_dir, m))) for m in DENSE]
    return spark.createDataFrame(rows, "mesh string, capacity int, bits double, free double")


def _versus(spark, sf_dir, kind, sets, meshes=DENSE):
    out = None
    for m in meshes:
        s = stored(spark, sf_dir, m)
        tree = rtree.pack_hilbert(s)
        for size, q in sets(spark, sf_dir).items():
            ways = {"walk": metrics.walk_pages(s, q, kind), "rtree": metrics.rtree_pages(tree, s, search._as_boxes(q) if kind == "point" else q)}
            for way, df in ways.items():
                one = df.select(F.lit(m).alias("mesh"), F.lit(size).alias("size"), F.lit(way).alias("method"), "class", "pages")
                out = one if out is None else out.unionByName(one)
    return out


@query("w_point_pages")
def w_point_pages(spark, sf_dir):
    return _versus(spark, sf_dir, "point", lambda s, d: {"point": derive.all_points(s, d)})


@query("w_range_pages")
def w_range_pages(spark, sf_dir):
    return _versus(spark, sf_dir, "range", lambda s, d: {f"box{p}": derive.all_boxes(s, d, v) for p, v in EXTENT_SIDES.items()})


@query("w_rtree_points")
def w_rtree_points(spark, sf_dir):
    s, out = stored(spark, sf_dir, "m_graded"), None
    q = search._as_boxes(_event_points(spark, sf_dir).select("qid", "px", "py", "pz"))
    for kind in ("hilbert", "str", "quadratic", "rstar"):
        tree = _tree_of(s, kind)
        one = rtree.visits(tree, q).groupBy("qid").agg(F.count("*").alias("p")).agg(F.round(F.avg("p"), 6).alias("pages")).select(F.lit(kind).alias("tree"), F.lit(tree.height).alias("height"), "pages")
        out = one if out is None else out.unionByName(one)
    return out


_EVENTS = "SELECT event_id AS qid, ts, (t - tl)*65535 {d} tw AS px, (u - ul)*65535 {d} uw AS py, (v - vl)*65535 {d} vw AS pz FROM (SELECT event_id, ts, {m} AS t, CAST(user_id AS BIGINT) AS u, CAST(round(value*100) AS BIGINT) AS v FROM events ) e, (SELECT min({m}) AS tl, greatest(max({m})-min({m}),1) AS tw, min(user_id) AS ul, greatest(max(user_id)-min(user_id),1) AS uw, min(CAST(round(value*100) AS BIGINT)) AS vl, greatest(max(CAST(round(value*100) AS BIGINT))-min(CAST(round(value*100) AS BIGINT)),1) AS vw FROM events ) m"


def _event_points(spark, sf_dir):
    return derive._over(spark, sf_dir, ("events",), _EVENTS.format(d="div", m=micros("spark", "ts")))


@query("load_per_element", o.sql("m_graded", f"SELECT elem_id, count(*) AS rows FROM (SELECT qid, min(elem_id) AS elem_id FROM corners, ev WHERE {geom.contains_sql()} GROUP BY qid) t GROUP BY elem_id", ("ev", _EVENTS.format(d="//", m=micros("duckdb", "ts")))))
def load_per_element(spark, sf_dir):
    return search.point_query(stored(spark, sf_dir, "m_graded"), _event_points(spark, sf_dir)).groupBy("elem_id").agg(F.count("*").alias("rows"))


@query("events_located_hourly", o.sql("m_graded", f"SELECT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS hour, count(*) AS events, count(DISTINCT elem_id) AS elements FROM (SELECT qid, ts, min(elem_id) AS elem_id FROM corners, ev WHERE {geom.contains_sql()} GROUP BY qid, ts) t GROUP BY 1", ("ev", _EVENTS.format(d="//", m=micros("duckdb", "ts")))))
def events_located_hourly(spark, sf_dir):
    ev = _event_points(spark, sf_dir)
    found = search.point_query(stored(spark, sf_dir, "m_graded"), ev).join(ev.select("qid", "ts"), "qid")
    return found.groupBy(F.expr("unix_micros(CAST(ts AS TIMESTAMP)) div 3600000000").alias("hour")).agg(F.count("*").alias("events"), F.countDistinct("elem_id").alias("elements"))


# around the methods

@query("star", o.sql("m_small", "SELECT v.node_id, c.elem_id FROM corners c JOIN nodes v ON v.node_id IN (c.n0, c.n1, c.n2, c.n3) WHERE v.node_id % 7 = 0"))
def star(spark, sf_dir):
    m = derive.mesh(spark, sf_dir, "m_small")
    return extras.star(m.elements, m.nodes.where("node_id % 7 = 0"))


@query("join_points_left", o.sql("m_notch", f"SELECT p.qid, p.px, t.elem_id FROM pts p LEFT JOIN (SELECT qid, min(elem_id) AS elem_id FROM corners, pts WHERE {geom.contains_sql()} GROUP BY qid) t ON t.qid = p.qid WHERE t.qid IS NOT NULL", ("pts", points_sql("duckdb", 100))))
def join_points(spark, sf_dir):
    left = extras.join_points(stored(spark, sf_dir, "m_notch"), derive.points(spark, sf_dir), "left")
    return left.where("elem_id IS NOT NULL").select("qid", "px", "elem_id")


@query("mesh_diagnose", o.union([o.sql(m, f"SELECT '{m}' AS mesh, v - e + f - c AS euler, CAST(w AS DOUBLE) AS volume6 FROM (SELECT (SELECT count(DISTINCT v) FROM ends4) AS v, (SELECT count(*) FROM (SELECT DISTINCT least(a, b), greatest(a, b) FROM pairs6) d) AS e, (SELECT count(*) FROM (SELECT DISTINCT f0, f1, f2 FROM faces) d) AS f, count(*) AS c, sum({geom.orient_sql(*geom.CORNERS)}) AS w FROM corners) t", o.FACES, ("ends4", " UNION ALL ".join(f"SELECT n{k} AS v FROM elements" for k in range(4))), ("pairs6", " UNION ALL ".join(f"SELECT n{a} AS a, n{b} AS b FROM elements" for a in range(4) for b in range(a + 1, 4)))) for m in ("m_graded", "m_hole")]))
def mesh_diagnose(spark, sf_dir):
    out = None
    for m in ("m_graded", "m_hole"):
        d = derive.mesh(spark, sf_dir, m)
        one = extras.diagnose(d.nodes, d.corners).select(F.lit(m).alias("mesh"), "euler", F.col("volume6").cast("double").alias("volume6"))
        out = one if out is None else out.unionByName(one)
    return out


@query("w_sampled")
def w_sampled(spark, sf_dir):
    """Mean absolute error of values from a sample of the nodes against exact interpolation, by sampling rate."""
    s, pts = stored(spark, sf_dir, "m_ground"), derive.points(spark, sf_dir)
    sim = s.nodes.select("node_id", F.lit(0).alias("step"), F.expr("CAST(x+2*y-z AS DOUBLE)").alias("value"))
    exact = stage(interp.at_points(search.point_query(s, pts).join(pts, "qid"), s.blocks.drop("block", "pos", "key"), sim).select("qid", F.col("value").alias("exact")), "exact")
    out = None
    for rate in (2, 4, 8):
        got = extras.sampled(pts, s.nodes, sim, rate, 16384).join(exact, "qid")
        one = got.agg(F.count("value").alias("answered"), F.round(F.avg(F.abs(F.col("value") - F.col("exact"))), 3).alias("error")).select(F.lit(rate).alias("one_in"), "answered", "error")
        out = one if out is None else out.unionByName(one)
    return out


# whole jobs beside the queries above that take a part for the oracle's sake

@query("star_all", o.sql("m_small", "SELECT v.node_id, c.elem_id FROM corners c JOIN nodes v ON v.node_id IN (c.n0, c.n1, c.n2, c.n3)"))
def star_all(spark, sf_dir):
    m = derive.mesh(spark, sf_dir, "m_small")
    return extras.star(m.elements, m.nodes)


@query("join_points_left_all")
def join_points_all(spark, sf_dir):
    """All orders' points, those in the notch with a null element."""
    return extras.join_points(stored(spark, sf_dir, "m_notch"), derive.all_points(spark, sf_dir), "left").select("qid", "px", "elem_id")


for _m in DENSE:
    @query(f"point_locate_all_{_m[2:]}")
    def _locate_all(spark, sf_dir, m=_m):
        return search.point_query(stored(spark, sf_dir, m), derive.all_points(spark, sf_dir))


@query("w_leaf_overlap")
def w_leaf_overlap(spark, sf_dir):
    s = stored(spark, sf_dir, "m_graded")
    return rtree.replication(rtree.pack_hilbert(s), s)


for _b in (4, 5, 6, 7):
    @query(f"w_grid_overlap_{1 << _b}")
    def _grid_uniform(spark, sf_dir, b=_b):
        return zgrid.replication(derive.mesh(spark, sf_dir, "m_uniform").corners, b)

"""Mesh queries that take their whole input."""

from meshspark.plans import queries
from meshspark.sources import derive
from tests.conftest import SF


def test_all_orders_and_nodes_are_query_sets(spark):
    pts = derive.all_points(spark, SF)
    orders = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey").distinct().count()
    assert pts.count() == orders and derive.all_boxes(spark, SF, 655).count() == orders
    few = {tuple(r) for r in derive.points(spark, SF).collect()}
    assert few and few <= {tuple(r) for r in pts.collect()}
    assert {tuple(r) for r in derive.boxes(spark, SF, 655).collect()} <= {tuple(r) for r in derive.all_boxes(spark, SF, 655).collect()}
    star = queries.Q["star_all"](spark, SF)
    assert star.select("node_id").distinct().count() == derive.mesh(spark, SF, "m_small").nodes.count()
    left = queries.Q["join_points_left_all"](spark, SF)
    assert left.count() == orders and left.where("elem_id IS NULL").count() > 0

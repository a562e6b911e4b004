"""SQL surface: bounds as SQL functions, routes as a table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from netdist.operators.search import Space, astar


def register(spark: SparkSession, space: Space | None = None, bound: str = "zero") -> None:
    """nd_euclid(x1, y1, x2, y2), nd_bound(fu, fv), nd_bound_directed(fu, fv) and, given a space, nd_route(s, t)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION nd_euclid(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS DOUBLE RETURN hypot(x1 - x2, y1 - y2)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION nd_bound(fu ARRAY<DOUBLE>, fv ARRAY<DOUBLE>) RETURNS DOUBLE RETURN array_max(zip_with(fu, fv, (a, b) -> abs(a - b)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION nd_bound_directed(fu ARRAY<DOUBLE>, fv ARRAY<DOUBLE>) RETURNS DOUBLE RETURN array_max(zip_with(fu, fv, (a, b) -> greatest(0D, a - b)))")
    if space is None:
        return
    shared = spark.sparkContext.broadcast(space)

    @udtf(returnType="step int, node_id long, cost long")
    class Route:
        def eval(self, s: int, t: int):
            sp = shared.value
            cost, path, *_ = astar(sp, sp.graph.at(s), sp.graph.at(t), bound)
            for i, v in enumerate(path):
                yield i, int(sp.graph.ids[v]), int(cost)

    spark.udtf.register("nd_route", Route)

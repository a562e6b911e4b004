"""Cost and quality measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from netdist.plans.executor import fanned


def accessed(results: DataFrame) -> DataFrame:
    return results.agg(F.sum("accessed_total").alias("accessed_total"), F.avg("accessed_total").alias("accessed_mean"), F.sum("accessed_surround").alias("accessed_surround"), F.sum("accessed_forward").alias("accessed_forward"))


def visited_share(results: DataFrame, nodes: int) -> DataFrame:
    return results.agg((F.avg("accessed_total") / nodes).alias("share"))


def space(nodes: int, k: int, attributes: int = 1, width: int = 8, two_sided: bool = False) -> int:
    """Bytes of an embedding; MiB are 2**20 of them."""
    return nodes * k * attributes * width * (2 if two_sided else 1)


def overhead(sparse_total: int, full_total: int) -> float:
    """Per cent of accessed nodes beyond those of the full embedding."""
    return 100.0 * (sparse_total / full_total - 1)


def tightness(pairs: DataFrame) -> DataFrame:
    """pairs: bound, exact. Count, exactly predicted pairs, sums and the mean ratio."""
    return pairs.agg(
        F.count("*").alias("pairs"), F.count_if(F.col("bound") == F.col("exact")).alias("exact_pairs"), F.sum("bound").cast("long").alias("sum_bound"), F.sum("exact").cast("long").alias("sum_exact")
    )


def violations(pairs: DataFrame) -> DataFrame:
    return pairs.agg(F.count_if(F.col("bound") > F.col("exact")).alias("violations"))


def mismatches(results: DataFrame, exact: DataFrame) -> DataFrame:
    """Queries whose returned cost is not the exact one."""
    return results.select("qid", "cost").join(exact.select("qid", F.col("cost").alias("exact")), "qid").agg(F.count_if(~F.col("cost").eqNullSafe(F.col("exact"))).alias("mismatches"))


def surround_stats(results: DataFrame) -> DataFrame:
    return results.agg(F.avg("accessed_surround").alias("mean"), F.max("accessed_surround").alias("most"), F.percentile_approx("accessed_surround", 0.5).alias("median"), F.avg((F.col("mode") == "surround_hit").cast("double")).alias("hit_share"))


def accessed_closed(from_start: DataFrame, queries: DataFrame, to_target: DataFrame) -> DataFrame:
    """Nodes with d(s, v) + h(v, t) <= d(s, t): what A* with a consistent bound touches, free of ties.

    from_start: s, node_id, d; to_target: t, node_id, h (missing rows: bound 0).
    """
    goal = from_start.select("s", F.col("node_id").alias("t"), F.col("d").alias("goal")).join(F.broadcast(queries), ["s", "t"])
    # starts and targets meet at nodes, so only labels of single ends travel; the few queries are broadcast
    ahead = to_target.where("t is not null").groupBy("node_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "h"))).alias("ahead"))
    rows = fanned(from_start).join(fanned(ahead), "node_id", "left").join(F.broadcast(goal), "s").where(F.col("d") <= F.col("goal"))
    return rows.groupBy("qid").agg(F.count_if(F.col("d") + F.coalesce(F.col("ahead")[F.col("t")], F.lit(0)) <= F.col("goal") + F.lit(1e-9)).alias("accessed"))

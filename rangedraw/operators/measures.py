"""Cost and accuracy measures: blocks touched, space, bounds, uniformity and independence."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rangedraw.plans import geometry as G


def blocks_touched(draws: DataFrame, block: int) -> DataFrame:
    """Distinct blocks of the ranked array that each request reads: the I/Os of one random access per draw."""
    return draws.groupBy("query_id").agg(F.count("*").alias("draws"), F.count_distinct(F.floor((F.col("rank") - 1) / block)).alias("ios"))


def pool_ios(req: DataFrame, block: int) -> DataFrame:
    """Blocks of a pool that each request reads when requests take consecutive samples (from_pos, t)."""
    first, last = F.floor(F.col("from_pos") / block), F.floor((F.col("from_pos") + F.col("t") - 1) / block)
    return req.withColumn("ios", (last - first + 1).cast("long"))


def space_report(spark: SparkSession, n: int, block: int) -> DataFrame:
    """structure, elements: rows that each structure keeps for n points."""
    levels = G.balanced_levels(n)
    s, g = G.em_chunks(n, block)
    rows = [
        ("sorted_array", n),
        ("prefix_arrays", sum(x for _, x in G.left_path_sizes(n))),
        ("node_arrays", n * len(levels)),
        ("ram_chunks", n + G.even_chunks(n)[0]),
        ("pool", n),
        ("prefix_bags", sum(x[4] for x in _bags(n, block))),
        ("iterlog_pools", n * (len(G.iterlog_children(n, block)) + 1)),
        ("em_chunk_pools", n + g),
    ]
    return spark.createDataFrame(rows, "structure string, elements long")


def _bags(n: int, block: int):
    from rangedraw.operators.pools import bag_layout

    return bag_layout(n, block)


def bound_table(spark: SparkSession, n: int, k: int, block: int, memory: int, ts: list[int]) -> DataFrame:
    """method, t, bound in thousandths of a block transfer, and the lower bound beside it."""
    names = ("random_access", "report", "pool", "one_sided", "near_linear", "two_level", "linear")
    rows = [(m, t, round(1000 * G.bound_ios(m, n, t, k, block, memory)), round(1000 * G.lower_bound_ios(n, t, block, memory))) for t in ts for m in names]
    return spark.createDataFrame(rows, "method string, t long, bound_milli long, lower_milli long")


def method_choice(bounds: DataFrame) -> DataFrame:
    """The method with the least bound for each t; ties by name."""
    return bounds.groupBy("t").agg(F.min(F.struct("bound_milli", "method")).alias("best")).select("t", F.col("best.method").alias("method"), F.col("best.bound_milli").alias("bound_milli"))


def uniformity(draws: DataFrame, rank_lo: int, k: int, bins: int) -> DataFrame:
    """bin, n: counts of draws in equal parts of the window."""
    return draws.groupBy(F.floor((F.col("rank") - rank_lo) * bins / k).cast("long").alias("bin")).agg(F.count("*").alias("n"))


def chi_square_milli(bins_df: DataFrame, bins: int) -> DataFrame:
    """n, chi_milli = 1000 (bins * sum n_i^2 - n^2) / n, in whole numbers."""
    return bins_df.agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("sq")).select("n", F.floor(1000 * (bins * F.col("sq") - F.col("n") * F.col("n")) / F.col("n")).cast("long").alias("chi_milli"))


def overlaps(draws: DataFrame) -> DataFrame:
    """a, b, overlap: ranks that two requests' answers share."""
    sets = draws.select("query_id", "rank").distinct()
    left, right = sets.toDF("a", "rank"), sets.toDF("b", "rank")
    return left.join(right, "rank").filter("a < b").groupBy("a", "b").agg(F.count("*").alias("overlap"))

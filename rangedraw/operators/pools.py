"""Pools and bags of samples drawn ahead, consumed in order and renewed by generations.

A pool holds samples of a rank window, in random order; a request takes the next clean ones. A bag holds samples of a
node's first children and is refilled from the children's pools. Sample (generation, pos) of a pool is one keyed hash,
so a rebuilt pool has new samples and a lost one can be made again.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions.entropy import below, u60
from rangedraw.plans import geometry as G
from rangedraw.session import stored


def build_pool(spark: SparkSession, pool_id: str, lo: int, size: int, count: int, seed, generation: int = 1) -> DataFrame:
    """pool_id, generation, pos, rank: count samples of ranks lo..lo+size-1, written in the order of pos."""
    rows = spark.range(1, count + 1).select(F.lit(pool_id).alias("pool_id"), F.lit(generation).alias("generation"), F.col("id").alias("pos"))
    return stored(rows.withColumn("rank", lo + below(F.lit(size), seed, F.col("pool_id"), F.concat(F.lit("pool"), F.col("generation").cast("string")), F.col("pos"))), "pool")


def reserve(req: DataFrame, cursor: int = 0) -> DataFrame:
    """from_pos of each request: the samples before it go to earlier requests, in the order of query_id."""
    order = Window.orderBy("query_id").rowsBetween(Window.unboundedPreceding, 0)  # a batch of requests, not points
    return req.withColumn("from_pos", cursor + F.sum("t").over(order) - F.col("t"))


def carve_requests(draws: DataFrame, sizes: DataFrame) -> DataFrame:
    """Serve requests (query_id, t) from one large sequence of draws (draw_no, rank), each draw once."""
    cut = reserve(sizes)
    small = cut.withColumn("draw_no", F.explode(F.sequence(F.lit(1).cast("long"), "t"))).withColumn("source", F.col("from_pos") + F.col("draw_no"))
    return small.join(draws.select(F.col("draw_no").alias("source"), "rank"), "source").select("query_id", "draw_no", "rank")


def bag_layout(n: int, block: int) -> list[tuple[int, int, int, int, int]]:
    """(level, bag l, child width, ranks covered, samples) of all prefix bags on the leftmost path."""
    out = []
    for level, width, _ in G.btree_levels(n, block)[1:]:
        child = width // block
        children = -(-min(n, width) // child)
        for l in range(0, max(1, math.ceil(math.log2(max(children, 2)))) + 1):
            out.append((level, l, child, min(n, child * 2**l, width), 2**l * block))
            if child * 2**l >= min(n, width):
                break
    return out


#: Samples of a bag that are drawn in one stretch, and bits of a random key that name its share of a bag.
STRETCH, SHARE_BITS = 4096, 12


def _spread(rows: DataFrame, *keys: str) -> DataFrame:
    """Few rows from which many are exploded, on all tasks: by a number, as without one they would be joined into one."""
    return rows.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)


def _child_size() -> Column:
    return F.least(F.col("child_width"), F.col("covered") - F.col("child") * F.col("child_width"))


def _child_sample(seed) -> Column:
    """Rank of sample child_pos of a child's pool."""
    pool = F.concat_ws("/", "bag_id", F.col("generation").cast("string"), F.col("child").cast("string"))
    return (F.col("child") * F.col("child_width") + 1 + below(_child_size(), seed, pool, "childpool", F.col("child_pos"))).cast("long")


def bag_rows(bags: DataFrame, seed) -> DataFrame:
    """Fill bags (bag_id, child width, covered, samples, generation): each sample picks a child by its share, then takes
    that child's next pool sample, so a child's samples serve one place only. Adds pos, child, child_pos, rank."""
    cut = _spread(bags.withColumn("from_", F.explode(F.expr(f"sequence(1L, samples, {STRETCH}L)"))), "bag_id", "generation", "from_")
    rows = cut.withColumn("pos", F.explode(F.sequence("from_", F.least(F.col("from_") + (STRETCH - 1), F.col("samples"))))).drop("from_")
    v = below(F.col("covered"), seed, F.col("bag_id"), F.concat(F.lit("bag"), F.col("generation").cast("string")), F.col("pos"))
    rows = rows.withColumn("child", F.floor(v / F.col("child_width")).cast("long"))
    rows = rows.withColumn("child_pos", F.row_number().over(Window.partitionBy("bag_id", "generation", "child").orderBy("pos")).cast("long"))
    return rows.withColumn("rank", _child_sample(seed))


def refill(asked: DataFrame, seed) -> DataFrame:
    """Bags filled with what is asked of their children (bag_id, generation, child width, covered, child, taken): pools of
    the children are built, their next clean samples taken, and each bag's samples put in random order and stored.

    A pool holds a sample for each rank of its child; when it runs out, it is built anew. Adds child_pos, the sample's
    number over the pool's generations, rank and pos, its place in the bag. No bag is ordered in one task: shares of the
    random keys are counted, and only within a share are keys sorted.
    """
    asked = stored(asked, "asked")
    bag, child = ["bag_id", "generation"], ["bag_id", "generation", "child"]
    built = _spread(asked.withColumn("size", _child_size()), *child).withColumn("pool_generation", F.explode(F.expr("sequence(1L, (taken + size - 1) div size)")))
    built = built.withColumn("pool_pos", F.explode(F.expr("sequence(1L, size)"))).withColumn("child_pos", F.expr("(pool_generation - 1) * size + pool_pos"))
    pools = stored(built.select(*child, "pool_generation", "pool_pos", "child_pos", _child_sample(seed).alias("rank")), "pools")
    got = asked.drop("child_width", "covered").join(pools.drop("pool_generation", "pool_pos"), child).filter("child_pos <= taken")
    u = u60(seed, F.col("bag_id"), F.concat(F.lit("perm"), F.col("generation").cast("string")), F.concat_ws(":", F.col("child").cast("string"), F.col("child_pos").cast("string")))
    keyed = got.withColumn("u_", u).withColumn("share_", F.shiftright("u_", 60 - SHARE_BITS))
    sizes = keyed.groupBy(*bag, "share_").agg(F.count("*").alias("m_"))
    upto = F.sum("m_").over(Window.partitionBy(*bag).orderBy("share_").rowsBetween(Window.unboundedPreceding, 0))
    met = keyed.join(sizes.select(*bag, "share_", (upto - F.col("m_")).alias("before_")), [*bag, "share_"])
    place = F.col("before_") + F.row_number().over(Window.partitionBy(*bag, "share_").orderBy("u_", "child", "child_pos"))
    return stored(met.withColumn("pos", place.cast("long")).drop("u_", "share_", "before_"), "bags")


def tree_table(spark: SparkSession, n: int, children: list[int]) -> DataFrame:
    """level, child_no, rank_lo, rank_hi, n of the tree whose nodes are split by the next child size, the last child
    taking the rest; each level is exploded from the one above."""
    at = spark.createDataFrame([(0, 0, 1, n)], "level int, child_no long, rank_lo long, rank_hi long")
    out = at
    for i, width in enumerate(children, 1):
        kids = F.greatest(F.expr(f"(rank_hi - rank_lo + 1) div {width}L"), F.lit(1).cast("long"))
        j = at.withColumn("kids", kids).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("kids") - 1)))
        lo = F.col("rank_lo") + F.col("j") * width
        at = j.select(F.lit(i).alias("level"), F.col("j").alias("child_no"), lo.alias("rank_lo"), F.when(F.col("j") == F.col("kids") - 1, F.col("rank_hi")).otherwise(lo + width - 1).alias("rank_hi"))
        out = out.unionByName(at)
    return out.withColumn("n", F.col("rank_hi") - F.col("rank_lo") + 1)


def child_tree(children: DataFrame) -> DataFrame:
    """cit_level, cit_node, n, children of the binary tree over a node's children (node from 0, n), up to its root."""
    top = children.agg(F.max("node")).first()[0] or 0  # one row; the root is where the last child's number has no bit left
    at = children.withColumn("cit_level", F.explode(F.sequence(F.lit(0), F.lit(top.bit_length()))))
    return at.groupBy("cit_level", F.floor(F.col("node") / F.pow(F.lit(2), F.col("cit_level"))).cast("long").alias("cit_node")).agg(F.sum("n").alias("n"), F.count("*").alias("children"))

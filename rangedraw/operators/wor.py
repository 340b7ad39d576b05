"""Drawing without replacement, by the reduction to draws with replacement and its variants."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions.entropy import u60
from rangedraw.operators.draws import ROUNDS, draw_by_rank, numbered
from rangedraw.session import stored


def first_distinct(draws: DataFrame, t: DataFrame) -> DataFrame:
    """Of draws (query_id, draw_no, rank) the first t distinct ranks by draw_no; t has (query_id, t)."""
    once = draws.groupBy("query_id", "rank").agg(F.min("draw_no").alias("draw_no"))
    order = Window.partitionBy("query_id").orderBy("draw_no")
    return once.join(t.select("query_id", "t"), "query_id").withColumn("place", F.row_number().over(order).cast("long")).filter("place <= t").drop("t")


def wor_continue(req: DataFrame, seed, wr=None, stream: str = "wr") -> DataFrame:
    """One stream of draws goes on until t are distinct; asks for 2t, then doubles for requests still short. A request for
    more than its range holds is an error."""
    wr = wr or (lambda r: draw_by_rank(r, seed, stream))
    left, factor = refuse_short(req).filter("t > 0"), 2
    out = None
    for _ in range(ROUNDS):
        got = first_distinct(wr(left.withColumn("t", F.col("t") * factor)), left)
        full = got.groupBy("query_id").agg(F.count("*").alias("have")).join(left, "query_id").filter("have = t").select("query_id")
        done = got.join(full, "query_id", "left_semi")
        out = done if out is None else out.unionByName(done)
        left = left.join(full, "query_id", "left_anti")
        if left.isEmpty():
            return out
        factor *= 2
    raise RuntimeError(f"requests are short of different draws after {ROUNDS} rounds of doubled draws")


def wor_restart(req: DataFrame, seed, rounds: int = 8) -> DataFrame:
    """Rounds of 2t draws; the first round with t distinct ones answers, failed rounds are thrown away whole.

    Requests that fail all rounds (t is then near k) read their range as wor_dense does, as round rounds + 1.
    """
    req = refuse_short(req).filter("t > 0")
    tries = req.withColumn("round", F.explode(F.sequence(F.lit(1), F.lit(rounds)))).withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), 2 * F.col("t"))))
    drawn = tries.withColumn("rank", F.col("rank_lo") + u60(seed, F.col("query_id"), "wrr", F.col("i"), F.col("round")) % F.col("k"))
    once = drawn.groupBy("query_id", "t", "round", "rank").agg(F.min("i").alias("draw_no"))
    ordered = once.withColumn("place", F.row_number().over(Window.partitionBy("query_id", "round").orderBy("draw_no")).cast("long")).withColumn("have", F.count("*").over(Window.partitionBy("query_id", "round")))
    good = ordered.filter("have >= t and place <= t").withColumn("first", F.min("round").over(Window.partitionBy("query_id"))).filter("round = first")
    good = stored(good.select("query_id", "round", "draw_no", "place", "rank"), "rounds")
    left = stored(req.join(good.select("query_id").distinct(), "query_id", "left_anti").select("query_id", "rank_lo", (F.col("rank_lo") + F.col("k") - 1).alias("rank_hi"), "k", "t"), "failed")
    # Blocks first, then their ranks: no row is asked to hold a whole range.
    blocks = left.select(F.explode(F.sequence(F.floor(F.col("rank_lo") / BLOCK_RANKS), F.floor(F.col("rank_hi") / BLOCK_RANKS))).alias("b")).distinct()
    ranks = blocks.select(F.explode(F.sequence(F.col("b") * BLOCK_RANKS, (F.col("b") + 1) * BLOCK_RANKS - 1)).alias("rank"))
    dense = wor_dense(ranks, left, seed)
    return good.unionByName(dense.select("query_id", F.lit(rounds + 1).alias("round"), F.col("place").alias("draw_no"), "place", "rank"))


#: Ranks of a block by which windows meet points, and bits of a random key that name its share.
BLOCK_RANKS, SHARE_BITS = 1 << 20, 12


def wor_dense(points: DataFrame, req: DataFrame, seed) -> DataFrame:
    """For t > k/2: the range is read and the t smallest random keys stay. points has rank.

    Windows meet points by blocks of ranks. Keys fall into 2^SHARE_BITS shares of equal chance; the counts of the shares
    tell which ones are in whole, and only within a share are keys sorted, so no request is sorted in one task.
    """
    windows = req.filter("k >= t and k > 0").select("query_id", "rank_lo", "rank_hi", "t").withColumn("block", F.explode(F.sequence(F.floor(F.col("rank_lo") / BLOCK_RANKS), F.floor(F.col("rank_hi") / BLOCK_RANKS))))
    inside = points.withColumn("block", F.floor(F.col("rank") / BLOCK_RANKS)).join(windows, "block").filter(F.col("rank").between(F.col("rank_lo"), F.col("rank_hi")))
    keyed = inside.withColumn("u", u60(seed, F.col("query_id"), "dense", F.col("rank"))).withColumn("share", F.shiftright("u", 60 - SHARE_BITS))
    sizes = keyed.groupBy("query_id", "share").agg(F.count("*").alias("m"))
    upto = F.sum("m").over(Window.partitionBy("query_id").orderBy("share").rowsBetween(Window.unboundedPreceding, 0))
    met = keyed.join(sizes.withColumn("before", upto - F.col("m")).drop("m"), ["query_id", "share"]).filter("before < t")
    placed = met.withColumn("place", (F.col("before") + F.row_number().over(Window.partitionBy("query_id", "share").orderBy("u", "rank"))).cast("long"))
    return placed.filter("place <= t").select("query_id", "place", "rank")


def refuse_short(req: DataFrame, on_short: str = "error") -> DataFrame:
    """Requests with t > k: an error, or all of the range."""
    if on_short == "all":
        return req.withColumn("t", F.least("t", "k"))
    return req.withColumn("t", F.when(F.col("t") <= F.col("k"), F.col("t")).otherwise(F.raise_error(F.lit("more draws than points")).cast("long")))


def permute(draws: DataFrame, seed, stream: str = "perm") -> DataFrame:
    """Adds pos: a uniformly random order of each request's draws."""
    u = u60(seed, F.col("query_id"), stream, F.col("draw_no"))
    return draws.withColumn("pos", F.row_number().over(Window.partitionBy("query_id").orderBy(u, "draw_no")).cast("long"))


def bernoulli_levels(points: DataFrame, levels: int, seed) -> DataFrame:
    """rank, level: level i keeps every point with probability 2^-i, each level by hashes of its own."""
    each = points.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    return each.filter(u60(seed, F.col("level").cast("string"), "level", F.col("rank")) < F.expr("shiftleft(1L, 60 - level)")).select("level", "rank")


def levels_of(n: int) -> int:
    """ceil(log2 n): no request on n points asks for a deeper level."""
    return max(n - 1, 0).bit_length()


def draw_levels(levels: DataFrame, req: DataFrame, deepest: int) -> DataFrame:
    """The level-set answer: the stored sample of the level that should hold t or more. Repeats give the same rows.

    levels holds the levels 0..deepest; a request for a level beyond them is an error.
    """
    level = F.greatest(F.floor(F.log2(F.col("k") / F.col("t"))) - 1, F.lit(0)).cast("int")
    held = F.when(F.col("level") <= deepest, F.col("level")).otherwise(F.raise_error(F.lit("no such level is stored")).cast("int"))
    asked = req.filter("k > 0 and t > 0").withColumn("level", level).withColumn("level", held)
    return levels.join(F.broadcast(asked), "level").filter(F.col("rank").between(F.col("rank_lo"), F.col("rank_hi"))).select("query_id", "level", "rank")


__all__ = ["bernoulli_levels", "draw_levels", "first_distinct", "levels_of", "numbered", "permute", "refuse_short", "wor_continue", "wor_dense", "wor_restart"]

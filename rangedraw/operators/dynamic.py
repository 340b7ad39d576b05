"""Inserts and deletes: node arrays kept dense by swap-delete, and the counts that trigger splits, merges, rebuilds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def event_ops(events: DataFrame) -> DataFrame:
    """seq, op, key, event_id: every event inserts its value; an error also deletes the same user's previous event."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    prev = events.withColumn("gone", F.lag("event_id").over(order)).withColumn("gone_key", F.lag("value").over(order))
    ins = prev.select((2 * F.col("event_id")).alias("seq"), F.lit("I").alias("op"), F.col("value").alias("key"), "event_id")
    dele = prev.filter("event_type = 'error' and gone is not null").select((2 * F.col("event_id") + 1).alias("seq"), F.lit("D").alias("op"), F.col("gone_key").alias("key"), F.col("gone").alias("event_id"))
    return ins.unionByName(dele)


def live_points(ops: DataFrame) -> DataFrame:
    """Elements that were inserted and not deleted."""
    return ops.filter("op = 'I'").join(ops.filter("op = 'D'").select("event_id"), "event_id", "left_anti").select("event_id", "key")


def path_sizes(ops: DataFrame, leaf: int = 64, fan: int = 8, least: int = 1) -> DataFrame:
    """level, node, n: sizes of the arrays of all nodes on the elements' paths, from leaves of so many ids up to the
    level that has one node, and at least so many levels; inserts count 1, deletes -1, and empty nodes are left out."""
    ends = ops.agg(F.min("event_id").alias("lo"), F.max("event_id").alias("hi")).first()
    widths = [leaf]
    # Rounded towards zero as by div, so that ids on both sides of zero meet as well.
    while len(widths) < least or ends.lo is not None and int(ends.lo / widths[-1]) != int(ends.hi / widths[-1]):
        widths.append(widths[-1] * fan)
    path = F.explode(F.array(*[F.struct(F.lit(i).alias("level"), F.expr(f"event_id div {w}").alias("node")) for i, w in enumerate(widths)]))
    at = ops.select(path.alias("x"), F.when(F.col("op") == "I", 1).otherwise(-1).alias("d")).groupBy("x.level", "x.node").agg(F.sum("d").alias("n"))
    return at.filter("n > 0")


def swap_delete(arrays: DataFrame, deleted: DataFrame, array_cols: tuple[str, ...] = ("node",)) -> DataFrame:
    """arrays (node, pos, event_id) after deleting elements: holes among the first m' places are filled by the survivors
    beyond m', the lowest hole by the first of them; all other places stay."""
    marked = arrays.join(deleted.select("event_id", F.lit(True).alias("dead")), "event_id", "left")
    sizes = marked.groupBy(*array_cols).agg(F.count(F.when(F.col("dead").isNull(), 1)).alias("left"))
    m = marked.join(sizes, list(array_cols))
    keep = m.filter("dead is null and pos <= left").select(*array_cols, "pos", "event_id")
    number = Window.partitionBy(*array_cols).orderBy("pos")
    holes = m.filter("dead and pos <= left").select(*array_cols, "pos", F.row_number().over(number).alias("r"))
    movers = m.filter("dead is null and pos > left").select(*array_cols, "event_id", F.row_number().over(number).alias("r"))
    return keep.unionByName(holes.join(movers, [*array_cols, "r"]).select(*array_cols, "pos", "event_id"))


def band_report(counts: DataFrame, s: int) -> DataFrame:
    """chunk counts with the step that a chunk needs: split above s, merge below s / 2."""
    return counts.withColumn("flag", F.when(F.col("n") > s, "split").when(2 * F.col("n") < s, "merge").otherwise("ok"))

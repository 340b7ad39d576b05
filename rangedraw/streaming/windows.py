"""Draws over arriving events, where one plan serves a table and each batch, and node arrays kept dense over a stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.window import Window

from rangedraw.functions.entropy import u60

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream over a folder of event files; rows without id or time are no events."""
    rows = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.filter("event_id is not null and ts is not null")


def daily_draw(events: DataFrame, t: int, seed) -> DataFrame:
    """day, event_id: t events of every day without replacement, those of least (random key, id).

    The rank filter is applied in each task before the shuffle as well (window group limit), so a day with a third of
    all events sends t rows a task.
    """
    rows = events.select(F.date_trunc("day", "ts").alias("day"), "event_id").withColumn("k", u60(seed, "day", "tumble", F.col("event_id")))
    order = Window.partitionBy("day").orderBy("k", "event_id")
    return rows.withColumn("r", F.row_number().over(order)).filter(F.col("r") <= t).select("day", "event_id")


def keep_daily_draw(events: DataFrame, t: int, seed, path: str, checkpoint: str) -> StreamingQuery:
    """Keep each day's draw up to date under path/<batch>, from t rows a day and the new batch alone.

    Keys depend on ids only, so the draw of the old draw and the new rows is the draw of all rows; a batch that runs
    again after a lost driver writes the same folder again.
    """
    spark = events.sparkSession

    def merge(batch: DataFrame, number: int) -> None:
        rows = batch.select("event_id", "ts")
        if number > 0:
            old = spark.read.parquet(f"{path}/{number - 1}")
            rows = rows.unionByName(old.select("event_id", F.col("day").alias("ts")))
        daily_draw(rows.dropDuplicates(["event_id"]), t, seed).write.mode("overwrite").parquet(f"{path}/{number}")

    return events.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


SWAP_OUT = "node long, op string, event_id long, pos long"
SWAP_STATE = "members array<long>"


def swap_deletes(ops: DataFrame, node_width: int) -> DataFrame:
    """node, op, event_id, pos of a stream of ops (seq, op, event_id): the cell of a node's array that every op wrote.

    A node is a run of so many ids, whose live ids are its state, in the order of their places; so the state is bounded
    by the width. An insert writes the first free place ('I'); a delete moves the last id into the hole ('M'), or only
    drops the last place ('D', with the place that is free now). Ops of a batch are taken by seq. Ids that are there
    already, or not there to be deleted, change nothing.
    """

    def apply(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        members = list(state.get[0]) if state.exists else []
        place = {e: i for i, e in enumerate(members)}
        out = []
        for op, event in pd.concat(list(parts)).sort_values("seq")[["op", "event_id"]].itertuples(index=False):
            if op == "I" and event not in place:
                place[event] = len(members)
                members.append(event)
                out.append((key[0], "I", event, len(members)))
            elif op == "D" and event in place:
                hole, last = place.pop(event), members.pop()
                if last != event:
                    members[hole], place[last] = last, hole
                out.append((key[0], "D" if last == event else "M", last, hole + 1))
        state.update((members,))
        yield pd.DataFrame(out, columns=["node", "op", "event_id", "pos"])

    at = ops.filter("event_id is not null and op in ('I', 'D')").withColumn("node", F.expr(f"event_id div {node_width}"))
    return at.groupBy("node").applyInPandasWithState(apply, SWAP_OUT, SWAP_STATE, "append", GroupStateTimeout.NoTimeout)

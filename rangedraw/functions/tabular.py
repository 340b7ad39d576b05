"""Functions for SQL users and for groups: attempts as rows, a search by pandas, chi square of a group."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from rangedraw.session import ship


class DrawAttempts:
    """draw_attempts(seed, query_id, stream, first, last): attempt and its 60 bits."""

    def eval(self, seed: str, query_id: str, stream: str, first: int, last: int):
        for i in range(first, last + 1):
            yield i, int(hashlib.md5(f"{seed}|{query_id}|{stream}|{i}|0".encode()).hexdigest()[:15], 16)


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.udtf.register("draw_attempts", F.udtf(DrawAttempts, returnType="attempt long, u long"))


def locate_chunk(starts: list[float]):
    """A pandas function of keys: the last chunk that starts before each, -1 where none does. starts are the chunks' first
    keys in order, for directories small enough to be sent along."""
    import numpy as np

    edges = np.array(starts)

    @F.pandas_udf(LongType())
    def at(x: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, x.to_numpy(), "left") - 1)

    return at


@F.pandas_udf(LongType())
def chi_milli(n: pd.Series) -> int:
    """Thousandths of chi square against equal shares, of a group's counts."""
    total, square = int(n.sum()), int((n.astype("int64") ** 2).sum())
    return (1000 * (len(n) * square - total * total)) // total if total else 0


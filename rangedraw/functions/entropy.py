"""The one source of randomness: a keyed hash, the same in Spark and in any SQL engine with md5.

A draw is named by (seed, query, stream, index, attempt). Hashes do not depend on partitions, retries or re-planning,
so a rejected draw stays rejected, and two queries with different ids never share a draw.
"""

from __future__ import annotations

import secrets

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 60


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


def u60(seed, query_id, stream, index, attempt=0) -> Column:
    """60 uniform bits as BIGINT."""
    text = F.concat_ws("|", *[_col(x).cast("string") for x in (seed, query_id, stream, index, attempt)])
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def below(m, seed, query_id, stream, index) -> Column:
    """Uniform in [0, m): hashes beyond the largest multiple of m are passed over. All of four attempts passed over, a
    chance of (m / 2^60)^4, is an error, so that what is drawn is exactly uniform."""
    m = _col(m).cast("long")
    # 2^60 mod m, by longs alone: 2^60 - 1 fits.
    edge = F.lit((1 << BITS) - 1) - (F.lit((1 << BITS) - 1) % m + 1) % m
    tries = [u60(seed, query_id, stream, index, a) for a in range(4)]
    picked = F.raise_error(F.lit("four hashes were passed over")).cast("long")
    for u in reversed(tries):
        picked = F.when(u <= edge, u).otherwise(picked)
    return picked % m


def fresh_seed() -> str:
    """A seed that no other session has: answers to repeated requests then differ."""
    return secrets.token_hex(16)

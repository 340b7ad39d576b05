"""Ranked store: points in key order with global ranks, and the directory of its chunks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.session import stored

#: Least points of a directory chunk, and most chunks: beyond CHUNK * CHUNKS points the chunks grow.
CHUNK, CHUNKS = 1024, 1_000_000
#: Least points of a bucket, which is a folder of its own, and most buckets.
BUCKET, BUCKETS = 1 << 20, 10_000
#: Pieces of the key range in which ends of requests are looked up side by side.
PIVOTS = 1000


@dataclass
class RangeStore:
    points: DataFrame  # rank, key, chunk_id, bucket, then the id columns
    directory: DataFrame  # chunk_id, rank_lo, rank_hi, n, key_lo, key_hi
    n: int
    ids: tuple[str, ...]
    chunk: int
    per_bucket: int  # chunks in a bucket

    def bucket_of(self, rank: Column) -> Column:
        return F.floor((rank - 1) / (self.chunk * self.per_bucket)).cast("int")

    def pruned(self, rows: DataFrame, bucket: Column) -> DataFrame:
        """The points of the buckets that rows ask for; the buckets are named in the scan, so no other folder is read."""
        if self.n <= self.chunk * self.per_bucket:
            return self.points
        wanted = sorted(r.b for r in rows.select(bucket.alias("b")).distinct().collect())  # at most BUCKETS numbers
        return self.points.filter(F.col("bucket").isin(wanted) if wanted else F.lit(False))


def build_ranked(df: DataFrame, key: str, ids: tuple[str, ...], chunk: int | None = None) -> RangeStore:
    """Rank the points of df by (key, ids). Null and NaN keys are no points. One range shuffle, and a number a task; the
    ranks are written once, in folders of consecutive ranks."""
    rows = df.select(F.col(key).alias("key"), *ids).filter(F.col("key").isNotNull())
    if dict(rows.dtypes)["key"] in ("double", "float"):
        rows = rows.filter(~F.isnan("key"))
    # Written before it is counted: range bounds are sampled anew whenever a plan runs.
    sorted_rows = rows.repartitionByRange("key", *ids).sortWithinPartitions("key", *ids)
    placed = stored(sorted_rows.select("*", F.spark_partition_id().alias("part"), (F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)) + 1).alias("at")), "placed")
    per_part = placed.groupBy("part").agg(F.count("*").alias("m"))
    base = stored(per_part.select("part", (F.sum("m").over(Window.orderBy("part")) - F.col("m")).alias("base"), "m"), "bases")  # a row a task
    n = base.agg(F.coalesce(F.sum("m"), F.lit(0)).alias("n")).first().n
    chunk = chunk or max(CHUNK, -(-n // CHUNKS))
    per_bucket = max(-(-BUCKET // chunk), -(-n // (chunk * BUCKETS)))
    points = placed.join(F.broadcast(base.drop("m")), "part").withColumn("rank", F.col("base") + F.col("at")).drop("part", "at", "base")
    points = points.withColumn("chunk_id", F.floor((F.col("rank") - 1) / chunk).cast("long")).withColumn("bucket", F.floor(F.col("chunk_id") / per_bucket).cast("int"))
    points = stored(points, "points", ["bucket"] if n > chunk * per_bucket else None)
    directory = stored(points.groupBy("chunk_id").agg(F.min("rank").alias("rank_lo"), F.max("rank").alias("rank_hi"), F.count("*").alias("n"), F.min("key").alias("key_lo"), F.max("key").alias("key_hi")), "directory")
    return RangeStore(points, directory, n, tuple(ids), chunk, per_bucket)


def asof_chunk(store: RangeStore, ends: DataFrame) -> DataFrame:
    """ends (query_id, side, x) with chunk_id: the last chunk that starts before x (side lo) or not after x (side hi).

    Chunk starts at even steps cut the keys into cells; the windows run over the starts and the ends of one cell. An end
    that meets a cut exactly goes to the cell in which its chunk starts.
    """
    step = max(1, -(-store.n // (store.chunk * PIVOTS)))
    cuts = store.directory.filter(F.col("chunk_id") % step == 0).agg(F.array_sort(F.collect_set("key_lo")).alias("cuts"))  # one row
    starts = store.directory.select(F.lit(None).cast("string").alias("query_id"), F.lit(1).alias("tie"), F.col("key_lo").alias("x"), "chunk_id", "rank_lo")
    asks = ends.select("query_id", F.when(F.col("side") == "lo", 0).otherwise(2).alias("tie"), "x", F.lit(None).cast("long").alias("chunk_id"), F.lit(None).cast("long").alias("rank_lo"))
    both = starts.unionByName(asks).join(F.broadcast(cuts))
    cell = F.size(F.filter("cuts", lambda c: F.when(F.col("tie") == 0, c < F.col("x")).otherwise(c <= F.col("x"))))
    order = Window.partitionBy("cell").orderBy("x", "tie", "chunk_id").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("cell", cell).drop("cuts").withColumn("c", F.last("chunk_id", True).over(order)).withColumn("r", F.last("rank_lo", True).over(order)).filter("query_id is not null")
    return found.select("query_id", F.when(F.col("tie") == 0, "lo").otherwise("hi").alias("side"), "x", F.col("c").alias("chunk_id"), F.col("r").alias("rank_lo"))


def range_count(store: RangeStore, requests: DataFrame) -> DataFrame:
    """requests (query_id, lo, hi, ...) with rank_lo, rank_hi, k; a null end is unbounded. k = 0 keeps its row.

    Only the chunks that hold an end are read; within a chunk points and ends are sorted together and counted once, so
    neither many requests on one chunk nor many points meet all of the other.
    """
    kind = dict(store.points.dtypes)["key"]
    ends = requests.select("query_id", F.lit("lo").alias("side"), F.col("lo").cast(kind).alias("x")).union(requests.select("query_id", F.lit("hi").alias("side"), F.col("hi").cast(kind).alias("x"))).filter("x is not null")
    at = stored(asof_chunk(store, ends), "ends")
    near = store.pruned(at.filter("chunk_id is not null"), F.floor(F.col("chunk_id") / store.per_bucket).cast("int"))
    points = near.select("chunk_id", F.col("key").alias("x")).join(at.select("chunk_id").distinct(), "chunk_id", "left_semi")
    none = [F.lit(None).cast(t).alias(c) for c, t in (("query_id", "string"), ("rank_lo", "long"))]
    both = points.select("chunk_id", "x", F.lit(1).alias("tie"), *none).unionByName(at.select("chunk_id", "x", F.when(F.col("side") == "lo", 0).otherwise(2).alias("tie"), "query_id", "rank_lo"))
    order = Window.partitionBy("chunk_id").orderBy("x", "tie").rowsBetween(Window.unboundedPreceding, 0)
    counted = both.withColumn("c", F.count(F.when(F.col("tie") == 1, 1)).over(order)).filter("query_id is not null")
    before = counted.select("query_id", "tie", (F.coalesce(F.col("rank_lo") - 1, F.lit(0)) + F.col("c")).alias("v"))
    wide = before.groupBy("query_id").agg(F.max(F.when(F.col("tie") == 0, F.col("v"))).alias("below"), F.max(F.when(F.col("tie") == 2, F.col("v"))).alias("upto"))
    out = requests.join(wide, "query_id", "left").withColumn("rank_lo", (F.coalesce("below", F.lit(0)) + 1).cast("long")).withColumn("rank_hi", F.coalesce("upto", F.lit(store.n)).cast("long"))
    # A batch of requests is small and is read many times by what follows.
    return stored(out.drop("below", "upto").withColumn("k", F.greatest(F.col("rank_hi") - F.col("rank_lo") + 1, F.lit(0))), "requests")


def fetch(store: RangeStore, draws: DataFrame) -> DataFrame:
    """draws (..., rank) with key and ids. Equal ranks are fetched once, so t much larger than k causes no skew; only the
    folders that hold a drawn rank are read."""
    wanted = draws.select("rank").distinct()
    found = wanted.join(store.pruned(draws, store.bucket_of(F.col("rank"))).drop("chunk_id", "bucket"), "rank")
    return draws.join(found, "rank")

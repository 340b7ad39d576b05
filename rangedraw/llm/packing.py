"""Shortest-pack-first packing of token sequences over the histogram of their lengths.

Documents are cut into full sequences and one rest each. Of the rests only the histogram comes to the driver (at most
max_len rows). Lengths are placed longest first: the packs with the least in them take the next length while it fits,
else new packs open; packs alike are one pattern with a count. Every (length, rank within the length) then names one
place in one pattern, so a join by length and rank places all pieces. Every piece carries its ids to its place, as
little-endian unsigned 32-bit integers.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.llm.tokens import encoder, parts
from rangedraw.session import ship, stored, tasks_for

PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long"
TYPES = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int64())


def plan_packs(histogram: dict[int, int], max_len: int) -> list[tuple[tuple[int, ...], int]]:
    """(lengths in a pack, number of such packs); together they hold the histogram exactly."""
    open_packs: list[tuple[int, int, tuple[int, ...], int]] = []  # (filled, tie, lengths, count)
    done: list[tuple[tuple[int, ...], int]] = []
    tie = 0
    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        if not 0 < length <= max_len:
            raise ValueError(f"length {length} is outside 1..{max_len}")
        grown = []
        while left and open_packs and open_packs[0][0] + length <= max_len:
            filled, _, lengths, count = heapq.heappop(open_packs)
            used = min(count, left)
            left -= used
            tie += 1
            grown.append((filled + length, tie, (*lengths, length), used))
            if used < count:
                tie += 1
                heapq.heappush(open_packs, (filled, tie, lengths, count - used))
            if not left or not open_packs or open_packs[0][0] + length > max_len:
                # What has just grown may take the same length again.
                for g in grown:
                    heapq.heappush(open_packs, g)
                grown = []
        for g in grown:
            heapq.heappush(open_packs, g)
        if left:
            per = max_len // length  # further packs of this one length alone
            full, rest = divmod(left, per)
            for lengths, count in (((length,) * per, full), ((length,) * rest, 1 if rest else 0)):
                if count:
                    tie += 1
                    heapq.heappush(open_packs, (length * len(lengths), tie, lengths, count))
        while open_packs and open_packs[0][0] == max_len:
            _, _, lengths, count = heapq.heappop(open_packs)
            done.append((lengths, count))
    return done + [(lengths, count) for _, _, lengths, count in open_packs]


def places(patterns: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, ranks, first sequence, offset): rank r of the length is in sequence first + r - first rank."""
    used: dict[int, int] = {}
    out, sequence = [], 0
    for lengths, count in patterns:
        offset = 0
        for length in lengths:
            rank = used.get(length, 0)
            out.append((length, rank, count, sequence, offset))
            used[length], offset = rank + count, offset + length
        sequence += count
    return out


def token_pieces(docs: DataFrame, tokenizer: str, max_len: int, end_id: int) -> DataFrame:
    """Pieces of at most max_len ids: whole sequences from the start, then the rest. Null texts count as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, end = encoder(tokenizer).encode, end_id.to_bytes(4, "little")
        for batch in batches:
            doc_ids = batch.column(0).to_pylist()
            for lo, texts in parts(batch.column(1)):
                rows = []
                for d, ids in zip(doc_ids[lo : lo + len(texts)], encode(texts)):
                    ids += end
                    n = len(ids) // 4
                    rows += [(d, s, min(max_len, n - s), ids[4 * s : 4 * (s + max_len)], n) for s in range(0, n, max_len)]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), TYPES)], ["doc_id", "start", "length", "ids", "doc_tokens"])

    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, PIECES)


def pack_pieces(pieces: DataFrame, max_len: int, share: int = 1000, shares_most: int = 100_000) -> DataFrame:
    """Add sequence_id and offset to stored pieces. Pieces alike in every column take each other's places freely."""
    spark = pieces.sparkSession
    histogram = {r.length: r.n for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most max_len rows
    # A length may hold a third of all pieces, so ranks are counted within salted shares of so many pieces, and shifted.
    share = max(share, sum(histogram.values()) // shares_most)
    salts = spark.createDataFrame([(k, -(-n // share)) for k, n in histogram.items()] or [(0, 1)], "length long, salts long")
    spread = pieces.join(F.broadcast(salts), "length").withColumn("salt", F.pmod(F.xxhash64("doc_id", "start", "ids"), "salts")).drop("salts")
    shares = spread.repartition(tasks_for(pieces), "length", "salt")
    counts = spread.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = counts.withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).drop("n")
    table = places(plan_packs(histogram, max_len))
    slots = spark.createDataFrame(table or [(0, 0, 0, 0, 0)], "length long, lo long, n long, first long, offset long")
    own = Window.partitionBy("length", "salt").orderBy("doc_id", "start", "ids", "doc_tokens")
    ranked = shares.withColumn("rank", F.row_number().over(own) - 1)
    # A row for each share, at most shares_most and max_len more; and a few places for each length.
    ranked = ranked.join(F.broadcast(before), ["length", "salt"]).withColumn("rank", F.col("rank") + F.col("before"))
    hit = (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("lo") + F.col("n"))
    return ranked.join(F.broadcast(slots), "length").filter(hit).select("doc_id", "start", "length", "ids", "doc_tokens", (F.col("first") + F.col("rank") - F.col("lo")).alias("sequence_id"), "offset")


def pack_documents(docs: DataFrame, tokenizer: str, max_len: int = 1024, end_id: int = 0) -> DataFrame:
    """Pack all documents (doc_id, text); see token_pieces and pack_pieces. An empty table gives no row."""
    # Ids leave half of their bytes empty, which zstd takes out and Spark's usual codec does not.
    return pack_pieces(stored(token_pieces(docs, tokenizer, max_len, end_id), "pieces", codec="zstd"), max_len)

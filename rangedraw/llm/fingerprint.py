"""Improbable-feature digests of documents, compared by Bloom-filter overlap.

Every WINDOW-byte window of a text has an entropy; over the whole corpus the entropies have a histogram, and a window
is the more improbable the rarer its entropy is. A window that is the leftmost rarest of at least POPULAR of the
stretches of WINDOW consecutive windows is a feature. Features go into Bloom filters of BITS bits, PER_FILTER to each,
chained in text order. Two digests are as like as their filters' overlaps beyond what chance would give.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rangedraw.session import ship, stored, tasks_for

WINDOW, POPULAR = 64, 16
BITS, HASHES, PER_FILTER = 2048, 5, 128
LEVELS = 1000
_SCALE = 1 << 20
_G = np.array([round(_SCALE * n * np.log2(n)) if n else 0 for n in range(WINDOW + 1)], np.int64)
_STEP = np.diff(_G)
_CHUNK = 1 << 20


def entropy_levels(data: np.ndarray) -> np.ndarray:
    """Level 0..LEVELS of the entropy of each whole window of the bytes."""
    n = len(data) - WINDOW + 1
    if n < 1:
        return np.empty(0, np.int64)
    before, after = np.zeros(len(data), np.uint8), np.zeros(len(data), np.uint8)
    for lag in range(1, WINDOW):
        same = (data[lag:] == data[:-lag]).view(np.uint8)
        after[:-lag] += same
        before[lag:] += same
    # Sum of n log n over a window's byte counts: one byte leaves on the left, one comes on the right.
    first = _G[np.bincount(data[:WINDOW], minlength=256)].sum()
    change = _STEP[before[WINDOW:]] - _STEP[after[: n - 1]]
    total = np.concatenate(([first], first + np.cumsum(change)))
    top = WINDOW * 6 * _SCALE  # 64 log2 64
    return (top - total) * LEVELS // top


def features(data: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Starts of the selected windows; a text shorter than a window is one feature as a whole."""
    if len(data) < WINDOW:
        return np.zeros(min(1, len(data)), np.int64)
    level = rank[entropy_levels(data)].astype(np.int64)
    n = len(level)
    least, span = (level << 40) + np.arange(n), 1
    while span < WINDOW:
        least[: n - span] = np.minimum(least[: n - span], least[span:]) if n > span else least[: n - span]
        span *= 2
    best = least[: max(1, n - WINDOW + 1)] & ((1 << 40) - 1)
    edge = np.flatnonzero(np.diff(best)) + 1
    at = np.concatenate(([0], edge))
    runs = np.diff(np.concatenate((at, [len(best)])))
    chosen = best[at[runs >= POPULAR]]
    return chosen if len(chosen) else best[at[[int(np.argmax(runs))]]]


def _feature_bits(data: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """(features, HASHES) bit numbers."""
    if len(data) < WINDOW:
        data = np.concatenate((data, np.zeros(WINDOW - len(data), np.uint8)))
    cut = np.lib.stride_tricks.sliding_window_view(data, WINDOW)[starts]
    lanes = np.ascontiguousarray(cut).view("<u8").reshape(len(starts), WINDOW // 8)
    h = np.full(len(starts), 0x243F6A8885A308D3, np.uint64)
    for j in range(WINDOW // 8):
        h = (h ^ lanes[:, j]) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return np.stack([(h >> np.uint64(11 * j)) & np.uint64(BITS - 1) for j in range(HASHES)], axis=1).astype(np.int64)


def digest(text: str, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(filters, BITS/8) bytes and the number of features in each."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    starts = features(data, rank)
    if not len(starts):
        return np.empty((0, BITS // 8), np.uint8), np.empty(0, np.int64)
    bits, which = _feature_bits(data, starts), np.arange(len(starts)) // PER_FILTER
    grid = np.zeros((which[-1] + 1, BITS), np.uint8)
    grid[which[:, None], bits] = 1
    return np.packbits(grid, axis=1), np.bincount(which)


def text_form(d: tuple[np.ndarray, np.ndarray]) -> str:
    filters, counts = d
    return ":".join(f"{int(n)}.{base64.b64encode(f.tobytes()).decode()}" for f, n in zip(filters, counts))


def parse(form: str) -> tuple[np.ndarray, np.ndarray]:
    """The digest that text_form() wrote."""
    parts = [p.split(".", 1) for p in form.split(":")] if form else []
    filters = np.frombuffer(b"".join(base64.b64decode(b) for _, b in parts), np.uint8).reshape(len(parts), BITS // 8)
    return filters, np.array([int(n) for n, _ in parts], np.int64)


def likeness(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """0 to 1: for each filter of the shorter digest the best overlap in the other beyond chance, weighted by its features."""
    (fa, na), (fb, nb) = (a, b) if len(a[1]) <= len(b[1]) else (b, a)
    if not len(na):
        return 1.0 if not len(nb) else 0.0
    ones_a, ones_b = np.bitwise_count(fa).sum(1, dtype=np.int64), np.bitwise_count(fb).sum(1, dtype=np.int64)
    total = 0.0
    for f, n, own in zip(fa, na, ones_a):
        both = np.bitwise_count(fb & f).sum(1, dtype=np.int64)
        chance = own * ones_b / BITS
        most = np.minimum(own, ones_b)
        floor = chance + 0.1 * (most - chance)
        score = np.where(both > floor, (both - floor) / np.maximum(most - floor, 1e-9), 0.0)
        total += float(score.max()) * int(n)
    return min(1.0, total / int(na.sum()))


def _histogram(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    total = np.zeros(LEVELS + 1, np.int64)
    for batch in batches:
        raw = [t.encode("utf-8", "surrogatepass") for t in batch.text]
        for r in raw:
            for lo in range(0, len(r), _CHUNK):
                total += np.bincount(entropy_levels(np.frombuffer(r[lo : lo + _CHUNK + WINDOW - 1], np.uint8)), minlength=LEVELS + 1)
    yield pd.DataFrame({"level": np.flatnonzero(total), "n": total[total > 0]})


def entropy_ranks(docs: DataFrame) -> np.ndarray:
    """Rank of each entropy level, 0 for the rarest that occurs; from the windows of all documents. LEVELS + 1 rows."""
    ship(docs.sparkSession)
    rows = docs.select(F.coalesce("text", F.lit("")).alias("text")).mapInPandas(_histogram, "level int, n long").groupBy("level").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(LEVELS + 1, np.int64)
    for r in rows:
        counts[r.level] = r.n
    rank = np.empty(LEVELS + 1, np.int64)
    rank[np.lexsort((np.arange(LEVELS + 1), counts))] = np.arange(LEVELS + 1)
    return rank


def edited(text: str, following: str) -> str:
    """The last third of the text replaced by as much of the following text's start."""
    n = len(text) // 3
    return text[: len(text) - n] + following[:n]


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every row of docs.

    The next document follows in descending doc_id (ties by text), after the last the first; a table of one row is its
    own next. Null texts are empty: an empty text has an empty fingerprint, which is like empty ones only. A null
    doc_id counts as the smallest.
    """
    spark = docs.sparkSession
    rank = spark.sparkContext.broadcast(entropy_ranks(docs))  # LEVELS + 1 numbers
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    place = F.coalesce("doc_id", F.lit(-(1 << 63)))
    # Ranges of ids from a sketch, as many as the tables' size asks for; each range's largest id is the next of the
    # range above it, so that one document for each range is read twice and texts are shuffled once.
    parts = max(2, tasks_for(docs))
    cuts = sorted(set(base.select(place.alias("p")).approxQuantile("p", [i / parts for i in range(1, parts)], 0.001)))
    cuts = [int(c) for c in cuts]
    part = F.lit(0)
    for i in range(0, len(cuts), 1):
        part = part + (place < cuts[i]).cast("int") if len(cuts) <= 8 else part
    if len(cuts) > 8:
        part = len(cuts) - F.size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c <= place))
    rows = base.withColumn("part", part.cast("int")).withColumn("tie", F.md5("text"))
    top = F.struct(place.alias("p"), F.col("tie"))
    heads = rows.groupBy("part").agg(F.max(top).alias("head")).collect()  # one small row for each range
    if not heads:
        return rows.selectExpr("doc_id", "0L as n_chars", "'' as edited_sha256", "'' as fingerprint", "'' as edited_fingerprint", "0D as near_edited", "0D as near_next")
    order = sorted(r.part for r in heads)
    above = {p: order[i - 1] for i, p in enumerate(order)}  # the first range's head goes to the last range
    halo = spark.createDataFrame([(r.part, r.head.p, r.head.tie, above[r.part]) for r in heads], "part int, p long, tie string, to_part int")
    again = rows.join(F.broadcast(halo), (rows.part == halo.part) & (place == halo.p) & (rows.tie == halo.tie)).select("doc_id", "text", rows.tie, halo.to_part.alias("part")).dropDuplicates(["part", "tie"])
    both = rows.select("doc_id", "text", "tie", "part", F.lit(0).alias("halo")).unionByName(again.select("doc_id", "text", "tie", "part", F.lit(1).alias("halo")))
    dealt = both.repartitionByRange(len(order), "part").sortWithinPartitions("part", "halo", place.desc(), F.desc("tie"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ranks, held, part_now = rank.value, None, None
        for batch in batches:
            out = []
            for doc_id, text, part, is_halo in zip(batch.doc_id.tolist(), batch.text.tolist(), batch.part.tolist(), batch.halo.tolist()):
                own = digest(text, ranks)
                if held is not None and part == part_now:
                    d, before, dig = held
                    new = edited(before, text)
                    other = digest(new, ranks)
                    out.append((d, len(before), hashlib.sha256(new.encode("utf-8", "surrogatepass")).hexdigest(), text_form(dig), text_form(other), likeness(dig, other), likeness(dig, own)))
                held, part_now = (None, part) if is_halo else ((doc_id, text, own), part)
                if len(out) >= 256:
                    yield pd.DataFrame(out, columns=NAMES).astype({"doc_id": "Int64"})
                    out = []
            yield pd.DataFrame(out, columns=NAMES).astype({"doc_id": "Int64"})

    ids = dealt.select("doc_id", "text", "part", "halo")
    return ids.mapInPandas(lambda bs: run(b.astype({"doc_id": "Int64"}) for b in bs), "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


NAMES = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]

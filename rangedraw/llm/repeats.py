"""Exact repeated byte strings across documents: every byte covered by a LENGTH-byte string that also starts earlier.

Windows of LENGTH bytes are dealt by content: the smallest hash among a window's GRAM-byte grams is its anchor, so
equal windows have equal anchors wherever they stand. The windows of one anchor are consecutive: a run. Copies of a run
are told by one hash each, first within a task and then across the corpus; of each content only the first run goes on,
and only where another content of its anchor agrees with it for half of what a window has beside the anchor. Those runs
are fetched and meet in collections, by anchor: each collection's Burrows-Wheeler transform and common prefixes are
built column by column (suffixes.py), and windows whose common prefixes reach LENGTH bytes are equal.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.llm.near_dedup import mix, stream
from rangedraw.llm.suffixes import shared_starts
from rangedraw.session import ship, stored

LENGTH, GRAM = 100, 20
SPREAD = LENGTH - GRAM + 1
#: Windows that are equal agree for SIDE bytes before or after their anchor: two grams.
SIDE = (LENGTH - GRAM) // 2
#: Bytes of a long text that are looked at together; segments overlap by LENGTH - 1 bytes.
SEGMENT = 1 << 22
#: Text bytes whose runs meet in one bucket.
BUCKET_BYTES = 8 << 20
FIRST_ID = -(1 << 63)

_R = np.uint64(0x9E3779B97F4A7C15 | 1)
_T1, _T2 = stream(101, 256), stream(102, 256)
_RUN = np.dtype([("anchor", "<u8"), ("body", "<u8"), ("doc", "<i8"), ("start", "<i8"), ("nth", "<i4"), ("n", "<u2"), ("lead", "<u2"), ("left", "<u2"), ("right", "<u2")])
_SPAN = np.dtype([("start", "<i8"), ("n", "<i4")])


def _power(e: int) -> np.uint64:
    return np.uint64(pow(int(_R), e, 1 << 64))


def rolled(values: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hash of each width consecutive values (uint64, wrapping)."""
    out, done, have, span = None, 0, values, 1
    n = len(values)
    while True:
        if width & span:
            m = n - (done + span) + 1
            part = have[done : done + m]
            out = part[:m].copy() if out is None else out[:m] + part * _power(done)
            done += span
        if done == width:
            return out[: n - width + 1]
        have = have[: len(have) - span] + have[span:] * _power(span)
        span *= 2


def runs_of(data: np.ndarray) -> tuple[np.ndarray, ...]:
    """Of a text of at least LENGTH bytes: each run's first window, windows, lead to its anchor, anchor and body hash,
    and hashes of the SIDE bytes before and after the anchor (0: the run has fewer)."""
    plain = rolled(_T1[data], GRAM)
    grams = mix(plain)
    n = len(data) - LENGTH + 1
    key = (grams & ~np.uint64((1 << 23) - 1)) | np.arange(len(grams), dtype=np.uint64)
    least, span = key, 1
    while span * 2 <= SPREAD:
        least = np.minimum(least[: len(least) - span], least[span:])
        span *= 2
    rest = SPREAD - span
    least = np.minimum(least[:n], least[rest : rest + n])
    anchor = (least & np.uint64((1 << 23) - 1)).astype(np.int64)
    first = np.concatenate(([0], np.flatnonzero(np.diff(anchor)) + 1))
    count = np.diff(np.concatenate((first, [n])))
    at = anchor[first]
    # The body's hash from prefix sums; the inverse powers bring every run to the same place.
    size = count + LENGTH - 1
    powers = np.multiply.accumulate(np.concatenate(([np.uint64(1)], np.full(len(data), _R, np.uint64))))
    inverse = np.uint64(pow(int(_R), -1, 1 << 64))
    back = np.multiply.accumulate(np.concatenate(([np.uint64(1)], np.full(len(data), inverse, np.uint64))))
    sums = np.concatenate(([np.uint64(0)], np.cumsum(_T2[data] * powers[: len(data)])))
    body = (sums[first + size] - sums[first]) * back[first]
    body = mix(mix(body) + (size.astype(np.uint64) << np.uint64(16)) + (at - first).astype(np.uint64))
    lead = at - first
    sides = []
    for has, begin in ((lead >= SIDE, at - SIDE), (size - lead - GRAM >= SIDE, at + GRAM)):
        begin = begin[has]
        side = np.zeros(len(at), np.uint16)
        side[has] = mix(plain[begin] + plain[begin + GRAM] * _power(GRAM)) % np.uint64(65535) + np.uint64(1)
        sides.append(side)
    return first, count, lead, grams[at], body, *sides


def _segments(raw: bytes):
    for lo in range(0, max(1, len(raw) - LENGTH + 1), SEGMENT):
        yield lo, np.frombuffer(raw, np.uint8)[lo : lo + SEGMENT + LENGTH - 1]


def _firsts(runs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs sorted by content then place, and which of them are the first of their content."""
    runs = runs[np.lexsort((runs["start"], runs["nth"], runs["doc"], runs["lead"], runs["n"], runs["body"], runs["anchor"]))]
    same = np.zeros(len(runs), bool)
    if len(runs):
        a, b = runs[1:], runs[:-1]
        same[1:] = (a["anchor"] == b["anchor"]) & (a["body"] == b["body"]) & (a["n"] == b["n"]) & (a["lead"] == b["lead"])
    return runs, ~same


#: kind 0: runs of a bucket, 1: spans, 2: runs to fetch, 3: runs to fetch whose anchor has very many contents
ROWS = "bucket int, doc_id long, nth int, kind int, blob binary"
#: Contents of one anchor that are compared in one place; those of a hotter anchor are dealt out window by window.
HOT = 1000


def _by_doc(runs: np.ndarray, kind: int) -> list[tuple]:
    if not len(runs):
        return []
    runs = runs[np.lexsort((runs["start"], runs["nth"], runs["doc"]))]
    edge = np.concatenate(([0], np.flatnonzero((np.diff(runs["doc"]) != 0) | (np.diff(runs["nth"]) != 0)) + 1, [len(runs)]))
    out = []
    for a, b in zip(edge[:-1].tolist(), edge[1:].tolist()):
        part = runs[a:b]
        if kind == 1:
            blob = np.empty(len(part), _SPAN)
            blob["start"], blob["n"] = part["start"], part["n"]
            part = blob
        out.append((-1, int(runs["doc"][a]), int(runs["nth"][a]), kind, part.tobytes()))
    return out


def _frame(rows: list[tuple]) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=["bucket", "doc_id", "nth", "kind", "blob"])


def _local(buckets: int):
    def flush(held: list[np.ndarray]):
        runs, first = _firsts(np.concatenate(held))
        rows = _by_doc(runs[~first], 1)
        # In text order the ids and starts of a bucket change little from row to row, which compresses.
        keep = runs[first]
        where = (keep["anchor"] % np.uint64(buckets)).astype(np.int64)
        keep = keep[np.lexsort((keep["start"], keep["nth"], keep["doc"], where))]
        where = (keep["anchor"] % np.uint64(buckets)).astype(np.int64)
        edge = np.searchsorted(where, np.arange(buckets + 1))
        rows += [(b, 0, 0, 0, _pack(keep[edge[b] : edge[b + 1]])) for b in range(buckets) if edge[b] < edge[b + 1]]
        # Spans pass through the same shuffle; any bucket will do.
        return _frame([(r[1] % buckets, *r[1:]) if r[3] else r for r in rows])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, size = [], 0
        for batch in batches:
            for doc, nth, text in zip(batch.doc_id.tolist(), batch.nth.tolist(), batch.text.tolist()):
                raw = text.encode("utf-8", "surrogatepass")
                if len(raw) < LENGTH:
                    continue
                for lo, data in _segments(raw):
                    first, count, lead, anchor, body, left, right = runs_of(data)
                    got = np.empty(len(first), _RUN)
                    got["anchor"], got["body"], got["doc"], got["nth"], got["start"], got["n"], got["lead"] = anchor, body, doc, nth, first + lo, count, lead
                    got["left"], got["right"] = left, right
                    held.append(got)
                    size += len(got)
            if size > 2_000_000:  # about 80 MB of runs; contents that part here meet again in their bucket
                yield flush(held)
                held, size = [], 0
        if held:
            yield flush(held)

    return run


def _pack(runs: np.ndarray) -> bytes:
    """Columns of bytes: the high bytes of ids and starts are alike and compress."""
    return b"".join(np.ascontiguousarray(np.ascontiguousarray(np.diff(runs[f].astype(np.int64), prepend=0) if f in ("doc", "start") else runs[f]).view(np.uint8).reshape(len(runs), -1).T).tobytes() for f in _RUN.names)


def _unpack(blob: bytes) -> np.ndarray:
    n, at = len(blob) // _RUN.itemsize, 0
    out = np.empty(n, _RUN)
    for f in _RUN.names:
        kind = np.dtype("<i8") if f in ("doc", "start") else _RUN[f]
        plane = np.frombuffer(blob, np.uint8, n * kind.itemsize, at).reshape(kind.itemsize, n)
        column = np.ascontiguousarray(plane.T).view(kind).ravel()
        out[f] = np.cumsum(column) if f in ("doc", "start") else column
        at += n * kind.itemsize
    return out


def _agreeing(runs: np.ndarray) -> np.ndarray:
    """Whether another run of the same anchor has the same bytes on one side of it; others share no window with any."""
    out = np.zeros(len(runs), bool)
    for side in ("left", "right"):
        has = np.flatnonzero(runs[side])
        key = mix(runs["anchor"][has] + runs[side][has].astype(np.uint64) * _R)
        _, back, count = np.unique(key, return_inverse=True, return_counts=True)
        out[has[count[back] > 1]] = True
    return out


def _settle(held: list[bytes]) -> list[tuple]:
    """Of a bucket's runs: spans of all but the first of each content, and the firsts that agree with others."""
    runs, first = _firsts(np.concatenate([_unpack(b) for b in held]))
    keep = runs[first]
    keep = keep[_agreeing(keep)]
    group = np.cumsum(np.concatenate(([0], keep["anchor"][1:] != keep["anchor"][:-1]))) if len(keep) else np.empty(0, int)
    hot = np.bincount(group)[group] > HOT if len(keep) else np.empty(0, bool)
    return _by_doc(runs[~first], 1) + _by_doc(keep[~hot], 2) + _by_doc(keep[hot], 3)


def _global(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    held, now = [], None
    for batch in batches:
        passed = batch[batch.kind == 1]
        if len(passed):
            yield passed
        rows = batch[batch.kind == 0]
        for bucket, blob in zip(rows.bucket.tolist(), rows.blob.tolist()):
            if bucket != now and held:
                yield _frame(_settle(held))
                held = []
            now = bucket
            held.append(blob)
    if held:
        yield _frame(_settle(held))


_SPOT = np.dtype([("group", "<u8"), ("doc", "<i8"), ("start", "<i8"), ("nth", "<i4")])
_HEAD = np.dtype([("key", "<u8"), ("doc", "<i8"), ("start", "<i8"), ("nth", "<i4"), ("n", "<u2")])
#: Strings whose transform is built together; one key's strings always are.
COLLECTION = 4000


def _begins(sizes: np.ndarray) -> np.ndarray:
    return np.cumsum(sizes) - sizes


def _picked(data: np.ndarray, begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The stretches of data one after another."""
    return data[np.repeat(begin - _begins(size), size) + np.arange(size.sum())]


def spots_of(data: np.ndarray, heads: np.ndarray) -> np.ndarray:
    """Every window of the runs whose bytes follow each other in data that stands in two places or more, with its group."""
    sizes = heads["n"].astype(np.int64) + LENGTH - 1
    string, start, group = shared_starts(data, sizes, LENGTH)
    out = np.empty(len(string), _SPOT)
    out["group"] = group
    for f in ("doc", "nth", "start"):
        out[f] = heads[f][string]
    out["start"] += start
    return out


def windows_of(data: np.ndarray, heads: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Every window of the runs as a run of its own, keyed by its content, where it begins in data, and whether it is the
    first of its content here."""
    counts = heads["n"].astype(np.int64)
    inside = np.arange(counts.sum()) - np.repeat(_begins(counts), counts)
    at = np.repeat(_begins(counts + LENGTH - 1), counts) + inside
    out = np.empty(len(at), _HEAD)
    out["key"], out["n"] = mix(rolled(_T1[data], LENGTH))[at], 1
    for f in ("doc", "nth", "start"):
        out[f] = np.repeat(heads[f], counts)
    out["start"] += inside
    second = mix(rolled(_T2[data], LENGTH))[at]
    order = np.lexsort((out["start"], out["nth"], out["doc"], second, out["key"]))
    out, second = out[order], second[order]
    first = np.ones(len(out), bool)
    first[1:] = (out["key"][1:] != out["key"][:-1]) | (second[1:] != second[:-1])
    return out, at[order], first


def _first_spots(spots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    spots = spots[np.lexsort((spots["start"], spots["nth"], spots["doc"], spots["group"]))]
    first = np.ones(len(spots), bool)
    if len(spots):
        first[1:] = spots["group"][1:] != spots["group"][:-1]
    return spots, first


def _spans(spots: np.ndarray) -> list[tuple]:
    """Consecutive starts as spans, by document."""
    if not len(spots):
        return []
    spots = spots[np.lexsort((spots["start"], spots["nth"], spots["doc"]))]
    new = np.concatenate(([True], (np.diff(spots["doc"]) != 0) | (np.diff(spots["nth"]) != 0) | (np.diff(spots["start"]) != 1)))
    at = np.flatnonzero(new)
    runs = np.zeros(len(at), _HEAD_N)
    for f in ("doc", "nth", "start"):
        runs[f] = spots[f][at]
    runs["n"] = np.diff(np.concatenate((at, [len(spots)])))
    return _by_doc(runs, 1)


_HEAD_N = np.dtype([("doc", "<i8"), ("start", "<i8"), ("nth", "<i4"), ("n", "<i4")])


def _fetch(buckets: int):
    """Heads and bytes of the wanted runs, by their anchor's bucket (2); windows of hot anchors by their own content (3)."""

    def flush(wanted: dict, hot: list):
        rows = []
        for b, parts in wanted.items():
            heads = np.array([h for h, _ in parts], _HEAD)
            rows.append((b, 0, 0, 2, len(heads).to_bytes(4, "little") + heads.tobytes() + b"".join(x for _, x in parts)))
        if hot:
            data = np.frombuffer(b"".join(x for _, x in hot), np.uint8)
            heads, at, first = windows_of(data, np.array([h for h, _ in hot], _HEAD))
            rows += [(r[1] % buckets, *r[1:]) for r in _spans(heads[~first])]
            heads, at = heads[first], at[first]
            where = (heads["key"] % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(where, kind="stable")
            edge = np.searchsorted(where[order], np.arange(buckets + 1))
            for b in np.flatnonzero(np.diff(edge)).tolist():
                part = order[edge[b] : edge[b + 1]]
                body = _picked(data, at[part], np.full(len(part), LENGTH))
                rows.append((b, 0, 0, 3, len(part).to_bytes(4, "little") + heads[part].tobytes() + body.tobytes()))
        return _frame(rows)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        wanted, hot, size = {}, [], 0
        for batch in batches:
            for doc, nth, text, kinds, blobs in zip(batch.doc_id.tolist(), batch.nth.tolist(), batch.text.tolist(), batch.kinds.tolist(), batch.blobs.tolist()):
                raw = text.encode("utf-8", "surrogatepass")
                for kind, blob in zip(kinds, blobs):
                    for r in np.frombuffer(blob, _RUN):
                        start, n = int(r["start"]), int(r["n"])
                        one = ((int(r["anchor"]), doc, start, nth, n), raw[start : start + n + LENGTH - 1])
                        size += n + 150
                        (hot if kind == 3 else wanted.setdefault(one[0][0] % buckets, [])).append(one)
            if size > 32 << 20:
                yield flush(wanted, hot)
                wanted, hot, size = {}, [], 0
        if size:
            yield flush(wanted, hot)

    return run


def _collections(heads: np.ndarray, data: np.ndarray) -> pd.DataFrame:
    """Spans of the windows that are not the first of their content, a collection at a time."""
    sizes = heads["n"].astype(np.int64) + LENGTH - 1
    begin = _begins(sizes)
    order = np.argsort(heads["key"], kind="stable")
    keys = heads["key"][order]
    edge = np.concatenate(([0], np.flatnonzero(keys[1:] != keys[:-1]) + 1, [len(keys)]))
    # A key's strings go together, and a key of one string meets nothing.
    rows, held, size = [], [], 0
    several = np.flatnonzero(np.diff(edge) > 1)
    for place, (a, b) in enumerate(zip(edge[several].tolist(), edge[several + 1].tolist())):
        held.append(order[a:b])
        size += b - a
        if size >= COLLECTION or place == len(several) - 1:
            part = np.concatenate(held)
            spots, first = _first_spots(spots_of(_picked(data, begin[part], sizes[part]), heads[part]))
            rows += _spans(spots[~first])
            held, size = [], 0
    return _frame(rows)


def _compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    held, now = [], None

    def settle():
        heads = np.concatenate([h for h, _ in held])
        return _collections(heads, np.concatenate([d for _, d in held]))

    for batch in batches:
        passed = batch[batch.kind == 1]
        if len(passed):
            yield passed
        for bucket, kind, blob in zip(batch.bucket.tolist(), batch.kind.tolist(), batch.blob.tolist()):
            if kind == 1:
                continue
            if (bucket, kind) != now and held:
                yield settle()
                held = []
            now = (bucket, kind)
            n = int.from_bytes(blob[:4], "little")
            held.append((np.frombuffer(blob, _HEAD, n, 4), np.frombuffer(blob, np.uint8, offset=4 + n * _HEAD.itemsize)))
    if held:
        yield settle()


def _cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        out = []
        for doc, text, blobs in zip(batch.doc_id.tolist(), batch.text.tolist(), batch.blobs.tolist()):
            raw = text.encode("utf-8", "surrogatepass")
            kept, spans = raw, 0
            if blobs is not None and len(blobs):
                marks = np.concatenate([np.frombuffer(b, _SPAN) for b in blobs])
                change = np.zeros(len(raw) + 1, np.int64)
                np.add.at(change, marks["start"], 1)
                np.add.at(change, marks["start"] + marks["n"] + LENGTH - 1, -1)
                gone = np.cumsum(change[:-1]) > 0
                spans = int((np.diff(gone.astype(np.int8), prepend=0) == 1).sum())
                kept = np.frombuffer(raw, np.uint8)[~gone].tobytes()
            out.append((doc, len(raw), len(raw) - len(kept), spans, hashlib.sha256(kept).hexdigest(), kept))
        yield pd.DataFrame(out, columns=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def remove_repeats(docs: DataFrame, with_bytes: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and the kept bytes) of every row of docs (doc_id, text).

    Null texts are empty. Rows that repeat a doc_id count in the order of their texts; a null doc_id comes first. Texts
    shorter than LENGTH bytes lose nothing. An empty table gives no row.
    """
    spark = docs.sparkSession
    ship(spark)
    base = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(FIRST_ID)).alias("doc_id"), F.col("doc_id").isNull().alias("unnamed"), F.coalesce("text", F.lit("")).alias("text"))
    total = base.groupBy("doc_id").agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).alias("b")).agg(F.max("n").alias("n"), F.sum("b").alias("b")).first()
    buckets = max(16, (total.b or 0) // BUCKET_BYTES)
    if (total.n or 0) > 1:  # only then do rows need a number of their own
        base, row = stored(base.withColumn("nth", F.row_number().over(Window.partitionBy("doc_id").orderBy("text"))), "numbered"), ["doc_id", "nth"]
    else:
        base, row = base.withColumn("nth", F.lit(0)), ["doc_id"]
    local = base.select("doc_id", "nth", "text").mapInPandas(_local(buckets), ROWS)
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), buckets // 4)
    first = stored(local.repartition(tasks, "bucket").sortWithinPartitions("bucket", "kind").mapInPandas(_global, ROWS), "runs")
    per_doc = first.filter("kind > 1").groupBy(*row).agg(F.collect_list(F.struct("kind", "blob")).alias("x"))
    wanted = per_doc.select(*row, F.col("x.kind").alias("kinds"), F.col("x.blob").alias("blobs"))
    # As many tasks as the texts ask for; the session's own number would not grow with them.
    dealt = base.repartition(tasks, *row)
    fetched = dealt.join(wanted, row).select("doc_id", "nth", "text", "kinds", "blobs").mapInPandas(_fetch(buckets), ROWS)
    second = fetched.repartition(tasks, "bucket").sortWithinPartitions("bucket", "kind").mapInPandas(_compare, ROWS)
    spans = first.filter("kind = 1").select("doc_id", "nth", "blob").union(second.select("doc_id", "nth", "blob"))
    marks = spans.groupBy(*row).agg(F.collect_list("blob").alias("blobs"))  # no longer than the document itself
    rows = dealt.join(marks, row, "left")
    cut = rows.select("doc_id", "text", "blobs").mapInPandas(_cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
    named = cut.withColumn("doc_id", F.when(F.col("doc_id") != FIRST_ID, F.col("doc_id")))
    return named if with_bytes else named.drop("kept")

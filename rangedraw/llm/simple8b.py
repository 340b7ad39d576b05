"""Token-id files: Simple-8b words in self-describing blocks.

A 64-bit word holds a 4-bit selector on top and 60 bits of equally wide ids below it, the first id lowest. Selector 0
is the escape: the next word is one raw 64-bit id. Ids are packed in runs of RUN ids; a block lists the word at which
each run starts, so that runs are decoded side by side and a reader can start at any run.

A block: magic, ids, documents and words as unsigned 32-bit numbers; one (doc_id, length) pair of signed 64-bit
numbers for each document; the runs' starts as unsigned 32-bit numbers; the words. All little-endian. A doc_id of
null is written as the smallest 64-bit number.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rangedraw.llm.tokens import encoder, parts
from rangedraw.session import ship, stored, tasks_for

# Fixed values: (ids in a word, bits of an id) by selector.
SELECTORS = ((1, 64), (120, 0), (60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))
_COUNTS = np.array([c for c, _ in SELECTORS])
MAGIC, RUN, NULL_ID = 0x42385331, 4096, -(1 << 63)
BLOCK_SCHEMA = "part int, first_doc long, block int, first_id long, n_ids long, n_docs long, payload binary"


_WIDTH16 = np.array([i.bit_length() for i in range(1 << 16)], np.uint8)
_ROOM = np.minimum(RUN - np.arange(RUN), 255).astype(np.uint8)


def _widths(v: np.ndarray) -> np.ndarray:
    """Bits that each id needs."""
    if v.max() < 1 << 16:
        return _WIDTH16[v]
    out, rest = np.zeros(len(v), np.uint8), v.copy()
    for step in (32, 16, 8, 4, 2, 1):
        high = rest >> np.uint64(step) > 0
        out[high] += step
        rest = np.where(high, rest >> np.uint64(step), rest)
    return out + (rest > 0)


def pack(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words of the ids and the word at which each run starts."""
    v = np.ascontiguousarray(v, dtype=np.uint64)
    n, runs = len(v), -(-len(v) // RUN)
    if not n:
        return np.empty(0, np.uint64), np.empty(0, np.uint32)
    width = np.full(runs * RUN + 256, 255, np.uint8)  # past the end nothing fits
    width[:n] = _widths(v)
    most, length, steps = width, 1, {1: width}
    while length < 64:
        longer = most.copy()
        longer[:-length] = np.maximum(most[:-length], most[length:])
        most, length = longer, 2 * length
        steps[length] = most
    room = np.tile(_ROOM, runs)[:n]
    widest = int(width[:n].min())
    choice = np.zeros(n, np.uint8)
    for s in range(len(SELECTORS) - 1, 0, -1):
        count, bits = SELECTORS[s]
        if bits < widest:
            break
        span = 1 << (count.bit_length() - 1)
        tail = count - span
        fits = (np.maximum(steps[span][:n], steps[span][tail : tail + n]) <= bits) & (room >= count)
        np.copyto(choice, np.uint8(s), where=fits)
    counts = _COUNTS[choice]
    after, at, taken = (np.arange(n) + counts).tolist(), 0, []
    while at < n:
        taken.append(at)
        at = after[at]
    starts = np.array(taken)
    kind = choice[starts]
    place = np.arange(len(starts)) + np.concatenate(([0], np.cumsum(kind == 0)[:-1]))
    words = np.zeros(len(starts) + int((kind == 0).sum()), np.uint64)
    words[place[kind == 0] + 1] = v[starts[kind == 0]]
    for s, (count, bits) in enumerate(SELECTORS[1:], 1):
        mine = kind == s
        if mine.any():
            body = np.full(int(mine.sum()), s << 60, np.uint64)
            if bits:
                for j in range(count):
                    body |= v[starts[mine] + j] << np.uint64(j * bits)
            words[place[mine]] = body
    return words, place[np.searchsorted(starts, np.arange(runs) * RUN)].astype(np.uint32)


def unpack(words: np.ndarray, n: int, run_starts: np.ndarray) -> np.ndarray:
    """The n ids of the words, whose runs start at run_starts. All runs are decoded side by side: a word's place follows
    from the words before it in its own run alone. Runs that do not hold RUN ids each raise ValueError."""
    out = np.zeros(n, np.uint64)
    if not n:
        return out
    starts = run_starts.astype(np.int64)
    kind = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    if (kind == 0).any():  # the word after an escape may look like any other, so escapes are followed in order
        first = np.zeros(len(words), bool)
        first[starts] = True
        for at in np.flatnonzero(kind == 0).tolist():
            if (first[at] or not raw[at]) and at + 1 < len(words):
                raw[at + 1] = True
    heads = np.flatnonzero(~raw)
    kind = kind[heads]
    counts = _COUNTS[kind]
    upto = np.concatenate(([0], np.cumsum(counts)))
    begin = np.searchsorted(heads, starts)  # a run's first word, among the heads
    held = np.diff(np.append(upto[begin], upto[-1]))
    if len(starts) != -(-n // RUN) or (held[:-1] != RUN).any() or held[-1] != n - RUN * (len(starts) - 1):
        raise ValueError("the runs do not hold their ids")
    run = np.searchsorted(begin, np.arange(len(heads)), "right") - 1
    offset = run * RUN + upto[:-1] - upto[begin][run]
    for s, (count, bits) in enumerate(SELECTORS):
        mine = kind == s
        if s == 0 and mine.any():
            out[offset[mine]] = words[heads[mine] + 1]
        elif bits and mine.any():
            mask, body, to = np.uint64((1 << bits) - 1), words[heads[mine]], offset[mine]
            for j in range(count):
                out[to + j] = (body >> np.uint64(j * bits)) & mask
    return out


def unpack_run(words: np.ndarray, n: int, run_starts: np.ndarray, run: int) -> np.ndarray:
    """The ids of one run; no other word is looked at."""
    lo = int(run_starts[run])
    hi = int(run_starts[run + 1]) if run + 1 < len(run_starts) else len(words)
    return unpack(words[lo:hi], min(RUN, n - run * RUN), np.zeros(1, np.int64))


def block_bytes(doc_ids: list, lengths: list[int], ids: np.ndarray) -> bytes:
    words, starts = pack(ids)
    table = np.array([[NULL_ID if d is None else d, n] for d, n in zip(doc_ids, lengths)], dtype="<i8").reshape(-1, 2)
    return b"".join((np.array([MAGIC, len(ids), len(doc_ids), len(words)], "<u4").tobytes(), table.tobytes(), starts.astype("<u4").tobytes(), words.astype("<u8").tobytes()))


def read_block(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(doc_id, length) pairs and the ids of a block; a damaged block raises ValueError."""
    magic, n, docs, n_words = np.frombuffer(data, "<u4", 4).tolist()
    runs = -(-n // RUN)
    if magic != MAGIC or len(data) != 16 + 16 * docs + 4 * runs + 8 * n_words:
        raise ValueError("not a block of token ids")
    table = np.frombuffer(data, "<i8", 2 * docs, 16).reshape(-1, 2)
    at = 16 + 16 * docs
    return table, unpack(np.frombuffer(data, "<u8", n_words, at + 4 * runs), n, np.frombuffer(data, "<u4", runs, at))


def encode_blocks(docs: DataFrame, tokenizer: str, end_id: int, block_ids: int = 65536) -> DataFrame:
    """Blocks of all documents (doc_id, text), each partition a range of doc_id in ascending order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, encode = TaskContext.get().partitionId(), encoder(tokenizer).encode
        end = np.array([end_id], "<u4").tobytes()
        held: list = []
        first, block = 0, 0

        def close():
            nonlocal first, block, held
            ids = np.frombuffer(b"".join(x for _, x in held), "<u4")
            payload = block_bytes([d for d, _ in held], [len(x) // 4 for _, x in held], ids)
            row = [part, held[0][0], block, first, len(ids), len(held), payload]
            first, block, held = first + len(ids), block + 1, []
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()))], ["part", "first_doc", "block", "first_id", "n_ids", "n_docs", "payload"])

        size = 0
        for batch in batches:
            names = batch.schema.names
            doc_ids = batch.column(names.index("doc_id")).to_pylist()
            for lo, texts in parts(batch.column(names.index("text"))):
                for d, ids in zip(doc_ids[lo : lo + len(texts)], encode(texts)):
                    held.append((d, ids + end))
                    size += len(ids) // 4 + 1
                    if size >= block_ids:
                        size = 0
                        yield close()
        if held:
            yield close()

    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.repartitionByRange(tasks_for(docs), "doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(run, BLOCK_SCHEMA)


def decode_blocks(blocks: DataFrame) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens and the ids' crc32, read from blocks."""
    parts = blocks.groupBy("part").agg(F.sum("n_ids").alias("n"), F.min(F.coalesce("first_doc", F.lit(NULL_ID))).alias("d"))
    # One row for each written file part, whatever the corpus.
    bases = parts.selectExpr("part", "sum(n) over (order by d, part) - n as base")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for base, first, payload in zip(*(batch.column(i).to_pylist() for i in range(3))):
                table, ids = read_block(payload)
                raw, lengths = ids.astype("<u4").tobytes(), table[:, 1]
                ends = np.cumsum(lengths)
                crc = [zlib.crc32(raw[4 * (e - n) : 4 * e]) for e, n in zip(ends.tolist(), lengths.tolist())]
                doc_ids = pa.array(table[:, 0], pa.int64(), mask=table[:, 0] == NULL_ID)
                yield pa.RecordBatch.from_arrays([doc_ids, pa.array(ends - lengths + base + first), pa.array(lengths), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    ship(blocks.sparkSession)
    return blocks.join(bases, "part").select("base", "first_id", "payload").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def write_ids(docs: DataFrame, tokenizer: str, end_id: int = 2, path: str | None = None) -> DataFrame:
    """Write the id files of docs (to path, or a scratch table) and return the blocks as read back.

    Null texts count as empty: such a document holds the end id alone. Rows with equal doc_id keep the order of their
    texts; a null doc_id comes first. An empty table gives no block.
    """
    blocks = encode_blocks(docs, tokenizer, end_id)
    if path is None:
        return stored(blocks, "ids")
    blocks.write.parquet(path)
    return docs.sparkSession.read.parquet(path)

"""Near-duplicates by b-bit MinHash signatures and a multi-index Hamming join, confirmed on full shingle sets.

A signature is CHUNKS * WIDTH symbols of 16 bits, each the hash of one minimum. Two signatures at a symbol distance of
at most CHUNKS * (ERRORS + 1) - 1 have, by the pigeonhole principle, a chunk with at most ERRORS errors; enumerating
which ERRORS symbols of a chunk are left out makes such a chunk an equal key. At a similarity of 0.75 a pair is missed
by all chunks with a chance of about 2e-6.

No key's group is ever paired out. First all members of a key meet its smallest member only; what is confirmed joins
components. Then, in the keys that still hold several components, members of different components are compared by
signature, and only the close ones go on to the full sets; a key with many members is dealt out in cells of two blocks of
CELL or so members each, so that no task holds more of it. Copies (equal shingle sets) are one class
from the start.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.session import leave_room, ship, stored

CHUNKS, WIDTH, ERRORS = 10, 4, 1
SYMBOLS = CHUNKS * WIDTH
#: Further symbols of 8 bits, for judging a pair before its texts are fetched: at a similarity of 0.75 a pair differs
#: in 32 of all 128 symbols, give or take 4.9; more than APART of them (4.9 deviations) end it. Pairs with a centre are
#: kept up to FAR of the 40 symbols, as their similarities serve as bounds for others.
FINE, APART, FAR = 88, 56, 28
M = (1 << 64) - 1
#: Members of a key that one block holds, and partners of a document that one row lists.
CELL, PARTNERS = 1024, 4096
#: At most so many classes of copies are large: each holds a share of one in so many of all rows, or more.
LARGE = 2000
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (fixed multipliers of splitmix64)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def stream(seed: int, n: int) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))


_BYTE, _STEP = stream(11, 256) | np.uint64(1), stream(12, 64) | np.uint64(1)


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of the texts in order, and the number of words of each."""
    raw = [t.encode("utf-8", "surrogatepass").translate(_LOWER) for t in texts]
    data = np.frombuffer(b" ".join(raw) + b" ", np.uint8)
    space = _SPACE[data]
    begin = np.flatnonzero(~space & np.concatenate(([True], space[:-1])))
    ends = np.cumsum([len(r) + 1 for r in raw])
    counts = np.diff(np.searchsorted(begin, ends), prepend=0)
    if not len(begin):
        return np.empty(0, np.uint64), counts
    stop = np.flatnonzero(space & np.concatenate(([False], ~space[:-1])))
    length = stop - begin
    inside = np.arange(len(data)) - np.repeat(begin, np.diff(np.concatenate((begin, [len(data)]))))if begin[0] == 0 else np.concatenate((np.zeros(begin[0], np.int64), np.arange(begin[0], len(data)) - np.repeat(begin, np.diff(np.concatenate((begin, [len(data)]))))))
    powers = _STEP if length.max() <= 64 else stream(12, int(length.max())) | np.uint64(1)
    value = _BYTE[data] * powers[np.minimum(inside, len(powers) - 1)]
    value[space] = 0
    return mix(np.add.reduceat(value, begin) + length.astype(np.uint64)), counts


def shingle_sets(texts: list[str], k: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; with fewer than k words the whole sequence is one, with none empty."""
    words, counts = word_hashes(texts)
    factor = stream(21, k) | np.uint64(1)
    n = len(words)
    rolled = np.zeros(max(0, n - k + 1), np.uint64)
    for j in range(k):
        rolled += words[j : n - k + 1 + j] * factor[j] if n >= k else 0
    rolled = mix(rolled)
    out, at = [], 0
    for c in counts.tolist():
        if c >= k:
            out.append(np.unique(rolled[at : at + c - k + 1]))
        elif c:
            short = mix((words[at : at + c] * factor[:c]).sum(dtype=np.uint64)[None] + np.uint64(c * 0x51ED270B))
            out.append(short)
        else:
            out.append(words[:0])
        at += c
    return out


_MUL, _ADD = stream(31, SYMBOLS + FINE) | np.uint64(1), stream(32, SYMBOLS + FINE)


def signatures(sets: list[np.ndarray], first: int = 0, n: int = SYMBOLS) -> np.ndarray:
    """(texts, n) 16-bit symbols; sets must not be empty."""
    flat = np.concatenate(sets)
    at = np.cumsum([0] + [len(s) for s in sets[:-1]])
    out = np.empty((len(sets), n), np.uint16)
    for j in range(first, first + n):
        least = np.minimum.reduceat((flat ^ _ADD[j]) * _MUL[j], at)
        out[:, j - first] = mix(least) >> np.uint64(48)
    return out


def chunk_keys(sig: np.ndarray) -> np.ndarray:
    """(texts, CHUNKS * WIDTH) keys: each chunk with each one of its symbols left out."""
    s = sig.astype(np.uint64).reshape(len(sig), CHUNKS, WIDTH)
    keys = np.empty((len(sig), CHUNKS, WIDTH), np.uint64)
    for left_out in range(WIDTH):
        body = np.zeros((len(sig), CHUNKS), np.uint64)
        for j in range(WIDTH):
            if j != left_out:
                body = (body << np.uint64(16)) | s[:, :, j]
        keys[:, :, left_out] = mix(body * np.uint64(64) + np.uint64(left_out) + np.arange(CHUNKS, dtype=np.uint64) * np.uint64(WIDTH))
    return keys.reshape(len(sig), SYMBOLS)


def _profiles(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    leave_room()
    for batch in batches:
        for lo in range(0, len(batch), 256):
            part = batch.iloc[lo : lo + 256]
            sets = shingle_sets(part.text.tolist())
            some = [s for s in sets if len(s)]
            sig = signatures(some) if some else np.empty((0, SYMBOLS), np.uint16)
            fine = signatures(some, SYMBOLS, FINE).astype(np.uint8) if some else np.empty((0, FINE), np.uint8)
            rows = iter(zip(sig, chunk_keys(sig).view(np.int64), fine))
            out = []
            for d, s in zip(part.doc_id.tolist(), sets):
                if len(s):
                    own, keys, more = next(rows)
                    a, b = mix(s).sum(dtype=np.uint64), mix(s ^ np.uint64(0xABCDEF)).sum(dtype=np.uint64)
                    out.append((d, len(s), f"{int(a):016x}{int(b):016x}", own.astype("<u2").tobytes() + more.tobytes(), keys))
                else:
                    out.append((d, 0, None, None, None))
            yield pd.DataFrame(out, columns=["doc_id", "n_shingles", "class_key", "sig", "keys"]).astype({"doc_id": "Int64"})


def profiles(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, class_key (equal for equal shingle sets, null for none), sig, keys."""
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInPandas(_profiles, "doc_id long, n_shingles long, class_key string, sig binary, keys array<long>")


def _close_pairs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows come sorted by key and cell: members of one key in different components that may still be similar. A cell
    of two blocks pairs members of the one with members of the other.

    Sizes, the similarities of both to the key's centre (1 - similarity is a metric) and all symbols rule pairs out.
    A pair that shares several keys is judged in the first of them.
    """

    def pairs(g: pd.DataFrame):
        rep, comp, size, away = g.rep.to_numpy(), g.comp.to_numpy(), g.n_shingles.to_numpy(), g.away.to_numpy(np.float64)
        raw = np.frombuffer(b"".join(g.sig), np.uint8).reshape(len(g), 2 * SYMBOLS + FINE)
        sig = np.ascontiguousarray(raw[:, : 2 * SYMBOLS]).view("<u2")
        keys, fine = chunk_keys(sig), raw[:, 2 * SYMBOLS :]
        blk = g.blk.to_numpy()
        across = blk.min() != blk.max()
        here = int(np.argmax(keys[0] == np.array(g.key.iloc[0], np.int64).view(np.uint64)))
        for lo in range(0, len(g), 512):
            for lo2 in range(lo, len(g), 512):
                a, b = slice(lo, lo + 512), slice(lo2, lo2 + 512)
                ok = comp[a, None] != comp[None, b]
                if across:
                    ok &= blk[a, None] != blk[None, b]
                if lo == lo2:
                    ok &= np.arange(ok.shape[0])[:, None] < np.arange(ok.shape[1])[None, :]
                ok &= 4 * np.minimum(size[a, None], size[None, b]) >= 3 * np.maximum(size[a, None], size[None, b])
                ok &= ~(np.abs(away[a, None] - away[None, b]) > 0.25 + 1e-9)
                i, j = np.nonzero(ok)
                found = []
                for at in range(0, len(i), 65536):
                    x, y = i[at : at + 65536] + lo, j[at : at + 65536] + lo2
                    near = (sig[x] != sig[y]).sum(axis=1) + (fine[x] != fine[y]).sum(axis=1) <= APART
                    x, y = x[near], y[near]
                    mine = (keys[x] == keys[y]).argmax(axis=1) == here
                    found.append(np.stack((np.minimum(rep[x[mine]], rep[y[mine]]), np.maximum(rep[x[mine]], rep[y[mine]]))))
                if found and (both := np.concatenate(found, axis=1)).size:
                    both = both[:, np.lexsort((both[1], both[0]))]
                    firsts, at = np.unique(both[0], return_index=True)
                    yield pd.DataFrame({"a": firsts, "bs": np.split(both[1], at[1:])})

    leave_room()
    rest = None
    for batch in batches:
        rest = batch if rest is None else pd.concat([rest, batch])
        if not len(rest):
            continue
        open_ = (rest.key == rest.key.iloc[-1]) & (rest.cell == rest.cell.iloc[-1])
        for _, g in rest[~open_].groupby(["key", "cell"], sort=False):
            yield from pairs(g)
        rest = rest[open_]
    if rest is not None and len(rest):
        yield from pairs(rest)


def _compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows come sorted by (a, share, role): the text of a, then those of its partners; shared and all shingles of each."""
    leave_room()
    at, held = None, None
    for batch in batches:
        out = []
        for lo in range(0, len(batch), 128):
            part = batch.iloc[lo : lo + 128]
            for a, b, share, own in zip(part.a.tolist(), part.b.tolist(), part.share.tolist(), shingle_sets(part.text.tolist())):
                if b == a:
                    at, held = (a, share), own
                else:
                    if at != (a, share):
                        raise ValueError("a partner came before its document")
                    both = len(np.intersect1d(held, own, assume_unique=True))
                    out.append((a, b, both, len(held) + len(own) - both))
        yield pd.DataFrame(out, columns=["a", "b", "both", "whole"], dtype="int64")


#: Bits and slots of the sieve that keeps unwanted texts from being shuffled: at most SLOTS rows, whatever the corpus.
SIEVE_BITS, SLOT = 1 << 22, 62
SLOTS = SIEVE_BITS // SLOT + 1


def _sieve(texts: DataFrame, wanted: DataFrame) -> DataFrame:
    """The texts whose rep may be in wanted (one column rep): all that are, and few others. With very many wanted ids
    it lets everything through, and the join that follows decides as before."""
    spot = F.pmod(F.xxhash64("rep"), F.lit(SIEVE_BITS))
    bit = lambda: F.expr(f"shiftleft(1L, cast(spot % {SLOT} as int))")
    slots = wanted.select(spot.alias("spot")).groupBy(F.expr(f"spot div {SLOT}").alias("slot")).agg(F.bit_or(bit()).alias("bits"))
    rows = texts.withColumn("spot", spot).withColumn("slot", F.expr(f"spot div {SLOT}"))
    return rows.join(F.broadcast(slots), "slot").filter(F.col("bits").bitwiseAND(bit()) != 0).select("rep", "text")


LINK = "100 * both >= 75 * whole"


def compare(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """a, b, both, whole: the distinct pairs with the sizes of their full sets' intersection and union.

    A document with very many partners is sent once to each share of 256 or so of them, never all to one task.
    """
    shared = pairs.withColumn("share", F.pmod(F.xxhash64("b"), F.greatest(F.lit(1), F.ceil(F.col("n") / 256))).cast("int"))
    firsts = shared.select("a", F.col("a").alias("b"), "share").distinct()
    wanted = shared.select("a", "b", "share").unionByName(firsts)
    few = _sieve(texts, wanted.select(F.col("b").alias("rep"))).hint("merge")
    rows = wanted.join(few, wanted.b == few.rep).select("a", "b", "share", "text")
    ready = rows.repartition("a", "share").sortWithinPartitions("a", "share", (F.col("a") != F.col("b")), "b")
    return ready.mapInPandas(_compare, "a long, b long, both long, whole long")


def _confirm(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows come sorted by (block, share, role): documents with their partners' ids, then the partners; the links."""
    leave_room()
    at, held = None, {}
    for batch in batches:
        out = []
        for lo in range(0, len(batch), 128):
            part = batch.iloc[lo : lo + 128]
            for block, share, rep, bs, own in zip(part.block.tolist(), part.share.tolist(), part.rep.tolist(), part.bs.tolist(), shingle_sets(part.text.tolist())):
                if at != (block, share):
                    at, held = (block, share), {}
                if bs is not None:
                    for b in bs:
                        held.setdefault(int(b), []).append((rep, own))
                    continue
                for a, other in held[rep]:
                    both = len(np.intersect1d(own, other, assume_unique=True))
                    if 100 * both >= 75 * (len(own) + len(other) - both):
                        out.append((a, rep))
        yield pd.DataFrame(out, columns=["a", "b"], dtype="int64")


def confirm(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The links among pairs (a, bs): blocks of up to 128 or so documents meet their partners together, so that a text
    is sent once for each block it is wanted in, not once for each pair."""
    # Partners are gathered in shares, and shares are put together only while they are short.
    shares = pairs.withColumn("row", F.pmod(F.xxhash64("bs"), F.lit(64))).groupBy("a", "row").agg(F.flatten(F.collect_list("bs")).alias("bs"))
    upto = F.sum(F.size("bs")).over(Window.partitionBy("a").orderBy("row").rowsBetween(Window.unboundedPreceding, 0))
    rows = shares.withColumn("row", F.floor((upto - F.size("bs")) / PARTNERS))
    lists = rows.groupBy("a", "row").agg(F.flatten(F.collect_list("bs")).alias("bs")).withColumn("block", F.array_max("bs"))
    size = lists.groupBy("block").agg(F.count("*").alias("n"))
    dealt = lists.join(size, "block").withColumn("share", F.pmod(F.xxhash64("a", "row"), F.ceil(F.col("n") / 128)).cast("int"))
    askers = dealt.select("block", "share", F.col("a").alias("rep"), "bs")
    asked = dealt.groupBy("block", "share").agg(F.array_distinct(F.flatten(F.collect_list("bs"))).alias("all")).select("block", "share", F.explode("all").alias("rep"), F.lit(None).cast("array<long>").alias("bs"))
    both = askers.unionByName(asked)
    rows = both.join(_sieve(texts, both.select("rep")).hint("merge"), "rep").select("block", "share", "rep", "bs", "text")
    ready = rows.repartition("block", "share").sortWithinPartitions("block", "share", F.col("bs").isNull(), "rep")
    return ready.mapInPandas(_confirm, "a long, b long")


def _with_counts(pairs: DataFrame) -> DataFrame:
    return pairs.join(pairs.groupBy("a").agg(F.count("*").alias("n")), "a")


def components(links: DataFrame) -> DataFrame:
    """rep, comp of all ends of the links; comp is the smallest rep that can be reached."""
    both = stored(links.select("a", "b").union(links.select("b", "a")), "links")
    now = stored(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("rep"), F.least("a", "m").alias("comp")), "labels")
    while True:
        # The least label around each node, then the label of that label.
        around = both.join(now, both.b == now.rep).groupBy("a").agg(F.min("comp").alias("m"))
        step = now.join(around, now.rep == around.a).select("rep", F.least("comp", "m").alias("near"), F.col("comp").alias("old"))
        jump = now.select(F.col("rep").alias("near"), F.col("comp").alias("far"))
        new = stored(step.join(jump, "near").select("rep", F.least("near", "far").alias("comp"), (F.least("near", "far") < F.col("old")).alias("moved")), "labels")
        if new.filter("moved").isEmpty():
            return new.select("rep", "comp")
        now = new.select("rep", "comp")


def members(nodes: DataFrame, classes: DataFrame) -> DataFrame:
    """doc_id, rep of nodes (doc_id, class_key). Classes of very many copies, at most LARGE by their size, are met by a
    broadcast; the others hold few rows each and are joined by their key."""
    total = classes.agg(F.sum("n").alias("n")).first().n or 0
    least = max(total // LARGE, 50)
    large = classes.filter(F.col("n") >= least).select("class_key", F.col("rep").alias("large"))
    met = nodes.join(F.broadcast(large), "class_key", "left")
    rest = met.filter("large is null").drop("large").join(classes.filter(F.col("n") < least).select("class_key", "rep"), "class_key")
    return met.filter("large is not null").select("doc_id", F.col("large").alias("rep")).unionByName(rest.select("doc_id", "rep"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of docs (doc_id, text).

    Null or empty texts, and texts of white space, have an empty set and stand alone. Rows with equal doc_id count as
    one node of the graph: the id is kept if it is its component's smallest. A null doc_id stands alone, with a null
    component, and is kept. An empty table gives no row.
    """
    all_rows = stored(profiles(docs), "profiles")
    nodes = all_rows.filter("doc_id is not null and class_key is not null")
    classes = stored(nodes.groupBy("class_key").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n")), "classes")
    member = members(nodes.select("doc_id", "class_key"), classes)
    # One id on several rows ties their classes together.
    twice = member.groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).filter("a < b").select("a", "b")
    reps = stored(nodes.join(classes.select("class_key", F.col("rep").alias("doc_id"), "rep"), ["class_key", "doc_id"]).dropDuplicates(["rep", "class_key"]).select("rep", "n_shingles", "sig", "keys"), "reps")
    keys = reps.select("rep", F.explode("keys").alias("key"))
    crowd = stored(keys.join(keys.groupBy("key").agg(F.min("rep").alias("centre"), F.count("*").alias("n")).filter("n > 1"), "key").select("key", "rep", "centre"), "crowd")
    stars = crowd.filter("rep <> centre").select(F.col("centre").alias("a"), F.col("rep").alias("b")).distinct()
    info = reps.select("rep", "sig", "n_shingles")
    one, two = info.toDF("a", "sig_a", "size_a"), info.toDF("b", "sig_b", "size_b")
    distance = F.aggregate(F.sequence(F.lit(0), F.lit(SYMBOLS - 1)), F.lit(0), lambda acc, i: acc + (F.substring("sig_a", 2 * i + 1, F.lit(2)) != F.substring("sig_b", 2 * i + 1, F.lit(2))).cast("int"))
    fits = 4 * F.least("size_a", "size_b") >= 3 * F.greatest("size_a", "size_b")
    close = stars.join(one, "a").join(two, "b").filter(fits).filter(distance <= FAR).select("a", "b")
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), F.coalesce("text", F.lit("")).alias("text"))
    if not twice.isEmpty():
        texts = texts.join(reps.groupBy("rep").agg(F.first("n_shingles")).select("rep"), "rep").dropDuplicates(["rep"])
    judged = stored(compare(_with_counts(stored(close, "stars")), texts), "judged")
    links = judged.filter(LINK).select("a", "b")
    found = components(links.union(twice))
    # What the stars have left apart.
    labelled = crowd.join(found, "rep", "left").select("key", "rep", "centre", F.coalesce("comp", "rep").alias("comp"))
    several = labelled.groupBy("key").agg(F.min("comp").alias("c1"), F.max("comp").alias("c2"), F.ceil(F.count("*") / CELL).cast("int").alias("blocks")).filter("c1 < c2").select("key", "blocks")
    to_centre = judged.select(F.col("a").alias("centre"), F.col("b").alias("rep"), (1 - F.col("both") / F.col("whole")).alias("away"))
    apart = labelled.join(several, "key").join(to_centre, ["centre", "rep"], "left").join(info, "rep")
    apart = apart.withColumn("blk", F.pmod(F.xxhash64("rep"), "blocks").cast("int"))
    # A block meets every block of its key, itself included; the cell's number names both.
    cell = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.least("blk", o).cast("long") * F.col("blocks") + F.greatest("blk", o))
    apart = apart.select("key", "rep", "comp", "n_shingles", "sig", F.when(F.col("rep") == F.col("centre"), 0.0).otherwise(F.col("away")).alias("away"), "blk", F.explode(cell).alias("cell"))
    more = stored(apart.repartition("key", "cell").sortWithinPartitions("key", "cell", "rep").mapInPandas(_close_pairs, "a long, bs array<long>"), "apart")
    if not more.isEmpty():
        found = components(links.union(twice).union(confirm(more, texts)))
    # A class's smallest id may not be a component's smallest member only if ids repeat; components hold the minimum.
    of_class = member.distinct().join(found, "rep", "left").groupBy("doc_id").agg(F.min(F.coalesce("comp", "rep")).alias("comp"))
    result = all_rows.join(of_class, "doc_id", "left")
    return result.select("doc_id", "n_shingles", F.coalesce("comp", "doc_id").alias("component_id"), (F.coalesce("comp", "doc_id").eqNullSafe(F.col("doc_id"))).alias("kept"))

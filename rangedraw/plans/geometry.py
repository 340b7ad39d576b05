"""Closed-form shapes of the search structures over ranks 1..n: nothing is stored for a static set but its ranks."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def iter_log(x: float, i: int) -> float:
    """log2 applied i times."""
    for _ in range(i):
        x = math.log2(x)
    return x


def log_star(x: float) -> int:
    """The least i with iter_log(x, i) <= 2."""
    i = 0
    while x > 2:
        x, i = math.log2(x), i + 1
    return i


def balanced_levels(n: int, b: int = 4, f: int = 8) -> list[tuple[int, int, int]]:
    """(level, node width, nodes) from the leaves up to the first level of one node; the last node of a level may be
    up to twice as wide."""
    out, level = [], 0
    while True:
        width = b * f**level // 2
        count = max(n // width, 1)
        out.append((level, width, count))
        if count == 1:
            return out
        level += 1


def node_of(rank: Column, width, count) -> Column:
    return F.least(F.floor((rank - 1) / F.lit(width)).cast("long"), F.lit(count - 1).cast("long"))


def left_path_sizes(n: int, b: int = 4, f: int = 8) -> list[tuple[int, int]]:
    """(level, size) of the nodes on the leftmost path."""
    return [(i, w if c > 1 else n) for i, w, c in balanced_levels(n, b, f)]


def even_chunks(n: int, s: int | None = None) -> tuple[int, int, int]:
    """(chunks g, base size a, number r of chunks with a + 1 ranks) for chunks of s = floor(log2 n) or so."""
    s = s or max(1, int(math.log2(max(n, 2))))
    g = -(-n // s)
    return g, n // g, n % g


def even_chunk_of(rank: Column, n: int, s: int | None = None) -> Column:
    """0-based chunk of a rank."""
    g, a, r = even_chunks(n, s)
    wide = r * (a + 1)
    return F.when(rank <= wide, F.floor((rank - 1) / (a + 1))).otherwise(r + F.floor((rank - 1 - wide) / max(a, 1))).cast("long")


def even_chunk_start(chunk: Column, n: int, s: int | None = None) -> Column:
    """First rank of a chunk."""
    g, a, r = even_chunks(n, s)
    return (chunk * a + F.least(chunk, F.lit(r)) + 1).cast("long")


def even_chunk_size(chunk: Column, n: int, s: int | None = None) -> Column:
    g, a, r = even_chunks(n, s)
    return (F.lit(a) + (chunk < r).cast("int")).cast("long")


def em_chunks(n: int, block: int) -> tuple[int, int]:
    """(chunk size s, chunks): exactly s points each, the last up to 2s."""
    s = block * max(1, log_star(n / block))
    return s, max(n // s, 1)


def split_node(size: int, child: int) -> list[int]:
    """Sizes of a node's children: all of the given size, the last takes the remainder."""
    k = max(size // child, 1)
    return [child] * (k - 1) + [size - child * (k - 1)]


def iterlog_children(n: int, block: int) -> list[int]:
    """Child sizes by level from the root: floor(block * log^(i)(n/block)), down to the last level."""
    out, i = [], 1
    top = 1 + log_star(n / block)
    while len(out) < top - 1:
        out.append(max(1, int(block * iter_log(n / block, i))))
        i += 1
    return out


def chained(n: int, children: list[int]) -> list[list[tuple[int, int]]]:
    """Levels of (first rank, last rank) when every node is split by the next child size."""
    levels = [[(1, n)]]
    for child in children:
        nxt = []
        for lo, hi in levels[-1]:
            at = lo
            for size in split_node(hi - lo + 1, child):
                nxt.append((at, at + size - 1))
                at += size
        levels.append(nxt)
    return levels


def two_level_children(g: int) -> list[int]:
    """Child sizes, in chunks, of the tree over g chunks, down to single chunks."""
    out, i = [], 1
    while True:
        size = max(1, int(iter_log(g, i))) if iter_log(g, i) >= 2 else 1
        out.append(size)
        if size == 1:
            return out
        i += 1


def btree_levels(n: int, block: int) -> list[tuple[int, int, int]]:
    """(level, node width, nodes) with leaf and fan-out of block."""
    out, width, level = [], block, 0
    while True:
        out.append((level, width, -(-n // width)))
        if width >= n:
            return out
        width, level = width * block, level + 1


def log_mb(n: float, block: int, memory: int) -> float:
    """log to the base memory/block of n/block, at least 1."""
    return max(1.0, math.log(max(n / block, 2)) / math.log(memory / block))


def lower_bound_ios(n: int, t: int, block: int, memory: int) -> float:
    return min(t, t / block * log_mb(n, block, memory))


def bound_ios(method: str, n: int, t: int, k: int, block: int, memory: int) -> float:
    """The stated expected cost of a request in block transfers, without constants."""
    per = t / block * log_mb(n, block, memory)
    search = math.log(max(n, 2)) / math.log(block)
    deep = math.log(max(math.log2(max(n, 4)), 2)) / math.log(block)
    return {
        "random_access": search + t,
        "report": search + k / block * log_mb(max(k, block), block, memory),
        "pool": 1 + per,
        "one_sided": deep + per,
        "near_linear": search + per,
        "two_level": search + per,
        "linear": log_star(n / block) + search + per,
    }[method]


def log2_sequences(n: int, t: int, m: int) -> float:
    """log2 of the number of equally likely sequences of m subsets of size t."""
    return m * (math.lgamma(n + 1) - math.lgamma(t + 1) - math.lgamma(n - t + 1)) / math.log(2)


def report_seconds(elements: int, width: int = 4) -> float:
    """Time to write a whole answer at 4 kB a millisecond."""
    return elements * width / 4000 / 1000

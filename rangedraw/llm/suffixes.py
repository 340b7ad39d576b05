"""Column-wise construction of a collection's Burrows-Wheeler transform and common prefixes.

All strings of a collection grow together from their ends: a round takes the next symbol of every string that has one,
which gives one new suffix a string, and passes once over the transform and the prefix lengths to put them in. A new
suffix's place follows from the count of its first symbol before the suffix that it extends, its common prefixes from
the least prefix length up to the nearest suffix with the same symbol before it.
"""

from __future__ import annotations

import numpy as np

#: Symbol code of a string's beginning; bytes are one higher.
END = 0


def transform(data: np.ndarray, sizes: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """The transform (bytes plus one, END before whole strings) and each row's common prefix with the row before, at most
    `most`, of strings whose bytes follow each other in data. The first rows are the empty suffixes, in string order."""
    count = len(sizes)
    ends = np.cumsum(sizes)
    codes = data.astype(np.uint16) + 1
    longest = int(sizes.max()) if count else 0

    def symbol(alive: np.ndarray, done: int) -> np.ndarray:
        """The symbol before the suffix of `done` symbols; END where that is the whole string."""
        out = np.zeros(len(alive), np.uint16)
        more = sizes[alive] > done
        out[more] = codes[ends[alive[more]] - done - 1]
        return out

    # Codes take 257 values; a collection seldom holds them all, and one byte a symbol sorts fastest.
    used = np.unique(codes)
    if len(used) < 256:
        small = np.zeros(257, np.uint8)
        small[used] = np.arange(1, len(used) + 1, dtype=np.uint8)
        codes, wide = small[codes], np.concatenate(([0], used)).astype(np.uint16)
    else:
        wide = np.arange(257, dtype=np.uint16)
    kind = codes.dtype
    limit = np.uint16(most)
    rows = symbol(np.arange(count), 0).astype(kind)
    common = np.zeros(count, np.uint16)
    at, alive = np.arange(count), np.arange(count)
    for done in range(1, longest + 1):
        on = sizes[alive] >= done
        alive, at = alive[on], at[on]
        order = np.argsort(rows, kind="stable")  # rows by the symbol before them, then in place
        order = order[np.count_nonzero(rows == END) :]
        rank = np.empty(len(rows), np.int64)
        rank[order] = np.arange(len(order))
        fresh = rank[at]
        # Common prefixes change at the new suffixes and at those that follow them.
        touched = np.zeros(len(order) + 1, bool)
        touched[fresh] = True
        touched[fresh + 1] = True
        touched[0] = False
        touched = np.flatnonzero(touched[:-1])
        a, b = order[touched - 1], order[touched]
        value = np.zeros(len(touched), np.uint16)
        same = np.flatnonzero(rows[a] == rows[b])
        if len(same):
            way = same[np.argsort(b[same], kind="stable")]
            edge = np.empty(2 * len(way), np.int64)
            edge[0::2], edge[1::2] = a[way] + 1, b[way] + 1
            # One more entry lets a range end at the last row.
            value[way] = np.minimum(np.minimum.reduceat(np.append(common, np.uint16(0)), edge)[0::2] + 1, limit)
        old = np.ones(count + len(order), bool)
        place = count + fresh
        old[place] = False
        grown = np.empty(len(old), kind)
        grown[old] = rows
        grown[place] = symbol(alive, done).astype(kind)
        lengths = np.empty(len(old), np.uint16)
        lengths[old] = common
        lengths[count + touched] = value
        if len(order):
            lengths[count] = 0
        rows, common, at = grown, lengths, place
    return wide[rows], common


def shared_starts(data: np.ndarray, sizes: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """String, start and group of every start whose `length` bytes stand at another start of the collection too.

    Rows of the transform whose common prefixes reach `length` are one group. Rows get back their strings by walking the
    transform from the empty suffixes, one symbol of every string a step."""
    none = np.empty(0, np.int64)
    rows, common = transform(data, sizes, length)
    if not len(rows):
        return none, none, none
    group = np.cumsum(common < length)
    many = np.bincount(group, minlength=group[-1] + 1)[group] > 1
    order = np.argsort(rows, kind="stable")[np.count_nonzero(rows == END) :]
    follow = np.empty(len(rows), np.int64)
    follow[order] = len(sizes) + np.arange(len(order))
    at, alive = np.arange(len(sizes)), np.arange(len(sizes))
    strings, starts, groups = [none], [none], [none]
    for done in range(1, int(sizes.max()) + 1):
        on = sizes[alive] >= done
        alive, at = alive[on], follow[at[on]]
        hit = many[at]
        if done >= length and hit.any():
            strings.append(alive[hit])
            starts.append(sizes[alive[hit]] - done)
            groups.append(group[at[hit]])
    return np.concatenate(strings), np.concatenate(starts), np.concatenate(groups)

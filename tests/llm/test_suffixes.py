"""The column-wise transform against sorted suffixes, and the steps of the repeats operator with all its edges near."""

import numpy as np
import pandas as pd
import pytest

from rangedraw.llm import repeats
from rangedraw.llm.suffixes import shared_starts, transform
from tests.llm.test_brute_force import plain_repeats


def collections():
    rng = np.random.default_rng(1)
    for trial in range(120):
        letters = 256 if trial % 7 == 0 else int(rng.integers(1, 4))
        most = 400 if trial % 7 == 0 else 14
        yield [bytes(rng.integers(0, letters, rng.integers(0, most)).astype(np.uint8)) for _ in range(rng.integers(1, 9))]
    yield [b"", b""]
    yield [bytes(range(256)), bytes(range(256))]


def alike(a, b):
    n = 0
    while n < min(len(a), len(b)) and a[n] == b[n]:
        n += 1
    return n


def test_transform_is_that_of_sorted_suffixes():
    for strings in collections():
        rows, common = transform(np.frombuffer(b"".join(strings), np.uint8), np.array([len(s) for s in strings]), 30)
        # Equal suffixes stand in the order of the rows that they extend, in the end of their strings.
        suffixes = sorted({s[at:] for s in strings for at in range(len(s) + 1)})
        got = rows.tolist()
        for text in suffixes:
            before = sorted((s[at - 1] + 1 if at else 0) for s in strings for at in range(len(s) + 1) if s[at:] == text)
            assert sorted(got[: len(before)]) == before
            got = got[len(before) :]
        ordered = sorted(s[at:] for s in strings for at in range(len(s) + 1))
        assert common.tolist() == [0] + [min(30, alike(a, b)) for a, b in zip(ordered, ordered[1:])]


@pytest.mark.parametrize("length", [1, 3, 20])
def test_shared_starts(length):
    for strings in collections():
        found, want = {}, {}
        for i, at, group in zip(*shared_starts(np.frombuffer(b"".join(strings), np.uint8), np.array([len(s) for s in strings]), length)):
            found.setdefault(int(group), set()).add((int(i), int(at)))
        for i, s in enumerate(strings):
            for at in range(len(s) - length + 1):
                want.setdefault(s[at : at + length], set()).add((i, at))
        assert sorted(map(sorted, found.values())) == sorted(sorted(v) for v in want.values() if len(v) > 1)


def steps(rows, buckets):
    """The operator's steps in this process, so that its bounds can be changed."""
    base = pd.DataFrame(rows, columns=["doc_id", "nth", "text"])
    local = pd.concat([*repeats._local(buckets)(iter([base[:7], base[7:]])), repeats._frame([])]).sort_values(["bucket", "kind"], kind="stable")
    first = pd.concat([*repeats._global(iter([local])), repeats._frame([])])
    wanted = first[first.kind > 1].groupby(["doc_id", "nth"]).agg(kinds=("kind", list), blobs=("blob", list)).reset_index()
    fetched = pd.concat([*repeats._fetch(buckets)(iter([base.merge(wanted, on=["doc_id", "nth"])])), repeats._frame([])]).sort_values(["bucket", "kind"], kind="stable")
    second = pd.concat([*repeats._compare(iter([fetched])), repeats._frame([])])
    spans = pd.concat([first[first.kind == 1], second]).groupby(["doc_id", "nth"]).agg(blobs=("blob", list)).reset_index()
    joined = base.merge(spans, on=["doc_id", "nth"], how="left")
    joined["blobs"] = [b if isinstance(b, list) else None for b in joined.blobs]
    kinds = set(fetched.kind)
    out = pd.concat(repeats._cut(iter([joined])))
    return sorted(zip(out.doc_id, out.n_bytes, out.n_removed, out.n_spans, out.kept_sha256), key=str), kinds


@pytest.mark.parametrize("hot,collection,segment", [(1000, 4000, 1 << 22), (0, 1, 300), (2, 3, 1000)])
def test_repeats_with_edges_near(monkeypatch, hot, collection, segment):
    monkeypatch.setattr(repeats, "HOT", hot)
    monkeypatch.setattr(repeats, "COLLECTION", collection)
    monkeypatch.setattr(repeats, "SEGMENT", segment)
    rng = np.random.default_rng(hot + 3)
    words = ["stone", "river", "é", "cloud", "x", "mountain", "🙂", "the quick brown fox jumps over"]
    passage = " ".join(rng.choice(words, 60))
    texts = []
    for i in range(25):
        a, n = int(rng.integers(0, 200)), int(rng.integers(80, 260))
        texts.append(" ".join(rng.choice(words, int(rng.integers(0, 120)))) + passage[a : a + n] + " ".join(rng.choice(words, int(rng.integers(0, 120)))))
    texts += [texts[3], texts[4] + "!", "ab" * 700, "", passage[: 99], passage[: 100], "q" * 150]
    rows = [(i, 0, t) for i, t in enumerate(texts)]
    got, kinds = steps(rows, 3)
    assert got == plain_repeats([(d, t) for d, _, t in rows])
    assert (3 in kinds) == (hot < 1000)

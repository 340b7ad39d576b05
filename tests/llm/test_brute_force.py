"""Operators that SQL cannot express, against plain versions of what they compute."""

import hashlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangedraw.llm import fingerprint, fixity, html_text, near_dedup, repeats, toxicity


def shingles(text: str | None) -> frozenset:
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    for c in "\t\n\v\f\r":
        low = low.replace(c, " ")
    ws = [w for w in low.split(" ") if w]
    if len(ws) < 5:
        return frozenset([tuple(ws)]) if ws else frozenset()
    return frozenset(tuple(ws[i : i + 5]) for i in range(len(ws) - 4))


def components_of(sets: dict) -> dict:
    """The smallest id reachable over links of similarity 0.75 or more."""
    root = {d: d for d in sets}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= 75 * len(x | y):
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {d: find(d) for d in ids}


def test_links_around_the_limit_are_all_found(spark):
    """Pairs at similarities from 0.70 to 0.80, exactly 0.75 among them: none is missed, none is made up."""
    rng = np.random.default_rng(5)
    rows, at = [], 0
    for group in range(60):
        n = int(rng.integers(120, 260))
        words = [f"g{group}w{i}" for i in range(n + 4)]
        rows.append((at, " ".join(words)))
        for changed in rng.integers(int(n * 0.10), int(n * 0.19), 4):
            # Words off the end: shingles shrink one by one, so similarities lie on both sides of the limit.
            rows.append((at + 1 + int(rng.integers(1, 10**6)), " ".join(words[int(changed) :] + [f"x{group}{changed}{j}" for j in range(int(changed) // 2)])))
        at += 2_000_000
    rows += [(10**9, " ".join(f"e{i}" for i in range(11))), (10**9 + 1, " ".join(f"e{i}" for i in range(2, 11)))]  # 5 of 7
    rows += [(10**9 + 5, " ".join(f"f{i}" for i in range(10))), (10**9 + 6, " ".join(f"f{i}" for i in range(1, 10)))]  # 5 of 6
    rows += [(10**9 + 8, " ".join(f"h{i}" for i in range(12))), (10**9 + 9, " ".join(f"h{i}" for i in range(2, 12)))]  # 6 of 8: exactly 0.75
    got = {r.doc_id: r.component_id for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = components_of({d: shingles(t) for d, t in rows})
    assert want[10**9 + 9] == 10**9 + 8 and want[10**9 + 1] == 10**9 + 1
    assert got == want


def test_large_keys_are_dealt_out(spark, monkeypatch):
    """Cells and lists much smaller than a group give the same components."""
    for name, n in (("CELL", 4), ("PARTNERS", 2), ("LARGE", 3)):
        monkeypatch.setattr(near_dedup, name, n)
    rng = np.random.default_rng(8)
    base = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(90):
        words = list(base)
        for j in rng.choice(300, 4 + i % 7, replace=False):
            words[j] = f"c{i % 30}n{j}"
        rows.append((i, " ".join(words)))
    rows += [(100 + i, " ".join(base)) for i in range(60)] + [(7, "one id on two rows")]
    got = {r.doc_id: r.component_id for r in near_dedup.near_duplicates(spark.createDataFrame([r for r in rows if r[1] != "one id on two rows"], "doc_id long, text string")).collect()}
    assert got == components_of({d: shingles(t) for d, t in rows if t != "one id on two rows"})


def plain_levels(data: bytes) -> list[int]:
    top = 64 * 6 * (1 << 20)
    return [(top - sum(round((1 << 20) * n * np.log2(n)) for n in Counter(data[i : i + 64]).values())) * 1000 // top for i in range(len(data) - 63)]


def plain_form(text: str, rank: list[int]) -> str:
    """A digest by its definition, one window at a time."""
    data = text.encode()
    if not data:
        return ""
    if len(data) < 64:
        starts = [0]
    else:
        level = [rank[x] for x in plain_levels(data)]
        n = len(level)
        best = [min(range(i, min(i + 64, n)), key=lambda j: (level[j], j)) for i in range(max(1, n - 63))]
        wins = Counter(best)
        starts = sorted(j for j in wins if wins[j] >= 16) or [min(wins, key=lambda j: (-wins[j], j))]
    filters = []
    for lo in range(0, len(starts), 128):
        bits = bytearray(256)
        for s in starts[lo : lo + 128]:
            h, cut = 0x243F6A8885A308D3, data[s : s + 64].ljust(64, b"\0")
            for j in range(8):
                h = (h ^ int.from_bytes(cut[8 * j : 8 * j + 8], "little")) * 0x9E3779B97F4A7C15 % 2**64
                h ^= h >> 29
            h = (h ^ (h >> 32)) * 0xD6E8FEB86659FD93 % 2**64
            for j in range(5):
                bit = (h >> (11 * j)) % 2048
                bits[bit // 8] |= 128 >> (bit % 8)
        filters.append((len(starts[lo : lo + 128]), bytes(bits)))
    return fingerprint.text_form((np.array([list(f) for _, f in filters], np.uint8), np.array([n for n, _ in filters])))


def test_fingerprints_by_definition(spark):
    rng = np.random.default_rng(2)
    words = "lorem Ipsum 42 dölor sit amet consectetur 🙂 adipiscing elit sed".split()
    texts = [" ".join(rng.choice(words, n)) for n in (3, 9, 12, 40, 300, 900)] + ["", None, "a" * 500, "b"]
    rows = list(enumerate(texts))
    got = {r.doc_id: r for r in fingerprint.fingerprints(spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as part", "2 as tie", "3 as p", "4 as head")).collect()}
    counts = Counter(x for t in texts for x in plain_levels((t or "").encode()))
    rank = [0] * 1001
    for r, level in enumerate(sorted(range(1001), key=lambda x: (counts[x], x))):
        rank[level] = r
    for d, t in rows:
        t, following = t or "", rows[(d - 1) % len(rows)][1] or ""
        n = len(t) // 3
        new = t[: len(t) - n] + following[:n]
        r = got[d]
        assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(new.encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint) == (plain_form(t, rank), plain_form(new, rank))
        parse, like = fingerprint.parse, fingerprint.likeness
        assert r.near_edited == pytest.approx(like(parse(r.fingerprint), parse(r.edited_fingerprint)))
        assert r.near_next == pytest.approx(like(parse(r.fingerprint), parse(plain_form(following, rank))))


def test_long_texts_in_parts_are_as_in_one(monkeypatch):
    """The entropy histogram and repeated-byte segments meet at their edges without loss."""
    import pandas as pd

    text = " ".join(np.random.default_rng(4).choice(["alpha", "beta", "gamma", "delta"], 3000))
    whole = next(fingerprint._histogram(iter([pd.DataFrame({"text": [text]})])))
    monkeypatch.setattr(fingerprint, "_CHUNK", 700)
    parts = next(fingerprint._histogram(iter([pd.DataFrame({"text": [text]})])))
    assert whole.equals(parts)


def plain_repeats(rows):
    seen, out = set(), []
    for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or "")):
        raw = (t or "").encode()
        gone = np.zeros(len(raw), bool)
        for i in range(len(raw) - 99):
            if raw[i : i + 100] in seen:
                gone[i : i + 100] = True
            seen.add(raw[i : i + 100])
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        out.append((d, len(raw), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def test_repeats_across_segments_and_rows(spark, monkeypatch):
    monkeypatch.setattr(repeats, "SEGMENT", 1000)
    rng = np.random.default_rng(6)
    words = ["stone", "river", "é", "cloud", "x", "mountain", "🙂"]
    passage = " ".join(rng.choice(words, 60))
    rows = [(i % 9, " ".join(rng.choice(words, int(rng.integers(0, 500)))) + passage * (i % 3)) for i in range(30)]
    rows += [(3, rows[0][1]), (3, rows[0][1]), (50, "ab" * 2500), (51, passage[5:] * 30), (None, passage), (None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as nth", "2 as bucket", "3 as kind", "'b' as blob")
    got = sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(df).collect()), key=str)
    assert got == plain_repeats(rows)


def test_fixity_hashes_offsets_and_roots(spark):
    """Every hash, place and offset as worked out record by record."""
    rows = [(i, f"u{i}", "body " * (i % 4)) for i in range(1180)] + [(7, "u7", "again"), (7, "u7", "again")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as archive", "2 as place", "3 as `offset`", "4 as id", "5 as share", "6 as level")
    report = fixity.fixity_report(df, df).collect()
    assert len(report) == len(rows) and all(r.intact and r.state == "intact" and r.replica_offset == r.offset for r in report)
    made = spark.createDataFrame(rows, "a long, b string, c string").select("a", fixity.record(*map(F.col, "abc")).alias("r")).collect()
    records = sorted(((r.a, hashlib.sha256(r.r.encode()).hexdigest(), r.r.encode()) for r in made), key=lambda x: x[:2])
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    want, nodes, at, place, archive = {}, {}, 0, 0, 0
    for d, body, raw in records:
        if d // 1000 != archive:
            archive, at, place = d // 1000, 0, 0
        leaf = sha(f"{len(raw)}:{body}")
        want.setdefault(d, []).append((archive, place, at, len(raw), leaf))
        nodes.setdefault(d, []).append((len(raw), leaf))
        at, place = at + len(raw), place + 1
    level = {}
    for d, held in nodes.items():
        size = sum(n for n, _ in held)
        if len(held) == 1:
            level[d] = (size, held[0][1])
        else:
            sums = [sum(int(sha(h)[lo : lo + 15], 16) for _, h in held) for lo in (0, 15)]
            level[d] = (size, sha(f"{len(held)}:{size}:{sums[0]}:{sums[1]}"))
    for up in (10, 10, 10):
        above = {}
        for d in sorted(level):
            above.setdefault(d // up, []).append((d, *level[d]))
        level = {p: (sum(n for _, n, _ in c), sha(",".join(f"{d}:{n}:{h}" for d, n, h in c))) for p, c in above.items()}
    got = {}
    for r in sorted(report, key=lambda r: (r.page_id, r.place)):
        got.setdefault(r.page_id, []).append((r.archive, r.place, r.offset, r.length, r.leaf_sha256))
        assert r.root_sha256 == level[r.archive][1]
    assert got == want
    none = df.limit(0)
    assert fixity.fixity_report(none, none).count() == 0
    assert {r.state for r in fixity.fixity_report(none, df).collect()} == {"extra"} and {r.state for r in fixity.fixity_report(df, none).collect()} == {"missing"}


def test_one_inserted_byte_opens_one_record(spark):
    rows = [(i, f"u{i}", "text " * 5) for i in range(100)]
    worn = [(i, u, t + "!" if i == 10 else t) for i, u, t in rows]
    schema = "page_id long, url string, html string"
    a, b = (fixity.leaves(spark.createDataFrame(x, schema)) for x in (rows, worn))
    assert [(r.id, r.delta) for r in fixity.audit(fixity.tree(a), fixity.tree(b)).collect()] == [(10, 1)]
    got = fixity.fixity_report(spark.createDataFrame(rows, schema), spark.createDataFrame(worn, schema)).collect()
    by = {r.page_id: r for r in got}
    assert [r.page_id for r in got if not r.intact] == [10] and by[9].state == "intact"
    assert by[11].state == "shifted" and by[99].replica_offset == by[99].offset + 1


def test_records_without_ids_are_spread(spark):
    rows = [(None, None, f"page {i}") for i in range(400)] + [(-5, "n", "x"), (-1, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = fixity.fixity_report(df, fixity.worn_replica(df)).collect()
    assert len(got) == 402 and all(r.intact for r in got)
    assert max(np.unique([r.archive for r in got if r.page_id is None], return_counts=True)[1]) < 20
    assert len({r.archive for r in got if r.page_id is not None} & {r.archive for r in got if r.page_id is None}) == 0


@pytest.mark.parametrize("attributes,kept", [("style='overflow:hidden'", True), ("aria-hidden='false'", True), ("data-note='the hidden gem'", True), ("class='entry-header'", True), ("class='post social-science'", True), ("id='search-results'", True), ("hidden", False), ('aria-hidden="true"', False), ("style='color:red; display: none'", False), ("class='comments'", False), ("class='ad-slot'", False)])
def test_what_hides_an_article(attributes, kept):
    tree = html_text.grow(html_text.labelled_rows())
    page = f"<html><body><nav><a href=x>Home</a></nav><article {attributes}><h1>T</h1><p>One two three &amp; four<br>five.<p>Short.</article><footer>f</footer></body></html>"
    assert html_text.main_text(page, tree) == ("T One two three & four five. Short." if kept else "")


def test_pages_of_odd_shapes(spark):
    tree = html_text.grow(html_text.labelled_rows())
    long = "word " * 300_000
    assert html_text.main_text(f"<article><p>{long}</article>", tree) == long.strip()
    assert html_text.main_text("<article><p class=ad>Buy this<p>Stay here</article>", tree) == "Stay here"
    assert html_text.main_text("<article>a<div class='comments'><p>me</p></div>b</article>", tree) == "a b"
    rows = [(1, "u", "<article>x</article>"), (1, "u", "<article>x</article>"), (2, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "'c' as text", "9 as n_chars")
    got = sorted((r.page_id, r.text, r.n_chars) for r in html_text.extract(df).collect())
    assert got == [(1, "x", 1), (1, "x", 1), (2, "", 0)]
    assert html_text.extract(df.limit(0)).count() == 0


def test_kernel_by_definition():
    """Folded tables, in one part or several, give the kernel that a sum over all subsequences gives."""
    from itertools import combinations

    def plain(a, b):
        total = 0.0
        for i in combinations(range(len(a)), 3):
            for j in combinations(range(len(b)), 3):
                if all(a[x] == b[y] for x, y in zip(i, j)):
                    total += 0.6 ** (i[2] - i[0] + 1 + j[2] - j[0] + 1)
        return total

    landmarks = ["moronic", "абвгдежз", "ijklmnop", "αβγδεζηθ"]
    words = ["m.o.ronic", "moron", "абвг", "pon", "xy", "αβγαβγ"]
    for letters in (63, 9):
        toxicity.LETTERS = letters
        triples = toxicity.Triples(landmarks)
        assert len(triples.parts) == (1 if letters == 63 else 4)
        want = [[plain(w, l) / max((plain(w, w) * plain(l, l)) ** 0.5, 1e-12) for l in landmarks] for w in words]
        assert np.allclose(triples.kernel(words), want, atol=1e-5)
        weights = np.array([1.0, -2.0, 0.5, 3.0])
        assert np.allclose(triples.folded(weights).kernel(words)[:, 0], np.array(want) @ weights, atol=1e-4)
    toxicity.LETTERS = 63


def test_training_is_repeatable_and_takes_odd_rows(spark):
    rows = [(i, f"some text {i} " + ("you moronic thing" if i % 2 else "kind friend")) for i in range(80)] + [(4, "another text of id four"), (None, "x"), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as toxic", "0.1D as score")
    labels = spark.createDataFrame([(i, i % 2) for i in range(80)] + [(4, 1), (None, 1)], "doc_id long, toxic int")
    a = toxicity.labelled_sample(docs, labels)
    assert a == toxicity.labelled_sample(docs.repartition(7), labels.repartition(3))
    assert toxicity.toxicity(docs.limit(0), labels).count() == 0
    got = toxicity.toxicity(docs, labels).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)

"""The operators on small tables: odd rows, brute force and round trips."""

import hashlib
import zlib

import numpy as np
import pytest

from rangedraw.llm import decontaminate, fingerprint, fixity, html_text, near_dedup, packing, repeats, secrets, simple8b, toxicity
from rangedraw.llm.tokens import Encoder, encoder, vocabulary_path

BASE = "the quick brown fox jumps over the lazy dog while seven wise owls watch from a tall dark tree near the old stone bridge at dawn"
ROWS = [
    (1, BASE + " token = 'abcdef12' end", "en", "a", 1),
    (2, BASE + " token = 'abcdef12' end", "en", "a", 1),
    (3, None, None, None, None),
    (4, "", "en", "b", 0),
    (None, "AKIA" + "A" * 16 + " lone", "en", None, 5),
    (6, "x " * 3000 + BASE, "de", "c", 9),
    (7, "é🙂 ß", "fr", "c", 4),
    (7, "é🙂 ß", "fr", "c", 4),
    (8, "0123456789abcdef01234567", "en", "d", 24),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA).selectExpr("*", "'clash' as score", "1 as key", "2 as row")


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_secrets(docs, none):
    got = secrets.digest(secrets.scan(docs)).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ROWS) and by[1].n_assign == 1 and by[None].n_access == 1 and by[8].n_hex == 1
    assert by[3].base_sha256 == hashlib.sha256(b"").hexdigest() and by[8].spans == "hex:0:24"
    clean = {r.doc_id: r.text for r in secrets.redact(docs).collect()}
    assert "abcdef12" not in clean[1] and clean[3] is None and clean[8] == "[SECRET]"
    assert secrets.digest(secrets.scan(none)).count() == 0
    assert secrets.trigram_query("[0-9a-f]{24,}") == [[]] and secrets.trigram_query("abcd") == [["abc", "bcd"]]


def test_packing(docs, none):
    got = packing.pack_documents(docs, vocabulary_path("byte_bpe_50k.json")).collect()
    encode = encoder(vocabulary_path("byte_bpe_50k.json")).library.encode
    want = sum(len(encode(r[1] or "", add_special_tokens=False).ids) + 1 for r in ROWS)
    assert sum(r.length for r in got) == want
    seen = {}
    for r in got:
        seen.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for pieces in seen.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 1024
    assert packing.pack_documents(none, vocabulary_path("byte_bpe_50k.json")).count() == 0


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_tokens_are_the_librarys(name):
    e = encoder(vocabulary_path(name))
    texts = [r[1] or "" for r in ROWS] + ["İstanbul ΣΑΣ\x00 a\x1cb", "tab\tnew\n\n\nline   spaces", "中文 🙂 é"]
    assert e.encode(texts) == e.by_library(texts)


def test_simple8b_round_trip(docs, none):
    rng = np.random.default_rng(0)
    for v in ([], [0] * 500, rng.integers(0, 50000, 9000), rng.integers(0, 2**63, 300), [2**64 - 1, 1, 2**60, 0]):
        ids = np.array(v, dtype=np.uint64)
        assert (simple8b.read_block(simple8b.block_bytes([1, None], [len(ids), 0], ids))[1] == ids).all()
    with pytest.raises(ValueError):
        simple8b.read_block(b"\0" * 20)
    path = vocabulary_path("word_bpe_49k.json")
    got = simple8b.decode_blocks(simple8b.write_ids(docs, path)).orderBy("start").collect()
    library, at = encoder(path).library, 0
    for r, (d, text) in zip(got, sorted(((r[0], r[1] or "") for r in ROWS), key=lambda x: (x[0] is not None, x[0] or 0, x[1]))):
        ids = np.array(library.encode(text, add_special_tokens=False).ids + [2], "<u4")
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (d, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert simple8b.decode_blocks(simple8b.write_ids(none, path)).count() == 0


def test_toxicity(spark, docs):
    texts = [f"{BASE} you {w} {i}" for i in range(30) for w in ("moronic", "friend")]
    model = toxicity.train(texts, [1, 0] * 30)
    hard = model.score(["what a m.o.ronic thing", "what a mo-ronnic idea", BASE, None, ""])
    assert hard[0] > 0.5 and hard[1] > 0.5 and max(hard[2:]) < 0.3
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.toxicity(docs, labels).count() == len(ROWS)
    assert set(toxicity.without_toxic(docs, model).columns) == set(docs.columns)


def test_html(spark):
    page = "<html><head><title>t</title><script>var a='</p>';</script></head><body><nav><a href='/x'>x</a></nav><div class=ad>Buy</div><article><h1>Head &amp; line</h1><p>One  two<br>three</article><div class='comments'><p>me too</p></div><footer>f</footer>"
    rows = [(1, "u", page), (2, None, None), (3, "v", ""), (None, "w", "<p>" + BASE)]
    got = {r.page_id: (r.text, r.n_chars) for r in html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == ("Head & line One two three", 25) and got[2] == ("", 0) and got[3] == ("", 0) and got[None][0] == BASE


def test_repeats(spark, none):
    long = BASE * 3
    rows = [(3, long), (1, long[10:260]), (2, "z" * 450), (5, None), (4, "pre" + long[5:] + "post" + long[5:140]), (None, long[:99])]
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    seen, want = set(), {}
    for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        raw = (t or "").encode()
        gone = np.zeros(len(raw), bool)
        for i in range(len(raw) - 99):
            w = raw[i : i + 100]
            if w in seen:
                gone[i : i + 100] = True
            seen.add(w)
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        want[d] = (len(raw), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), hashlib.sha256(kept).hexdigest())
    assert got == want
    assert repeats.remove_repeats(none).count() == 0


def test_near_duplicates(docs, none):
    got = near_dedup.near_duplicates(docs).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ROWS) and by[2].component_id == 1 and not by[2].kept and by[1].kept
    assert by[3].n_shingles == 0 and by[4].kept and by[None].kept and by[7].n_shingles == 1
    assert near_dedup.near_duplicates(none).count() == 0


def test_decontamination(spark, docs, none):
    items = spark.createDataFrame([(10, " ".join(BASE.split()[:15])), (2, "lone"), (3, None), (4, "owls watch from")], "item_id long, text string")
    by = {r.doc_id: r for r in decontaminate.contamination(docs, items).collect()}
    assert (by[1].n_hit, by[1].n_items, by[1].contaminated) == (15, 2, True) and by[None].n_items == 1
    assert by[1].items_sha256 == hashlib.sha256(b"10,4").hexdigest() and by[3].n_words == 0 and not by[6].contaminated
    assert decontaminate.contamination(none, items).count() == 0
    assert decontaminate.contamination(docs, items.limit(0)).filter("n_hit > 0").count() == 0


def test_fingerprints(docs, none):
    got = fingerprint.fingerprints(docs).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ROWS) and by[1].fingerprint == by[2].fingerprint and by[4].fingerprint == ""
    assert by[2].near_next == pytest.approx(1.0)  # its next document is 1, its copy
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got)
    order = sorted(((r[0], r[1] or "") for r in ROWS if r[0] != 7 and r[0]), key=lambda r: -r[0])
    text = dict(order)
    assert by[2].edited_sha256 == hashlib.sha256(fingerprint.edited(text[2], text[1]).encode()).hexdigest()
    assert fingerprint.fingerprints(none).count() == 0


def test_fixity(spark):
    pages = spark.createDataFrame([(i, f"u{i}", BASE * (i % 5)) for i in range(2300)] + [(None, None, None)], "page_id long, url string, html string")
    worn = fixity.worn_replica(pages)
    got = fixity.fixity_report(pages, worn).collect()
    bad = {r.page_id for r in got if not r.intact}
    want = {i for i in range(2300) if zlib.crc32(str(i).encode()) % 97 == 5 and i % 5}
    assert len(got) == 2301 and bad == want

"""The operators' own results, not only the digests that the queries show."""

import zlib

import numpy as np

from rangedraw.llm import fixity, packing, queries
from rangedraw.llm.tokens import encoder, vocabulary_path
from tests.llm.test_operators import ROWS, docs  # noqa: F401


def test_packed_sequences_hold_all_ids(docs, monkeypatch):  # noqa: F811
    path = vocabulary_path("byte_bpe_50k.json")
    got = packing.pack_documents(docs, path, 64).collect()
    encode = encoder(path).library.encode
    want = sorted(np.array(encode(r[1] or "", add_special_tokens=False).ids + [0], "<u4").tobytes() for r in ROWS)
    texts, at = [], {}
    for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
        assert len(r.ids) == 4 * r.length and r.offset == at.get(r.sequence_id, 0)
        at[r.sequence_id] = r.offset + r.length
    by = {}
    for r in got:
        by.setdefault((r.doc_id, r.doc_tokens), {}).setdefault(r.start, []).append(bytes(r.ids))
    for parts in by.values():  # rows alike in id and length are copies here
        for i in range(len(parts[0])):
            texts.append(b"".join(parts[s][i] for s in sorted(parts)))
    assert sorted(texts) == want and max(at.values()) <= 64
    monkeypatch.setattr(queries, "table", lambda *_: docs)
    thin = queries.op2_packing(docs.sparkSession, "")
    assert thin.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    whole = packing.pack_documents(docs, path).collect()
    assert sorted((r.length, zlib.crc32(r.ids)) for r in whole) == sorted((r.length, r.ids_crc32) for r in thin.collect())


def test_audit_places_damage_that_moves_records(spark):
    text = "é<p>body</p>"
    rows = [(i, f"u{i}", text * (1 + i % 3)) for i in range(1500)] + [(20, "u20", "twice"), (20, "u20", "twice"), (None, None, None)]
    theirs = [r for r in rows if r[0] not in (3, 1200)]  # two are missing
    theirs = [(d, u, t[:5] if d == 100 else "è" + t[1:] if d == 700 else t + "." if d == 1300 else t) for d, u, t in theirs]
    theirs += [(500, "new", "x"), (1499, "u1499", "again"), (2500, "v", "y")]
    schema = "page_id long, url string, html string"
    got = fixity.fixity_report(spark.createDataFrame(rows, schema), spark.createDataFrame(theirs, schema)).collect()
    by = {s: sorted(r.page_id for r in got if r.state == s) for s in ("changed", "missing", "extra")}
    assert by == {"changed": [100, 700, 1300], "missing": [3, 1200], "extra": [500, 1499, 2500]}
    assert len(got) == len(rows) + 3 and sum(not r.intact for r in got) == 8
    sound = {r.page_id: r for r in got if r.intact}
    assert sound[2].state == "intact" and sound[4].state == "shifted" and sound[4].replica_offset < sound[4].offset
    assert sound[1100].state == "intact" and sound[1201].state == "shifted" and sound[None].state == "intact"


def test_wear_of_all_kinds_is_found(spark):
    pages = spark.createDataFrame([(i, f"u{i}", "é" * 9) for i in range(2300)], "page_id long, url string, html string")
    got = fixity.fixity_report(pages, fixity.worn_replica(pages, extra=211)).collect()
    worn = {i: zlib.crc32(str(i).encode()) // 97 % 4 for i in range(2300) if zlib.crc32(str(i).encode()) % 97 == 5}
    assert {r.page_id for r in got if r.state == "missing"} == {i for i, k in worn.items() if k == 3}
    assert {r.page_id for r in got if r.state == "changed"} == {i for i, k in worn.items() if k < 3} and set(worn.values()) == {0, 1, 2, 3}
    assert {r.page_id for r in got if r.state == "extra"} == {i for i in range(2300) if zlib.crc32(str(i).encode()) % 211 == 7}

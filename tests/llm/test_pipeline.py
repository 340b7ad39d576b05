"""The corpus pipeline: every stage against a plain version, and the whole on a small corpus of odd rows."""

import importlib.util
import re

import numpy as np
import pytest

from rangedraw.llm.tokens import vocabulary_path
from tests.llm.test_brute_force import components_of, shingles

pytestmark = pytest.mark.skipif(importlib.util.find_spec("corpus_pipeline") is None, reason="no pipeline here")

WORDS = "alder birch cedar dogwood elm fir ginkgo hazel ivy juniper kapok larch maple nutmeg oak pine quince rowan spruce teak".split()
ITEM = "a benchmark question asks which of these thirteen words may never be seen in training data at all"


def sentence(seed: int, n: int = 40) -> str:
    return " ".join(np.random.default_rng(seed).choice(WORDS, n))


def rows() -> list[tuple]:
    long = sentence(1, 400)
    out = [(i, sentence(i), "en", "s", 1) for i in range(1, 40)]
    out += [(i, f"{sentence(i)} you moronic fool", "en", "t", 1) for i in range(40, 80)]
    out += [(i, sentence(7), "en", "copy", 1) for i in range(80, 90)]
    out += [(90, ITEM + " " + sentence(90, 20), "en", "b", 1), (91, ITEM + " " + sentence(91, 2000), "en", "b", 1)]
    out += [(92, long, "en", "near", 1), (93, long.replace("alder", "olive", 3), "en", "near", 1)]
    out += [(94, None, None, None, None), (95, "", "en", "", 0), (None, sentence(95) + " password = hunter2222", None, None, 5)]
    out += [(96, sentence(96) + " token: abcdef123456 end", "de", "k", 3), (96, sentence(96) + " token: abcdef123456 end", "de", "k", 3), (97, "  \n\t ", "en", "w", 5)]
    return out


CLASH = "'x' as k, 1 as d, 2 as found, 3 as kinds, 'y' as text_key, true as was_null, 0.5D as score, 'z' as _row_key, 9 as `row`, 8 as bad_id, 7 as id, 6 as rep"


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    at = str(tmp_path_factory.mktemp("corpus"))
    docs = spark.createDataFrame(rows(), "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{at}/documents.parquet")
    labels = [(i, 1, int(40 <= i < 80)) for i in range(1, 80)] + [(None, 1, 1), (3, None, None)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{at}/labels.parquet")
    spark.createDataFrame([("i1", ITEM), ("i2", None), ("i3", "")], "item_id string, text string").write.parquet(f"{at}/benchmark.parquet")
    return at


def texts(df):
    return sorted((r.doc_id is not None, r.doc_id or 0, r.text is not None, r.text or "") for r in df.collect())


def test_every_stage_keeps_columns_and_clean_rows(spark, corpus):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{corpus}/documents.parquet").selectExpr("*", *CLASH.split(", "))
    stages = dict(P.STAGES)
    assert [n for n, _ in P.STAGES] == ["toxicity", "near_dedup", "decontamination", "secret_scan", "packing"]
    everything = texts(docs)

    clean = stages["toxicity"](spark, docs, corpus)
    assert clean.columns == docs.columns
    assert texts(clean) == [t for t in everything if "moronic" not in t[3]]

    unique = stages["near_dedup"](spark, docs, corpus)
    assert unique.columns == docs.columns
    by_id = {}
    for r in rows():
        if r[0] is not None:
            by_id.setdefault(r[0], r[1])
    comp = components_of({d: shingles(t) for d, t in by_id.items()})
    assert texts(unique) == [t for t in everything if not t[0] or comp[t[1]] == t[1]]

    uncontaminated = stages["decontamination"](spark, docs, corpus)
    assert uncontaminated.columns == docs.columns
    item = ITEM.split()
    windows = {tuple(item[i : i + 13]) for i in range(len(item) - 12)}

    def bad(text):
        ws = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text.lower())
        hit = {j for i in range(len(ws) - 12) if tuple(ws[i : i + 13]) in windows for j in range(i, i + 13)}
        return bool(hit) and 20 * len(hit) >= len(ws)

    assert bad(rows()[89][1]) and not bad(rows()[90][1])
    assert texts(uncontaminated) == [t for t in everything if not bad(t[3])]

    redacted = stages["secret_scan"](spark, docs, corpus)
    assert redacted.columns == docs.columns and redacted.schema == docs.schema
    plain = [(*t[:3], re.sub(r"password = hunter2222|token: abcdef123456", "[SECRET]", t[3])) for t in everything]
    assert texts(redacted) == sorted(plain)
    first = redacted.filter("doc_id = 96").first()
    assert first.n_chars == len(first.text) and first.k == "x" and first.was_null and first.found == 2


def test_stages_take_empty_tables(spark, corpus):
    import corpus_pipeline as P

    none = spark.read.parquet(f"{corpus}/documents.parquet").limit(0)
    for _, stage in P.STAGES:
        assert stage(spark, none, corpus).count() == 0


def test_run_packs_what_the_stages_keep(spark, corpus):
    import corpus_pipeline as P
    from tokenizers import Tokenizer

    got = P.run(spark, corpus).collect()
    encode = Tokenizer.from_file(vocabulary_path("byte_bpe_50k.json")).encode
    kept = [(r[0], r[1]) for r in rows() if not (40 <= (r[0] or 0) < 90 or r[0] in (90, 93))]
    kept = [(d, re.sub(r"password = hunter2222|token: abcdef123456", "[SECRET]", t or "")) for d, t in kept]
    want = sorted(((d if d is not None else -1), np.array(encode(t, add_special_tokens=False).ids + [0], "<u4").tobytes()) for d, t in kept)
    whole = {}
    for r in got:
        whole.setdefault(r.doc_id if r.doc_id is not None else -1, {}).setdefault(r.start, []).append(bytes(r.ids))
    have = sorted((d, b"".join(parts[s][i] for s in sorted(parts))) for d, parts in whole.items() for i in range(len(parts[0])))
    assert have == want
    ends = {}
    for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == ends.get(r.sequence_id, 0)
        ends[r.sequence_id] = r.offset + r.length
    assert max(ends.values()) <= 1024

"""Benchmark decontamination by winnowing, with DataFrame functions only.

Every word becomes a 64-bit hash, every GRAM consecutive words a fingerprint, and of every NEIGHBOURS consecutive
fingerprints the smallest is kept. GRAM + NEIGHBOURS - 1 words make the shortest benchmark window, so a document that
holds such a window and the window itself keep a fingerprint in common: no shared span of that length is lost. Only
documents that meet a benchmark fingerprint go on; there the hits are extended to whole windows by position.
Items shorter than a window are windows of their own length, found by hashes of that many words.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rangedraw.session import stored

WINDOW, GRAM = 13, 5
NEIGHBOURS = WINDOW - GRAM + 1
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Everything in ASCII that is neither digit nor letter.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: A benchmark whose windows take fewer bytes is broadcast; a larger one is joined by shuffles.
BROADCAST_BYTES = 64 << 20


def words(text: Column) -> Column:
    split = F.split(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), BETWEEN)
    return F.filter(split, lambda w: w != "")


def _hashes(ws: Column) -> Column:
    return F.transform(ws, lambda w: F.xxhash64(w))


def grams(hashes: str, n: int) -> Column:
    """Hash of n consecutive words, for each place where n words are left. Takes a column's name: an expression would
    be evaluated again for every element."""
    ahead = lambda i: [F.get(F.col(hashes), i + j) for j in range(1, n)]
    return F.slice(F.transform(hashes, lambda h, i: F.xxhash64(h, *ahead(i))), 1, F.greatest(F.size(hashes) - (n - 1), F.lit(0)))


def winnow(fingerprints: str) -> Column:
    """The distinct minima of all NEIGHBOURS consecutive fingerprints, or the minimum of all where there are fewer."""
    n = F.size(fingerprints)
    least = F.transform(fingerprints, lambda h, i: F.least(h, *[F.get(F.col(fingerprints), i + j) for j in range(1, NEIGHBOURS)]))
    return F.array_distinct(F.slice(least, 1, F.greatest(n - (NEIGHBOURS - 1), F.least(n, F.lit(1)))))


def benchmark_windows(items: DataFrame) -> DataFrame:
    """item_id, n (words of the window), window (its hash), prints (what winnowing keeps of it)."""
    w = items.select("item_id", words(F.col("text")).alias("ws")).filter(F.size("ws") > 0)
    w = w.withColumn("n", F.least(F.size("ws"), F.lit(WINDOW)))
    starts = F.sequence(F.lit(1), F.size("ws") - F.col("n") + 1)
    at = w.select("item_id", "n", F.explode(F.transform(starts, lambda i: F.slice("ws", i, F.col("n")))).alias("ws"))
    h = at.select("item_id", "n", _hashes(F.col("ws")).alias("h"))
    # The hash of a window's words must be made in the same way as grams() makes it: n arguments.
    whole = F.coalesce(*[F.when(F.col("n") == n, F.xxhash64(*[F.get("h", F.lit(j)) for j in range(n)])) for n in range(1, WINDOW + 1)])
    g = h.select("item_id", "n", whole.alias("window"), grams("h", GRAM).alias("g"))
    return g.select("item_id", "n", "window", winnow("g").alias("prints")).distinct()


def _small(df: DataFrame, rows: int, width: int) -> DataFrame:
    return F.broadcast(df) if rows * width <= BROADCAST_BYTES else df


def contamination(docs: DataFrame, items: DataFrame, keep_key: bool = False) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated for every row of docs (doc_id, text).

    Null texts have no words. Rows that repeat a doc_id count by their own text; rows alike in both give equal
    results. keep_key adds text_key, a hash of the row's text. Items with a null item_id are found too, but have no name in items_sha256. Without items nothing is hit.
    """
    windows = stored(benchmark_windows(items), "windows")
    n_windows = windows.count()
    lengths = [r.n for r in windows.select("n").distinct().collect()]  # at most WINDOW rows
    short = [n for n in lengths if n < WINDOW]
    base = docs.select("doc_id", "text", F.xxhash64("text").alias("text_key"), words(F.col("text")).alias("ws"))
    hashed = base.select("doc_id", "text_key", F.size("ws").cast("long").alias("n_words"), _hashes(F.col("ws")).alias("h"))
    # Prints of the shared winnow, and for each short length the hashes of that many words, which need no winnowing.
    marked = hashed.select("doc_id", "text_key", "n_words", grams("h", GRAM).alias("g"), *[F.array_distinct(grams("h", n)).alias(f"g{n}") for n in short])
    marks = F.concat(winnow("g"), *[F.col(f"g{n}") for n in short])
    prints = stored(marked.select("doc_id", "text_key", "n_words", marks.alias("marks")), "prints")
    wanted = windows.filter(F.col("n") == WINDOW).select(F.explode("prints").alias("mark")).union(windows.filter(F.col("n") < WINDOW).select(F.col("window"))).distinct()
    found = prints.select("doc_id", "text_key", F.explode("marks").alias("mark")).join(_small(wanted, n_windows * NEIGHBOURS, 16), "mark")
    # One row for each document that holds a benchmark's fingerprint: the only ones whose words are looked at again.
    hit_docs = stored(found.select("doc_id", "text_key").distinct(), "hits")
    n_hits = hit_docs.count()
    keyed = docs.select("doc_id", F.xxhash64("text").alias("text_key"), "text")
    near = _small(hit_docs.select(F.col("doc_id").alias("d"), F.col("text_key").alias("k")), n_hits, 32)
    again = keyed.join(near, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("text_key") == F.col("k")), "left_semi")
    h = again.dropDuplicates(["doc_id", "text_key"]).select("doc_id", "text_key", _hashes(words(F.col("text"))).alias("h"))
    spot = lambda n: F.transform(grams("h", n), lambda g, i: F.struct(F.lit(n).alias("n"), i.alias("at"), g.alias("window")))
    spots = F.concat(*map(spot, lengths or [WINDOW]))
    at = h.select("doc_id", "text_key", F.inline(spots))
    hits = at.join(_small(windows.select("item_id", "n", "window"), n_windows, 32), ["n", "window"])
    # A word position is hit once however many windows cover it: the last window start at or before it decides.
    cover = hits.groupBy("doc_id", "text_key").agg(F.collect_set(F.struct("at", "n")).alias("spans"), F.sort_array(F.collect_set(F.col("item_id").cast("string"))).alias("items"), F.count_distinct(F.coalesce(F.col("item_id").cast("string"), F.lit("null"))).alias("n_items"))
    ordered = F.array_sort("spans")
    total = F.aggregate(ordered, F.struct(F.lit(0).alias("end"), F.lit(0).alias("sum")), lambda acc, s: F.struct(F.greatest(acc["end"], s["at"] + s["n"]).alias("end"), (acc["sum"] + F.greatest(F.lit(0), s["at"] + s["n"] - F.greatest(acc["end"], s["at"]))).alias("sum")))["sum"]
    by_doc = cover.select(F.col("doc_id").alias("d"), F.col("text_key").alias("k"), total.cast("long").alias("hit"), "n_items", F.array_join("items", ",").alias("names"))
    all_docs = prints.select("doc_id", "text_key", "n_words").join(by_doc, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("text_key") == F.col("k")), "left")
    n_hit = F.coalesce("hit", F.lit(0).cast("long"))
    return all_docs.select("doc_id", *["text_key"] * keep_key, "n_words", n_hit.alias("n_hit"), F.coalesce("n_items", F.lit(0).cast("long")).alias("n_items"), F.sha2(F.coalesce("names", F.lit("")), 256).alias("items_sha256"), ((n_hit > 0) & (20 * n_hit >= F.col("n_words"))).alias("contaminated"))

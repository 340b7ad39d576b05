"""Merkle fixity audit of WARC records, with DataFrame functions only.

Records are laid out in archives of consecutive ids. A leaf is the hash of a record's length and bytes; the records of
one id make a node, FAN nodes make a parent that hashes its children with their byte ranges in order, up to one root for
an archive. Offsets follow from the ranges, so a record of another length changes the nodes above itself and no others.
Two replicas are compared root by root, and only below differing parents are children looked at: an audit of equal
replicas reads one row for each archive. Within the ids that remain, records are matched by identity and bytes, and the
offsets of all that stand behind them follow from the differences in length.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.session import stored

#: Ids in an archive, and children of a node; an archive's tree is at most three levels above its records.
SPAN, FAN = 1000, 10
LEVELS = 3
#: Shares of one id's records, by the first byte of their hashes.
SHARES = 256


def record(page_id: Column, url: Column, body: Column) -> Column:
    """One WARC/1.1 resource record as text; a null part counts as empty."""
    uri, content = F.coalesce(url, F.lit("")), F.coalesce(body, F.lit(""))
    name = F.sha2(F.concat_ws("|", F.coalesce(page_id.cast("string"), F.lit("")), uri), 256)
    uuid = F.concat_ws("-", *[F.substring(name, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))])
    head = F.concat(F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Target-URI: "), uri, F.lit("\r\nWARC-Record-ID: <urn:uuid:"), uuid, F.lit(">\r\nWARC-Date: 2024-01-01T00:00:00Z\r\nContent-Type: text/html\r\nContent-Length: "), F.octet_length(content).cast("string"), F.lit("\r\n\r\n"))
    return F.concat(head, content, F.lit("\r\n\r\n"))


def leaves(pages: DataFrame, text: Column | None = None) -> DataFrame:
    """page_id, url, archive, id, place, offset, length, body, hash of every record; offsets run within an archive by
    page_id, then by the record's hash.

    Rows that repeat a page_id are records of their own. Null page_ids have the archives -1 to -SHARES, by their hash,
    and id 0. Places are counted in shares of one id's records and shifted, so that neither an id on very many rows nor
    very many null ids meet in one window.
    """
    rec = F.col("record")
    made = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", (record(F.col("page_id"), F.col("url"), F.col("html")) if text is None else text).alias("record"))
    hashed = made.select("page_id", "url", F.octet_length(rec).cast("long").alias("length"), F.sha2(rec, 256).alias("body"))
    share = F.conv(F.substring("body", 1, 2), 16, 10).cast("long")
    sized = hashed.withColumn("share", share).withColumn("archive", F.coalesce(F.expr(f"(page_id - pmod(page_id, {SPAN}L)) div {SPAN}L"), -1 - share)).withColumn("id", F.coalesce("page_id", F.lit(0).cast("long")))
    # Null ids stand below all others' archives only if no id is negative; a mark keeps the two apart.
    sized = sized.withColumn("archive", F.when(F.col("page_id") < 0, F.col("archive") - SHARES).otherwise(F.col("archive")))
    keys = ["archive", "id", "share"]
    own = Window.partitionBy(*keys).orderBy("body", "url")
    inside = sized.withColumn("nth", F.row_number().over(own).cast("long") - 1).withColumn("into", F.sum("length").over(own.rowsBetween(Window.unboundedPreceding, 0)) - F.col("length"))
    # At most SPAN ids with SHARES shares each in an archive.
    order = Window.partitionBy("archive").orderBy("id", "share").rowsBetween(Window.unboundedPreceding, 0)
    shares = sized.groupBy(*keys).agg(F.count("*").alias("n"), F.sum("length").alias("bytes"))
    starts = shares.select(*keys, (F.sum("n").over(order) - F.col("n")).alias("first"), (F.sum("bytes").over(order) - F.col("bytes")).alias("from"))
    placed = inside.join(starts, keys).withColumn("place", F.col("first") + F.col("nth")).withColumn("offset", F.col("from") + F.col("into"))
    return placed.select("page_id", "url", "archive", "id", "place", "offset", "length", "body", F.sha2(F.concat_ws(":", "length", "body"), 256).alias("hash"))


def tree(leaf: DataFrame) -> DataFrame:
    """level, archive, node, bytes, hash: level 0 are ids, level LEVELS the archive's root.

    An id with several records has a hash of their number, bytes and two sums over their hashes, which needs no list.
    """
    number = lambda start: F.sum(F.conv(F.substring(F.sha2("hash", 256), start, 15), 16, 10).cast("decimal(20,0)")).cast("string")
    per_id = leaf.groupBy("archive", F.col("id").alias("node")).agg(F.count("*").alias("n"), F.sum("length").alias("bytes"), F.min("hash").alias("one"), number(1).alias("s1"), number(16).alias("s2"))
    level = per_id.select(F.lit(0).alias("level"), "archive", "node", "bytes", F.when(F.col("n") == 1, F.col("one")).otherwise(F.sha2(F.concat_ws(":", "n", "bytes", "s1", "s2"), 256)).alias("hash"))
    out = level
    for i in range(1, LEVELS + 1):
        # At most FAN children in a node.
        children = F.array_sort(F.collect_list(F.struct("node", "bytes", "hash")))
        level = level.groupBy("archive", _above("node", i).alias("parent")).agg(F.sum("bytes").alias("bytes_"), F.sha2(F.array_join(F.transform(children, lambda x: F.concat_ws(":", x["node"], x["bytes"], x["hash"])), ","), 256).alias("hash"))
        level = level.select(F.lit(i).alias("level"), "archive", F.col("parent").alias("node"), F.col("bytes_").alias("bytes"), "hash")
        out = out.union(level)
    return out


def _above(node: str, level: int) -> Column:
    """The node's parent, which stands on the level given."""
    return F.expr(f"({node} - pmod({node}, {FAN}L)) div {FAN}L") if level < LEVELS else F.lit(0).cast("long")


def audit(ours: DataFrame, theirs: DataFrame) -> DataFrame:
    """archive, id, delta (bytes that theirs has more) of the ids that differ between two trees (or are in one only),
    found from the roots down."""
    bad = None
    for i in range(LEVELS, -1, -1):
        a, b = (t.filter(F.col("level") == i).select("archive", "node", F.col("bytes").alias("b_" + n), F.col("hash").alias(n)) for t, n in ((ours, "ours"), (theirs, "theirs")))
        if bad is not None:
            a, b = (t.withColumn("up", _above("node", i + 1)).join(bad.select("archive", F.col("node").alias("up")), ["archive", "up"], "left_semi").drop("up") for t in (a, b))
        bad = a.join(b, ["archive", "node"], "full").filter(~F.col("ours").eqNullSafe(F.col("theirs")))
    zero = F.lit(0).cast("long")
    return bad.select("archive", F.col("node").alias("id"), (F.coalesce("b_theirs", zero) - F.coalesce("b_ours", zero)).alias("delta"))


def matched(ours: DataFrame, theirs: DataFrame) -> DataFrame:
    """archive, place, state, replica fields of leaves that the trees leave open, from both sides.

    Equal records meet first, wherever they lie; what is left of one identity (page_id, url) is paired in order.
    """
    sides = ours.withColumn("own", F.lit(True)).unionByName(theirs.withColumn("own", F.lit(False)))
    row = F.struct("place", "offset", "page_id")
    same = Window.partitionBy("archive", "page_id", "url", "length", "body", "own").orderBy("place")
    each = sides.withColumn("nth", F.row_number().over(same))

    def pair(df: DataFrame, *keys: str) -> DataFrame:
        side = lambda own: F.max(F.when(F.col("own") == own, row))
        return df.groupBy("archive", "page_id", "url", *keys).agg(side(True).alias("a"), side(False).alias("b"))

    equal = pair(each, "length", "body", "nth")
    left = equal.filter("a is null or b is null").select("archive", "page_id", "url", F.coalesce("a", "b").alias("r"), F.col("a").isNotNull().alias("own"))
    order = Window.partitionBy("archive", "page_id", "url", "own").orderBy("r.place")
    rest = pair(left.select("archive", "page_id", "url", "own", F.col("r.place").alias("place"), F.col("r.offset").alias("offset"), F.row_number().over(order).alias("nth")), "nth")
    found = equal.filter("a is not null and b is not null").withColumn("state", F.when(F.col("a.offset") == F.col("b.offset"), "intact").otherwise("shifted")).select("archive", "page_id", "state", "a", "b")
    state = F.when(F.col("b").isNull(), "missing").when(F.col("a").isNull(), "extra").otherwise("changed")
    return found.unionByName(rest.withColumn("state", state).select("archive", "page_id", "state", "a", "b")).select("archive", "page_id", "state", F.col("a.place").alias("place"), F.col("b.offset").alias("replica_offset"))


def fixity_report(pages: DataFrame, replica: DataFrame) -> DataFrame:
    """page_id, archive, place, offset, length, leaf_sha256, root_sha256, intact, state, replica_offset.

    One row for every record of pages: intact, shifted (sound at another offset), changed or missing. One more for every
    record that the replica alone has: extra, without place, offset, length or hashes, and not intact. Columns beyond
    page_id, url and html are not looked at. Without pages all records of the replica are extra; an empty table on both
    sides gives no row.
    """
    leaf, other = stored(leaves(pages), "leaves"), stored(leaves(replica), "replica")
    ours, theirs = stored(tree(leaf), "tree"), stored(tree(other), "tree")
    bad = stored(audit(ours, theirs), "bad")
    open_leaves = (x.join(bad, ["archive", "id"], "left_semi").select("page_id", "url", "archive", "place", "offset", "length", "body") for x in (leaf, other))
    found = stored(matched(*open_leaves), "matched")
    roots = ours.filter(F.col("level") == LEVELS).select("archive", F.col("hash").alias("root_sha256"))
    judged = found.filter("state <> 'extra'").select("archive", "place", F.col("state").alias("said"), F.col("replica_offset").alias("found_at"))
    # At most SPAN ids in an archive's list.
    moves = bad.filter("delta <> 0").groupBy("archive").agg(F.collect_list(F.struct("id", "delta")).alias("moves"))
    joined = leaf.join(roots, "archive").join(judged, ["archive", "place"], "left").join(moves, "archive", "left")
    before = F.filter("moves", lambda m: m["id"] < F.col("id"))
    moved = F.col("offset") + F.when(F.col("moves").isNull(), F.lit(0).cast("long")).otherwise(F.aggregate(before, F.lit(0).cast("long"), lambda acc, m: acc + m["delta"]))
    rows = joined.withColumn("replica_offset", F.when(F.col("said").isNull(), moved).otherwise(F.col("found_at")))
    rows = rows.withColumn("state", F.coalesce("said", F.when(F.col("replica_offset") == F.col("offset"), "intact").otherwise("shifted")))
    known = rows.select("page_id", "archive", "place", "offset", "length", F.col("hash").alias("leaf_sha256"), "root_sha256", F.col("state").isin("intact", "shifted").alias("intact"), "state", "replica_offset")
    none = [F.lit(None).cast(known.schema[c].dataType).alias(c) for c in ("place", "offset", "length", "leaf_sha256", "root_sha256")]
    return known.unionByName(found.filter("state = 'extra'").select("page_id", "archive", *none, F.lit(False).alias("intact"), "state", "replica_offset"))


def worn_replica(pages: DataFrame, every: int = 97, extra: int = 0) -> DataFrame:
    """A replica with some records worn: of those with crc32(page_id) mod every = 5 and a body, by the quotient mod 4,
    two parts have another first character (of whatever bytes), one has half of its body, one is missing. With extra,
    those with crc32(page_id) mod extra = 7 are followed by one that pages does not have, at the same page_id."""
    key = F.crc32(F.col("page_id").cast("string"))
    worn = F.coalesce((key % every == 5) & (F.length("html") > 0), F.lit(False))
    kind = F.when(worn, F.floor(key / every) % 4)
    first = F.concat(F.when(F.substring("html", 1, 1) == "~", "#").otherwise("~"), F.substring("html", 2, 1 << 30))
    html = F.when(kind < 2, first).when(kind == 2, F.substring(F.col("html"), F.lit(1), F.floor(F.length("html") / 2).cast("int"))).otherwise(F.col("html"))
    left = pages.filter(F.coalesce(kind != 3, F.lit(True))).withColumn("html", html)
    if not extra:
        return left
    more = pages.filter(key % extra == 7).withColumn("url", F.concat(F.coalesce("url", F.lit("")), F.lit("#more"))).withColumn("html", F.lit("<p>more</p>"))
    return left.unionByName(more)

"""Stored pools and bags of samples, shared by all requests: clean samples are handed out in order, dirty ones never again.

A pool holds samples of a run of points; a bag holds samples of several neighbouring parts and is replenished from the
pools of those parts. Both are consumed by position: position p of a source of size c is sample p mod c + 1 of its
generation p div c + 1, and a generation is filled when the first request reaches it. The next clean position of every
source is a row of the cursor table, which is written anew with every batch; a batch that fails leaves the old table, so
samples may be wasted but are never given twice. Positions run over a structure's own order (1..size of its run).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions.entropy import below
from rangedraw.operators.draws import split_draws, until_full
from rangedraw.plans import geometry as G
from rangedraw.session import stored

#: A source: its id, the run it holds samples of, its size, and how its parts lie (width 0: a pool, without parts):
#: parts of the width from the first place on, so many, the last one up to the end.
SOURCE = "struct<id:string,lo:long,hi:long,size:long,tag:string,first:long,width:long,parts:long,last:long>"


def source(id_, lo, hi, size, tag="", first=0, width=0, parts=0, last=0) -> Column:
    c = lambda x, t: (x if isinstance(x, Column) else F.lit(x)).cast(t)
    return F.struct(c(id_, "string").alias("id"), *[c(x, "long").alias(n) for x, n in ((lo, "lo"), (hi, "hi"), (size, "size"))], c(tag, "string").alias("tag"), *[c(x, "long").alias(n) for x, n in ((first, "first"), (width, "width"), (parts, "parts"), (last, "last"))])


def _div(a: Column | str, b: Column | str) -> Column:
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return ((a - F.pmod(a, b)) / b).cast("long")  # exact: the quotient is whole and far below 2^53


class Samples:
    """The stored samples of one point set, and what was done with them."""

    def __init__(self, spark: SparkSession, seed, block: int):
        self.spark, self.seed, self.block = spark, seed, block
        self.cursors = spark.createDataFrame([], "id string, next long")
        self.filled = spark.createDataFrame([], "id string, generation long")
        self.held = spark.createDataFrame([], "id string, generation long, pos long, place long, part string")
        self.ledger = spark.createDataFrame([], "batch int, event string, id string, samples long, blocks long")
        self.batch = 0

    def _placed(self, rows: DataFrame, asker: list[str], number: str) -> DataFrame:
        """rows (source s, asker, number) with the position of each: behind the cursor, in the order of askers.

        Askers are numbered by their counts, so that only one asker's rows of one source meet in a window.
        """
        at = rows.withColumn("id", F.col("s.id"))
        per = at.groupBy("id", *asker).agg(F.count("*").alias("n"))
        before = F.sum("n").over(Window.partitionBy("id").orderBy(*asker).rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")
        base = per.withColumn("base_", before).join(self.cursors, "id", "left").select("id", *asker, (F.col("base_") + F.coalesce("next", F.lit(0))).alias("base_"))
        own = F.row_number().over(Window.partitionBy("id", *asker).orderBy(number))
        p = at.withColumn("own_", own).join(base, ["id", *asker]).withColumn("at_", F.col("base_") + F.col("own_") - 1)
        return p.withColumn("generation", _div("at_", "s.size") + 1).withColumn("pos", F.pmod("at_", "s.size") + 1).drop("own_", "base_", "at_")

    def _advance(self, rows: DataFrame) -> None:
        more = rows.groupBy("id").agg(F.count("*").alias("next"))
        self.cursors = self.cursors.unionByName(more).groupBy("id").agg(F.sum("next").alias("next"))

    def _note(self, event: str, rows: DataFrame) -> None:
        """Samples and blocks that an event wrote or read; computed from stored rows when the ledger is asked for."""
        per = rows.groupBy("id").agg(F.count("*").alias("samples"), F.count_distinct("generation", _div(F.col("pos") - 1, F.lit(self.block).cast("long"))).alias("blocks"))
        self.ledger = self.ledger.unionByName(per.select(F.lit(self.batch).alias("batch"), F.lit(event).alias("event"), "id", "samples", "blocks"))

    def _fill(self, placed: DataFrame) -> None:
        """Fill the generations that placed reaches and that are not filled yet: pools by draws, bags from pools."""
        fresh = placed.select("s", "id", "generation").dropDuplicates(["id", "generation"]).join(self.filled, ["id", "generation"], "left_anti")
        fresh = stored(fresh, "fresh")
        kinds = {r.bag for r in fresh.select((F.col("s.width") > 0).alias("bag")).distinct().collect()}  # at most two rows
        if not kinds:
            return
        slots = fresh.withColumn("pos", F.explode(F.sequence(F.lit(1).cast("long"), F.col("s.size"))))
        size = F.col("s.hi") - F.col("s.lo") + 1
        stream = F.concat(F.when(F.col("s.width") == 0, "pool").otherwise("fill"), F.col("generation").cast("string"))
        drawn = slots.withColumn("place", F.col("s.lo") + below(size, self.seed, F.col("id"), stream, F.col("pos")))
        kept = ["id", "generation", "pos", "place", "part"]
        self.filled = self.filled.unionByName(fresh.select("id", "generation"))
        if False in kinds:
            pools = stored(drawn.filter("s.width = 0").withColumn("part", F.lit("")).select(*kept), "pools")
            self._note("build", pools)
            self.held = self.held.unionByName(pools)
        if True not in kinds:
            return
        bags = drawn.filter("s.width > 0")
        # Which part each sample comes from is settled by a place in the run; the part's pool gives the sample itself.
        part = F.least(_div(F.col("place") - F.col("s.first"), F.col("s.width")), F.col("s.parts") - 1)
        bags = bags.withColumn("plo", F.col("s.first") + part * F.col("s.width"))
        phi = F.when(part == F.col("s.parts") - 1, F.col("s.last")).otherwise(F.col("plo") + F.col("s.width") - 1)
        pool = F.concat(F.col("s.tag"), F.lit(":"), F.col("plo").cast("string"))
        asks = stored(bags.withColumn("phi", phi).select(F.col("id").alias("bag"), F.col("generation").alias("bag_gen"), F.col("pos").alias("bag_pos"), source(pool, F.col("plo"), F.col("phi"), F.col("phi") - F.col("plo") + 1).alias("s")), "replenish")
        taken = self._take(asks, ["bag", "bag_gen"], "bag_pos")
        rows = stored(taken.select(F.col("bag").alias("id"), F.col("bag_gen").alias("generation"), F.col("bag_pos").alias("pos"), "place", F.col("id").alias("part")), "bags")
        self._note("replenish", rows)
        self.held = self.held.unionByName(rows)

    def _take(self, rows: DataFrame, asker: list[str], number: str) -> DataFrame:
        placed = stored(self._placed(rows, asker, number), "placed")
        self._advance(placed)  # before the filling, which may ask the same pools
        self._fill(placed)
        self._note("take", placed)
        return placed.join(self.held.drop("part"), ["id", "generation", "pos"])

    def take(self, rows: DataFrame) -> DataFrame:
        """rows (query_id, attempt, s) with id, generation, pos, place: the next clean samples of each source, in the
        order of query_id and attempt; all are dirty afterwards, whether the caller keeps them or not."""
        self.batch += 1
        got = self._take(rows, ["query_id"], "attempt")
        self.cursors = stored(self.cursors, "cursors")
        return got


def draw_asks(samples: Samples, asks: DataFrame) -> DataFrame:
    """query_id, draw_no, attempt, id, place for asks (query_id, t, k, one, n1, two, n2, from_, upto): attempts on one
    source or two (by their points n1, n2), kept where the place lies in from_..upto, until t are kept."""

    def rows(r: DataFrame) -> DataFrame:
        j = below(F.col("n1") + F.col("n2"), samples.seed, F.col("query_id"), "pick", F.col("attempt"))
        got = samples.take(r.withColumn("s", F.when(j < F.col("n1"), F.col("one")).otherwise(F.col("two"))))
        return got.filter(F.col("place").between(F.col("from_"), F.col("upto")))

    got = until_full(asks.filter("k > 0"), rows, (F.col("n1") + F.col("n2")) / F.col("k"))
    return got.select("query_id", "draw_no", "attempt", "id", "generation", "pos", "place")


def _bits(x: Column) -> Column:
    """Bits of a number; 0 has none."""
    return F.when(x > 0, F.length(F.bin(x))).otherwise(0).cast("int")


def _power(x: Column) -> Column:
    return F.pow(F.lit(2.0), x).cast("long")


# --- one-sided: a B-tree's leftmost path with prefix bags ------------------------------------------------------------


def left_sided(asks: DataFrame, top: int, block: int) -> DataFrame:
    """Adds one, n1: of asks (structure, points, k), the bag of the lowest left-path node and fewest children that hold
    places 1..k; points is the size of the structure's set, top the largest of them. A leaf is a pool of its own."""
    level, width = F.lit(0), F.lit(1).cast("long")
    w, i = block, 1
    while w < top:
        level, width = F.when(F.col("k") > w, F.lit(i)).otherwise(level), F.when(F.col("k") > w, F.lit(w).cast("long")).otherwise(width)
        w, i = w * block, i + 1
    a = asks.withColumn("level", level).withColumn("width", width)
    a = a.withColumn("node_end", F.least(F.col("points"), F.col("width") * block))
    a = a.withColumn("l", _bits(_div(F.col("k") - 1, F.col("width"))))
    a = a.withColumn("reach", F.least(_power(F.col("l")) * F.col("width"), F.col("node_end")))
    bag = source(F.concat_ws(":", "structure", F.col("level").cast("string"), F.col("l").cast("string")), 1, F.col("reach"), _power(F.col("l")) * block, F.concat_ws("/", "structure", F.col("width").cast("string")), 1, F.col("width"), F.floor((F.col("node_end") + F.col("width") - 1) / F.col("width")), F.col("node_end"))
    leaf_end = F.least(F.col("points"), F.lit(block).cast("long"))
    leaf = source(F.concat(F.col("structure"), F.lit(":leaf")), 1, leaf_end, leaf_end)
    return a.withColumn("one", F.when(F.col("level") == 0, leaf).otherwise(bag)).withColumn("n1", F.when(F.col("level") == 0, leaf_end).otherwise(F.col("reach"))).drop("level", "width", "node_end", "l", "reach")


def _single(asks: DataFrame) -> DataFrame:
    return asks.withColumn("two", F.lit(None).cast(SOURCE)).withColumn("n2", F.lit(0).cast("long"))


def draw_prefix_bags(samples: Samples, req: DataFrame, n: int) -> DataFrame:
    """query_id, draw_no, attempt, rank of one-sided requests (ranks 1..k) from shared prefix bags."""
    a = req.filter("k > 0 and t > 0").select("query_id", "t", "k", F.lit("left").alias("structure"), F.lit(n).cast("long").alias("points"))
    asks = _single(left_sided(a, n, samples.block)).withColumn("from_", F.lit(1).cast("long")).withColumn("upto", F.col("k"))
    return draw_asks(samples, asks).select("query_id", "draw_no", "attempt", "id", "generation", "pos", F.col("place").alias("rank"))


def draw_one_sided_pools(samples: Samples, req: DataFrame, n: int) -> DataFrame:
    """The plain pooled form: one shared pool for each node of the leftmost path of the constant fan-out tree."""
    size = F.lit(n).cast("long")
    for _, s in reversed(G.left_path_sizes(n)):
        size = F.when(F.col("k") <= s, F.lit(s).cast("long")).otherwise(size)
    a = req.filter("k > 0 and t > 0").withColumn("n1", size)
    a = _single(a.withColumn("one", source(F.concat(F.lit("path:"), F.col("n1").cast("string")), 1, F.col("n1"), F.col("n1"))))
    asks = a.withColumn("from_", F.lit(1).cast("long")).withColumn("upto", F.col("k"))
    return draw_asks(samples, asks).select("query_id", "draw_no", "attempt", "id", "generation", "pos", F.col("place").alias("rank"))


def draw_pool(samples: Samples, req: DataFrame, lo: int, size: int, pool_id: str = "set") -> DataFrame:
    """Set sampling: requests (query_id, t) take the next clean samples of one stored pool, built anew when it runs out."""
    rows = req.withColumn("attempt", F.explode(F.sequence(F.lit(1).cast("long"), F.col("t").cast("long"))))
    got = samples.take(rows.withColumn("s", source(pool_id, lo, lo + size - 1, size)))
    return got.select("query_id", F.col("attempt").alias("draw_no"), "generation", "pos", F.col("place").alias("rank"))


def draw_aligned(samples: Samples, req: DataFrame, n: int) -> DataFrame:
    """query_id, draw_no, attempt, id, rank of requests (query_id, p, q, t) for whole children p..q of the iterated-log
    tree's root, from the bags of one or two nodes of the binary tree over children."""
    width = G.iterlog_children(n, samples.block)[0]
    d = req.withColumn("level", F.lit(0)).withColumn("a", _long(1)).withColumn("b", _long(n)).withColumn("w", _long(width)).withColumn("f", _long(max(n // width, 1)))
    asks = _middle_asks(d.withColumn("k2", child_hi(F.col("q")) - child_lo(F.col("p")) + 1), samples.block).drop("piece").withColumnRenamed("of", "query_id")
    return draw_asks(samples, asks).select("query_id", "draw_no", "attempt", "id", F.col("place").alias("rank"))


# --- two-sided: a tree of shrinking fan-out ---------------------------------------------------------------------------


def descend(req: DataFrame, n: int, children: list[int]) -> DataFrame:
    """Adds level, a, b (the lowest node that holds x..y, level 0 the root), w, f (its children's width and number),
    jl, jr (the children that hold the ends); a leaf has f = 0. By arithmetic on each request, no tree is read."""
    d = req.withColumn("level", F.lit(0)).withColumn("a", F.lit(1).cast("long")).withColumn("b", F.lit(n).cast("long"))
    d = d.withColumn("open", F.lit(True)).withColumn("w", F.lit(0).cast("long")).withColumn("f", F.lit(0).cast("long")).withColumn("jl", F.lit(0).cast("long")).withColumn("jr", F.lit(0).cast("long"))
    for i, width in enumerate(children):
        w = F.lit(width).cast("long")
        d = d.withColumn("f_", F.greatest(_div(F.col("b") - F.col("a") + 1, w), F.lit(1).cast("long")))
        d = d.withColumn("l_", F.least(_div(F.col("x") - F.col("a"), w), F.col("f_") - 1)).withColumn("r_", F.least(_div(F.col("y") - F.col("a"), w), F.col("f_") - 1))
        stop, go = F.col("open") & (F.col("l_") != F.col("r_")), F.col("open") & (F.col("l_") == F.col("r_"))
        start = F.col("a") + F.col("l_") * w
        d = d.withColumn("w", F.when(stop, w).otherwise(F.col("w"))).withColumn("f", F.when(stop, F.col("f_")).otherwise(F.col("f"))).withColumn("jl", F.when(stop, F.col("l_")).otherwise(F.col("jl"))).withColumn("jr", F.when(stop, F.col("r_")).otherwise(F.col("jr")))
        d = d.withColumn("b", F.when(go & (F.col("l_") != F.col("f_") - 1), start + w - 1).otherwise(F.col("b"))).withColumn("a", F.when(go, start).otherwise(F.col("a"))).withColumn("level", F.when(go, F.lit(i + 1)).otherwise(F.col("level"))).withColumn("open", go)
    return d.drop("open", "f_", "l_", "r_")


def child_lo(j: Column) -> Column:
    return F.col("a") + j * F.col("w")


def child_hi(j: Column) -> Column:
    return F.when(j == F.col("f") - 1, F.col("b")).otherwise(F.col("a") + (j + 1) * F.col("w") - 1)


def aligned_cover(d: DataFrame) -> DataFrame:
    """Adds l1, c1, l2, c2: one or two nodes (level, number) of the binary tree over children p..q that cover them, of
    a size within a constant of theirs; l2 is null for one. By bit arithmetic on the children's numbers."""
    top = _bits(F.col("p").bitwiseXOR(F.col("q")))  # the lowest level on which both are one node
    half = _power(F.greatest(top - 1, F.lit(0)))
    mid = _div(F.col("q"), half) * half  # the first child of the right half
    d = d.withColumn("top", top).withColumn("half", half).withColumn("mid", mid)
    whole = (F.col("top") == 0) | (F.col("p") + F.col("half") == F.col("mid")) | (F.least(F.col("mid") + F.col("half"), F.col("f")) - 1 == F.col("q"))
    left, right = _bits(F.col("p").bitwiseXOR(F.col("mid") - 1)), _bits(F.col("mid").bitwiseXOR(F.col("q")))
    d = d.withColumn("l1", F.when(whole, F.col("top")).otherwise(left)).withColumn("l2", F.when(~whole, right))
    return d.withColumn("c1", _div(F.col("p"), _power(F.col("l1")))).withColumn("c2", _div(F.col("q"), _power(F.coalesce("l2", F.lit(0))))).drop("top", "half", "mid")


def _cit(level: str, number: str, unit: int, grid, tag: Column, name: str) -> tuple[Column, Column]:
    """The bag of a node of the binary tree over children, and its points. grid gives (first place, last place) of
    children, the parts' first place, width, number and end."""
    first = F.col(number) * _power(F.col(level))
    last = F.least((F.col(number) + 1) * _power(F.col(level)), F.col("f")) - 1
    lo, hi, parts = grid(first, last)
    id_ = F.concat_ws(":", F.lit(name), F.col("level").cast("string"), F.col("a").cast("string"), F.col(level).cast("string"), F.col(number).cast("string"))
    return source(id_, lo, hi, (hi - lo + 1 if unit == 0 else (last - first + 1) * unit), tag, *parts), hi - lo + 1


def _in_pieces(samples: Samples, d: DataFrame, asks: DataFrame, seed, stream: str) -> DataFrame:
    """t of each planned request (with k1, k2, k3) dealt to its pieces, each drawn as its ask (base, sign: rank = base +
    sign * place), and put back by the draws' numbers."""
    dealt = stored(split_draws(d, [F.col("k1"), F.col("k2"), F.col("k3")], seed, stream).select("query_id", "draw_no", "piece", "slot"), "dealt")
    need = dealt.groupBy("query_id", "piece").agg(F.count("*").alias("t"))
    ready = stored(asks.drop("t").join(need.withColumnRenamed("query_id", "of"), ["of", "piece"]).withColumn("query_id", F.concat_ws("#", "of", F.col("piece").cast("string"))), "asks")
    got = draw_asks(samples, ready).select("query_id", F.col("draw_no").alias("slot"), "id", "place")
    where = ready.select("query_id", "of", "piece", "base", "sign")
    back = got.join(where, "query_id").select(F.col("of").alias("query_id"), "piece", "slot", "id", (F.col("base") + F.col("sign") * F.col("place")).cast("long").alias("rank"))
    return dealt.join(back, ["query_id", "piece", "slot"]).select("query_id", "draw_no", "piece", "id", "rank")


def _long(x) -> Column:
    return (x if isinstance(x, Column) else F.lit(x)).cast("long")


ASK = ("of", "piece", "t", "k", "one", "n1", "two", "n2", "from_", "upto", "base", "sign")


def _middle_asks(d: DataFrame, block: int) -> DataFrame:
    """The asks of whole children p..q of planned nodes."""
    mid = aligned_cover(d)
    grid = lambda i, j: (child_lo(i), child_hi(j), (F.col("a"), F.col("w"), F.col("f"), F.col("b")))
    tag = F.concat_ws(":", F.lit("node"), F.col("level").cast("string"))
    one, n1 = _cit("l1", "c1", block, grid, tag, "cit")
    two, n2 = _cit("l2", "c2", block, grid, tag, "cit")
    return mid.select(F.col("query_id").alias("of"), F.lit(2).alias("piece"), "t", F.col("k2").alias("k"), one.alias("one"), _long(n1).alias("n1"), F.when(F.col("l2").isNotNull(), two).alias("two"), _long(F.when(F.col("l2").isNotNull(), n2).otherwise(0)).alias("n2"), child_lo(F.col("p")).alias("from_"), child_hi(F.col("q")).alias("upto"), _long(0).alias("base"), _long(1).alias("sign"))


def draw_iterlog(samples: Samples, req: DataFrame, n: int) -> DataFrame:
    """query_id, draw_no, piece, id, rank over the iterated-log tree: a one-sided structure at the child that holds each
    end, and bags of the binary tree over children for the aligned middle."""
    block, children = samples.block, G.iterlog_children(n, samples.block)
    d = descend(req.filter("k > 0 and t > 0").withColumn("x", F.col("rank_lo")).withColumn("y", F.col("rank_hi")), n, children)
    leaf = F.col("f") == 0
    d = d.withColumn("k1", F.when(leaf, F.col("k")).otherwise(child_hi(F.col("jl")) - F.col("x") + 1)).withColumn("k3", F.when(leaf, F.lit(0)).otherwise(F.col("y") - child_lo(F.col("jr")) + 1))
    d = stored(d.withColumn("k2", F.col("k") - F.col("k1") - F.col("k3")), "planned")
    whole = d.filter(leaf).select(F.col("query_id").alias("of"), F.lit(1).alias("piece"), "t", "k", source(F.concat(F.lit("leaf:"), F.col("a").cast("string")), F.col("a"), F.col("b"), F.col("b") - F.col("a") + 1).alias("one"), (F.col("b") - F.col("a") + 1).alias("n1"), F.lit(None).cast(SOURCE).alias("two"), _long(0).alias("n2"), F.col("x").alias("from_"), F.col("y").alias("upto"), _long(0).alias("base"), _long(1).alias("sign"))
    inner = d.filter(~leaf)
    top = max(children) * 2 if children else n

    def end(piece: int, j: str, side: str) -> DataFrame:
        lo, hi = child_lo(F.col(j)), child_hi(F.col(j))
        base, sign = (hi + 1, -1) if side == "right" else (lo - 1, 1)
        a = inner.select(F.col("query_id").alias("of"), F.lit(piece).alias("piece"), "t", F.col(f"k{piece}").alias("k"), F.concat_ws(":", F.lit(side), lo.cast("string"), (hi - lo + 1).cast("string")).alias("structure"), (hi - lo + 1).alias("points"), _long(base).alias("base"), _long(sign).alias("sign"))
        return _single(left_sided(a, top, block)).withColumn("from_", _long(1)).withColumn("upto", F.col("k")).select(*ASK)

    middle = _middle_asks(inner.filter("k2 > 0").withColumn("p", F.col("jl") + 1).withColumn("q", F.col("jr") - 1), block)
    return _in_pieces(samples, d, whole.unionByName(end(1, "jl", "right")).unionByName(middle).unionByName(end(3, "jr", "left")), samples.seed, "il")


class Chunks:
    """Chunks of equal size s over ranks 1..n, the last one longer; number c (0-based) starts at rank c * s + 1."""

    def __init__(self, n: int, block: int):
        self.n, (self.s, self.g) = n, G.em_chunks(n, block)

    def lo(self, c: Column) -> Column:
        return c * self.s + 1

    def hi(self, c: Column) -> Column:
        return F.when(c >= self.g - 1, F.lit(self.n).cast("long")).otherwise((c + 1) * self.s)

    def of(self, rank: Column) -> Column:
        return F.least(_div(rank - 1, _long(self.s)), _long(self.g - 1))


def draw_two_level(samples: Samples, req: DataFrame, chunks: Chunks) -> DataFrame:
    """query_id, draw_no, piece, id, rank of chunk-aligned requests (chunk_lo, chunk_hi, t; 0-based, both included).

    Every tree node over chunks has a pool of one block for each chunk, prefix bags from both ends and bags of the binary
    tree over its children; all are replenished from the chunks' own pools.
    """
    block, children = samples.block, G.two_level_children(chunks.g)
    q = req.filter("t > 0 and chunk_hi >= chunk_lo").withColumn("x", F.col("chunk_lo") + 1).withColumn("y", F.col("chunk_hi") + 1)
    d = descend(q, chunks.g, children)  # in chunk numbers from 1
    rank_lo, rank_hi = (lambda c: chunks.lo(c - 1)), (lambda c: chunks.hi(c - 1))
    points = lambda i, j: rank_hi(j) - rank_lo(i) + 1
    leaf = F.col("f") == 0
    d = d.withColumn("k", points(F.col("x"), F.col("y")))
    d = d.withColumn("k1", F.when(leaf, F.col("k")).otherwise(points(F.col("x"), child_hi(F.col("jl"))))).withColumn("k3", F.when(leaf, F.lit(0)).otherwise(points(child_lo(F.col("jr")), F.col("y"))))
    d = stored(d.withColumn("k2", F.col("k") - F.col("k1") - F.col("k3")), "planned")
    parts = (F.lit(1), F.lit(chunks.s), F.lit(chunks.g), F.lit(chunks.n))
    none = F.lit(None).cast(SOURCE)
    rest = lambda i, j: (none.alias("two"), _long(0).alias("n2"), rank_lo(i).alias("from_"), rank_hi(j).alias("upto"), _long(0).alias("base"), _long(1).alias("sign"))

    def end(piece: int, rows: DataFrame, a: Column, b: Column, x: Column, y: Column, side: str) -> DataFrame:
        """A run of chunks x..y at one end of node a..b: its pool if it is all of it, else a prefix bag."""
        r = rows.withColumn("na", a).withColumn("nb", b).withColumn("nx", x).withColumn("ny", y)
        r = r.withColumn("m", F.col("ny") - F.col("nx") + 1).withColumn("lam", F.col("nb") - F.col("na") + 1).withColumn("l", _bits(F.col("m") - 1))
        r = r.withColumn("span", F.least(_power(F.col("l")), F.col("lam")))
        first = F.when(F.col("m") == F.col("lam"), F.col("na")).otherwise(F.col("na") if side == "left" else F.col("nb") - F.col("span") + 1)
        last = F.when(F.col("m") == F.col("lam"), F.col("nb")).otherwise(F.col("na") + F.col("span") - 1 if side == "left" else F.col("nb"))
        r = r.withColumn("first", first).withColumn("last", last)
        lo, hi = rank_lo(F.col("first")), rank_hi(F.col("last"))
        name = lambda kind, *more: F.concat_ws(":", F.lit(kind), F.col("na").cast("string"), F.col("nb").cast("string"), *more)
        bag = source(F.when(F.col("m") == F.col("lam"), name("pool")).otherwise(name(side, F.col("l").cast("string"))), lo, hi, F.when(F.col("m") == F.col("lam"), F.col("lam")).otherwise(_power(F.col("l"))) * block, "chunk", *parts)
        chunk = source(F.concat(F.lit("chunk:"), lo.cast("string")), lo, hi, hi - lo + 1)
        return r.select(F.col("query_id").alias("of"), F.lit(piece).alias("piece"), "t", points(F.col("nx"), F.col("ny")).alias("k"), F.when(F.col("lam") == 1, chunk).otherwise(bag).alias("one"), (hi - lo + 1).alias("n1"), *rest(F.col("nx"), F.col("ny")))

    inner = d.filter(~leaf)
    whole = end(1, d.filter(leaf), F.col("a"), F.col("b"), F.col("x"), F.col("y"), "left")
    left = end(1, inner, child_lo(F.col("jl")), child_hi(F.col("jl")), F.col("x"), child_hi(F.col("jl")), "right")
    right = end(3, inner, child_lo(F.col("jr")), child_hi(F.col("jr")), child_lo(F.col("jr")), F.col("y"), "left")
    mid = aligned_cover(inner.filter("k2 > 0").withColumn("p", F.col("jl") + 1).withColumn("q", F.col("jr") - 1))
    grid = lambda i, j: (rank_lo(child_lo(i)), rank_hi(child_hi(j)), parts)
    one, n1 = _cit("l1", "c1", block, grid, F.lit("chunk"), "tree")
    two, n2 = _cit("l2", "c2", block, grid, F.lit("chunk"), "tree")
    pq = rest(child_lo(F.col("p")), child_hi(F.col("q")))[2:]
    middle = mid.select(F.col("query_id").alias("of"), F.lit(2).alias("piece"), "t", F.col("k2").alias("k"), one.alias("one"), _long(n1).alias("n1"), F.when(F.col("l2").isNotNull(), two).alias("two"), _long(F.when(F.col("l2").isNotNull(), n2).otherwise(0)).alias("n2"), *pq)
    return _in_pieces(samples, d, whole.unionByName(left).unionByName(middle).unionByName(right), samples.seed, "tl")


def scan_in_chunk(points: DataFrame, asks: DataFrame, chunks: Chunks, seed, stream: str = "scan") -> DataFrame:
    """query_id, draw_no, rank of asks (query_id, draw_no, from_, upto) that lie in one chunk each: the chunk's points are
    read, those in range numbered, and the drawn numbers met with them."""
    runs = asks.select("from_", "upto").distinct().withColumn("chunk", chunks.of(F.col("from_")))
    inside = points.select("rank", chunks.of(F.col("rank")).alias("chunk")).join(runs, "chunk").filter(F.col("rank").between(F.col("from_"), F.col("upto")))
    # A window holds no more than a chunk.
    numbered = inside.withColumn("at", F.row_number().over(Window.partitionBy("from_", "upto").orderBy("rank")).cast("long"))
    drawn = asks.withColumn("at", 1 + below(F.col("upto") - F.col("from_") + 1, seed, F.col("query_id"), stream, F.col("draw_no")))
    return drawn.join(numbered.drop("chunk"), ["from_", "upto", "at"]).select("query_id", "draw_no", "rank")


def draw_linear_em(samples: Samples, points: DataFrame, req: DataFrame, chunks: Chunks) -> DataFrame:
    """query_id, draw_no, piece, rank in linear space: ends by a scan of their chunks, the middle by the two-level
    structure."""
    q = req.filter("k > 0 and t > 0").withColumn("cl", chunks.of(F.col("rank_lo"))).withColumn("cr", chunks.of(F.col("rank_hi")))
    same = F.col("cl") == F.col("cr")
    q = q.withColumn("k1", F.when(same, F.col("k")).otherwise(chunks.hi(F.col("cl")) - F.col("rank_lo") + 1)).withColumn("k3", F.when(same, F.lit(0)).otherwise(F.col("rank_hi") - chunks.lo(F.col("cr")) + 1))
    q = stored(q.withColumn("k2", F.col("k") - F.col("k1") - F.col("k3")), "planned")
    dealt = stored(split_draws(q, [F.col("k1"), F.col("k2"), F.col("k3")], samples.seed, "em").select("query_id", "draw_no", "piece", "slot", "rank_lo", "rank_hi", "k1", "k3"), "dealt")
    ends = dealt.filter("piece <> 2").withColumn("from_", F.when(F.col("piece") == 1, F.col("rank_lo")).otherwise(F.col("rank_hi") - F.col("k3") + 1)).withColumn("upto", F.when(F.col("piece") == 1, F.col("rank_lo") + F.col("k1") - 1).otherwise(F.col("rank_hi")))
    scanned = scan_in_chunk(points, ends, chunks, samples.seed)
    mid = dealt.filter("piece = 2")
    ask = q.drop("t").join(mid.groupBy("query_id").agg(F.count("*").alias("t")), "query_id").select("query_id", (F.col("cl") + 1).alias("chunk_lo"), (F.col("cr") - 1).alias("chunk_hi"), "t")
    got = draw_two_level(samples, ask, chunks).select("query_id", F.col("draw_no").alias("slot"), "rank")
    middle = mid.join(got, ["query_id", "slot"]).select("query_id", "draw_no", "piece", "rank")
    return ends.select("query_id", "draw_no", "piece").join(scanned, ["query_id", "draw_no"]).unionByName(middle)

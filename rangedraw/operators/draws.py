"""Drawing with replacement: by rank, by rejection over tree nodes, and over chunks in linear space."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions.entropy import below, u60
from rangedraw.operators.store import RangeStore, range_count
from rangedraw.plans import geometry as G
from rangedraw.session import stored

#: A round asks for this many times the expected attempts, and a few more; the answer does not depend on either.
GUESS, EXTRA = 1.3, 32
#: Rounds after which a request that is still short is an error; attempts double every round.
ROUNDS = 40


def numbered(req: DataFrame) -> DataFrame:
    """One row for each draw_no of each request with k > 0."""
    return req.filter("k > 0 and t > 0").withColumn("draw_no", F.explode(F.sequence(F.lit(1).cast("long"), F.col("t").cast("long"))))


def draw_by_rank(req: DataFrame, seed, stream: str = "wr") -> DataFrame:
    """query_id, draw_no, rank: t uniform ranks of [rank_lo, rank_lo + k)."""
    return numbered(req).select("query_id", "draw_no", (F.col("rank_lo") + below(F.col("k"), seed, F.col("query_id"), stream, F.col("draw_no"))).alias("rank"))


def until_full(req: DataFrame, attempt_rows, ratio: Column, factor: float = GUESS) -> DataFrame:
    """Keep the first t accepted attempts of each request, in attempt order, whatever the rounds.

    attempt_rows(rows) takes (request columns, attempt) and returns the accepted ones; ratio is attempts per accept.
    Only requests that are still short enter another round; one small count a round comes to the driver.
    """
    open_req = stored(req.filter("k > 0 and t > 0"), "open").withColumn("from_no", F.lit(1).cast("long")).withColumn("to_no", (F.ceil(F.col("t") * ratio * factor) + EXTRA).cast("long"))
    kept = None
    for _ in range(ROUNDS):
        rows = open_req.withColumn("attempt", F.explode(F.sequence("from_no", "to_no")))
        # Written once: the count below and the caller read it, and no attempt is ever rolled again.
        got = stored(attempt_rows(rows).drop("from_no", "to_no"), "attempts")
        kept = got if kept is None else kept.unionByName(got)
        have = kept.groupBy("query_id").agg(F.count("*").alias("have"))
        short = open_req.join(have, "query_id", "left").filter(F.coalesce("have", F.lit(0)) < F.col("t")).drop("have")
        if short.isEmpty():
            break
        open_req = short.withColumn("next", F.col("to_no") + 1).withColumn("to_no", F.col("to_no") * 2).withColumn("from_no", F.col("next")).drop("next")
    else:
        raise RuntimeError(f"requests are short of draws after {ROUNDS} rounds of doubled attempts")
    first = kept.withColumn("draw_no", F.row_number().over(Window.partitionBy("query_id").orderBy("attempt")).cast("long"))
    return first.filter("draw_no <= t")


def prefix_cover(req: DataFrame, n: int) -> DataFrame:
    """Adds cover (size) and level: the lowest leftmost-path node that holds ranks 1..k."""
    sizes = G.left_path_sizes(n)
    size, level = F.lit(sizes[-1][1]), F.lit(sizes[-1][0])
    for i, s in reversed(sizes[:-1]):
        size, level = F.when(F.col("k") <= s, F.lit(s)).otherwise(size), F.when(F.col("k") <= s, F.lit(i)).otherwise(level)
    return req.withColumn("cover", size.cast("long")).withColumn("level", level)


def draw_one_sided(req: DataFrame, n: int, seed, side: str = "left", stream: str | None = None) -> DataFrame:
    """query_id, draw_no, attempt, rank for requests that reach one end; a leaf (k within it) is read whole."""
    stream = stream or ("os" if side == "left" else "osr")
    covered = prefix_cover(req, n)

    def rows(r: DataFrame) -> DataFrame:
        at = r.withColumn("at", below(F.col("cover"), seed, F.col("query_id"), stream, F.col("attempt")) + 1)
        return at.filter(F.col("at") <= F.col("k"))

    got = until_full(covered, rows, F.col("cover") / F.col("k"))
    rank = F.col("at") if side == "left" else F.lit(n) + 1 - F.col("at")
    return got.select("query_id", "draw_no", "attempt", rank.cast("long").alias("rank"))


def cover_nodes(req: DataFrame, n: int) -> DataFrame:
    """query_id, part, level, node, lo, hi, n of the one or two nodes that cover a rank window, without recursion."""
    levels = G.balanced_levels(n)
    spec = F.array(*[F.struct(F.lit(i).alias("level"), F.lit(w).cast("long").alias("w"), F.lit(c).cast("long").alias("c")) for i, w, c in levels])

    def at(rank: Column, s: Column) -> Column:
        return F.least(F.floor((rank - 1) / s["w"]).cast("long"), s["c"] - 1)

    def lowest(lo: Column, hi: Column) -> Column:
        return F.get(F.filter(spec, lambda s: at(lo, s) == at(hi, s)), F.lit(0))

    def end(s: Column, node: Column) -> Column:
        return F.when(node == s["c"] - 1, F.lit(n).cast("long")).otherwise((node + 1) * s["w"])

    lo, hi = F.col("rank_lo"), F.col("rank_hi")
    top = req.filter("k > 0").withColumn("s", lowest(lo, hi)).withColumn("below", F.get(F.filter(spec, lambda s: s["level"] == F.col("s.level") - 1), F.lit(0)))
    jl, jr = at(lo, F.col("below")), at(hi, F.col("below"))
    left_end = end(F.col("below"), jl)
    whole_left = jl * F.col("below.w") + 1 == lo
    whole_right = end(F.col("below"), jr) == hi
    straddles = (F.col("s.level") > 0) & (jr == jl + 1) & ~whole_left & ~whole_right
    parts = top.withColumn("parts", F.when(straddles, F.array(F.struct(F.lit(1).alias("part"), lo.alias("a"), left_end.alias("b")), F.struct(F.lit(2).alias("part"), (left_end + 1).alias("a"), hi.alias("b")))).otherwise(F.array(F.struct(F.lit(1).alias("part"), lo.alias("a"), hi.alias("b")))))
    each = parts.select(*req.columns, F.inline("parts")).withColumn("s", lowest(F.col("a"), F.col("b")))
    node = at(F.col("a"), F.col("s"))
    first = node * F.col("s.w") + 1
    return each.select("query_id", "part", F.col("s.level").alias("level"), node.alias("node"), first.cast("long").alias("lo"), end(F.col("s"), node).cast("long").alias("hi"), (end(F.col("s"), node) - first + 1).cast("long").alias("n"))


def two_nodes(req: DataFrame, n: int) -> DataFrame:
    """req with lo1, n1, lo2, n2 of its cover (n2 = 0 for one node)."""
    c = cover_nodes(req, n).groupBy("query_id").agg(*[F.coalesce(F.max(F.when(F.col("part") == p, F.col(x))), F.lit(0)).alias(f"{x}{p}") for p in (1, 2) for x in ("lo", "n")])
    return req.join(c, "query_id")


def draw_two_node(req: DataFrame, n: int, seed, stream: str = "tn") -> DataFrame:
    """query_id, draw_no, attempt, rank by rejection over the concatenation of the covering nodes' arrays."""

    def rows(r: DataFrame) -> DataFrame:
        j = below(F.col("n1") + F.col("n2"), seed, F.col("query_id"), stream, F.col("attempt"))
        at = r.withColumn("j", j).withColumn("rank", F.when(F.col("j") < F.col("n1"), F.col("lo1") + F.col("j")).otherwise(F.col("lo2") + F.col("j") - F.col("n1")))
        return at.filter((F.col("rank") >= F.col("rank_lo")) & (F.col("rank") <= F.col("rank_hi")))

    got = until_full(two_nodes(req, n), rows, (F.col("n1") + F.col("n2")) / F.col("k"))
    return got.select("query_id", "draw_no", "attempt", F.col("rank").cast("long").alias("rank"))


def split_draws(req: DataFrame, sizes: list[Column], seed, stream: str = "split") -> DataFrame:
    """query_id, draw_no, piece (1-based), slot (number of the draw within its piece): t uniform integers of [0, k)."""
    v = below(F.col("k"), seed, F.col("query_id"), stream, F.col("draw_no"))
    piece, total = F.lit(len(sizes)), F.lit(0)
    bounds = []
    for s in sizes:
        total = total + s
        bounds.append(total)
    for i in range(len(sizes) - 2, -1, -1):
        piece = F.when(F.col("v") < bounds[i], F.lit(i + 1)).otherwise(piece)
    rows = numbered(req).withColumn("v", v).withColumn("piece", piece)
    return rows.withColumn("slot", F.row_number().over(Window.partitionBy("query_id", "piece").orderBy("draw_no")).cast("long"))


def draw_range_tree(req: DataFrame, n: int, seed) -> DataFrame:
    """query_id, draw_no, rank: split at the node that parts the ends, then one-sided draws in its two sides."""
    levels = G.balanced_levels(n)
    cut = F.lit(None).cast("long")
    for i, w, c in levels:  # the highest level at which the ends part decides last
        a, b = G.node_of(F.col("rank_lo"), w, c), G.node_of(F.col("rank_hi"), w, c)
        cut = F.when(a != b, b * w).otherwise(cut)
    cut = F.coalesce(cut, F.col("rank_lo") - 1)
    r = req.filter("k > 0").withColumn("cut", cut.cast("long")).withColumn("k1", F.greatest(F.col("cut") - F.col("rank_lo") + 1, F.lit(0)))
    dealt = split_draws(r, [F.col("k1"), F.col("k") - F.col("k1")], seed, "rts")
    at = below(F.when(F.col("piece") == 1, F.col("k1")).otherwise(F.col("k") - F.col("k1")), seed, F.col("query_id"), "rt", F.col("draw_no"))
    rank = F.when(F.col("piece") == 1, F.col("cut") - at).otherwise(F.col("cut") + 1 + at)
    return dealt.select("query_id", "draw_no", "piece", rank.cast("long").alias("rank"))


SMALL_T = 4  # the largest t below 6 ln 2


def draw_linear(req: DataFrame, n: int, seed, s: int | None = None) -> DataFrame:
    """query_id, draw_no, piece, rank over chunks of s points: end pieces, and a middle drawn by chunk and coin."""
    g, a, r = G.even_chunks(n, s)
    top = a + (1 if r else 0)
    first = F.col("rank_lo")
    q = req.filter("k > 0").withColumn("cl", G.even_chunk_of(first, n, s)).withColumn("cr", G.even_chunk_of(F.col("rank_hi"), n, s))
    same = F.col("cl") == F.col("cr")
    end_l = G.even_chunk_start(F.col("cl") + 1, n, s) - 1
    start_r = G.even_chunk_start(F.col("cr"), n, s)
    q = q.withColumn("k1", F.when(same, F.col("k")).otherwise(end_l - first + 1)).withColumn("k3", F.when(same, F.lit(0)).otherwise(F.col("rank_hi") - start_r + 1)).withColumn("k2", F.col("k") - F.col("k1") - F.col("k3")).withColumn("start3", start_r)
    q = stored(q, "windows")
    dealt = stored(split_draws(q, [F.col("k1"), F.col("k2"), F.col("k3")], seed, "split"), "dealt")
    ends = dealt.filter("piece <> 2")
    at = below(F.when(F.col("piece") == 1, F.col("k1")).otherwise(F.col("k3")), seed, F.col("query_id"), "end", F.col("draw_no"))
    ends = ends.select("query_id", "draw_no", "piece", (F.when(F.col("piece") == 1, first).otherwise(F.col("start3")) + at).cast("long").alias("rank"))
    middle = dealt.filter("piece = 2")
    need = q.join(middle.groupBy("query_id").agg(F.count("*").alias("t2")), "query_id")
    few = middle.join(need.filter(F.col("t2") <= SMALL_T).select("query_id"), "query_id", "left_semi")
    few = few.select("query_id", "draw_no", "piece", (first + F.col("k1") + below(F.col("k2"), seed, F.col("query_id"), "mid", F.col("draw_no"))).cast("long").alias("rank"))
    many = need.filter(F.col("t2") > SMALL_T).select("query_id", (F.col("cl") + 2).alias("rank_lo"), F.col("cr").alias("rank_hi"), (F.col("cr") - F.col("cl") - 1).alias("k"), F.col("t2").alias("t"))

    def rows(x: DataFrame) -> DataFrame:
        j = below(F.col("n1") + F.col("n2"), seed, F.col("query_id"), "chunk", F.col("attempt"))
        x = x.withColumn("j", j).withColumn("cid", F.when(F.col("j") < F.col("n1"), F.col("lo1") + F.col("j")).otherwise(F.col("lo2") + F.col("j") - F.col("n1")))
        x = x.filter((F.col("cid") >= F.col("rank_lo")) & (F.col("cid") <= F.col("rank_hi"))).withColumn("chunk", F.col("cid") - 1)
        size = G.even_chunk_size(F.col("chunk"), n, s)
        x = x.withColumn("m", size).filter(u60(seed, F.col("query_id"), "coin", F.col("attempt")) % top < F.col("m"))
        return x.withColumn("rank", G.even_chunk_start(F.col("chunk"), n, s) + below(F.col("m"), seed, F.col("query_id"), "off", F.col("attempt")))

    got = until_full(two_nodes(many, g), rows, 1.1 * (F.col("n1") + F.col("n2")) / F.col("k"))
    placed = middle.join(got.select("query_id", F.col("draw_no").alias("slot"), "rank"), ["query_id", "slot"]).select("query_id", "draw_no", "piece", F.col("rank").cast("long").alias("rank"))
    return ends.unionByName(few).unionByName(placed)


def rank_descent(req: DataFrame, n: int, seed, stream: str = "wr") -> DataFrame:
    """The rank-structure baseline: every draw walks down the tree, subtracting the counts of children to its left.

    log n rounds of arithmetic for each draw; the ranks equal those of draw_by_rank.
    """
    d = numbered(req).withColumn("v", F.col("rank_lo") - 1 + below(F.col("k"), seed, F.col("query_id"), stream, F.col("draw_no"))).withColumn("base", F.lit(0).cast("long"))
    for _, w, c in reversed(G.balanced_levels(n)):
        step = F.least(F.floor(F.col("v") / w), F.greatest(F.lit(c - 1) - F.floor(F.col("base") / w), F.lit(0))) * w
        d = d.withColumn("step", step.cast("long")).withColumn("base", F.col("base") + F.col("step")).withColumn("v", F.col("v") - F.col("step"))
    return d.select("query_id", "draw_no", (F.col("base") + F.col("v") + 1).alias("rank"))


def report_then_sample(store: RangeStore, req: DataFrame, seed, stream: str = "wr") -> DataFrame:
    """The reporting baseline: the whole range is read and numbered, then indexed by the draws."""
    # Every chunk between a request's ends is read; its points are numbered within it, behind those of earlier chunks.
    spans = req.filter("k > 0").withColumn("chunk_id", F.explode(F.sequence(F.floor((F.col("rank_lo") - 1) / store.chunk).cast("long"), F.floor((F.col("rank_hi") - 1) / store.chunk).cast("long"))))
    asked = spans.select("query_id", "lo", "hi", "chunk_id")
    inside = store.points.drop("bucket").join(asked, "chunk_id").filter((F.col("lo").isNull() | (F.col("key") >= F.col("lo"))) & (F.col("hi").isNull() | (F.col("key") <= F.col("hi"))))
    sizes = inside.groupBy("query_id", "chunk_id").agg(F.count("*").alias("m"))
    upto = F.sum("m").over(Window.partitionBy("query_id").orderBy("chunk_id").rowsBetween(Window.unboundedPreceding, 0))
    before = sizes.withColumn("before", upto - F.col("m"))
    numbers = inside.withColumn("own", F.row_number().over(Window.partitionBy("query_id", "chunk_id").orderBy("key", *store.ids)) - 1)
    numbers = numbers.join(before.drop("m"), ["query_id", "chunk_id"]).withColumn("at", F.col("before") + F.col("own"))
    k = sizes.groupBy("query_id").agg(F.sum("m").alias("k")).join(req.select("query_id", "t"), "query_id")
    draws = numbered(k).withColumn("at", below(F.col("k"), seed, F.col("query_id"), stream, F.col("draw_no")))
    return draws.join(numbers.select("query_id", "at", "rank"), ["query_id", "at"]).select("query_id", "draw_no", "rank")


def requests(spark, rows: list[tuple], kind: str = "double") -> DataFrame:
    """A batch of (query_id, lo, hi, t)."""
    return spark.createDataFrame(rows, f"query_id string, lo {kind}, hi {kind}, t long")


def counted(store: RangeStore, rows: list[tuple], kind: str = "double") -> DataFrame:
    return range_count(store, requests(store.points.sparkSession, rows, kind))

"""Queries of the cost and accuracy measures, of updates and of estimates, each with SQL in a shape of its own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions.entropy import u60
from rangedraw.operators import draws as D
from rangedraw.operators import dynamic as Y
from rangedraw.operators import measures as M
from rangedraw.operators import wor as W
from rangedraw.operators.store import fetch
from rangedraw.plans import geometry as G
from rangedraw.queries import BLOCK, DRAWN, MANY, MEMORY, RAM_SQL, SEED, SIZES_SQL, W01, W03, one_sided_sql, points_in, query, ram_chunks, ranked, store, two_node_sql, u, wbb_nodes, win, window
from rangedraw.session import stored, table

BY_RANK = DRAWN.format(u=u("query_id", "'wr'", "i"))

# --- costs -----------------------------------------------------------------------------------------------------------

#: The sweep of t on one range, from a single draw to far beyond the block count.
SWEEP = [(f"t{t:04d}", 20000.0, 40000.0, t) for t in (1, 10, 100, 1000, 4000)]


@query(f"WITH {window('lineitem', SWEEP)}, {BY_RANK} SELECT query_id, count(*) AS draws, count(DISTINCT (rank - 1) // {BLOCK}) AS ios FROM d GROUP BY query_id")
def io_random_access(spark, sf_dir):
    return M.blocks_touched(D.draw_by_rank(win(spark, sf_dir, "lineitem", SWEEP)[1], SEED), BLOCK)


@query(f"WITH {window('orders', MANY)}, {BY_RANK} SELECT query_id, count(*) AS draws, count(DISTINCT (rank - 1) // {BLOCK}) AS ios FROM d GROUP BY query_id")
def blocks_touched(spark, sf_dir):
    return M.blocks_touched(D.draw_by_rank(win(spark, sf_dir, "orders", MANY)[1], SEED), BLOCK)


@query(f"SELECT 'r' || lpad(i::VARCHAR, 2, '0') AS query_id, {BLOCK} * i AS t, sum(i * {BLOCK}) OVER (ORDER BY i) - i * {BLOCK} AS from_pos, CAST(i AS BIGINT) AS ios FROM range(1, 21) r(i)")
def pool_request_ios(spark, sf_dir):
    """Blocks that requests of growing size read from one pool: whole blocks one after the other."""
    req = spark.range(1, 21).select(F.format_string("r%02d", "id").alias("query_id"), (BLOCK * F.col("id")).alias("t"))
    # Twenty requests in one window.
    placed = req.withColumn("from_pos", F.sum("t").over(Window.orderBy("query_id")) - F.col("t"))
    return M.pool_ios(placed, BLOCK)


@query(f"WITH c AS (SELECT count(*) AS n FROM orders), m AS (SELECT unnest([1, 4, 16, 64]) AS m), x AS (SELECT m, n, m * 640 AS used FROM m, c) SELECT CAST(m AS BIGINT) AS m, CAST(used AS BIGINT) AS used, CAST((used - 1) // n + 1 AS BIGINT) AS rebuilds, CAST(-(-used // {BLOCK}) AS BIGINT) AS read_ios FROM x")
def amortised_ios(spark, sf_dir):
    """m requests of 640 samples on the pool of all orders: rebuilds, and blocks read; both are shared by m."""
    n = store(spark, sf_dir, "orders").n
    m = spark.createDataFrame([(1,), (4,), (16,), (64,)], "m long").withColumn("used", F.col("m") * 640)
    return m.select("m", "used", F.expr(f"(used - 1) div {n} + 1").alias("rebuilds"), F.expr(f"(used + {BLOCK - 1}) div {BLOCK}").alias("read_ios"))


@query()
def space_report(spark, sf_dir):
    s = M.space_report(spark, store(spark, sf_dir, "lineitem").n, BLOCK)
    return s.withColumn("blocks", F.ceil(F.col("elements") / BLOCK).cast("long"))


@query()
def bound_table(spark, sf_dir):
    n = points_in(spark, sf_dir, "lineitem")
    return M.bound_table(spark, n, n // 5, BLOCK, MEMORY, [1, 16, 64, 1024, n // 10])


@query()
def method_choice(spark, sf_dir):
    return M.method_choice(bound_table(spark, sf_dir))


@query()
def cost_pivot(spark, sf_dir):
    return bound_table(spark, sf_dir).groupBy("t").pivot("method", ["random_access", "report", "pool", "one_sided", "near_linear", "two_level", "linear"]).agg(F.first("bound_milli"))


@query(f"WITH c AS (SELECT count(*)::DOUBLE AS n FROM lineitem), t AS (SELECT unnest([64, 1024, 4096])::BIGINT AS t) SELECT t, CAST(round(1000 * least(t, t / {BLOCK}.0 * greatest(ln(n / {BLOCK}) / ln({MEMORY} / {BLOCK}.0), 1))) AS BIGINT) AS lower_milli FROM c, t")
def lower_bound(spark, sf_dir):
    n = store(spark, sf_dir, "lineitem").n
    return spark.createDataFrame([(t, round(1000 * G.lower_bound_ios(n, t, BLOCK, MEMORY))) for t in (64, 1024, 4096)], "t long, lower_milli long")


@query(f"WITH {window('orders', MANY)} SELECT query_id, k, CAST(k * 4 // 4096 AS BIGINT) AS full_answer_ms FROM w")
def report_milliseconds(spark, sf_dir):
    """Time to write the whole answer at 4 kB a millisecond, 4 bytes an element."""
    return win(spark, sf_dir, "orders", MANY)[1].select("query_id", "k", F.expr("k * 4 div 4096").alias("full_answer_ms"))


LEFT = [("q1", None, 60000.0, 100)]


def _attempts_sql(name: str, drawn: str) -> str:
    return f"SELECT '{name}' AS method, query_id, count(*) AS draws, max(attempt) AS attempts, 1000 * max(attempt) // count(*) AS milli_per_draw FROM ({drawn}) GROUP BY query_id"


@query(" UNION ALL ".join([_attempts_sql("two_node", two_node_sql(window("orders", W01), "(SELECT count(*) FROM p)")), _attempts_sql("one_sided", one_sided_sql("orders", LEFT, "os")), _attempts_sql("one_sided_right", one_sided_sql("value", W03, "osr", True))]))
def attempts_per_draw(spark, sf_dir):
    """Attempts that the rejection of each method over arrays spends on a kept draw, in thousandths."""
    s, req = win(spark, sf_dir, "orders", W01)
    one, left = win(spark, sf_dir, "orders", LEFT)
    tail, right = win(spark, sf_dir, "value", W03)
    runs = [("two_node", D.draw_two_node(req, s.n, SEED)), ("one_sided", D.draw_one_sided(left, one.n, SEED)), ("one_sided_right", D.draw_one_sided(right, tail.n, SEED, "right"))]
    out = None
    for name, d in runs:
        row = d.groupBy("query_id").agg(F.count("*").alias("draws"), F.max("attempt").alias("attempts")).select(F.lit(name).alias("method"), "query_id", "draws", "attempts", F.expr("1000 * attempts div draws").alias("milli_per_draw"))
        out = row if out is None else out.unionByName(row)
    return out


# --- accuracy --------------------------------------------------------------------------------------------------------

LONG = [("q1", 100000.0, 300000.0, 4000)]


@query(f"WITH {window('orders', LONG)}, {BY_RANK} SELECT CAST((d.rank - w.rank_lo) * 20 // k AS BIGINT) AS bin, count(*) AS n FROM d JOIN w USING (query_id) GROUP BY 1")
def uniformity_report(spark, sf_dir):
    req = win(spark, sf_dir, "orders", LONG)[1]
    at = D.draw_by_rank(req, SEED).join(req.select("query_id", "rank_lo", "k"), "query_id")
    return at.groupBy(F.expr("(rank - rank_lo) * 20 div k").alias("bin")).agg(F.count("*").alias("n"))


@query(f"WITH {window('orders', LONG)}, {BY_RANK}, b AS (SELECT (d.rank - w.rank_lo) * 20 // k AS bin, count(*) AS n FROM d JOIN w USING (query_id) GROUP BY 1) SELECT CAST(sum(n) AS BIGINT) AS n, CAST((1000 * (20 * sum(n * n) - sum(n) * sum(n))) // sum(n) AS BIGINT) AS chi_milli FROM b")
def uniformity_chi_square(spark, sf_dir):
    """Far above 19 + 5 * sqrt(38), in thousandths, would speak against uniform draws."""
    b = uniformity_report(spark, sf_dir).agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("sq"))
    return b.select("n", F.expr("1000 * (20 * sq - n * n) div n").alias("chi_milli"))


#: One request asked again and again under fresh ids.
REPEAT = [(f"r{i:02d}", 100000.0, 300000.0, 60) for i in range(12)]
DISTINCT60 = "o AS (SELECT query_id, rank, min(draw_no) AS first_no FROM (SELECT query_id, i AS draw_no, rank_lo + {u} % k AS rank FROM w, range(1, 2001) r(i)) GROUP BY 1, 2 QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY min(draw_no)) <= 60)".format(u=u("query_id", "'wr'", "i"))


def _repeated(spark, sf_dir) -> DataFrame:
    return W.wor_continue(win(spark, sf_dir, "orders", REPEAT)[1], SEED).select("query_id", "rank")


@query(f"WITH {window('orders', REPEAT)}, {DISTINCT60} SELECT x.query_id AS a, y.query_id AS b, count(*) AS overlap FROM o x JOIN o y ON x.rank = y.rank AND x.query_id < y.query_id GROUP BY 1, 2")
def independence_report(spark, sf_dir):
    """Ranks that the answers to repeated requests share; the mean over pairs is t * t / k for independent answers."""
    return M.overlaps(stored(_repeated(spark, sf_dir), "repeats"))


@query(f"WITH {window('orders', REPEAT)}, {DISTINCT60}, c AS (SELECT rank, count(*) AS times FROM o GROUP BY rank) SELECT times, count(*) AS ranks FROM c GROUP BY times")
def wor_inclusion(spark, sf_dir):
    """How many ranks were in how many of the repeated answers."""
    return _repeated(spark, sf_dir).groupBy("rank").agg(F.count("*").alias("times")).groupBy("times").agg(F.count("*").alias("ranks"))


@query(f"WITH {window('orders', REPEAT)}, {DISTINCT60} SELECT rank FROM o WHERE query_id = 'r00' INTERSECT SELECT rank FROM o WHERE query_id = 'r01'")
def overlap_intersect(spark, sf_dir):
    d = _repeated(spark, sf_dir)
    return d.filter("query_id = 'r00'").select("rank").intersect(d.filter("query_id = 'r01'").select("rank"))


@query(
    f"WITH p AS {ranked('lineitem')}, c0 AS (SELECT count(*) AS n FROM p), {SIZES_SQL}, nd AS (SELECT level, least((rank - 1) // w, c - 1) AS node, min(rank) AS a, max(rank) AS b FROM p, l GROUP BY 1, 2), gp AS (SELECT a, lag(b, 1, 0) OVER (PARTITION BY level ORDER BY node) AS before FROM nd),"
    f" po AS {ranked('orders')}, co AS (SELECT count(*) AS n FROM po), {RAM_SQL.replace('FROM c0', 'FROM co')}, cs AS (SELECT chunk, count(*) AS m FROM po JOIN ck ON rank BETWEEN lo AND hi GROUP BY chunk)"
    " SELECT 'empty_node' AS name, CAST(sum(c) AS BIGINT) AS checked, CAST(sum(c) - (SELECT count(*) FROM nd) AS BIGINT) AS n FROM l UNION ALL SELECT 'level_overlap', count(*), count(*) FILTER (before + 1 <> a) FROM gp"
    " UNION ALL SELECT 'chunk_band', count(*), count(*) FILTER (m > s OR 2 * m < s) FROM cs, z"
)
def structure_violations(spark, sf_dir):
    """Nodes without ranks, gaps or overlaps in a level, chunks outside [s/2, s]: how many were looked at, and how many
    were found; none may be found."""
    nodes = stored(wbb_nodes(spark, sf_dir), "nodes")
    before = F.lag("rank_hi", 1, 0).over(Window.partitionBy("level").orderBy("node"))
    s = int(store(spark, sf_dir, "orders").n).bit_length() - 1
    runs = [("empty_node", nodes, F.col("n") < 1), ("level_overlap", nodes.withColumn("before", before), F.col("before") + 1 != F.col("rank_lo")), ("chunk_band", ram_chunks(spark, sf_dir), (F.col("n") > s) | (2 * F.col("n") < s))]
    out = None
    for name, rows, bad in runs:
        one = rows.agg(F.count("*").alias("checked"), F.count(F.when(bad, 1)).alias("n")).select(F.lit(name).alias("name"), "checked", "n")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"SELECT 'q' || i AS query_id, i AS draw_no, {u(chr(39) + 'q' + chr(39) + ' || i', chr(39) + 'wr' + chr(39), 'i')} AS u FROM range(0, 500) r(i)")
def u60_parity(spark, sf_dir):
    q = F.concat(F.lit("q"), F.col("id"))
    return spark.range(500).select(q.alias("query_id"), F.col("id").alias("draw_no"), u60(SEED, q, "wr", F.col("id")).alias("u"))


@query(f"WITH {window('orders', MANY)} SELECT query_id, k, CASE WHEN k = 0 THEN 'empty' ELSE 'drawn' END AS status, CASE WHEN k = 0 THEN 0 ELSE t END AS n_draws FROM w")
def empty_requests_outer(spark, sf_dir):
    """Requests with nothing in range keep a row."""
    req = win(spark, sf_dir, "orders", MANY)[1]
    got = D.draw_by_rank(req, SEED).groupBy("query_id").agg(F.count("*").alias("n_draws"))
    return req.join(got, "query_id", "left").select("query_id", "k", F.when(F.col("k") == 0, "empty").otherwise("drawn").alias("status"), F.coalesce("n_draws", F.lit(0)).cast("long").alias("n_draws"))


# --- sweeps and large batches ----------------------------------------------------------------------------------------


def batch_sql() -> str:
    a, b = u("i", "'lo'", "0"), u("i", "'len'", "0")
    return f"z AS (SELECT count(*) AS n FROM orders), w AS (SELECT 'b' || i AS query_id, {a} % n + 1 AS rank_lo, least(n, {a} % n + 1 + {b} % (n // 4)) AS rank_hi, 3::BIGINT AS t, least(n, {a} % n + 1 + {b} % (n // 4)) - ({a} % n + 1) + 1 AS k FROM range(0, 1000) r(i), z)"


def random_batch(spark, n: int) -> DataFrame:
    """A thousand rank windows by keyed hash."""
    lo = u60(SEED, F.col("id"), "lo", 0) % n + 1
    r = spark.range(1000).select(F.concat(F.lit("b"), F.col("id")).alias("query_id"), lo.alias("rank_lo"), F.least(F.lit(n).cast("long"), lo + u60(SEED, F.col("id"), "len", 0) % (n // 4)).alias("rank_hi"), F.lit(3).cast("long").alias("t"))
    return r.withColumn("k", F.col("rank_hi") - F.col("rank_lo") + 1)


@query(f"WITH {batch_sql()}, {BY_RANK} SELECT query_id, draw_no, rank FROM d")
def wr_thousand_requests(spark, sf_dir):
    return D.draw_by_rank(random_batch(spark, store(spark, sf_dir, "orders").n), SEED)


@query(two_node_sql(batch_sql(), "(SELECT n FROM z)", attempts=2000))
def wr_two_node_thousand(spark, sf_dir):
    n = store(spark, sf_dir, "orders").n
    return D.draw_two_node(random_batch(spark, n), n, SEED)


@query(f"WITH {window('lineitem', SWEEP)}, {BY_RANK} SELECT query_id, count(*) AS draws, count(DISTINCT rank) AS different FROM d GROUP BY query_id")
def distinct_draws(spark, sf_dir):
    return D.draw_by_rank(win(spark, sf_dir, "lineitem", SWEEP)[1], SEED).groupBy("query_id").agg(F.count("*").alias("draws"), F.count_distinct("rank").alias("different"))


# --- estimates and repeated tests ------------------------------------------------------------------------------------

EST = [("q1", 100000.0, 300000.0, 500)]
EST_SQL = f"WITH {window('orders', EST)}, {BY_RANK}, v AS (SELECT d.query_id, CAST(round(p.key * 100) AS BIGINT) AS cents FROM d JOIN p USING (rank))"


def _cents(spark, sf_dir) -> DataFrame:
    s, req = win(spark, sf_dir, "orders", EST)
    return fetch(s, D.draw_by_rank(req, SEED)).select("query_id", F.round(F.col("key") * 100).cast("long").alias("cents"))


@query(EST_SQL + ", e AS (SELECT CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS s, count(*) AS k FROM orders WHERE o_totalprice BETWEEN 100000 AND 300000), g AS (SELECT count(*) AS t, CAST(sum(cents) AS BIGINT) AS s FROM v) SELECT g.s // t AS estimate, e.s // k AS exact, abs(g.s // t - e.s // k) * 1000000 // (e.s // k) AS err_ppm FROM g, e")
def estimate_avg(spark, sf_dir):
    """Mean price in cents from the draws, beside the exact one by a scan with the filter pushed down."""
    g = _cents(spark, sf_dir).agg(F.count("*").alias("t"), F.sum("cents").alias("s")).select(F.expr("s div t").alias("estimate"))
    e = table(spark, sf_dir, "orders").filter("o_totalprice between 100000 and 300000").agg(F.expr("sum(cast(round(o_totalprice * 100) as bigint)) div count(*)").alias("exact"))
    return g.join(F.broadcast(e)).select("estimate", "exact", F.expr("abs(estimate - exact) * 1000000 div exact").alias("err_ppm"))


@query(EST_SQL + ", o AS (SELECT cents, row_number() OVER (ORDER BY cents) AS r, count(*) OVER () AS t FROM v) SELECT CAST(q AS INT) AS percent, min(cents) AS cents FROM o, (SELECT unnest([10, 50, 90]) AS q) x WHERE 100 * r >= q * t GROUP BY q")
def estimate_quantile(spark, sf_dir):
    """Quantiles of the range by those of its draws; one request's draws make one small group."""
    v = _cents(spark, sf_dir).withColumn("r", F.row_number().over(Window.partitionBy("query_id").orderBy("cents"))).withColumn("t", F.count("*").over(Window.partitionBy("query_id")))
    want = spark.createDataFrame([(10,), (50,), (90,)], "percent int")
    return v.join(F.broadcast(want), F.expr("100 * r >= percent * t")).groupBy("percent").agg(F.min("cents").alias("cents"))


@query(f"WITH {window('orders', EST)}, x AS (SELECT unnest([10, 50, 90]) AS q) SELECT CAST(q AS INT) AS percent, p.key AS o_totalprice FROM w, x, p WHERE p.rank = rank_lo + (k * q - 1) // 100")
def range_quantiles(spark, sf_dir):
    """Exact quantiles of a range by rank: one point is fetched for each, the range is not read."""
    s, req = win(spark, sf_dir, "orders", EST)
    at = req.withColumn("percent", F.explode(F.array(F.lit(10), F.lit(50), F.lit(90)))).select("percent", F.expr("rank_lo + (k * percent - 1) div 100").alias("rank"))
    return fetch(s, at).select("percent", F.col("key").alias("o_totalprice"))


TESTS = [(f"p{i:02d}", 1000.0, 5000.0, 20) for i in range(16)]
HITS_SQL = f"WITH {window('chars', TESTS).replace(ranked('chars'), ranked('chars', ', doc_id'))}, {BY_RANK}, h AS (SELECT query_id, count(*) FILTER (coalesce(toxic, 0) = 1) AS hits FROM d JOIN p USING (rank) LEFT JOIN labels USING (doc_id) GROUP BY query_id)"


@query(HITS_SQL + " SELECT query_id, hits, hits > 0 AS verdict FROM h")
def property_test(spark, sf_dir):
    """Does a range hold a toxic document? Every repetition looks at 20 fresh draws."""
    s, req = win(spark, sf_dir, "chars", TESTS)
    toxic = table(spark, sf_dir, "labels").filter("toxic = 1").select("doc_id").distinct().withColumn("hit", F.lit(1))
    drawn = fetch(s, D.draw_by_rank(req, SEED)).join(toxic, "doc_id", "left")
    return drawn.groupBy("query_id").agg(F.count("hit").alias("hits")).withColumn("verdict", F.col("hits") > 0)


@query(HITS_SQL + ", m AS (SELECT unnest([1, 2, 4, 8, 16]) AS m), g AS (SELECT m, (row_number() OVER (PARTITION BY m ORDER BY query_id) - 1) // m AS grp, hits FROM h, m), y AS (SELECT m, grp, max(hits) AS best FROM g GROUP BY m, grp) SELECT CAST(m AS INT) AS repeats, count(*) AS trials, count(*) FILTER (best = 0) AS failures FROM y GROUP BY m")
def property_test_curve(spark, sf_dir):
    """Failures of the test when m repetitions are joined: they fall as m grows."""
    h = property_test(spark, sf_dir).withColumn("at", F.row_number().over(Window.orderBy("query_id")) - 1)  # 16 rows
    g = h.withColumn("repeats", F.explode(F.array(*[F.lit(x) for x in (1, 2, 4, 8, 16)])))
    y = g.groupBy("repeats", F.expr("at div repeats").alias("grp")).agg(F.max("hits").alias("best"))
    return y.groupBy("repeats").agg(F.count("*").alias("trials"), F.count(F.when(F.col("best") == 0, 1)).alias("failures"))


# --- updates ---------------------------------------------------------------------------------------------------------

GONE_SQL = "g AS (SELECT lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gone, event_type FROM events), dd AS (SELECT DISTINCT gone FROM g WHERE event_type = 'error' AND gone IS NOT NULL)"
#: Nodes of the updated arrays: a node for each of this many consecutive ids.
NODE = 1000


def _arrays(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    e = table(spark, sf_dir, "events")
    ops = stored(Y.event_ops(e), "ops")
    rows = e.select(F.expr(f"event_id div {NODE}").alias("node"), (F.col("event_id") % NODE + 1).alias("pos"), "event_id")
    # Ids may start anywhere: positions are made gapless in each node.
    rows = rows.withColumn("pos", F.row_number().over(Window.partitionBy("node").orderBy("event_id")).cast("long"))
    return rows, ops.filter("op = 'D'").select("event_id").distinct()


@query(
    f"WITH {GONE_SQL}, a AS (SELECT event_id // {NODE} AS node, row_number() OVER (PARTITION BY event_id // {NODE} ORDER BY event_id) AS pos, event_id, gone IS NOT NULL AS dead FROM events LEFT JOIN dd ON gone = event_id),"
    " m AS (SELECT *, count(*) FILTER (NOT dead) OVER (PARTITION BY node) AS m FROM a), h AS (SELECT node, pos, row_number() OVER (PARTITION BY node ORDER BY pos) AS r FROM m WHERE dead AND pos <= m), v AS (SELECT node, event_id, row_number() OVER (PARTITION BY node ORDER BY pos) AS r FROM m WHERE NOT dead AND pos > m)"
    " SELECT node, pos, event_id FROM m WHERE NOT dead AND pos <= m UNION ALL SELECT h.node, h.pos, v.event_id FROM h JOIN v ON h.node = v.node AND h.r = v.r"
)
def array_swap_delete(spark, sf_dir):
    return Y.swap_delete(*_arrays(spark, sf_dir)).select("node", "pos", "event_id")


@query(f"WITH {GONE_SQL} SELECT event_id // {NODE} AS node, count(*) AS n, count(*) AS top, count(*) AS places, count(DISTINCT event_id) AS elements FROM events WHERE event_id NOT IN (SELECT gone FROM dd) GROUP BY 1")
def positions_consistent(spark, sf_dir):
    """After the deletes every node's positions are 1..m for its m live elements, and no element stands twice: rows, the
    last position, different positions and different elements are all m."""
    got = array_swap_delete(spark, sf_dir)
    return got.groupBy("node").agg(F.count("*").alias("n"), F.max("pos").alias("top"), F.count_distinct("pos").alias("places"), F.count_distinct("event_id").alias("elements"))


@query(f"WITH {GONE_SQL}, lv AS (SELECT unnest([0, 1, 2]) AS level) SELECT CAST(level AS INT) AS level, event_id // CAST(64 * 8 ** level AS BIGINT) AS node, count(*) AS n FROM events, lv WHERE event_id NOT IN (SELECT gone FROM dd) GROUP BY 1, 2")
def full_array_updates(spark, sf_dir):
    """Sizes of the arrays of the nodes on the elements' paths, kept by inserts less deletes: the three levels that the
    SQL asks for. path_sizes has all of them, up to the root."""
    ops = stored(Y.event_ops(table(spark, sf_dir, "events")), "ops")
    return Y.path_sizes(ops, least=3).filter("level < 3").select("level", "node", "n")


BAND = 32


@query(f"WITH {GONE_SQL}, c AS (SELECT event_id // {BAND} AS chunk_id, count(*) AS n FROM events WHERE event_id NOT IN (SELECT gone FROM dd) GROUP BY 1) SELECT chunk_id, n, CASE WHEN n > {BAND} THEN 'split' WHEN 2 * n < {BAND} THEN 'merge' ELSE 'ok' END AS flag FROM c")
def chunk_band_after_ops(spark, sf_dir):
    live = Y.live_points(stored(Y.event_ops(table(spark, sf_dir, "events")), "ops"))
    return Y.band_report(live.groupBy(F.expr(f"event_id div {BAND}").alias("chunk_id")).agg(F.count("*").alias("n")), BAND)


@query(f"WITH {GONE_SQL}, c AS (SELECT event_id // 1024 AS node, count(*) AS n FROM events WHERE event_id NOT IN (SELECT gone FROM dd) GROUP BY 1) SELECT node, n FROM c WHERE 4 * n < 1024 * 3")
def rebalance_check(spark, sf_dir):
    """Nodes that lost over a quarter of their weight, to be rebuilt."""
    live = Y.live_points(stored(Y.event_ops(table(spark, sf_dir, "events")), "ops"))
    return live.groupBy(F.expr("event_id div 1024").alias("node")).agg(F.count("*").alias("n")).filter("4 * n < 1024 * 3")


CUTS = [f"2024-01-{d:02d}" for d in (4, 8, 12, 16, 20, 24)]


@query(f"WITH c AS (SELECT unnest({CUTS})::TIMESTAMP AS cut), g AS (SELECT ts, event_type, event_id, value, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gone FROM events), d AS (SELECT gone AS event_id, min(ts) AS dts FROM g WHERE event_type = 'error' AND gone IS NOT NULL GROUP BY gone), l AS (SELECT cut, e.event_id, value FROM c JOIN events e ON e.ts < cut LEFT JOIN d USING (event_id) WHERE dts IS NULL OR dts >= cut) SELECT strftime(cut, '%Y-%m-%d') AS cut, count(*) AS live, count(*) FILTER (value >= 200) AS live_tail FROM l GROUP BY cut")
def live_at_cuts(spark, sf_dir):
    """The live set at points in time, from one pass: every element counts for the cuts between insert and delete."""
    e = table(spark, sf_dir, "events")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = e.select("event_id", "ts", "value", F.lead("ts").over(order).alias("nts"), F.lead("event_type").over(order).alias("next_type"))
    until = F.when(F.col("next_type") == "error", F.col("nts"))
    cuts = F.array(*[F.lit(c).cast("timestamp_ntz") for c in CUTS])
    seen = at.withColumn("until", until).withColumn("cut", F.explode(F.filter(cuts, lambda c: (c > F.col("ts")) & (F.col("until").isNull() | (c <= F.col("until"))))))
    return seen.groupBy(F.date_format("cut", "yyyy-MM-dd").alias("cut")).agg(F.count("*").alias("live"), F.count(F.when(F.col("value") >= 200, 1)).alias("live_tail"))

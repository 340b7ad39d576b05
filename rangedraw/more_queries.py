"""Queries of further baselines, measures, estimates, updates and ways to reach the engine."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions import tabular
from rangedraw.functions.entropy import below
from rangedraw.operators import bags as B
from rangedraw.operators import draws as D
from rangedraw.operators import dynamic as Y
from rangedraw.operators import measures as M
from rangedraw.operators import wor as W
from rangedraw.operators.store import build_ranked, fetch
from rangedraw.plans import geometry as G
from rangedraw.queries import BLOCK, DRAWN, MANY, SEED, W01, WOR, _by_rank_sql, _wor_sql, by_ranks, query, ranked, ranks_sql, store, u, win, window
from rangedraw.report_queries import CUTS, GONE_SQL
from rangedraw.session import drop_path, shared_dir, ship, stored, table
from rangedraw.sources import pool_source

BY_RANK = DRAWN.format(u=u("query_id", "'wr'", "i"))

# --- baselines --------------------------------------------------------------------------------------------------------


@query(_wor_sql(window("orders", WOR)))
def wor_report(spark, sf_dir):
    """Without replacement over the reporting baseline."""
    s, req = win(spark, sf_dir, "orders", WOR)
    return W.wor_continue(req, SEED, lambda r: D.report_then_sample(s, r, SEED)).select("query_id", "draw_no", "place", "rank")


@query()
def spark_native_sample(spark, sf_dir):
    """The engine's own samplers on one range: a sorted limit, a share of rows, the clause of SQL, and a share of each
    stratum. All read the range."""
    rows = table(spark, sf_dir, "orders").filter("o_totalprice between 100000 and 300000").select("o_orderkey", "o_orderstatus")
    rows.createOrReplaceTempView("rangedraw_native")
    runs = {"order_by_rand": rows.orderBy(F.rand(SEED)).limit(100), "sample": rows.sample(0.01, SEED), "tablesample": spark.sql("SELECT * FROM rangedraw_native TABLESAMPLE (1 PERCENT) REPEATABLE (7)"), "sample_by": rows.sampleBy("o_orderstatus", {"F": 0.01, "O": 0.01, "P": 0.05}, SEED)}
    out = None
    for name, d in runs.items():
        one = d.agg(F.count("*").alias("drawn"), F.count_distinct("o_orderkey").alias("different")).select(F.lit(name).alias("method"), "drawn", "different")
        out = one if out is None else out.unionByName(one)
    return out


@query(_by_rank_sql("orders", W01))
def descent_rcte(spark, sf_dir):
    """The rank structure's descent as a recursive query over the tree's levels."""
    s, req = win(spark, sf_dir, "orders", W01)
    levels = G.balanced_levels(s.n)
    spark.createDataFrame(levels, "level int, w long, c long").createOrReplaceTempView("rangedraw_levels")
    D.numbered(req).withColumn("v", F.col("rank_lo") - 1 + below(F.col("k"), SEED, F.col("query_id"), "wr", F.col("draw_no"))).createOrReplaceTempView("rangedraw_asked")
    return spark.sql(f"""
        WITH RECURSIVE down(query_id, draw_no, level, base, v) AS (
          SELECT query_id, draw_no, {len(levels)}, CAST(0 AS BIGINT), v FROM rangedraw_asked
          UNION ALL
          SELECT query_id, draw_no, l.level, base + step, v - step FROM (
            SELECT d.query_id, d.draw_no, l.level, d.base, d.v, least(d.v div l.w, greatest(l.c - 1 - d.base div l.w, 0)) * l.w AS step
            FROM down d JOIN rangedraw_levels l ON l.level = d.level - 1) l)
        SELECT query_id, draw_no, base + v + 1 AS rank FROM down WHERE level = 0""")


# --- measures ---------------------------------------------------------------------------------------------------------


@query(f"WITH y AS (SELECT year(o_orderdate) AS year, count(o_totalprice) AS n FROM orders GROUP BY 1), m AS (SELECT year, n, t FROM y, (SELECT unnest([10, 100, 1000]) AS t) WHERE n >= t) SELECT CAST(year AS INT) AS year, CAST(n AS BIGINT) AS n, CAST(t AS BIGINT) AS t, CAST(round(20 * (lgamma(n + 1) - lgamma(t + 1) - lgamma(n - t + 1)) / ln(2)) AS BIGINT) AS bits FROM m")
def log2_sequences(spark, sf_dir):
    """Bits of the number of equally likely sequences of 20 subsets of each year's orders: what any structure must be able
    to produce."""
    ship(spark)
    years = table(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").alias("year")).agg(F.count("o_totalprice").alias("n"))
    sizes = years.withColumn("t", F.explode(F.array(*[F.lit(t).cast("long") for t in (10, 100, 1000)]))).filter("n >= t")
    return sizes.withColumn("bits", F.udf(lambda n, t: round(G.log2_sequences(n, t, 20)), "long")("n", "t"))


@query(f"WITH c AS (SELECT count(*) AS n FROM lineitem) SELECT 'balanced_tree' AS structure, (SELECT count(*) FROM range(0, 15) r(i) WHERE CAST(n // CAST(2 * 8 ** i AS BIGINT) AS BIGINT) > 1) + 1 AS levels FROM c UNION ALL SELECT 'btree', (SELECT count(*) FROM range(1, 10) r(i) WHERE CAST({BLOCK} ** i AS BIGINT) < n) + 1 FROM c UNION ALL SELECT 'binary_search', CAST(ceil(log2(n)) AS BIGINT) FROM c")
def search_steps(spark, sf_dir):
    """Levels that a search inspects in each structure."""
    n = store(spark, sf_dir, "lineitem").n
    rows = [("balanced_tree", len(G.balanced_levels(n))), ("btree", len(G.btree_levels(n, BLOCK))), ("binary_search", max(n - 1, 0).bit_length())]
    return spark.createDataFrame(rows, "structure string, levels long")


@query(f"WITH {GONE_SQL}, lv AS (SELECT count(*) AS n FROM events), d AS (SELECT (SELECT count(*) FROM range(0, 15) r(i) WHERE n // CAST(2 * 8 ** i AS BIGINT) > 1) + 1 AS levels FROM lv), o AS (SELECT 'I' AS op, count(*) AS ops, 1 AS cells FROM events UNION ALL SELECT 'D', count(*), 2 FROM g WHERE event_type = 'error' AND gone IS NOT NULL) SELECT op, ops, CAST(ops * cells * levels AS BIGINT) AS cells FROM o, d")
def update_cost(spark, sf_dir):
    """Array cells that the updates touch: one in each array of the path for an insert, two for a swap-delete."""
    e = table(spark, sf_dir, "events")
    levels = len(G.balanced_levels(e.count()))
    return Y.event_ops(e).groupBy("op").agg(F.count("*").alias("ops")).withColumn("cells", F.col("ops") * F.when(F.col("op") == "I", 1).otherwise(2) * F.lit(levels).cast("long"))


ROUNDS = [(f"t{t:03d}", 1001, 1400, t) for t in (40, 100, 200, 300, 360, 400)]


@query(f"WITH {ranks_sql(ROUNDS)}, d AS (SELECT query_id, t, r.i AS round, count(DISTINCT rank_lo + {u('query_id', chr(39) + 'wrr' + chr(39), 'x.i', 'r.i')} % k) AS c FROM w, range(1, 9) r(i), range(1, 1001) x(i) WHERE x.i <= 2 * t GROUP BY ALL) SELECT query_id, CAST(coalesce(min(round) FILTER (c >= t), 9) AS INT) AS rounds, t AS drawn FROM d GROUP BY query_id, t")
def wor_rounds(spark, sf_dir):
    """Rounds of 2t draws until t are different, for t from a tenth of the range to all of it; 9 reads the range."""
    got = W.wor_restart(by_ranks(spark, ROUNDS), SEED)
    return got.groupBy("query_id").agg(F.max("round").alias("rounds"), F.count_distinct("rank").alias("drawn"))


FLAT = [("q1", 1, 4096, 4000)]


def drawn_by(spark, n: int, points: DataFrame, block: int = 64) -> dict[str, DataFrame]:
    """Ranks that every method draws for one request."""
    req = by_ranks(spark, FLAT)
    samples = lambda: B.Samples(spark, SEED, block)
    return {
        "rank": D.draw_by_rank(req, SEED),
        "one_sided": D.draw_one_sided(req, n, SEED),
        "two_node": D.draw_two_node(req, n, SEED),
        "range_tree": D.draw_range_tree(req, n, SEED),
        "linear": D.draw_linear(req, n, SEED),
        "prefix_bags": B.draw_prefix_bags(samples(), req, n),
        "one_sided_pools": B.draw_one_sided_pools(samples(), req, n),
        "iterlog": B.draw_iterlog(samples(), req, n),
        "linear_em": B.draw_linear_em(samples(), points, req, B.Chunks(n, block)),
    }


@query()
def uniformity_by_method(spark, sf_dir):
    """Chi square over 16 equal parts of one range for each method, in thousandths; 15 parts are free, so values far above
    15 + 5 * sqrt(30) would speak against uniform draws."""
    s = store(spark, sf_dir, "orders")
    out = None
    for name, d in drawn_by(spark, s.n, s.points).items():
        one = M.chi_square_milli(M.uniformity(d, 1, 4096, 16), 16).select(F.lit(name).alias("method"), "n", "chi_milli")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {window('orders', [('q1', 100000.0, 300000.0, 4000)])}, {BY_RANK}, b AS (SELECT (d.rank - w.rank_lo) * 20 // k AS bin, count(*) AS n FROM d JOIN w USING (query_id) GROUP BY 1) SELECT 'q1' AS query_id, CAST((1000 * (20 * sum(n * n) - sum(n) * sum(n))) // sum(n) AS BIGINT) AS chi_milli FROM b")
def chi_square_of_groups(spark, sf_dir):
    """Chi square by a grouped function over the counts of each request's parts."""
    req = win(spark, sf_dir, "orders", [("q1", 100000.0, 300000.0, 4000)])[1]
    at = D.draw_by_rank(req, SEED).join(req.select("query_id", "rank_lo", "k"), "query_id")
    bins = at.groupBy("query_id", F.expr("(rank - rank_lo) * 20 div k").alias("bin")).agg(F.count("*").alias("n"))
    return bins.groupBy("query_id").agg(tabular.chi_milli("n").alias("chi_milli"))


# --- estimates with intervals -----------------------------------------------------------------------------------------

EST = [("q1", 100000.0, 300000.0, 500)]


@query(f"WITH {window('orders', EST)}, {BY_RANK}, x AS (SELECT o_totalprice AS key, o_orderkey, o_orderstatus FROM orders), v AS (SELECT CAST(round(p.key * 100) AS BIGINT) AS c, CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END AS hit FROM d JOIN {ranked('orders', ', o_orderkey, o_orderstatus')} p USING (rank)), s AS (SELECT count(*) AS t, CAST(sum(c) AS BIGINT) AS s, CAST(sum(CAST(c AS HUGEINT) * c) AS HUGEINT) AS sq, CAST(sum(hit) AS BIGINT) AS hits FROM v) SELECT w.k, w.k * s // s.t AS sum_cents, CAST(floor(1.96::DOUBLE * w.k * sqrt((sq::DOUBLE / s.t - (s::DOUBLE / s.t) * (s::DOUBLE / s.t)) / s.t) / 1000) AS BIGINT) AS sum_margin_10, hits * 1000000 // s.t AS fraction_ppm, w.k * hits // s.t AS count_f, CAST(floor(1.96::DOUBLE * 1000000 * sqrt((hits::DOUBLE / s.t) * (1 - hits::DOUBLE / s.t) / s.t)) AS BIGINT) AS fraction_margin_ppm FROM s, w")
def estimate_sum_fraction(spark, sf_dir):
    """Sum of prices, count and fraction of finished orders in a range, each with half the width of its 95 % interval."""
    s, req = win(spark, sf_dir, "orders", EST)
    status = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
    v = fetch(s, D.draw_by_rank(req, SEED)).join(status, "o_orderkey").select(F.round(F.col("key") * 100).cast("long").alias("c"), (F.col("o_orderstatus") == "F").cast("long").alias("hit"))
    a = v.agg(F.count("*").alias("t"), F.sum("c").alias("s"), F.sum(F.col("c").cast("decimal(38,0)") * F.col("c")).alias("sq"), F.sum("hit").alias("hits")).join(F.broadcast(req.select("k")))
    d = lambda c: F.col(c).cast("double")
    mean, share = d("s") / F.col("t"), d("hits") / F.col("t")
    return a.select(
        "k", F.expr("k * s div t").alias("sum_cents"),
        F.floor(F.lit(1.96) * F.col("k") * F.sqrt((d("sq") / F.col("t") - mean * mean) / F.col("t")) / 1000).cast("long").alias("sum_margin_10"),
        F.expr("hits * 1000000 div t").alias("fraction_ppm"), F.expr("k * hits div t").alias("count_f"),
        F.floor(F.lit(1.96) * 1000000 * F.sqrt(share * (1 - share) / F.col("t"))).cast("long").alias("fraction_margin_ppm"),
    )


# --- updates ----------------------------------------------------------------------------------------------------------


@query(f"WITH c AS (SELECT unnest({CUTS})::TIMESTAMP AS cut), g AS (SELECT ts, event_type, event_id, value, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gone FROM events), dd AS (SELECT gone AS event_id, min(ts) AS dts FROM g WHERE event_type = 'error' AND gone IS NOT NULL GROUP BY gone), l AS (SELECT strftime(cut, '%Y-%m-%d') AS cut, e.event_id, value FROM c JOIN events e ON e.ts < cut LEFT JOIN dd USING (event_id) WHERE (dts IS NULL OR dts >= cut) AND value >= 200), r AS (SELECT *, row_number() OVER (PARTITION BY cut ORDER BY value, event_id) AS rank, count(*) OVER (PARTITION BY cut) AS k FROM l), d AS (SELECT cut, i AS draw_no, 1 + {u('cut', chr(39) + 'upd' + chr(39), 'i')} % k AS rank FROM (SELECT DISTINCT cut, k FROM r), range(1, 11) x(i)) SELECT d.cut, d.draw_no, r.event_id FROM d JOIN r ON r.cut = d.cut AND r.rank = d.rank")
def draws_between_updates(spark, sf_dir):
    """Ten draws from the sparse tail of the live set at points in time, between the inserts and deletes."""
    e = table(spark, sf_dir, "events")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = e.select("event_id", "ts", "value", F.when(F.lead("event_type").over(order) == "error", F.lead("ts").over(order)).alias("until")).filter("value >= 200")
    cuts = F.array(*[F.lit(c).cast("timestamp_ntz") for c in CUTS])
    live = at.withColumn("c", F.explode(F.filter(cuts, lambda c: (c > F.col("ts")) & (F.col("until").isNull() | (c <= F.col("until")))))).select(F.date_format("c", "yyyy-MM-dd").alias("cut"), "event_id", "value")
    ranked_live = stored(live.withColumn("rank", F.row_number().over(Window.partitionBy("cut").orderBy("value", "event_id")).cast("long")), "live")
    k = ranked_live.groupBy("cut").agg(F.count("*").alias("k"))
    d = k.withColumn("draw_no", F.explode(F.sequence(F.lit(1), F.lit(10)))).withColumn("rank", 1 + below(F.col("k"), SEED, F.col("cut"), "upd", F.col("draw_no")))
    return d.join(ranked_live, ["cut", "rank"]).select("cut", F.col("draw_no").cast("long").alias("draw_no"), "event_id")


@query(f"WITH {GONE_SQL}, l AS (SELECT event_id, value, row_number() OVER (ORDER BY value, event_id) AS rank FROM events WHERE event_id NOT IN (SELECT gone FROM dd)), c0 AS (SELECT count(*) AS n FROM l), z AS (SELECT n, CAST(floor(log2(n)) AS BIGINT) AS s FROM c0), ga AS (SELECT n, CAST(ceil(n / s) AS BIGINT) AS g FROM z), ck AS (SELECT i AS chunk, i * (n // g) + least(i, n % g) + 1 AS lo, (i + 1) * (n // g) + least(i + 1, n % g) AS hi FROM ga, LATERAL (SELECT unnest(range(0, g)) AS i)) SELECT chunk AS chunk_id, count(*) AS n, min(value) AS key_lo, max(value) AS key_hi FROM l JOIN ck ON rank BETWEEN lo AND hi GROUP BY chunk")
def chunks_rebuilt(spark, sf_dir):
    """The chunks after a rebuild on the live set, as is due when the logarithm of its size has moved."""
    live = Y.live_points(stored(Y.event_ops(table(spark, sf_dir, "events")), "ops"))
    s = build_ranked(live, "key", ("event_id",))
    chunk = G.even_chunk_of(F.col("rank"), s.n)
    return s.points.groupBy(chunk.alias("chunk_id")).agg(F.count("*").alias("n"), F.min("key").alias("key_lo"), F.max("key").alias("key_hi"))


# --- ways in and out --------------------------------------------------------------------------------------------------


@query(f"WITH {window('orders', MANY)}, {BY_RANK} SELECT f AS format, query_id, draw_no, rank FROM d, (SELECT unnest(['csv', 'json', 'orc']) AS f) x")
def format_round_trip(spark, sf_dir):
    """Draws written as CSV, JSON and ORC, and read back."""
    drawn, out = stored(D.draw_by_rank(win(spark, sf_dir, "orders", MANY)[1], SEED), "drawn"), None
    for f in ("csv", "json", "orc"):
        path = f"{shared_dir(spark)}/rangedraw/{f}-{uuid.uuid4().hex}"
        drawn.write.format(f).save(path)
        one = stored(spark.read.format(f).schema(drawn.schema).load(path).select(F.lit(f).alias("format"), "*"), "read")
        drop_path(spark, path)
        out = one if out is None else out.unionByName(one)
    return out


@query(f"SELECT 'sql' AS pool_id, 2 AS generation, i AS pos, 1 + {u(chr(39) + 'sql' + chr(39), chr(39) + 'pool2' + chr(39), 'i')} % 700 AS rank FROM range(1, 501) r(i)")
def pool_source_read(spark, sf_dir):
    """A pool read as a data source."""
    pool_source.register(spark)
    options = {"pool_id": "sql", "lo": 1, "size": 700, "count": 500, "seed": SEED, "generation": 2}
    return spark.read.format("rangedraw_pool").options(**options).load()


@query(f"WITH q AS (SELECT 'c' || o_custkey AS query_id, count(*) AS t FROM orders WHERE o_custkey IS NOT NULL GROUP BY 1), a AS (SELECT query_id, unnest(range(1, t + 1)) AS i FROM q) SELECT query_id, i AS attempt, {u('query_id', chr(39) + 'tf' + chr(39), 'i')} AS u FROM a")
def attempts_table_function(spark, sf_dir):
    """Attempts as rows of a table function, joined laterally: each customer's request, one attempt for each of its orders."""
    tabular.register(spark)
    asks = table(spark, sf_dir, "orders").filter("o_custkey is not null").groupBy(F.concat(F.lit("c"), F.col("o_custkey")).alias("query_id")).agg(F.count("*").alias("t"))
    asks.createOrReplaceTempView("rangedraw_ids")
    return spark.sql(f"SELECT q.query_id, a.attempt, a.u FROM rangedraw_ids q, LATERAL draw_attempts('{SEED}', q.query_id, 'tf', 1, q.t) a")


@query(f"WITH p AS {ranked('orders')}, q(query_id, lo) AS (VALUES ('q1', 100000.0::DOUBLE), ('q2', 50000.0), ('q3', -5.0), ('q5', 400000.0)) SELECT query_id, count(*) FILTER ((rank - 1) % 1024 = 0 AND key < lo) - 1 AS chunk_id FROM q, p GROUP BY query_id")
def locate_chunk_udf(spark, sf_dir):
    """Chunks of requests' lower ends by a search over the directory's first keys, sent along as one array."""
    s = store(spark, sf_dir, "orders")
    starts = [r.key_lo for r in s.directory.orderBy("chunk_id").collect()]  # at most store.CHUNKS rows
    ends = spark.createDataFrame([(q, lo) for q, lo, _, _ in MANY if lo is not None], "query_id string, lo double")
    return ends.select("query_id", tabular.locate_chunk(starts)("lo").alias("chunk_id"))


@query("SELECT o_orderkey, CAST(floor(o_totalprice) AS BIGINT) AS whole, CAST(((o_orderkey - 1000) % 7 + 7) % 7 AS BIGINT) AS residue, o_orderkey // 64 AS block, o_orderkey << 2 AS wide, o_orderkey >> 3 AS narrow, CAST(round(sqrt(o_totalprice) * 1000) AS BIGINT) AS root_milli, CAST(floor(log2(o_orderkey + 1)) AS INT) AS depth, greatest(o_custkey, 500) AS most, least(o_custkey, 500) AS least_of FROM orders")
def math_fns(spark, sf_dir):
    """The integer and real functions that the geometry rests on."""
    k = F.col("o_orderkey")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.floor("o_totalprice").cast("long").alias("whole"), F.pmod(k - 1000, F.lit(7).cast("long")).alias("residue"), F.expr("o_orderkey div 64").alias("block"), F.shiftleft(k, 2).alias("wide"), F.shiftright(k, 3).alias("narrow"), F.round(F.sqrt("o_totalprice") * 1000).cast("long").alias("root_milli"), F.floor(F.log2(k + 1)).cast("int").alias("depth"), F.greatest("o_custkey", F.lit(500).cast("long")).alias("most"), F.least("o_custkey", F.lit(500).cast("long")).alias("least_of"))


@query(f"WITH {window('orders', [('q1', 100000.0, 300000.0, 400)])}, {BY_RANK}, v AS (SELECT o_orderstatus, o_orderpriority FROM d JOIN {ranked('orders', ', o_orderstatus, o_orderpriority, o_orderkey')} p USING (rank)), g AS (SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\", count(*) FILTER (o_orderstatus = 'P') AS \"P\" FROM v GROUP BY 1) SELECT o_orderpriority, status, n FROM g UNPIVOT (n FOR status IN (\"F\", \"O\", \"P\"))")
def pivot_unpivot(spark, sf_dir):
    """Draws counted by priority and status, spread to columns and folded back."""
    s, req = win(spark, sf_dir, "orders", [("q1", 100000.0, 300000.0, 400)])
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority")
    wide = fetch(s, D.draw_by_rank(req, SEED)).join(o, "o_orderkey").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)
    return wide.unpivot(["o_orderpriority"], ["F", "O", "P"], "status", "n")

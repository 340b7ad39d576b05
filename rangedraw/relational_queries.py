"""Draws and structures composed with the engine's relational operators; all of it Catalyst's own expressions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rangedraw.functions.entropy import u60
from rangedraw.operators import draws as D
from rangedraw.operators import wor as W
from rangedraw.operators.store import fetch
from rangedraw.queries import DRAWN, MANY, SEED, W01, query, ranked, store, u, win, window
from rangedraw.session import stored, table

BY_RANK = DRAWN.format(u=u("query_id", "'wr'", "i"))
#: Draws of the large price range with their orders.
DRAWS_SQL = f"WITH {window('orders', W01)}, {BY_RANK}, x AS (SELECT d.query_id, d.draw_no, o_orderkey FROM d JOIN {ranked('orders', ', o_orderkey')} USING (rank)), o AS (SELECT x.query_id, x.draw_no, orders.* FROM x JOIN orders USING (o_orderkey))"


def drawn_orders(spark, sf_dir) -> DataFrame:
    """query_id, draw_no and all columns of the drawn orders; payload is joined after the draw, on t keys alone."""
    s, req = win(spark, sf_dir, "orders", W01)
    d = fetch(s, D.draw_by_rank(req, SEED)).select("query_id", "draw_no", "o_orderkey")
    return d.join(table(spark, sf_dir, "orders"), "o_orderkey")


def _customers(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")


# --- sources and filters ---------------------------------------------------------------------------------------------


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice BETWEEN 100000 AND 101000")
def scan_range(spark, sf_dir):
    return table(spark, sf_dir, "orders").filter("o_totalprice between 100000 and 101000").select("o_orderkey", "o_totalprice")


@query("SELECT count(*) FILTER (o_totalprice > 100000 AND o_totalprice < 300000) AS open_ends, count(*) FILTER (o_totalprice >= 100000 AND o_totalprice < 300000) AS half_open, count(*) FILTER (o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1%') AS in_like, count(*) FILTER (o_totalprice IS NULL) AS missing FROM orders")
def filter_ends(spark, sf_dir):
    p = F.col("o_totalprice")
    cases = {"open_ends": (p > 100000) & (p < 300000), "half_open": (p >= 100000) & (p < 300000), "in_like": F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("1%"), "missing": p.isNull()}
    return table(spark, sf_dir, "orders").agg(*[F.count(F.when(c, 1)).alias(n) for n, c in cases.items()])


@query(DRAWS_SQL + " SELECT query_id, draw_no, o_orderkey FROM o WHERE o_orderstatus = 'F' AND o_orderpriority NOT LIKE '5%'")
def draw_residual(spark, sf_dir):
    """A predicate that the structure does not index, applied to the draws."""
    return drawn_orders(spark, sf_dir).filter("o_orderstatus = 'F' and o_orderpriority not like '5%'").select("query_id", "draw_no", "o_orderkey")


@query("SELECT count(*) FILTER (NOT isnan(x)) AS points, count(*) AS rows FROM (SELECT CASE WHEN event_id % 7 = 0 THEN NULL WHEN event_id % 11 = 0 THEN 'NaN'::DOUBLE ELSE value END AS x FROM events)")
def null_nan_keys(spark, sf_dir):
    """Null and NaN keys are no points."""
    x = F.when(F.col("event_id") % 7 == 0, None).when(F.col("event_id") % 11 == 0, float("nan")).otherwise(F.col("value"))
    return table(spark, sf_dir, "events").select(x.alias("x")).agg(F.count(F.when(F.col("x").isNotNull() & ~F.isnan("x"), 1)).alias("points"), F.count("*").alias("rows"))


# --- joins -----------------------------------------------------------------------------------------------------------


@query(DRAWS_SQL + " SELECT draw_no, n_name FROM o JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey")
def draw_join_nation(spark, sf_dir):
    """25 nations at most are broadcast."""
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name")
    return drawn_orders(spark, sf_dir).join(_customers(spark, sf_dir), "o_custkey").join(F.broadcast(nation), "c_nationkey").select("draw_no", "n_name")


@query(DRAWS_SQL + " SELECT draw_no, l_linenumber, l_quantity FROM o JOIN lineitem ON l_orderkey = o_orderkey")
def draw_join_merge(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_linenumber", "l_quantity")
    return drawn_orders(spark, sf_dir).join(lines.hint("merge"), "o_orderkey").select("draw_no", "l_linenumber", "l_quantity")


@query(DRAWS_SQL + " SELECT r_name, count(*) AS draws, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM o JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY r_name")
def draw_star(spark, sf_dir):
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_regionkey").alias("r_regionkey"))
    place = nation.join(table(spark, sf_dir, "region").select("r_regionkey", "r_name"), "r_regionkey")
    rows = drawn_orders(spark, sf_dir).join(_customers(spark, sf_dir), "o_custkey").join(F.broadcast(place), "c_nationkey")
    return rows.groupBy("r_name").agg(F.count("*").alias("draws"), F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents"))


@query(f"WITH {window('orders', MANY)}, {BY_RANK}, b AS (SELECT i AS band, i * 1000 + 1 AS lo, (i + 1) * 1000 AS hi FROM range(0, 1000000) r(i)) SELECT query_id, band, count(*) AS draws FROM d JOIN b ON rank BETWEEN lo AND hi GROUP BY 1, 2")
def band_join(spark, sf_dir):
    """Draws by bands of ranks: the band is the equality key, so no pair outside it is looked at."""
    d = D.draw_by_rank(win(spark, sf_dir, "orders", MANY)[1], SEED)
    return d.groupBy("query_id", F.expr("(rank - 1) div 1000").alias("band")).agg(F.count("*").alias("draws"))


@query(f"WITH p AS {ranked('orders', ', o_orderkey')}, a AS (SELECT (i * 9973)::DOUBLE AS x FROM range(1, 40) r(i)) SELECT x, max(rank) AS rank FROM a JOIN p ON key <= x GROUP BY x")
def asof_rank(spark, sf_dir):
    """The last point at or below each of a few keys: a count over the store, by directory and one chunk."""
    from rangedraw.operators.store import range_count

    s = store(spark, sf_dir, "orders")
    asked = range_count(s, D.requests(spark, [(str(i), None, float(i * 9973), 1) for i in range(1, 40)]))
    return asked.filter("rank_hi > 0").select(F.col("hi").alias("x"), F.col("rank_hi").alias("rank"))


@query(DRAWS_SQL + " SELECT count(*) AS never_drawn FROM orders WHERE o_orderkey NOT IN (SELECT o_orderkey FROM o)")
def never_drawn_anti(spark, sf_dir):
    return table(spark, sf_dir, "orders").join(drawn_orders(spark, sf_dir).select("o_orderkey"), "o_orderkey", "left_anti").agg(F.count("*").alias("never_drawn"))


@query(DRAWS_SQL + " SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM o)")
def drawn_semi(spark, sf_dir):
    drawn = drawn_orders(spark, sf_dir).select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, sf_dir, "customer").join(drawn, "c_custkey", "left_semi").select("c_custkey")


# --- aggregates ------------------------------------------------------------------------------------------------------


@query(f"SELECT (rank - 1) // 1024 AS chunk_id, count(*) AS n, min(key) AS key_lo, max(key) AS key_hi FROM {ranked('orders')} GROUP BY 1")
def chunk_counts(spark, sf_dir):
    return store(spark, sf_dir, "orders").directory.select("chunk_id", "n", "key_lo", "key_hi")


def _grouping(name: str, clause: str, how) -> None:
    def run(spark, sf_dir):
        d = drawn_orders(spark, sf_dir)
        return how(d).agg(F.count("*").alias("draws"), F.grouping_id().cast("int").alias("gid"))

    from rangedraw.queries import ORACLES, QUERIES

    QUERIES[name] = run
    ORACLES[name] = DRAWS_SQL + f" SELECT o_orderstatus, o_orderpriority, count(*) AS draws, CAST(grouping_id(o_orderstatus, o_orderpriority) AS INT) AS gid FROM o GROUP BY {clause}"


_PAIR = ("o_orderstatus", "o_orderpriority")
_grouping("draw_rollup", "ROLLUP (o_orderstatus, o_orderpriority)", lambda d: d.rollup(*_PAIR))
_grouping("draw_cube", "CUBE (o_orderstatus, o_orderpriority)", lambda d: d.cube(*_PAIR))
_grouping("draw_grouping_sets", "GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", lambda d: d.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], *_PAIR))


# --- windows ---------------------------------------------------------------------------------------------------------


@query(DRAWS_SQL + " SELECT draw_no, rank() OVER w AS r, dense_rank() OVER w AS dr, CAST(ntile(4) OVER (ORDER BY o_totalprice, draw_no) AS INT) AS quarter FROM o WINDOW w AS (ORDER BY o_orderpriority)")
def rank_family(spark, sf_dir):
    """Windows over one request's draws."""
    by = Window.partitionBy("query_id")
    return drawn_orders(spark, sf_dir).select("draw_no", F.rank().over(by.orderBy("o_orderpriority")).cast("long").alias("r"), F.dense_rank().over(by.orderBy("o_orderpriority")).cast("long").alias("dr"), F.ntile(4).over(by.orderBy("o_totalprice", "draw_no")).alias("quarter"))


@query("SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS previous FROM events")
def lag_prev_event(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("previous"))


@query(DRAWS_SQL + " SELECT draw_no, count(*) FILTER (o_orderstatus = 'F') OVER (ORDER BY draw_no) AS kept, count(*) OVER (ORDER BY draw_no RANGE BETWEEN 9 PRECEDING AND CURRENT ROW) AS near FROM o")
def running_accepts(spark, sf_dir):
    order = Window.partitionBy("query_id").orderBy("draw_no")
    kept = F.count(F.when(F.col("o_orderstatus") == "F", 1)).over(order.rowsBetween(Window.unboundedPreceding, 0))
    return drawn_orders(spark, sf_dir).select("draw_no", kept.alias("kept"), F.count("*").over(order.rangeBetween(-9, 0)).alias("near"))


# --- sorts and sets --------------------------------------------------------------------------------------------------


@query(f"SELECT o_orderkey, {u(chr(39) + 'topk' + chr(39), chr(39) + 'key' + chr(39), 'o_orderkey')} AS k FROM orders WHERE o_totalprice >= 200000 ORDER BY k LIMIT 25")
def topk_random_key(spark, sf_dir):
    """25 of a range without replacement by the least random keys: a heap in each task, no sort of the range."""
    rows = table(spark, sf_dir, "orders").filter("o_totalprice >= 200000").select("o_orderkey", u60(SEED, "topk", "key", F.col("o_orderkey")).alias("k"))
    return rows.orderBy("k").limit(25)


TWICE = [("q1", 100000.0, 300000.0, 300), ("q2", 100000.0, 300000.0, 300)]


@query(f"WITH {window('orders', TWICE)}, {BY_RANK} SELECT rank FROM d WHERE query_id = 'q1' EXCEPT ALL SELECT rank FROM d WHERE query_id = 'q2'")
def except_all_draws(spark, sf_dir):
    d = D.draw_by_rank(win(spark, sf_dir, "orders", TWICE)[1], SEED)
    return d.filter("query_id = 'q1'").select("rank").exceptAll(d.filter("query_id = 'q2'").select("rank"))


@query(f"SELECT label, vec_id FROM (SELECT label, vec_id, row_number() OVER (PARTITION BY label ORDER BY {u('label', chr(39) + 'strat' + chr(39), 'vec_id')}, vec_id) AS r FROM embeddings) WHERE r <= 3")
def stratified_draw(spark, sf_dir):
    """Three of each stratum: the least keys are kept in each task first, so a stratum of a third of all rows stays small."""
    k = u60(SEED, F.col("label"), "strat", F.col("vec_id"))
    rows = table(spark, sf_dir, "embeddings").select("label", "vec_id", k.alias("k"), F.spark_partition_id().alias("part"))
    order = ("k", "vec_id")
    few = rows.withColumn("r", F.row_number().over(Window.partitionBy("label", "part").orderBy(*order))).filter("r <= 3")
    return few.withColumn("r", F.row_number().over(Window.partitionBy("label").orderBy(*order))).filter("r <= 3").select("label", "vec_id")


# --- functions on payloads -------------------------------------------------------------------------------------------

DRAWN_EVENTS = [("q1", 10.0, 50.0, 80)]
EVENTS_SQL = f"WITH {window('value', DRAWN_EVENTS)}, {BY_RANK}, e AS (SELECT draw_no, events.* FROM d JOIN {ranked('value', ', event_id')} USING (rank) JOIN events USING (event_id))"


def _drawn_events(spark, sf_dir) -> DataFrame:
    s, req = win(spark, sf_dir, "value", DRAWN_EVENTS)
    return fetch(s, D.draw_by_rank(req, SEED)).select("draw_no", "event_id").join(table(spark, sf_dir, "events"), "event_id")


@query(EVENTS_SQL + " SELECT draw_no, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM e")
def draw_json(spark, sf_dir):
    return _drawn_events(spark, sf_dir).select("draw_no", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query(EVENTS_SQL + " SELECT draw_no, strftime(ts, '%Y-%m-%d %H') AS hour, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INT) AS days, CAST(month(ts) AS INT) AS month FROM e")
def date_fns(spark, sf_dir):
    return _drawn_events(spark, sf_dir).select("draw_no", F.date_format("ts", "yyyy-MM-dd HH").alias("hour"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("days"), F.month("ts").alias("month"))


@query(DRAWS_SQL + " SELECT draw_no, upper(o_orderpriority) AS up, split_part(o_orderpriority, '-', 1) AS first, length(o_orderpriority) AS n, md5(CAST(o_orderkey AS VARCHAR)) AS m FROM o")
def string_fns(spark, sf_dir):
    p = F.col("o_orderpriority")
    return drawn_orders(spark, sf_dir).select("draw_no", F.upper(p).alias("up"), F.split_part(p, F.lit("-"), F.lit(1)).alias("first"), F.length(p).cast("long").alias("n"), F.md5(F.col("o_orderkey").cast("string")).alias("m"))


@query("SELECT vec_id, len(embedding) AS dims, list_sum(list_transform(embedding, lambda x: CAST(round(x * 1000) AS BIGINT)))::BIGINT AS milli FROM embeddings")
def embedding_norm(spark, sf_dir):
    """Sums of the components in thousandths. Products are rounded in the components' own type, as the SQL has them: in
    double precision some fall on the other side of a half."""
    rows = table(spark, sf_dir, "embeddings")
    thousand = F.lit(1000).cast(rows.schema["embedding"].dataType.elementType)
    parts = F.transform(F.filter("embedding", lambda x: x.isNotNull()), lambda x: F.round(x * thousand).cast("long"))
    total = F.when(F.size(parts) > 0, F.aggregate(parts, F.lit(0).cast("long"), lambda a, x: a + x))
    return rows.select("vec_id", F.size("embedding").cast("long").alias("dims"), total.alias("milli"))


# --- windows of time, as batch twins of the streams -------------------------------------------------------------------


@query("SELECT strftime(time_bucket(INTERVAL 1 day, ts), '%Y-%m-%d') AS day, event_id FROM events QUALIFY row_number() OVER (PARTITION BY time_bucket(INTERVAL 1 day, ts) ORDER BY " + u("'day'", "'tumble'", "event_id") + ", event_id) <= 2")
def tumbling_draw(spark, sf_dir):
    """Two events of every day without replacement: the least random keys, merged from partial aggregates."""
    from rangedraw.streaming.windows import daily_draw

    return daily_draw(table(spark, sf_dir, "events"), 2, SEED).select(F.date_format("day", "yyyy-MM-dd").alias("day"), "event_id")


@query("WITH b AS (SELECT time_bucket(INTERVAL 6 hour, ts) AS h FROM events), x AS (SELECT h - INTERVAL 6 hour * i AS h FROM b, range(0, 4) r(i)) SELECT strftime(h, '%Y-%m-%d %H') AS start, count(*) AS n FROM x GROUP BY 1")
def sliding_count(spark, sf_dir):
    w = F.window(F.col("ts").cast("timestamp"), "1 day", "6 hours")
    return table(spark, sf_dir, "events").groupBy(w).agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "n")


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 hour THEN 1 ELSE 0 END AS s FROM events), h AS (SELECT user_id, sum(s) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM g), c AS (SELECT user_id, s, count(*) AS n FROM h GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY user_id")
def session_count(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp"))
    each = e.groupBy("user_id", F.session_window("at", "6 hours")).agg(F.count("*").alias("n"))
    return each.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))

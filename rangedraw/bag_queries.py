"""Queries of stored pools and shared bags. Their SQL gets its plan from a plain search over the nodes, for the 60,000
points of the table that the SQL runs on; positions, replenishing and draws are then worked out row by row."""

from __future__ import annotations

from pyspark.sql import functions as F

from rangedraw.operators import bags as B
from rangedraw.operators import pools as P
from rangedraw.operators import wor as W
from rangedraw.plans import geometry as G
from rangedraw.queries import BLOCK, SEED, by_ranks, points_in, query, ranks_sql, store, u

N = 60000  # points of lineitem where the SQL is run

# --- the plain planner ------------------------------------------------------------------------------------------------


def pool(id_: str, lo: int, hi: int) -> tuple:
    return (id_, lo, hi, hi - lo + 1, "", 0, 0, 0, 0)


def plan_prefix(structure: str, points: int, k: int, block: int) -> tuple:
    level, cap = 0, block
    while cap < k:
        level, cap = level + 1, cap * block
    if level == 0:
        return pool(f"{structure}:leaf", 1, min(points, block))
    width, end, l = cap // block, min(points, cap), 0
    while 2**l * width < k:
        l += 1
    return (f"{structure}:{level}:{l}", 1, min(2**l * width, end), 2**l * block, f"{structure}/{width}", 1, width, -(-end // width), end)


def find(n: int, children: list[int], x: int, y: int) -> tuple[int, int, int, int, list[tuple[int, int]]]:
    """Lowest node that holds x..y: (level, first, last, its children's width, its children)."""
    level, a, b = 0, 1, n
    for width in children:
        kids, at = [], a
        for size in G.split_node(b - a + 1, width):
            kids.append((at, at + size - 1))
            at += size
        inside = [c for c in kids if c[0] <= x and c[1] >= y]
        if not inside:
            return level, a, b, width, kids
        level, (a, b) = level + 1, inside[0]
    return level, a, b, 0, []


def cover(p: int, q: int, f: int) -> list[tuple[int, int]]:
    """One or two (level, number) of the binary tree over 0..f-1, by walking up from the leaves."""
    span = lambda v: (v[1] << v[0], min(((v[1] + 1) << v[0]) - 1, f - 1))

    def lowest(i, j):
        return next((lv, i >> lv) for lv in range(64) if i >> lv == j >> lv)

    top = lowest(p, q)
    if top[0] == 0:
        return [top]
    left, right = (top[0] - 1, 2 * top[1]), (top[0] - 1, 2 * top[1] + 1)
    if any(p <= span(v)[0] and span(v)[1] <= q for v in (left, right)):
        return [top]
    return [lowest(p, span(left)[1]), lowest(span(right)[0], q)]


def plan_middle(level: int, a: int, b: int, width: int, kids: list, p: int, q: int, block: int, rank, unit: str, grid: tuple) -> tuple:
    """(sources, points of each) of whole children p..q; rank gives the first and last rank of a run."""
    found = []
    for lv, c in cover(p, q, len(kids)):
        i, j = c << lv, min(((c + 1) << lv) - 1, len(kids) - 1)
        lo, hi = rank(kids[i][0], kids[j][1])
        found.append((f"{unit}:{level}:{a}:{lv}:{c}", lo, hi, (j - i + 1) * block, *grid))
    return found


def plan_iterlog(requests: list[tuple], n: int, block: int) -> tuple[list, list]:
    """(query, k, k1, k2, k3) and asks (query, piece, k, from, upto, base, sign, sources)."""
    children, plans, asks = G.iterlog_children(n, block), [], []
    for query_id, x, y, _ in requests:
        level, a, b, width, kids = find(n, children, x, y)
        if not kids:
            plans.append((query_id, y - x + 1, y - x + 1, 0, 0))
            asks.append((query_id, 1, y - x + 1, x, y, 0, 1, [pool(f"leaf:{a}", a, b)]))
            continue
        jl, jr = (next(i for i, c in enumerate(kids) if c[0] <= e <= c[1]) for e in (x, y))
        k1, k3 = kids[jl][1] - x + 1, y - kids[jr][0] + 1
        plans.append((query_id, y - x + 1, k1, y - x + 1 - k1 - k3, k3))
        for piece, side, (lo, hi), k in ((1, "right", kids[jl], k1), (3, "left", kids[jr], k3)):
            base, sign = (hi + 1, -1) if side == "right" else (lo - 1, 1)
            asks.append((query_id, piece, k, 1, k, base, sign, [plan_prefix(f"{side}:{lo}:{hi - lo + 1}", hi - lo + 1, k, block)]))
        if jr - jl > 1:
            lo, hi = kids[jl + 1][0], kids[jr - 1][1]
            asks.append((query_id, 2, hi - lo + 1, lo, hi, 0, 1, plan_middle(level, a, b, width, kids, jl + 1, jr - 1, block, lambda i, j: (i, j), "cit", (f"node:{level}", a, width, len(kids), b))))
    return plans, asks


def plan_two_level(requests: list[tuple], n: int, block: int) -> tuple[list, list]:
    s, g = G.em_chunks(n, block)
    ranks = lambda i, j: ((i - 1) * s + 1, n if j == g else j * s)
    grid = ("chunk", 1, s, g, n)
    children, plans, asks = G.two_level_children(g), [], []
    size = lambda i, j: ranks(i, j)[1] - ranks(i, j)[0] + 1

    def end(query_id, piece, node, x, y, side):
        a, b = node
        lo, hi = ranks(x, y)
        if a == b:
            src = pool(f"chunk:{ranks(a, a)[0]}", *ranks(a, a))
        elif (x, y) == (a, b):
            src = (f"pool:{a}:{b}", *ranks(a, b), (b - a + 1) * block, *grid)
        else:
            l = 0
            while 2**l < y - x + 1:
                l += 1
            span = min(2**l, b - a + 1)
            run = (a, a + span - 1) if side == "left" else (b - span + 1, b)
            src = (f"{side}:{a}:{b}:{l}", *ranks(*run), 2**l * block, *grid)
        asks.append((query_id, piece, hi - lo + 1, lo, hi, 0, 1, [src]))

    for query_id, c_lo, c_hi, _ in requests:
        x, y = c_lo + 1, c_hi + 1
        level, a, b, width, kids = find(g, children, x, y)
        if not kids:
            plans.append((query_id, size(x, y), size(x, y), 0, 0))
            end(query_id, 1, (a, b), x, y, "left")
            continue
        jl, jr = (next(i for i, c in enumerate(kids) if c[0] <= e <= c[1]) for e in (x, y))
        k1, k3 = size(x, kids[jl][1]), size(kids[jr][0], y)
        plans.append((query_id, size(x, y), k1, size(x, y) - k1 - k3, k3))
        end(query_id, 1, kids[jl], x, kids[jl][1], "right")
        end(query_id, 3, kids[jr], kids[jr][0], y, "left")
        if jr - jl > 1:
            lo, hi = ranks(kids[jl + 1][0], kids[jr - 1][1])
            asks.append((query_id, 2, hi - lo + 1, lo, hi, 0, 1, plan_middle(level, a, b, width, kids, jl + 1, jr - 1, block, ranks, "tree", grid)))
    return plans, asks


# --- the SQL ----------------------------------------------------------------------------------------------------------


def values(rows: list[tuple]) -> str:
    cell = lambda x: "NULL" if x is None else f"'{x}'" if isinstance(x, str) else f"{x}::BIGINT"
    return ", ".join("(" + ", ".join(map(cell, r)) + ")" for r in rows)


def asks_sql(asks: list[tuple]) -> str:
    sources = {s[0]: s for a in asks for s in a[-1]}
    size = {s[0]: s[2] - s[1] + 1 for s in sources.values()}
    flat = [(*a[:-1], size[a[-1][0][0]], size[a[-1][1][0]] if len(a[-1]) > 1 else 0, a[-1][0][0], a[-1][1][0] if len(a[-1]) > 1 else None) for a in asks]
    return f"ask0(of_, piece, k, fr, up, base, sign, n1, n2, b1, b2) AS (VALUES {values(flat)}), src(id, lo, hi, size, tag, first, width, parts, last) AS (VALUES {values(list(sources.values()))})"


def taking_sql() -> str:
    """From ask(q, t, k, fr, up, n1, n2, b1, b2) to got(q, draw_no, attempt, id, gen, pos, place)."""
    part = "least((v - first) // width, parts - 1)"
    return f"""
aa AS (SELECT *, CAST(ceil(t * ((n1 + n2)::DOUBLE / k) * 1.3::DOUBLE) AS BIGINT) + 32 AS att FROM ask),
a AS (SELECT q, t, fr, up, i AS attempt, CASE WHEN {u('q', "'pick'", 'i')} % (n1 + n2) < n1 THEN b1 ELSE b2 END AS id FROM aa, range(1, 20001) r(i) WHERE i <= att),
g AS (SELECT q, t, fr, up, attempt, id, ix // size + 1 AS gen, ix % size + 1 AS pos, width, lo, hi FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY q, attempt) - 1 AS ix FROM a) JOIN src USING (id)),
slot AS (SELECT id, gen, x.i AS pos, lo + {u('id', "'fill' || gen", 'x.i')} % (hi - lo + 1) AS v, tag, first, width, parts, last FROM (SELECT DISTINCT id, gen FROM g WHERE width > 0) JOIN src USING (id), range(1, 65537) x(i) WHERE x.i <= size),
pt AS (SELECT *, first + {part} * width AS plo, CASE WHEN {part} = parts - 1 THEN last ELSE first + {part} * width + width - 1 END AS phi FROM slot),
dir AS (SELECT id AS pool, count(*) AS used FROM a GROUP BY id),
ch AS (SELECT p.*, p.tag || ':' || plo AS pool, phi - plo + 1 AS psize, row_number() OVER (PARTITION BY p.tag || ':' || plo ORDER BY p.id, gen, pos) - 1 + coalesce(used, 0) AS cat FROM pt p LEFT JOIN dir ON dir.pool = p.tag || ':' || plo),
cs AS (SELECT id, gen, pos, pool, cat // psize + 1 AS pgen, cat % psize + 1 AS ppos, plo + {u('pool', "'pool' || (cat // psize + 1)", '(cat % psize + 1)')} % psize AS place FROM ch),
res AS (SELECT g.*, CASE WHEN width = 0 THEN lo + {u('g.id', "'pool' || g.gen", 'g.pos')} % (hi - lo + 1) ELSE cs.place END AS place FROM g LEFT JOIN cs USING (id, gen, pos)),
got AS (SELECT * FROM (SELECT q, t, attempt, id, gen, pos, place, row_number() OVER (PARTITION BY q ORDER BY attempt) AS draw_no FROM res WHERE place BETWEEN fr AND up) WHERE draw_no <= t)"""


def direct_sql(asks: list[tuple], ts: dict[str, int], tail: str) -> str:
    return f"WITH {asks_sql(asks)}, tt(q, t) AS (VALUES {values(list(ts.items()))}), ask AS (SELECT q, t, k, fr, up, n1, n2, b1, b2 FROM ask0 JOIN tt ON q = of_), {taking_sql().strip()} {tail}"


def pieces_sql(plans: list[tuple], asks: list[tuple], stream: str, head: str) -> str:
    """head defines rq(query_id, t); ends with pc(query_id, draw_no, piece, id, rank)."""
    return f"""{head}, pl(query_id, k, k1, k2, k3) AS (VALUES {values(plans)}), {asks_sql(asks)},
dv AS (SELECT query_id, i AS draw_no, CASE WHEN {u('query_id', f"'{stream}'", 'i')} % k < k1 THEN 1 WHEN {u('query_id', f"'{stream}'", 'i')} % k < k1 + k2 THEN 2 ELSE 3 END AS piece FROM rq JOIN pl USING (query_id), range(1, 5001) r(i) WHERE i <= t),
dl AS (SELECT *, row_number() OVER (PARTITION BY query_id, piece ORDER BY draw_no) AS slot FROM dv),
ask AS (SELECT of_ || '#' || ask0.piece AS q, t, k, fr, up, n1, n2, b1, b2 FROM ask0 JOIN (SELECT query_id, piece, count(*) AS t FROM dl GROUP BY ALL) n ON n.query_id = of_ AND n.piece = ask0.piece),
{taking_sql().strip()},
pc AS (SELECT dl.query_id, dl.draw_no, dl.piece, got.id, base + sign * place AS rank FROM dl JOIN got ON got.q = dl.query_id || '#' || dl.piece AND got.draw_no = slot JOIN ask0 ON of_ = dl.query_id AND ask0.piece = dl.piece)"""


# --- queries ----------------------------------------------------------------------------------------------------------

EM1 = [("q1", 1, 700, 40), ("q2", 1, 9, 20), ("q3", 1, 600, 300), ("q4", 1, 45000, 60)]
_EM1_ASKS = [(q, 1, hi, 1, hi, 0, 1, [plan_prefix("left", N, hi, 16)]) for q, _, hi, _ in EM1]


@query(direct_sql(_EM1_ASKS, {r[0]: r[3] for r in EM1}, "SELECT q AS query_id, draw_no, attempt, id, gen AS generation, pos, place AS rank FROM got"))
def wr_prefix_bags(spark, sf_dir):
    """Two of the requests draw from one bag; no sample goes to both."""
    return B.draw_prefix_bags(B.Samples(spark, SEED, 16), by_ranks(spark, EM1), store(spark, sf_dir, "lineitem").n)


def _path_pool(k: int) -> tuple:
    size = next(s for _, s in G.left_path_sizes(N) if s >= k)
    return pool(f"path:{size}", 1, size)


@query(direct_sql([(q, 1, hi, 1, hi, 0, 1, [_path_pool(hi)]) for q, _, hi, _ in EM1], {r[0]: r[3] for r in EM1}, "SELECT q AS query_id, draw_no, attempt, id, gen AS generation, pos, place AS rank FROM got"))
def wr_one_sided_pools(spark, sf_dir):
    return B.draw_one_sided_pools(B.Samples(spark, SEED, BLOCK), by_ranks(spark, EM1), store(spark, sf_dir, "lineitem").n)


EM2 = [("q1", 100, 3000, 80), ("q2", 50, 60, 20), ("q3", 190, 400, 30), ("q4", 5, 59990, 100), ("q5", 632, 40000, 50)]


@query("WITH " + pieces_sql(*plan_iterlog(EM2, N, BLOCK), "il", f"rq(query_id, t) AS (VALUES {values([(r[0], r[3]) for r in EM2])})") + " SELECT query_id, draw_no, piece, id, rank FROM pc")
def wr_iterlog(spark, sf_dir):
    return B.draw_iterlog(B.Samples(spark, SEED, BLOCK), by_ranks(spark, EM2), store(spark, sf_dir, "lineitem").n)


ALIGNED = [("q1", 3, 40, 50), ("q2", 31, 32, 30), ("q3", 5, 5, 20), ("q4", 0, 94, 40)]


def _aligned_asks() -> list[tuple]:
    level, a, b, width, kids = find(N, G.iterlog_children(N, BLOCK), 1, N)
    return [(q, 1, kids[j][1] - kids[i][0] + 1, kids[i][0], kids[j][1], 0, 1, plan_middle(level, a, b, width, kids, i, j, BLOCK, lambda x, y: (x, y), "cit", (f"node:{level}", a, width, len(kids), b))) for q, i, j, _ in ALIGNED]


@query(direct_sql(_aligned_asks(), {r[0]: r[3] for r in ALIGNED}, "SELECT q AS query_id, draw_no, attempt, id, place AS rank FROM got"))
def wr_aligned(spark, sf_dir):
    req = spark.createDataFrame(ALIGNED, "query_id string, p long, q long, t long")
    return B.draw_aligned(B.Samples(spark, SEED, BLOCK), req, store(spark, sf_dir, "lineitem").n)


def _two_level(rows: list[tuple]) -> str:
    return "WITH " + pieces_sql(*plan_two_level(rows, N, BLOCK), "tl", f"rq(query_id, t) AS (VALUES {values([(r[0], r[3]) for r in rows])})")


def _run_two_level(spark, sf_dir, rows):
    samples, n = B.Samples(spark, SEED, BLOCK), store(spark, sf_dir, "lineitem").n
    req = spark.createDataFrame(rows, "query_id string, chunk_lo long, chunk_hi long, t long")
    return samples, B.draw_two_level(samples, req, B.Chunks(n, BLOCK))


TL = [("q1", 2, 20, 60), ("q2", 7, 7, 30), ("q3", 3, 300, 80), ("q4", 0, 311, 40), ("q5", 2, 22, 25)]


@query(_two_level(TL) + " SELECT query_id, draw_no, piece, id, rank FROM pc")
def wr_two_level(spark, sf_dir):
    return _run_two_level(spark, sf_dir, TL)[1]


POOLED = [("q1", 0, 31, 90), ("q2", 8, 23, 40), ("q3", 0, 15, 700)]


@query(_two_level(POOLED) + " SELECT id, gen AS generation, count(*) AS samples, min(pos) AS first_pos, max(pos) AS last_pos FROM g WHERE id LIKE 'pool:%' GROUP BY id, gen")
def two_level_pool(spark, sf_dir):
    """Node pools of a block for each chunk: what requests for whole nodes take from them, by generation."""
    samples, draws = _run_two_level(spark, sf_dir, POOLED)
    draws.count()
    return _used(samples, "pool:%")


def _used(samples: B.Samples, pattern: str):
    """Samples that were handed out (the dirty ones), by source and generation."""
    size = samples.held.groupBy("id", "generation").agg(F.count("*").alias("size"))
    dirty = samples.held.join(size, ["id", "generation"]).join(samples.cursors, "id").filter("(generation - 1) * size + pos <= next")
    return dirty.filter(F.col("id").like(pattern)).groupBy("id", "generation").agg(F.count("*").alias("samples"), F.min("pos").alias("first_pos"), F.max("pos").alias("last_pos"))


SIDED = [("q1", 3, 7, 60), ("q2", 8, 9, 50), ("q3", 5, 12, 70), ("q4", 4, 7, 900)]


@query(_two_level(SIDED) + " SELECT id, gen AS generation, pos, pool AS part, place FROM cs WHERE id LIKE 'left:%' OR id LIKE 'right:%'")
def two_level_bags(spark, sf_dir):
    """Prefix bags from both ends of a node, as replenished from the chunks' pools."""
    samples, draws = _run_two_level(spark, sf_dir, SIDED)
    draws.count()
    return samples.held.filter("id like 'left:%' or id like 'right:%'").select("id", "generation", "pos", "part", "place")


@query(_two_level(TL) + ", tk AS (SELECT 'take' AS event, 'ask' AS who, id, gen, pos FROM g UNION ALL SELECT 'take', 'bag', pool, pgen, ppos FROM cs UNION ALL SELECT 'replenish', 'bag', id, gen, pos FROM cs), pg AS (SELECT id, gen, count(*) AS used FROM (SELECT id, gen FROM g WHERE width = 0 UNION ALL SELECT pool, pgen FROM cs) GROUP BY ALL), ps AS (SELECT pool AS id, max(psize) AS size FROM ch GROUP BY pool UNION SELECT id, size FROM src WHERE width = 0), bl AS (SELECT 'build' AS event, count(DISTINCT id) AS sources, CAST(sum(size) AS BIGINT) AS samples, CAST(sum((size + 63) // 64) AS BIGINT) AS blocks FROM pg JOIN ps USING (id)) SELECT * FROM bl UNION ALL SELECT event, count(DISTINCT id), count(*), count(DISTINCT (who, id, gen, (pos - 1) // 64)) FROM tk GROUP BY event")
def bag_ledger(spark, sf_dir):
    """Blocks that the requests of wr_two_level wrote and read: building pools, replenishing bags, taking samples."""
    samples, draws = _run_two_level(spark, sf_dir, TL)
    draws.count()
    return samples.ledger.groupBy("event").agg(F.count_distinct("id").alias("sources"), F.sum("samples").alias("samples"), F.sum("blocks").alias("blocks"))


LINR = [("q1", 24001, 35435, 100), ("q2", 30000, 30100, 20), ("q3", 30, 59980, 60), ("q4", 190, 400, 30)]


def _linear_sql(rows: list[tuple]) -> str:
    s, g = G.em_chunks(N, BLOCK)
    of = lambda r: min((r - 1) // s, g - 1)
    plans, inner = [], []
    for q, lo, hi, t in rows:
        cl, cr, k = of(lo), of(hi), hi - lo + 1
        k1, k3 = (k, 0) if cl == cr else ((cl + 1) * s - lo + 1, hi - cr * s)
        plans.append((q, lo, hi, t, k, k1, k - k1 - k3, k3))
        if cr - cl > 1:
            inner.append((q, cl + 1, cr - 1, t))
    head = f"lp(query_id, lo, hi, t, k, k1, k2, k3) AS (VALUES {values(plans)}), lv AS (SELECT *, i AS draw_no, {u('query_id', chr(39) + 'em' + chr(39), 'i')} % k AS v FROM lp, range(1, 5001) r(i) WHERE i <= t), ld AS (SELECT *, CASE WHEN v < k1 THEN 1 WHEN v < k1 + k2 THEN 2 ELSE 3 END AS piece FROM lv), ls AS (SELECT *, row_number() OVER (PARTITION BY query_id, piece ORDER BY draw_no) AS slot FROM ld), rq AS (SELECT query_id, count(*) AS t FROM ls WHERE piece = 2 GROUP BY query_id)"
    scan = u("query_id", "'scan'", "draw_no")
    return "WITH " + pieces_sql(*plan_two_level(inner, N, BLOCK), "tl", head) + f", lin AS (SELECT query_id, draw_no, piece, CASE WHEN piece = 1 THEN lo + {scan} % k1 ELSE hi - k3 + 1 + {scan} % greatest(k3, 1) END AS rank FROM ls WHERE piece <> 2 UNION ALL SELECT ls.query_id, ls.draw_no, 2, pc.rank FROM ls JOIN pc ON pc.query_id = ls.query_id AND pc.draw_no = ls.slot WHERE ls.piece = 2)"


def _linear(spark, sf_dir, rows):
    s = store(spark, sf_dir, "lineitem")
    return B.draw_linear_em(B.Samples(spark, SEED, BLOCK), s.points, by_ranks(spark, rows), B.Chunks(s.n, BLOCK))


@query(_linear_sql(LINR) + " SELECT query_id, draw_no, piece, rank FROM lin")
def wr_linear_em(spark, sf_dir):
    return _linear(spark, sf_dir, LINR)


WORL = [("q1", 24001, 35435, 80), ("q2", 30000, 30100, 30)]


@query(_linear_sql([(q, a, b, 2 * t) for q, a, b, t in WORL]) + f", o AS (SELECT query_id, rank, min(draw_no) AS draw_no FROM lin GROUP BY ALL), n AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY draw_no) AS place FROM o), wt(query_id, t) AS (VALUES {values([(r[0], r[3]) for r in WORL])}) SELECT query_id, draw_no, place, rank FROM n JOIN wt USING (query_id) WHERE place <= wt.t")
def wor_linear_em(spark, sf_dir):
    """Without replacement by the reduction: 2t draws over the linear structure, the first t different ones."""
    s = store(spark, sf_dir, "lineitem")
    chunks, samples = B.Chunks(s.n, BLOCK), B.Samples(spark, SEED, BLOCK)
    return W.wor_continue(by_ranks(spark, WORL), SEED, lambda r: B.draw_linear_em(samples, s.points, r, chunks)).select("query_id", "draw_no", "place", "rank")


INC = [("q1", 200, 260, 30)]


@query(f"WITH {ranks_sql(INC)} SELECT query_id, i AS draw_no, 1 AS piece, rank_lo + {u('query_id', chr(39) + 'scan' + chr(39), 'i')} % k AS rank FROM w, range(1, 31) r(i)")
def wr_in_chunk(spark, sf_dir):
    """A request inside one chunk: the chunk's points are read and numbered."""
    return _linear(spark, sf_dir, INC)


TWICE = [("r1", 300), ("r2", 500)]


@query(f"WITH n AS (SELECT count(*) AS n FROM orders), x AS (SELECT * FROM (VALUES (1, 'r1', 300, 0), (1, 'r2', 500, 300), (2, 'r1', 300, 800), (2, 'r2', 500, 1100)) v(batch, query_id, t, f)), o AS (SELECT batch, query_id, i AS draw_no, CAST(f + i - 1 AS BIGINT) AS gpos FROM x, range(1, 501) r(i) WHERE i <= t) SELECT batch, query_id, draw_no, gpos // n + 1 AS generation, gpos % n + 1 AS pos, 1 + {u(chr(39) + 'set' + chr(39), chr(39) + 'pool' + chr(39) + ' || (gpos // n + 1)', '(gpos % n + 1)')} % n AS rank FROM o, n")
def pool_two_batches(spark, sf_dir):
    """The same requests asked twice of one stored pool: the second batch goes on where the first has stopped."""
    n, samples = store(spark, sf_dir, "orders").n, B.Samples(spark, SEED, BLOCK)
    req = spark.createDataFrame(TWICE, "query_id string, t long")
    out = [B.draw_pool(samples, req, 1, n).select(F.lit(b).alias("batch"), "*") for b in (1, 2)]
    return out[0].unionByName(out[1])


# --- trees ------------------------------------------------------------------------------------------------------------


def tree_sql(n: int, children: list[int]) -> str:
    parts = [f"l0 AS (SELECT 0 AS level, 0::BIGINT AS child_no, 1::BIGINT AS rank_lo, {n}::BIGINT AS rank_hi)"]
    for i, w in enumerate(children):
        parts.append(f"l{i + 1} AS (SELECT {i + 1} AS level, j AS child_no, rank_lo + j * {w} AS rank_lo, CASE WHEN j = kids - 1 THEN rank_hi ELSE rank_lo + j * {w} + {w - 1} END AS rank_hi FROM (SELECT *, greatest((rank_hi - rank_lo + 1) // {w}, 1) AS kids FROM l{i}) x, LATERAL (SELECT unnest(range(0, kids)) AS j) y)")
    return "WITH " + ", ".join(parts) + ", tree AS (" + " UNION ALL ".join(f"SELECT * FROM l{i}" for i in range(len(children) + 1)) + ")"


@query(tree_sql(N, G.iterlog_children(N, BLOCK)) + " SELECT level, child_no, rank_lo, rank_hi, rank_hi - rank_lo + 1 AS n FROM tree")
def iterlog_nodes(spark, sf_dir):
    n = points_in(spark, sf_dir, "lineitem")
    return P.tree_table(spark, n, G.iterlog_children(n, BLOCK))


@query(tree_sql(N, G.iterlog_children(N, BLOCK)[:1]) + ", t AS (SELECT *, max(child_no) OVER () AS top FROM tree WHERE level = 1) SELECT CAST(l AS INT) AS cit_level, child_no >> CAST(l AS INT) AS cit_node, CAST(sum(rank_hi - rank_lo + 1) AS BIGINT) AS n, count(*) AS children FROM t, range(0, 40) r(l) WHERE (1::BIGINT << CAST(l AS INT)) <= top * 2 GROUP BY 1, 2")
def cit_nodes(spark, sf_dir):
    """The binary tree over the root's children, with the points that each of its nodes' bags is drawn from."""
    n = store(spark, sf_dir, "lineitem").n
    children = P.tree_table(spark, n, G.iterlog_children(n, BLOCK)[:1]).filter("level = 1")
    return P.child_tree(children.withColumnRenamed("child_no", "node"))


_G = G.em_chunks(N, BLOCK)[1]


@query(tree_sql(_G, G.two_level_children(_G)) + " SELECT level, child_no, rank_lo, rank_hi, rank_hi - rank_lo + 1 AS n FROM tree")
def two_level_nodes(spark, sf_dir):
    g = G.em_chunks(store(spark, sf_dir, "lineitem").n, BLOCK)[1]
    return P.tree_table(spark, g, G.two_level_children(g))

"""The facade: stores, draws, counts, pools and updates of one session behind one seed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rangedraw.functions.entropy import fresh_seed
from rangedraw.operators import draws as D
from rangedraw.operators import bags as B
from rangedraw.operators import wor as W
from rangedraw.operators.store import RangeStore, build_ranked, fetch, range_count
from rangedraw.plans import geometry as G

METHODS = ("rank", "two_node", "range_tree", "linear", "descent", "iterlog", "linear_em")


class RangeDraw:
    """Without a seed every object draws afresh; with one, the same calls in the same order repeat (replay mode).

    draw() gives each request an id of its own. The ids of draw_batch are the caller's: an id asked twice gives the
    same draws again, so ids must differ for independent answers.
    """

    def __init__(self, spark: SparkSession, seed: int | str | None = None, block: int = 64, memory: int = 4096):
        self.spark, self.block, self.memory = spark, block, memory
        self.seed = fresh_seed() if seed is None else seed
        self._asked = 0
        self._samples: dict = {}

    def store(self, df: DataFrame, key: str, ids: tuple[str, ...]) -> RangeStore:
        return build_ranked(df, key, tuple(ids))

    def _requests(self, rows: list[tuple]) -> DataFrame:
        """Requests by (lo, hi, t) with ids of their own."""
        first, self._asked = self._asked, self._asked + len(rows)
        return D.requests(self.spark, [(f"q{first + i}", None if lo is None else float(lo), None if hi is None else float(hi), t) for i, (lo, hi, t) in enumerate(rows)])

    def count(self, store: RangeStore, lo, hi) -> int:
        return range_count(store, self._requests([(lo, hi, 1)])).first().k

    def auto(self, n: int, k: int, t: int) -> str:
        """The method of least stated bound: random access by rank, or the pooled structure in linear space."""
        by_rank = G.bound_ios("random_access", n, t, k, self.block, self.memory)
        pooled = G.bound_ios("linear", n, t, k, self.block, self.memory)
        return "rank" if by_rank <= pooled else "linear_em"

    def draw(self, store: RangeStore, lo, hi, t: int, mode: str = "wr", method: str = "auto") -> DataFrame:
        """draw_no, rank, key and ids of t draws from [lo, hi]; a null end is open, an empty range gives no rows."""
        return self.draw_batch(store, self._requests([(lo, hi, t)]), mode, method).drop("query_id")

    def draw_batch(self, store: RangeStore, requests: DataFrame, mode: str = "wr", method: str = "auto") -> DataFrame:
        """The draws of requests (query_id, lo, hi, t). In mode wor a request for more than its range gives an error.

        One method serves the whole batch; auto takes the one of least bound at the batch's largest t.
        """
        req = range_count(store, requests)
        if method == "auto":
            top = req.agg(F.max("t").alias("t"), F.max("k").alias("k")).first()
            method = self.auto(store.n, top.k or 0, top.t or 0)
        if method not in METHODS:
            raise ValueError(f"method {method!r} is none of {METHODS}")
        if mode == "wor":
            ranks = W.wor_continue(W.refuse_short(req), self.seed)
        elif mode == "wr":
            ranks = self._ranks(req, store, method)
        else:
            raise ValueError(f"mode {mode!r} is neither wr nor wor")
        return fetch(store, ranks.select("query_id", "draw_no", "rank"))

    def samples(self, store: RangeStore) -> B.Samples:
        """The stored samples of a store: kept for this object's life, so that no sample is handed out twice."""
        if id(store) not in self._samples:
            self._samples[id(store)] = (store, B.Samples(self.spark, self.seed, self.block))
        return self._samples[id(store)][1]

    def pool(self, store: RangeStore, ts: list[int]) -> DataFrame:
        """Set sampling: query_id, draw_no, rank, key and ids of the next clean samples of the store's pool, for one
        request of each size."""
        first, self._asked = self._asked, self._asked + len(ts)
        req = self.spark.createDataFrame([(f"q{first + i:09d}", t) for i, t in enumerate(ts)], "query_id string, t long")
        return fetch(store, B.draw_pool(self.samples(store), req, 1, store.n).select("query_id", "draw_no", "rank"))

    def _ranks(self, req: DataFrame, store: RangeStore, method: str) -> DataFrame:
        n = store.n
        if method == "iterlog":
            return B.draw_iterlog(self.samples(store), req, n)
        if method == "linear_em":
            return B.draw_linear_em(self.samples(store), store.points, req, B.Chunks(n, self.block))
        if method == "rank":
            return D.draw_by_rank(req, self.seed)
        run = {"two_node": D.draw_two_node, "range_tree": D.draw_range_tree, "linear": D.draw_linear, "descent": D.rank_descent}[method]
        return run(req, n, self.seed)

    def cost(self, store: RangeStore, k: int, ts: list[int]) -> DataFrame:
        from rangedraw.operators.measures import bound_table

        return bound_table(self.spark, store.n, k, self.block, self.memory, ts)

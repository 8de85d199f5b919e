"""Facade: learn statistics from a log, plan queries, update the statistics; and the SQL face."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..config import DEFAULT, Config
from ..operators import classes as C
from ..operators import estimate as E
from ..operators import hierarchy as H
from ..operators import latency as L
from ..operators import learned as LT
from ..operators import maintain as M
from ..operators import querylog as Q
from ..operators import select as S
from ..sources.io import checkpointed


class Engine:
    """State is a dict of tables: query list, statistics, classes, overlaps, tightness, latency profile, optional learned paths."""

    def __init__(self, n_sources: int, cfg: Config = DEFAULT, learned_trees: bool = False):
        self.n, self.cfg, self.learned_trees = n_sources, cfg, learned_trees

    def learn(self, log: DataFrame, catalog: DataFrame, samples: DataFrame | None = None) -> dict[str, DataFrame]:
        queries = checkpointed(Q.distinct_queries(log))
        exact = checkpointed(Q.exact_overlap(queries, catalog))
        qlist, overlap = Q.build_query_list(queries, exact)
        qlist, overlap = checkpointed(qlist), checkpointed(overlap)
        stats = checkpointed(Q.query_stats(qlist, overlap))
        state = {"query_list": qlist, "query_stats": stats, "query_exact": exact}
        if self.learned_trees:
            state["keyword_sets"] = checkpointed(LT.keyword_sets(qlist, self.cfg))
            state["trees"], state["paths"] = LT.trees_and_paths(LT.with_keyword_sets(qlist, state["keyword_sets"]), stats, self.cfg)
        pathed = self._pathed(state, qlist)
        state |= M.learn(checkpointed(pathed), exact, stats, self.cfg)
        if samples is not None:
            state["latency_profile"] = L.learn(samples)
        return state

    def _pathed(self, state: dict[str, DataFrame], queries: DataFrame) -> DataFrame:
        own = LT.with_keyword_sets(queries, state["keyword_sets"]) if "keyword_sets" in state else queries
        return C.with_paths(own, state.get("paths"))

    def estimate(self, state: dict[str, DataFrame], queries: DataFrame) -> DataFrame:
        pathed = self._pathed(state, queries)
        return E.estimate_stats(E.map_queries(pathed, state["classes"]), state["overlaps"], state["tightness"])

    def plan(self, state: dict[str, DataFrame], queries: DataFrame, k: int | None = None, objective: str = "utility", gamma: float | None = None) -> DataFrame:
        """Sources to call for each query; objectives: coverage, residual, utility, fastest, random, all."""
        k = k or self.cfg.k
        if objective == "random":
            return S.random(queries, self.n, k, self.cfg.seed)
        if objective == "all":
            return S.all_sources(queries, self.n)
        if objective == "fastest":
            return S.fastest(queries, state["latency_profile"], k)
        stats = self.estimate(state, queries)
        if objective == "coverage":
            return S.by_coverage(stats, k)
        if objective == "residual":
            return S.by_residual(stats, self.n, k)
        return S.by_utility(stats, L.lookup(queries, state["latency_profile"]), self.n, k, gamma or self.cfg.gamma, self.cfg.latency_unit_ms)

    def update(self, state: dict[str, DataFrame], batch_log: DataFrame, catalog: DataFrame, **cfg) -> dict[str, DataFrame]:
        """One shift of posed queries: executes what it has not seen, then splits, merges and refreshes classes."""
        queries = checkpointed(Q.distinct_queries(batch_log))
        exact = checkpointed(Q.exact_overlap(queries, catalog))
        qlist, overlap = Q.build_query_list(queries, exact)
        stats = checkpointed(Q.query_stats(qlist, overlap))
        pathed = checkpointed(self._pathed(state, qlist))
        return state | M.update(state, pathed, stats, replace(self.cfg, **cfg))


@udtf(returnType="submask: bigint")
class Submasks:
    """Non-empty subsets of a source set, for LATERAL joins in SQL."""

    def eval(self, mask: int):
        sub = mask
        while sub:
            yield (sub,)
            sub = (sub - 1) & mask


def register(spark: SparkSession, state: dict[str, DataFrame] | None = None) -> None:
    """SQL face: views of the state's tables, the table function submasks, the functions residual and tightness_weight."""
    for name, df in (state or {}).items():
        df.createOrReplaceTempView(name)
    spark.udtf.register("submasks", Submasks)
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION tightness_weight(spread DOUBLE, eps DOUBLE) RETURNS DOUBLE RETURN 1.0D / greatest(spread, eps)""")
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION residual(stats ARRAY<STRUCT<mask BIGINT, p DOUBLE>>, chosen BIGINT, source_bit BIGINT) RETURNS DOUBLE
        RETURN greatest(0.0D, aggregate(filter(stats, x -> (x.mask & source_bit) != 0 AND (x.mask & ~(chosen | source_bit)) = 0), 0.0D, (a, x) -> a + if(bit_count(x.mask) % 2 = 1, x.p, -x.p)))"""
    )

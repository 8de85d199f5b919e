"""Tables that the experiments share, derived once for each session and data folder and kept as checkpoints."""

from __future__ import annotations

from dataclasses import replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import DEFAULT
from ..operators import classes as C
from ..operators import estimate as E
from ..operators import latency as L
from ..operators import learned as LT
from ..operators import maintain as M
from ..operators import overlap as O
from ..operators import querylog as Q
from ..sources import profiles as P
from ..sources.io import checkpointed, load_table

_benches: dict[tuple[str, str], Workbench] = {}


class Workbench:
    """Profile P5: five regional sources over part-year tuples, queries posed by orders, 18 % of them for test."""

    n = 5

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return load_table(self.spark, self.sf_dir, name)

    @cached_property
    def catalog(self) -> DataFrame:
        return checkpointed(P.catalog_p5(self.spark, self.sf_dir))

    @cached_property
    def log(self) -> DataFrame:
        return P.query_log(self.spark, self.sf_dir)

    @cached_property
    def drift_log(self) -> DataFrame:
        return checkpointed(P.query_log(self.spark, self.sf_dir, drift=True))

    def counted(self, log: DataFrame) -> DataFrame:
        test = F.col("is_test").cast("long")
        return log.groupBy(*Q.BINDING, "pattern").agg(F.min("seq").alias("qid"), F.count(F.lit(1)).alias("freq"), F.sum(1 - test).alias("freq_train"), F.sum(test).alias("freq_test"))

    @cached_property
    def queries(self) -> DataFrame:
        return checkpointed(self.counted(self.log))

    @cached_property
    def exact(self) -> DataFrame:
        return checkpointed(Q.exact_overlap(self.queries, self.catalog))

    @cached_property
    def listed(self) -> tuple[DataFrame, DataFrame]:
        qlist, overlap = Q.build_query_list(self.queries, self.exact)
        return checkpointed(C.with_paths(qlist)), checkpointed(overlap)

    @property
    def qlist(self) -> DataFrame:
        return self.listed[0]

    @property
    def overlap(self) -> DataFrame:
        return self.listed[1]

    @cached_property
    def stats(self) -> DataFrame:
        return checkpointed(Q.query_stats(self.qlist, self.overlap))

    def part(self, which: str) -> DataFrame:
        freq = f"freq_{which}"
        return self.qlist.filter(F.col(freq) > 0).withColumn("freq", F.col(freq)).drop("freq_train", "freq_test")

    @cached_property
    def train(self) -> DataFrame:
        return self.part("train")

    @cached_property
    def test(self) -> DataFrame:
        return self.part("test")

    @cached_property
    def classes(self) -> DataFrame:
        return checkpointed(C.frequent(self.train, DEFAULT.min_freq))

    @cached_property
    def members(self) -> DataFrame:
        return checkpointed(O.members(E.candidates(self.train, self.classes), self.train))

    @cached_property
    def centres(self) -> DataFrame:
        return checkpointed(O.stats_of_weights(O.exact_weights(self.members, self.exact)))

    @cached_property
    def tight(self) -> DataFrame:
        return checkpointed(O.tightness(self.members, self.stats, self.centres))

    @cached_property
    def mapped(self) -> DataFrame:
        return checkpointed(E.map_queries(self.test, self.classes))

    @cached_property
    def estimated(self) -> DataFrame:
        return checkpointed(E.estimate_stats(self.mapped, self.centres, self.tight))

    def estimated_at(self, min_overlap: float) -> DataFrame:
        return E.estimate_stats(self.mapped, self.centres.filter(O.passes(F.col("p"), min_overlap)), self.tight)

    @cached_property
    def real(self) -> DataFrame:
        return self.stats.join(self.test.select("qid"), "qid", "left_semi")

    @cached_property
    def profile(self) -> DataFrame:
        return checkpointed(L.learn(P.latency_samples(self.spark, self.sf_dir)))

    @cached_property
    def latency(self) -> DataFrame:
        return L.lookup(self.test, self.profile)

    @cached_property
    def learned(self) -> dict[str, DataFrame]:
        """Hierarchies of all four attributes learned from the training queries, and the classes and statistics over them."""
        sets = checkpointed(LT.keyword_sets(self.train))
        pathless = lambda q: LT.with_keyword_sets(q.drop("year", *[f"p_{f}" for f in C.FIELDS]), sets)
        tree, paths = LT.trees_and_paths(pathless(self.train), self.stats)
        train = checkpointed(C.with_paths(pathless(self.train), paths))
        state = M.learn(train, self.exact, self.stats)
        test = checkpointed(C.with_paths(pathless(self.test), paths))
        mapped = checkpointed(E.map_queries(test, state["classes"]))
        return state | {"trees": tree, "paths": paths, "train": train, "test": test, "mapped": mapped, "estimated": checkpointed(E.estimate_stats(mapped, state["overlaps"], state["tightness"]))}

    def learned_at(self, min_freq: float) -> dict[str, DataFrame]:
        """The learned hierarchies with classes and statistics at another frequency threshold."""
        if min_freq == DEFAULT.min_freq:
            return self.learned
        return M.learn(self.learned["train"], self.exact, self.stats, replace(DEFAULT, min_freq=min_freq, t_min=min_freq))

    @cached_property
    def catalog20(self) -> DataFrame:
        return checkpointed(P.catalog_c20(self.catalog))

    @cached_property
    def exact20(self) -> DataFrame:
        return checkpointed(Q.exact_overlap(self.queries, self.catalog20))


def bench(spark: SparkSession, sf_dir: str) -> Workbench:
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _benches:
        _benches[key] = Workbench(spark, sf_dir)
    return _benches[key]

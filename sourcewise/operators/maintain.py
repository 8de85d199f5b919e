"""Upkeep of class statistics: windows, regular re-learning, incremental update."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import ATTRIBUTES, DEFAULT, SHORT, Config
from ..sources.io import checkpointed, fits_broadcast, sent, unsized
from . import classes as C
from . import estimate as E
from . import overlap as O


def windows(log: DataFrame, size: int, shift: int) -> DataFrame:
    """(window_id, row): window w holds seq in (w * shift, w * shift + size]."""
    last = F.floor((F.col("seq") - 1) / shift)
    first = F.greatest(F.ceil((F.col("seq") - size) / shift), F.lit(0))
    return log.withColumn("window_id", F.explode(F.sequence(first.cast("long"), last.cast("long"))))


def shift_counts(log: DataFrame, shift: int, *keys: str) -> DataFrame:
    """Counts for each shift and key; any window is a sum of whole shifts, so overlapping windows cost one aggregation."""
    return log.withColumn("shift_id", F.floor((F.col("seq") - 1) / shift).cast("long")).groupBy("shift_id", *keys).agg(F.count(F.lit(1)).alias("n"))


def window_counts(counts: DataFrame, size: int, shift: int, *keys: str) -> DataFrame:
    per = size // shift
    expanded = counts.withColumn("window_id", F.explode(F.sequence(F.greatest(F.col("shift_id") - (per - 1), F.lit(0)), F.col("shift_id"))))
    return expanded.groupBy("window_id", *keys).agg(F.sum("n").alias("n"))


def requeried(posed: DataFrame, query_list: DataFrame) -> DataFrame:
    """The query list's distinct queries with their frequency among `posed` (which carries qid)."""
    freq = posed.groupBy("qid").agg(F.count(F.lit(1)).alias("freq"))
    return query_list.drop("freq").join(sent(freq, DEFAULT.broadcast_rows), "qid")


def learn(queries: DataFrame, exact: DataFrame, stats: DataFrame, cfg: Config = DEFAULT) -> dict[str, DataFrame]:
    """State from queries with paths, freq and n_answers, their answers by exact set and their statistics: classes (expected access
    frequency included), overlaps, tightness. Frequent classes that too few queries map to are pruned, the least accessed first;
    above `cfg.prune_in_task` signatures of queries by rounds instead of in one task."""
    found = checkpointed(C.frequent(queries, cfg.min_freq))
    cand = checkpointed(E.candidates(queries, found))
    if cfg.prune_access:
        # there are no more signatures than queries
        if fits_broadcast(queries, cfg.prune_in_task) or fits_broadcast(C.signatures(cand, queries), cfg.prune_in_task):
            left = C.prune_low_access(cand, queries, cfg.min_freq)
        else:
            left = C.prune_rounds(queries, found, E.map_queries, cfg.min_freq)
        known = found.join(left.select("class_key", F.col("p_map").alias("expected")), "class_key")
    else:
        access = C.access_probability(E.least_general(cand), queries)
        known = found.join(access, "class_key", "left").select(*found.columns, F.coalesce("p_map", F.lit(0.0)).alias("expected"))
    known = checkpointed(known)
    members = checkpointed(O.members(cand.join(sent(known.select("class_key"), cfg.class_rows), "class_key", "left_semi"), queries))
    centres = checkpointed(O.stats_of_weights(O.exact_weights(members, exact)))
    tight = checkpointed(O.tightness(members, stats, centres, cfg.eps))
    return {"classes": known, "overlaps": centres.filter(O.passes(F.col("p"), cfg.min_overlap)), "tightness": tight}


def relearn(posed: DataFrame, query_list: DataFrame, exact: DataFrame, stats: DataFrame, cfg: Config = DEFAULT) -> dict[str, DataFrame]:
    """Regular re-learning over one window of the log (or the whole of it)."""
    return learn(requeried(posed, query_list), exact, stats, cfg)


def compare(classes: DataFrame, accesses: DataFrame, batch_size: int, t_split: float, t_merge: float) -> DataFrame:
    """(class_key, real, expected, action): real access share of the batch against what the state expects."""
    real = F.coalesce(F.col("accesses"), F.lit(0)) / F.lit(batch_size)
    rows = classes.join(F.broadcast(accesses.select("class_key", "accesses")), "class_key", "left").withColumn("real", real)
    action = F.when(F.col("class_key") == C.ROOT, F.lit("keep")).when(F.col("real") > F.col("expected") * t_split, F.lit("split")).when(F.col("real") < F.col("expected") / t_merge, F.lit("merge")).otherwise(F.lit("keep"))
    return rows.select("class_key", *C.FIELDS, "k", "real", "expected", action.alias("action"))


def children(split: DataFrame, edges: DataFrame) -> DataFrame:
    """Direct children of classes: one attribute one step down; `edges` is (attr, parent, node), parent `root` for the first level."""
    out = None
    for a in ATTRIBUTES:
        f = SHORT[a]
        step = edges.filter(F.col("attr") == a).select(F.col("parent").alias("parent_"), F.col("node").alias("node_"))
        moved = F.broadcast(split.withColumn("parent_", F.coalesce(F.col(f), F.lit("root")))).join(step, "parent_").select(*[F.col("node_").alias(x) if x == f else F.col(x) for x in C.FIELDS])
        out = moved if out is None else out.unionByName(moved)
    k = sum((F.col(f).isNotNull().cast("int") for f in C.FIELDS), F.lit(0))
    return C.keyed(out).withColumn("k", k).dropDuplicates(["class_key"])


def edges_of(queries: DataFrame) -> DataFrame:
    """(attr, parent, node) in use, from the queries' paths."""
    out = None
    for a in ATTRIBUTES:
        p = F.col(f"p_{SHORT[a]}")
        rows = queries.select(F.lit(a).alias("attr"), F.posexplode(p).alias("i", "x"), p.alias("path"))
        rows = rows.select("attr", F.when(F.col("i") == 0, F.lit("root")).otherwise(F.get("path", F.col("i") - 1)["node"]).alias("parent"), F.col("x.node").alias("node"))
        out = rows if out is None else out.unionByName(rows)
    return out.distinct()


def apply_lists(old: DataFrame, added: DataFrame, compared: DataFrame) -> DataFrame:
    """New class set: old ones and children together, without the merged."""
    every = old.select("class_key", *C.FIELDS, "k", F.lit(False).alias("is_new")).unionByName(added.select("class_key", *C.FIELDS, "k").join(F.broadcast(old.select("class_key")), "class_key", "left_anti").withColumn("is_new", F.lit(True)))
    return every.join(F.broadcast(compared.filter("action = 'merge'").select("class_key")), "class_key", "left_anti")


def blend(old: DataFrame, batch: DataFrame, old_weights: DataFrame, batch_weights: DataFrame, mode: str = "mean") -> DataFrame:
    """(class_key, mask, p): old statistics weighted by expected accesses of a window, batch ones by accesses; `replace` takes the batch where it has any."""
    if mode == "replace":
        return batch.unionByName(old.join(batch.select("class_key").distinct(), "class_key", "left_anti"))
    a = old.join(F.broadcast(old_weights), "class_key").select("class_key", "mask", (F.col("p") * F.col("weight")).alias("s"))
    b = batch.join(F.broadcast(batch_weights), "class_key").select("class_key", "mask", (F.col("p") * F.col("weight")).alias("s"))
    known = old_weights.join(old.select("class_key").distinct(), "class_key", "left_semi").unionByName(batch_weights.join(batch.select("class_key").distinct(), "class_key", "left_semi")).groupBy("class_key").agg(F.sum("weight").alias("weight"))
    return a.unionByName(b).groupBy("class_key", "mask").agg(F.sum("s").alias("s")).join(F.broadcast(known), "class_key").select("class_key", "mask", (F.col("s") / F.col("weight")).alias("p"))


def drop_rare(classes: DataFrame, t_min: float, scope: str = "all") -> DataFrame:
    """Classes whose real access share reaches the minimum; the root always stays. Scope `new` looks at added classes only."""
    stays = (F.col("class_key") == C.ROOT) | (F.col("expected") >= t_min)
    return classes.filter(stays if scope == "all" else stays | ~F.col("is_new"))


def reset(classes: DataFrame) -> DataFrame:
    return classes.withColumn("accesses", F.lit(0))


def update(state: dict[str, DataFrame], batch: DataFrame, stats: DataFrame, cfg: Config = DEFAULT, mode: str = "mean", scope: str = "all", window: int | None = None) -> dict[str, DataFrame]:
    """One cycle over a shift of the log: only the batch is read. `batch` is the shift's distinct queries with paths, freq and n_answers."""
    size = batch.agg(F.sum("freq")).first()[0] or 0
    if not size:
        return state
    old = state["classes"]
    accesses = C.access_probability(E.least_general(checkpointed(E.candidates(batch, old))), batch)
    compared = checkpointed(compare(old, accesses, size, cfg.t_split, cfg.t_merge))
    added = children(compared.filter("action = 'split'"), edges_of(batch))
    now = checkpointed(apply_lists(old, added, compared))
    cand, kept = checkpointed(E.candidates(batch, now)), sent(now.select("class_key"), cfg.class_rows)
    again = C.access_probability(E.least_general(cand), batch)
    known = checkpointed(now.join(again, "class_key", "left").select(*now.columns, F.coalesce("accesses", F.lit(0)).alias("accesses"), F.coalesce("p_map", F.lit(0.0)).alias("expected")))
    members = checkpointed(O.members(cand, batch))
    fresh = O.class_stats(members, stats)
    prior = old.join(kept, "class_key", "left_semi").select("class_key", (F.col("expected") * F.lit(float(window or cfg.window))).alias("weight")).filter("weight > 0")
    overlaps = checkpointed(blend(state["overlaps"].join(kept, "class_key", "left_semi"), checkpointed(fresh), prior, O.class_weights(members).select("class_key", F.col("weight").cast("double").alias("weight")), mode))
    tight = checkpointed(O.tightness(members, stats, overlaps, cfg.eps))
    tight = tight.unionByName(state["tightness"].join(F.broadcast(tight.select("class_key")), "class_key", "left_anti").join(kept, "class_key", "left_semi"))
    left = drop_rare(known, cfg.t_min, scope)
    freq = (F.col("expected") * size).cast("long")
    left = unsized(checkpointed(left.select("class_key", *C.FIELDS, freq.alias("freq"), "k", F.col("expected").alias("p"), "expected")))
    own = sent(left.select("class_key"), cfg.class_rows)
    return {"classes": left, "overlaps": unsized(checkpointed(overlaps.join(own, "class_key", "left_semi").filter(O.passes(F.col("p"), cfg.min_overlap)))), "tightness": unsized(checkpointed(tight.join(own, "class_key", "left_semi")))}


def asof_state(queries: DataFrame, versions: DataFrame) -> DataFrame:
    """(seq, version): newest statistics version not after each query; `versions` is (seq, version), one row for each shift."""
    v = versions.agg(F.array_sort(F.collect_list(F.struct("seq", "version"))).alias("vs"))
    return queries.select("seq").crossJoin(F.broadcast(v)).select("seq", F.try_element_at(F.filter("vs", lambda x: x["seq"] <= F.col("seq")), F.lit(-1))["version"].alias("version"))

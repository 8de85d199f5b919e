"""Query classes: features from value hierarchies, frequent classes level by level, access pruning."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import ATTRIBUTES, DEFAULT, SHORT
from ..sources.io import checkpointed, sent
from ..sources.profiles import hand_path
from .querylog import year_value

ROOT = "*|*|*|*"
#: Stands for the part of a class that does not exist.
ANY = ""
EMPTY = "array<struct<node:string,depth:int>>"
FIELDS = [SHORT[a] for a in ATTRIBUTES]


def class_key(*nodes: Column) -> Column:
    """Text of a class: its node for each attribute in order, star for the root."""
    return F.concat_ws("|", *[F.coalesce(n, F.lit("*")) for n in nodes])


def values_of(queries: DataFrame) -> DataFrame:
    """Queries with `year` as one value beside title, author and venue."""
    return queries.withColumn("year", year_value(F.col("year_lo"), F.col("year_hi")))


def with_paths(queries: DataFrame, paths: DataFrame | None = None, limit: int = 1_000_000) -> DataFrame:
    """Add p_t, p_a, p_v, p_y: arrays of (node, depth) under the root for each attribute. `paths` (attr, value, path) is a learned hierarchy; without it the hand-made ones apply."""
    q = values_of(queries)
    if paths is None:
        return q.withColumns({f"p_{SHORT[a]}": hand_path(a, F.col(a)) for a in ATTRIBUTES})
    for a in ATTRIBUTES:
        own = paths.filter(F.col("attr") == a).select(F.col("value").alias(a), F.col("path").alias(f"p_{SHORT[a]}"))
        q = q.join(own, a, "left").withColumn(f"p_{SHORT[a]}", F.coalesce(F.col(f"p_{SHORT[a]}"), F.array().cast(EMPTY)))
    return q


def exploded(queries: DataFrame, fields: list[str], root: bool, *keep: str) -> DataFrame:
    """One row for each choice of a node for the given fields (t, a, v, y), others null; `root` adds the free choice."""
    x = queries.select(*keep, *[f"p_{f}" for f in fields])
    none = F.array(F.lit(None).cast("struct<node:string,depth:int>"))
    for f in fields:
        options = F.concat(none, F.col(f"p_{f}")) if root else F.col(f"p_{f}")
        x = x.withColumn(f"n_{f}", F.explode(options)).drop(f"p_{f}")
    empty = F.lit(None).cast("string")
    node = lambda f: F.col(f"n_{f}.node") if f in fields else empty
    depth = lambda f: F.coalesce(F.col(f"n_{f}.depth"), F.lit(0)) if f in fields else F.lit(0)
    return x.select(*keep, *[node(f).alias(f) for f in FIELDS], *[depth(f).alias(f"d_{f}") for f in FIELDS])


def keyed(rows: DataFrame) -> DataFrame:
    return rows.withColumn("class_key", class_key(*[F.col(f) for f in FIELDS]))


def class_probability(queries: DataFrame) -> DataFrame:
    """P(C) of every class that some query belongs to (all combinations of ancestors, root included)."""
    rows = keyed(exploded(queries, FIELDS, True, "freq"))
    total = queries.agg(F.sum("freq").alias("total"))
    return rows.groupBy("class_key").agg(F.sum("freq").alias("freq")).crossJoin(F.broadcast(total)).select("class_key", "freq", (F.col("freq") / F.col("total")).alias("p"))


def passes(freq: Column, total: int, min_freq: float, strict: bool, unit: str) -> Column:
    share = freq / F.lit(total) if unit == "prob" else freq
    return share > min_freq if strict else share >= min_freq


def combinations_of(k: int) -> Column:
    """Array of (t, a, v, y), all choices of nodes for k of the fields, from the paths p_t, p_a, p_v, p_y of a row."""
    row = "named_struct(" + ", ".join(f"'{f}', {{{f}}}" for f in FIELDS) + ")"
    parts = []
    for fields in combinations(FIELDS, k):
        inner = row.format(**{f: f"x_{f}.node" if f in fields else "cast(null AS string)" for f in FIELDS})
        for i, f in enumerate(reversed(fields)):
            inner = f"transform(p_{f}, x_{f} -> {inner})" if i == 0 else f"flatten(transform(p_{f}, x_{f} -> {inner}))"
        parts.append(inner)
    return F.expr(f"concat({', '.join(parts)})")


def frequent(queries: DataFrame, min_freq: float, max_k: int = 4, strict: bool = False, unit: str = "prob") -> DataFrame:
    """(class_key, t, a, v, y, k, freq, p) of classes that reach the threshold, level by level.

    Level 1 counts single features, and infrequent ones leave the queries' paths. At each further level one scan offers the combinations of what is
    left, of which only those whose every (k-1)-part is frequent, tested by semi-joins, are counted or shuffled; the root class is added for fallback."""
    total = queries.agg(F.sum("freq")).first()[0] or 0
    rows = queries.select("freq", *[f"p_{f}" for f in FIELDS])
    levels: list[DataFrame] = []
    for k in range(1, max_k + 1):
        x = rows.select("freq", F.inline(combinations_of(k)))
        if k > 1:
            known = sent(levels[-1].select(F.col("class_key").alias("part_key")).unionAll(queries.sparkSession.range(1).select(F.lit(ANY).alias("part_key"))), DEFAULT.class_rows)
        for left in FIELDS if k > 1 else ():
            # a class that does not bind the field has no part without it
            part = class_key(*[F.col(f) if f != left else F.lit(None).cast("string") for f in FIELDS])
            x = x.withColumn("part_key", F.when(F.col(left).isNull(), F.lit(ANY)).otherwise(part))
            x = x.join(known, "part_key", "left_semi").drop("part_key")
        counted = keyed(x).groupBy("class_key", *FIELDS).agg(F.sum("freq").alias("freq")).filter(passes(F.col("freq"), total, min_freq, strict, unit))
        levels.append(checkpointed(counted.withColumn("k", F.lit(k))))
        if k == 1:
            rows = checkpointed(only_frequent(queries, levels[0]))
    out = levels[0]
    for x in levels[1:]:
        out = out.unionByName(x)
    root = queries.agg(F.sum("freq").alias("freq")).select(F.lit(ROOT).alias("class_key"), *[F.lit(None).cast("string").alias(f) for f in FIELDS], "freq", F.lit(0).alias("k"))
    return out.unionByName(root).withColumn("p", F.col("freq") / F.lit(total))


def only_frequent(queries: DataFrame, single: DataFrame) -> DataFrame:
    """freq and paths without the features that are not frequent alone; queries whose paths then agree become one row."""
    x = queries.select("freq", *[f"p_{f}" for f in FIELDS])
    for f in FIELDS:
        known = single.filter(F.col(f).isNotNull()).select(F.col(f).alias("node_"))
        # paths, not queries, are cut: one row for each distinct path
        cut = x.select(F.col(f"p_{f}").alias("path_")).distinct().select("path_", F.explode("path_").alias("x")).select("path_", "x", F.col("x.node").alias("node_")).join(known, "node_")
        cut = cut.groupBy("path_").agg(F.array_sort(F.collect_list(F.struct("x.depth", "x.node"))).alias("kept_"))
        kept = F.transform(F.coalesce("kept_", F.array().cast("array<struct<depth:int,node:string>>")), lambda y: F.struct(y["node"].alias("node"), y["depth"].alias("depth")))
        x = x.join(cut, F.col(f"p_{f}") == F.col("path_"), "left").withColumn(f"p_{f}", kept).drop("path_", "kept_")
    return x.groupBy(*[f"p_{f}" for f in FIELDS]).agg(F.sum("freq").alias("freq"))


def frequent_naive(queries: DataFrame, min_freq: float) -> DataFrame:
    """The same classes by counting every combination first (an iceberg cube over ancestor columns)."""
    total = queries.agg(F.sum("freq").alias("total"))
    rows = keyed(exploded(queries, FIELDS, True, "freq"))
    k = sum((F.col(f).isNotNull().cast("int") for f in FIELDS), F.lit(0))
    return rows.groupBy("class_key", *FIELDS).agg(F.sum("freq").alias("freq")).crossJoin(F.broadcast(total)).filter((F.col("freq") / F.col("total") >= min_freq) | (F.col("class_key") == ROOT)).select(
        "class_key", *FIELDS, "freq", k.alias("k"), (F.col("freq") / F.col("total")).alias("p")
    )


def subsumes(general: dict[str, Column], special_path: dict[str, Column]) -> Column:
    """Whether each node of `general` is the root (null) or on the path of the special class's node."""
    out = F.lit(True)
    for f, node in general.items():
        out = out & (node.isNull() | F.array_contains(F.transform(special_path[f], lambda x: x["node"]), node))
    return out


def space_size(queries: DataFrame) -> DataFrame:
    """Size of the class space: product over attributes of the nodes in use, root included."""
    out = None
    for f in FIELDS:
        n = queries.select(F.explode(f"p_{f}").alias("x")).select("x.node").distinct().agg((F.count(F.lit(1)) + 1).cast("decimal(38,0)").alias(f"n_{f}"))
        out = n if out is None else out.crossJoin(n)
    size = F.lit(1).cast("decimal(38,0)")
    for f in FIELDS:
        size = (size * F.col(f"n_{f}")).cast("decimal(38,0)")
    return out.select(*[F.col(f"n_{f}").cast("long").alias(f"n_{f}") for f in FIELDS], size.cast("long").alias("space"))


def access_probability(mapped: DataFrame, queries: DataFrame, denominator: str = "queries") -> DataFrame:
    """(class_key, accesses, p_map): frequency of the queries mapped to each class."""
    rows = mapped.select("qid", "class_key").join(queries.select("qid", "freq"), "qid")
    counted = rows.groupBy("class_key").agg(F.sum("freq").alias("accesses"))
    total = (queries if denominator == "queries" else rows).agg(F.sum("freq").alias("total"))
    return counted.crossJoin(F.broadcast(total)).select("class_key", "accesses", (F.col("accesses") / F.col("total")).alias("p_map"))


def signatures(candidates: DataFrame, queries: DataFrame) -> DataFrame:
    """Queries with equal sets of learned candidate classes as one row with summed frequency."""
    own = candidates.groupBy("qid").agg(F.array_sort(F.collect_list(F.struct("class_key", *[f"d_{f}" for f in FIELDS]))).alias("classes"))
    return own.join(queries.select("qid", "freq"), "qid").groupBy("classes").agg(F.sum("freq").alias("freq"))


#: A guard bit above each 15 bits of a packed depth.
GUARD = sum(1 << 16 * i + 15 for i in range(len(FIELDS)))


def _pack(depths) -> int:
    return sum(int(d) << 16 * i for i, d in enumerate(depths))


def _least_general(classes: list[tuple]) -> list[tuple]:
    """Classes (key, packed depths) no other one of which is more special; depth decides, as ancestors of one value form a chain."""
    deep = {d for _, d in classes}
    # one subtraction compares all fields: a guard bit is lost where the other one is less deep
    least = {c for c in deep if not any(((o | GUARD) - c) & GUARD == GUARD and o != c for o in deep)}
    return [c for c in classes if c[1] in least]


def prune_low_access(candidates: DataFrame, queries: DataFrame, min_freq: float, denominator: str = "queries") -> DataFrame:
    """(class_key, p_map) left when the least accessed class under the threshold is removed, its queries mapped anew, again and again.

    The loop is sequential by definition; it runs in one task over query signatures, whose number is bounded by the distinct sets of
    learned classes and not by the log. The root class is never removed."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        import heapq

        sigs = [([(c["class_key"], _pack(c[f"d_{f}"] for f in FIELDS)) for c in classes], int(freq)) for classes, freq in zip(pdf["classes"], pdf["freq"], strict=True)]
        total, gone, access, users = sum(f for _, f in sigs), set(), {}, {}
        mapped = []
        for i, (classes, freq) in enumerate(sigs):
            own = {c[0] for c in _least_general(classes)}
            mapped.append(own)
            for c in own:
                access[c] = access.get(c, 0) + freq
            for c in classes:
                users.setdefault(c[0], []).append(i)
                access.setdefault(c[0], 0)
        scale = total if denominator == "queries" else sum(access.values())
        heap = [(n, c) for c, n in access.items() if c != ROOT]
        heapq.heapify(heap)
        while heap:
            n, c = heapq.heappop(heap)
            if c in gone or access[c] != n:
                continue
            if n / scale >= min_freq:
                heapq.heappush(heap, (n, c))
                break
            gone.add(c)
            for i in users[c]:
                if c not in mapped[i]:
                    continue
                classes, freq = sigs[i]
                now = {x[0] for x in _least_general([x for x in classes if x[0] not in gone])}
                for x in now - mapped[i]:
                    access[x] += freq
                    if x != ROOT:
                        heapq.heappush(heap, (access[x], x))
                for x in mapped[i] - now - {c}:
                    access[x] -= freq
                    heapq.heappush(heap, (access[x], x))
                if denominator == "mappings":  # the total follows the mappings as they are now
                    scale += freq * (len(now) - len(mapped[i]))
                mapped[i] = now
        left = [(c, n, n / max(scale, 1)) for c, n in sorted(access.items()) if c not in gone]
        return pd.DataFrame(left, columns=["class_key", "accesses", "p_map"])

    return signatures(candidates, queries).withColumn("one", F.lit(0)).groupBy("one").applyInPandas(run, "class_key string, accesses long, p_map double")


def prune_rounds(queries: DataFrame, classes: DataFrame, map_queries, min_freq: float) -> DataFrame:
    """Variant for scale: each round removes the classes under the threshold that have no more special class under it, which are incomparable with
    each other, and maps all queries anew; rounds are bounded by the depth of the hierarchies. No class but the root is left under the threshold,
    but the set may differ from that of the sequential loop. Nothing is gathered in one task."""
    from . import estimate as E

    left = classes
    while True:
        mapped = checkpointed(map_queries(queries, left))
        access = access_probability(mapped, queries)
        known = left.join(access, "class_key", "left").select(*left.columns, F.coalesce("accesses", F.lit(0)).alias("accesses"), F.coalesce("p_map", F.lit(0.0)).alias("p_map"))
        low = checkpointed(known.filter((F.col("class_key") != ROOT) & (F.col("p_map") < min_freq)).select("class_key"))
        if low.isEmpty():
            return known.select("class_key", "k", "accesses", "p_map")
        found = checkpointed(E.candidates(queries, low))
        waits = found.select("qid", "class_key").join(E.least_general(found), ["qid", "class_key"], "left_anti").select("class_key").distinct()
        left = checkpointed(left.join(low.join(waits, "class_key", "left_anti"), "class_key", "left_anti"))

"""Value hierarchies: vectors of values, distances, agglomeration, flattening, interval codes."""

from __future__ import annotations

from itertools import count

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import ATTRIBUTES, DEFAULT
from .classes import values_of


def bound_values(queries: DataFrame) -> DataFrame:
    """(qid, freq, attr, value) of every bound attribute."""
    q = values_of(queries)
    pairs = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("value")) for a in ATTRIBUTES])
    return q.select("qid", "freq", F.inline(pairs)).filter("value is not null")


def value_vectors(queries: DataFrame, stats: DataFrame) -> DataFrame:
    """(attr, value, weight, mask, p): statistics of the one-feature class of each asked value; weight is its frequency of answered queries."""
    bound = bound_values(queries.filter("n_answers > 0"))
    weight = bound.groupBy("attr", "value").agg(F.sum("freq").alias("weight"))
    sums = bound.join(stats, "qid").groupBy("attr", "value", "mask").agg(F.sum(F.col("freq") * F.col("p")).alias("s"))
    return sums.join(weight, ["attr", "value"]).select("attr", "value", "weight", "mask", (F.col("s") / F.col("weight")).alias("p"))


def pairwise_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """(a_id, b_id, d) for vectors (id, mask, p) of two sides: from norms and one join on mask, absent sets count zero."""
    norm = lambda x, s: x.groupBy("id").agg(F.sum(F.col("p") * F.col("p")).alias(f"{s}{s}")).withColumnRenamed("id", f"{s}_id")
    dots = a.select(F.col("id").alias("a_id"), "mask", F.col("p").alias("ap")).join(b.select(F.col("id").alias("b_id"), "mask", F.col("p").alias("bp")), "mask").groupBy("a_id", "b_id").agg(F.sum(F.col("ap") * F.col("bp")).alias("dot"))
    rows = norm(a, "a").crossJoin(norm(b, "b")).join(dots, ["a_id", "b_id"], "left")
    return rows.select("a_id", "b_id", F.sqrt(F.greatest(F.col("aa") + F.col("bb") - 2 * F.coalesce("dot", F.lit(0.0)), F.lit(0.0))).alias("d"))


def distance(a: Column, b: Column) -> Column:
    """Distance of two sparse vectors held as maps mask -> p."""
    squares = F.map_values(F.map_zip_with(a, b, lambda k, x, y: F.pow(F.coalesce(x, F.lit(0.0)) - F.coalesce(y, F.lit(0.0)), 2)))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x))


def merge_vectors(a: Column, wa: Column, b: Column, wb: Column) -> Column:
    """Weighted mean of two sparse vectors held as maps."""
    return F.map_zip_with(a, b, lambda k, x, y: (F.coalesce(x, F.lit(0.0)) * wa + F.coalesce(y, F.lit(0.0)) * wb) / (wa + wb))


def agglomerate(vectors: np.ndarray, weights: np.ndarray, stop: int = 2) -> tuple[list[tuple[int, int]], np.ndarray, np.ndarray]:
    """Join the two closest clusters until `stop` are left; ties to the smallest ids. Returns merges, vectors and weights of all nodes.

    A cached nearest neighbour for each cluster makes a merge cost one row of distances plus the rows that lost theirs."""
    n = len(weights)
    total = 2 * n
    v = np.zeros((total, vectors.shape[1]))
    v[:n] = vectors
    w = np.zeros(total)
    w[:n] = weights
    d = np.full((total, total), np.inf)
    square = (vectors**2).sum(axis=1)
    d[:n, :n] = np.sqrt(np.maximum(square[:, None] + square[None, :] - 2 * vectors @ vectors.T, 0)).round(12)
    np.fill_diagonal(d, np.inf)
    near = np.full(total, -1)
    best = np.full(total, np.inf)

    def refresh(i: int) -> None:
        near[i] = int(d[i, :i].argmin()) if i else -1
        best[i] = d[i, near[i]] if i and np.isfinite(d[i, near[i]]) else np.inf

    for i in range(1, n):
        refresh(i)
    alive, merges = set(range(n)), []
    for node in range(n, 2 * n - stop):
        low = best[:node].min()
        ties = [(int(near[i]), int(i)) for i in np.nonzero(best[:node] == low)[0]]
        a, b = min(ties)
        merges.append((a, b))
        w[node] = w[a] + w[b]
        v[node] = (v[a] * w[a] + v[b] * w[b]) / w[node]
        d[[a, b], :] = np.inf
        d[:, [a, b]] = np.inf
        best[[a, b]] = np.inf
        alive -= {a, b}
        ids = np.array(sorted(alive), int)
        if len(ids):
            dist = np.sqrt(((v[ids] - v[node]) ** 2).sum(axis=1)).round(12)
            d[node, ids] = d[ids, node] = dist
        alive.add(node)
        refresh(node)
        for i in ids:
            if near[i] in (a, b):
                refresh(int(i))
    return merges, v[: n + len(merges)], w[: n + len(merges)]


def tree_of(merges: list[tuple[int, int]], v: np.ndarray, w: np.ndarray, n: int) -> tuple[dict[int, list[int]], int, np.ndarray, np.ndarray]:
    """Children of each inner node, under a virtual root over what the loop left."""
    children = {n + i: list(m) for i, m in enumerate(merges)}
    inner = {c for m in merges for c in m}
    tops = [i for i in range(len(w)) if i not in inner]
    root = len(w)
    children[root] = tops
    return children, root, np.vstack([v, (v[tops] * w[tops, None]).sum(axis=0) / w[tops].sum()]), np.append(w, w[tops].sum())


def leaves_below(children: dict[int, list[int]], node: int) -> list[int]:
    out, stack = [], [node]
    while stack:
        x = stack.pop()
        if x in children:
            stack.extend(children[x])
        else:
            out.append(x)
    return out


def spreads(children: dict[int, list[int]], v: np.ndarray, w: np.ndarray) -> dict[int, float]:
    """Mean distance of a node's leaves to it, weighted."""
    out = {}
    for node in children:
        own = np.array(leaves_below(children, node))
        out[node] = float((np.sqrt(((v[own] - v[node]) ** 2).sum(axis=1)) * w[own]).sum() / w[own].sum())
    return out


def flatten(children: dict[int, list[int]], root: int, v: np.ndarray, spread: dict[int, float]) -> dict[int, list[int]]:
    """Dissolve inner children that lie no further from their parent than their own spread; what is promoted is looked at again."""
    out, queue = {}, [root]
    while queue:
        node = queue.pop()
        todo, kept = list(children[node]), []
        while todo:
            child = todo.pop(0)
            if child in children and np.sqrt(((v[child] - v[node]) ** 2).sum()) <= spread[child] + 1e-12:
                todo = list(children[child]) + todo
            else:
                kept.append(child)
        out[node] = kept
        queue += [c for c in kept if c in children]
    return out


TREE = "attr string, node_id long, parent_id long, depth int, lo long, hi long, is_leaf boolean, value string, weight double, spread double"


def learn_trees(vectors: DataFrame, stop: int = 2, flat: bool = True, eps: float = DEFAULT.eps) -> DataFrame:
    """Value hierarchies of all attributes, one task for each attribute, with leaf intervals [lo, hi) for subsumption tests.

    A task holds the pairwise distances of one attribute's values; larger domains go through `preprocess.radius_groups` first."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        attr = pdf["attr"].iloc[0]
        names = sorted(pdf["value"].unique())
        masks = sorted(pdf["mask"].unique())
        at, col = {x: i for i, x in enumerate(names)}, {m: i for i, m in enumerate(masks)}
        m = np.zeros((len(names), len(masks)))
        w = np.zeros(len(names))
        for value, mask, p, weight in zip(pdf["value"], pdf["mask"], pdf["p"], pdf["weight"], strict=True):
            m[at[value], col[mask]] = p
            w[at[value]] = weight
        merges, v, ws = agglomerate(m, w, stop)
        children, root, v, ws = tree_of(merges, v, ws, len(names))
        spread = spreads(children, v, ws)
        kept = flatten(children, root, v, spread) if flat else children
        rows, counter = [], [0]

        def walk(start: int) -> None:
            stack = [(start, -1, 0, False)]
            opened = {}
            while stack:
                node, parent, depth, done = stack.pop()
                leaf = node not in kept
                if done or leaf:
                    lo = counter[0] if leaf else opened[node]
                    if leaf:
                        counter[0] += 1
                    rows.append((attr, node, parent, depth, lo, counter[0], leaf, names[node] if leaf else None, float(ws[node]), 0.0 if leaf else spread[node]))
                    continue
                opened[node] = counter[0]
                stack.append((node, parent, depth, True))
                stack += [(c, node, depth + 1, False) for c in reversed(kept[node])]

        walk(root)
        return pd.DataFrame(rows, columns=[c.split()[0] for c in TREE.split(", ")])

    return vectors.groupBy("attr").applyInPandas(run, TREE)


def paths(tree: DataFrame) -> DataFrame:
    """(attr, value, path) for `classes.with_paths`: nodes under the root down to the leaf, by interval containment within an attribute."""
    leaf = tree.filter("is_leaf").select("attr", "value", F.col("lo").alias("at"), F.col("depth").alias("leaf_depth"))
    up = tree.filter("depth > 0").select(F.col("attr").alias("u_attr"), "node_id", "depth", "lo", "hi", "is_leaf", F.col("value").alias("u_value"))
    node = F.when(F.col("is_leaf"), F.col("u_value")).otherwise(F.concat(F.lit("#"), F.col("node_id")))
    rows = leaf.join(up, (F.col("attr") == F.col("u_attr")) & (F.col("lo") <= F.col("at")) & (F.col("at") < F.col("hi")))
    grouped = rows.groupBy("attr", "value").agg(F.array_sort(F.collect_list(F.struct("depth", node.alias("node")))).alias("ns"))
    return grouped.select("attr", "value", F.transform("ns", lambda x: F.struct(x["node"].alias("node"), x["depth"].alias("depth"))).alias("path"))


#: Values of an attribute compared with as many others in one task.
BLOCK = 1000
#: Values of an attribute up to which one task does all rounds left.
IN_TASK = 2000


def _matrix(pdf: pd.DataFrame, cols: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted names of rows (node, p), their vectors, and 1 where a vector has the column."""
    names, rows = np.unique(pdf["node"].to_numpy(object), return_inverse=True)
    m, has = np.zeros((len(names), width)), np.zeros((len(names), width), np.float32)
    m[rows, cols], has[rows, cols] = pdf["p"], 1
    return names, m, has


#: Pairs of values whose distances are taken from their differences at a time.
PAIRS = 100_000


def _nearest(x: np.ndarray, in_x: np.ndarray, y: np.ndarray, in_y: np.ndarray, same: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of x that have one in y (not themselves, if both are the same) sharing a set with them, the nearest, ties to the first, and its distance.

    A matrix product finds what may be nearest; its distances are then taken from the differences, as a product's cancel and are not the same
    from both sides, so that two values could each miss the other and nothing would join."""
    norm_x, norm_y = (x**2).sum(axis=1), (y**2).sum(axis=1)
    square = norm_x[:, None] + norm_y[None, :] - 2 * x @ y.T
    square[in_x @ in_y.T == 0] = np.inf
    if same:
        np.fill_diagonal(square, np.inf)
    reach = square.min(axis=1, keepdims=True) + 1e-10 * (1 + norm_x.max() + norm_y.max())
    i, j = np.nonzero((square <= reach) & np.isfinite(square))
    d = np.concatenate([np.sqrt(((x[i[k : k + PAIRS]] - y[j[k : k + PAIRS]]) ** 2).sum(axis=1)).round(12) for k in range(0, max(len(i), 1), PAIRS)])
    order = np.lexsort((j, d, i))
    rows, first = np.unique(i[order], return_index=True)
    return rows, j[order][first], d[order][first]


def _rounds_in_task(pdf: pd.DataFrame, rounds: int | None) -> pd.DataFrame:
    """The rounds from `start` on of one attribute, rows (attr, node, weight, mask, p, start), until no two values share a set, or up to `rounds` if given."""
    masks, at = np.unique(pdf["mask"], return_inverse=True)
    names, x, has = _matrix(pdf, at, len(masks))
    w = pdf.drop_duplicates("node").set_index("node")["weight"].loc[list(names)].to_numpy(float)
    out = []
    for r in count(int(pdf["start"].iloc[0])) if rounds is None else range(int(pdf["start"].iloc[0]), rounds):
        # names are sorted, so those of equal vectors are in order within each group
        group = np.unique(np.hstack([x.round(12), has]), axis=0, return_inverse=True)[1].ravel()
        near = np.full(len(names), -1)
        rows, found, _ = _nearest(x, has, x, has, True)
        near[rows] = found
        for own in np.split(np.argsort(group, kind="stable"), np.cumsum(np.bincount(group))[:-1]):
            even = own[: len(own) // 2 * 2] if has[own[0]].any() else own[:0]
            near[even[::2]], near[even[1::2]] = even[1::2], even[::2]
        pairs = [(i, int(j)) for i, j in enumerate(near) if i < j and near[j] == i]
        if not pairs:
            break
        a, b = np.array(pairs).T
        parents = np.array([f"#{r}/{n}" for n in names[a]], object)
        out += [(names[i], parent, r) for pair, parent in zip(pairs, parents, strict=True) for i in pair]
        stay = np.setdiff1d(np.arange(len(names)), np.concatenate([a, b]))
        x = np.vstack([x[stay], (x[a] * w[a, None] + x[b] * w[b, None]) / (w[a] + w[b])[:, None]])
        has = np.vstack([has[stay], np.maximum(has[a], has[b])])
        w = np.concatenate([w[stay], w[a] + w[b]])
        names = np.concatenate([names[stay], parents])
        order = np.argsort(names)
        names, x, has, w = names[order], x[order], has[order], w[order]
    return pd.DataFrame(out, columns=["node", "parent", "round"]).assign(attr=pdf["attr"].iloc[0])


def equal_pairs(vectors: DataFrame) -> DataFrame:
    """(attr, a, b): values of equal vectors, two by two in order, from rows (attr, node, mask, p). All of them are each other's nearest; ties to the smallest alone would join two a round."""
    own = vectors.groupBy("attr", "node").agg(F.array_sort(F.collect_list(F.struct("mask", F.round("p", 12).alias("p")))).alias("vector"))
    names = own.groupBy("attr", "vector").agg(F.array_sort(F.collect_list("node")).alias("ns")).filter(F.size("ns") > 1)
    pairs = F.transform(F.sequence(F.lit(0), F.expr("size(ns) div 2 - 1")), lambda i: F.struct(F.get("ns", 2 * i).alias("a"), F.get("ns", 2 * i + 1).alias("b")))
    return names.select("attr", F.inline(pairs))


def nearest(vectors: DataFrame) -> DataFrame:
    """(attr, a, b): the nearest other value, ties to the smallest, among those that share a set with it, from rows (attr, node, mask, p).

    Values are dealt to blocks by hash, and a task compares two blocks by one matrix product, so no row is formed for a pair of values."""

    def compare(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame(columns=["attr", "a", "d", "b"])
        masks, at = np.unique(np.concatenate([left["mask"], right["mask"]]), return_inverse=True)
        a, x, in_x = _matrix(left, at[: len(left)], len(masks))
        b, y, in_y = _matrix(right, at[len(left) :], len(masks))
        # two blocks share all values or none
        rows, best, d = _nearest(x, in_x, y, in_y, a[0] == b[0])
        return pd.DataFrame({"attr": left["attr"].iloc[0], "a": a[rows], "d": d, "b": b[best]})

    blocks = vectors.groupBy("attr").agg(F.ceil(F.count_distinct("node") / BLOCK).cast("int").alias("blocks"))
    dealt = vectors.join(F.broadcast(blocks), "attr").withColumn("own", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    sides = [dealt.withColumn("met", other).select(F.col("attr").alias("attr"), F.col(i).alias("i"), F.col(j).alias("j"), *[F.col(c).alias(c) for c in ("node", "mask", "p")]).groupBy("attr", "i", "j") for i, j in (("own", "met"), ("met", "own"))]
    found = sides[0].cogroup(sides[1]).applyInPandas(compare, "attr string, a string, d double, b string")
    return found.groupBy("attr", "a").agg(F.min(F.struct("d", "b")).alias("m")).select("attr", "a", F.col("m.b").alias("b"))


def agglomerate_rounds(vectors: DataFrame, rounds: int | None = None) -> DataFrame:
    """Variant for scale: every round joins all pairs of values that are each other's nearest (attr, node, parent, round), until no two values left
    share a set, or for `rounds` rounds if given. Values of equal vectors join two by two, as they are all each other's nearest.
    Attributes of up to `IN_TASK` values left do their other rounds in one task each.

    Centroid linkage is not reducible, so the tree may differ from the sequential one; each round at least one pair joins."""
    from ..sources.io import checkpointed

    now = checkpointed(vectors.select("attr", F.col("value").alias("node"), F.col("weight").cast("double").alias("weight"), "mask", "p"))
    links = "attr string, node string, parent string, round int"
    parts = []
    for r in count() if rounds is None else range(rounds):
        left = {x["attr"]: x["n"] for x in now.groupBy("attr").agg(F.count_distinct("node").alias("n")).collect()}
        small = [attr for attr, n in left.items() if n <= IN_TASK]
        if small:
            parts.append(now.filter(F.col("attr").isin(small)).withColumn("start", F.lit(r)).groupBy("attr").applyInPandas(lambda pdf: _rounds_in_task(pdf, rounds), links))
        if len(small) == len(left):
            break
        now = now.filter(~F.col("attr").isin(small))
        equal = checkpointed(equal_pairs(now))
        taken = equal.select("attr", F.explode(F.array("a", "b")).alias("a"))
        least = checkpointed(nearest(now).join(taken, ["attr", "a"], "left_anti"))
        mutual = least.join(least.select("attr", F.col("b").alias("a"), F.col("a").alias("b")), ["attr", "a", "b"]).filter("a < b").unionByName(equal)
        parent = F.concat(F.lit(f"#{r}/"), "a").alias("parent")
        moved = checkpointed(mutual.select("attr", F.explode(F.array("a", "b")).alias("node"), parent))
        if moved.isEmpty():
            break
        parts.append(moved.select("attr", "node", "parent", F.lit(r).alias("round")))
        tagged = now.join(moved, ["attr", "node"], "left").withColumn("n", F.coalesce("parent", "node"))
        weight = tagged.select("attr", "n", "node", "weight").distinct().groupBy("attr", "n").agg(F.sum("weight").alias("weight"))
        sums = tagged.groupBy("attr", "n", "mask").agg(F.sum(F.col("weight") * F.col("p")).alias("s"))
        now = checkpointed(sums.join(weight, ["attr", "n"]).select("attr", F.col("n").alias("node"), "weight", "mask", (F.col("s") / F.col("weight")).alias("p")))
    out = parts[0] if parts else now.sparkSession.createDataFrame([], links)
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def from_table(parents: DataFrame) -> DataFrame:
    """(attr, node, path) of a hand-made parent table by a recursive query; path runs from under the root to the node."""
    parents.createOrReplaceTempView("sourcewise_parents")
    return parents.sparkSession.sql("""
        WITH RECURSIVE up(attr, node, at, path) AS (
            SELECT attr, node, parent, array(node) FROM sourcewise_parents
            UNION ALL
            SELECT u.attr, u.node, p.parent, concat(array(p.node), u.path) FROM up u JOIN sourcewise_parents p ON u.attr = p.attr AND u.at = p.node)
        SELECT attr, node, path FROM up WHERE at = 'root'""")

"""Exact top-k by inner product with KD-trees per shard.

Space is cut into shards by a top tree: median splits of the widest side, fitted to a bounded sample (`SAMPLE` rows by a hash of the id)
and applied to every row. Each shard's tight bounding box, the least and greatest of every component, comes from one aggregate over all
rows and goes to every task: at most `SHARDS` boxes, beyond that shards grow. A query first visits the shard whose box it can
score highest in; the kth score found there (or against a small common block of the sample, if that is higher) is a true lower bound that
travels with it to the shards whose boxes can still reach it, and to no others. In a shard a KD-tree over its vectors (median splits, tight boxes at
every node) is opened best first by the greatest inner product that any point of a node's box can have, until that is
under the kth score. Each visit returns at most k rows for each query, and a window takes the best k of those.

Of equal vectors, however many, only the rows that can be among anyone's best k are kept: the k + 1 least ids with at most k rows each, dropped batch by batch before and
after the exchange, so a vector that fills a third of the table fills no task.

Defined results: a row whose id or vector is null, or whose vector holds null or non-finite components, takes no part, as row or query; vectors of other widths do not
meet; ties go to the smaller vec_id; fewer than k candidates give fewer rows; an empty table gives no rows; repeated ids count as rows
of their own, of which a query leaves out all with its own id; queries equal in id and vector are one; other columns do not matter. Scores are exact:
where a product may pass 2^53 it is summed in whole numbers (results must fit 64 bits).
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stash

SHARD = 20_000
#: Shards at least, for tables of a thousand rows a shard or more, and at most.
LEAST_SHARDS, SHARDS = 48, 16_384
LEAF = 128
SAMPLE = 8192
SEED_ROWS = 512


class KDTree:
    """Boxes and leaves over one shard's integer vectors, as flat arrays."""

    def __init__(self, points: np.ndarray, ids: np.ndarray, leaf: int = LEAF):
        self.low, self.high, self.left, self.right, self.span = [], [], [], [], []
        order = np.arange(len(points))
        stack = [(0, len(points), -1, False)]
        while stack:
            a, b, parent, is_right = stack.pop()
            node, own = len(self.left), order[a:b]
            block = points[own]
            self.low.append(block.min(axis=0))
            self.high.append(block.max(axis=0))
            self.left.append(-1)
            self.right.append(-1)
            self.span.append((a, b))
            if parent >= 0:
                (self.right if is_right else self.left)[parent] = node
            if b - a > leaf:
                side = int((self.high[node] - self.low[node]).argmax())
                mid = (b - a) // 2
                order[a:b] = own[np.argpartition(block[:, side], mid)]
                stack += [(a, a + mid, node, False), (a + mid, b, node, True)]
        self.points, self.ids = points[order], ids[order]
        self.low, self.high = np.array(self.low), np.array(self.high)
        self.most = float(np.abs(points).max(initial=0)) * points.shape[1]

    def search(self, q: np.ndarray, own: int, k: int, kth: float) -> list[tuple[int, int]]:
        """At most k (score, id) not under kth, best first, ties to smaller ids."""
        exact = self.most * float(np.abs(q).max(initial=0)) < 2**53
        reach = box_bounds(self.low, self.high, q)
        whole = None if exact else np.array([int(x) for x in q], object)
        heap, best = [(-reach[0], 0)], []
        while heap:
            bound, node = heapq.heappop(heap)
            floor = best[0][0] if len(best) == k else kth
            if -bound < floor:
                break
            if self.left[node] >= 0:
                for child in (self.left[node], self.right[node]):
                    if reach[child] >= floor:
                        heapq.heappush(heap, (-reach[child], child))
                continue
            a, b = self.span[node]
            ids = self.ids[a:b]
            scores = self.points[a:b] @ q if exact else np.array([int(x) for x in self.points[a:b].ravel()], object).reshape(b - a, -1) @ whole
            for i in np.nonzero((scores >= floor) & (ids != own))[0]:
                entry = (int(scores[i]), -int(ids[i]))
                if len(best) < k:
                    heapq.heappush(best, entry)
                elif entry > best[0]:
                    heapq.heapreplace(best, entry)
        return [(s, -i) for s, i in sorted(best, reverse=True)]


def box_bounds(low: np.ndarray, high: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Greatest inner product of q with any point of each box, up by more than rounding may take away."""
    found = high @ np.maximum(q, 0) + low @ np.minimum(q, 0)
    return found + 1e-9 * (np.abs(high) @ np.abs(q) + np.abs(low) @ np.abs(q)) * (np.abs(found).max(initial=0) >= 2**52)


class TopTree:
    """Median splits of the widest side of a sample, down to a number of cells."""

    def __init__(self, points: np.ndarray, cells: int):
        self.nodes, todo = [], [(points, cells, -1, 0)]
        self.cells = 0
        while todo:
            block, n, parent, turn = todo.pop()
            at = len(self.nodes)
            if parent >= 0:
                self.nodes[parent][2 + turn] = at
            side = int((block.max(axis=0) - block.min(axis=0)).argmax()) if len(block) and block.shape[1] else 0
            cut = float(np.median(block[:, side])) if len(block) and block.shape[1] else 0.0
            below = block[:, side] < cut if len(block) and block.shape[1] else None
            if n < 2 or below is None or not below.any():
                self.nodes.append([-1, 0.0, self.cells, 0])
                self.cells += 1
                continue
            self.nodes.append([side, cut, 0, 0])
            todo += [(block[below], n // 2, at, 0), (block[~below], n - n // 2, at, 1)]

    def cell(self, points: np.ndarray) -> np.ndarray:
        out, todo = np.zeros(len(points), np.int64), [(0, np.arange(len(points)))]
        while todo:
            at, rows = todo.pop()
            side, cut, a, b = self.nodes[at]
            if side < 0:
                out[rows] = a
            elif len(rows):
                below = points[rows, side] < cut
                todo += [(a, rows[below]), (b, rows[~below])]
        return out


def _finite(column: str):
    return F.col(column).isNotNull() & F.forall(column, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))


def integer_vectors(table: DataFrame, vec_id="vec_id", embedding="embedding", scale=256) -> DataFrame:
    v = F.transform(F.col(embedding), lambda x: F.floor(x.cast("double") * scale).cast("double"))
    return table.filter(F.col(vec_id).isNotNull() & _finite(embedding)).select(F.col(vec_id).cast("long").alias("vec_id"), v.alias("v"))


def needed(points: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Rows that can be among the best k of any query: of equal vectors the k + 1 least ids, at most k rows of each id."""
    if len(ids) <= k:
        return np.arange(len(ids))
    raw = np.ascontiguousarray(points + 0.0).view(np.dtype((np.void, points.itemsize * points.shape[1]))).ravel() if points.shape[1] else np.zeros(len(ids), "V1")
    _, group = np.unique(raw, return_inverse=True)
    order = np.lexsort((ids, group))
    g, i = group[order], ids[order]
    new_group = np.r_[True, g[1:] != g[:-1]]
    new_id = new_group | np.r_[True, i[1:] != i[:-1]]
    nth_id = np.cumsum(new_id)
    nth_id -= nth_id[new_group][np.cumsum(new_group) - 1]
    copy = np.arange(len(i)) - np.nonzero(new_id)[0][np.cumsum(new_id) - 1]
    return np.sort(order[(nth_id <= k) & (copy < k)])


def by_width(part: pd.DataFrame) -> Iterator[tuple[int, np.ndarray, pd.DataFrame]]:
    widths = part["v"].map(len).to_numpy(np.int64)
    for w in np.unique(widths).tolist():
        rows = part[widths == w]
        yield w, np.array(rows["v"].tolist(), float).reshape(len(rows), w), rows


ROWS = "width int, shard int, vec_id long, v array<double>"
HITS = "query_id long, query long, vec_id long, score long"


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, shard_rows: int = SHARD) -> DataFrame:
    """query_id, rank, vec_id, score of each query's k best rows; both inputs hold vec_id and integer v (array<double>)."""
    n = vectors.count()
    cells = min(SHARDS, max(1, -(-n // shard_rows), min(LEAST_SHARDS, n // 1000)))
    sample = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).toPandas()  # at most SAMPLE rows
    trees, common = {}, {}
    for w, points, rows in by_width(sample):
        trees[w] = TopTree(points, max(1, round(cells * len(rows) / len(sample))))
        common[w] = (rows["vec_id"].to_numpy()[:SEED_ROWS], points[:SEED_ROWS])

    def dealt(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for w, points, rows in by_width(b):
                keep = needed(points, rows["vec_id"].to_numpy(), k)
                shard = trees[w].cell(points[keep]) if w in trees else np.zeros(len(keep), np.int64)
                yield pd.DataFrame({"width": w, "shard": shard, "vec_id": rows["vec_id"].to_numpy()[keep], "v": rows["v"].array[keep]})

    rows = stash(vectors.select("vec_id", "v").mapInPandas(dealt, ROWS), "topk-rows")

    def boxed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for (w, shard), part in b.groupby(["width", "shard"]):
                points = np.array(part["v"].tolist(), float).reshape(len(part), w)
                yield pd.DataFrame({"width": [w], "shard": [shard], "low": [points.min(axis=0)], "high": [points.max(axis=0)]})

    partial = rows.mapInPandas(boxed, "width int, shard int, low array<double>, high array<double>")
    sides = partial.select("width", "shard", F.posexplode_outer(F.arrays_zip("low", "high")).alias("side", "x")).groupBy("width", "shard", "side").agg(F.min("x.low").alias("low"), F.max("x.high").alias("high"))
    boxes: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
    found = sides.groupBy("width", "shard").agg(F.array_sort(F.collect_list(F.struct("side", "low", "high"))).alias("b")).orderBy("width", "shard").select("width", "shard", F.col("b.low").alias("low"), F.col("b.high").alias("high")).toPandas()  # a row for each shard
    for w, part in found.groupby("width"):
        boxes[int(w)] = (part["shard"].to_numpy(), *(np.array([x[:w] for x in part[c]], float).reshape(len(part), w) for c in ("low", "high")))

    def routed(first: bool):
        """Queries with the shards to visit: the first one, or those beside it that can reach the kth score."""

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                out = []
                for w, points, part in by_width(b):
                    if w not in boxes:
                        continue
                    shards, low, high = boxes[w]
                    ids, block = common.get(w, (np.empty(0), np.empty((0, w))))
                    for q, i, key, kth, v in zip(points, part["vec_id"], part["query"], part["kth"], part["v"], strict=True):
                        reach = box_bounds(low, high, q)
                        best = int(reach.argmax())
                        if first:
                            s = np.sort((block @ q)[ids != i])
                            kth = float(s[-k]) if len(s) >= k and np.abs(s).max() < 2**52 else -np.inf
                            out.append((w, int(shards[best]), i, key, v, kth))
                        else:
                            out += [(w, int(x), i, key, v, kth) for n, x in enumerate(shards) if n != best and reach[n] >= kth]
                yield pd.DataFrame(out, columns=["width", "shard", "vec_id", "query", "v", "kth"])

        return run

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Rows sorted by shard, vectors before queries."""
        tree, now, held, size = None, None, [], 0
        for b in batches:
            out = []
            for (w, shard, is_query), part in b.groupby(["width", "shard", "is_query"], sort=True):
                if (w, shard) != now:
                    tree, now, held, size = None, (w, shard), [], 0
                points = np.array(part["v"].tolist(), float).reshape(len(part), w)
                if not is_query:
                    held.append((points, part["vec_id"].to_numpy()))
                    size += len(part)
                    if size > 2 * shard_rows:
                        p, ids = (np.concatenate(x) for x in zip(*held, strict=True))
                        keep = needed(p, ids, k)
                        held, size = [(p[keep], ids[keep])], 0
                    continue
                if held:
                    p, ids = (np.concatenate(x) for x in zip(*held, strict=True))
                    keep = needed(p, ids, k)
                    tree, held = KDTree(p[keep], ids[keep]), []
                for q, i, key, kth in zip(points, part["vec_id"], part["query"], part["kth"], strict=True):
                    if tree is not None:
                        out += [(i, key, v, s) for s, v in tree.search(q, i, k, kth)]
            yield pd.DataFrame(out, columns=[c.split()[0] for c in HITS.split(", ")])

    def visited(asked: DataFrame) -> DataFrame:
        missing = [F.lit(None).cast("long").alias("query"), F.lit(None).cast("double").alias("kth"), F.lit(False).alias("is_query")]
        both = rows.select("width", "shard", "vec_id", "v", *missing).unionByName(asked.withColumn("is_query", F.lit(True)))
        return both.repartition(max(cells, 1), "width", "shard").sortWithinPartitions("width", "shard", "is_query").mapInPandas(search, HITS)

    schema = "width int, shard int, vec_id long, query long, v array<double>, kth double"
    asked = queries.select("vec_id", "v").dropDuplicates(["vec_id", "v"]).withColumn("query", F.xxhash64("v"))
    starts = stash(asked.withColumn("kth", F.lit(None).cast("double")).mapInPandas(routed(True), schema), "topk-queries")
    near = stash(visited(starts), "topk-near")
    bound = near.groupBy("query_id", "query").agg(F.when(F.count(F.lit(1)) >= k, F.min("score")).cast("double").alias("found"))
    again = starts.join(bound, (F.col("vec_id") == F.col("query_id")) & starts["query"].eqNullSafe(bound["query"]), "left").select("vec_id", starts["query"], "v", F.greatest("kth", F.coalesce("found", F.lit(float("-inf")))).alias("kth"))
    hits = near.unionByName(visited(again.mapInPandas(routed(False), schema)))
    place = F.row_number().over(Window.partitionBy("query_id", "query").orderBy(F.col("score").desc(), "vec_id"))
    return hits.withColumn("rank", place).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def digest(table: DataFrame, k: int = 5) -> DataFrame:
    vectors = integer_vectors(table)
    return top_k(vectors, vectors.filter(F.col("vec_id") % 50 == 0), k)

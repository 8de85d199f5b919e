"""Worked examples with known figures, and brute force on small random inputs."""

from __future__ import annotations

import random

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from sourcewise.functions import masks as MK
from sourcewise.operators import classes as C
from sourcewise.operators import estimate as E
from sourcewise.operators import hierarchy as H
from sourcewise.operators import latency as L
from sourcewise.operators import maintain as M
from sourcewise.operators import metrics as A
from sourcewise.operators import overlap as O
from sourcewise.operators import preprocess as P
from sourcewise.operators import querylog as Q
from sourcewise.operators import select as S

# Sources A, C, D, S are bits 0..3. Two queries asked 106 and 1 times, inclusive counts by source set.
LIST = [(1, 106, 46), (2, 1, 27)]
COUNTS = [(1, 4, 35), (1, 2, 23), (1, 8, 3), (1, 6, 12), (1, 12, 3), (1, 10, 1), (1, 14, 1), (2, 2, 16), (2, 4, 16), (2, 1, 5), (2, 8, 1), (2, 6, 7), (2, 3, 3), (2, 5, 3), (2, 7, 2)]


@pytest.fixture(scope="module")
def stats(spark):
    listed = spark.createDataFrame(LIST, "qid long, freq long, n_answers long")
    return Q.query_stats(listed, spark.createDataFrame(COUNTS, "qid long, mask long, n long"))


def as_dict(df, *keys):
    return {tuple(r[k] for k in keys) if len(keys) > 1 else r[keys[0]]: r[-1] for r in df.collect()}


def test_exclusive_counts_and_back(spark):
    inclusive = spark.createDataFrame(COUNTS, "qid long, mask long, n long")
    exact = MK.exclusive_counts(inclusive, "qid")
    got = as_dict(exact, "qid", "mask")
    assert {k[1]: v for k, v in got.items() if k[0] == 1} == {4: 21, 2: 11, 6: 11, 12: 2, 14: 1}
    assert sum(v for k, v in got.items() if k[0] == 2) == 27
    assert as_dict(MK.superset_sum(exact, "qid"), "qid", "mask") == {(q, m): n for q, m, n in COUNTS}


def test_distance_class_and_tightness(spark, stats):
    v = lambda q: stats.filter(F.col("qid") == q).select(F.col("qid").alias("id"), "mask", "p")
    assert H.pairwise_distance(v(1), v(2)).first()["d"] == pytest.approx(0.327655, abs=1e-6)
    members = spark.createDataFrame([("c", 1, 106), ("c", 2, 1)], "class_key string, qid long, freq long")
    centres = O.class_stats(members, stats)
    p = {r["mask"]: r["p"] for r in centres.collect()}
    assert p[4] == pytest.approx(0.759297, abs=1e-6) and p[2] == pytest.approx(0.500865, abs=1e-6) and p[7] == pytest.approx(0.000692, abs=1e-6)
    assert O.tightness(members, stats, centres).first()["tightness"] == pytest.approx(164.822029, abs=1e-4)
    exact = MK.exclusive_counts(spark.createDataFrame(COUNTS, "qid long, mask long, n long"), "qid")
    for share in (0.0, 0.0006, 0.1, 0.6, 0.9):
        naive, levels = O.learn_naive(members, stats, share), O.learn_levelwise(members, exact, share)
        assert as_dict(naive, "mask") == pytest.approx(as_dict(levels, "mask"))
    assert as_dict(O.stats_of_weights(O.exact_weights(members, exact)), "mask") == pytest.approx(as_dict(centres, "mask"))


def test_greedy_plans(spark, stats):
    plan = lambda d: {q: [(r["source_id"], round(r["gain"], 6)) for r in sorted(d.filter(F.col("qid") == q).collect(), key=lambda r: r["rank"])] for q in (1, 2)}
    assert [s for s, _ in plan(S.by_coverage(stats, 2))[1]] == [2, 1] and [s for s, _ in plan(S.by_coverage(stats, 2))[2]] == [1, 2]
    full = plan(S.by_residual(stats, 4, 4))
    assert [g for _, g in full[1]] == [0.76087, 0.23913, 0, 0]
    assert full[2] == [(1, 0.592593), (2, 0.333333), (0, 0.037037), (3, 0.037037)]
    pruned = plan(S.by_residual(stats.filter("p > 0.3"), 4, 2))
    assert pruned[1][1][1] == 0.5 and pruned[2][1][1] == 0.592593
    assert MK.residual  # negative residuals from pruned sets are clamped
    assert min(g for _, g in plan(S.by_residual(stats.filter("p > 0.1"), 4, 4))[2]) == 0


def test_joint_utility(spark):
    stats = spark.createDataFrame([(1, 1, 0.7), (1, 2, 0.5)], "qid long, mask long, p double")
    latency = spark.createDataFrame([(1, 0, 4000.0), (1, 1, 1000.0)], "qid long, source_id int, ms double")
    first = lambda g: S.by_utility(stats, latency, 2, 1, g).first()
    assert first(1.0)["source_id"] == 0 and first(0.9)["utility"] == pytest.approx(0.459270) and first(0.8)["source_id"] == 1
    assert [r["source_id"] for r in S.by_utility(stats, latency, 2, 2, 1.0).collect()] == [r["source_id"] for r in S.by_residual(stats, 2, 2).collect()]


def test_blend_by_tightness(spark):
    mapped = spark.createDataFrame([(1, "a"), (1, "b")], "qid long, class_key string")
    overlaps = spark.createDataFrame([("a", 1, 0.8), ("a", 2, 0.4), ("a", 3, 0.3), ("b", 1, 0.3), ("b", 2, 0.9)], "class_key string, mask long, p double")
    tight = spark.createDataFrame([("a", 0.25, 4.0), ("b", 1.0, 1.0)], "class_key string, spread double, tightness double")
    assert as_dict(E.estimate_stats(mapped, overlaps, tight), "mask") == pytest.approx({1: 0.7, 2: 0.5, 3: 0.24})


def test_clustering_and_flattening():
    v, w = np.array([[0.9, 0.1]] * 3 + [[0.1, 0.9]]), np.array([0.4, 0.3, 0.2, 0.1])
    merges, vs, ws = H.agglomerate(v, w)
    assert merges == [(0, 1), (2, 4)]
    children, root, vs, ws = H.tree_of(merges, vs, ws, 4)
    spread = H.spreads(children, vs, ws)
    assert vs[root] == pytest.approx([0.82, 0.18]) and 1 / spread[root] == pytest.approx(4.910464, abs=1e-5)
    flat = H.flatten(children, root, vs, spread)
    assert sorted(flat[root]) == [3, 5] and sorted(flat[5]) == [0, 1, 2]


def test_clustering_against_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(5):
        v, w = rng.random((9, 4)).round(3), rng.integers(1, 9, 9).astype(float)
        merges, _, _ = H.agglomerate(v, w)
        nodes, got = {i: (v[i], w[i]) for i in range(9)}, []
        for new in range(9, 16):
            d = min((round(float(np.sqrt(((nodes[a][0] - nodes[b][0]) ** 2).sum())), 12), a, b) for a in nodes for b in nodes if a < b)
            a, b = d[1:]
            got.append((a, b))
            (x, p), (y, q) = nodes.pop(a), nodes.pop(b)
            nodes[new] = ((x * p + y * q) / (p + q), p + q)
        assert merges == got


def query_rows(spark, rows):
    df = spark.createDataFrame(rows, "qid long, title string, author string, venue string, year_lo int, year_hi int, pattern int, freq long, n_answers long")
    return C.with_paths(df)


def test_mapping_to_incomparable_parents(spark):
    q = query_rows(spark, [(1, None, None, "ECONOMY", 2001, 2001, 12, 50, 5)])
    learned = [C.ROOT, "*|*|compact|*", "*|*|compact|2001", "*|*|ECONOMY|late"]
    classes = spark.createDataFrame([(c,) for c in learned], "class_key string")
    want = {"*|*|compact|2001", "*|*|ECONOMY|late"}
    assert {r["class_key"] for r in E.map_queries(q, classes).collect()} == want == {r["class_key"] for r in E.map_queries_antijoin(q, classes).collect()}


def random_queries(seed, n=60):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        pick = lambda xs: rng.choice([None, *xs])
        y = rng.choice([None, 1996, 1999, 2001])
        rows.append((i, pick(["blue", "red ring"]), pick(["B#1/2", "B#1/3", "B#2/1"]), pick(["ECONOMY", "SMALL", "LARGE"]), y, y, 1, rng.randint(1, 9), rng.choice([0, 5, 9])))
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_frequent_classes_levelwise_equals_cube(spark, seed):
    q = query_rows(spark, random_queries(seed))
    for share in (0.0, 0.05, 0.2, 1.0):
        a, b = C.frequent(q, share), C.frequent_naive(q, share)
        rows = lambda d: sorted((r["class_key"], r["k"], r["freq"]) for r in d.collect())
        assert rows(a) == rows(b)


def test_access_pruning_against_brute_force(spark):
    q = query_rows(spark, random_queries(5)).cache()
    classes = C.frequent(q, 0.02)
    cand = E.candidates(q, classes).collect()
    freq = {r["qid"]: r["freq"] for r in q.collect()}
    of = {}
    for r in cand:
        of.setdefault(r["qid"], []).append((r["class_key"], tuple(r[d] for d in E.DEPTHS)))
    left, total = {c for cs in of.values() for c, _ in cs}, sum(freq.values())
    while True:
        access = dict.fromkeys(left, 0)
        for i, cs in of.items():
            live = [c for c in cs if c[0] in left]
            for c, d in live:
                if not any(o != c and all(x >= y for x, y in zip(e, d, strict=True)) and e != d for o, e in live):
                    access[c] += freq[i]
        low = min(((n, c) for c, n in access.items() if c != C.ROOT), default=(total, ""))
        if low[0] / total >= 0.05:
            break
        left.discard(low[1])
    got = {r["class_key"]: r["accesses"] for r in C.prune_low_access(E.candidates(q, classes), q, 0.05).collect()}
    assert got == access
    rounds = C.prune_rounds(q, classes, E.map_queries, 0.05)
    assert all(r["p_map"] >= 0.05 or r["class_key"] == C.ROOT for r in rounds.collect())
    by_mapping = C.prune_low_access(E.candidates(q, classes), q, 0.05, denominator="mappings").collect()
    shares = {r["class_key"]: (r["accesses"], r["p_map"]) for r in by_mapping}
    mapped = sum(n for n, _ in shares.values())
    assert all(p == pytest.approx(n / mapped) for n, p in shares.values()) and all(p >= 0.05 for c, (_, p) in shares.items() if c != C.ROOT)


def test_update_actions_and_children(spark):
    rows = [("*|*|compact|*", None, None, "compact", None, 1, 0.3), ("*|*|full|*", None, None, "full", None, 1, 0.3), ("*|*|*|late", None, None, None, "late", 1, 0.2)]
    classes = spark.createDataFrame(rows, "class_key string, t string, a string, v string, y string, k int, expected double")
    accesses = spark.createDataFrame([("*|*|compact|*", 60), ("*|*|full|*", 35), ("*|*|*|late", 5)], "class_key string, accesses long")
    compared = M.compare(classes, accesses, 100, 1.5, 2.0)
    assert {r["class_key"]: r["action"] for r in compared.collect()} == {"*|*|compact|*": "split", "*|*|full|*": "keep", "*|*|*|late": "merge"}
    edges = spark.createDataFrame([("venue", "compact", "ECONOMY"), ("venue", "compact", "SMALL"), ("venue", "root", "compact"), ("year", "root", "late"), ("author", "root", "B#1")], "attr string, parent string, node string")
    kids = {r["class_key"] for r in M.children(compared.filter("action = 'split'"), edges).collect()}
    assert kids == {"*|*|ECONOMY|*", "*|*|SMALL|*", "*|*|compact|late", "*|B#1|compact|*"}
    assert "*|*|*|late" not in {r["class_key"] for r in M.apply_lists(classes, M.children(compared.filter("action = 'split'"), edges), compared).collect()}


def test_patterns_and_memory(spark):
    rows = L.patterns(spark).collect()
    assert [r["pattern"] for r in rows] == list(range(1, 24)) and len({tuple(r)[1:] for r in rows}) == 23
    assert A.naive_memory(10_000, 16) == 655_360_000 < 10**9 < A.naive_memory(10_000, 17)


def test_answers_against_brute_force(spark):
    rng = random.Random(4)
    tuples = [(i, rng.choice(["blue ring", "red ring", "blue bolt"]), rng.choice(["B#1/2", "B#2/1"]), rng.choice(["SMALL", "LARGE"]), rng.randint(1996, 2000), rng.randint(1, 7)) for i in range(80)]
    catalog = spark.createDataFrame(tuples, "tuple_key long, title string, author string, venue string, year int, mask long")
    asked = [(1, "blue", None, None, None, None), (2, "red ring", "B#1/2", None, 1997, 1999), (3, None, None, "SMALL", 1998, 1998), (4, "none", None, None, None, None)]
    q = spark.createDataFrame(asked, "qid long, title string, author string, venue string, year_lo int, year_hi int")
    want = {}
    for i, t, a, v, lo, hi in asked:
        for _, tt, ta, tv, ty, m in tuples:
            if (t is None or t == tt or t in tt.split()) and a in (None, ta) and v in (None, tv) and (lo is None or lo <= ty <= hi):
                want[i, m] = want.get((i, m), 0) + 1
    assert as_dict(Q.exact_overlap(q, catalog), "qid", "mask") == want


def test_keyword_sets_and_radius_groups(spark):
    titles = spark.createDataFrame([(["a", "b"], 5), (["a", "b", "c"], 4), (["c"], 1), (["d", "a"], 1)], "tokens array<string>, freq long")
    sets = P.keyword_itemsets(titles, 0.3)
    got = {tuple(r["items"]): r["freq"] for r in sets.collect()}
    assert got == {("a",): 10, ("b",): 9, ("c",): 5, ("a", "b"): 9, ("a", "c"): 4, ("b", "c"): 4, ("a", "b", "c"): 4}
    mapped = P.map_keywords(spark.createDataFrame([(1, ["b", "x", "a"]), (2, ["z"])], "qid long, tokens array<string>"), sets)
    assert {r["qid"]: r["items"] for r in mapped.collect()} == {1: ["a", "b"], 2: None}
    v = spark.createDataFrame([("x", "p", 1, 1, 0.50), ("x", "q", 1, 1, 0.55), ("x", "r", 1, 1, 0.9)], "attr string, value string, weight long, mask long, p double")
    leaders = {r["value"]: r["leader"] for r in P.radius_groups(v, 0.1).collect()}
    assert leaders["p"] == leaders["q"] != leaders["r"]


def test_first_tuples_and_windows(spark):
    arrived = spark.createDataFrame([(1, 1, k, 10.0 * (1 + k // 2)) for k in range(4)] + [(1, 2, 9, 5.0)], "qid long, rank int, tuple_key long, ms double")
    assert A.time_to_first(arrived, 3).first()["ms"] == 10.0 and A.time_to_first(arrived, 5, "sequential").first()["ms"] == 25.0
    log = spark.range(1, 31).select(F.col("id").alias("seq"), (F.col("id") % 2).alias("x"))
    a = as_dict(M.windows(log, 12, 6).groupBy("window_id").count(), "window_id")
    b = as_dict(M.window_counts(M.shift_counts(log, 6), 12, 6), "window_id")
    assert b[1] == 12 and a[0] == 12 and sum(a.values()) == sum(b.values())


def test_empty_inputs(spark):
    q = query_rows(spark, []).cache()
    assert C.frequent(q, 0.1).filter("freq is not null").count() == 0
    assert E.map_queries(q, C.frequent_naive(q, 0.1)).count() == 0
    assert S.by_residual(spark.createDataFrame([], "qid long, mask long, p double"), 3, 2).count() == 0
    assert pd.DataFrame(M.edges_of(q).collect()).empty


def test_streaming_upkeep_survives_a_restart_and_takes_late_rows(spark, tmp_path):
    import pytest as _pytest

    from sourcewise.streaming import twins as T

    seen, broken = {}, [True]

    def cycle(rows, shift):
        if shift == 1 and broken:
            broken.clear()
            raise RuntimeError("executor lost")
        seen.setdefault(shift, []).append(sorted(r["seq"] for r in rows.collect()))

    def feed(name, seqs):
        spark.createDataFrame([(s,) for s in seqs], "seq long").coalesce(1).write.parquet(f"{tmp_path}/{name}")

    def run():
        stream = spark.readStream.schema("seq BIGINT").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
        T.upkeep(stream, 10, cycle, f"{tmp_path}/state", f"{tmp_path}/cp").awaitTermination()

    feed("in/a", [*range(1, 8), 9, 10, 11, 12])
    run()
    assert seen == {}  # row 8 is missing
    feed("in/b", [8, *range(13, 21)])
    with _pytest.raises(Exception, match="executor lost"):
        run()
    run()
    feed("in/c", [3, *range(21, 31)])  # a repeated late row joins the next shift
    run()
    assert seen == {0: [list(range(1, 11))], 1: [list(range(11, 21))], 2: [[3, *range(21, 31)]]}


def test_learned_groups_are_bounded_and_paths_whole(spark):
    from sourcewise.config import Config
    from sourcewise.operators import learned as LT

    rng = random.Random(4)
    rows = [(i, None, f"v{i}", rng.choice(["A", "B", "C"]), None, None, 1, rng.randint(1, 5), 10) for i in range(60)]
    q = spark.createDataFrame(rows, "qid long, title string, author string, venue string, year_lo int, year_hi int, pattern int, freq long, n_answers long")
    stats = spark.createDataFrame([(i, m, round(rng.random(), 3)) for i in range(60) for m in (1, 2, 4)], "qid long, mask long, p double")
    tree, paths = LT.trees_and_paths(q, stats, Config(group_above=20, most_values=12, radius=0.01))
    got = {(r["attr"], r["value"]): r["path"] for r in paths.collect()}
    assert set(got) == {("author", f"v{i}") for i in range(60)} | {("venue", x) for x in "ABC"}
    leaves = {r["value"] for r in tree.filter("is_leaf and attr = 'author'").collect()}
    assert len(leaves) <= 12 and all(p[-1]["node"] in leaves for (a, _), p in got.items() if a == "author")
    assert all([x["depth"] for x in p] == list(range(1, len(p) + 1)) for p in got.values())
    pathed = C.with_paths(q, paths)
    assert C.frequent(pathed, 0.05).count() > 3 and E.map_queries(pathed, C.frequent(pathed, 0.05)).select("qid").distinct().count() == 60


@pytest.mark.parametrize("in_task", [1000, 5, 0])
def test_rounds_of_nearest_pairs_in_blocks_and_in_one_task(spark, monkeypatch, in_task):
    rng = random.Random(5)
    rows = [("author", f"v{i}", w, m, rng.random()) for i in range(14) for w in [rng.randint(1, 9)] for m in rng.sample(range(1, 8), 3)]
    rows += [("venue", "x", 1, 1, 0.5), ("venue", "y", 1, 2, 0.5)]  # no set in common: never joined
    monkeypatch.setattr(H, "BLOCK", 4)
    monkeypatch.setattr(H, "IN_TASK", in_task)
    got = {(r["attr"], r["node"], r["parent"], r["round"]) for r in H.agglomerate_rounds(spark.createDataFrame(rows, "attr string, value string, weight long, mask long, p double"), 4).collect()}
    nodes, want = {}, set()
    for _, v, w, m, p in rows[:-2]:
        nodes.setdefault(v, (w, {}))[1][m] = p
    for r in range(4):
        near = {}
        for a, (_, x) in nodes.items():
            d = [(round(sum((x.get(m, 0) - y.get(m, 0)) ** 2 for m in x.keys() | y.keys()) ** 0.5, 12), b) for b, (_, y) in nodes.items() if b != a and x.keys() & y.keys()]
            near[a] = min(d)[1] if d else None
        for a, b in [(a, b) for a, b in near.items() if b is not None and a < b and near[b] == a]:
            (wa, x), (wb, y) = nodes.pop(a), nodes.pop(b)
            nodes[f"#{r}/{a}"] = (wa + wb, {m: (x.get(m, 0) * wa + y.get(m, 0) * wb) / (wa + wb) for m in x.keys() | y.keys()})
            want |= {("author", n, f"#{r}/{a}", r) for n in (a, b)}
    assert got == want and len(want) > 10


@pytest.mark.parametrize(("in_task", "n"), [(1000, 24), (3, 5)])
def test_rounds_go_on_until_no_two_values_share_a_set(spark, monkeypatch, in_task, n):
    monkeypatch.setattr(H, "BLOCK", 8)
    monkeypatch.setattr(H, "IN_TASK", in_task)
    # gaps that grow keep one pair a round; the venues share no set
    rows = [("author", f"v{i:02d}", 1, 1, float(2**i)) for i in range(n)] + [("venue", "x", 1, 1, 0.5), ("venue", "y", 1, 2, 0.5)]
    got = H.agglomerate_rounds(spark.createDataFrame(rows, "attr string, value string, weight long, mask long, p double")).collect()
    assert {r["attr"] for r in got} == {"author"} and len(got) == 2 * (n - 1) and max(r["round"] for r in got) == n - 2
    assert len({r["parent"] for r in got} - {r["node"] for r in got}) == 1


@pytest.mark.parametrize("in_task", [1000, 7])
def test_equal_values_join_two_by_two(spark, monkeypatch, in_task):
    monkeypatch.setattr(H, "BLOCK", 8)
    monkeypatch.setattr(H, "IN_TASK", in_task)
    rows = [("author", f"v{i:02d}", i + 1, m, p) for i in range(13) for m, p in ((1, 0.7), (2, 0.1), (3, 0.3))] + [("author", "w", 1, 1, 0.9)]
    got = H.agglomerate_rounds(spark.createDataFrame(rows, "attr string, value string, weight long, mask long, p double")).collect()
    assert len(got) == 2 * 13 and max(r["round"] for r in got) <= 5
    assert {(r["node"], r["parent"]) for r in got if r["round"] == 0} == {(f"v{i + k:02d}", f"#0/v{i:02d}") for i in range(0, 12, 2) for k in (0, 1)}

"""Worked examples, invariants, brute force and ablations of the clustering methods."""

from __future__ import annotations

import math
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridpull.baselines import feature_tree, others, reachability, representative, walking
from gridpull.operators import compact, detect, graph, grid, measures, scales, select, shrink
from gridpull.operators.points import PointSet, normalise, points
from gridpull.sources import fixtures as X


def of(spark, rows, d=2, units=None):
    kind = "long" if units else "double"
    schema = "pid long, " + ", ".join(f"x{i} {kind}" for i in range(d)) + ", w long"
    return PointSet(spark.createDataFrame([(i, *r, 1) for i, r in enumerate(rows)], schema), d, units)


def test_movement_example(spark):
    p = of(spark, [(0.1, 0.1), (0.8, 0.1), (0.8, 0.2), (0.8, 0.3)])
    moves = {(r.g0, r.g1): r for r in shrink.moves_of(p, 0.5, 0, shrink.Options(dense=grid.All())).collect()}
    a, b = moves[(0, 0)], moves[(1, 0)]
    assert (round(a.m0, 6), round(a.m1, 6)) == (0.7, 0.1) and (b.m0, b.m1) == (0, 0)
    row = shrink.mean_move(shrink.moves_of(p, 0.5, 0, shrink.Options(dense=grid.All())), 2).first()
    assert math.isclose(row.total_move / 4, math.hypot(0.7, 0.1) / 4)


def test_equal_masses_stay(spark):
    p = of(spark, [(0.1, 0.1), (0.9, 0.9)])
    assert shrink.mean_move(shrink.moves_of(p, 0.5, 0, shrink.Options(dense=grid.All())), 2).first().moving_cells == 0


def test_vertex_is_split_by_one_grid_only(spark, sf):
    p = X.VERTEX.load(spark, sf)
    rule = grid.Absolute(4)
    assert grid.dense(grid.cells(p, 250_000, 0), rule).count() == 0
    one = grid.dense(grid.cells(p, 250_000, 1), rule).collect()
    assert len(one) == 1 and one[0].n == 8


def test_span_example():
    assert scales.spans_of([0, 5, 9, 4, 0, 1, 1, 0], 10) == [(1, 2, 14, True), (3, 7, 6, False)]


@given(st.lists(st.integers(0, 30), min_size=1, max_size=30), st.integers(1, 60), st.sampled_from(["heavier", "alternate", "symmetric"]))
@settings(max_examples=80, deadline=None)
def test_spans_cover_every_bin_once(counts, beta, grow):
    spans = scales.spans_of(counts, beta, grow)
    covered = [i for lo, hi, _, _ in spans for i in range(lo, hi + 1)]
    assert len(covered) == len(set(covered)) and {i for i, c in enumerate(counts) if c} <= set(covered)
    assert all(mass == sum(counts[lo : hi + 1]) and ok == (mass > beta) for lo, hi, mass, ok in spans)


def test_line_graph_example(spark):
    from gridpull.plans.q_clusters import line_scores

    found = {r.set_id: (r.icd, r.ecd, r.compact) for r in line_scores(spark).collect()}
    assert found[1] == (1.0, 3.0, True) and found[2] == (1.0, 3.0, True)
    assert found[3] == (1.0, 1.0, False) and found[4][:2] == (3.0, 1.0) and found[5][0] is None


def test_overlap_of_half_shifted_cells(spark):
    p = of(spark, [(0.05,), (0.15,), (0.25,), (0.35,)], d=1)
    dense = detect.dense_union(p, 0.1, grid.All())
    base = {r.cell_key: r.g0 for r in dense.where("grid = 0").collect()}
    shifted = {r.cell_key: r.g0 for r in dense.where("grid = 1").collect()}
    pairs = {(base[r.src], shifted[r.dst]) for r in detect.edges(dense, 1).collect()}
    assert pairs == {(a, b) for a in base.values() for b in shifted.values() if b in (a, a + 1)}


def test_published_ratios():
    t = measures.PUBLISHED
    assert round(100 * t[1][0][2] / t[1][0][0], 2) == 89.83 and round(100 * t[5][6][2] / t[5][6][1], 2) == 29.80
    assert abs(100 * t[3][1][2] / t[3][1][0] - 28.57) < 0.02 and abs(100 * t[6][5][2] / t[6][5][0] - 2.65) < 0.02


@pytest.fixture(scope="module")
def cup(spark, sf):
    return X.CUP.load(spark, sf)


def test_cell_counts_add_up_in_both_grids(cup):
    n = cup.df.count()
    assert all(grid.cells(cup, 100_000, g).agg(F.sum("n")).first()[0] == n for g in (0, 1))


def test_a_step_is_rigid_sparse_points_stay_and_moves_are_long(cup):
    before = cup.with_originals()
    dense = grid.dense(grid.cells(before, 100_000)).select("g0", "g1", F.lit(1).alias("dense"))
    after = shrink.step(before, 100_000).df.toPandas()
    cell = grid.assign(before.at_originals(), 100_000).join(dense, ["g0", "g1"], "left").select("pid", "g0", "g1", "dense").toPandas()
    m = after.merge(cell, on="pid")
    m["d0"], m["d1"] = m.x0 - m.o0, m.x1 - m.o1
    assert (m.groupby(["g0", "g1"])[["d0", "d1"]].nunique() == 1).all().all()
    assert (m[m.dense.isna()][["d0", "d1"]] == 0).all().all()
    length = np.hypot(m.d0, m.d1)
    assert ((length == 0) | (length >= 0.5 * math.sqrt(2) * 100_000 - 1)).all()


@pytest.mark.parametrize("d,side", [(2, 100_000), (3, 250_000)])
def test_neighbour_strategies_agree(spark, sf, d, side):
    p = (X.CUP if d == 2 else X.EVEN3).load(spark, sf)
    c = grid.dense(grid.cells(p, side))
    cols = [*grid.keys(d), *(f"b_g{i}" for i in range(d))]
    found = [set(map(tuple, grid.neighbours(c, d, s, q).select(*cols).collect())) for s, q in (("pairwise", None), ("offset_join", None), ("prefix_join", 1), ("auto", None))]
    assert found[0] == found[1] == found[2] == found[3]
    assert all(r[:d] != r[d:] and (*r[d:], *r[:d]) in found[0] for r in found[0])


def test_bound_leaves_at_most_so_many_cells(cup):
    assert grid.dense(grid.cells(cup, 50_000), grid.Bound(20)).count() <= 20
    assert grid.dense(grid.cells(cup, 50_000), grid.TopCells(20)).count() == 20


def test_labels_of_both_grids_agree_and_methods_too(cup):
    driver = detect.components(cup, 100_000, method="driver")
    star = detect.components(cup, 100_000, method="star")
    key = lambda f: {r.cell_key: r.component for r in f.collect()}
    assert key(driver) == key(star)
    for g in (0, 1):
        assert detect.label_points(cup, driver.where(F.col("grid") == g), 100_000).count() == cup.df.count()
    a = detect.label_points(cup, driver.where("grid = 0"), 100_000).select("pid", F.col("cluster").alias("a"))
    b = detect.label_points(cup, driver.where("grid = 1"), 100_000).select("pid", F.col("cluster").alias("b"))
    assert a.join(b, "pid").where("a IS NOT NULL AND b IS NOT NULL AND a <> b").count() == 0


def test_two_shapes_are_found_and_the_pull_helps_no_less(cup):
    from gridpull.operators import select
    from gridpull.plans import experiments

    labels, _, trace = select.one_scale(cup, 0.1, 0)
    table = {r.truth: r for r in experiments.accuracy(cup, labels).collect()}
    assert table["cup"].recall_pct > 60 and table["core"].recall_pct > 80 and len(trace) <= 20


def test_replayed_moves_equal_written_points(cup):
    once = shrink.run(cup, 100_000, shrink.Options(t_it=4, t_amv=0.0, write_every=1)).points.df
    late = shrink.run(cup, 100_000, shrink.Options(t_it=4, t_amv=0.0, write_every=9)).points.df
    assert once.exceptAll(late).count() == 0


def test_order_of_rows_does_not_matter(cup):
    mixed = cup.on(cup.df.repartition(7, F.xxhash64("pid")))
    assert shrink.step(cup, 100_000).df.exceptAll(shrink.step(mixed, 100_000).df).count() == 0


def test_weights_stand_for_copies(spark):
    one = of(spark, [(0.1, 0.1), (0.8, 0.2)])
    heavy = one.on(one.df.withColumn("w", F.when(F.col("pid") == 1, 3).otherwise(1).cast("long")))
    copies = of(spark, [(0.1, 0.1), (0.8, 0.2), (0.8, 0.2), (0.8, 0.2)])
    opts = shrink.Options(dense=grid.All())
    place = lambda p: set(map(tuple, shrink.step(p, 0.5, 0, opts).df.select("x0", "x1").distinct().collect()))
    assert place(heavy) == place(copies)


def test_density_rule_in_logarithms(cup):
    c = grid.cells(cup, 100_000)
    assert grid.dense(c, grid.Density(1000.0, 0.1, 2)).exceptAll(grid.dense(c, grid.Absolute(10))).count() == 0


def test_separable_sums_equal_surroundings(cup):
    c = grid.cells(cup, 100_000)
    around = {(r.g0, r.g1): r.mass for r in shrink.surround(c, 2).collect()}
    sums = {(r.g0, r.g1): r.n for r in grid.separable_sums(c, 2).collect()}
    own = {(r.g0, r.g1): r.n for r in c.collect()}
    assert all(sums[k] == own[k] + around.get(k, 0) for k in own)


@pytest.mark.parametrize("seed", range(4))
def test_components_by_brute_force(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)]
    want = graph.union_find(e for e in edges if e[0] != e[1])
    found = graph.components(spark.createDataFrame(edges, "src long, dst long"))
    assert {r.node: r.component for r in found.collect()} == want


def test_long_chain_settles(spark):
    chain = spark.range(200).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    found = graph.components(chain)
    assert found.count() == 201 and found.where("component <> 0").count() == 0


def test_tree_edge_equals_kruskal():
    rng = np.random.default_rng(3)
    for n in (1, 2, 7, 30):
        x = rng.random((n, 3))
        edges = [(i, j, float(np.linalg.norm(x[i] - x[j]))) for i in range(n) for j in range(i)]
        a, b = compact.longest_tree_edge(x), compact.icd_of_edges(list(range(n)), edges)
        assert (math.isnan(a) and math.isnan(b)) or math.isclose(a, b)


def test_compact_sets_are_nested_or_apart():
    rng = np.random.default_rng(5)
    x = rng.random((8, 2))
    edges = [(i, j, float(np.linalg.norm(x[i] - x[j]))) for i in range(8) for j in range(i)]
    good = []
    for mask in range(1, 255):
        s = {i for i in range(8) if mask >> i & 1}
        if 2 <= len(s) < 8:
            icd = compact.icd_of_edges(sorted(s), [e for e in edges if e[0] in s and e[1] in s])
            if min(w for a, b, w in edges if (a in s) != (b in s)) > icd:
                good.append(s)
    assert all(a <= b or b <= a or not a & b for a in good for b in good)


def test_delaunay_contains_the_spanning_tree():
    rng = np.random.default_rng(7)
    x = rng.random((40, 2))
    d = compact.triangulate(x)
    assert len(d) <= 3 * 40 - 6
    edges = [(i, j, float(np.linalg.norm(x[i] - x[j]))) for i, j in d]
    assert math.isclose(compact.icd_of_edges(list(range(40)), edges), compact.longest_tree_edge(x))


def test_bridge_of_noise_hurts_points_more_than_cells(spark, sf):
    p = X.BRIDGE_SMALL.load(spark, sf)
    sets = p.df.where("truth <> 'noise'").select(F.when(F.col("truth") == "L", 1).otherwise(2).cast("long").alias("set_id"), F.col("pid").alias("node"))
    on_points = max(r.compactness for r in compact.graph_scores(compact.complete_edges(p), sets).collect())
    comps = detect.components(p, 50_000)
    on_cells = max(r.compactness or 0 for r in compact.grid_score(compact.nodes_after(comps, 2), 2).collect())
    assert on_cells > 1 > 0 < on_points < on_cells


def test_nested_boxes_give_a_tree(spark, sf):
    from gridpull.plans import pipeline

    r = pipeline.run(X.NESTED.load(spark, sf), pipeline.Config(shares=[0.03, 0.1], threads=2))
    parents = {x.node: x.parent for x in r.tree.collect()}
    assert any(v is not None for v in parents.values())


def test_degenerate_inputs(spark):
    empty = of(spark, [])
    assert shrink.run(empty, 0.1).points.df.count() == 0
    one = of(spark, [(0.5, 0.5)])
    assert shrink.run(one, 0.1).points.df.first().x0 == 0.5
    same = of(spark, [(0.5, 0.5)] * 5)
    assert detect.label_points(same, detect.components(same, 0.1), 0.1).select("cluster").distinct().count() == 1
    whole = of(spark, [(0.2, 0.2), (0.9, 0.9)])
    assert grid.cells(whole, 1.0).count() == 1 and grid.cells(whole, 1.0, 1).count() <= 4
    edge = of(spark, [(0.5, 0.25)])
    assert tuple(grid.cells(edge, 0.25).select("g0", "g1").first()) == (2, 1)
    raw = spark.createDataFrame([(1, 1.0, 2.0), (2, None, 1.0), (3, float("nan"), 1.0), (4, 3.0, 2.0)], "pid long, a double, b double")
    n = normalise(points(raw, ["a", "b"])).df.orderBy("pid").collect()
    assert [r.pid for r in n] == [1, 4] and n[0].x0 == 0.0 and n[1].x0 < 1 and n[0].x1 == n[1].x1 == 0.0


def test_histogram_ways_agree(spark, sf):
    p = X.DOCS13.load(spark, sf)
    assert scales.histograms(p, 20, "rows").exceptAll(scales.histograms(p, 20, "batches")).count() == 0


def test_granularity_by_brute_force(spark):
    rng = np.random.default_rng(11)
    x = rng.random((60, 2))
    want = min(float(np.linalg.norm(x[i] - x[j])) for i in range(60) for j in range(i))
    assert math.isclose(scales.granularity(of(spark, [tuple(map(float, r)) for r in x])).first()[0], want, rel_tol=1e-9)


def brute_agglomerate(x, k, alpha, r):
    clusters = {i: [i] for i in range(len(x))}
    reps = lambda m: (1 - alpha) * representative.scattered(x[m], x[m].mean(axis=0), r) + alpha * x[m].mean(axis=0) if len(m) > 1 else x[m]
    while len(clusters) > k:
        best = min((float(((reps(clusters[a])[:, None] - reps(clusters[b])[None]) ** 2).sum(2).min()), a, b) for a in clusters for b in clusters if a < b)
        clusters[best[1]] += clusters.pop(best[2])
    return {frozenset(v) for v in clusters.values()}


@pytest.mark.parametrize("alpha,r", [(0.0, 3), (0.3, 4), (1.0, 2)])
def test_agglomeration_by_brute_force(alpha, r):
    x = np.random.default_rng(2).random((24, 2))
    label, _ = representative.agglomerate(x, 3, alpha, r)
    assert {frozenset(np.flatnonzero(label == c).tolist()) for c in range(3)} == brute_agglomerate(x, 3, alpha, r)


def test_ordering_by_brute_force(spark):
    x = np.random.default_rng(4).random((50, 2))
    out = reachability.walk(x, np.arange(50), 2.0, 5)
    assert sorted(o[1] for o in out) == list(range(50))
    d = np.linalg.norm(x[:, None] - x[None], axis=2)
    core = np.sort(d, axis=1)[:, 4]
    for k, pid, reach, c in out:
        assert math.isclose(c, core[pid], rel_tol=1e-9)
        if k:
            before = [o[1] for o in out[:k]]
            assert math.isclose(reach, min(max(core[b], d[b, pid]) for b in before), rel_tol=1e-6)


def test_cluster_features_add_up(spark):
    x = np.random.default_rng(6).random((200, 3))
    p = of(spark, [tuple(map(float, r)) for r in x], d=3)
    rows = feature_tree.entries(p, 0.2, 5).collect()
    assert sum(r.n for r in rows) == 200 and np.allclose(sum(np.array(r.ls) for r in rows), x.sum(axis=0)) and math.isclose(sum(r.ss for r in rows), (x**2).sum(), rel_tol=1e-9)
    assert feature_tree.fit(p, 0.2, 4, 5).select("cluster").distinct().count() <= 4


def test_points_are_not_shuffled_by_a_move(spark, sf):
    p = X.CUP.load(spark, sf)
    moves = shrink.moves_of(p, 100_000, 0, shrink.Options())
    from gridpull.sources.workspace import materialise

    plan = shrink.apply(p, materialise(moves, "moves"), 100_000, 0).df._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan


def test_only_needed_columns_are_read(spark, sf):
    plan = grid.cells(X.EVEN.load(spark, sf), 100_000)._jdf.queryExecution().executedPlan().toString()
    schema = plan[plan.index("ReadSchema") :].split("\n")[0]
    assert "l_quantity" in schema and "l_comment" not in schema and "l_tax" not in schema


def test_nearest_other_cluster_by_growing_cells(spark):
    rng = np.random.default_rng(3)
    for d in (2, 4):
        x = rng.random((300, d)) * rng.choice([0.02, 1.0], (300, 1))
        own = rng.integers(0, 12, 300)
        x[own == 11] += 40  # a cluster far from all others
        cs = [f"c{i}" for i in range(d)]
        nodes = spark.createDataFrame([(int(c), *map(float, row)) for c, row in zip(own, x, strict=True)], "cluster long, " + ", ".join(f"{c} double" for c in cs))
        found = {r.cluster: r.ecd for r in compact.nearest_other(nodes, cs).collect()}
        want = {int(c): min(float(np.linalg.norm(a - b)) for a in x[own == c] for b in x[own != c]) for c in set(own)}
        assert found.keys() == want.keys() and all(math.isclose(found[c], want[c], abs_tol=1e-12) for c in want)


def test_cover_is_disjoint_where_clusters_cross(spark):
    sets = {"a": range(0, 10), "b": range(8, 20), "c": range(0, 3), "d": range(12, 20), "e": range(30, 32)}
    members = spark.createDataFrame([(k, i) for k, own in sets.items() for i in own], "node string, pid long")
    scores = spark.createDataFrame([("a", 2.0), ("b", 1.0), ("c", 1.0), ("d", 3.0), ("e", 5.0)], "node string, compactness double")
    chosen = sorted(r.node for r in select.flat(members, scores).collect())
    assert chosen == ["a", "d", "e"]


def test_new_points_get_the_label_of_their_cell(spark, sf):
    from gridpull.plans import pipeline

    p = X.NESTED.load(spark, sf)
    model = pipeline.MultiScaleShrinkClusterer(pipeline.Config(shares=[0.1], threads=1)).fit(p)
    near = p.on(p.df.withColumn("pid", F.col("pid") + 1_000_000))
    own = {r.pid: r.cluster for r in model.transform(p).collect()}
    new = {r.pid - 1_000_000: r.cluster for r in model.transform(near).collect()}
    same = [own[k] == new[k] for k in own if own[k] is not None]
    assert len(new) == len(own) and sum(same) > 0.95 * len(same) > 0
    far = p.on(p.df.limit(5).withColumns({"pid": F.col("pid") + 2_000_000, "x0": F.lit(999_000).cast("long"), "x1": F.lit(5).cast("long")}))
    assert {r.cluster for r in model.transform(far).collect()} == {None}


def test_core_distances_by_brute_force(spark):
    rng = np.random.default_rng(8)
    x = rng.integers(0, 1000, (200, 4)) * rng.choice([1, 20], (200, 1))
    x[:30] = x[0]  # copies
    p = of(spark, [tuple(map(int, r)) for r in x], d=4, units=1_000_000)
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))
    for eps, k in ((3000, 5), (300, 2), (40, 40)):
        found = {r.pid: r.core for r in reachability.core_distance(p, eps, k).collect()}
        want = np.sort(d, axis=1)[:, k - 1]
        assert len(found) == 200
        for i, c in enumerate(want):
            assert found[i] is None if c > eps else math.isclose(found[i], c, abs_tol=1e-9)


def test_tree_of_blocks_is_a_tree_of_the_whole(spark):
    rng = np.random.default_rng(9)
    x = np.round(rng.random((130, 2)), 2)  # ties
    own = (np.arange(130) % 9 == 0).astype(int)
    cs = ["c0", "c1"]
    nodes = spark.createDataFrame([(int(c), i, *map(float, r)) for i, (c, r) in enumerate(zip(own, x, strict=True))] + [(7, 900, 0.0, 0.0)], "cluster long, node long, c0 double, c1 double")
    for block in (1000, 40):
        rows = compact.spanning_edges(nodes, cs, block=block).collect()
        for c in (0, 1):
            mine = [r for r in rows if r.cluster == c]
            assert len(graph.union_find([(r.a, r.b) for r in mine])) == (own == c).sum() == len(mine) + 1 and len(set(graph.union_find([(r.a, r.b) for r in mine]).values())) == 1
            assert math.isclose(sum(r.w for r in mine), compact.tree_edges(x[own == c])[2].sum(), rel_tol=1e-9)
        assert not [r for r in rows if r.cluster == 7]


def test_scores_of_many_nodes_equal_those_of_few(spark):
    x = np.random.default_rng(12).random((90, 2))
    nodes = spark.createDataFrame([(i % 4, i, 1 + i % 3, *map(float, r)) for i, r in enumerate(x)] + [(9, 99, 5, 3.0, 3.0)], "cluster long, cell_key long, n long, c0 double, c1 double")
    few, many = (sorted(map(tuple, compact.grid_score(nodes, 2, loop=loop).select("cluster", "cells", "points", F.round("icd", 9), F.round("ecd", 9), "flag").collect())) for loop in (1000, 10))
    assert few == many and few[-1][-1] == "singleton"


def test_tree_valleys_equal_those_of_the_walk(spark):
    rng = np.random.default_rng(10)
    x = np.vstack([rng.normal(c, 0.04, (60, 2)) for c in ((0.2, 0.2), (0.5, 0.5), (0.8, 0.2))] + [rng.random((40, 2))])
    x[5:9] = x[4]
    p = of(spark, [tuple(map(float, r)) for r in x])
    tree, cores = reachability.spanning(p, 0.3, 5, block=50)
    ordering = reachability.order(p, 0.3, 5).persist()
    core = {r.pid: r.core for r in ordering.collect()}
    for level in (0.03, 0.05, 0.08):
        ours, walked = ({}, {})
        for r in reachability.cut(tree, cores, level).collect():
            if r.cluster is not None:
                ours.setdefault(r.cluster, set()).add(r.pid)
        for r in reachability.extract(ordering, level).collect():
            if r.cluster is not None and core[r.pid] is not None and core[r.pid] <= level:
                walked.setdefault(r.cluster, set()).add(r.pid)
        assert set(map(frozenset, ours.values())) == set(map(frozenset, walked.values())) and len(ours) > 1


def test_too_many_features_are_folded_again(spark):
    x = np.random.default_rng(11).random((400, 2))
    p = of(spark, [tuple(map(float, r)) for r in x])
    found = feature_tree.entries(p, 0.001, 5)
    assert found.count() > 100
    rows = feature_tree.refolded(found, 0.001, 5, 30).collect()
    assert len(rows) <= 30 and sum(r.n for r in rows) == 400
    assert np.allclose(sum(np.array(r.ls) for r in rows), x.sum(axis=0)) and math.isclose(sum(r.ss for r in rows), (x**2).sum(), rel_tol=1e-9)
    assert feature_tree.fit(p, 0.001, 3, 5, limit=30).select("cluster").distinct().count() == 3


@pytest.mark.parametrize("d,eps,k", [(2, 60_000, 4), (5, 4_000_000, 10), (3, 90_000, 1)])
def test_ordering_in_blocks_equals_the_plain_walk(spark, d, eps, k):
    """Whole coordinates with copies and many ties, in an order of ids that is not that of the rows."""
    rng = np.random.default_rng(d)
    step = 1_000_000 // (20 if d == 2 else 300)
    x = np.floor(rng.random((600, d)) ** 2 * 1_000_000 / step) * step
    pid = rng.permutation(600) * 3
    want = reachability.walk(x, pid, eps, k)
    order, reach, _ = walking.prim(x[np.argsort(pid)], core := walking.cores(x[np.argsort(pid)], eps, k), eps, block=16)
    known = lambda v: None if np.isinf(v) else float(v)
    assert [(i, int(np.sort(pid)[o]), known(r), known(core[o])) for i, (o, r) in enumerate(zip(order, reach, strict=True))] == want
    p = PointSet(spark.createDataFrame([(int(i), *map(int, r)) for i, r in zip(pid, x, strict=True)], ["pid", *(f"x{j}" for j in range(d))]), d, 1_000_000)
    assert sorted(map(tuple, reachability.order(p, eps, k).collect())) == want


@pytest.mark.parametrize("d,eps,k", [(2, 60_000, 4), (5, 4_000_000, 10), (3, 90_000, 1), (4, 900_000, 700)])
def test_visits_equal_those_in_blocks(d, eps, k):
    """Whole coordinates with copies and many ties; walks that open anew; no core points at all."""
    rng = np.random.default_rng(d)
    step = 1_000_000 // (20 if d == 2 else 300)
    x = np.floor(rng.random((600, d)) ** 2 * 1_000_000 / step) * step
    core = walking.cores(x, eps, k)
    order, reach, _ = walking.prim(x, core, eps, block=16)
    ours = walking.visits(x, core, eps)
    assert np.array_equal(ours[0], order) and np.array_equal(ours[1], reach)


@pytest.mark.parametrize("d,eps,k", [(2, 60_000, 4), (5, 4_000_000, 10), (3, 90_000, 1), (2, 4_000_000, 7)])
def test_the_walk_along_neighbours_equals_visits(d, eps, k):
    """Close groups with a gap between them (which only links cross), and a coarse lattice with copies and ties."""
    rng = np.random.default_rng(d)
    groups = np.vstack([rng.normal(c, s, (200, d)) for c, s in ((0.2, 0.01), (0.27, 0.01), (0.5, 0.3))])
    for x in (np.clip(np.floor(groups * 1_000_000), 0, 999_999), rng.integers(0, 12, (600, d)) * 50_000.0):
        x = x[rng.permutation(600)]
        places, at, n = np.unique(x, axis=0, return_inverse=True, return_counts=True)
        order, reach, core = walking.ordering(places, n, np.arange(600), at.ravel(), eps, k)
        assert np.array_equal(core[at.ravel()], walking.cores(x, eps, k))
        want = walking.visits(x, core[at.ravel()], eps)
        assert np.array_equal(want[0], order) and np.array_equal(want[1], reach)


def test_an_ordering_in_many_tasks(spark):
    """Blocks, rounds of links and the walk by tasks equal one task."""
    rng = np.random.default_rng(16)
    x = np.vstack([np.floor(rng.normal(c, 0.02, (150, 2)) * 1_000_000) for c in (0.2, 0.5, 0.8)])
    p = PointSet(spark.createDataFrame([(int(i), *map(int, r)) for i, r in zip(rng.permutation(450), x, strict=True)], ["pid", "x0", "x1"]), 2, 1_000_000)
    one, many = (sorted(map(tuple, reachability.order(p, 4_000_000, 6, block=200, few=few).collect())) for few in (1000, 10))
    assert one == many and len(one) == 450 and sum(r[2] is None for r in one) == 1


def test_an_ordering_of_many_points(spark):
    """More points than the walk took before, two groups far apart."""
    rows = spark.range(13_000).selectExpr("id AS pid", "(id % 113) * 100 + (id % 2) * 500000 AS x0", "(id % 127) * 100 AS x1")
    out = reachability.order(PointSet(rows, 2, 1_000_000), 50_000, 5).persist()
    assert out.count() == 13_000 and out.where("reach IS NULL").count() == 2
    assert reachability.extract(out, 20_000).select("cluster").distinct().count() == 2


@pytest.mark.parametrize("block,part", [(1000, 1000), (70, 1000), (70, 90)])
def test_core_distances_of_blocks_by_brute_force(spark, block, part):
    """Places with several points, ties, several blocks that ask and parts that are asked."""
    rng = np.random.default_rng(14)
    x = np.unique(rng.integers(0, 6, (300, 5)) * 1000 + rng.choice([0, 200_000], (300, 1)), axis=0)
    n = rng.integers(1, 4, len(x))
    places = spark.createDataFrame([(i, int(k), *map(int, r)) for i, (k, r) in enumerate(zip(n, x, strict=True))], ["place", "n", *(f"x{i}" for i in range(5))])
    whole = np.repeat(x, n, axis=0)
    want = [np.sort(np.sqrt(((whole - r) ** 2).sum(axis=1)))[6] for r in x]
    found = {r.place: r.core for r in reachability._by_blocks(places, [f"x{i}" for i in range(5)], 2500, 7, block, part).collect()}
    assert found == {i: w for i, w in enumerate(want) if w <= 2500} and 0 < len(found) < len(x)


def test_tree_with_floors_equals_the_plain_one():
    rng = np.random.default_rng(15)
    for n, d in ((1, 3), (2, 3), (400, 2), (300, 9)):
        x, floor = rng.integers(0, 40, (n, d)) * 1000.0, rng.integers(0, 30, n) * 500.0
        a, b, w = walking.tree(x, floor)
        assert len(graph.union_find(zip(a.tolist(), b.tolist(), strict=True), range(n))) == n == len(a) + 1 and len(set(graph.union_find(zip(a.tolist(), b.tolist(), strict=True), range(n)).values())) == 1
        assert np.array_equal(np.sort(w), np.sort(compact.tree_edges(x, floor)[2]))


@pytest.mark.parametrize("n,h,chunk", [(1, 50_000, 1000), (300, 60_000, 500), (3000, 90_000, 100_000), (500, 2_000_000, 1000)])
def test_kernel_means_by_brute_force(n, h, chunk):
    rng = np.random.default_rng(n)
    base = np.floor(rng.random((n, 2)) ** 2 * 1_000_000)
    base[n // 2 :, 0] = base[: n - n // 2, 0]
    w = rng.integers(1, 4, n)
    k = w * np.maximum(1 - ((base[:, None] - base[None]) ** 2).sum(axis=2) / h**2, 0)
    assert np.allclose(others.kernel_means(base, base, w, h, chunk), k @ base / k.sum(axis=1)[:, None], rtol=1e-9, atol=1e-3)


def test_kernel_means_in_small_squares():
    """Many places in one square of a dense table, some out of reach of the table's rim, against all pairs."""
    rng = np.random.default_rng(21)
    base = np.floor(rng.random((60_000, 2)) * [150_000, 200_000])
    at = np.vstack([base[:40], rng.random((60, 2)) * 500 + [75_000, 100_000], [[-30_000.0, 100_000.0], [149_999.5, 230_000.0]]])
    w = rng.integers(1, 4, len(base))
    k = w * np.maximum(1 - ((at[:, None] - base[None]) ** 2).sum(axis=2) / 60_000**2, 0)
    assert np.allclose(others.kernel_means(at, base, w, 60_000, 5_000), k @ base / k.sum(axis=1)[:, None], rtol=1e-9, atol=1e-3)

"""Queries: compactness, selection over scales, trees, baselines, with and without the pull, workloads."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from gridpull.baselines import feature_tree, others, reachability, representative
from gridpull.operators import compact, detect, grid, measures, select
from gridpull.operators.points import normalise
from gridpull.plans import experiments, pipeline
from gridpull.plans import sqltext as S
from gridpull.plans.q_points import doubles
from gridpull.plans.q_shrink import DOCS_SIDE, SIDE, _labelled, iterated, labelled
from gridpull.plans.registry import query
from gridpull.sources import fixtures as X
from gridpull.sources.tables import table
from gridpull.sources.workspace import materialise

#: A small weighted graph on a line, and node sets in it (fixed values of the worked example).
LINE_NODES = (0, 1, 2, 5, 6)
LINE_SETS = {1: (0, 1, 2), 2: (5, 6), 3: (0, 1), 4: (0, 1, 2, 5), 5: (0,)}
_EDGES = [(a, b, float(b - a)) for a in LINE_NODES for b in LINE_NODES if a < b]
_SETS = [(s, n) for s, ns in LINE_SETS.items() for n in ns]


def line_scores(spark):
    edges = spark.createDataFrame(_EDGES, "src long, dst long, w double")
    return compact.graph_scores(edges, spark.createDataFrame(_SETS, "set_id long, node long"))


#: Of a set: the longest edge of its spanning tree is the least weight whose edges connect all its nodes.
_ICD = """
WITH RECURSIVE {0},
i AS (SELECT a.set_id, src, dst, w FROM e JOIN s a ON a.node = src JOIN s b ON b.node = dst AND b.set_id = a.set_id),
t AS (SELECT DISTINCT set_id, CAST(w AS DOUBLE) AS lim FROM i),
r(set_id, lim, node) AS (
  SELECT t.set_id, t.lim, (SELECT min(node) FROM s WHERE s.set_id = t.set_id) FROM t
  UNION SELECT r.set_id, r.lim, CASE WHEN i.src = r.node THEN i.dst ELSE i.src END FROM r JOIN i ON i.set_id = r.set_id AND i.w <= r.lim AND (i.src = r.node OR i.dst = r.node)),
k AS (SELECT set_id, lim FROM r GROUP BY set_id, lim HAVING count(DISTINCT node) = (SELECT count(*) FROM s WHERE s.set_id = r.set_id)),
icd AS (SELECT set_id, min(lim) AS icd FROM k GROUP BY set_id),
ecd AS (SELECT s.set_id, CAST(min(w) AS DOUBLE) AS ecd FROM s JOIN (SELECT src, dst, w FROM e UNION ALL SELECT dst, src, w FROM e) e ON e.src = s.node
        WHERE NOT EXISTS (SELECT 1 FROM s x WHERE x.set_id = s.set_id AND x.node = e.dst) GROUP BY s.set_id)
"""


#: A complete graph of the nations that have customers, by the differences of their mean balances (in cents), and node sets in it:
#: regions, fifths of the nations by balance, and the poorest nation alone.
_NATIONS = """pos AS (SELECT CAST(c_nationkey AS BIGINT) AS node, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) AS DOUBLE) / count(*) AS x FROM customer WHERE c_nationkey IS NOT NULL AND c_acctbal IS NOT NULL GROUP BY 1),
e AS (SELECT a.node AS src, b.node AS dst, abs(a.x - b.x) AS w FROM pos a JOIN pos b ON a.node < b.node),
s AS (SELECT CAST(n_regionkey + 1 AS BIGINT) AS set_id, node FROM pos JOIN nation ON node = n_nationkey
  UNION ALL SELECT CAST(10 + ntile(5) OVER (ORDER BY x, node) AS BIGINT), node FROM pos
  UNION ALL SELECT CAST(21 AS BIGINT), node FROM (SELECT node, row_number() OVER (ORDER BY x, node) AS r FROM pos) WHERE r = 1)"""


def nation_scores(spark, sf):
    known = table(spark, sf, "customer").where("c_nationkey IS NOT NULL AND c_acctbal IS NOT NULL")
    cents = F.sum(F.round(F.col("c_acctbal") * 100).cast("long")).cast("double")
    pos = materialise(known.groupBy(F.col("c_nationkey").cast("long").alias("node")).agg((cents / F.count("*")).alias("x")), "positions")
    a, b = pos.toDF("src", "x"), pos.toDF("dst", "y")
    edges = a.join(b, F.col("src") < F.col("dst")).select("src", "dst", F.abs(F.col("x") - F.col("y")).alias("w"))
    regions = pos.join(table(spark, sf, "nation"), F.col("node") == F.col("n_nationkey")).select((F.col("n_regionkey") + 1).cast("long").alias("set_id"), "node")
    w = Window.orderBy("x", "node")  # a row for each nation
    fifths = pos.select((F.ntile(5).over(w) + 10).cast("long").alias("set_id"), "node")
    poorest = pos.withColumn("r", F.row_number().over(w)).where("r = 1").select(F.lit(21).cast("long").alias("set_id"), "node")
    return compact.graph_scores(edges, regions.union(fifths).union(poorest))


@query("icd_graph", _ICD.format(_NATIONS) + "SELECT DISTINCT s.set_id, icd FROM s LEFT JOIN icd USING (set_id)")
def icd_graph(spark, sf):
    return nation_scores(spark, sf).select("set_id", "icd")


@query("ecd_graph", _ICD.format(_NATIONS) + "SELECT DISTINCT s.set_id, ecd FROM s LEFT JOIN ecd USING (set_id)")
def ecd_graph(spark, sf):
    return nation_scores(spark, sf).select("set_id", "ecd")


@query("compactness_graph", _ICD.format(_NATIONS) + "SELECT DISTINCT s.set_id, icd, ecd, round(ecd / icd, 6) AS compactness, coalesce(ecd / icd > 1, false) AS compact FROM s LEFT JOIN icd USING (set_id) LEFT JOIN ecd USING (set_id)")
def compactness_graph(spark, sf):
    return nation_scores(spark, sf).withColumn("compactness", F.round("compactness", 6))


def _bridge_sets(p):
    return p.df.where("truth <> 'noise'").select(F.when(F.col("truth") == "L", 1).otherwise(2).cast("long").alias("set_id"), F.col("pid").alias("node"))


@query("compactness_complete")
def compactness_complete(spark, sf):
    p = X.BRIDGE_SMALL.load(spark, sf)
    return compact.graph_scores(compact.complete_edges(p), _bridge_sets(p))


@query("compactness_delaunay")
def compactness_delaunay(spark, sf):
    p = X.BRIDGE_SMALL.load(spark, sf)
    return compact.graph_scores(compact.delaunay_edges(p), _bridge_sets(p))


_ECD_AFTER = ", nd AS (SELECT component AS cluster, s0 / CAST(n AS DOUBLE) AS c0, s1 / CAST(n AS DOUBLE) AS c1 FROM u JOIN comp USING (cell_key)) SELECT a.cluster, round(sqrt(min(pow(a.c0 - b.c0, 2) + pow(a.c1 - b.c1, 2))), 3) AS ecd FROM nd a JOIN nd b ON a.cluster <> b.cluster GROUP BY a.cluster"


@query("ecd_grid_after", _labelled(X.NESTED, 30_000, 2).rsplit(", lb AS", 1)[0] + _ECD_AFTER)
def ecd_grid_after(spark, sf):
    p = iterated(X.NESTED.load(spark, sf), 30_000, 2)
    comps = detect.components(p, 30_000, "cross")
    return compact.grid_score(compact.nodes_after(comps, 2), 2).where("ecd IS NOT NULL").select("cluster", F.round("ecd", 3).alias("ecd"))


#: Scores of nodes nd (cluster, id, n, c0, c1). The longest edge of a spanning tree is the least length whose edges connect
#: all nodes; it is at least the distance of the loneliest node to its nearest.
_SCORES = """, ie AS (SELECT a.cluster, a.id AS src, b.id AS dst, sqrt(pow(a.c0 - b.c0, 2) + pow(a.c1 - b.c1, 2)) AS w FROM nd a JOIN nd b ON a.cluster = b.cluster AND a.id <> b.id),
lone AS (SELECT cluster, max(w) AS w FROM (SELECT cluster, src, min(w) AS w FROM ie GROUP BY 1, 2) GROUP BY cluster),
lim AS (SELECT DISTINCT ie.cluster, ie.w AS lim FROM ie JOIN lone ON lone.cluster = ie.cluster AND ie.w >= lone.w AND ie.w <= 3 * lone.w),
hull(cluster, lim, id) AS (SELECT cluster, lim, id FROM lim JOIN (SELECT cluster, min(id) AS id FROM nd GROUP BY cluster) USING (cluster)
  UNION SELECT h.cluster, h.lim, ie.dst FROM hull h JOIN ie ON ie.cluster = h.cluster AND ie.src = h.id AND ie.w <= h.lim),
size AS (SELECT cluster, count(*) AS cells, CAST(sum(n) AS BIGINT) AS points FROM nd GROUP BY cluster),
icd AS (SELECT cluster, min(lim) AS icd FROM (SELECT cluster, lim, count(*) AS k FROM hull GROUP BY 1, 2) JOIN size USING (cluster) WHERE k = cells GROUP BY cluster),
ecd AS (SELECT a.cluster, sqrt(min(pow(a.c0 - b.c0, 2) + pow(a.c1 - b.c1, 2))) AS ecd FROM nd a JOIN nd b ON a.cluster <> b.cluster GROUP BY a.cluster)
SELECT cluster, cells, points, round(icd, 3) AS icd, round(ecd, 3) AS ecd, round(CASE WHEN icd > 0 THEN ecd / icd END, 6) AS compactness, coalesce(icd > 0 AND ecd / icd > 1, false) AS compact,
CASE WHEN ecd IS NULL THEN 'universe' WHEN icd IS NULL THEN 'singleton' WHEN icd = 0 THEN 'degenerate' ELSE 'ok' END AS flag
FROM size LEFT JOIN icd USING (cluster) LEFT JOIN ecd USING (cluster)"""


def rounded(scores):
    return scores.withColumns({"icd": F.round("icd", 3), "ecd": F.round("ecd", 3), "compactness": F.round("compactness", 6)})


_AFTER_NODES = ", nd AS (SELECT component AS cluster, cell_key AS id, n, s0 / CAST(n AS DOUBLE) AS c0, s1 / CAST(n AS DOUBLE) AS c1 FROM u JOIN comp USING (cell_key))"


@query("compactness_grid_after", _labelled(X.CUP, SIDE, 2).rsplit(", lb AS", 1)[0] + _AFTER_NODES + _SCORES)
def compactness_grid_after(spark, sf):
    p = iterated(X.CUP.load(spark, sf), SIDE, 2)
    return rounded(compact.grid_score(compact.nodes_after(detect.components(p, SIDE), 2), 2))


@query("compactness_after_twins")
def compactness_after_twins(spark, sf):
    p = iterated(X.NESTED.load(spark, sf), 30_000, 2)
    return compact.grid_score(compact.nodes_after(detect.components(p, 30_000), 2, merge_twins=True), 2)


_BEFORE = ", o AS (SELECT lb.cluster, p2.o0 AS x0, p2.o1 AS x1, p2.w FROM p2 JOIN lb USING (pid)), " + "oc AS (" + " UNION ALL ".join(
    f"SELECT {g} AS grid, cluster, {S.index(2, SIDE, g)}, x0, x1, w FROM o" for g in (0, 1)
) + f"), ow AS (SELECT grid, g0, g1, sum(w) AS n FROM oc GROUP BY 1, 2, 3), om AS (SELECT grid, CAST(sum(n) AS DOUBLE) / count(*) AS mean FROM ow GROUP BY grid), ok AS (SELECT grid, g0, g1 FROM ow JOIN om USING (grid) WHERE n >= mean * {S.THIRD}), nd AS (SELECT cluster, grid, g0, g1, CAST(sum(x0) AS DOUBLE) / sum(w) AS c0, CAST(sum(x1) AS DOUBLE) / sum(w) AS c1, CAST(sum(w) AS BIGINT) AS n FROM oc JOIN ok USING (grid, g0, g1) WHERE cluster IS NOT NULL GROUP BY ALL), ez AS (SELECT a.cluster, round(sqrt(min(pow(a.c0 - b.c0, 2) + pow(a.c1 - b.c1, 2))), 3) AS ecd FROM nd a JOIN nd b ON a.cluster <> b.cluster GROUP BY a.cluster) SELECT cluster, count(*) AS cells, CAST(sum(n) AS BIGINT) AS points, any_value(ecd) AS ecd FROM nd LEFT JOIN ez USING (cluster) GROUP BY cluster"


@query("compactness_grid_before", _labelled(X.CUP, SIDE, 2) + _BEFORE)
def compactness_grid_before(spark, sf):
    p, labels = labelled(spark, sf, X.CUP, SIDE, 2)
    scores = compact.grid_score(compact.nodes_before(p, labels, SIDE), 2)
    return scores.select("cluster", "cells", "points", F.round("ecd", 3).alias("ecd"))


_BEFORE_NODES = _BEFORE.split(", ez AS", 1)[0].replace("nd AS (SELECT cluster, grid", "nx AS (SELECT cluster, grid") + ", nd AS (SELECT *, row_number() OVER (ORDER BY cluster, grid, g0, g1) AS id FROM nx)"


@query("compactness_before_full", _labelled(X.CUP, SIDE, 2) + _BEFORE_NODES + _SCORES)
def compactness_before_full(spark, sf):
    p, labels = labelled(spark, sf, X.CUP, SIDE, 2)
    return rounded(compact.grid_score(compact.nodes_before(p, labels, SIDE), 2))


@query("compactness_before_centroid")
def compactness_before_centroid(spark, sf):
    p, labels = labelled(spark, sf, X.CUP, SIDE, 2)
    return compact.grid_score(compact.nodes_before_centroid(p, labels, detect.components(p, SIDE), SIDE), 2)


def _nested(spark, sf):
    return pipeline.run(X.NESTED.load(spark, sf), pipeline.Config(shares=[0.02, 0.1], threads=2))


@query("multiscale_clusters")
def multiscale_clusters(spark, sf):
    return _nested(spark, sf).clusters


@query("select_threshold")
def select_threshold(spark, sf):
    return _nested(spark, sf).kept


#: Clusters by their points, for the inclusion tree (fixed values of the worked example).
MEMBERS = {"a": range(0, 4), "b": range(4, 8), "c": range(0, 8), "d": range(10, 13), "e": range(0, 14), "x": range(7, 11)}
_MEMBERS = [(k, i) for k, v in MEMBERS.items() for i in v]
_M = f"m(node, pid) AS (VALUES {', '.join(map(str, _MEMBERS))}), z AS (SELECT node, count(*) AS size FROM m GROUP BY node), o AS (SELECT a.node AS a, b.node AS b, count(*) AS common FROM m a JOIN m b ON a.pid = b.pid AND a.node <> b.node GROUP BY 1, 2), q AS (SELECT o.*, x.size AS size_a, y.size AS size_b FROM o JOIN z x ON x.node = a JOIN z y ON y.node = b) "


def members(spark):
    return spark.createDataFrame(_MEMBERS, "node string, pid long")


#: Overlapping sets of documents: all, by language, all but English, by the form of the source's name, by both.
_DOC_SETS = {True: "string_split({0}, '|')", False: "split({0}, '[|]')"}
_DOC_NODES = ("'all|' || coalesce(lang, 'none') || '|' || CASE WHEN coalesce(lang, 'none') = 'en' THEN 'all' ELSE 'other' END || '|' || CASE WHEN length(coalesce(source, '')) > 4 THEN 'long' ELSE 'short' END"
              " || '|' || coalesce(lang, 'none') || ' ' || CASE WHEN length(coalesce(source, '')) > 4 THEN 'long' ELSE 'short' END")  # fmt: skip
_DOC_MEMBERS = f"m AS (SELECT DISTINCT node, pid, n_chars FROM (SELECT unnest({_DOC_SETS[True].format(_DOC_NODES)}) AS node, doc_id AS pid, n_chars FROM documents)), z AS" + _M.split("), z AS", 1)[1]


def document_members(spark, sf):
    docs = table(spark, sf, "documents").selectExpr("doc_id AS pid", "n_chars", f"explode({_DOC_SETS[False].format(_DOC_NODES)}) AS node").distinct()
    return materialise(docs, "members")


@query("cluster_tree", "WITH " + _DOC_MEMBERS + "SELECT node, size, parent FROM z LEFT JOIN (SELECT a AS node, b AS parent FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY size_b, b DESC) AS r FROM q WHERE common >= size_a AND (size_b > size_a OR (size_b = size_a AND b < a))) WHERE r = 1) USING (node)")
def cluster_tree(spark, sf):
    return select.tree(document_members(spark, sf))


@query("tree_crossings", "WITH " + _M + "SELECT a, b, common FROM q WHERE a < b AND common < size_a AND common < size_b")
def tree_crossings(spark, sf):
    return select.crossings(members(spark))


#: Of crossing clusters the heavier stays; of all sets of disjoint clusters that are left, the heaviest.
_COVER = (
    "WITH RECURSIVE " + _DOC_MEMBERS + ", v AS (SELECT node, CAST(sum(n_chars) AS DOUBLE) / count(*) / sqrt(CAST(sum(n_chars * n_chars) AS DOUBLE) / count(*)) AS compactness FROM m GROUP BY node), h AS (SELECT node, size * compactness AS weight FROM z JOIN v USING (node)), "
    "x AS (SELECT a AS node, list(b) AS xs FROM q WHERE common < size_a AND common < size_b GROUP BY a), r AS (SELECT node, coalesce(xs, CAST([] AS VARCHAR[])) AS xs, row_number() OVER (ORDER BY weight DESC, node) AS i FROM h LEFT JOIN x USING (node)), "
    "st AS (SELECT CAST(0 AS BIGINT) AS i, CAST([] AS VARCHAR[]) AS names UNION ALL SELECT r.i, CASE WHEN list_has_any(names, xs) THEN names ELSE list_append(names, node) END FROM st JOIN r ON r.i = st.i + 1), "
    "k AS (SELECT node, weight, row_number() OVER (ORDER BY node) - 1 AS i FROM h WHERE list_contains((SELECT arg_max(names, i) FROM st), node)), "
    "m2 AS (SELECT s FROM range(1 << (SELECT CAST(count(*) AS INTEGER) FROM k)) t(s)), c AS (SELECT s, node, weight FROM m2 JOIN k ON (s >> i) & 1 = 1), "
    "bad AS (SELECT DISTINCT x.s FROM c x JOIN c y ON x.s = y.s JOIN q ON q.a = x.node AND q.b = y.node), "
    "w AS (SELECT s, sum(weight) AS weight FROM c WHERE s NOT IN (SELECT s FROM bad) GROUP BY s) SELECT node FROM c WHERE s = (SELECT arg_max(s, weight) FROM w)"
)


@query("flat_cover", _COVER)
def flat_cover(spark, sf):
    found = document_members(spark, sf)
    value = F.sum("n_chars").cast("double") / F.count("*") / F.sqrt(F.sum(F.col("n_chars") * F.col("n_chars")).cast("double") / F.count("*"))  # even lengths
    return select.flat(found.select("node", "pid"), found.groupBy("node").agg(value.alias("compactness")))


@query("nested_tree")
def nested_tree(spark, sf):
    """The inclusion tree of a run over two scales."""
    return _nested(spark, sf).tree


@query("nested_cover")
def nested_cover(spark, sf):
    """Its cover by disjoint clusters, with their points."""
    result = _nested(spark, sf)
    sizes = result.members.groupBy("node").agg(F.count("*").alias("points"))
    return pipeline.cover(result).join(sizes, "node")


@query("unify_algorithms")
def unify_algorithms(spark, sf):
    p = X.BRIDGE.load(spark, sf)
    own = labelled(spark, sf, X.BRIDGE, 50_000, 1)[1].select("pid", "cluster")
    return select.unify(p, {"own": own, "kmeans": others.kmeans(p, 2)}, 0.05, 1.0)


@query("tune_params")
def tune_params(spark, sf):
    return pipeline.tune(X.NESTED.load(spark, sf), [0.02, 0.03], [None, 0.5])


@query("clusterer_transform")
def clusterer_transform(spark, sf):
    p = X.NESTED.load(spark, sf)
    return pipeline.MultiScaleShrinkClusterer(pipeline.Config(shares=[0.03], threads=1)).fit(p).transform(p)


def flagship(spark, sf):
    """Clusters of the documents' letter shares over the scales that their histograms vote for."""
    result = pipeline.run(X.DOCS2.load(spark, sf), pipeline.Config(s_n=2, threads=2))
    return result.clusters.select("scale_id", "side", "cluster", "cells", "points", "icd", "ecd", "compactness", "compact", "flag")


query("pipeline_documents")(flagship)


def spread(spark, sf, fixture):
    """A fixture's features over the whole of [0,1): percentiles of 1 and 99, then micro-units."""
    given = fixture.load(spark, sf)
    p = normalise(given.on(materialise(given.df, "features")), "clip").fixed()  # read for the percentiles and again to be scaled
    return p.on(materialise(p.df, "spread"))


def _accuracy(name, fixture, share, how):
    def run(spark, sf):
        p = spread(spark, sf, fixture)
        labels, _, _ = select.one_scale(p, share, 0)
        return experiments.accuracy(p, labels, how)

    query(name)(run)


#: Sides of the three labelled sets, as shares of 1.
SIDE13, SIDE7, SIDE16 = 0.3, 0.26, 0.3
_accuracy("accuracy_documents13", X.DOCS13, SIDE13, "greedy")
_accuracy("accuracy_labelled7", X.DOCS7, SIDE7, "per_class_best")
_accuracy("accuracy_documents16", X.DOCS16, SIDE16, "greedy")


@query("agreement_with_without")
def agreement_with_without(spark, sf):
    """The three labelled sets clustered with and without the pull: agreement with the classes, and clusters found."""
    out = None
    for name, fixture, share in (("documents13", X.DOCS13, SIDE13), ("labelled7", X.DOCS7, SIDE7), ("documents16", X.DOCS16, SIDE16)):
        p = spread(spark, sf, fixture)
        for pulled in (True, False):
            labels, _, _ = select.one_scale(p, share, 0, select.Settings(pulled=pulled))
            one = measures.agreement(p.df.select("pid", "truth").join(labels, "pid", "left")).crossJoin(labels.agg(F.count_distinct("cluster").alias("clusters")))
            one = one.withColumns({"data": F.lit(name), "pulled": F.lit(pulled)})
            out = one if out is None else out.unionByName(one)
    return out


@query("accuracy_embeddings_control")
def accuracy_embeddings_control(spark, sf):
    p = X.Vectors(4).load(spark, sf)
    labels, _, _ = select.one_scale(p, 0.25, 0)
    return measures.agreement(p.df.select("pid", "truth").join(labels, "pid", "left"))


@query("workload_cup")
def workload_cup(spark, sf):
    p = X.CUP.load(spark, sf)
    labels, _, _ = select.one_scale(p, 0.1, 0)
    return experiments.accuracy(p.on(p.df.where("truth <> 'noise'")), labels)


@query("workload_densities")
def workload_densities(spark, sf):
    p = X.DENSITIES.load(spark, sf)
    out = None
    for i, share in enumerate((0.05, 0.25)):
        labels, _, _ = select.one_scale(p, share, i)
        one = experiments.accuracy(p, labels, "per_class_best").withColumn("side", F.lit(share))
        out = one if out is None else out.unionByName(one)
    return out


@query("agglomerate_cup")
def agglomerate_cup(spark, sf):
    return representative.fit(X.CUP.load(spark, sf), 2, 0.3, 10)


def _agglomerated(name, fixture, k, alpha, r, share=None):
    """Classes against clusters of representative points; with a side, on the given and on the pulled points."""

    def run(spark, sf):
        p = spread(spark, sf, fixture)
        one = lambda q: experiments.accuracy(q, representative.fit(q, k, alpha, r), "per_class_best")
        return one(p) if share is None else experiments.with_and_without(p, one, share)

    query(name)(run)


#: Numbers of clusters, alpha and r as published for the three labelled sets.
_agglomerated("agglomerate_docs", X.DOCS13, 3, 0.3, 30)
_agglomerated("agglomerate_labelled7_k5", X.DOCS7, 5, 0.2, 30)
_agglomerated("agglomerate_labelled7_k8", X.DOCS7, 8, 0.2, 30)
_agglomerated("agglomerate_documents16", X.DOCS16, 10, 0.4, 50)
_agglomerated("with_without_agglomerate", X.DOCS13, 3, 0.3, 30, SIDE13)
_agglomerated("with_without_agglomerate7", X.DOCS7, 5, 0.2, 30, SIDE7)

ALPHAS, REPRESENTATIVES = [i / 10 for i in range(11)], [5, 10, 20, 30, 40, 50]


@query("agglomerate_sweep")
def agglomerate_sweep(spark, sf):
    return representative.sweep(spread(spark, sf, X.DOCS13), 3, ALPHAS, REPRESENTATIVES)


@query("agglomerate_sweep_best")
def agglomerate_sweep_best(spark, sf):
    """The options that agree best with the classes."""
    return agglomerate_sweep(spark, sf).orderBy(F.desc("rand"), "alpha", "r").limit(5)


def _valleys(name, fixture, min_pts, share=None):
    """Valleys that hold a fiftieth of the points at least, below the height that a tenth of the points exceed, against the classes."""

    def count(p):
        ordering = materialise(reachability.order(p, 4_000_000, min_pts), "ordering")
        level = ordering.agg(F.percentile_approx("reach", 0.9, 100_000)).first()[0] or 0.0
        n = ordering.count()
        found = reachability.extract(ordering, level, max(2, n // 50)).where("cluster IS NOT NULL").agg(F.count_distinct("cluster").alias("clusters"))
        return found.crossJoin(measures.sharpness(ordering, level)).crossJoin(p.df.agg(F.count_distinct("truth").alias("classes")))

    def run(spark, sf):
        p = spread(spark, sf, fixture)
        return count(p) if share is None else experiments.with_and_without(p, count, share)

    query(name)(run)


_valleys("valleys_documents13", X.DOCS13, 10)
_valleys("valleys_labelled7", X.DOCS7, 10)
_valleys("valleys_documents16", X.DOCS16, 100)
_valleys("with_without_valleys13", X.DOCS13, 10, SIDE13)
_valleys("with_without_valleys16", X.DOCS16, 100, SIDE16)


_CORE = f"WITH f AS ({X.DOCS2.sql()}), d AS (SELECT a.pid, sqrt(pow(CAST(a.x0 - b.x0 AS DOUBLE), 2) + pow(CAST(a.x1 - b.x1 AS DOUBLE), 2)) AS d, b.pid AS q FROM f a JOIN f b ON pow(CAST(a.x0 - b.x0 AS DOUBLE), 2) + pow(CAST(a.x1 - b.x1 AS DOUBLE), 2) <= 900000000e0), r AS (SELECT pid, d, row_number() OVER (PARTITION BY pid ORDER BY d, q) AS k FROM d) SELECT f.pid, round(r.d, 3) AS core FROM f LEFT JOIN r ON r.pid = f.pid AND r.k = 10"


@query("core_distance", _CORE)
def core_distance(spark, sf):
    return reachability.core_distance(X.DOCS2.load(spark, sf), 30_000, 10).select("pid", F.round("core", 3).alias("core"))


def _ordered(name, fixture, min_pts):
    query(name)(lambda spark, sf: reachability.order(spread(spark, sf, fixture), 4_000_000, min_pts))


_ordered("reachability_order", X.DOCS13, 10)
_ordered("reachability_order7", X.DOCS7, 10)
_ordered("reachability_order16", X.DOCS16, 100)


@query("reachability_extract")
def reachability_extract(spark, sf):
    return reachability.extract(reachability.order(spread(spark, sf, X.DOCS2), 100_000, 10), 25_000, 20)


_CUT = (
    f"WITH RECURSIVE f AS ({X.DOCS2.sql()}), d AS (SELECT a.pid AS src, b.pid AS dst FROM f a JOIN f b ON pow(CAST(a.x0 - b.x0 AS DOUBLE), 2) + pow(CAST(a.x1 - b.x1 AS DOUBLE), 2) <= 100000000e0), "
    f"u AS (SELECT src AS cell_key FROM d GROUP BY src HAVING count(*) >= 10), ed AS (SELECT src, dst FROM d WHERE src < dst AND src IN (FROM u) AND dst IN (FROM u)), {S.components()}, "
    "large AS (SELECT component FROM comp GROUP BY component HAVING count(*) >= 20) "
    "SELECT f.pid, large.component AS cluster FROM f LEFT JOIN comp ON comp.cell_key = f.pid LEFT JOIN large USING (component)"
)


@query("reachability_tree_cut", _CUT)
def reachability_tree_cut(spark, sf):
    """The valleys of an ordering at a level by a spanning tree, which has no limit on points."""
    tree, cores = reachability.spanning(X.DOCS2.load(spark, sf), 30_000, 10)
    return reachability.cut(tree, cores, 10_000, 20)


@query("reachability_tree_cut13")
def reachability_tree_cut13(spark, sf):
    tree, cores = reachability.spanning(spread(spark, sf, X.DOCS13), 500_000, 10)
    return reachability.cut(tree, cores, 400_000, 2)


@query("feature_tree_cf", f"WITH f AS ({X.DOCS2.sql()}) SELECT CAST(count(*) AS DOUBLE) AS n, round(sum(CAST(x0 AS DOUBLE) / 1000000e0), 4) AS ls0, round(sum(CAST(x1 AS DOUBLE) / 1000000e0), 4) AS ls1, round(sum(pow(x0 / 1000000e0, 2) + pow(x1 / 1000000e0, 2)), 4) AS ss FROM f")
def feature_tree_cf(spark, sf):
    e = feature_tree.entries(doubles(X.DOCS2.load(spark, sf)), 0.02)
    return e.agg(F.sum("n").alias("n"), F.round(F.sum(F.get("ls", F.lit(0))), 4).alias("ls0"), F.round(F.sum(F.get("ls", F.lit(1))), 4).alias("ls1"), F.round(F.sum("ss"), 4).alias("ss"))


@query("feature_tree_docs")
def feature_tree_docs(spark, sf):
    return measures.sizes(feature_tree.fit(doubles(spread(spark, sf, X.DOCS7)), 0.2, 8))


@query("kmeans_control")
def kmeans_control(spark, sf):
    p = spread(spark, sf, X.DOCS13)
    return experiments.accuracy(p, others.kmeans(p, 3))


@query("hill_climb_attractors")
def hill_climb_attractors(spark, sf):
    p = others.hill_climb(X.BRIDGE.load(spark, sf), 60_000, 3)
    return measures.extent(p.df, p.xs)


@query("with_without_order")
def with_without_order(spark, sf):
    return experiments.with_and_without(spread(spark, sf, X.DOCS13), lambda q: measures.sharpness(reachability.order(q, 4_000_000, 10), 400_000), SIDE13)


@query("with_without_feature_tree")
def with_without_feature_tree(spark, sf):
    return experiments.with_and_without(spread(spark, sf, X.DOCS7), lambda q: measures.sizes(feature_tree.fit(doubles(q), 0.2, 8)), SIDE7)


@query("validity_overall")
def validity_overall(spark, sf):
    labels = labelled(spark, sf, X.BRIDGE, 50_000, 1)[1]
    a = measures.overall_scatter_density(labels, ["x0", "x1"]).select(F.lit("scatter_density").alias("index"), "validity")
    return a.unionByName(measures.overall_fuzzy(labels, ["x0", "x1"]).select(F.lit("fuzzy").alias("index"), "validity"))


_SIZES = [(1, 10), (2, 4)], [(1, 9), (2, 5), (3, 2)]


@query("size_distance", f"SELECT CAST(sum(abs(coalesce(a.size, 0) - coalesce(b.size, 0))) AS BIGINT) AS distance FROM (VALUES {', '.join(map(str, _SIZES[0]))}) a(rank, size) FULL JOIN (VALUES {', '.join(map(str, _SIZES[1]))}) b(rank, size) USING (rank)")
def size_distance(spark, sf):
    return measures.size_distance(*(spark.createDataFrame(x, "rank int, size long") for x in _SIZES))


@query("scaling_cells")
def scaling_cells(spark, sf):
    """Cells, dense cells and neighbour pairs of the even load as the side shrinks: what the costs depend on."""
    out = None
    for share in (0.25, 0.125, 0.0625):
        p = X.EVEN3.load(spark, sf)
        c = grid.cells(p, p.side(share))
        e = grid.dense(c)
        pairs = grid.neighbours(e, 3)
        one = c.agg(F.count("*").alias("cells"), F.sum("n").alias("points")).crossJoin(e.agg(F.count("*").alias("dense_cells"))).crossJoin(pairs.agg(F.count("*").alias("pairs"))).withColumn("side", F.lit(share))
        out = one if out is None else out.unionByName(one)
    return out

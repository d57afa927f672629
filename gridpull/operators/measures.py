"""Accuracy and cost: contingency, precision and recall, pairing, tables, sizes, sharpness, agreement."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def contingency(labels: DataFrame, cluster: str = "cluster", truth: str = "truth") -> DataFrame:
    """cluster, truth, n, cluster_n, truth_n. Class sizes count outliers (null clusters) too; the rows name real clusters only."""
    n = labels.where(F.col(truth).isNotNull()).groupBy(F.col(cluster).alias("cluster"), F.col(truth).alias("truth")).agg(F.count("*").alias("n"))
    n = n.withColumn("cluster_n", F.sum("n").over(Window.partitionBy("cluster"))).withColumn("truth_n", F.sum("n").over(Window.partitionBy("truth")))
    return n.where("cluster IS NOT NULL")


def precision_recall(table: DataFrame) -> DataFrame:
    """The contingency with precision, recall and their harmonic mean f."""
    p, r = F.col("n") / F.col("cluster_n"), F.col("n") / F.col("truth_n")
    return table.withColumns({"precision": p, "recall": r, "f": 2 * F.col("n") / (F.col("cluster_n") + F.col("truth_n"))})


def match(pr: DataFrame, how: str = "greedy", least_p: float = 0.0, least_r: float = 0.0) -> DataFrame:
    """truth and the cluster that corresponds to it.

    ``greedy``: pairs by falling f, each class and cluster once (classes and clusters are a bounded
    number); ``per_class_best``: each class its best f, clusters may serve several classes;
    ``threshold``: the best f among pairs of at least the given precision and recall.
    """
    if how == "greedy":
        rows = sorted(pr.collect(), key=lambda r: (-r["f"], str(r["truth"]), r["cluster"]))
        classes, clusters, out = set(), set(), []
        for r in rows:
            if r["truth"] not in classes and r["cluster"] not in clusters:
                classes.add(r["truth"])
                clusters.add(r["cluster"])
                out.append(r)
        return pr.sparkSession.createDataFrame(out, pr.schema)
    if how == "threshold":
        pr = pr.where((F.col("precision") >= least_p) & (F.col("recall") >= least_r))
    w = Window.partitionBy("truth").orderBy(F.desc("f"), F.asc("cluster"))
    return pr.withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")


def table(matched: DataFrame, labels: DataFrame, truth: str = "truth") -> DataFrame:
    """One row a class: size, cluster size, overlap, precision and recall in per cent; null where no cluster corresponds."""
    sizes = labels.where(F.col(truth).isNotNull()).groupBy(F.col(truth).alias("truth")).agg(F.count("*").alias("class_size"))
    m = matched.select("truth", "cluster", F.col("cluster_n").alias("cluster_size"), F.col("n").alias("overlap"), F.round(100 * F.col("precision"), 2).alias("precision_pct"), F.round(100 * F.col("recall"), 2).alias("recall_pct"))
    return sizes.join(m, "truth", "left")


def sizes(labels: DataFrame, cluster: str = "cluster") -> DataFrame:
    """rank, size of clusters, largest first."""
    n = labels.where(F.col(cluster).isNotNull()).groupBy(cluster).agg(F.count("*").alias("size"))
    return n.select(F.row_number().over(Window.orderBy(F.desc("size"), F.asc(cluster))).alias("rank"), "size")


def size_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """Sum of the differences of two lists of sorted sizes (rank, size)."""
    j = a.select("rank", F.col("size").alias("x")).join(b.select("rank", F.col("size").alias("y")), "rank", "full")
    return j.agg(F.sum(F.abs(F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0)))).alias("distance"))


def sharpness(ordering: DataFrame, level: float) -> DataFrame:
    """valleys, peak and valley height and their ratio of a reachability ordering (ord, reach)."""
    high = F.col("reach").isNull() | (F.col("reach") > level)
    starts = ordering.withColumn("high", high).withColumn("before", F.lag("high").over(Window.orderBy("ord")))
    return starts.agg(F.count_if(~F.col("high") & F.coalesce("before", F.lit(True))).alias("valleys"), F.avg(F.when(F.col("high"), F.col("reach"))).alias("peak"), F.avg(F.when(~F.col("high"), F.col("reach"))).alias("valley")).withColumn("ratio", F.col("peak") / F.col("valley"))


def agreement(labels: DataFrame, cluster: str = "cluster", truth: str = "truth") -> DataFrame:
    """purity, adjusted Rand index, normalised mutual information, noise share (null clusters are single points for the Rand index)."""
    t = contingency(labels, cluster, truth)
    pairs = lambda c: F.col(c) * (F.col(c) - 1) / 2
    cells = t.agg(F.sum(pairs("n")).alias("ij"), F.sum("n").alias("inside"), F.sum(F.col("n") * F.log(F.col("n"))).alias("hij"))
    rows = t.select("cluster", "cluster_n").distinct().agg(F.sum(pairs("cluster_n")).alias("a"), F.sum(F.col("cluster_n") * F.log(F.col("cluster_n"))).alias("ha"))
    total = labels.where(F.col(truth).isNotNull()).groupBy(truth).agg(F.count("*").alias("truth_n"))
    cols = total.agg(F.sum(pairs("truth_n")).alias("b"), F.sum("truth_n").alias("all_n"))
    inside = t.groupBy("truth").agg(F.sum("n").alias("tn")).agg(F.sum(F.col("tn") * F.log(F.col("tn"))).alias("hb"))
    best = t.groupBy("cluster").agg(F.max("n").alias("m")).agg(F.sum("m").alias("pure"))
    one = cells.crossJoin(rows).crossJoin(cols).crossJoin(inside).crossJoin(best)
    n = F.col("inside")
    expected = F.col("a") * F.col("b") / (F.col("all_n") * (F.col("all_n") - 1) / 2)
    ari = (F.col("ij") - expected) / ((F.col("a") + F.col("b")) / 2 - expected)
    h = lambda c: F.log(n) - F.col(c) / n
    mutual = h("ha") + h("hb") - h("hij")
    nmi = F.when(h("ha") + h("hb") > 0, 2 * mutual / (h("ha") + h("hb")))
    return one.select((F.col("pure") / n).alias("purity"), ari.alias("adjusted_rand"), nmi.alias("normalised_mutual_information"), (1 - n / F.col("all_n")).alias("noise_share"))


def extent(points: DataFrame, xs: list[str], by: str = "truth") -> DataFrame:
    """Bounding box and mean square radius of each class: how far a pull has drawn it in."""
    centre = points.groupBy(by).agg(*(F.avg(x).alias(f"c_{x}") for x in xs))
    square = sum((F.pow(F.col(x) - F.col(f"c_{x}"), 2) for x in xs), F.lit(0.0))
    return points.join(centre, by).groupBy(by).agg(F.count("*").alias("points"), *(F.min(x).alias(f"lo_{x}") for x in xs), *(F.max(x).alias(f"hi_{x}") for x in xs), F.avg(square).alias("radius2"))


def overall_scatter_density(labels: DataFrame, xs: list[str], cluster: str = "cluster") -> DataFrame:
    """Validity of a whole clustering: mean scatter within clusters against all, plus density between centres against density at them."""
    inside = labels.where(F.col(cluster).isNotNull())
    every = inside.agg(*(F.var_pop(x).alias(f"v_{x}") for x in xs))
    own = inside.groupBy(cluster).agg(*(F.var_pop(x).alias(f"w_{x}") for x in xs), *(F.avg(x).alias(f"c_{x}") for x in xs))
    norm = lambda p: F.sqrt(sum((F.pow(F.col(f"{p}_{x}"), 2) for x in xs), F.lit(0.0)))
    scatter = own.crossJoin(F.broadcast(every)).agg(F.avg(norm("w") / norm("v")).alias("scatter"), F.count("*").alias("k"), (F.sqrt(F.sum(norm("w"))) / F.count("*")).alias("reach"))
    a = own.select(F.col(cluster).alias("a"), *(F.col(f"c_{x}").alias(f"a_{x}") for x in xs))
    b = own.select(F.col(cluster).alias("b"), *(F.col(f"c_{x}").alias(f"b_{x}") for x in xs))
    pairs = a.join(b, F.col("a") < F.col("b"))
    near = lambda p: F.count_if(F.sqrt(sum((F.pow(F.col(x) - p(x), 2) for x in xs), F.lit(0.0))) <= F.col("reach"))
    counted = inside.crossJoin(F.broadcast(pairs)).crossJoin(F.broadcast(scatter)).groupBy("a", "b").agg(near(lambda x: (F.col(f"a_{x}") + F.col(f"b_{x}")) / 2).alias("middle"), near(lambda x: F.col(f"a_{x}")).alias("at_a"), near(lambda x: F.col(f"b_{x}")).alias("at_b"))
    between = counted.agg(F.coalesce(F.avg(F.col("middle") / F.greatest("at_a", "at_b", F.lit(1))), F.lit(0.0)).alias("between"))
    return scatter.crossJoin(between).select("k", "scatter", "between", (F.col("scatter") + F.col("between")).alias("validity"))


def overall_fuzzy(labels: DataFrame, xs: list[str], cluster: str = "cluster") -> DataFrame:
    """Validity of a whole clustering: mean squared distance to the own centre over the least squared distance of centres."""
    inside = labels.where(F.col(cluster).isNotNull())
    own = inside.groupBy(cluster).agg(*(F.avg(x).alias(f"c_{x}") for x in xs))
    spread = inside.join(F.broadcast(own), cluster).agg(F.avg(sum((F.pow(F.col(x) - F.col(f"c_{x}"), 2) for x in xs), F.lit(0.0))).alias("spread"))
    a, b = own.alias("a"), own.alias("b")
    apart = a.join(b, F.col(f"a.{cluster}") < F.col(f"b.{cluster}")).agg(F.min(sum((F.pow(F.col(f"a.c_{x}") - F.col(f"b.c_{x}"), 2) for x in xs), F.lit(0.0))).alias("apart"))
    return spread.crossJoin(apart).select("spread", "apart", (F.col("spread") / F.col("apart")).alias("validity"))


#: Published sizes (class, cluster, overlap) by table and class, for recomputing the printed ratios (fixed values).
PUBLISHED = {
    1: [(59, 53, 53), (71, 52, 51), (48, 46, 43)],
    2: [(59, 72, 54), (71, 50, 41), (48, 46, 26)],
    3: [(143, 135, 130), (77, 22, 22), (52, 68, 43), (35, 49, 32), (20, 11, 10)],
    4: [(143, 120, 115), (77, 67, 41), (52, 32, 30), (5, 3, 3)],
    5: [(1143, 1098, 1094), (1144, 1179, 1084), (1055, 629, 625), (1056, 1051, 1046), (1055, 480, 480), (1055, 833, 606), (1143, 2379, 709), (1055, 2379, 1049), (1144, 2376, 1132), (1142, 2376, 912)],
    6: [(1143, 897, 897), (1144, 758, 715), (1055, 462, 461), (1056, 835, 835), (1055, 125, 125), (1055, 28, 28), (1143, 4121, 816), (1055, 4121, 885), (1144, 4121, 954), (1142, 4121, 780)],
    7: [(59, 48, 48), (71, 43, 43), (48, 29, 28)],
    8: [(143, 109, 105), (77, 72, 44), (52, 36, 34), (20, 4, 4)],
}

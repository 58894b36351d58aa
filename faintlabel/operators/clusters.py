"""Impurity, objective, seeds and splits of clustered rows as DataFrame operators (SURVEY B, C).

A clustered table has (chunk_id, cluster_id, pos, y_obs, f); y_obs 0 is unlabelled and counts as a class of its own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from faintlabel.functions.portable import uniform

KEYS = ["chunk_id", "cluster_id"]


def sq_dist(a: Column, b: Column, dims: int) -> Column:
    """Unrolled, so that it stays in generated code."""
    out = F.lit(0.0)
    for j in range(dims):
        out = out + (a[j] - b[j]) * (a[j] - b[j])
    return out


def mean_vector(f: str, dims: int) -> Column:
    return F.array(*(F.avg(F.col(f)[j]) for j in range(dims)))


def grid_clusters(df: DataFrame, cuts: int = 3) -> DataFrame:
    """A clustering that SQL can write down: cells of the first two features."""
    cell = lambda j: F.least(F.floor(F.col("f")[j] * cuts), F.lit(cuts - 1)).cast("int")
    return df.withColumn("cluster_id", cell(0) * cuts + cell(1))


def centroids(clustered: DataFrame, dims: int) -> DataFrame:
    return clustered.groupBy(*KEYS).agg(F.count("*").alias("n"), mean_vector("f", dims).alias("mu"))


def dispersion(clustered: DataFrame, dims: int) -> DataFrame:
    d = clustered.join(centroids(clustered, dims), KEYS).withColumn("d", sq_dist(F.col("f"), F.col("mu"), dims))
    return d.groupBy(*KEYS).agg(F.count("*").alias("n"), F.sum("d").alias("dispersion"), F.avg("d").alias("mean_dispersion"), (F.count("*") * F.avg("d")).alias("weight"))


def dissimilarity_count(clustered: DataFrame) -> DataFrame:
    """dc: rows of the same cluster with another class."""
    all_rows, own = Window.partitionBy(*KEYS), Window.partitionBy(*KEYS, "y_obs")
    return clustered.withColumn("dc", F.count("*").over(all_rows) - F.count("*").over(own))


def impurity(clustered: DataFrame) -> DataFrame:
    """n, aggregated dissimilarity count, entropy, Gini and their product per cluster."""
    c = clustered.groupBy(*KEYS, "y_obs").agg(F.count("*").alias("c"))
    n = F.sum("c").over(Window.partitionBy(*KEYS))
    p = F.col("c") / F.col("n")
    out = c.withColumn("n", n).groupBy(*KEYS).agg(
        F.max("n").alias("n"),
        (F.max("n") * F.max("n") - F.sum(F.col("c") * F.col("c"))).alias("adc"),
        F.sum(-p * F.log(p)).alias("entropy"),
        (1 - F.sum(p * p)).alias("gini"),
    )
    return out.withColumn("compound", F.col("adc") * F.col("entropy"))


def penalised_objective(clustered: DataFrame, dims: int) -> DataFrame:
    j = dispersion(clustered, dims).select(*KEYS, "dispersion").join(impurity(clustered).select(*KEYS, "compound"), KEYS)
    return j.groupBy("chunk_id").agg(F.sum("dispersion").alias("dispersion"), F.sum(F.col("dispersion") * (1 + F.col("compound"))).alias("objective"))


def seed_quota(df: DataFrame, k: int, quota: str = "proportional") -> DataFrame:
    """Seeds per chunk and class that add up to k (or to the classes, if those are more): largest remainders, at least one each.

    What the least of one takes too much is taken back one by one from the
    class that is furthest above its share.
    """
    n = df.where("y_obs > 0").groupBy("chunk_id", "y_obs").agg(F.count("*").alias("n_lab"))
    chunk = Window.partitionBy("chunk_id")
    share = F.lit(float(k)) * F.col("n_lab") / F.sum("n_lab").over(chunk) if quota == "proportional" else F.lit(float(k)) / F.count("*").over(chunk)
    n = n.withColumn("share", share).withColumn("base", F.greatest(F.floor(F.col("share") + 1e-9), F.lit(1)).cast("long"))
    n = n.withColumn("left", F.greatest(F.lit(k).cast("long"), F.count("*").over(chunk)) - F.sum("base").over(chunk))
    rank = F.row_number().over(chunk.orderBy(F.desc(F.round(F.col("share") - F.floor(F.col("share") + 1e-9), 9)), "y_obs"))
    n = n.withColumn("more", (rank <= F.col("left")).cast("long"))
    # One row for each seed that could be taken back, at most k a chunk.
    back = n.where("left < 0 and base > 1").select("chunk_id", "y_obs", "share", "base", "left", F.explode(F.sequence(F.lit(1), F.col("base") - 1)).alias("t"))
    turn = F.row_number().over(chunk.orderBy(F.desc(F.round(F.col("base") - F.col("t") + 1 - F.col("share"), 9)), F.desc("y_obs")))
    back = back.withColumn("turn", turn).where("turn <= -left").groupBy("chunk_id", "y_obs").agg(F.count("*").alias("less"))
    n = n.join(back, ["chunk_id", "y_obs"], "left")
    return n.withColumn("k_c", F.col("base") + F.col("more") - F.coalesce("less", F.lit(0))).select("chunk_id", "y_obs", "n_lab", "k_c")


def seed_fill(df: DataFrame, k: int, seed: str = "seed") -> DataFrame:
    """(chunk_id, pos): the random unlabelled rows that take the place of seeds that the labelled rows are too few for."""
    short = seed_quota(df, k).groupBy("chunk_id").agg(F.sum(F.greatest(F.col("k_c") - F.col("n_lab"), F.lit(0))).alias("short"))
    rank = F.row_number().over(Window.partitionBy("chunk_id").orderBy(uniform(seed, F.col("pos")), "pos"))
    return df.where("y_obs = 0").select("chunk_id", "pos").withColumn("r", rank).join(short, "chunk_id").where("r <= short").select("chunk_id", "pos")


def purity_test(clustered: DataFrame) -> DataFrame:
    """Clusters with whether all their rows are of one class, or all unlabelled."""
    return clustered.groupBy(*KEYS).agg((F.min("y_obs") == F.max("y_obs")).alias("pure"))


def cluster_advice(df: DataFrame, k: int) -> DataFrame:
    """Per chunk the classes seen, clusters to use at least for them, and the advised range."""
    c = df.where("y_obs > 0").groupBy("chunk_id").agg(F.countDistinct("y_obs").alias("classes"))
    return c.select("chunk_id", "classes", effective_k(F.lit(k), F.col("classes")).alias("k"), (F.col("classes") * 2).alias("low"), (F.col("classes") * 5).alias("high"))


def summary_bound(mc: DataFrame, k: int) -> DataFrame:
    """Whether each chunk has at most (classes + 1) summaries a cluster."""
    n = mc.groupBy("chunk_id").agg(F.count("*").alias("summaries"), F.countDistinct(F.when(F.col("y") > 0, F.col("y"))).alias("classes"))
    return n.select("chunk_id", "summaries", ((F.col("classes") + 1) * F.lit(k)).alias("most"), (F.col("summaries") <= (F.col("classes") + 1) * F.lit(k)).alias("within"))


def effective_k(k: Column, classes: Column) -> Column:
    return F.greatest(k, classes + 1)


def synchronous_sweep(clustered: DataFrame, dims: int) -> DataFrame:
    """One sweep in which all rows move at once to the cluster of least penalised distance, by the counts before it."""
    cent = centroids(clustered, dims).select(*KEYS, "mu")
    size = clustered.groupBy(*KEYS, "y_obs").agg(F.count("*").alias("c"))
    per = size.groupBy(*KEYS).agg(F.map_from_entries(F.collect_list(F.struct("y_obs", "c"))).alias("by"), F.sum("c").alias("n"))
    ent = impurity(clustered).select(*KEYS, "entropy")
    cand = cent.join(per, KEYS).join(ent, KEYS).withColumnRenamed("cluster_id", "to")
    rows = clustered.join(cand, "chunk_id")
    miss = F.col("n") - F.coalesce(F.try_element_at("by", F.col("y_obs")), F.lit(0))
    cost = sq_dist(F.col("f"), F.col("mu"), dims) * (1 + F.col("entropy") * miss)
    return rows.groupBy("chunk_id", "pos").agg(F.min(F.struct(F.round(cost, 9).alias("cost"), "to"))["to"].alias("cluster_id"))


def split_pure(clustered: DataFrame, by_prediction: bool = False) -> DataFrame:
    """Group keys: a group per class in the cluster; unlabelled rows apart, and by predicted class if asked."""
    guess = F.when(F.col("y_obs") == 0, F.col("y_hat")).otherwise(0) if by_prediction else F.lit(0)
    return clustered.withColumn("group_pred", guess)


def summarise(split: DataFrame, dims: int) -> DataFrame:
    """The summaries: (chunk_id, mc_id, cluster_id, y, n, n_lab, mu)."""
    m = split.groupBy(*KEYS, "y_obs", "group_pred").agg(F.count("*").alias("n"), mean_vector("f", dims).alias("mu"))
    mc = F.row_number().over(Window.partitionBy("chunk_id").orderBy("cluster_id", "y_obs", "group_pred")).cast("long")
    return m.select("chunk_id", mc.alias("mc_id"), "cluster_id", F.col("y_obs").alias("y"), "group_pred", "n", F.when(F.col("y_obs") > 0, F.col("n")).otherwise(0).alias("n_lab"), "mu")


def farthest_first(df: DataFrame, k: int, dims: int, seed: str = "seed") -> DataFrame:
    """k spread rows per chunk and class; rounds of an argmax over distances to the rows chosen so far."""
    lab = df.where("y_obs > 0").select("chunk_id", "y_obs", "pos", "f")
    keys = ["chunk_id", "y_obs"]
    chosen = lab.groupBy(*keys).agg(F.min(F.struct(uniform(seed, F.col("pos")).alias("u"), "pos", "f")).alias("m")).select(*keys, F.lit(1).alias("seq"), "m.pos", "m.f")
    for seq in range(2, k + 1):
        c = chosen.select(*keys, F.col("f").alias("g"))
        near = lab.join(c, keys).groupBy(*keys, "pos").agg(F.min(sq_dist(F.col("f"), F.col("g"), dims)).alias("d"), F.first("f").alias("f"))
        nxt = near.where("d > 0").groupBy(*keys).agg(F.max(F.struct(F.round("d", 9).alias("d"), (-F.col("pos")).alias("p"), "f")).alias("m"))
        chosen = chosen.unionByName(nxt.select(*keys, F.lit(seq).alias("seq"), (-F.col("m.p")).alias("pos"), "m.f"))
    return chosen

"""Accuracy, ROC, cost and theory measures (SURVEY M, T)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .protocol import prefix_sums


def chunk_accuracy(pred: DataFrame) -> DataFrame:
    return pred.groupBy("chunk_id").agg(F.count("*").alias("n"), F.avg((F.col("y") == F.col("y_hat")).cast("double")).alias("accuracy")).withColumn("error", 1 - F.col("accuracy"))


def cumulative_accuracy(pred: DataFrame) -> DataFrame:
    per = pred.groupBy("chunk_id").agg(F.count("*").alias("n"), F.sum((F.col("y") == F.col("y_hat")).cast("long")).alias("hit"))
    return prefix_sums(per, ["chunk_id"], {"hits": "hit", "rows": "n"}).select("chunk_id", (F.col("hits") / F.col("rows")).alias("cumulative"))


def sliding_accuracy(pred: DataFrame, last: int = 3) -> DataFrame:
    """(chunk_id, sliding): mean accuracy of the chunk and those of the last - 1 numbers before it."""
    own = chunk_accuracy(pred).select("chunk_id", "accuracy")
    seen = own.select(F.explode(F.sequence(F.col("chunk_id"), F.col("chunk_id") + last - 1)).alias("chunk_id"), F.col("accuracy").alias("a"))
    return own.join(seen, "chunk_id").groupBy("chunk_id").agg(F.avg("a").alias("sliding"))


def roc_points(scored: DataFrame, keys: tuple[str, ...] = (), places: int = 4) -> DataFrame:
    """(keys, threshold, tpr, fpr) of rows (keys, score, positive); scores are rounded, so a curve has at most 10^places points, and equal ones share a point."""
    t = scored.withColumn("score", F.round("score", places)).groupBy(*keys, "score").agg(F.sum(F.col("positive").cast("long")).alias("p"), F.sum((~F.col("positive")).cast("long")).alias("q"))
    w = Window.partitionBy(*keys).orderBy(F.desc("score"))  # a row per distinct rounded score
    whole = Window.partitionBy(*keys)
    t = t.withColumns({"cp": F.sum("p").over(w), "cq": F.sum("q").over(w), "tp": F.sum("p").over(whole), "tq": F.sum("q").over(whole)})
    return t.select(*keys, F.col("score").alias("threshold"), F.try_divide("cp", "tp").alias("tpr"), F.try_divide("cq", "tq").alias("fpr"))


def auc(scored: DataFrame, keys: tuple[str, ...] = (), places: int = 4) -> DataFrame:
    """(keys, auc) by the trapezoid rule; null where a side is empty."""
    w = Window.partitionBy(*keys).orderBy(F.desc("threshold"))
    r = roc_points(scored, keys, places)
    area = (F.col("fpr") - F.coalesce(F.lag("fpr").over(w), F.lit(0.0))) * (F.col("tpr") + F.coalesce(F.lag("tpr").over(w), F.lit(0.0))) / 2
    return r.withColumn("a", area).groupBy(*keys).agg(F.sum("a").alias("auc"))


def class_pairs(pred: DataFrame, keys: tuple[str, ...] = ("stream_key", "method")) -> DataFrame:
    """(keys, class, score, positive): a row for each prediction and class that the method has a score for."""
    each = pred.select(*keys, "y", F.explode(F.arrays_zip("classes", "scores")).alias("s"))
    return each.select(*keys, F.col("s.classes").alias("class"), F.col("s.scores").alias("score"), (F.col("s.classes") == F.col("y")).alias("positive"))


def macro_auc(scored: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, auc): mean over classes of rows (keys, class, score, positive)."""
    return auc(scored, (*keys, "class")).groupBy(*keys).agg(F.avg("auc").alias("auc"))


def average_over(measured: DataFrame, by: list[str], value: str) -> DataFrame:
    """(by, runs, mean, sd) of a measure over tasks or repetitions."""
    return measured.groupBy(*by).agg(F.count(value).alias("runs"), F.avg(value).alias("mean"), F.stddev_samp(value).alias("sd"))


def paired_gap(one: DataFrame, other: DataFrame, by: list[str], value: str) -> DataFrame:
    """(by, gap): by how much the measure of `one` is above that of `other` in the same place."""
    return one.select(*by, F.col(value).alias("_a")).join(other.select(*by, F.col(value).alias("_b")), by).select(*by, (F.col("_a") - F.col("_b")).alias("gap"))


def propagation_purity(labelled: DataFrame, members: DataFrame) -> DataFrame:
    """(chunk_id, n, agree): share of a chunk's rows whose summary's label is their class.

    labelled has (chunk_id, cluster_id, y, label), members (chunk_id, cluster_id, y_obs, y).
    """
    m = members.select("chunk_id", "cluster_id", F.col("y").alias("truth"), F.col("y_obs").alias("y"))
    return m.join(labelled.select("chunk_id", "cluster_id", "y", "label"), ["chunk_id", "cluster_id", "y"]).groupBy("chunk_id").agg(F.count("*").alias("n"), F.avg((F.col("label") == F.col("truth")).cast("double")).alias("agree"))


def error_correlation(errors: DataFrame) -> DataFrame:
    """(class, share, delta) from rows (pos, y, model, error): mean correlation of the errors of pairs of models on a class, and the class's share.

    A pair without any difference of errors has no correlation and is left out.
    """
    a, b = errors.alias("a"), errors.alias("b")
    pair = a.join(b, F.col("a.pos") == F.col("b.pos")).where("a.model <> b.model")
    pair = pair.groupBy(F.col("a.y").alias("class"), F.col("a.model").alias("m"), F.col("b.model").alias("l")).agg(F.try_divide(F.covar_pop("a.error", "b.error"), F.stddev_pop("a.error") * F.stddev_pop("b.error")).alias("r"))
    delta = pair.where(F.col("r").isNotNull()).groupBy("class").agg(F.avg("r").alias("delta"))
    rows = errors.select("pos", "y").distinct().groupBy(F.col("y").alias("class")).agg(F.count("*").alias("n"))
    share = (F.col("n") / F.sum("n").over(Window.partitionBy(F.lit(1)))).alias("share")  # a row a class
    return rows.select("class", share).join(delta, "class", "left")


def horizon_numbers(dims: Column, clusters: Column, rows: Column) -> Column:
    """Numbers that the horizon baseline holds: its clusters in a logarithmic number of snapshots."""
    return dims * clusters * F.log2(rows)


def ensemble_numbers(dims: Column, clusters: Column, members: Column) -> Column:
    return dims * clusters * members


def em_effort(clustered: DataFrame) -> DataFrame:
    """Mean and most EM rounds, and sweeps in a round, over chunks (chunk_id, em_rounds, sweeps)."""
    return clustered.groupBy("stream_key").agg(F.avg("em_rounds").alias("rounds"), F.max("em_rounds").alias("most_rounds"), F.avg("sweeps").alias("sweeps"))


def confusion(pred: DataFrame) -> DataFrame:
    return pred.groupBy("y", "y_hat").agg(F.count("*").alias("n"))


def recall_by_class(pred: DataFrame) -> DataFrame:
    return pred.groupBy("y").agg(F.avg((F.col("y") == F.col("y_hat")).cast("double")).alias("recall"), F.count("*").alias("n"))


def purity(clustered: DataFrame) -> DataFrame:
    c = clustered.groupBy("chunk_id", "cluster_id", "y").agg(F.count("*").alias("c")).groupBy("chunk_id", "cluster_id").agg(F.max("c").alias("top"), F.sum("c").alias("n"))
    return c.groupBy("chunk_id").agg((F.sum("top") / F.sum("n")).alias("purity"))


def split_ratio(mc: DataFrame) -> DataFrame:
    return mc.groupBy("chunk_id").agg(F.count("*").alias("summaries"), F.countDistinct("cluster_id").alias("clusters"), (F.count("*") / F.countDistinct("cluster_id")).alias("ratio"))


def footprint(mc: DataFrame, dims: int) -> DataFrame:
    return mc.groupBy("chunk_id").agg((F.count("*") * (8 * dims + 40)).alias("bytes"))


def labelling_cost(rows: Column, percent: Column, seconds: Column) -> Column:
    return rows * percent / 100 * seconds


def improvement_bound(gamma: Column, members: Column) -> Column:
    return 1 / (1 + gamma * gamma * (members - 1))


def ensemble_error(error: Column, delta: Column, members: Column) -> Column:
    return error * (1 + delta * (members - 1)) / members


def injection_correlation(gammas: DataFrame) -> DataFrame:
    """(grp, g) to the mean over ordered pairs of half their sum, and the plain mean, which it equals."""
    a, b = gammas.alias("a"), gammas.alias("b")
    pair = a.join(b, F.col("a.grp") == F.col("b.grp")).where("a.k <> b.k").groupBy(F.col("a.grp").alias("grp")).agg(F.avg((F.col("a.g") + F.col("b.g")) / 2).alias("pairs"))
    return pair.join(gammas.groupBy("grp").agg(F.avg("g").alias("mean")), "grp")

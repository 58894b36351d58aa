"""Label spreading, voting, refinement and model choice as DataFrame operators (SURVEY D, E).

Summaries are (chunk_id, mc_id, y, n, n_lab, mu); a model is the summaries of one chunk, model_id = chunk_id.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .clusters import sq_dist


def kernel(d2: Column, sigma: float, kind: str = "distance") -> Column:
    return F.exp(-(d2 if kind == "squared" else F.sqrt(d2)) / F.lit(2 * sigma * sigma))


def with_history(mc: DataFrame, r: int = 3) -> DataFrame:
    """Own summaries and the labelled ones of the r chunks before: each labelled row is sent on to r later chunks."""
    chunks = mc.select("chunk_id").distinct()
    old = mc.where("n_lab > 0").withColumn("target", F.explode(F.sequence(F.col("chunk_id") + 1, F.col("chunk_id") + r)))
    old = old.join(chunks.withColumnRenamed("chunk_id", "target"), "target", "left_semi").withColumn("origin", F.lit("history"))
    own = mc.withColumn("target", F.col("chunk_id")).withColumn("origin", F.lit("own"))
    return own.unionByName(old)


def affinity(mc: DataFrame, dims: int, sigma: float = 0.25, kind: str = "distance", sized: bool = True) -> DataFrame:
    """(chunk_id, i, j, w): weight of j's influence on i; zero diagonal left out."""
    a = mc.select("chunk_id", F.col("mc_id").alias("i"), F.col("mu").alias("a"))
    b = mc.select("chunk_id", F.col("mc_id").alias("j"), F.col("mu").alias("b"), "n")
    w = kernel(sq_dist(F.col("a"), F.col("b"), dims), sigma, kind)
    return a.join(b, "chunk_id").where("i <> j").select("chunk_id", "i", "j", (w * F.col("n") if sized else w).alias("w"))


def normalise(edges: DataFrame, how: str = "sym") -> DataFrame:
    d = edges.groupBy("chunk_id", "i").agg(F.sum("w").alias("d"))
    e = edges.join(d, ["chunk_id", "i"])
    if how == "row":
        return e.select("chunk_id", "i", "j", (F.col("w") / F.col("d")).alias("s"))
    e = e.join(d.select("chunk_id", F.col("i").alias("j"), F.col("d").alias("dj")), ["chunk_id", "j"])
    return e.select("chunk_id", "i", "j", (F.col("w") / F.sqrt(F.col("d") * F.col("dj"))).alias("s"))


def spread(mc: DataFrame, edges: DataFrame, alpha: float, rounds: int) -> DataFrame:
    """(chunk_id, mc_id, class, score) after some rounds; absent rows are zero."""
    start = mc.where("n_lab > 0").select("chunk_id", "mc_id", F.col("y").alias("class"), F.lit(1.0).alias("score"))
    now = start
    for _ in range(rounds):
        flow = edges.join(now.select("chunk_id", F.col("mc_id").alias("j"), "class", "score"), ["chunk_id", "j"]).select("chunk_id", F.col("i").alias("mc_id"), "class", (F.col("s") * F.col("score") * alpha).alias("score"))
        now = flow.unionByName(start.withColumn("score", F.col("score") * (1 - alpha))).groupBy("chunk_id", "mc_id", "class").agg(F.sum("score").alias("score"))
    return now


def decode(scores: DataFrame, mc: DataFrame, clamp: bool = True) -> DataFrame:
    """mc with label: the class of highest score (smallest on ties); labelled summaries keep theirs if clamped."""
    best = scores.groupBy("chunk_id", "mc_id").agg(F.max(F.struct(F.round("score", 9).alias("s"), (-F.col("class")).alias("c")))["c"].alias("c"))
    out = mc.join(best, ["chunk_id", "mc_id"], "left")
    label = F.coalesce(-F.col("c"), F.lit(0))
    return out.withColumn("label", F.when(F.col("n_lab") > 0, F.col("y")).otherwise(label) if clamp else label).drop("c")


def score_rows(rows: DataFrame, mc: DataFrame, dims: int, sigma: float, eps: float = 1e-12, kind: str = "distance", members: int = 1) -> DataFrame:
    """(pos, y, chunk_id, model_id, class, score): rows of a chunk by each model of the `members` chunks before it.

    mc has (model_id, y, n, mu); the join is on the chunk that a model serves, so rows meet only their own models.
    """
    serve = mc.withColumn("chunk_id", F.explode(F.sequence(F.col("model_id") + 1, F.col("model_id") + members)))
    j = rows.join(serve.select("chunk_id", "model_id", F.col("y").alias("class"), "n", "mu"), "chunk_id")
    w = kernel(sq_dist(F.col("f"), F.col("mu"), dims), sigma, kind) * F.col("n")
    per = j.groupBy("chunk_id", "pos", "y", "model_id", "class").agg(F.sum(w).alias("w"))
    total = F.sum("w").over(Window.partitionBy("chunk_id", "pos", "model_id"))
    return per.withColumn("score", F.col("w") / (total + eps)).drop("w")


def vote(scores: DataFrame, how: str = "sum") -> DataFrame:
    """(chunk_id, pos, y, y_hat): the sum of the models' vectors, or the majority of their own choices."""
    if how == "majority":
        own = scores.groupBy("chunk_id", "pos", "y", "model_id").agg(F.max(F.struct(F.round("score", 9).alias("s"), (-F.col("class")).alias("c")))["c"].alias("c"))
        scores = own.select("chunk_id", "pos", "y", (-F.col("c")).alias("class"), F.lit(1.0).alias("score"))
    total = scores.groupBy("chunk_id", "pos", "y", "class").agg(F.round(F.sum("score"), 9).alias("s"))
    best = total.groupBy("chunk_id", "pos", "y").agg(F.max(F.struct("s", (-F.col("class")).alias("c")))["c"].alias("c"))
    return best.select("chunk_id", "pos", "y", (-F.col("c")).alias("y_hat"))


def evolved_classes(mc: DataFrame, members: int = 3) -> DataFrame:
    """(chunk_id, class) of labelled classes that none of the `members` chunks before knows."""
    known = mc.where("n_lab > 0").select("chunk_id", F.col("y").alias("class")).distinct()
    before = known.select(F.explode(F.sequence(F.col("chunk_id") + 1, F.col("chunk_id") + members)).alias("chunk_id"), "class")
    return known.where("chunk_id > 0").join(before, ["chunk_id", "class"], "left_anti")


def closest_pair(mc: DataFrame, dims: int) -> DataFrame:
    """(chunk_id, i, j, dist): the two nearest summaries of one class in each model."""
    a = mc.where("y > 0").select("chunk_id", "y", F.col("mc_id").alias("i"), F.col("mu").alias("a"))
    b = mc.where("y > 0").select("chunk_id", "y", F.col("mc_id").alias("j"), F.col("mu").alias("b"))
    d = a.join(b, ["chunk_id", "y"]).where("i < j").withColumn("dist", F.round(F.sqrt(sq_dist(F.col("a"), F.col("b"), dims)), 9))
    return d.groupBy("chunk_id").agg(F.min(F.struct("dist", "i", "j")).alias("m")).select("chunk_id", "m.i", "m.j", "m.dist")


def merge_pairs(mc: DataFrame, pairs: DataFrame, dims: int) -> DataFrame:
    """Models in which the given pair is one summary: sizes added, centres averaged by size."""
    m = mc.join(pairs.select("chunk_id", "i", "j"), "chunk_id", "left").withColumn("mc_id", F.when(F.col("mc_id") == F.col("j"), F.col("i")).otherwise(F.col("mc_id")))
    mu = F.array(*(F.sum(F.col("mu")[k] * F.col("n")) / F.sum("n") for k in range(dims)))
    return m.groupBy("chunk_id", "mc_id").agg(F.max("y").alias("y"), mu.alias("mu"), F.sum("n").alias("n"), F.sum("n_lab").alias("n_lab"))


def nn_accuracy(rows: DataFrame, mc: DataFrame, dims: int) -> DataFrame:
    """(model_id, mc_id, nn_seen, nn_hit): labelled rows of the next chunk nearest to each summary, and those of its class."""
    m = mc.select((F.col("chunk_id") + 1).alias("chunk_id"), F.col("chunk_id").alias("model_id"), "mc_id", F.col("y").alias("my"), "mu")
    d = rows.where("y_obs > 0").join(m, "chunk_id").withColumn("d", F.round(sq_dist(F.col("f"), F.col("mu"), dims), 12))
    near = d.groupBy("model_id", "pos", "y_obs").agg(F.min(F.struct("d", "mc_id", "my")).alias("m"))
    return near.groupBy("model_id", F.col("m.mc_id").alias("mc_id")).agg(F.count("*").alias("nn_seen"), F.sum((F.col("m.my") == F.col("y_obs")).cast("long")).alias("nn_hit"))


def delete_poor(mc: DataFrame, acc: DataFrame, share: float = 0.7) -> DataFrame:
    a = acc.select(F.col("model_id").alias("chunk_id"), "mc_id", "nn_seen", "nn_hit")
    out = mc.join(a, ["chunk_id", "mc_id"], "left")
    return out.where(F.col("nn_seen").isNull() | (F.col("nn_hit") >= F.col("nn_seen") * share))


def rank_models(scores: DataFrame, labelled: DataFrame, keep: int) -> DataFrame:
    """(chunk_id, model_id, accuracy, kept) on the labelled rows of the chunk; worst go, the oldest on ties."""
    own = scores.groupBy("chunk_id", "pos", "y", "model_id").agg(F.max(F.struct(F.round("score", 9).alias("s"), (-F.col("class")).alias("c")))["c"].alias("c"))
    own = own.join(labelled.where("y_obs > 0").select("chunk_id", "pos"), ["chunk_id", "pos"], "left_semi")
    acc = own.groupBy("chunk_id", "model_id").agg(F.avg((F.col("y") == -F.col("c")).cast("double")).alias("accuracy"))
    r = F.row_number().over(Window.partitionBy("chunk_id").orderBy(F.desc(F.round("accuracy", 9)), F.desc("model_id")))
    return acc.withColumn("kept", r <= keep)


def nearest_labelled(rows: DataFrame, dims: int) -> DataFrame:
    """1-NN on the labelled rows of the chunk before."""
    lab = rows.where("y_obs > 0").select((F.col("chunk_id") + 1).alias("chunk_id"), F.col("pos").alias("lp"), F.col("y_obs").alias("ly"), F.col("f").alias("lf"))
    d = rows.join(lab, "chunk_id").withColumn("d", F.round(sq_dist(F.col("f"), F.col("lf"), dims), 12))
    return d.groupBy("chunk_id", "pos", "y").agg(F.min(F.struct("d", "lp", "ly"))["ly"].alias("y_hat"))


def majority_class(rows: DataFrame) -> DataFrame:
    c = rows.where("y_obs > 0").groupBy("chunk_id", "y_obs").agg(F.count("*").alias("c"))
    m = c.groupBy((F.col("chunk_id") + 1).alias("chunk_id")).agg((-F.max(F.struct("c", (-F.col("y_obs")).alias("k")))["k"]).alias("y_hat"))
    return rows.join(m, "chunk_id").select("chunk_id", "pos", "y", "y_hat")


def retained_ticks(df: DataFrame, base: int = 2, level: int = 1) -> DataFrame:
    """ticks (long) to (tick, frame, kept): frame = exponent of the highest power of base that divides the tick."""
    power = F.aggregate(F.sequence(F.lit(1), F.lit(40)), F.lit(0), lambda acc, k: F.when(F.pmod(F.col("tick"), F.pow(F.lit(base), k).cast("long")) == 0, F.greatest(acc, k)).otherwise(acc))
    r = F.row_number().over(Window.partitionBy("frame").orderBy(F.desc("tick")))
    return df.withColumn("frame", power.cast("long")).withColumn("kept", r <= base**level + 1)


def label_changes(before: DataFrame, after: DataFrame, mc: DataFrame) -> DataFrame:
    """(chunk_id, changed): summaries whose label differs between two rounds; spreading stops where it is 0."""
    a, b = (decode(x, mc).select("chunk_id", "mc_id", F.col("label").alias(n)) for x, n in ((before, "p"), (after, "q")))
    return a.join(b, ["chunk_id", "mc_id"]).groupBy("chunk_id").agg(F.count_if(F.col("p") != F.col("q")).alias("changed"))


def score_signed(rows: DataFrame, mc: DataFrame, dims: int, sigma: float, positive: Column, eps: float = 1e-12) -> DataFrame:
    """(chunk_id, pos, value, side): two classes as -1 and 1 by the model of the chunk before; side is the sign of the value."""
    m = mc.select((F.col("chunk_id") + 1).alias("chunk_id"), F.when(positive, 1.0).otherwise(-1.0).alias("sign"), "n", "mu")
    j = rows.select("chunk_id", "pos", "f").join(m, "chunk_id")
    w = kernel(sq_dist(F.col("f"), F.col("mu"), dims), sigma) * F.col("n")
    value = F.sum(w * F.col("sign")) / (F.sum(w) + eps)
    return j.groupBy("chunk_id", "pos").agg(value.alias("value")).withColumn("side", F.when(F.round("value", 9) >= 0, 1).otherwise(-1))


def score_soft(rows: DataFrame, mc: DataFrame, spread_scores: DataFrame, dims: int, sigma: float, eps: float = 1e-12) -> DataFrame:
    """(chunk_id, pos, class, score): by the model of the chunk before, whose summaries stand for all classes that spread to them."""
    share = spread_scores.withColumn("share", F.col("score") / F.sum("score").over(Window.partitionBy("chunk_id", "mc_id"))).select("chunk_id", "mc_id", "class", "share")
    m = mc.join(share, ["chunk_id", "mc_id"]).groupBy("chunk_id", "mc_id").agg(F.first("n").alias("n"), F.first("mu").alias("mu"), F.collect_list(F.struct("class", "share")).alias("soft"))
    j = rows.select("chunk_id", "pos", "f").join(m.withColumn("chunk_id", F.col("chunk_id") + 1), "chunk_id")
    w = kernel(sq_dist(F.col("f"), F.col("mu"), dims), sigma) * F.col("n")
    each = j.select("chunk_id", "pos", w.alias("w"), F.explode("soft").alias("s")).groupBy("chunk_id", "pos", "s.class").agg(F.sum(F.col("w") * F.col("s.share")).alias("v"))
    total = j.groupBy("chunk_id", "pos").agg(F.sum(w).alias("w"))
    return each.join(total, ["chunk_id", "pos"]).select("chunk_id", "pos", "class", (F.col("v") / (F.col("w") + eps)).alias("score"))


def inject(mc: DataFrame, evolved: DataFrame, members: int) -> DataFrame:
    """(chunk_id, model_id, mc_id, y, n): the labelled summaries of classes new in a chunk, for each of the models before it."""
    new = mc.where("n_lab > 0").join(evolved.withColumnRenamed("class", "y"), ["chunk_id", "y"])
    models = F.sequence(F.greatest(F.col("chunk_id") - members, F.lit(0)), F.col("chunk_id") - 1)
    return new.select("chunk_id", F.explode(models).alias("model_id"), "mc_id", "y", "n")


def horizon_difference(now: DataFrame, then: DataFrame, key: str = "cluster_id") -> DataFrame:
    """(key, n, s): additive summaries now less those then; what is in one only counts with nothing on the other side."""
    a, b = now.select(key, F.col("n").alias("n1"), F.col("s").alias("s1")), then.select(key, F.col("n").alias("n0"), F.col("s").alias("s0"))
    z = F.lit(0)
    return a.join(b, key, "full").select(key, (F.coalesce("n1", z) - F.coalesce("n0", z)).alias("n"), (F.coalesce("s1", z * 1.0) - F.coalesce("s0", z * 1.0)).alias("s"))

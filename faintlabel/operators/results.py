"""What surrounds the methods: result tables over several groupings, sets of classes, joins in time, aggregates and table functions of one's own."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


def accuracy_groupings(pred: DataFrame, how: str) -> DataFrame:
    """Rows and accuracy by class, chunk, both and all, as `rollup`, `cube` or the grouping `sets` of each alone; level says which are summed over."""
    p = pred.select("chunk_id", "y", (F.col("y") == F.col("y_hat")).cast("double").alias("hit"))
    g = p.rollup("y", "chunk_id") if how == "rollup" else p.cube("y", "chunk_id") if how == "cube" else p.groupingSets([["y"], ["chunk_id"]], "y", "chunk_id")
    return g.agg(F.count("*").alias("n"), F.avg("hit").alias("accuracy"), F.grouping_id("y", "chunk_id").cast("long").alias("level"))


def shared_classes(rows: DataFrame, lag: int = 1) -> DataFrame:
    """(chunk_id, class) of labelled classes that a chunk has in common with the one `lag` before."""
    own = rows.where("y_obs > 0").select("chunk_id", F.col("y_obs").alias("class"))
    return own.intersect(own.select((F.col("chunk_id") + lag).alias("chunk_id"), "class"))


def vanished_classes(rows: DataFrame, lag: int = 1) -> DataFrame:
    """(chunk_id, class) of labelled classes of the chunk before that are gone."""
    own = rows.where("y_obs > 0").select("chunk_id", F.col("y_obs").alias("class"))
    later = own.select((F.col("chunk_id") + lag).alias("chunk_id"), "class")
    return later.subtract(own).join(own.select("chunk_id").distinct(), "chunk_id", "left_semi")


def last_label(rows: DataFrame) -> DataFrame:
    """As-of join of a chunk's rows with its labelled ones: (chunk_id, pos, seen_at, seen) is the latest label before each row."""
    before = Window.partitionBy("chunk_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    known = F.when(F.col("y_obs") > 0, F.struct(F.col("pos").alias("p"), F.col("y_obs").alias("y")))
    got = F.last(known, ignorenulls=True).over(before)
    return rows.select("chunk_id", "pos", got["p"].alias("seen_at"), got["y"].alias("seen"))


def interval_join(events: DataFrame, labels: DataFrame, most_seconds: int, bucket_seconds: int | None = None) -> DataFrame:
    """(user_id, event_id, label_id): labels of the same user that arrive within most_seconds after an event.

    Both sides go to buckets of time as long as the interval, so a hot user's
    rows meet only those of two buckets.
    """
    size = bucket_seconds or most_seconds
    at = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    e = events.select("user_id", "event_id", at("ts").alias("t")).withColumn("b", F.explode(F.array(F.floor(F.col("t") / size), F.floor(F.col("t") / size) + 1)))
    x = labels.select("user_id", F.col("event_id").alias("label_id"), at("ts").alias("u")).withColumn("b", F.floor(F.col("u") / size))
    return e.join(x, ["user_id", "b"]).where((F.col("u") > F.col("t")) & (F.col("u") <= F.col("t") + most_seconds)).select("user_id", "event_id", "label_id")


def windowed_counts(events: DataFrame, every: str) -> DataFrame:
    """(start, event_type, n) in tumbling windows of event time."""
    return events.groupBy(F.window(F.col("ts").cast("timestamp"), every).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def scaled(df: DataFrame, how: str, dims: int, fit: DataFrame | None = None) -> DataFrame:
    """Features as they are (`none`), in [0, 1] by the range (`range`) or with mean 0 and deviation 1 (`standard`), fitted on `fit` (the warm-up) or all rows."""
    if how == "none":
        return df
    a = [F.min, F.max] if how == "range" else [F.avg, F.stddev_pop]
    one = (df if fit is None else fit).agg(*(g(F.col("f")[j]).alias(f"{n}{j}") for j in range(dims) for g, n in zip(a, "ab", strict=True)))
    wide = [F.col(f"b{j}") - F.col(f"a{j}") if how == "range" else F.col(f"b{j}") for j in range(dims)]
    f = [F.when(w > 0, (F.col("f")[j] - F.col(f"a{j}")) / w).otherwise(0.0) for j, w in enumerate(wide)]
    return df.crossJoin(F.broadcast(one)).withColumn("f", F.array(*f)).select(*df.columns)  # one row


def imputed(df: DataFrame, dims: int) -> DataFrame:
    """Rows whose missing features have the feature's mean; a null row of features is left out."""
    means = df.agg(*(F.avg(F.col("f")[j]).alias(f"m{j}") for j in range(dims)))
    return df.where("f is not null").crossJoin(F.broadcast(means)).withColumn("f", F.array(*(F.coalesce(F.col("f")[j], F.col(f"m{j}")) for j in range(dims)))).select(*df.columns)  # one row


def entropy_of() -> Column:
    """A grouped aggregate of one's own: the entropy of a column of classes."""

    def entropy(y: pd.Series) -> float:
        import numpy as np

        p = y.value_counts(normalize=True).to_numpy()
        return float(-(p * np.log(p)).sum())

    entropy.__annotations__ = {"y": pd.Series, "return": float}
    return F.pandas_udf(entropy, T.DoubleType())


class FrameTicks:
    """Table function: the ticks that a horizon keeps of those up to now, with their frames."""

    def eval(self, now: int, base: int):
        from faintlabel.plans.horizon import frame_of, retained

        for t in retained(list(range(1, now + 1)), base):
            yield t, frame_of(t, base)


def frame_ticks(spark: SparkSession, now: int, base: int = 2) -> DataFrame:
    return F.udtf(FrameTicks, returnType="tick long, frame long")(F.lit(now), F.lit(base))


def write_results(df: DataFrame, path: str) -> None:
    """A result table in folders by stream and chunk; writing a part again replaces that part only."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("stream_key", "chunk_id").parquet(path)


def read_rows(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """Rows of a stream from Parquet, CSV, JSON or ORC files, always with the schema given."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)

"""Chunks, hidden labels and the order of events."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from faintlabel.functions.portable import uniform
from faintlabel.plans.state import stored


def number_rows(df: DataFrame, order_by: list, pos: str = "pos") -> DataFrame:
    """Positions from 1 in the total order `order_by` without a single-task window.

    Rows are range-partitioned and sorted once and stored; a row's number is
    its place in its partition plus the sizes of the partitions before.
    """
    placed = stored(df.repartitionByRange(*order_by).sortWithinPartitions(*order_by).withColumn("_m", F.monotonically_increasing_id()))
    part, place = F.shiftright("_m", 33), F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))  # a row per partition
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = sizes.select("_part", before.alias("_before"))
    return placed.withColumn("_part", part).join(F.broadcast(starts), "_part").withColumn(pos, place + F.col("_before") + 1).drop("_m", "_part", "_before")


def prefix_sums(df: DataFrame, order_by: list[str], sums: dict[str, str]) -> DataFrame:
    """Adds running totals {new column: column} in the order given, of which ties share none, without a single-task window.

    Rows are range-partitioned and stored; a total is that within the row's
    partition plus those of the partitions before.
    """
    placed = stored(df.repartitionByRange(*order_by).withColumn("_part", F.spark_partition_id()))
    w = Window.partitionBy("_part").orderBy(*order_by).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    parts = placed.groupBy("_part").agg(*(F.sum(c).alias(f"_all_{n}") for n, c in sums.items()))  # a row per partition
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.select("_part", *(F.coalesce(F.sum(f"_all_{n}").over(before), F.lit(0)).alias(f"_before_{n}") for n in sums))
    out = placed.join(F.broadcast(parts), "_part")
    return out.select(*df.columns, *((F.sum(c).over(w) + F.col(f"_before_{n}")).alias(n) for n, c in sums.items()))


def assign_chunks(df: DataFrame, size: int, order_by: list | None = None, key: str | None = None, tail: str = "keep") -> DataFrame:
    """Adds pos (unless order_by is None and it is there) and chunk_id; tail="drop" leaves out a short last chunk."""
    if order_by is not None:
        df = df.withColumn("pos", F.row_number().over(Window.partitionBy(key).orderBy(*order_by)).cast("long")) if key else number_rows(df, order_by)
    df = df.withColumn("chunk_id", F.floor((F.col("pos") - 1) / size).cast("long"))
    if tail == "drop":
        keys = ["chunk_id"] + ([key] if key else [])
        df = df.join(df.groupBy(*keys).agg(F.count("*").alias("_n")).where(F.col("_n") == size).drop("_n"), keys, "left_semi")
    return df


def chunk_rank(seed: str, keys: list[str]) -> Column:
    return F.row_number().over(Window.partitionBy(*keys).orderBy(uniform(seed, F.col("pos")), "pos"))


def mask_labels(df: DataFrame, percent: float, seed: str = "label", keys: tuple[str, ...] = ("chunk_id",)) -> DataFrame:
    """y_obs: y for a random ceil(percent) of each chunk, else 0."""
    most = F.ceil(F.count("*").over(Window.partitionBy(*keys)) * F.lit(float(percent)) / 100.0)
    return df.withColumn("y_obs", F.when(chunk_rank(seed, list(keys)) <= most, F.col("y")).otherwise(0))


def ready_chunks(df: DataFrame, percent: float) -> DataFrame:
    got = df.groupBy("chunk_id").agg(F.count("*").alias("n"), F.count_if(F.col("y_obs") > 0).alias("n_lab"))
    return got.withColumn("ready", F.col("n_lab") * 100.0 >= F.col("n") * F.lit(float(percent)))


def split_two_streams(df: DataFrame) -> DataFrame:
    return df.withColumn("role", F.when(F.col("pos") % 2 == 0, "train").otherwise("test"))


def cap_unlabelled(df: DataFrame, most: int, seed: str = "cap") -> DataFrame:
    """Keeps labelled rows and a random `most` unlabelled ones of each chunk (the studied amount of unlabelled data)."""
    rank = F.row_number().over(Window.partitionBy("chunk_id", F.col("y_obs") > 0).orderBy(uniform(seed, F.col("pos")), "pos"))
    return df.withColumn("_r", rank).where((F.col("y_obs") > 0) | (F.col("_r") <= most)).drop("_r")


def schedule(spark: SparkSession, chunks: int, members: int) -> DataFrame:
    """What the arrival of each chunk sets off: (arrival, seq, action, chunk)."""
    a = spark.range(1, chunks + 1).withColumnRenamed("id", "arrival")
    act = lambda name, back, cond: F.when(cond, F.struct(F.lit(name).alias("action"), (F.col("arrival") - back).alias("chunk")))
    full, later = F.col("arrival") > members, F.col("arrival") > members + 1
    acts = F.array_compact(F.array(act("train", 1, F.col("arrival") > 1), act("refine", 1, later), act("update", 1, later), act("classify", 0, full)))
    return a.select("arrival", F.posexplode(acts).alias("seq", "a")).select("arrival", F.col("seq").cast("long").alias("seq"), "a.action", "a.chunk")


def label_coding(classes: int, coding: str = "auto") -> str:
    return ("binary" if classes == 2 else "vector") if coding == "auto" else coding


def labels_needed(size: int, percent: float) -> int:
    return math.ceil(size * percent / 100)

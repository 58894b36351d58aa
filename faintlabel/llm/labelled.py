"""Labelled samples, bounded in rows, for the classifiers that are fitted on the driver."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def sample(docs: DataFrame, labels: DataFrame, label: str, train: Column, per_class: dict[int, int], id_col: str = "doc_id", text_col: str = "text") -> list[tuple[bytes, int]]:
    """(text, label) of at most per_class[l] labelled documents of each label l, those of the least hash of their id.

    Only rows of `labels` for which `train` holds are read. Null labels and
    texts are left out; the whole texts of at most sum(per_class) labelled
    documents come to the driver.
    """
    spark = docs.sparkSession
    picked = []
    known = labels.where(train).where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(label).cast("int").alias("y")).distinct()
    for y, n in sorted(per_class.items()):
        picked.append(known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(n).select("id", "y").toArrow())
    if not any(t.num_rows for t in picked):
        return []
    kind = T.StructType([T.StructField("id", labels.schema[id_col].dataType), T.StructField("y", T.IntegerType())])
    # An Arrow table goes to the JVM as it is; a list of rows would start Python workers of another kind on every executor, which stay.
    ids = F.broadcast(spark.createDataFrame(pa.concat_tables(picked), kind))  # sum(per_class) rows at most
    rows = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(ids, "id").select("id", "text", "y")
    got = rows.toArrow().to_pylist()
    got.sort(key=lambda r: (hash_order(r["id"]), r["id"], r["text"], r["y"]))
    return [(r["text"].encode(), r["y"]) for r in got]


def hash_order(i) -> int:
    return (int(i) * 0x9E3779B97F4A7C15 & (1 << 64) - 1) if isinstance(i, int) else 0


class Logistic:
    """Ridge logistic regression by Newton steps on standardised columns."""

    def __init__(self, x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, rounds: int = 25):
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-9
        z = np.c_[(x - self.mean) / self.scale, np.ones(len(x))]
        w = np.zeros(z.shape[1])
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
            grad = z.T @ (p - y) / len(y) + ridge * w
            hess = (z * (p * (1 - p))[:, None]).T @ z / len(y) + ridge * np.eye(len(w))
            w -= np.linalg.solve(hess, grad)
        self.weight = w

    def __call__(self, x: np.ndarray) -> np.ndarray:
        z = np.c_[(x - self.mean) / self.scale, np.ones(len(x))]
        return 1 / (1 + np.exp(-np.clip(z @ self.weight, -30, 30)))

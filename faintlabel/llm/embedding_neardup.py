"""Near-duplicate embeddings: spherical k-means cells and blocked cosine products.

Every vector lives in the cell of its nearest centroid. A pair across two cells
is not lost: cells are compared wherever a neighbour within the angle could
live. If y is nearest to b and x to a, <y, b-a> >= 0, and y lies within angle t
of x only if <x, (b-a)/|b-a|> >= -sin t; that test, on either side, decides
which vectors of two cells are compared, so the result is exact whatever the
centroids are.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import checkpointed, star_edges
from .graph import components

#: Vectors that the centroids are fitted on: those of the smallest hash; never more numbers than SAMPLE_VALUES.
SAMPLE_ROWS = 8192
SAMPLE_VALUES = 4_000_000
#: Vectors that one block holds.
TILE = 2048
#: Bytes of blocks that are broadcast at a time.
CHUNK_BYTES = 32 << 20
#: Up to 2 * TILE * MOST_CELLS (33 million) vectors a cell stays two blocks on average; beyond that cells, and the work in each, grow.
MOST_CELLS = 8192


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Unit centroids of unit rows x: seeds spread over the rows, then rounds of assignment and renormalised means."""
    k = max(1, min(k, len(x)))
    c = x[np.linspace(0, len(x) - 1, k).astype(int)].copy()
    for _ in range(rounds):
        at = np.concatenate([(x[i : i + 1024] @ c.T).argmax(1) for i in range(0, len(x), 1024)])
        s = np.zeros_like(c)
        np.add.at(s, at, x)
        n = np.linalg.norm(s, axis=1)
        ok = n > 1e-9
        c[ok] = s[ok] / n[ok, None]
    return c


def _valid(vec: str):
    v = F.col(vec).cast("array<double>")
    finite = F.forall(v, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    nonzero = F.exists(v, lambda e: e != 0.0)
    return F.coalesce(v.isNotNull() & finite & nonzero, F.lit(False))


def links(vectors: DataFrame, threshold: float = 0.95, tile: int = TILE, chunk: int = CHUNK_BYTES) -> DataFrame:
    """(key, links, other) from unit-normalisable vectors (key long, weight long, vec array<float> or array<double>).

    Rows of one key hold one vector; their weights are summed. A key occurs
    once per block pair in which it has links: `links` is the weight of those,
    `other` a member of its component there (or itself). Vectors of different
    length do not link. Every vector is shuffled once and stored once, in a
    block of its cell; block pairs are made by broadcasting `chunk` bytes of
    blocks at a time to all others, so disk is in proportion to the input,
    however many cells are neighbours. Work grows with the pairs of
    neighbouring cells only; for vectors without structure that is all pairs.
    """
    spark = vectors.sparkSession
    dims = {r[0]: r[1] for r in vectors.groupBy(F.size("vec").alias("d")).count().collect()}  # a number for each length that occurs
    out = [x for d in sorted(dims) for x in _links_of(vectors.where(F.size("vec") == d), d, dims[d], threshold, tile, chunk)]
    if not out:
        return spark.createDataFrame([], LINKS)
    return reduce(DataFrame.unionByName, out)


LINKS = "key long, links long, other long"


def _unit(v: np.ndarray) -> np.ndarray:
    u = v.astype(float)
    u /= np.abs(u).max(1, keepdims=True)
    return u / np.linalg.norm(u, axis=1, keepdims=True)


def _sample(vectors: DataFrame, dim: int, n: int) -> np.ndarray:
    """Unit vectors of the keys of least hash."""
    rows = max(64, min(SAMPLE_ROWS, SAMPLE_VALUES // max(1, dim)))
    least = min(1 << 32, (rows << 32) // n + (1 << 20))  # a share of the hashes that holds some more than `rows` of n keys
    low = vectors.withColumn("h", F.xxhash64("key")).where(F.shiftrightunsigned("h", 32) < F.lit(least))
    low = low.groupBy("h", "key").agg(F.first("vec").alias("vec"))
    got = low.orderBy(F.shiftrightunsigned("h", 1), "key").limit(rows).select("vec").toArrow()
    return _unit(np.asarray(got.column(0).combine_chunks().flatten()).reshape(-1, dim))


def _links_of(vectors: DataFrame, dim: int, n: int, threshold: float, tile: int, chunk: int) -> list[DataFrame]:
    single = vectors.schema["vec"].dataType.elementType == T.FloatType()
    kind = np.dtype(np.float32 if single else np.float64)  # as it came: float32 is half the disk, and cosines are in double precision all the same
    x = _sample(vectors, dim, n)
    cells = int(max(1, min(MOST_CELLS, n // (2 * tile), len(x))))
    centre = spherical_kmeans(x, cells) if len(x) else np.ones((1, dim)) / math.sqrt(dim)
    share = np.bincount((x @ centre.T).argmax(1), minlength=len(centre)) / max(1, len(x))
    tiles = np.maximum(1, np.ceil(share * n / tile)).astype(np.int64)
    sine = math.sqrt(max(0.0, 1 - threshold * threshold)) if threshold > 0 else 1.0
    shared = vectors.sparkSession.sparkContext.broadcast((centre, tiles))

    def place(batches):
        c, parts = shared.value
        for b in batches:
            if not b.num_rows:
                continue
            keys, first, inverse = np.unique(np.asarray(b.column(0)), return_index=True, return_inverse=True)
            weight = np.zeros(len(keys), np.int64)
            np.add.at(weight, inverse, np.asarray(b.column(1)))
            v = np.asarray(b.column(2).flatten()).astype(kind, copy=False).reshape(-1, dim)[first]
            cell = (_unit(v) @ c.T).argmax(1)
            part = (_mixed(keys) % parts[cell].astype(np.uint64)).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(weight), pa.array(cell.astype(np.int32)), pa.array(part), pa.array([r.tobytes() for r in v], pa.binary())], names=["key", "weight", "cell", "tile", "vec"])

    def pack(table):
        """Blocks of one cell, each with the cells up to its own that a neighbour of its vectors could live in."""
        c, _ = shared.value
        keys, first, inverse = np.unique(np.asarray(table.column("key")), return_index=True, return_inverse=True)
        weight = np.zeros(len(keys), np.int64)
        np.add.at(weight, inverse, np.asarray(table.column("weight")))
        raw = table.column("vec").take(pa.array(first))
        cell, own = table.column("cell")[0].as_py(), table.column("tile")[0].as_py()
        apart = np.linalg.norm(c[: cell + 1] - c[cell], axis=1)
        rows = []
        for i, at in enumerate(range(0, len(keys), tile)):
            data = b"".join(raw[at : at + tile].to_pylist())
            dot = _unit(np.frombuffer(data, kind).reshape(-1, dim)) @ c[: cell + 1].T
            visits = np.flatnonzero((dot - dot[:, cell:] >= -(sine + 1e-6) * apart - 1e-9).any(0))
            rows.append((cell, own, i, visits.tolist(), keys[at : at + tile].tolist(), weight[at : at + tile].tolist(), data))
        return pa.Table.from_arrays([pa.array(col, t) for col, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    names = ["cell", "tile", "part", "visits", "keys", "weights", "vecs"]
    types = [pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()]
    placed = vectors.select("key", "weight", "vec").mapInArrow(place, "key long, weight long, cell int, tile int, vec binary")
    spread = int(min(tiles.sum(), max(placed.sparkSession.sparkContext.defaultParallelism, n * dim * kind.itemsize >> 25)))
    block = placed.repartition(max(1, spread), "cell", "tile").groupBy("cell", "tile").applyInArrow(pack, "cell int, tile int, part int, visits array<int>, keys array<long>, weights array<long>, vecs binary")
    block = checkpointed(block)

    def compare(batches):
        c, _ = shared.value
        for batch in batches:
            for r in range(batch.num_rows):
                ca, cb = batch.column(0)[r].as_py(), batch.column(1)[r].as_py()
                ka, wa, kb, wb = (np.asarray(batch.column(q)[r].values) for q in (2, 3, 5, 6))
                ua, ub = (_unit(np.frombuffer(batch.column(q)[r].as_buffer(), kind).reshape(-1, dim)) for q in (4, 7))
                if ca != cb:  # of both sides only vectors that a neighbour in the other cell could have
                    way = c[cb] - c[ca]
                    least = -(sine + 1e-6) * np.linalg.norm(way) - 1e-9
                    x, y = np.flatnonzero(ua @ way >= least), np.flatnonzero(ub @ -way >= least)
                    ka, wa, ua, kb, wb, ub = ka[x], wa[x], ua[x], kb[y], wb[y], ub[y]
                i, j = np.nonzero(ua.astype(np.float32) @ ub.astype(np.float32).T >= threshold - 1e-4)
                keep = np.zeros(len(i), bool)
                for at in range(0, len(i), 1 << 16):
                    s = slice(at, at + (1 << 16))
                    keep[s] = np.einsum("ij,ij->i", ua[i[s]], ub[j[s]]) >= threshold
                same = len(ka) == len(kb) and np.array_equal(ka, kb)
                keep &= ka[i] != kb[j]
                i, j = i[keep], j[keep]
                if not len(i):
                    continue
                la = np.bincount(i, wb[j], len(ka)).astype(np.int64)
                keys, total = ka, la
                if not same:
                    lb = np.bincount(j, wa[i], len(kb)).astype(np.int64)
                    keys, total = np.concatenate([ka, kb]), np.concatenate([la, lb])
                node, root = star_edges(ka[i], kb[j])
                has = total > 0
                keys, total = keys[has], total[has]
                order = np.argsort(node)
                at = np.searchsorted(node[order], keys)
                at[at == len(node)] = 0
                other = np.where(node[order][at] == keys, root[order][at], keys)
                yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(total), pa.array(other)], names=["key", "links", "other"])

    at = F.struct("cell", "tile", "part")
    sizes = sorted((tuple(r[:3]), r[3]) for r in block.select("cell", "tile", "part", F.size("keys")).collect())  # four numbers a block
    out, spans, held = [], [], 0
    for place_of, rows in sizes:
        held += rows * (dim * kind.itemsize + 16)
        if not spans or held > chunk:
            spans.append([place_of, place_of])
            held = rows * (dim * kind.itemsize + 16)
        spans[-1][1] = place_of
    for low, high in spans:
        first, last = (F.struct(*(F.lit(k).cast("int").alias(c) for k, c in zip(x, ("cell", "tile", "part"), strict=True))) for x in (low, high))
        a = block.where(F.col("cell").between(low[0], high[0]) & (at >= first) & (at <= last)).select("cell", at.alias("ia"), F.col("keys").alias("ka"), F.col("weights").alias("wa"), F.col("vecs").alias("va"))
        near = F.expr(f"filter(visits, v -> v BETWEEN {low[0]} AND {high[0]})")
        b = block.where(F.col("cell") >= low[0]).select(F.col("cell").alias("cb"), at.alias("ib"), F.explode(near).alias("cell"), F.col("keys").alias("kb"), F.col("weights").alias("wb"), F.col("vecs").alias("vb"))
        pair = b.join(F.broadcast(a), "cell").where("ia <= ib")  # `chunk` bytes and a block at most
        pair = pair.select(F.col("cell").alias("ca"), "cb", "ka", "wa", "va", "kb", "wb", "vb")
        out.append(checkpointed(pair.mapInArrow(compare, LINKS)))
    return out


def _mixed(keys: np.ndarray) -> np.ndarray:
    h = keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return h ^ (h >> np.uint64(29))


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", threshold: float = 0.95) -> DataFrame:
    """(id, n_links, component, kept): one row per input row.

    Vectors that are null, empty or zero, or hold null or non-finite numbers
    link with nothing and are their own component. Equal vectors are compared
    once and count as often as they occur. A row with a null id is a vector of
    its own and never names a component. Other columns are ignored.
    """
    rows = vectors.select(F.col(id_col).alias("id"), F.col(vec_col).alias("raw"))
    kind = vectors.schema[vec_col].dataType.elementType
    as_is = "array<float>" if kind == T.FloatType() else "array<double>"
    rows = rows.withColumn("ok", _valid("raw")).withColumn("vec", F.when(F.col("ok"), F.col("raw").cast(as_is)))
    rows = rows.select("id", "ok", "vec", F.xxhash64("vec").alias("key"))
    good = rows.where("ok")
    distinct = checkpointed(good.groupBy("key").agg(F.count("*").alias("weight"), F.min("id").alias("least")))
    found = links(good.select("key", F.lit(1).cast("long").alias("weight"), "vec"), threshold)
    root = components(found.select(F.col("key").alias("u"), F.col("other").alias("v")))
    counts = found.groupBy("key").agg(F.sum("links").alias("links"))
    named = distinct.select("key", "weight", "least").join(counts, "key", "left").join(root.withColumnRenamed("node", "key"), "key", "left")
    named = checkpointed(named.select("key", "weight", "least", F.coalesce("links", F.lit(0)).alias("links"), F.coalesce("root", "key").alias("root")))
    ids = named.groupBy("root").agg(F.min("least").alias("component"))
    named = named.join(ids, "root").select("key", (F.col("links") + F.col("weight") - 1).alias("n_links"), "component")
    out = rows.select("id", F.when(F.col("ok"), F.col("key")).alias("key")).join(named, "key", "left")
    component = F.when(F.col("key").isNull(), F.col("id")).otherwise(F.col("component"))
    return out.select("id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), component.alias("component")).withColumn("kept", F.coalesce(F.col("id") == F.col("component"), F.lit(False)))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    out = near_duplicates(table(spark, sf_dir, "embeddings"))
    return out.select(F.col("id").alias("vec_id"), "n_links", F.col("component").alias("component_id"), "kept")

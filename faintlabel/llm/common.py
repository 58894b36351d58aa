"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: For tables on a local disk. Hadoop starts a process to set the permissions of a file, and of its checksums where it writes those; each has all the memory of the executor until it runs its own program.
NO_CHECKSUMS = {"fs.file.impl": "org.apache.hadoop.fs.RawLocalFileSystem", "fs.file.impl.disable.cache": "true"}


def checkpointed(df: DataFrame, dictionary: bool = True) -> DataFrame:
    """Writes df as a table to the shared checkpoint folder and reads it back.

    That cuts the lineage, survives lost executors and gives the optimiser true
    sizes (checkpoint() multiplies estimated sizes join by join). The folder is
    spark.checkpoint.dir; a temporary one is made only where that is unset and
    all runs in one process, as in tests. The tables lie in the application's
    own subfolder, which can go when the application ends. Columns of hashes
    have few values that repeat, so a dictionary of them only takes time.
    """
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        shared = sc.getConf().get("spark.checkpoint.dir")
        if not shared and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="checkpoint"))
    path = f"{sc._jsc.sc().getCheckpointDir().get()}/table-{uuid.uuid4().hex}"
    with shuffles_freed(df.sparkSession):
        df.write.options(**NO_CHECKSUMS).option("parquet.enable.dictionary", str(dictionary).lower()).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._path = path
    if _scratch:
        _scratch[-1][path] = out
    return out


#: Of each scope, tables that go with it.
_scratch: list[dict[str, DataFrame]] = []


@contextlib.contextmanager
def scratch() -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Tables that `checkpointed` writes within go at the end, as nothing reads them any more; but not those given to the function it yields, which the scope around has then."""
    own: dict[str, DataFrame] = {}

    def keep(table: DataFrame) -> DataFrame:
        own.pop(table._path, None)
        if len(_scratch) > 1:
            _scratch[-2][table._path] = table
        return table

    _scratch.append(own)
    try:
        yield keep
    finally:
        _scratch.pop()
        dropped(*own.values())


def dropped(*tables: DataFrame) -> None:
    """Deletes tables that `checkpointed` has written; others stay."""
    for t in tables:
        if path := getattr(t, "_path", None):
            for own in _scratch:
                own.pop(path, None)
            t._path = None
            jvm, conf = t.sparkSession._jvm, t.sparkSession._jsparkSession.sessionState().newHadoopConf()
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(conf).delete(at, True)


@contextlib.contextmanager
def shuffles_freed(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of what runs within go as it ends; else they stay until the driver happens to collect its garbage."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


#: Slots of maybe_in: 32 a value, 2^16 at least and 2^27 (a broadcast of 16 MB) at most.
FILTER_BITS = (16, 27)


def maybe_in(values: DataFrame, name: str, most: int | None = None, again: bool = False) -> Callable[[DataFrame, str], DataFrame]:
    """A function that adds _maybe to a table: false only where a column's value is not in values[name]; nulls are values.

    A bit map over hashes is broadcast, so rows that can't match a join need
    not move; with more values than it has slots all rows may, which is slower
    and as right. `most` is how many values there are at most, if that is known;
    `again` keeps the map where it is looked up more than once.
    """
    if most is None:
        with shuffles_freed(values.sparkSession):
            most = values.select(name).distinct().count()
    n = most
    bits = min(max(FILTER_BITS[0], (32 * n).bit_length()), FILTER_BITS[1])
    slot = lambda c: F.shiftrightunsigned(F.xxhash64(c), 64 - bits)
    maps = values.select(slot(name).alias("s")).groupBy(F.bitmap_bucket_number("s").alias("_bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("_bits"))
    # Eight bytes of a map are a long, so that a row is looked up without making strings.
    eight = lambda i: F.conv(F.hex(F.substring("_bits", 8 * i + 1, F.lit(8))), 16, -10).cast("long")
    maps = maps.select("_bucket", F.transform(F.sequence(F.lit(0), F.floor((F.octet_length("_bits") - 1) / 8).cast("int")), eight).alias("_bits"))
    if again:
        maps = checkpointed(maps, dictionary=False)

    def mark(df: DataFrame, column: str) -> DataFrame:
        out = df.withColumn("_slot", slot(column))
        out = out.withColumn("_bucket", F.bitmap_bucket_number("_slot")).join(F.broadcast(maps), "_bucket", "left")  # 2^bits bits
        pos = F.bitmap_bit_position("_slot")
        at = pos.cast("int")
        bit = F.getbit(F.get("_bits", F.shiftright(at, 6)), 56 - at.bitwiseAND(F.lit(56)) + at.bitwiseAND(F.lit(7)))
        return out.withColumn("_maybe", F.coalesce(bit == 1, F.lit(False))).drop("_slot", "_bucket", "_bits")

    return mark


def crc_mod(id_col: str, m: int):
    """crc32(id as text) mod m; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % F.lit(m)


def utf8_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The column's bytes in one array and the n+1 offsets of its rows; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, off, data = column.buffers()
    off = np.frombuffer(off, np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return data, off - off[0]


def give_back() -> None:
    """Returns memory that is free in this process to the system: a Python worker is kept after its task, and so is what it holds."""
    gc.collect()  # closures of earlier tasks refer to themselves
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim is not None:
        trim(0)


def row_slices(off: np.ndarray, max_bytes: int = 1 << 20):
    """Ranges of rows of at most max_bytes together (or one row)."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + max_bytes, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def byte_class(*ranges: tuple[int, int]) -> np.ndarray:
    out = np.zeros(256, bool)
    for a, b in ranges:
        out[a : b + 1] = True
    return out


LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = byte_class((9, 13), (32, 32))
NONSPACE = ~SPACE
#: Bytes of [^\x00-\x2F\x3A-\x60\x7B-\x7F]: digits, a-z (after lower-casing) and all beyond ASCII.
ALNUM = byte_class((0x30, 0x39), (0x61, 0x7A), (0x80, 0xFF))


def word_spans(data: np.ndarray, off: np.ndarray, inside: np.ndarray):
    """Starts and ends of maximal runs of `inside` bytes within rows, and for each row the index of its first word (n+1 long)."""
    if not len(data):
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(off), np.int64)
    w = inside[data]
    first, last = w.copy(), w.copy()
    first[1:] &= ~w[:-1]
    last[:-1] &= ~w[1:]
    edge = off[:-1][off[:-1] < off[1:]]
    first[edge] = w[edge]
    edge = edge[edge > 0] - 1
    last[edge] = w[edge]
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last) + 1, np.searchsorted(starts, off, "left")


_BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(_BASE, -1, 1 << 64)
_pow = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int):
    if len(_pow[0]) < n:
        with np.errstate(over="ignore"):
            for k, b in enumerate((_BASE, _INV)):
                p = np.full(n, b, np.uint64)
                p[0] = 1
                _pow[k] = np.multiply.accumulate(p)
    return _pow[0][:n], _pow[1][:n]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte spans: polynomial prefix sums modulo 2^64, then a mixer. Equal bytes give equal hashes."""
    up, down = _powers(len(data) + 1)
    with np.errstate(over="ignore"):
        pre = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:-1], out=pre[1:])
        h = (pre[ends] - pre[starts]) * down[starts]
        h ^= h >> np.uint64(31)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0x94D049BB133111EB)
        return h ^ (h >> np.uint64(32))


def star_edges(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning star (node, smallest node) for each component of the given edges; node values are compared as given."""
    nodes, ix = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = ix[: len(u)], ix[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        while not np.array_equal(new, nxt := new[new]):
            new = nxt
        if np.array_equal(new, label):
            break
        label = new
    far = label != np.arange(len(nodes))
    return nodes[far], nodes[label[far]]

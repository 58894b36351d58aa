"""Near-duplicate documents by SimHash with bit-sliced distance counting.

Fingerprints come from 3-word shingles; fingerprints that differ in at most
`radius` bits are linked. Candidates share all but `radius` of radius+2 blocks
of the fingerprint (exact by the pigeonhole principle). Within a bucket the
fingerprints are laid out vertically: one 64-bit word holds one bit of 64
fingerprints, so an XOR and a carry-save adder step update 64 distances at
once, and a word is abandoned as soon as every lane has passed the radius.

keep_one_similar is the stage of the corpus pipeline. It links documents whose
sets of 5-word shingles have a Jaccard similarity of 0.8 or more: candidates
share a band of minima or, which no similar pair fails to do, one of the first
shingles in an order of all; each link is checked on the shingles themselves.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, NONSPACE, SPACE, checkpointed, maybe_in, row_slices, scratch, span_hashes, star_edges, utf8_buffer, word_spans
from .graph import components, groups_in_buckets

SHINGLE_WORDS = 3
SEED = 42
RADIUS = 2
#: Most fingerprints of a bucket that one task compares with as many others.
TILE = 512
SIMILAR_WORDS = 5
SIMILARITY = 0.8
#: Minima a band and bands: a pair of similarity 0.8 shares no band with probability (1 - 0.8^4)^16, about 0.0002; buckets of shingles find it then.
BAND_ROWS, BANDS = 4, 16
#: A shingle that so many documents have among their least hashes is a common one, by which no pair is looked for while there are others.
COMMON = 200
#: Words of 64 parity bits that a set of shingles is known by before it is compared itself.
PARITIES = 8
#: Such words that a pair is looked at by before the sets move; large sets differ in nearly all bits of fewer.
WIDE = 64

_FOLD = LOWER.copy()
_FOLD[SPACE] = 32
ONE = np.uint64(1)


def fingerprints_of(data: np.ndarray, off: np.ndarray, shingle: int = SHINGLE_WORDS, seed: int = SEED) -> np.ndarray:
    """Unsigned fingerprints of the rows of a byte buffer."""
    n = len(off) - 1
    out = np.zeros(n, np.uint64)
    starts, ends, first = word_spans(data, off, NONSPACE)
    if not len(starts):
        return out
    low = _FOLD[data]
    keep = NONSPACE[data]
    keep[1:] |= NONSPACE[data[:-1]]
    at = np.cumsum(keep) - 1
    text = low[keep].tobytes()
    starts, ends = at[starts], at[ends - 1] + 1
    words = np.diff(first)
    rows = np.flatnonzero(words)
    count = np.maximum(words[rows] - shingle + 1, 1)
    begin = np.concatenate([[0], np.cumsum(count)])
    i = np.arange(begin[-1]) - np.repeat(begin[:-1], count) + np.repeat(first[rows], count)
    j = np.minimum(i + shingle, np.repeat(first[rows + 1], count)) - 1
    digest = xxhash.xxh64_intdigest
    h = np.fromiter((digest(text[a:b], seed) for a, b in zip(starts[i].tolist(), ends[j].tolist(), strict=True)), np.uint64, len(i))
    for lo, hi in _runs(begin, 1 << 17):
        bits = np.unpackbits(h[begin[lo] : begin[hi]].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        sums = np.add.reduceat(bits, begin[lo:hi] - begin[lo], axis=0, dtype=np.int32)
        major = 2 * sums > count[lo:hi, None]
        out[rows[lo:hi]] = np.packbits(major, axis=1, bitorder="little").view(np.uint64).ravel()
    return out


def _runs(begin: np.ndarray, most: int):
    i, n = 0, len(begin) - 1
    while i < n:
        j = min(n, max(i + 1, int(np.searchsorted(begin, begin[i] + most, "right")) - 1))
        yield i, j
        i = j


def fingerprint(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, mark, fp): one row per input row; fp is the fingerprint as a signed long, 0 for null or wordless text; mark is a hash of the text."""

    def scan(batches):
        for b in batches:
            data, off = utf8_buffer(b.column(2))
            fp = [fingerprints_of(data[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in row_slices(off)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(np.concatenate(fp or [np.zeros(0, np.uint64)]).view(np.int64))], names=["id", "mark", "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("mark"), F.col(text_col).alias("text")).mapInArrow(scan, f"id {kind}, mark long, fp long")


def planes(fps: np.ndarray) -> np.ndarray:
    """Bit planes of blocks of 64 fingerprints: (blocks, 64 lanes) to (blocks, 64 planes), a word a plane."""
    bits = np.unpackbits(np.ascontiguousarray(fps).view(np.uint8).reshape(len(fps), 64, 8), axis=2, bitorder="little")
    return np.packbits(np.ascontiguousarray(bits.transpose(0, 2, 1)), axis=2, bitorder="little").reshape(-1).view(np.uint64).reshape(len(fps), 64)


def lanes_within(x: np.ndarray, block: np.ndarray, plane: np.ndarray, valid: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """For each pair (x[i], block[i]) a word whose bit k says that lane k of the block is within radius of x[i].

    Counters are vertical too: `count` holds the bits of 64 distances, added
    to by a ripple of half adders; a lane whose count passes the radius stays in `over`.
    """
    width = max(1, int(radius + 1).bit_length())
    over = ~valid[block]
    count = [np.zeros(len(x), np.uint64) for _ in range(width)]
    live = np.arange(len(x))
    out = np.zeros(len(x), np.uint64)
    xs, bs = x, block
    for p in range(64):
        carry = plane[bs, p] ^ (np.uint64(0) - ((xs >> np.uint64(p)) & ONE))
        carry &= ~over
        for c in range(width):
            carry, count[c] = count[c] & carry, count[c] ^ carry
        hit = np.full(len(xs), ~np.uint64(0))
        for c in range(width):  # lanes whose count is radius + 1
            hit &= count[c] if (radius + 1) >> c & 1 else ~count[c]
        over |= hit
        if p % 8 == 7:
            stay = over != ~np.uint64(0)
            if not stay.all():
                live, xs, bs, over = live[stay], xs[stay], bs[stay], over[stay]
                count = [c[stay] for c in count]
            if not len(live):
                break
    out[live] = ~over
    return out


def bucket_links(groups: list[tuple[np.ndarray, np.ndarray]], radius: int = RADIUS, most: int = 1 << 19) -> tuple[np.ndarray, np.ndarray]:
    """Star edges that span the links between a and b of each group."""
    blocks, valid, xs, bs = [], [], [], []
    edges: list[tuple[np.ndarray, np.ndarray]] = []
    n = size = 0

    def flush():
        nonlocal n, size
        if not xs:
            return
        lanes = np.concatenate(blocks)
        x, block = np.concatenate(xs), np.concatenate(bs)
        word = lanes_within(x, block, planes(lanes), np.concatenate(valid), radius)
        some = np.flatnonzero(word)
        for at in range(0, len(some), 1 << 14):
            part = some[at : at + (1 << 14)]
            bit = np.unpackbits(word[part].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            i, lane = np.nonzero(bit)
            u, v = x[part][i].view(np.int64), lanes[block[part][i], lane].view(np.int64)
            other = u != v
            if other.any():
                edges.append(star_edges(u[other], v[other]))
        for kept in (blocks, valid, xs, bs):
            kept.clear()
        n = size = 0

    for a, b in groups:
        w = -(-len(b) // 64)
        lanes = np.zeros(w * 64, np.uint64)
        lanes[: len(b)] = b
        ok = np.zeros(w * 64, np.uint8)
        ok[: len(b)] = 1
        blocks.append(lanes.reshape(w, 64))
        valid.append(np.packbits(ok, bitorder="little").view(np.uint64))
        xs.append(np.repeat(a, w))
        bs.append(np.tile(np.arange(n, n + w), len(a)))
        n += w
        size += len(a) * w
        if size >= most:
            flush()
    flush()
    if not edges:
        z = np.zeros(0, np.int64)
        return z, z
    return star_edges(*(np.concatenate([e[k] for e in edges]) for k in (0, 1)))


def links(fps: DataFrame, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """Edges (u, v) between the distinct fingerprints in column fp that connect all that lie within radius of each other.

    Buckets with one member are dropped by a count before any list is made;
    larger ones are cut into tiles of about `tile` fingerprints, and each pair
    of tiles is a row of its own, so no task holds a whole hot bucket.
    """
    n = radius + 2
    cut = [64 * i // n for i in range(n + 1)]
    mask = [((1 << (cut[i + 1] - cut[i])) - 1) << cut[i] for i in range(n)]
    both = [sum(mask[i] for i in c) for c in combinations(range(n), n - radius)]
    signed = [m - (1 << 64) if m >> 63 else m for m in both]
    keyed = fps.select("fp", F.explode(F.array(*(F.struct(F.lit(t).alias("t"), F.col("fp").bitwiseAND(F.lit(m)).alias("key")) for t, m in enumerate(signed)))).alias("k")).select("fp", "k.t", "k.key")
    shared = keyed.groupBy("t", "key").agg(F.count("*").alias("n")).where("n > 1")
    member = keyed.join(shared, ["t", "key"]).withColumn("tiles", F.ceil(F.col("n") / tile).cast("int"))
    member = member.withColumn("tile", F.pmod(F.xxhash64("fp", "t"), F.col("tiles")).cast("int"))
    tiles = member.groupBy("t", "key", "tiles", "tile").agg(F.collect_list("fp").alias("fps"))
    paired = tiles.select("t", "key", "tile", "fps", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("other"))
    paired = paired.groupBy("t", "key", F.least("tile", "other").alias("i"), F.greatest("tile", "other").alias("j")).agg(F.collect_list(F.struct("tile", "fps")).alias("sides"))
    a = F.col("sides")[0]["fps"]
    b = F.when(F.size("sides") > 1, F.col("sides")[1]["fps"]).otherwise(a)

    def compare(batches):
        for batch in batches:
            side = []
            for k in (0, 1):
                c = batch.column(k)
                val, o = np.asarray(c.flatten()).view(np.uint64), np.concatenate([[0], np.cumsum(np.diff(np.asarray(c.offsets)))])
                side.append([val[o[r] : o[r + 1]] for r in range(len(c))])
            u, v = bucket_links(list(zip(*side, strict=True)), radius)
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

    return paired.select(a.alias("a"), b.alias("b")).mapInArrow(compare, "u long, v long").distinct()


def _classes(fps: DataFrame, radius: int) -> DataFrame:
    """(fp, root, component) of the distinct fingerprints."""
    distinct = checkpointed(fps.groupBy("fp").agg(F.min("id").alias("least")))
    roots = components(links(distinct.select("fp"), radius))
    named = checkpointed(distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root")))
    return named.join(named.groupBy("root").agg(F.min("least").alias("component")), "root").select("fp", "root", "component")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """(id, fp, component): one row per input row.

    Null or wordless text has fingerprint 0 and links like any other; repeated
    rows share a fingerprint; a null id never becomes a component's name (a
    component of null ids only has a null one); an empty table gives no rows;
    other columns of docs are ignored.
    """
    fps = checkpointed(fingerprint(docs, id_col, text_col))
    return fps.join(_classes(fps, radius), "fp").select("id", "fp", "component")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """docs with one row of each near-duplicate component: that of its smallest id (nulls last), then the smallest text hash.

    Rows of one id and text are one row; all columns stay as they are.
    """
    fps = checkpointed(fingerprint(docs, id_col, text_col))
    return _least_rows(docs, checkpointed(fps.join(_classes(fps, radius), "fp").select("id", "mark", "root")), id_col, text_col)


def _least_rows(docs: DataFrame, rooted: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One row of docs for each root; rooted is a table (id, mark, root). Only rows whose id may be in a group of several rows move."""
    first = F.min(F.struct(F.col("id").isNull().alias("n"), "id", "mark"))
    groups = checkpointed(rooted.groupBy("root").agg(first.alias("k"), F.count("*").alias("n")))
    some = maybe_in(rooted.join(groups.where("n > 1").select("root").hint("merge"), "root"), "id")
    kept = some(groups.select(F.col("k.id").alias("_id"), F.col("k.mark").alias("_mark")), "_id").where("_maybe").drop("_maybe")
    rows = some(docs.select(F.struct("*").alias("_row"), F.col(id_col).alias("_id"), F.xxhash64(text_col).alias("_mark")), "_id")
    moved = rows.where("_maybe")
    on = moved["_id"].eqNullSafe(kept["_id"]) & (moved["_mark"] == kept["_mark"])
    moved = moved.join(kept.hint("merge"), on, "left_semi").dropDuplicates(["_id", "_mark"])
    return moved.select("_row.*").unionByName(rows.where(~F.col("_maybe")).select("_row.*"))


def shingle_sets(data: np.ndarray, off: np.ndarray, shingle: int = SIMILAR_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingle hashes of all rows, sorted in each, and where each row's begin (n+1 long). A row without words holds one 0."""
    n = len(off) - 1
    starts, ends, first = word_spans(data, off, NONSPACE)
    words = np.diff(first)
    count = np.where(words > 0, np.maximum(words - shingle + 1, 1), 0)
    row = np.repeat(np.arange(n), count)
    h = np.zeros(0, np.uint64)
    if len(starts):
        keep = NONSPACE[data]
        keep[1:] |= NONSPACE[data[:-1]]
        at = np.cumsum(keep) - 1
        i = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + first[row]
        j = np.minimum(i + shingle, first[row + 1]) - 1
        h = span_hashes(_FOLD[data][keep], at[starts[i]], at[ends[j] - 1] + 1)
    none = np.flatnonzero(words == 0)
    row, h = np.concatenate([row, none]), np.concatenate([h, np.zeros(len(none), np.uint64)])
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    new = np.concatenate([[True], (row[1:] != row[:-1]) | (h[1:] != h[:-1])]) if len(h) else np.zeros(0, bool)
    return h[new], np.searchsorted(row[new], np.arange(n + 1))


def _bands(h: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash of each row's set, and its bands."""
    rng = np.random.default_rng(SEED)
    band = np.zeros((len(begin) - 1, BANDS), np.uint64)
    with np.errstate(over="ignore"):
        for b in range(BANDS):
            for _ in range(BAND_ROWS):
                factor, more = rng.integers(0, 1 << 63, 2, dtype=np.uint64)
                x = (h ^ more) * (factor | ONE)
                least = np.minimum.reduceat((x ^ (x >> np.uint64(32))) * np.uint64(0x9E3779B97F4A7C15), begin[:-1])
                band[:, b] = (band[:, b] ^ least) * np.uint64(0xBF58476D1CE4E5B9) + (least >> np.uint64(29))
        whole = np.add.reduceat((h ^ (h >> np.uint64(31))) * np.uint64(0x94D049BB133111EB), begin[:-1])
    return whole, band


def _least(h: np.ndarray, begin: np.ndarray, similarity: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The least hashes of each row's set and where each row's begin: a tenth of them more than two similar sets need to share one; and how many that are."""
    n = np.diff(begin)
    need = n - np.ceil(n * similarity - 1e-9).astype(np.int64) + 1
    count = np.minimum(n, need + n // 10)
    start = np.concatenate([[0], np.cumsum(count)])
    return h[np.arange(start[-1]) - np.repeat(start[:-1] - begin[:-1], count)], start, count - need


def _parities(h: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """PARITIES words a row: whether an even or odd number of the row's hashes fall on each bit."""
    bits = PARITIES * 64
    row = np.repeat(np.arange(len(begin) - 1), np.diff(begin))
    count = np.bincount(row * bits + (h % np.uint64(bits)).astype(np.int64), minlength=(len(begin) - 1) * bits)
    return np.packbits((count & 1).astype(np.uint8), bitorder="little").view(np.int64).reshape(-1, PARITIES)


def _wide(h: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """The same with WIDE words."""
    at = np.repeat(np.arange(len(begin) - 1) * WIDE, np.diff(begin)) + ((h >> np.uint64(6)) % np.uint64(WIDE)).astype(np.int64)
    out = np.zeros((len(begin) - 1) * WIDE, np.uint64)
    np.bitwise_xor.at(out, at, ONE << (h & np.uint64(63)))
    return out.view(np.int64)


def _alike(similarity: float):
    """Conditions on two structs of a set's size and parities (n, s0, ...), on two of the sets themselves (grams), and on two of a size and more parities (n, wide): may be, are, and are not similar enough.

    Two sets differ in at least as many elements as their parities do in bits,
    and similar ones in few, by their sizes.
    """

    def maybe(f: str, g: str):
        m, n = F.col(f)["n"], F.col(g)["n"]
        apart = sum((F.bit_count(F.col(f)[f"s{k}"].bitwiseXOR(F.col(g)[f"s{k}"])) for k in range(PARITIES)), F.lit(0))
        return (F.least(m, n) >= F.greatest(m, n) * F.lit(similarity) - F.lit(1e-9)) & (apart <= (m + n) * F.lit((1 - similarity) / (1 + similarity)) + F.lit(1e-6))

    def linked(f: str, g: str):
        x, y = F.col(f)["grams"], F.col(g)["grams"]
        shared = F.size(F.array_intersect(x, y))
        return shared >= (F.size(x) + F.size(y) - shared) * F.lit(similarity) - F.lit(1e-9)

    def unlike(f: str, g: str):
        apart = F.expr(f"aggregate(zip_with({f}.wide, {g}.wide, (x, y) -> bit_count(x ^ y)), 0, (s, x) -> s + x)")
        return apart > (F.col(f)["n"] + F.col(g)["n"]) * F.lit((1 - similarity) / (1 + similarity)) + F.lit(1e-6)

    return maybe, linked, unlike


def _by_shingles(marks: DataFrame, every: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """(key, node): buckets of single shingles in which every similar pair meets. `every` gives (whole, key) of all shingles of sets."""
    least = marks.select("whole", F.explode("least").alias("key"))
    counts = least.groupBy("key").agg(F.min("whole").alias("a"), F.max("whole").alias("b"), F.count("*").alias("n")).where("a <> b").select("key", "n")
    counts = checkpointed(counts, dictionary=False)
    # Few shingles are shared, so few rows need to move after that.
    some = maybe_in(counts, "key")(least, "key").where("_maybe").select("key", "whole").distinct()
    some = checkpointed(some.join(counts.hint("merge"), "key"), dictionary=False)
    common = some.where(F.col("n") > COMMON).groupBy("whole").agg(F.count("*").alias("common"))
    short = common.join(marks.select("whole", "spare").distinct().hint("merge"), "whole").where("common > spare").select("whole")
    short = checkpointed(short)
    if not short.isEmpty():
        # Those are in all their buckets, and there with what has the shingle among its least hashes, shared among those or not.
        more = checkpointed(every(short), dictionary=False)
        # Sets in all their buckets need not be found there again.
        others = marks.join(short.hint("merge"), "whole", "left_anti").select("whole", F.explode("least").alias("key"))
        met = maybe_in(more, "key")(others, "key").where("_maybe").select("key", "whole").distinct()
        met = met.join(some.where(F.col("n") > COMMON).select("key").distinct().hint("merge"), "key", "left_anti")
        some = some.where(F.col("n") <= COMMON).select("key", "whole").unionByName(met).unionByName(more).distinct()
        held = some.groupBy("key").agg(F.min("whole").alias("a"), F.max("whole").alias("b")).where("a <> b").select("key")
        some = some.join(held.hint("merge"), "key")
    else:
        some = some.where(F.col("n") <= COMMON)
    return some.select(F.xxhash64(F.lit("shingle"), "key").alias("key"), F.col("whole").alias("node"))


def keep_one_similar(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY, shingle: int = SIMILAR_WORDS) -> DataFrame:
    """docs with one row of each component of documents that are similar by their shingles.

    Which one, and the rest, as keep_one has it: the row of the smallest id
    (nulls last), then the smallest text hash; rows of one id and text are one
    row; all columns stay. Texts without words are similar to each other and to
    no other; an empty table gives an empty one.

    Bands find most groups, but by chance not every similar pair. What makes it
    exact are buckets of single shingles: in any order of all shingles, two
    similar sets share one that is among the first of both. The order is that
    of hashes, with common shingles after all others, so that no bucket is
    large for a passage that many documents have. A set that has too few others
    among its least hashes is in the buckets of all its shingles.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    parities = [f"s{k}" for k in range(PARITIES)]

    def sketch(batches):
        for b in batches:
            data, off = utf8_buffer(b.column(2))
            for i, j in row_slices(off):
                sets = shingle_sets(data[off[i] : off[j]], off[i : j + 1] - off[i], shingle)
                whole, band = _bands(*sets)
                least, start, spare = _least(*sets, similarity)
                least = pa.ListArray.from_arrays(pa.array(start.astype(np.int32)), pa.array(least.view(np.int64)))
                bands = pa.ListArray.from_arrays(pa.array(np.arange(0, band.size + 1, BANDS, dtype=np.int32)), pa.array(band.ravel().view(np.int64)))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i), b.column(1).slice(i, j - i), pa.array(whole.view(np.int64)), bands, least, pa.array(spare)], names=["id", "mark", "whole", "bands", "least", "spare"])

    def wide(h, begin):
        return pa.ListArray.from_arrays(pa.array(np.arange(0, len(begin) * WIDE, WIDE, dtype=np.int32)), pa.array(_wide(h, begin)))

    def spell(batches):
        for b in batches:
            data, off = utf8_buffer(b.column(1))
            for i, j in row_slices(off):
                h, begin = shingle_sets(data[off[i] : off[j]], off[i : j + 1] - off[i], shingle)
                odd = _parities(h, begin)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i), pa.ListArray.from_arrays(pa.array(begin.astype(np.int32)), pa.array(h.view(np.int64))), *(pa.array(c) for c in odd.T.copy()), wide(h, begin)], names=["whole", "grams", *parities, "wide"])

    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("mark"), F.col(text_col).alias("text"))
    with scratch() as keep:
        marks = checkpointed(rows.mapInArrow(sketch, f"id {kind}, mark long, whole long, bands array<long>, least array<long>, spare long"), dictionary=False)
        one = checkpointed(marks.groupBy("whole").agg(F.first("bands").alias("bands"), F.min("mark").alias("mark")))
        keyed = one.select("whole", F.posexplode("bands").alias("t", "band")).select(F.xxhash64("t", "band").alias("key"), "whole")
        shared = keyed.groupBy("key").agg(F.min("whole").alias("a"), F.max("whole").alias("b")).where("a <> b").select("key")
        inside = keyed.join(shared.hint("merge"), "key").select("key", F.col("whole").alias("node"))

        def sets_of(wholes: DataFrame) -> DataFrame:
            wanted = checkpointed(wholes.join(one.select("whole", "mark").hint("merge"), "whole"))
            texts = maybe_in(wanted, "mark")(rows.select("mark", "text"), "mark").where("_maybe").select("mark", "text")
            # Texts are made distinct by what they are joined on, so they move once.
            texts = texts.dropDuplicates(["mark"]).join(wanted.hint("merge"), "mark").select("whole", "text")
            return texts.mapInArrow(spell, f"whole long, grams array<long>, {', '.join(f'{c} long' for c in parities)}, wide array<long>")

        inside = checkpointed(inside.unionByName(_by_shingles(marks, lambda wholes: sets_of(wholes).select("whole", F.explode("grams").alias("key")))))
        # The shingles of every set that is in a bucket are spelt out once.
        sets = sets_of(inside.select(F.col("node").alias("whole")).distinct())
        sets = checkpointed(sets.select(F.col("whole").alias("node"), F.struct(F.size("grams").alias("n"), *parities).alias("f"), F.struct("grams").alias("g"), F.struct(F.size("grams").alias("n"), "wide").alias("h")))
        maybe, linked, unlike = _alike(similarity)
        roots = groups_in_buckets(inside, sets, maybe, linked, once=False, unlike=unlike)
        rooted = marks.select("id", "mark", "whole").join(roots, marks.whole == roots.node, "left").select("id", "mark", F.coalesce("root", "whole").alias("root"))
        rooted = keep(checkpointed(rooted))
    return _least_rows(docs, rooted, id_col, text_col)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))

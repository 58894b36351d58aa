"""Language-model scores by context-tree weighting over bytes, and a unigram base.

A byte is coded as eight binary decisions; each decision has a context tree of
its own over the bytes before it. Every node keeps a Krichevsky-Trofimov
estimate, and its weighted probability mixes that estimate with the product of
its children's, one half each, so all depths up to DEPTH take part. The KT
probability of a node depends on its two counts only, so training is counting:
n-gram counts of all training text are summed in Spark, and the weights follow
bottom-up from them.

The model grows with the corpus and leaves no context out: it stays a table of
counts. Trees below one context of SPLIT bytes don't depend on each other, so
they are built where the counts are, many to a task; only the depths above, whose
size the alphabet bounds, come together in the driver and are broadcast. Texts
are scored in pieces: the distinct n-grams of a piece go to the trees that know
them, and their values come back to the piece. All that moves is sorted and packed.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, NONSPACE, SPACE, checkpointed, crc_mod, row_slices, span_hashes, utf8_buffer, word_spans

DEPTH = 5
#: Depths above this one are broadcast: at most 256^2 contexts of two bytes, whatever the corpus.
SPLIT = 3
#: N-grams of the model that one group of trees holds on average, and n-grams of pieces that it looks up at a time.
GROUP = 1 << 16
ASKED = 1 << 18
#: Bytes of text whose distinct n-grams are looked up together.
PIECE = 8 << 20
#: Tokens with at least 1/2^20 of all occurrences, so at most 2^20 tokens, are scored where the text is; rarer ones by a join.
FREQUENT = 1 << 20
#: N-grams that a task gathers before it passes their counts on, and text that is worked on at a time.
HELD = 2 << 20
CHUNK = 1 << 20

_FOLD = LOWER.copy()
_FOLD[SPACE] = 32
_FOLD[0] = 1
U = np.uint64
_TEXT = pa.struct([("symbols", pa.binary()), ("sizes", pa.binary())])
_ASKED = pa.list_(pa.struct([("group", pa.int64()), ("grams", pa.binary())]))


class Lookup:
    """Values by 64-bit key: open addressing in two arrays."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        bits = max(4, int(max(1, 2 * len(keys)) - 1).bit_length())
        self.shift, self.mask = U(64 - bits), (1 << bits) - 1
        self.keys = np.zeros(1 << bits, np.uint64)
        self.values = np.zeros(1 << bits, values.dtype)
        used = np.zeros(1 << bits, bool)
        at, left = self._slot(keys), np.arange(len(keys))
        while len(left):
            free = ~used[at]
            _, one = np.unique(at[free], return_index=True)
            put = np.flatnonzero(free)[one]
            used[at[put]] = True
            self.keys[at[put]], self.values[at[put]] = keys[left[put]], values[left[put]]
            stay = np.ones(len(left), bool)
            stay[put] = False
            left, at = left[stay], (at[stay] + 1) & self.mask
        self.used = used

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((keys * U(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def __call__(self, keys: np.ndarray, missing) -> tuple[np.ndarray, np.ndarray]:
        """Values and whether each key is there."""
        at = self._slot(keys)
        hit = self.used[at] & (self.keys[at] == keys)
        out = np.where(hit, self.values[at], missing)
        left = np.flatnonzero(~hit & self.used[at])
        at = at[left]
        while len(left):
            at = (at + 1) & self.mask
            same = self.used[at] & (self.keys[at] == keys[left])
            out[left[same]] = self.values[at[same]]
            hit[left[same]] = True
            go = ~same & self.used[at]
            left, at = left[go], at[go]
        return out, hit


def coded(data: np.ndarray, off: np.ndarray, depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """The symbols of all rows, and for each row where its first one is (n+1 long).

    A row is `depth` zeros, its words in lower case with single spaces between
    them, and a zero that ends it.
    """
    n = len(off) - 1
    ws, we, first = word_spans(data, off, NONSPACE)
    keep = NONSPACE[data]
    if len(data) > 1:
        keep[1:] |= NONSPACE[data[:-1]]
    keep[off[:-1][off[:-1] < off[1:]]] = NONSPACE[data[off[:-1][off[:-1] < off[1:]]]]
    # The space after the last word of a row goes too.
    last = we[first[1:][first[1:] > first[:-1]] - 1] if len(we) else np.zeros(0, np.int64)
    inside = last < np.repeat(off[1:], 1)[first[1:] > first[:-1]] if len(we) else np.zeros(0, bool)
    keep[last[inside]] = False
    at = np.concatenate([[0], np.cumsum(keep)])
    size = at[off[1:]] - at[off[:-1]] + depth + 1
    begin = np.concatenate([[0], np.cumsum(size)])
    out = np.zeros(begin[-1], np.uint8)
    row = np.repeat(np.arange(n), size - depth - 1)
    place = np.arange(len(row)) - at[off[:-1]][row] + begin[row] + depth
    out[place] = _FOLD[data][keep]
    return out, begin


def grams(symbols: np.ndarray, begin: np.ndarray, depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """For every symbol after a row's padding a long of the `depth` symbols before it and itself (lowest byte); and each row's number of them."""
    key = np.zeros(max(0, len(symbols) - depth), np.uint64)
    for k in range(depth + 1):
        key = (key << U(8)) | symbols[k : k + len(key)]
    size = np.diff(begin)
    keep = np.ones(len(key), bool)
    for k in range(depth):  # windows that reach into the next row
        keep[begin[1:-1] - depth + k] = False
    return key[keep], size - depth


def gram_counts(docs: DataFrame, text_col: str = "text", depth: int = DEPTH) -> DataFrame:
    """(gram, n): how often each n-gram occurs in docs; tasks pass on sums, which Spark adds up."""

    def count(batches):
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def merged():
            k, c = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
            order = np.argsort(k, kind="stable")
            k, c = k[order], c[order]
            new = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
            return k[new], np.add.reduceat(c, new)

        def send(k, c):
            for i in range(0, len(k), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(k[i : i + (1 << 16)].view(np.int64)), pa.array(c[i : i + (1 << 16)])], names=["gram", "n"])

        for b in batches:
            data, off = utf8_buffer(b.column(0))
            for i, j in row_slices(off, CHUNK):
                key, _ = grams(*coded(data[off[i] : off[j]], off[i : j + 1] - off[i], depth), depth)
                key.sort()
                new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
                held.append((key[new], np.diff(np.concatenate([new, [len(key)]]))))
                if sum(len(h[0]) for h in held) > HELD:
                    held = [merged()]
                    if len(held[0][0]) > HELD // 2:
                        yield from send(*held[0])
                        held = []
        if held:
            yield from send(*merged())

    return docs.select(text_col).mapInArrow(count, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n"))


def _log_gamma(x: np.ndarray) -> np.ndarray:
    shift = np.zeros_like(x)
    y = x.copy()
    for _ in range(8):
        low = y < 8
        shift[low] += np.log(y[low])
        y[low] += 1
    return (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5) - shift


def log_kt(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Natural log of the KT probability of a zeros and b ones."""
    a, b = a.astype(float), b.astype(float)
    return _log_gamma(a + 0.5) + _log_gamma(b + 0.5) - math.log(math.pi) - _log_gamma(a + b + 1)


class ContextTree:
    """The nodes of depths low to high. Those of depth `high` are given: sorted keys, counts of zeros and ones, and the
    log product of their children's weighted probabilities (none for leaves)."""

    def __init__(self, low: int, high: int, key: np.ndarray, n0: np.ndarray, n1: np.ndarray, split: np.ndarray | None = None):
        self.levels: list[tuple] = []
        for d in range(high, low - 1, -1):
            kt = log_kt(n0, n1)
            half = 0.0 if split is None else math.log(2)
            weighted = kt if split is None else np.logaddexp(kt, split) - half
            self.levels.insert(0, (d, key, np.exp(kt - half - weighted).astype(np.float32), ((n1 + 0.5) / (n0 + n1 + 1.0)).astype(np.float32)))
            #: What the depth above `low` needs of the nodes below it.
            key, n0, n1, split = self.above = self._summed(key & U((1 << 8 * d) - 1), n0, n1, weighted) if d else (key, n0, n1, weighted)

    @staticmethod
    def _summed(key: np.ndarray, n0: np.ndarray, n1: np.ndarray, weighted: np.ndarray):
        key, at = np.unique(key, return_inverse=True)
        return key, *(np.bincount(at, n, len(key)).astype(np.int64) for n in (n0, n1)), np.bincount(at, weighted, len(key))

    @classmethod
    def of_grams(cls, low: int, high: int, gram: np.ndarray, n: np.ndarray) -> ContextTree:
        """From distinct n-grams and their counts. A node's key is its context, then the byte's bits so far behind a one."""
        parts = []
        context, byte = gram >> U(8) << U(8), gram & U(255)
        for k in range(8):  # nodes of different k are different
            key, at = np.unique(context | (U(1 << k) | (byte >> U(8 - k))), return_inverse=True)
            one = np.bincount(at, n * ((byte >> U(7 - k)) & U(1)).astype(np.int64), len(key)).astype(np.int64)
            parts.append((key, np.bincount(at, n, len(key)).astype(np.int64) - one, one))
        key = np.concatenate([p[0] for p in parts])
        order = np.argsort(key, kind="stable")
        return cls(low, high, key[order], *(np.concatenate([p[i] for p in parts])[order] for i in (1, 2)))


def log10_values(trees: list[ContextTree], gram: np.ndarray) -> np.ndarray:
    """log10 P(last byte | bytes before it), by trees that follow each other in depth."""
    out = np.zeros(len(gram))
    byte = gram & U(255)
    levels = [x for t in trees for x in t.levels]
    for k in range(8):
        bits, bit = U(1 << k) | (byte >> U(8 - k)), (byte >> U(7 - k)) & U(1)
        p, left = np.zeros(len(gram)), np.ones(len(gram))
        live = np.arange(len(gram))
        for d, keys, weight, own in levels:
            want = ((gram[live] >> U(8) << U(8)) & U((1 << (8 * (d + 1))) - 1)) | bits[live]
            at = np.searchsorted(keys, want)
            at[at == len(keys)] = 0
            there = keys[at] == want if len(keys) else np.zeros(len(want), bool)
            live, at = live[there], at[there]
            p[live] += left[live] * weight[at] * own[at]
            left[live] *= 1.0 - weight[at]
        p += left * 0.5  # a context never seen has even odds
        out += np.log10(np.where(bit == 1, p, 1 - p))
    return out


def _group(gram, split: int, groups: int):
    """The group of trees that knows an n-gram: by a hash of the `split` bytes before its last one. For columns and arrays."""
    if isinstance(gram, np.ndarray):
        context = (gram >> U(8)) & U((1 << 8 * split) - 1)
        return ((context * U(2654435761)) >> U(16)) % U(groups)
    context = F.shiftrightunsigned(gram, 8).bitwiseAND(F.lit((1 << 8 * split) - 1).cast("long"))
    return F.shiftrightunsigned(context * F.lit(2654435761), 16) % F.lit(groups)


def _pack(a: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(a.tobytes())


def _unpack(b: bytes, kind) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(b), kind)


def _pack_sorted(a: np.ndarray) -> bytes:
    """Steps between sorted values, all their lowest bytes first, then the next ones."""
    step = np.diff(a, prepend=U(0))
    return _pack(np.ascontiguousarray(step.view(np.uint8).reshape(-1, 8).T))


def _unpack_sorted(b: bytes) -> np.ndarray:
    return np.cumsum(np.ascontiguousarray(_unpack(b, np.uint8).reshape(8, -1).T).view(np.uint64).ravel(), dtype=np.uint64)


def packed_model(counts: DataFrame, split: int, groups: int, depth: int) -> DataFrame:
    """(group, grams, ns, above): one row per group of trees, with what the depth above needs of it."""

    def pack(key, part):
        gram, n = np.asarray(part["gram"]).astype(np.int64, copy=False).view(np.uint64), np.asarray(part["n"]).astype(np.int64, copy=False)
        order = np.argsort(gram)
        gram, n = gram[order], n[order]
        node, n0, n1, weighted = ContextTree.of_grams(split, depth, gram, n).above
        rows = [{"node": k, "n0": a, "n1": b, "weighted": w} for k, a, b, w in zip(node.view(np.int64).tolist(), n0.tolist(), n1.tolist(), weighted.tolist(), strict=True)]
        return pa.Table.from_pylist([{"group": key[0].as_py(), "grams": _pack_sorted(gram), "ns": _pack(n), "above": rows}], pa.schema([("group", pa.int64()), ("grams", pa.binary()), ("ns", pa.binary()), ("above", pa.list_(pa.struct([("node", pa.int64()), ("n0", pa.int64()), ("n1", pa.int64()), ("weighted", pa.float64())])))]))

    each = counts.select(_group(F.col("gram"), split, groups).alias("group"), "gram", "n").groupBy("group")
    return checkpointed(each.applyInArrow(pack, "group long, grams binary, ns binary, above array<struct<node: long, n0: long, n1: long, weighted: double>>"))


def top_tree(model: DataFrame, split: int) -> ContextTree:
    """The depths above SPLIT, from the weighted probabilities of all trees below."""
    nodes = model.select(F.explode("above").alias("a")).select("a.*")
    got = nodes.groupBy("node").agg(*(F.sum(c).alias(c) for c in ("n0", "n1", "weighted"))).toArrow()
    node, n0, n1 = (np.asarray(got[c]).astype(np.int64) for c in ("node", "n0", "n1"))
    order = np.argsort(node.view(np.uint64))
    return ContextTree(0, split - 1, node.view(np.uint64)[order], n0[order], n1[order], np.asarray(got["weighted"])[order])


def gram_values(asked: DataFrame, model: DataFrame, split: int, depth: int) -> DataFrame:
    """(piece, group, found): for asked's rows (piece, group, grams) the log10 probabilities of their n-grams, in their order."""
    shared = model.sparkSession.sparkContext.broadcast(top_tree(model, split))

    def value(known, wanted):
        none = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        gram, n = (_unpack_sorted(known["grams"][0].as_py()), _unpack(known["ns"][0].as_py(), np.int64)) if len(known) else none
        trees = [shared.value, ContextTree.of_grams(split, depth, gram, n)] if len(wanted) else []
        found, held = [], []
        for i, b in enumerate(wanted["grams"]):
            held.append(_unpack_sorted(b.as_py()))
            if i == len(wanted) - 1 or sum(map(len, held)) > ASKED:
                one, at = np.unique(np.concatenate(held), return_inverse=True)
                got = log10_values(trees, one).astype(np.float32)[at]
                found += [_pack(x) for x in np.split(got, np.cumsum([len(h) for h in held])[:-1])]
                held = []
        return pa.table({"piece": wanted["piece"], "group": wanted["group"], "found": pa.array(found, pa.binary())})

    each = asked.select("group", "piece", "grams").groupBy("group")
    return model.select("group", "grams", "ns").groupBy("group").cogroup(each).applyInArrow(value, "piece long, group long, found binary")


def token_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(token, n) of the words of docs; a token is its 64-bit hash."""

    def count(batches):
        for b in batches:
            data, off = utf8_buffer(b.column(0))
            for i, j in row_slices(off, 8 << 20):
                part = LOWER[data[off[i] : off[j]]]
                s, e, _ = word_spans(part, off[i : j + 1] - off[i], NONSPACE)
                h, n = np.unique(span_hashes(part, s, e), return_counts=True) if len(s) else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], names=["token", "n"])

    return docs.select(text_col).mapInArrow(count, "token long, n long").groupBy("token").agg(F.sum("n").alias("n"))


def score(docs: DataFrame, training: DataFrame, id_col: str = "doc_id", text_col: str = "text", depth: int = DEPTH, least: int = 1) -> DataFrame:
    """(id, n_tokens, n_known, train_tokens, base_score, score, coded_bytes, bits_per_byte): one row per row of docs, by models learnt from `training`.

    score is the context tree's log10 probability of the text's words, single
    spaces between them and its end, which are coded_bytes in all;
    bits_per_byte the code length that follows; base_score the log10
    probability by a unigram model of the words and the end. Null texts are empty: one end token. Repeated rows and
    null ids are rows of their own; an empty training table gives the models'
    priors (every bit 1/2; no known tokens, and a base score of 0 as there is
    no token to choose from). All contexts take part, so `least` can only be 1.
    """
    if least != 1:
        raise ValueError("contexts are not left out by their count")
    spark = docs.sparkSession
    split = min(SPLIT, depth)
    model = checkpointed(gram_counts(training, text_col, depth))
    groups = 1 + model.count() // GROUP
    model = packed_model(model, split, groups, depth)
    counts = checkpointed(token_counts(training, text_col))
    ends = training.count()
    n, v = (x or 0 for x in counts.agg(F.sum("n"), F.count("*")).first())
    n, v = n + ends, v + (ends > 0)
    scale = n + 0.5 * (v + 1)
    common = counts.where(F.col("n") * FREQUENT >= n)
    rare = counts.where(F.col("n") * FREQUENT < n)
    top = common.toArrow() if n else None
    keys = np.asarray(top.column(0)).astype(np.int64).view(np.uint64) if top else np.zeros(0, np.uint64)
    logs = np.log10((np.asarray(top.column(1)) + 0.5) / scale) if top else np.zeros(0)
    shared = spark.sparkContext.broadcast((keys, logs))
    end_log = math.log10((ends + 0.5) / scale)

    def by_group(gram: np.ndarray):
        """Sorted n-grams group by group, and the groups with where each begins."""
        group = _group(gram, split, groups).astype(np.int64)
        order = np.argsort(group, kind="stable")
        names, begin = np.unique(group[order], return_index=True)
        return gram[order], names, begin

    def distinct(gram: np.ndarray) -> np.ndarray:
        gram.sort()
        return gram[np.concatenate([[True], gram[1:] != gram[:-1]])]

    def scan(batches):
        frequent = Lookup(*shared.value)
        row = TaskContext.get().partitionId() << 33
        for b in batches:
            data, off = utf8_buffer(b.column(1))
            for top, end in row_slices(off, PIECE):
                seen_grams, symbols, begins = [], [], []
                for i, j in row_slices(off[top : end + 1], CHUNK):
                    i, j = i + top, j + top
                    part, o = data[off[i] : off[j]], off[i : j + 1] - off[i]
                    code, begin = coded(part, o, depth)
                    symbols.append(code)
                    begins.append(np.diff(begin))
                    seen_grams.append(distinct(grams(code, begin, depth)[0]))
                    low = LOWER[part]
                    s, e, first = word_spans(low, o, NONSPACE)
                    h = span_hashes(low, s, e) if len(s) else np.zeros(0, np.uint64)
                    got, hit = frequent(h, 0.0)
                    run = np.concatenate([[0.0], np.cumsum(got)])
                    seen = np.concatenate([[0], np.cumsum(hit)])
                    rest = h[~hit].view(np.int64)
                    bounds = np.concatenate([[0], np.cumsum(~hit)])[first]
                    # The last row of a piece holds its symbols and n-grams.
                    text, asked = [None] * (j - i), [None] * (j - i)
                    if j == end:
                        gram, names, at = by_group(distinct(np.concatenate(seen_grams)))
                        asked[-1] = [{"group": k, "grams": _pack_sorted(g)} for k, g in zip(names.tolist(), np.split(gram, at[1:]), strict=True)]
                        text[-1] = {"symbols": _pack(np.concatenate(symbols)), "sizes": _pack(np.concatenate(begins))}
                    yield pa.RecordBatch.from_arrays(
                        [b.column(0).slice(i, j - i), pa.array(np.arange(row, row + j - i)), pa.array(np.diff(first) + 1), pa.array(np.diff(seen[first])), pa.array(np.diff(run[first])), pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(rest)), pa.array(text, _TEXT), pa.array(asked, _ASKED)],
                        names=["id", "row", "n_tokens", "known", "base", "rest", "text", "asked"],
                    )
                    row += j - i

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(scan, f"id {kind}, row long, n_tokens long, known long, base double, rest array<long>, text struct<symbols: binary, sizes: binary>, asked array<struct<group: long, grams: binary>>")
    rows = checkpointed(rows)
    # A piece is named by its last row.
    pieces = rows.where("text is not null")
    values = gram_values(pieces.select(F.col("row").alias("piece"), F.explode("asked").alias("a")).select("piece", "a.*"), model, split, depth)

    def add_up(key, texts, known):
        found = {g: f for g, f in zip(known["group"].to_pylist(), known["found"].to_pylist(), strict=True)}
        symbols, begin = _unpack(texts["symbols"][0].as_py(), np.uint8), np.concatenate([[0], np.cumsum(_unpack(texts["sizes"][0].as_py(), np.int64))])
        slices = [(i, j, begin[i : j + 1] - begin[i], symbols[begin[i] : begin[j]]) for i, j in row_slices(begin, CHUNK)]
        gram, names, _ = by_group(distinct(np.concatenate([distinct(grams(code, o, depth)[0]) for _, _, o, code in slices])))
        table = Lookup(gram, np.concatenate([_unpack(found[g], np.float32) for g in names.tolist()]))
        out, coded_bytes = [], []
        for _, _, o, code in slices:
            gram, size = grams(code, o, depth)
            got, _ = table(gram, np.float32(0))
            out.append(np.add.reduceat(got.astype(np.float64), np.concatenate([[0], np.cumsum(size)[:-1]])))
            coded_bytes.append(size)
        score = np.concatenate(out)
        return pa.table({"row": np.arange(key[0].as_py() + 1 - len(score), key[0].as_py() + 1), "score": score, "coded_bytes": np.concatenate(coded_bytes)})

    scored = pieces.select(F.col("row").alias("piece"), "text.*").groupBy("piece").cogroup(values.groupBy("piece")).applyInArrow(add_up, "row long, score double, coded_bytes long")
    each = rows.select("row", F.explode("rest").alias("token")).join(rare.withColumnRenamed("n", "c"), "token", "left")
    c = F.coalesce(F.col("c"), F.lit(0))
    each = each.groupBy("row").agg(F.sum(F.log10((c + 0.5) / F.lit(float(scale)))).alias("more"), F.sum((c > 0).cast("long")).alias("more_known"))
    out = rows.select("row", "id", "n_tokens", "known", "base").join(scored, "row").join(each, "row", "left")
    return out.select(
        "id",
        "n_tokens",
        (F.col("known") + F.coalesce("more_known", F.lit(0)) + F.lit(int(ends > 0))).cast("long").alias("n_known"),
        F.lit(int(n)).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("more", F.lit(0.0)) + F.lit(end_log)).alias("base_score"),
        "score",
        "coded_bytes",
        (F.col("score") * F.lit(-math.log2(10)) / F.col("coded_bytes")).alias("bits_per_byte"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held = crc_mod("doc_id", 5) == 1
    out = score(docs, docs.where(~held)).withColumnRenamed("id", "doc_id")
    return out.withColumn("held_out", held).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "bits_per_byte")

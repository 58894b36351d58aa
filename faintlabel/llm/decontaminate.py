"""Benchmark decontamination with a generalised suffix automaton.

The automaton of all test items, over word ids, reads each document's words
and keeps the length of the longest item passage that ends at the current word.
Where that length reaches the window, the last words repeat a test item.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM, LOWER, checkpointed, row_slices, span_hashes, utf8_buffer, word_spans

WINDOW = 10
#: Text of test items that one automaton holds; more items make more automata, read in turn.
SHARD_CHARS = 1_500_000
#: Share of a document's words beyond which it goes as a whole.
MAX_COVERAGE = 0.5


def words_of(text: str | None) -> list[bytes]:
    data, off = utf8_buffer(pa.array([text], pa.string()))
    low = LOWER[data]
    s, e, _ = word_spans(low, off, ALNUM)
    raw = low.tobytes()
    return [raw[a:b] for a, b in zip(s.tolist(), e.tolist(), strict=True)]


class PassageAutomaton:
    """Suffix automaton of several word sequences; names[k] belongs to sequence k."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int = WINDOW):
        self.window = window
        self.vocab: dict[bytes, int] = {}
        self.next: list[dict[int, int]] = [{}]
        self.link, self.size = [-1], [0]
        owner: list[set[int]] = [set()]
        self.names: list[str] = []
        whole: dict[int, dict[int, set[int]]] = {}
        ids: dict[str, int] = {}
        shortest = window
        for name, words in items:
            if not words:
                continue
            k = ids.setdefault(name, len(ids))
            last = 0
            for w in words:
                last = self._extend(last, self.vocab.setdefault(w, len(self.vocab)), owner)
                owner[last].add(k)
            if len(words) < window:
                shortest = min(shortest, len(words))
                whole.setdefault(last, {}).setdefault(len(words), set()).add(k)
        self.names = list(ids)
        self.need = shortest
        order = sorted(range(1, len(self.size)), key=self.size.__getitem__)
        for s in reversed(order):
            owner[self.link[s]] |= owner[s]
        self.at_window = [-1] * len(self.size)
        self.short: list[tuple] = [()] * len(self.size)
        self.owners: dict[int, frozenset[int]] = {}
        for s in order:
            up = self.link[s]
            if self.size[s] >= window:
                self.at_window[s] = s if self.size[up] < window else self.at_window[up]
                if self.at_window[s] == s:
                    self.owners[s] = frozenset(owner[s])
            self.short[s] = self.short[up] + tuple((m, frozenset(k)) for m, k in whole.get(s, {}).items())
        blob = b"".join(self.vocab)
        ends = np.cumsum([len(w) for w in self.vocab] or [0])
        starts = np.concatenate([[0], ends[:-1]])
        self.hashes = np.sort(span_hashes(np.frombuffer(blob, np.uint8), starts, ends)) if self.vocab else np.zeros(0, np.uint64)

    def _extend(self, last: int, w: int, owner: list[set[int]]) -> int:
        nxt, link, size = self.next, self.link, self.size
        q = nxt[last].get(w)
        if q is not None and size[q] == size[last] + 1:
            return q
        if q is None:
            cur = self._state(size[last] + 1, {}, owner)
            p = last
            while p >= 0 and w not in nxt[p]:
                nxt[p][w] = cur
                p = link[p]
            if p < 0:
                link[cur] = 0
                return cur
            q = nxt[p][w]
            if size[q] == size[p] + 1:
                link[cur] = q
                return cur
        else:
            cur, p = -1, last
        copy = self._state(size[p] + 1, dict(nxt[q]), owner)
        link[copy] = link[q]
        link[q] = copy
        if cur >= 0:
            link[cur] = copy
        while p >= 0 and nxt[p].get(w) == q:
            nxt[p][w] = copy
            p = link[p]
        return cur if cur >= 0 else copy

    def _state(self, size: int, nxt: dict[int, int], owner: list[set[int]]) -> int:
        self.next.append(nxt)
        self.link.append(-1)
        self.size.append(size)
        owner.append(set())
        return len(self.size) - 1

    def read(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[int]]:
        """Merged ranges of the words that lie in item passages, and the items hit."""
        state = length = 0
        spans: list[tuple[int, int]] = []
        found: set[int] = set()
        seen: set[int] = set()
        window, nxt, link, size, get = self.window, self.next, self.link, self.size, self.vocab.get
        for i, word in enumerate(words):
            w = get(word)
            if w is None:
                state = length = 0
                continue
            while state and w not in nxt[state]:
                state = link[state]
                length = size[state]
            if w not in nxt[state]:
                continue
            state = nxt[state][w]
            length += 1
            back = 0
            if length >= window:
                back = window
                at = self.at_window[state]
                if at not in seen:
                    seen.add(at)
                    found |= self.owners[at]
            for m, k in self.short[state]:
                if m <= length:
                    back = max(back, m)
                    found |= k
            if back:
                a = i + 1 - back
                while spans and spans[-1][1] >= a:
                    a = min(a, spans.pop()[0])
                spans.append((a, i + 1))
        return spans, found


def scan_rows(auto: PassageAutomaton, data: np.ndarray, off: np.ndarray):
    """For each row its number of words; for rows that are hit {row: (word ranges, byte ranges, items)}."""
    low = LOWER[data]
    starts, ends, first = word_spans(low, off, ALNUM)
    hits: dict[int, tuple[list, list, set]] = {}
    if len(starts) and len(auto.hashes):
        h = span_hashes(low, starts, ends)
        at = np.searchsorted(auto.hashes, h)
        at[at == len(auto.hashes)] = 0
        known = np.concatenate([[False], auto.hashes[at] == h, [False]])
        begin = known[1:-1] & ~known[:-2]
        begin[first[:-1][first[:-1] < first[1:]]] |= known[1:-1][first[:-1][first[:-1] < first[1:]]]
        run = np.flatnonzero(begin)
        rows = np.searchsorted(first, run, "right") - 1
        stop = np.minimum(np.concatenate([run[1:], [len(h)]]), first[rows + 1])
        gap = np.flatnonzero(~known[1:-1])
        nearest = np.searchsorted(gap, run)
        stop = np.minimum(stop, np.concatenate([gap, [len(h)]])[nearest])
        long = np.flatnonzero(stop - run >= auto.need)
        raw = low.tobytes() if len(long) else b""
        for r, a, b in zip(rows[long].tolist(), run[long].tolist(), stop[long].tolist(), strict=True):
            spans, found = auto.read([raw[x:y] for x, y in zip(starts[a:b].tolist(), ends[a:b].tolist(), strict=True)])
            if spans:
                got = hits.setdefault(r, ([], [], set()))
                got[0].extend((a - int(first[r]) + x, a - int(first[r]) + y) for x, y in spans)
                got[1].extend((int(starts[a + x] - off[r]), int(ends[a + y - 1] - off[r])) for x, y in spans)
                got[2].update(found)
    return np.diff(first), hits


def automata(benchmark: DataFrame, id_col: str, text_col: str, window: int, shard_chars: int):
    """Yields one automaton for each shard of the items, small enough for the driver and a broadcast.

    An item is never cut: the largest single item has to fit a shard.
    """
    items = benchmark.select(F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("id"), F.col(text_col).alias("text")).where("text is not null")
    chars = items.agg(F.sum(F.length("text"))).first()[0] or 0
    shards = max(1, -(-chars // shard_chars))
    for k in range(shards):
        part = items if shards == 1 else items.where(F.pmod(F.xxhash64("id", "text"), F.lit(shards)) == k)
        yield PassageAutomaton(sorted((r[0], words_of(r[1])) for r in part.collect()), window)


def report(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, shard_chars: int = SHARD_CHARS) -> DataFrame:
    """One row per document row: id, n_words, n_hit, n_items, items_sha256, contaminated.

    Null texts have no words; null item texts are no items, a null item id
    counts as the empty text; items of the same id are one item with several
    texts; repeated rows each get a row; an empty benchmark hits nothing.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    parts = []
    autos = automata(benchmark, item_id, item_text, window, shard_chars)
    one = next(autos)
    rest = next(autos, None)
    if rest is not None:
        rows = checkpointed(rows.withColumn("row", F.monotonically_increasing_id()))
    else:
        rows = rows.withColumn("row", F.lit(None).cast("long"))
    kind = rows.schema["id"].dataType.simpleString()

    def scanner(shared):
        def scan(batches):
            auto = shared.value
            for b in batches:
                data, off = utf8_buffer(b.column(1))
                n, ranges, items = [], [], []
                for i, j in row_slices(off):
                    count, hits = scan_rows(auto, data[off[i] : off[j]], off[i : j + 1] - off[i])
                    n.append(count)
                    for r in range(j - i):
                        got = hits.get(r)
                        ranges.append([x for s in got[0] for x in s] if got else [])
                        items.append([auto.names[k] for k in sorted(got[2])] if got else [])
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(np.concatenate(n or [np.zeros(0, np.int64)])), pa.array(ranges, pa.list_(pa.int64())), pa.array(items, pa.list_(pa.string()))], names=["id", "row", "n_words", "ranges", "items"])

        return scan

    out_type = f"id {kind}, row long, n_words long, ranges array<long>, items array<string>"
    for auto in (a for some in ([one, rest] if rest is not None else [one], autos) for a in some):
        part = rows.mapInArrow(scanner(spark.sparkContext.broadcast(auto)), out_type)
        parts.append(checkpointed(part) if rest is not None else part)
    found = parts[0]
    if len(parts) > 1:
        for p in parts[1:]:
            found = found.unionByName(p)
        found = found.groupBy("row").agg(F.first("id").alias("id"), F.first("n_words").alias("n_words"), F.flatten(F.collect_list("ranges")).alias("ranges"), F.flatten(F.collect_list("items")).alias("items"))

    def total(batches):
        for b in batches:
            hit, n, sha = [], [], []
            for ranges, items in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                end = h = 0
                for x, y in sorted(zip(ranges[::2], ranges[1::2], strict=True)):
                    h += max(0, y - max(x, end))
                    end = max(end, y)
                names = sorted(set(items))
                hit.append(h)
                n.append(len(names))
                sha.append(hashlib.sha256(",".join(names).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(hit, pa.int64()), pa.array(n, pa.int64()), pa.array(sha, pa.string()), pa.array([x > 0 for x in hit], pa.bool_())], names=["id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])

    return found.select("id", "n_words", "ranges", "items").mapInArrow(total, f"id {kind}, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, min_words: int = WINDOW, max_coverage: float = MAX_COVERAGE, shard_chars: int = SHARD_CHARS) -> DataFrame:
    """docs without the passages that repeat test items.

    A span goes if it has min_words or more (or is a whole shorter item); a
    document goes if over max_coverage of its words are hit. What a cut brings
    together is read again until nothing is hit. Spans of all automata are
    gathered before anything is cut, so the result does not depend on
    shard_chars. Texts without a hit, null ones included, come back byte for
    byte; all columns stay; repeated rows are rows of their own; an empty
    benchmark or an empty table changes nothing.
    """
    spark = docs.sparkSession
    autos = [spark.sparkContext.broadcast(a) for a in automata(benchmark, item_id, item_text, window, shard_chars)]
    cuts = Cuts(window, min_words, max_coverage)
    if len(autos) == 1:
        return docs.mapInArrow(_cutter(autos[0], cuts, docs.columns.index(text_col)), T.StructType(docs.schema.fields))
    # (row, text as it is now, its words at first, words gone so far) of the rows in hand; nothing but the hits of a round moves.
    own = checkpointed(docs.select(F.struct("*").alias("row"), F.monotonically_increasing_id().alias("at")))
    now = own.select("at", F.col("row")[text_col].alias("text"), F.lit(-1).cast("long").alias("total"), F.lit(0).cast("long").alias("gone"))
    done = None
    while True:
        spans = checkpointed(_union([now.select("at", "text").mapInArrow(_spans(a), "at long, n long, x long, y long, a long, b long") for a in autos]))
        if spans.isEmpty():
            break
        per = spans.groupBy("at").agg(F.max("n").alias("n"), F.collect_list(F.struct("x", "y", "a", "b")).alias("spans"))
        # Rows that nothing was cut from are finished and leave.
        now = checkpointed(now.join(per, "at").mapInArrow(_apply(cuts), "at long, text string, total long, gone long"))
        done = now if done is None else done.join(now.select("at"), "at", "left_anti").unionByName(now)
        done = checkpointed(done)
        now = now.where("text is not null")
    if done is None:
        return docs
    new = done.select("at", F.col("text").alias("new"), F.lit(True).alias("cut"))
    out = own.join(new, "at", "left").where("cut is null or new is not null")
    return out.select(*[F.when(F.col("cut"), F.col("new")).otherwise(F.col("row")[c]).alias(c) if c == text_col else F.col("row")[c].alias(c) for c in docs.columns])


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _places(hit) -> list[tuple[int, int, int, int]]:
    """(first word, word after the last, first byte, byte after the last) of the spans of a row."""
    return [(x, y, a, b) for (x, y), (a, b) in zip(*hit[:2], strict=True)]


def _spans(shared):
    """One automaton's spans of the texts, a row each."""

    def scan(batches):
        auto = shared.value
        for b in batches:
            data, off = utf8_buffer(b.column(1))
            at = b.column(0).to_pylist()
            rows = []
            for i, j in row_slices(off):
                n, hits = scan_rows(auto, data[off[i] : off[j]], off[i : j + 1] - off[i])
                rows += [(at[i + r], int(n[r]), *s) for r, hit in hits.items() for s in _places(hit)]
            cols = list(zip(*rows, strict=True)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["at", "n", "x", "y", "a", "b"])

    return scan


@dataclass(frozen=True)
class Cuts:
    """What goes: spans of min_words or more, or shorter than a window, which only whole items are; of a text, at most max_coverage of its words."""

    window: int
    min_words: int
    max_coverage: float

    def __call__(self, raw: bytes, total: int, gone: int, spans) -> tuple[bytes | None, int, bool]:
        """What is left of raw, None where too much went; how many words went so far; whether any did now."""
        merged: list[list[int]] = []
        for x, y, a, b in sorted(spans):
            if merged and x <= merged[-1][1]:
                merged[-1][1], merged[-1][3] = max(y, merged[-1][1]), max(b, merged[-1][3])
            else:
                merged.append([x, y, a, b])
        kept, end, some = [], 0, False
        for x, y, a, b in merged:
            if y - x >= self.min_words or y - x < self.window:
                kept.append(raw[end:a])
                end, gone, some = b, gone + y - x, True
        left = b"".join([*kept, raw[end:]])
        return (None if gone > self.max_coverage * total else left), gone, some


def _apply(cuts: Cuts):
    def cut(batches):
        for b in batches:
            out = []
            for r in b.to_pylist():
                total = r["n"] if r["total"] < 0 else r["total"]
                left, gone, some = cuts(r["text"].encode(), total, r["gone"], [(s["x"], s["y"], s["a"], s["b"]) for s in r["spans"]])
                if some:
                    out.append((r["at"], None if left is None else left.decode(), total, gone))
            cols = list(zip(*out, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.string(), pa.int64(), pa.int64()), strict=True)], names=["at", "text", "total", "gone"])

    return cut


def _cutter(shared, cuts: Cuts, column: int):
    """With one automaton a text is read and cut until nothing is hit, in one pass over the table."""

    def finished(auto, raw: bytes) -> str | None:
        total, gone = None, 0
        while True:
            n, hits = scan_rows(auto, np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
            total = int(n[0]) if total is None else total
            left, gone, some = cuts(raw, total, gone, _places(hits[0]) if hits else [])
            if left is None or not some:
                return None if left is None else raw.decode()
            raw = left

    def scan(batches):
        auto = shared.value
        for b in batches:
            data, off = utf8_buffer(b.column(column))
            new: dict[int, str | None] = {}
            for i, j in row_slices(off):
                _, hits = scan_rows(auto, data[off[i] : off[j]], off[i : j + 1] - off[i])
                for r in hits:
                    new[i + r] = finished(auto, data[off[i + r] : off[i + r + 1]].tobytes())
            if new:
                text = b.column(column).to_pylist()
                keep = np.ones(len(text), bool)
                for r, t in new.items():
                    text[r], keep[r] = t, t is not None
                b = b.set_column(column, b.schema.field(column).name, pa.array(text, b.column(column).type)).filter(pa.array(keep))
            yield b

    return scan


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).withColumnRenamed("id", "doc_id")

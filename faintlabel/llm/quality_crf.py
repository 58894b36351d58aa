"""Document quality from a linear-chain conditional random field over lines.

Each line is good or bad. Its evidence comes from its own shape and from that
of the lines before and after; the chain adds what neighbours agree on. The
marginals of forward-backward, weighted by line length, make the document's
score, which is calibrated on labelled documents.

With two labels the messages of forward-backward are single log-odds, so all
documents of a batch advance together, line by line.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NONSPACE, byte_class, crc_mod, row_slices, span_hashes, utf8_buffer, word_spans
from .labelled import Logistic, sample

#: Most labelled documents of either label that the field is fitted on.
SAMPLE_GOOD, SAMPLE_BAD = 1500, 1500
THRESHOLD = 0.3
BINS = 8
ROUNDS = 150

_UPPER = byte_class((65, 90))
_DIGIT = byte_class((48, 57))
_POINT = byte_class((0x21, 0x22), (0x27, 0x29), (0x2C, 0x2E), (0x3A, 0x3B), (0x3F, 0x3F))
_WIDE = byte_class((0x80, 0xFF))
_LETTER = byte_class((65, 90), (97, 122), (0x80, 0xFF))
_SIGN = ~(_DIGIT | _LETTER | _POINT | byte_class((0, 0x20), (0x7F, 0x7F)))
_STOP = byte_class((0x21, 0x21), (0x2E, 0x2E), (0x3F, 0x3F))


def line_features(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of all lines, their byte lengths, and for each row the index of its first line (n+1 long). Every row has at least one line."""
    n = len(off) - 1
    cut = np.flatnonzero(data == 10)
    row = np.searchsorted(off, cut, "right") - 1
    start = np.concatenate([off[:-1], cut + 1])
    order = np.lexsort((start, np.concatenate([np.arange(n), row])))
    owner = np.concatenate([np.arange(n), row])[order]
    start = start[order]
    first = np.searchsorted(owner, np.arange(n + 1))
    end = np.empty_like(start)
    end[:-1] = start[1:] - (owner[1:] == owner[:-1])
    end[first[1:] - 1] = off[1:]
    size = (end - start).astype(float)
    some = np.maximum(size, 1)

    def share(table):
        total = np.concatenate([[0], np.cumsum(table[data], dtype=np.int32)])
        return (total[end] - total[start]) / some

    ws, we, _ = word_spans(data, off, NONSPACE)
    k0, k1 = np.searchsorted(ws, start), np.searchsorted(ws, end)
    words = (k1 - k0).astype(float)
    per = np.maximum(words, 1)
    h = span_hashes(data, ws, we) if len(ws) else np.zeros(0, np.uint64)
    again = np.zeros(max(2, len(ws) + 1), np.int32)  # read at 1 even where there is no word
    if len(ws) > 1:
        again[2:] = np.cumsum(h[1:] == h[:-1])
    letters = np.concatenate([[0], np.cumsum(_LETTER[data], dtype=np.int32)])
    signs = np.zeros(len(ws) + 1, np.int32)
    odd = np.zeros(len(ws) + 1, np.int32)
    if len(ws):
        signs[1:] = np.cumsum(letters[we] == letters[ws])
        odd[1:] = np.cumsum(_SIGN[data[we - 1]])
    pad = np.concatenate([data, np.zeros(1, np.uint8)])
    tail = np.where(size > 0, pad[np.maximum(end - 1, 0)], 0)
    head = np.where(size > 0, pad[np.minimum(start, len(data))], 0)
    x = np.stack([
        np.log1p(size), np.log1p(words), size / per, share(_UPPER), share(_DIGIT), share(_POINT), share(_SIGN), share(_WIDE),
        np.where(words > 1, (again[np.maximum(k1, 1)] - again[np.minimum(k0 + 1, len(ws))]) / per, 0.0),
        (signs[k1] - signs[k0]) / per, (odd[k1] - odd[k0]) / per, _STOP[tail].astype(float), _UPPER[head].astype(float),
    ], axis=1)
    return x, size, first


class LineField:
    """The conditional random field; label 1 is a good line."""

    def __init__(self, x: np.ndarray, first: np.ndarray, label: np.ndarray, size: np.ndarray):
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-9
        self.edges = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, BINS + 1)[1:-1])) for k in range(x.shape[1])]
        z = self._evidence(x, first)
        rows = np.repeat(np.arange(len(label)), np.diff(first))
        y = label[rows].astype(float)
        weight = 1.0 / np.diff(first)[rows]
        # Documents of both labels count the same.
        weight *= np.where(y == 1, 0.5 / max(1, label.sum()), 0.5 / max(1, (1 - label).sum()))
        self.w = np.zeros(z.shape[1])
        self.t = np.zeros((2, 2))
        inner = np.setdiff1d(np.arange(len(x)), first[:-1])
        moment = [np.zeros_like(self.w), np.zeros_like(self.w), np.zeros((2, 2)), np.zeros((2, 2))]
        for r in range(1, ROUNDS + 1):
            u = (z @ self.w.astype(np.float32)).astype(float)
            p, fore, back = self._marginals(u, first)
            gw = (weight * (y - p)).astype(np.float32) @ z - 1e-4 * self.w
            gt = -1e-2 * self.t
            if len(inner):
                a, b = fore[inner - 1] + u[inner - 1], u[inner] + back[inner]
                joint = np.stack([np.stack([self.t[i, j] + i * a + j * b for j in (0, 1)]) for i in (0, 1)])
                joint = np.exp(joint - joint.max((0, 1)))
                joint /= joint.sum((0, 1))
                for i in (0, 1):
                    gt[i, i] += (weight[inner] * (y[inner] == i)).sum()
                gt -= (joint * weight[inner]).sum(2)
            for g, k, par in ((gw, 0, self.w), (gt, 2, self.t)):
                moment[k] = 0.9 * moment[k] + 0.1 * g
                moment[k + 1] = 0.99 * moment[k + 1] + 0.01 * g * g
                par += 0.05 * (moment[k] / (1 - 0.9**r)) / (np.sqrt(moment[k + 1] / (1 - 0.99**r)) + 1e-8)
        self.fit = Logistic(self._summary(x, first, size), label.astype(float), ridge=1e-3)

    def _evidence(self, x: np.ndarray, first: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -4, 4).astype(np.float32)
        before, after = np.zeros_like(z), np.zeros_like(z)
        before[1:], after[:-1] = z[:-1], z[1:]
        before[first[:-1]] = 0
        after[first[1:] - 1] = 0
        own = [np.eye(len(e) + 1, dtype=np.float32)[np.searchsorted(e, x[:, k], "right")] for k, e in enumerate(self.edges)]
        edge = np.zeros((len(x), 2), np.float32)
        edge[first[:-1], 0] = edge[first[1:] - 1, 1] = 1
        return np.concatenate([z, *own, before, after, edge, np.ones((len(x), 1), np.float32)], axis=1)

    def _step(self, m: np.ndarray, t: np.ndarray) -> np.ndarray:
        return np.logaddexp(t[1, 1] + m, t[0, 1]) - np.logaddexp(t[1, 0] + m, t[0, 0])

    def _marginals(self, u: np.ndarray, first: np.ndarray):
        """P(good) of every line, and the log-odds that arrive from before and after."""
        count = np.diff(first)
        order = np.argsort(-count, kind="stable")
        begin, count = first[:-1][order], count[order]
        fore, back = np.zeros_like(u), np.zeros_like(u)
        for k in range(1, int(count[0]) if len(count) else 0):
            at = begin[: np.searchsorted(-count, -k, "left")] + k
            fore[at] = self._step(fore[at - 1] + u[at - 1], self.t)
        last = begin + count - 1
        for k in range(1, int(count[0]) if len(count) else 0):
            at = last[: np.searchsorted(-count, -k, "left")] - k
            back[at] = self._step(back[at + 1] + u[at + 1], self.t.T)
        return 1 / (1 + np.exp(-np.clip(fore + u + back, -30, 30))), fore, back

    def _summary(self, x: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Of each row, from the marginals of its lines alone: their mean by length, its log-odds, the mean and the least of their log-odds."""
        u = (self._evidence(x, first) @ self.w.astype(np.float32)).astype(float)
        p, _, _ = self._marginals(u, first)
        odds = np.log(p + 1e-6) - np.log(1 - p + 1e-6)
        w = size + 1
        total = np.add.reduceat(w, first[:-1])
        mean, level = (np.add.reduceat(w * v, first[:-1]) / total for v in (p, odds))
        return np.stack([mean, np.log((mean + 0.01) / (1.01 - mean)), level, np.minimum.reduceat(odds, first[:-1])], axis=1)

    def scores(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        x, size, first = line_features(data, off)
        return self.fit(self._summary(x, first, size))

    def lines(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """P(good) of every line, and the first line of each row."""
        x, _, first = line_features(data, off)
        return self._marginals(self._evidence(x, first) @ self.w, first)[0], first


def train(docs: DataFrame, labels: DataFrame, rule=None, id_col: str = "doc_id", text_col: str = "text", label: str = "quality") -> LineField | None:
    """Fits on labelled rows for which `rule` holds; None without rows of both labels. Lines take the label of their document."""
    rows = sample(docs, labels, label, F.lit(True) if rule is None else rule, {1: SAMPLE_GOOD, 0: SAMPLE_BAD}, id_col, text_col)
    y = np.array([r[1] for r in rows])
    if len(set(y.tolist())) < 2:
        return None
    data, off = utf8_buffer(pa.array([r[0].decode() for r in rows], pa.string()))
    x, size, first = line_features(data, off)
    field = LineField(x, first, y, size)
    # Labels of the sample are balanced: shift the score to the share that they have among all labelled rows.
    known = labels.where(F.lit(True) if rule is None else rule).where(F.col(label).isin(0, 1)).agg(F.avg(label)).first()[0]
    have = y.mean()
    field.fit.weight[-1] += np.log(max(known, 1e-6) / max(1 - known, 1e-6)) - np.log(have / (1 - have))
    return field


def score(docs: DataFrame, model: LineField | None, text_col: str = "text", out: str = "score") -> DataFrame:
    """docs with a column of scores from 0 to 1 (it replaces one of that name).

    Null counts as the empty text, which is one empty line; a text without words
    is lines like any other. Repeated rows get equal scores, an empty table
    stays empty. Without a model every score is 0.5.
    """
    docs = docs.drop(out)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a few hundred weights
    at = docs.columns.index(text_col)

    def scan(batches):
        for b in batches:
            data, off = utf8_buffer(b.column(at))
            field = shared.value
            if field is None:
                s = [np.full(b.num_rows, 0.5)]
            else:
                s = [field.scores(data[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in row_slices(off)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.concatenate(s or [np.zeros(0)]))], names=[*b.schema.names, out])

    from pyspark.sql import types as T

    return docs.mapInArrow(scan, T.StructType([*docs.schema.fields, T.StructField(out, T.DoubleType())]))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = train(docs, table(spark, sf_dir, "labels"), crc_mod("doc_id", 5) != 0)
    out = score(docs, model)
    return out.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))

"""Toxicity by compression distance.

Two zstandard dictionaries share a base trained on windows of either class and
end in what is typical of one: word pieces that are significantly more frequent
in documents of that class. A window of toxic text gets shorter with the toxic
dictionary than with the ordinary one; a calibrated function of those savings
is the score.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, give_back, utf8_buffer
from .labelled import Logistic, sample

#: Window lengths in bytes; windows end at a space where they can.
WINDOWS = (48, 64, 96)
LEVEL = 3
TAIL_BYTES = 4096
#: (bytes of the shared base, word pieces a class): the pair that ranks held-back sample documents best is taken.
SHAPES = ((2048, 40), (2048, 80), (2048, 160), (4096, 80))
#: Documents of either class (twice as many ordinary ones) that this choice is made on.
TRIAL = 300
#: Most labelled documents of either class that the dictionaries, and then the calibration, are fitted on.
DICT_TOXIC, DICT_ORDINARY = 800, 1600
CALIBRATE_TOXIC, CALIBRATE_ORDINARY = 800, 4000
THRESHOLD = 0.3
#: Rows whose texts are copied for scoring, and go back to the JVM, at a time.
SLICE = 256
PIECE = 5

_GAP = re.compile(rb"[\x00-\x20]+")
_UPPER = bytes(range(65, 91))
_FOLD = bytes.maketrans(_UPPER, _UPPER.lower())


def windows(text: bytes, size: int) -> list[bytes]:
    """The text, lower-cased and with single spaces, in pieces of at most size bytes; one empty piece if there is none."""
    text = _GAP.sub(b" ", text.translate(_FOLD))
    out, i, n = [], 0, len(text)
    find = text.rfind
    while n - i > size:
        j = find(b" ", i + size // 2, i + size)
        j = j if j > 0 else i + size
        out.append(text[i:j])
        i = j
    if i < n or not out:
        out.append(text[i:])
    return out


def _pieces(word: bytes, n: int = PIECE):
    word = b" " + word
    return word, [word[i : i + n] for i in range(len(word) - n + 1)]


def typical(own: list[bytes], other: list[bytes], ratio: float = 4.0, z: float = 5.0) -> list[bytes]:
    """Word pieces that documents of `own` hold significantly more often than those of `other`, most frequent first."""

    def count(docs):
        out: Counter = Counter()
        for d in docs:
            out.update({g for w in set(_GAP.split(d.translate(_FOLD))) for g in _pieces(w)[1]})
        return out

    a, b = count(own), count(other)
    na, nb = len(own), max(1, len(other))
    good = set()
    for g, c in a.items():
        e = b.get(g, 0)
        p = (c + e) / (na + nb)
        if c >= max(3, na // 100) and c / na > ratio * (e + 0.5) / nb and (c / na - e / nb) > z * np.sqrt(p * (1 - p) * (1 / na + 1 / nb)):
            good.add(g)
    spans: Counter = Counter()
    for d in own:
        for w in set(_GAP.split(d.translate(_FOLD))):
            word, grams = _pieces(w)
            i = 0
            while i < len(grams):
                j = i
                while j < len(grams) and grams[j] in good:
                    j += 1
                if j > i:
                    spans[word[i : j + PIECE - 1]] += 1
                i = j + 1
    least = 2 if na < 200 else 5
    return [s for s, c in sorted(spans.items(), key=lambda kv: (-kv[1], kv[0])) if c >= least]


def tail(pieces: list[bytes], size: int = TAIL_BYTES) -> bytes:
    """The pieces, each with a space after it, the most frequent last, where a dictionary is cheapest to refer to."""
    out = b""
    for s in pieces:
        if len(out) + len(s) >= size:
            break
        if s not in out:
            out = s + b" " + out
    return out


def ranking(label: np.ndarray, score: np.ndarray) -> float:
    """Share of pairs of the two labels that the score orders rightly, ties as half."""
    value, at, count = np.unique(score, return_inverse=True, return_counts=True)
    rank = (np.cumsum(count) - (count - 1) / 2)[at]
    n = label.sum()
    return float((rank[label == 1].sum() - n * (n + 1) / 2) / max(1, n * (len(label) - n)))


class CompressionClassifier:
    """base_bytes and pieces (of each class) size the dictionaries; `train` tries those of SHAPES."""

    def __init__(self, toxic: list[bytes], ordinary: list[bytes], base_bytes: int, pieces: int, known: tuple[list[bytes], list[bytes]] | None = None):
        pool = [w for d in [*ordinary, *toxic[: max(1, len(ordinary) // 8)]] for w in windows(d, 64)]
        pool = [pool[i] for i in np.random.default_rng(1).permutation(len(pool))[:20_000]]
        try:
            self.base = zstandard.train_dictionary(base_bytes, pool).as_bytes()
        except zstandard.ZstdError:  # too little text to train on
            self.base = b""
        own = known or (typical(toxic, ordinary), typical(ordinary, toxic))
        a, b = (tail(p[:pieces]) for p in own)
        size = max(len(a), len(b), 8)
        self.tails = (a.rjust(size), b.rjust(size))
        self.fit: Logistic | None = None
        self.coders: list | None = None

    def __getstate__(self):
        return self.__dict__ | {"coders": None}

    def features(self, text: bytes) -> list[float]:
        if self.coders is None:
            kind = zstandard.DICT_TYPE_FULLDICT if self.base else zstandard.DICT_TYPE_RAWCONTENT
            self.coders = [zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(self.base + t, dict_type=kind), write_content_size=False, write_dict_id=False, write_checksum=False).compress for t in self.tails]
        toxic, ordinary = self.coders
        out = []
        for size in WINDOWS:
            pieces = windows(text, size)
            saved = np.fromiter((len(ordinary(p)) - len(toxic(p)) for p in pieces), np.int32, len(pieces))
            second = np.partition(saved, -2)[-2] if len(saved) > 1 else 0
            out += [min(saved.max(), 12), saved.mean(), (saved >= 2).mean(), np.maximum(saved - 1, 0).mean(), np.log1p((saved >= 3).sum()), np.log1p((saved >= 5).sum()), np.log1p(max(second, 0))]
        out.append(np.log(1 + len(text)))
        return out

    def calibrate(self, texts: list[bytes], labels: list[int]) -> None:
        self.fit = Logistic(np.array([self.features(t) for t in texts]), np.array(labels, float))

    def scores(self, texts: list[bytes]) -> np.ndarray:
        if self.fit is None:
            return np.zeros(len(texts))
        return self.fit(np.array([self.features(t) for t in texts]))


def train(docs: DataFrame, labels: DataFrame, rule=None, id_col: str = "doc_id", text_col: str = "text", label: str = "toxic") -> CompressionClassifier:
    """Fits on labelled rows for which `rule` holds (all without one). Without rows of both labels every score is 0."""
    rows = sample(docs, labels, label, F.lit(True) if rule is None else rule, {1: DICT_TOXIC + CALIBRATE_TOXIC, 0: DICT_ORDINARY + CALIBRATE_ORDINARY}, id_col, text_col)
    toxic, ordinary = [t for t, y in rows if y == 1], [t for t, y in rows if y == 0]
    if not toxic or not ordinary:
        return CompressionClassifier([b" "], [b" "], 256, 1)
    a, b = min(DICT_TOXIC, (len(toxic) + 1) // 2), min(DICT_ORDINARY, (len(ordinary) + 1) // 3)
    known = typical(toxic[:a], ordinary[:b]), typical(ordinary[:b], toxic[:a])
    rest_a, rest_b = toxic[a:] or toxic, ordinary[b:] or ordinary
    texts, y = rest_a + rest_b, np.array([1] * len(rest_a) + [0] * len(rest_b))
    trial = np.concatenate([np.arange(min(len(rest_a), TRIAL)), len(rest_a) + np.arange(min(len(rest_b), 2 * TRIAL))])
    fit, held = trial[::2], trial[1::2]
    best, model = -1.0, None
    for base_bytes, pieces in SHAPES:
        one = CompressionClassifier(toxic[:a], ordinary[:b], base_bytes, pieces, known)
        x = np.array([one.features(texts[i]) for i in trial])
        got = ranking(y[held], Logistic(x[::2], y[fit].astype(float))(x[1::2])) if len(held) else 0.0
        if got > best:
            best, model = got, one
    model.calibrate(texts, y.tolist())
    rows = toxic = ordinary = rest_a = rest_b = texts = known = one = None
    give_back()  # the driver goes on to other operators
    return model


def score(docs: DataFrame, model: CompressionClassifier, text_col: str = "text", out: str = "score") -> DataFrame:
    """docs with a column of scores from 0 to 1 (it replaces one of that name). Null counts as the empty text, which gets a score too."""
    docs = docs.drop(out)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # two dictionaries and a few weights: under 20 KB
    at = docs.columns.index(text_col)

    def part(column):
        data, off = utf8_buffer(column)
        raw = data.tobytes()
        return shared.value.scores([raw[i:j] for i, j in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)])

    def scan(batches):
        give_back()  # what tasks of other operators left in this worker
        for b in batches:
            for i in range(0, b.num_rows, SLICE):
                one = b.slice(i, SLICE)
                yield pa.RecordBatch.from_arrays([*one.columns, pa.array(part(one.column(at)))], names=[*b.schema.names, out])
            b = one = None  # else they stay while the next batch is read
            give_back()

    from pyspark.sql import types as T

    return docs.mapInArrow(scan, T.StructType([*docs.schema.fields, T.StructField(out, T.DoubleType())]))


def drop_scored(docs: DataFrame, model: CompressionClassifier, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """docs whose score is under the threshold, all columns as they are, whatever their names."""
    own = "_score"
    while own in docs.columns:
        own += "_"
    return score(docs, model, text_col, own).where(F.col(own) < threshold).select(*docs.columns)


def drop_toxic(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """drop_scored by a model of all labelled rows."""
    return drop_scored(docs, train(docs, labels, None, id_col, text_col), text_col, threshold)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = train(docs, table(spark, sf_dir, "labels"), crc_mod("doc_id", 4) != 2)
    out = score(docs, model)
    return out.select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))

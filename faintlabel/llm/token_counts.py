"""Edit-aware token counts.

A document's text is cut into leaves at places where every pre-tokenisation has
a boundary: before a single space between two non-space characters. A segment
tree over the leaves keeps characters and tokens of each subtree. An edit finds
its leaves by character position, encodes them and one neighbour on either side
anew, and updates the sums on their paths to the root; the rest of the document
is not read.
"""

from __future__ import annotations

import base64

import pyarrow as pa
import regex
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Characters a leaf has at least, where the text offers a cut.
LEAF_CHARS = 512
VOCABULARY = "byte_bpe_50k.tiktoken"

_CUT = regex.compile(r"(?<=\S) (?=\S)")


def load_ranks(path: str | None = None) -> tuple[dict[bytes, int], str]:
    """Ranks of a public byte-level vocabulary and its pre-token pattern; path defaults to the installed file."""
    from faintlabel import _tokenizer_assets

    with open(path or _tokenizer_assets.path(VOCABULARY), "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}, _tokenizer_assets.PATTERN


def leaves(text: str, least: int = LEAF_CHARS) -> list[str]:
    out, i = [], 0
    while len(text) - i > least:
        m = _CUT.search(text, i + least)
        if m is None:
            break
        out.append(text[i : m.start()])
        i = m.start()
    out.append(text[i:])
    return out


class SegmentTree:
    """Sums of characters and tokens over slots of leaves; a slot can hold no text."""

    def __init__(self, texts: list[str], tokens: list[int]):
        self.texts = texts
        size = 1
        while size < len(texts):
            size *= 2
        self.size = size
        self.chars, self.tokens = [0] * (2 * size), [0] * (2 * size)
        self.chars[size : size + len(texts)] = [len(t) for t in texts]
        self.tokens[size : size + len(texts)] = tokens
        for k in range(size - 1, 0, -1):
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]

    @property
    def total(self) -> int:
        return self.tokens[1]

    def find(self, at: int) -> tuple[int, int]:
        """The slot that holds character `at` (the last one with text, at the end), and the characters before it."""
        k, before = 1, 0
        at = min(at, max(0, self.chars[1] - 1))
        while k < self.size:
            k *= 2
            if at - before >= self.chars[k]:
                before += self.chars[k]
                k += 1
        return k - self.size, before

    def put(self, slot: int, text: str, tokens: int) -> None:
        self.texts[slot] = text
        k = slot + self.size
        self.chars[k], self.tokens[k] = len(text), tokens
        while k > 1:
            k //= 2
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]

    def neighbour(self, slot: int, step: int) -> int:
        k = slot + step
        while 0 <= k < len(self.texts) and not self.texts[k]:
            k += step
        return k if 0 <= k < len(self.texts) else slot

    def edit(self, start: int, end: int, new: str, count) -> int:
        """Replaces characters start..end by `new`; returns how many characters were encoded for it."""
        n = self.chars[1]
        start = max(0, min(start, n))
        end = max(start, min(end, n))
        first, before = self.find(start)
        last, _ = self.find(max(start, end - 1))
        lo, hi = self.neighbour(first, -1), self.neighbour(last, 1)
        # A cut holds if the two characters on either side of it are untouched.
        while lo > 0 and len(self.texts[lo]) < 2 and self.neighbour(lo, -1) != lo:
            lo = self.neighbour(lo, -1)
        while len(self.texts[hi]) < 2 and self.neighbour(hi, 1) != hi:
            hi = self.neighbour(hi, 1)
        before -= sum(len(t) for t in self.texts[lo:first])
        old = "".join(self.texts[lo : hi + 1])
        text = old[: start - before] + new + old[end - before :]
        # Spread over the slots at hand; the last takes what is left.
        parts = leaves(text)
        room = hi - lo + 1
        if len(parts) > room:
            parts = parts[: room - 1] + ["".join(parts[room - 1 :])]
        for k in range(room):
            t = parts[k] if k < len(parts) else ""
            self.put(lo + k, t, count(t) if t else 0)
        if len(self.texts[min(hi, lo + len(parts) - 1)]) > 8 * LEAF_CHARS:
            self.__init__(*self._fresh(count, lo, hi))
        return len(text)

    def _fresh(self, count, lo: int, hi: int) -> tuple[list[str], list[int]]:
        """Slots anew, with those from lo to hi cut into more leaves; counts of other leaves are kept."""
        texts, tokens = [], []
        for k, t in enumerate(self.texts):
            cut = leaves(t) if lo <= k <= hi else [t]
            texts += cut
            tokens += [count(c) for c in cut] if len(cut) > 1 else [self.tokens[self.size + k]]
        return texts, tokens

    @property
    def text(self) -> str:
        return "".join(self.texts)


class Counter:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.encoding = tiktoken.Encoding("counting", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def __call__(self, text: str) -> int:
        return len(self.encoding.encode_ordinary(text))

    def tree(self, text: str) -> SegmentTree:
        parts = leaves(text)
        return SegmentTree(parts, [len(x) for x in map(self.encoding.encode_ordinary, parts)])


def sample_edits(text: str) -> list[tuple[int, int, str]]:
    """The edits of the registered query: a deletion, an insertion and a replacement, each at a quarter of the text."""
    n = len(text)
    return [(n // 4, n // 4 + 5, ""), (n // 2, n // 2, " edited text"), (3 * n // 4, 3 * n // 4 + 1, "\n\n")]


def count_tokens(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits=None, path: str | None = None) -> DataFrame:
    """(id, n_tokens, leaf_chars, leaf_tokens, edited_tokens, encoded_chars): one row per row of docs.

    leaf_chars and leaf_tokens are the leaves of the segment tree. `edits`
    maps a text to (start, end, new) edits, applied one after the other;
    edited_tokens counts the result, encoded_chars the characters encoded for
    it beyond the first count. Null text is empty and has one empty leaf;
    repeated rows each get a row; an empty table gives none.
    """
    ranks = docs.sparkSession.sparkContext.broadcast(load_ranks(path))  # one vocabulary file: under 2 MB

    def scan(batches):
        count = Counter(*ranks.value)
        for b in batches:
            texts = b.column(1).to_pylist()
            out = ([], [], [], [], [])
            for text in texts:
                text = text or ""
                tree = count.tree(text)
                got = [tree.total, [len(t) for t in tree.texts], tree.tokens[tree.size : tree.size + len(tree.texts)]]
                encoded = sum(tree.edit(*e, count) for e in edits(text)) if edits else 0
                for o, x in zip(out, (*got, tree.total, encoded), strict=True):
                    o.append(x)
            types = (pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(o, t) for o, t in zip(out, types, strict=True))], names=["id", "n_tokens", "leaf_chars", "leaf_tokens", "edited_tokens", "encoded_chars"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), text_col).mapInArrow(scan, f"id {kind}, n_tokens long, leaf_chars array<int>, leaf_tokens array<int>, edited_tokens long, encoded_chars long")


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    out = count_tokens(table(spark, sf_dir, "documents"), edits=sample_edits)
    return out.select(F.col("id").alias("doc_id"), "n_tokens", F.size("leaf_chars").cast("long").alias("n_leaves"), "edited_tokens", "encoded_chars")

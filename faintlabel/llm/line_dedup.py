"""Fuzzy line dedup with DataFrame functions only.

Lines are normalised (lower case, single spaces) and known by a 128-bit hash.
Candidates are exact: no pair of the similarity asked for is without a bucket.
Of a line of over ten words, as many disjoint runs of some words (chunks) as
edits are allowed and one more are fingerprinted; one of them is left whole in
any near line, so the fingerprints of all runs of all lines are looked up among
them. Edits of characters may spoil every word of a line of fewer words, so
`few_links` has parts of some characters there, by length, number and place.
(One SimHash of a whole line does not do: a word replaced among 32 turns 5 of 64
bits, and a radius that allows for that leaves no block to join on. Pieces that
end where a word ends in a certain letter, as `blocks` has them, find most pairs
but not those with an edit in every piece.)

Pairs that share a chunk are linked if their edit similarity reaches the
threshold: over words, or over characters where a line has ten words or fewer.
Buckets are compared leader by leader at first, in proportion to their size, and
then all pairs that are not of one group yet. Of each connected group the first occurrence (least document id, then line number) stays.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, dropped, maybe_in, scratch
from .graph import components, groups_in_buckets

#: Share of the longer line that an edit may change: similarity of 0.8 or more.
SIMILARITY = 0.8
#: Least words of a piece, for lines of up to PIECES of them; twice as many for lines of up to twice the words, and so on.
PIECE_WORDS, PIECES = 5, 20
LEVELS = 6
LAST_LETTERS = "aeiouhst"
#: Lines of so many words are also known by what one word less leaves.
FEW_WORDS = (3, 10)
#: Most words of a chunk, of which a line has one more than it allows edits.
GRAM = 4
#: Characters of a line up to which its parts are known by their places where one of two lines has few words, and parts, about, that are in a bit map at a time.
FEW_CHARS, FEW_PARTS = 200, 1 << 23
#: Words of 64 parity bits (4 at most, a power of 2) that a line's words, and its pairs of characters, are known by, and most words of a line that has the latter.
BITS, PAIRED = 4, 20


def normalised(line: Column) -> Column:
    """For a whole text or a line of it; ends of lines have to be trimmed after."""
    low = F.lower(line)
    # Single spaces, nearly all there are, need no replacing; most texts have no other blanks, which is soon seen.
    other = F.contains(line, F.lit("  "))
    for blank in "\t\x0b\f\r":
        other |= F.contains(line, F.lit(blank))
    return F.when(other, F.regexp_replace(low, r"[ \t\x0B\f\r]{2,}|[\t\x0B\f\r]", " ")).otherwise(low)


def lines_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, no, norm): the non-blank lines of docs."""
    out = docs.select(F.col(id_col).alias("id"), F.posexplode(F.split(normalised(F.col(text_col)), "\n")).alias("no", "line"))
    return out.select("id", "no", F.trim("line").alias("norm")).where("norm <> ''")


def _fingerprint(size: int) -> Callable[[Column], Column]:
    """Of a piece of a level, wherever it is in its line: the function must not have a second parameter, which would get the piece's number."""
    return lambda p: F.xxhash64(F.lit(size), p)


def blocks(lines: DataFrame) -> DataFrame:
    """lines (with norm) and the block fingerprints of each."""
    none = F.array().cast("array<bigint>")
    few = F.col("_n").between(*FEW_WORDS)
    # Words are one more than the single spaces between them; that needs no array of all words.
    lines = lines.withColumn("_n", F.octet_length("norm") - F.octet_length(F.replace("norm", F.lit(" "), F.lit(""))) + 1)
    lines = lines.withColumn("_words", F.when(few, F.split("norm", " ")))
    less = F.transform(F.sequence(F.lit(0), F.col("_n") - 1), lambda i: F.xxhash64(F.slice("_words", F.lit(1), i), F.slice("_words", i + 2, F.col("_n"))))
    parts = [F.when(few, F.concat(F.array(F.xxhash64("_words")), less)).otherwise(none)]
    for k in range(LEVELS):
        size = PIECE_WORDS << k
        # Lines near the border of two levels are cut for both, so that a word more or less does not part them.
        least = FEW_WORDS[1] if k == 0 else int(size * PIECES / 2 * 0.9)
        here = F.col("_n") >= least if k == LEVELS - 1 else F.col("_n").between(least, int(size * PIECES * 1.1))
        # A piece begins where the one before ended: what is left at the end is not searched again from each of its characters.
        # Its least words are written out one by one, which is matched in less time than a repeated group.
        cut = rf"\G ?({'[^ ]+ ' * (size - 1)}(?:[^ ]*[^ {LAST_LETTERS}] ){{0,{2 * PIECE_WORDS}}}+[^ ]+)"
        parts.append(F.when(here, F.transform(F.regexp_extract_all("norm", F.lit(cut), F.lit(1)), _fingerprint(size))).otherwise(none))
    return lines.withColumn("blocks", F.concat(*parts)).drop("_n", "_words")


def occurrences(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", cut: Callable[[DataFrame], DataFrame] = blocks) -> DataFrame:
    """(id, no, h1, h2, blocks): one row per non-blank line."""
    return cut(lines_of(docs, id_col, text_col)).select("id", "no", F.xxhash64("norm").alias("h1"), F.xxhash64(F.lit(1), "norm").alias("h2"), "blocks")


def edits(n: Column, similarity: float) -> Column:
    """How many a line of n words (or characters) allows."""
    return F.floor(n * F.lit(1 - similarity) + F.lit(1e-9)).cast("int")


def gram_sizes(similarity: float) -> list[tuple[int, int, int | None]]:
    """(size, lo, hi), largest size first: lines of lo to hi words can be near a line, as long or longer, of which `own` chunks have size words."""
    most = lambda n: int(n * (1 - similarity) + 1e-9)
    size = lambda n: min(GRAM, n // (most(n) + 1))
    top = next(s for s in range(GRAM, 0, -1) if s * (1 - similarity) < 1 - 1e-9)
    # From here on all lines have chunks of the largest size.
    end = int(top / (1 - top * (1 - similarity))) + 2
    out: list[tuple[int, int, int | None]] = [(top, FEW_WORDS[1] + 1, None)]
    for s in range(top - 1, 0, -1):
        of = [n for n in range(FEW_WORDS[1] + 1, end) if size(n) == s]
        if of:
            out.append((s, max(FEW_WORDS[1] + 1, min(n - most(n) for n in of)), max(of)))
    return out


def _words(norm: str) -> Column:
    """Words are one more than the single spaces between them; that needs no array of all words."""
    return F.octet_length(norm) - F.octet_length(F.replace(norm, F.lit(" "), F.lit(""))) + 1


def chunks(lines: DataFrame, similarity: float) -> DataFrame:
    """lines (with norm) and the fingerprints, as blocks, of one chunk more than the line allows edits: what follows the other from its first word.

    An edit spoils one chunk at most, so one of them is in any line, no longer
    than this, that is near by words. Lines of a few words have the blocks that
    find one changed word, which brings most of their groups together.
    """
    none = F.array().cast("array<bigint>")
    few, n = F.col("_n").between(*FEW_WORDS), F.col("_n")
    lines = lines.withColumn("_n", _words("norm"))
    lines = lines.withColumn("_words", F.when(few, F.split("norm", " ")))
    less = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.xxhash64(F.slice("_words", F.lit(1), i), F.slice("_words", i + 2, n)))
    parts = [F.when(few, F.concat(F.array(F.xxhash64("_words")), less)).otherwise(none)]
    need = edits(n, similarity) + 1
    for size, lo, hi in gram_sizes(similarity):
        here = (n >= lo if hi is None else n.between(lo, hi)) & (F.least(F.lit(GRAM), F.floor(n / need)) == size)
        cut = rf"\G ?([^ ]++{' [^ ]++' * (size - 1)})"
        own = F.slice(F.regexp_extract_all("norm", F.lit(cut), F.lit(1)), F.lit(1), need)
        parts.append(F.when(here, F.transform(own, _fingerprint(size))).otherwise(none))
    return lines.withColumn("blocks", F.concat(*parts)).drop("_n", "_words")


def grams(lines: DataFrame, similarity: float) -> DataFrame:
    """(h1, key, own): the fingerprints of all runs of words in lines (with norm) that can be a chunk of a line near by words, and whether it is one of its own."""
    none, n = F.array().cast("array<string>"), F.col("_n")
    lines = lines.withColumn("_n", _words("norm")).where(n > FEW_WORDS[1])
    need = edits(n, similarity) + 1
    runs, size, at, before = [], F.lit(0), F.col("at"), F.lit(0)
    for k, lo, hi in gram_sizes(similarity):
        here = n >= lo if hi is None else n.between(lo, hi)
        run = rf"(?=([^ ]++{' [^ ]++' * (k - 1)}))[^ ]++ ?"
        runs.append(F.when(here, F.regexp_extract_all("norm", F.lit(run), F.lit(1))).otherwise(none))
        size, at = F.when(F.col("at") >= before, k).otherwise(size), F.when(F.col("at") >= before, F.col("at") - before).otherwise(at)
        before = before + F.when(here, n - (k - 1)).otherwise(0)
    rows = lines.select(F.xxhash64("norm").alias("h1"), "_n", F.posexplode(F.concat(*runs)).alias("at", "run"))
    rows = rows.select("h1", "_n", "run", size.alias("size"), at.alias("at"))
    own = (F.least(F.lit(GRAM), F.floor(n / need)) == F.col("size")) & (F.col("at") % F.col("size") == 0) & (F.col("at") < F.col("size") * need)
    return rows.select("h1", F.xxhash64("size", "run").alias("key"), own.alias("own"))


def members(seen: DataFrame) -> DataFrame:
    """(key, h1): the distinct lines of each block that at least two distinct lines have."""
    keyed = seen.select("h1", F.explode("blocks").alias("key"))
    shared = keyed.groupBy("key").agg(F.min("h1").alias("a"), F.max("h1").alias("b")).where("a <> b").select("key")
    shared = checkpointed(shared, dictionary=False)
    # Few keys are shared, so few rows need to move after that.
    keyed = maybe_in(shared, "key")(keyed, "key").where("_maybe").select("key", "h1").distinct()
    return checkpointed(keyed.join(shared.hint("merge"), "key"))


#: Bits of a word's hash that it is known by, spread so that, with LEAD, they make the UTF-8 bytes of one character of the planes 8 to 15.
MASK, LEAD = 0x013F3F3F, 0xF2808080


def coded(words: str) -> Column:
    """One character a word, from its masked hash."""
    code = F.transform(words, lambda w: F.hex(w.bitwiseOR(F.lit(LEAD))))
    return F.unhex(F.array_join(code, "")).cast("string")


def traits(texts: DataFrame, similarity: float, alone: bool = False) -> DataFrame:
    """(node, f, g) for `could_be` and `near`: words w, characters c, how many edits each allows, and parities; and the line by both.

    Bit k of w0, w1, ... says whether an odd number of words have code k, that
    of p0, p1, ... the same of the pairs of characters of a line of at most
    PAIRED words (longer ones are compared by words nearly always). Where lines
    of few words are `alone`, compared with each other only, others are not kept
    by characters.
    """
    words = F.transform(F.split("norm", " "), lambda w: F.xxhash64(w).bitwiseAND(F.lit(MASK)))
    pairs = F.transform(F.sequence(F.lit(1), F.length("norm") - 1), lambda i: F.xxhash64(F.substring("norm", i, F.lit(2))).bitwiseAND(F.lit(MASK)))
    none = F.array().cast("array<bigint>")
    out = texts.select(F.col("h1").alias("node"), F.length("norm").alias("c"), "norm", words.alias("words")).withColumn("w", F.size("words"))
    out = out.withColumns({"code": F.when(F.col("w") >= FEW_WORDS[1], coded("words")), "pairs": F.when((F.col("w") <= (FEW_WORDS[1] if alone else PAIRED)) & (F.col("c") > 1), pairs).otherwise(none)})
    if alone:
        out = out.withColumn("norm", F.when(F.col("w") <= FEW_WORDS[1], F.col("norm")))
    most = [F.floor(F.col(n) * F.lit(1 - similarity) + F.lit(1e-9)).cast("int").alias(f"{n}_most") for n in "wc"]
    odd = lambda of, k: F.expr(f"aggregate(filter({of}, x -> (x & {BITS - 1 << 8}) = {k << 8}), 0L, (s, x) -> s ^ shiftleft(1L, CAST(x & 63 AS INT)))").alias(f"{of[0]}{k}")
    return out.select("node", F.struct("w", "c", *most, *(odd(of, k) for of in ("words", "pairs") for k in range(BITS))).alias("f"), F.struct("w", *most, "norm", "code").alias("g"))


def could_be(f: str, g: str) -> Column:
    """A condition on the traits of two lines that all meet which are `near`.

    An edit of a word changes at most two parities, an edit of a character at
    most four. One that puts in or leaves out changes one less, and there are
    at least as many of those as the lines differ in length.
    """
    by = []
    for n, each, bits in (("w", 2, "w"), ("c", 4, "p")):
        most = f"greatest({f}.{n}_most, {g}.{n}_most)"
        apart = " + ".join(f"bit_count({f}.{bits}{k} ^ {g}.{bits}{k})" for k in range(BITS))
        known = f"greatest({f}.w, {g}.w) > {PAIRED} OR " if n == "c" else ""
        longer = f"abs({f}.{n} - {g}.{n})"
        by.append(f"{longer} <= {most} AND ({known}{apart} <= {each} * {most} - {longer})")
    return F.expr(f"CASE WHEN least({f}.w, {g}.w) > {FEW_WORDS[1]} THEN {by[0]} ELSE {by[1]} END")


def near(f: str, g: str) -> Column:
    """The edit distance is small enough: over characters where a line has few words, else over words."""
    by = [f"levenshtein({f}.{t}, {g}.{t}, greatest({f}.{n}_most, {g}.{n}_most)) >= 0" for n, t in (("w", "code"), ("c", "norm"))]
    return F.expr(f"CASE WHEN least({f}.w, {g}.w) > {FEW_WORDS[1]} THEN {by[0]} ELSE {by[1]} END")


def lines_at(docs: DataFrame, places: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(h1, norm) of the lines at places (h1, id), and a few more. Filters over ids and hashes keep other text out of the shuffle."""
    some = maybe_in(places, "id")(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "id").where("_maybe").select("id", "text")
    lines = maybe_in(places, "h1")(lines_of(some, "id", "text").select("norm", F.xxhash64("norm").alias("h1")), "h1").where("_maybe")
    return lines.groupBy("h1").agg(F.min("norm").alias("norm"))


def met(docs: DataFrame, seen: DataFrame, id_col: str, text_col: str, similarity: float) -> DataFrame:
    """(key, h1), some twice: the lines that have another line's chunk elsewhere than in a chunk of their own, and the lines whose chunk it is.

    A chunk is looked for at every word of all lines; bit maps keep nearly all
    that lines do not share where it is.
    """
    keyed = seen.select("h1", F.explode("blocks").alias("key"))
    many = seen.agg(F.sum(F.size("blocks"))).first()[0] or 0
    runs = grams(lines_of(docs, id_col, text_col), similarity).where("not own")
    other = checkpointed(maybe_in(keyed, "key", many)(runs, "key").where("_maybe").select("key", "h1").distinct(), dictionary=False)
    whose = checkpointed(maybe_in(other, "key")(keyed, "key").where("_maybe").select("key", "h1").distinct(), dictionary=False)
    both = other.withColumn("own", F.lit(0)).unionByName(whose.withColumn("own", F.lit(1)))
    keys = both.groupBy("key").agg(F.min("h1").alias("a"), F.max("h1").alias("b"), F.max("own").alias("own")).where("a <> b and own = 1").select("key")
    keys = checkpointed(keys, dictionary=False)
    # Few of the keys that passed the bit maps are shared, so few rows move again.
    return maybe_in(keys, "key")(both, "key").where("_maybe").select("key", "h1").join(keys.hint("merge"), "key")


def few_words(docs: DataFrame, id_col: str, text_col: str, similarity: float) -> DataFrame:
    """(node, norm, few, c, least, most): the lines of few words, and those of more that are not too long or short to be near one; least and most edits that one with another line may allow."""
    lines = lines_of(docs, id_col, text_col).select(F.xxhash64("norm").alias("node"), "norm", _words("norm").alias("w"), F.length("norm").alias("c"))
    one = [F.min(n).alias(n) for n in ("norm", "w", "c")]
    few = checkpointed(lines.where(F.col("w") <= FEW_WORDS[1]).groupBy("node").agg(*one))
    least, most = edits(F.col("c"), similarity), edits(longest(F.col("c"), similarity), similarity)
    lengths = few.select(F.explode(F.sequence(F.col("c") - least, longest(F.col("c"), similarity))).alias("c"))
    # A space less is an edit.
    more = lines.where((F.col("w") > FEW_WORDS[1]) & (F.col("w") - F.lit(FEW_WORDS[1]) <= most))
    more = more.join(F.broadcast(checkpointed(lengths.distinct())), "c", "left_semi").groupBy("node").agg(*one)
    top = few.agg(F.max("c")).first()[0] or 0
    # A small table, of which each row makes thousands: it is spread over all cores.
    out = few.unionByName(more).repartition(4 * docs.sparkSession.sparkContext.defaultParallelism, "node")
    return checkpointed(out.select("node", "norm", (F.col("w") <= FEW_WORDS[1]).alias("few"), "c", least.alias("least"), F.greatest(least, F.least(most, edits(F.lit(top), similarity))).alias("most")))


def longest(c: Column, similarity: float) -> Column:
    """The most characters of a line that is near one of c."""
    return F.floor(c / F.lit(similarity) + F.lit(1e-6)).cast("int")


def _whole(x: Column) -> Column:
    return F.floor(x).cast("int")


def _texts(at: str, size: str, then: str, size2: str, shifts: tuple[int, ...]) -> tuple[Column, list[Column]]:
    """A hash of a part and its name (l, d, i), and hashes of that with the first or the second half of the part after it."""
    part = F.xxhash64("l", "d", "i", F.expr(f"substring(norm, {at} + 1, {size})"))
    half = f"CAST(floor({size2} / 2) AS INT)"
    second = [F.xxhash64("part", F.lit(2), F.expr(f"substring(norm, {then} + {half} + 1 + {t}, {size2} - {half})")) for t in shifts]
    return part, [F.xxhash64("part", F.lit(1), F.expr(f"substring(norm, {then} + 1, {half})")), *second]


def parts(lines: DataFrame, similarity: float) -> DataFrame:
    """(l, d, i, part, node, norm, p, q, p2, q2): of each line one part more than edits, for every number of edits that a near line can bring along, and where the next part is (the first after the last)."""
    n, end = F.col("d") + 1, F.when(F.col("few"), F.col("least")).otherwise(F.col("most"))
    near_by = lines.where((F.col("c") <= FEW_CHARS) & (end > 0)).withColumn("d", F.explode(F.sequence(F.greatest(F.lit(1), "least"), end)))
    near_by = near_by.withColumn("i", F.explode(F.sequence(F.lit(0), "d"))).withColumn("l", F.col("c"))
    cut = lambda i: _whole(F.col("c") * i / n)
    after = (F.col("i") + 1) % n
    near_by = near_by.withColumns({"p": cut(F.col("i")), "q": cut(F.col("i") + 1) - cut(F.col("i")), "p2": cut(after), "q2": cut(after + 1) - cut(after)})
    size = _long_part(similarity)
    far = lines.where((longest(F.col("c"), similarity) > FEW_CHARS) & (F.col("c") >= size * (F.col("most") + 1))).withColumn("at", F.explode(F.sequence(F.lit(0), "most")))
    last = F.col("at") == F.col("most")
    far = far.withColumns({"l": F.lit(0), "d": F.lit(0), "i": last.cast("int"), "p": F.col("at") * size, "q": F.lit(size), "p2": F.when(last, 0).otherwise((F.col("at") + 1) * size), "q2": F.lit(size)})
    names = ["l", "d", "i", "node", "norm", "p", "q", "p2", "q2"]
    return near_by.select(*names).unionByName(far.select(*names))


def _long_part(similarity: float) -> int:
    """Characters of the parts of long lines."""
    return max(1, math.ceil(similarity / (1 - similarity) - 1e-6) - 1) if similarity < 1 else 4


def places(lines: DataFrame, least: int, similarity: float) -> DataFrame:
    """(l, d, i, node, norm, p, q, p2, q2): where a part of a near line can be in each line of few words. Of the others, none is shorter than least."""
    n, c, o = F.col("d") + 1, F.col("c"), F.col("l")
    near_by = lines.where(F.col("few") & (c <= FEW_CHARS))
    near_by = near_by.withColumn("l", F.explode(F.sequence(F.least(c, F.greatest(c - F.col("least"), F.lit(least))), F.least(F.lit(FEW_CHARS), longest(c, similarity)))))
    near_by = near_by.withColumn("d", edits(F.greatest(o, c), similarity)).where("d > 0 and abs(c - l) <= d").withColumn("i", F.explode(F.sequence(F.lit(0), "d")))
    cut = lambda i: _whole(o * i / n)
    # The edits before a part move it, those after it account for the rest of the difference in length, of which there are at most as many as parts after it.
    more, rest = c - o, F.col("d") - F.col("i")
    half = _whole((F.col("d") - F.abs(more)) / 2)
    first, last = F.greatest(F.least(F.lit(0), more) - half, more - rest), F.least(F.greatest(F.lit(0), more) + half, more + rest)
    after = (F.col("i") + 1) % n
    near_by = near_by.withColumns({"at": cut(F.col("i")), "q": cut(F.col("i") + 1) - cut(F.col("i")), "q2": cut(after + 1) - cut(after), "first": first, "last": last})
    near_by = near_by.withColumn("p", F.explode(F.sequence(F.greatest(F.lit(0), F.col("at") + F.col("first")), F.greatest(F.lit(0), F.col("at") + F.col("last")))))
    near_by = near_by.where("p >= at + first and p <= at + last and p + q <= c").withColumn("p2", F.when(F.col("i") == F.col("d"), 0).otherwise(F.col("p") + F.col("q")))
    size = _long_part(similarity)
    far = lines.where(F.col("few") & (longest(c, similarity) > FEW_CHARS)).withColumn("p", F.explode(F.sequence(F.lit(0), c - size))).withColumn("i", F.explode(F.array(F.lit(0), F.lit(1))))
    far = far.withColumns({"l": F.lit(0), "d": F.lit(0), "q": F.lit(size), "p2": F.when(F.col("i") == 1, 0).otherwise(F.col("p") + size), "q2": F.lit(size)})
    names = ["l", "d", "i", "node", "norm", "p", "q", "p2", "q2"]
    return near_by.select(*names).unionByName(far.select(*names))


def few_links(lines: DataFrame, root: DataFrame, similarity: float) -> DataFrame:
    """(u, v): links between lines of which one has few words, over characters. root: (node, root) of groups that are known.

    One of two near lines is cut into one part more than there are edits, as
    even as can be. Then there is a part without an edit that is followed by
    one with at most one (the first follows the last), of which a half is left
    as well; edits on both sides bound where that is in the other line. Parts,
    and parts with half of the next, are in bit maps, for some lengths at a
    time, in which the lines of few words look up all places that they may be.
    Lines of over FEW_CHARS characters have short parts that may be anywhere.
    """
    least = lines.where("not few").agg(F.min("c")).first()[0]
    cuts = parts(lines, similarity)
    many = 3 * (cuts.count())
    rounds = max(1, -(-many // FEW_PARTS))
    own = root.select("node", "root").hint("merge")
    named = checkpointed(lines.select("node", "norm", "c", "least").join(own, "node", "left").withColumn("root", F.coalesce("root", "node")))
    found = []
    for k in range(rounds):
        with scratch() as keep:
            here = (F.col("l") % rounds) == k
            part, halves = _texts("p", "q", "p2", "q2", (0,))
            mine = cuts.where(here).select("l", "d", "i", "node", "norm", "p", "q", "p2", "q2").withColumn("part", part).select("node", "part", F.array(*halves).alias("halves"))
            maybe = maybe_in(mine.select(F.explode(F.concat(F.array("part"), "halves")).alias("x")), "x", -(-many // rounds), again=True)
            part, halves = _texts("p", "q", "p2", "q2", (-1, 0, 1))
            look = maybe(places(lines, least or FEW_CHARS, similarity).where(here).withColumn("part", part), "part").where("_maybe").drop("_maybe")
            look = maybe(look.select("node", F.explode(F.array(*halves)).alias("x")), "x").where("_maybe").select("x", F.col("node").alias("b"))
            look = checkpointed(look, dictionary=False)
            mine = maybe_in(look, "x", look.count())(mine.select(F.col("node").alias("a"), F.explode("halves").alias("x")), "x").where("_maybe").select("x", "a")
            pairs = mine.join(look.hint("merge"), "x").where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
            for e in "ab":
                pairs = pairs.join(named.select(F.col("node").alias(e), *(F.col(v).alias(f"{v}_{e}") for v in ("norm", "root", "least"))).hint("merge"), e)
            near_by = "root_a <> root_b and levenshtein(norm_a, norm_b, greatest(least_a, least_b)) >= 0"
            found.append(keep(checkpointed(pairs.where(near_by).select(F.col("root_a").alias("u"), F.col("root_b").alias("v")))))
    return reduce(DataFrame.unionByName, found)


def in_buckets(docs: DataFrame, seen: DataFrame, id_col: str, text_col: str, similarity: float) -> DataFrame:
    """(key, h1): the distinct lines of each block, or chunk of another line, that at least two have; seen has the chunks."""
    with scratch() as keep:
        return keep(checkpointed(members(seen).unionByName(met(docs, seen, id_col, text_col, similarity)).distinct(), dictionary=False))


def fuzzy_links(docs: DataFrame, inside: DataFrame, first: DataFrame, id_col: str, text_col: str, similarity: float = SIMILARITY) -> DataFrame:
    """(node, root) of the distinct lines that are linked to another one; first has (h1, id) of each distinct line, inside their buckets, a table that goes."""
    with scratch() as keep:
        with scratch() as keep_it:
            wanted = inside.select("h1").distinct()
            texts = lines_at(docs, checkpointed(first.join(wanted.hint("merge"), "h1")), id_col, text_col)
            # Lines of few words and of more share no bucket here.
            features = keep_it(checkpointed(traits(texts, similarity, alone=True), dictionary=False))
        # Near lines are of the same class of length or of two that follow each other, so a passage that many lines have makes buckets for some lengths each.
        w, classes = F.col("f.w"), math.log(1.01 / similarity)
        at = F.floor(F.log(w.cast("double")) / F.lit(classes)).cast("int")
        at = F.when(w > FEW_WORDS[1], F.array(at, at + 1)).otherwise(F.array(F.lit(-1)))
        rows = inside.join(features.select(F.col("node").alias("h1"), at.alias("at")).hint("merge"), "h1").select(F.col("h1").alias("node"), "key", F.explode("at").alias("at"))
        rows = checkpointed(rows.select(F.xxhash64("key", "at").alias("key"), "node"), dictionary=False)
        dropped(inside)
        # A line is in the buckets of many chunks, so the pairs found are made distinct instead of carrying lists of them.
        root = groups_in_buckets(rows, features, could_be, near, once=False)
        dropped(features, rows)
        links = few_links(few_words(docs, id_col, text_col, similarity), root, similarity)
        return keep(components(root.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(links)))


def dropped_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """(id, no): the lines, counted from 0, that repeat an earlier one."""
    with scratch() as keep:
        seen = checkpointed(occurrences(docs, id_col, text_col, lambda lines: chunks(lines, similarity)), dictionary=False)
        # Most lines occur once, so for all of them only numbers are kept, which are hashed and not sorted; first occurrences are chosen among the others.
        distinct = checkpointed(seen.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min("id").alias("id")), dictionary=False)
        inside = in_buckets(docs, seen, id_col, text_col, similarity)
        # Chunks, most of the table, are not needed any more.
        chunked, seen = seen, checkpointed(seen.select("id", "no", "h1", "h2"), dictionary=False)
        dropped(chunked)
        root = fuzzy_links(docs, inside, distinct.select("h1", "id"), id_col, text_col, similarity)
        # Lines with a group: those that occur again or are linked to another.
        named = distinct.join(root.hint("merge"), distinct.h1 == root.node, "left").where("n > 1 or root is not null")
        named = named.select("h1", "h2", F.when(F.col("root").isNull(), F.struct("h1", "h2")).otherwise(F.struct(F.col("root").alias("h1"), F.lit(0).cast("long").alias("h2"))).alias("group"))
        rows = keep(checkpointed(seen.select("id", "no", "h1", "h2").join(named.hint("merge"), ["h1", "h2"]).select("id", "no", "group")))
    stays = rows.groupBy("group").agg(F.min(F.struct(F.col("id").isNull().alias("n"), "id", "no")).alias("stay"))
    stays = stays.select(F.col("group").alias("_group"), F.col("stay.id").alias("_id"), F.col("stay.no").alias("_no"))
    # The place is part of the key, so the rows of a large group do not meet in one task.
    stay = (F.col("group") == F.col("_group")) & F.col("id").eqNullSafe(F.col("_id")) & (F.col("no") == F.col("_no"))
    return rows.join(stays.hint("merge"), stay, "left_anti").select("id", "no")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """docs with each repeated or nearly repeated line kept once.

    Rows and other columns stay as they are; a text of which no line is left is
    empty. Blank lines are no lines: they stay where they are. Null and empty
    texts come back unchanged. Rows of one id count as one document: a line
    that stays there stays in each. Null ids come last when the first
    occurrence is chosen. An empty table gives an empty one.
    """
    with scratch() as keep:
        gone = dropped_lines(docs, id_col, text_col, similarity)
        gone = keep(checkpointed(gone.groupBy("id").agg(F.collect_set("no").alias("gone"))))
    rows = maybe_in(gone, "id")(docs.select(F.struct("*").alias("row"), F.col(id_col).alias("at")), "at")
    # Documents that keep all their lines, by far the most text, do not move.
    hit = rows.where("_maybe").join(gone.hint("merge"), F.col("at").eqNullSafe(F.col("id")), "left")
    text = F.col("row")[text_col]
    kept = F.array_join(F.filter(F.split(text, "\n"), lambda x, i: ~F.array_contains("gone", i)), "\n")
    new = F.when(F.col("gone").isNull(), text).otherwise(kept)
    out = hit.select(*[new.alias(c) if c == text_col else F.col("row")[c].alias(c) for c in docs.columns])
    return out.unionByName(rows.where(~F.col("_maybe")).select(*[F.col("row")[c].alias(c) for c in docs.columns]))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return dedup_lines(table(spark, sf_dir, "documents")).select("doc_id", "text")

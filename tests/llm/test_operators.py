"""The training-data operators against brute force, on small tables with nulls, ties and empty texts."""

import collections
import math
import os
import re
import time

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from faintlabel.llm import chat_format, common, context_tree, decontaminate, embedding_neardup, graph, line_dedup, mixing, quality_crf, simhash_neardup, token_counts, toxicity
from faintlabel.llm.labelled import sample

WORD = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, lang string, source string"


def docs(spark, texts, **more):
    return spark.createDataFrame([(i, t, "en", f"src{i % 3}") for i, t in enumerate(texts)], SCHEMA)


def prose(rng, n, vocab=40):
    return " ".join(f"w{rng.integers(vocab)}" for _ in range(n))


def classes(n, links):
    at = list(range(n))

    def root(i):
        while at[i] != i:
            i = at[i]
        return i

    for a, b in links:
        x, y = root(a), root(b)
        at[max(x, y)] = min(x, y)
    return [root(i) for i in range(n)]


def test_tables_between_steps_have_no_checksum_files(spark):
    """Each would start one more process with the executor's memory."""
    table = common.checkpointed(spark.range(0, 1000, 1, 3))
    files = [name for path in table.inputFiles() for name in os.listdir(os.path.dirname(path.removeprefix("file:")))]
    assert table.count() == 1000 and any(x.endswith(".parquet") for x in files) and not [x for x in files if x.startswith(".part")]


def test_tables_and_shuffles_between_steps_go(spark):
    """What no later step reads does not stay on disk."""
    held = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager()
    before = held.getAllFiles().size()
    spark_conf = spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", None)
    some = common.checkpointed(spark.range(5000).repartition(7, "id").groupBy((F.col("id") % 100).alias("k")).count())
    until = time.time() + 20  # freed in the background
    while held.getAllFiles().size() > before and time.time() < until:
        time.sleep(0.1)
    assert held.getAllFiles().size() <= before and some.count() == 100
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", None) == spark_conf
    folder = os.path.dirname(some._path.removeprefix("file:"))
    tables = set(os.listdir(folder))
    with common.scratch() as keep:
        kept = keep(graph.components(common.checkpointed(spark.createDataFrame([(1, 2), (2, 3)], "u long, v long"))))
    assert set(os.listdir(folder)) - tables == {os.path.basename(kept._path)} and kept.count() == 3 and not common._scratch
    # Of all tables of the line stage the result reads one.
    out = line_dedup.dedup_lines(docs(spark, ["a b c\nmore of it", "a b c", None]))
    assert len(set(os.listdir(folder)) - tables) == 2 and {r.doc_id: r.text for r in out.collect()} == {0: "a b c\nmore of it", 1: "", 2: None}


def test_components(spark):
    rng = np.random.default_rng(0)
    e = [(int(a), int(b)) for a, b in rng.integers(0, 300, (200, 2))] + [(i, i + 1) for i in range(400, 450)] + [(500, i) for i in range(501, 560)]
    got = {r.node: r.root for r in graph.components(spark.createDataFrame(e, "u long, v long")).collect()}
    want = classes(600, e)
    by = collections.defaultdict(set)
    for n, r in got.items():
        by[want[n]].add(r)
    assert all(len(s) == 1 for s in by.values()) and len({next(iter(s)) for s in by.values()}) == len(by)
    assert graph.components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_no_link_of_a_bucket_is_lost(spark, monkeypatch):
    """Pairs and a chain in one bucket, nearly all unlike any leader; the pairs are dealt out as a grid of several parts."""
    monkeypatch.setattr(graph, "WORK", 5_000)
    n = 300
    links = [(i, i + 1) for i in range(0, n, 2)] + [(i, i + 1) for i in range(200, 230)]
    near = {(a, b) for a, b in links}
    value = [0.0]
    for i in range(1, n):
        value.append(value[-1] + (1.0 if (i - 1, i) in near else 5.0))
    features = spark.createDataFrame([(i, (v,), (v,)) for i, v in enumerate(value)], "node long, f struct<v:double>, g struct<v:double>")
    inside = spark.createDataFrame([(k, i) for i in range(n) for k in (1, 2 + i // 100)], "key long, node long")
    got = graph.groups_in_buckets(inside, features, lambda f, g: F.expr(f"abs({f}.v - {g}.v) <= 3"), lambda f, g: F.expr(f"abs({f}.v - {g}.v) <= 1"))
    root = {r.node: r.root for r in got.collect()}
    want = classes(n, links)
    assert len({(want[i], root.get(i, i)) for i in range(n)}) == len(set(want)) == len({root.get(i, i) for i in range(n)})


def fingerprint(text):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(spark):
    rng = np.random.default_rng(1)
    texts = [prose(rng, 60) for _ in range(30)] + [None, "", "one", "two  words", "\tone\n"]
    texts += [texts[3] + " extra", texts[4].replace("w1", "W1"), texts[5]]
    got = {r.id: (r.fp & (1 << 64) - 1, r.component) for r in simhash_neardup.near_duplicates(docs(spark, texts)).collect()}
    fp = [fingerprint(t) for t in texts]
    assert [got[i][0] for i in range(len(texts))] == fp
    want = classes(len(fp), [(a, b) for a in range(len(fp)) for b in range(a) if (fp[a] ^ fp[b]).bit_count() <= 2])
    assert [got[i][1] for i in range(len(texts))] == want
    kept = simhash_neardup.keep_one(docs(spark, texts))
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(want)) and kept.columns == ["doc_id", "text", "lang", "source"]


def test_near_copies_by_shingles(spark):
    import corpus_pipeline

    rng = np.random.default_rng(11)
    texts = [prose(rng, n, 5000) for n in (200, 200, 200, 400, 400, 1000, 30)]
    for i, changed in ((0, 1), (0, 1), (1, 4), (2, 12), (3, 8), (4, 30), (5, 8), (6, 1)):
        w = texts[i].split(" ")
        for k in rng.choice(len(w), changed, False):
            w[k] = f"new{k}"
        texts.append(" ".join(w))
    texts += [texts[0].upper().replace(" ", "  "), texts[1], None, "", "one", "one two"]

    def shingles(text):
        w = WORD.findall((text or "").lower())
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    s = [shingles(t) for t in texts]
    links = [(a, b) for a in range(len(s)) for b in range(a) if len(s[a] & s[b]) >= 0.8 * len(s[a] | s[b])]
    want = sorted(set(classes(len(s), links)))
    got = corpus_pipeline.drop_near_copies(spark, docs(spark, texts), "")
    assert sorted(r.doc_id for r in got.collect()) == want and 0 < len(want) < len(texts) - 6
    assert corpus_pipeline.drop_near_copies(spark, docs(spark, texts).limit(0), "").count() == 0


def test_near_copies_that_all_share_a_band(spark, monkeypatch):
    rng = np.random.default_rng(13)
    texts = [prose(rng, 100, 5000) for _ in range(60)]
    for i in range(60):
        w = texts[i].split(" ")
        w[50] = "new"
        texts.append(" ".join(w))
    bands = simhash_neardup._bands

    def one_band(h, begin):
        whole, band = bands(h, begin)
        return whole, band * np.uint64(0)

    monkeypatch.setattr(simhash_neardup, "_bands", one_band)
    got = simhash_neardup.keep_one_similar(docs(spark, texts))
    assert sorted(r.doc_id for r in got.collect()) == list(range(60))


def test_large_sets_move_only_where_pairs_may_be_similar(spark, monkeypatch):
    """Documents of thousands of shingles that share a passage: their few parities say nothing, so more are compared before the sets move."""
    rng = np.random.default_rng(33)
    passage = prose(rng, 60, 10**6)
    texts = [f"{passage} {prose(rng, 2500, 10**6)}" for _ in range(6)]
    texts += [" ".join([*texts[0].split()[:2400], *prose(rng, 100, 10**6).split()])]
    moved, maybe_in = [], graph.maybe_in

    def watched(values, name):
        mark = maybe_in(values, name)

        def marked(df, column):
            out = mark(df, column)
            if "g" in df.columns:
                moved.append(out.where("_maybe").count())
            return out

        return marked

    monkeypatch.setattr(graph, "maybe_in", watched)
    assert sorted(r.doc_id for r in simhash_neardup.keep_one_similar(docs(spark, texts)).collect()) == [0, 1, 2, 3, 4, 5]
    assert moved and max(moved) <= 2


@pytest.mark.parametrize("common", [200, 4, 0])
def test_near_copies_that_share_no_band(spark, monkeypatch, common):
    """All pairs by brute force, with no band to find them by; a passage that all of some texts have is common, and some texts are little else."""
    rng = np.random.default_rng(16)
    passage = prose(rng, 60, 5000)
    texts = []
    for i in range(30):
        w = prose(rng, int(rng.integers(1, 300)), 5000).split(" ")
        w += passage.split(" ") if i % 2 else []
        texts.append(" ".join(w))
        for _ in range(3):  # some below the threshold, some above
            v = list(w)
            for k in rng.choice(len(v), max(1, int(len(v) * rng.uniform(0, 0.04))), False):
                v[k] = f"new{rng.integers(10**6)}"
            texts.append(" ".join(v))
    texts += [None, "", texts[1], "one two", " ".join(passage.split(" ")[:40])]

    def shingles(text):
        w = WORD.findall((text or "").lower())
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    bands = simhash_neardup._bands
    monkeypatch.setattr(simhash_neardup, "COMMON", common)
    monkeypatch.setattr(simhash_neardup, "_bands", lambda h, begin: (bands(h, begin)[0], np.random.default_rng(h[:1]).integers(0, 1 << 63, (len(begin) - 1, simhash_neardup.BANDS), np.uint64)))
    s = [shingles(t) for t in texts]
    links = [(a, b) for a in range(len(s)) for b in range(a) if len(s[a] & s[b]) >= 0.8 * len(s[a] | s[b])]
    want = sorted(set(classes(len(s), links)))
    got = simhash_neardup.keep_one_similar(docs(spark, texts))
    assert sorted(r.doc_id for r in got.collect()) == want and 40 < len(want) < len(texts) - 40


def test_sets_in_all_their_buckets_are_not_looked_for_again(spark, monkeypatch):
    """Of the sets that have a shingle among their least hashes, those in all their buckets are left out before any row of theirs is made."""
    seen = []

    def watched(values, name):
        mark = common.maybe_in(values, name)
        return lambda df, column: (seen.append({r.whole for r in df.select("whole").collect()}), mark(df, column))[1]

    monkeypatch.setattr(simhash_neardup, "maybe_in", watched)
    monkeypatch.setattr(simhash_neardup, "COMMON", 3)
    marks = common.checkpointed(spark.createDataFrame([(i, [1, 2, 100 + i], 0) for i in range(8)] + [(20, [7, 101], 1), (21, [7], 1)], "whole long, least array<long>, spare long"))
    got = simhash_neardup._by_shingles(marks, lambda wholes: wholes.select("whole", F.explode(F.array(F.lit(1).cast("long"), F.lit(2).cast("long"), F.col("whole") + 100)).alias("key")))
    buckets = collections.defaultdict(set)
    for r in got.collect():
        buckets[r.key].add(r.node)
    assert seen[-1] == {20, 21}
    assert sorted(map(sorted, buckets.values())) == [[0, 1, 2, 3, 4, 5, 6, 7], [0, 1, 2, 3, 4, 5, 6, 7], [1, 20], [20, 21]]


def test_line_parities_turn_down_no_similar_pair(spark):
    """Of lines of many lengths, one a few edits from the other: what is near also may be, and lines that differ in length need fewer parities in common."""
    rng = np.random.default_rng(17)
    lines = edited_lines(rng, 60) + [x[: max(1, int(len(x) * 0.85))] for x in edited_lines(rng, 20)] + ["a b c", "a b c d", "ab", "abcdefgh", "abcdefghi"]
    both = line_dedup.traits(docs(spark, lines).select(F.col("doc_id").alias("h1"), F.col("text").alias("norm")), 0.8)
    pairs = both.select(F.col("f").alias("fa"), F.col("g").alias("ga")).crossJoin(both.select(F.col("f").alias("fb"), F.col("g").alias("gb")))
    pairs = pairs.select(line_dedup.could_be("fa", "fb").alias("may"), line_dedup.near("ga", "gb").alias("near"))
    assert pairs.where("near and not may").count() == 0 and pairs.where("near").count() > len(lines) + 60
    # Ten words of a hundred left out, and fourteen others replaced: 24 edits, too many, which 38 parities alone don't tell.
    w = [f"w{i}" for i in range(100)]
    long = line_dedup.traits(docs(spark, [" ".join(w), " ".join([f"v{i}" for i in range(14)] + w[14:90])]).select(F.col("doc_id").alias("h1"), F.col("text").alias("norm")), 0.8)
    a, b = long.where("node = 0").selectExpr("f as fa"), long.where("node = 1").selectExpr("f as fb")
    assert not a.crossJoin(b).select(line_dedup.could_be("fa", "fb").alias("may")).first().may


def test_bit_sliced_distances():
    rng = np.random.default_rng(2)
    centre = rng.integers(0, 1 << 63, dtype=np.uint64)
    f = np.array([centre ^ np.uint64(sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 5), False))) for _ in range(300)], np.uint64)
    f = np.unique(f)
    u, v = simhash_neardup.bucket_links([(f, f)])
    at = {int(x): i for i, x in enumerate(f.view(np.int64))}
    got = classes(len(f), [(at[int(a)], at[int(b)]) for a, b in zip(u, v, strict=True)])
    want = classes(len(f), [(a, b) for a in range(len(f)) for b in range(a) if (int(f[a]) ^ int(f[b])).bit_count() <= 2])
    assert got == want


def test_embeddings(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 16))
    x[50:80] = x[0] + 0.03 * rng.normal(size=(30, 16))
    x[90] = x[10]
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + [(300, None, 0), (301, [0.0] * 16, 0), (302, [float("nan")] + [1.0] * 15, 0), (303, [], 1), (304, [1.0, 2.0], 1)]
    got = {r.id: r for r in embedding_neardup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    want = classes(300, list(zip(*np.nonzero(near), strict=True)))
    assert [got[i].n_links for i in range(300)] == (near.sum(1) - 1).tolist()
    assert [got[i].component for i in range(300)] == want
    assert all(got[i].n_links == 0 and got[i].component == i and got[i].kept for i in range(300, 305))


def test_small_tiles_give_the_same(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(200, 8))
    x[100:] = x[:100] + 0.05 * rng.normal(size=(100, 8))
    df = spark.createDataFrame([(i, 1, v.tolist()) for i, v in enumerate(x)], "key long, weight long, vec array<double>")
    got = collections.Counter()
    for r in embedding_neardup.links(df, 0.95, tile=16).collect():
        got[r.key] += r.links
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    n = (u @ u.T >= 0.95).sum(1) - 1
    assert all(got[i] == n[i] for i in range(200))


def test_embedding_blocks_are_stored_once(spark, tmp_path, monkeypatch):
    """More cells and more neighbours of a cell do not multiply what is written; results stay those of all pairs."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(1500, 16)).astype(np.float32)
    x[750:] = x[:750] + 0.08 * rng.normal(size=(750, 16)).astype(np.float32)
    x[1400:] = x[0]
    df = spark.createDataFrame([(int(i), 1, v.tolist()) for i, v in enumerate(x)], "key long, weight long, vec array<float>")
    df = df.withColumn("key", F.xxhash64("vec"))
    written = []

    def kept(table):
        path = str(tmp_path / f"t{len(written)}")
        table.write.parquet(path)
        written.append(spark.read.schema(table.schema).parquet(path))
        return written[-1]

    monkeypatch.setattr(embedding_neardup, "checkpointed", kept)
    got = collections.Counter()
    for r in embedding_neardup.links(df, 0.95, tile=16, chunk=1 << 14).collect():
        got[r.key] += r.links
    keys = [r.key for r in df.select("key").collect()]
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    same = (x[:, None, :4] == x[None, :, :4]).all(2)
    assert [got[k] for k in keys] == (near & ~same).sum(1).tolist()
    blocks = written[0].select(F.explode("keys").alias("key"), F.length("vecs").alias("n"))
    assert blocks.count() == len(set(keys)) and len(written) > 3
    assert written[0].agg(F.sum(F.length("vecs"))).first()[0] == 64 * len(set(keys))


def passages(text):
    return re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


@pytest.mark.parametrize("shard", [1_500_000, 200])
def test_decontamination(spark, shard):
    rng = np.random.default_rng(5)
    items = [prose(rng, 25, 15) for _ in range(8)] + ["short Item", "", None, "w1 w1"]
    texts = [prose(rng, 50, 15) for _ in range(30)] + [f"{prose(rng, 9)}, {items[2]}! {prose(rng, 4)}", "a SHORT,item b", None, "", items[0]]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    got = {r.id: r for r in decontaminate.report(docs(spark, texts), bench, shard_chars=shard).collect()}
    windows = collections.defaultdict(set)
    for i, t in enumerate(items):
        w = passages(t)
        for k in range(max(0, len(w) - min(10, len(w)) + 1) if w else 0):
            windows[tuple(w[k : k + min(10, len(w))])].add(str(i))
    for i, t in enumerate(texts):
        w, hit, names = passages(t), set(), set()
        for n in {len(k) for k in windows}:
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in windows:
                    hit |= set(range(k, k + n))
                    names |= windows[tuple(w[k : k + n])]
        assert (got[i].n_words, got[i].n_hit, got[i].n_items) == (len(w), len(hit), len(names)), i
    kept = {r.doc_id: r.text for r in decontaminate.clean(docs(spark, texts), bench, shard_chars=shard, max_coverage=0.8).collect()}
    assert 34 not in kept and kept[33] == "" and kept[32] is None
    assert all(r.n_hit == 0 for r in decontaminate.report(spark.createDataFrame(list(kept.items()), "doc_id long, text string"), bench).collect())


def test_cleaning_does_not_depend_on_shards(spark):
    rng = np.random.default_rng(13)
    items = [" ".join(f"i{k}w{j}" for j in range(12)) for k in range(6)] + ["tiny item"]
    own = lambda n: " ".join(f"own{rng.integers(10**6)}" for _ in range(n))
    texts = [
        f"{items[0]} {own(10)} {items[1]} {own(10)}", f"{items[2]} {own(60)} {items[3]}",
        # What goes first brings another item together.
        f"{' '.join(items[4].split()[:6])} {items[5]} {' '.join(items[4].split()[6:])} {own(40)}", f"{own(20)} tiny item {own(3)}", own(30), None, "",
    ]
    df = docs(spark, [*texts, texts[1]])
    bench = spark.createDataFrame([*enumerate(items), (None, None), (0, items[0])], "item_id long, text string")
    results = [sorted(map(str, decontaminate.clean(df, bench, shard_chars=n).collect())) for n in (1_500_000, 150, 60)]
    assert results[0] == results[1] == results[2] and len(results[0]) == 7
    kept = {r.doc_id: r.text for r in decontaminate.clean(df, bench, shard_chars=60).collect()}
    assert 0 not in kept and "i4w" not in kept[2] and "i5w" not in kept[2] and "tiny" not in kept[3]
    assert kept[4] == texts[4] and kept[5] is None and kept[6] == "" and kept[1] == kept[7]
    assert decontaminate.clean(df, bench.limit(0)).count() == 8 and decontaminate.clean(df.limit(0), bench, shard_chars=60).count() == 0


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "a <|end|>\n b", 0), (1, 1, "user", None, 0), (1, 2, "assistant", "x\\<|+|> </s>", 0), (2, 0, "<|x|>", "", 0), (2, 0, "assistant", "[INST]", 0), (None, None, None, "n", 0)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, formatted int")
    out = chat_format.format_conversations(df).withColumn("back", chat_format.read_back(F.col("formatted")))
    got = {r.conv_id: r for r in out.collect()}
    assert [tuple(t) for t in got[1].back] == [("user", "a <|end|>\n b"), ("user", ""), ("assistant", "x\\<|+|> </s>")]
    assert [tuple(t) for t in got[2].back] == [("<|x|>", ""), ("assistant", "[INST]")]
    assert [tuple(t) for t in got[None].back] == [("", "n")]
    assert got[1].formatted.count("<|user|>") == 1 and "</s>" not in got[1].formatted
    s, n = got[1].loss[0]
    assert got[1].formatted[s : s + n] == "x\\\\<\\|+|\\> <\\/s>" or len(got[1].loss) == 1


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def edited_lines(rng, n):
    """Lines of 5 to 120 words, and for each one with a tenth of its words at most replaced, left out or put in."""
    out = []
    for _ in range(n):
        w = [f"{'bcdfglmnprstv'[rng.integers(13)]}{'aeiou'[rng.integers(5)]}{'lnrst'[rng.integers(5)]}{rng.integers(900)}{'aeinst'[rng.integers(6)]}" for _ in range(int(rng.integers(5, 120)))]
        v = list(w)
        for _ in range(max(1, int(len(w) * rng.uniform(0.02, 0.1)))):
            i = int(rng.integers(len(v)))
            kind = rng.integers(3)
            if kind == 0:
                v[i] = f"x{rng.integers(10**6)}"
            elif kind == 1 and len(v) > 5:
                del v[i]
            else:
                v.insert(i, f"y{rng.integers(10**6)}")
        out += [" ".join(w), " ".join(v)]
    return out


def similar_lines(lines):
    """Pairs by characters, whatever the operator takes as candidates."""
    return [(a, b) for a in range(len(lines)) for b in range(a) if abs(len(lines[a]) - len(lines[b])) <= 0.2 * max(len(lines[a]), len(lines[b])) and distance(lines[a], lines[b]) <= 0.2 * max(len(lines[a]), len(lines[b])) + 1e-9]


def test_line_dedup_recall(spark):
    """Recall against all pairs of lines, not against the operator's own candidates."""
    rng = np.random.default_rng(12)
    lines = edited_lines(rng, 60)
    rng.shuffle(lines)
    links = similar_lines(lines)
    root = classes(len(lines), links)
    want = {i for i in range(len(lines)) if root[i] != i}
    got = {r.id for r in line_dedup.dropped_lines(docs(spark, lines)).collect()}
    assert len(want) > 40 and len(got & want) >= 0.9 * len(want) and got <= want


def test_no_similar_line_is_left_out(spark, monkeypatch):
    """Against all pairs, by the operator's own measure: edits in every part of a line, in short lines, and between lines of few words and of more."""
    rng = np.random.default_rng(21)
    word = lambda: "".join(rng.choice(list("abcdeé"), rng.integers(1, 8)))
    lines = ["wordy", "wordz", "two words", "twa wurds", "one less", "onelesss"]
    for n in [*rng.integers(1, 15, 24), *rng.integers(11, 45, 16)]:
        words = [word() for _ in range(n)]
        few = list(words)
        for i in rng.choice(n, n // 5, replace=False):
            few[i] = word()
        letters = list(" ".join(words))
        for i in rng.choice(len(letters), len(letters) // 5, replace=False):
            letters[i] = str(rng.choice(list("abcde ")))
        lines += [" ".join(words), " ".join(few), " ".join("".join(letters[1:]).split()), " ".join(words[n // 10 + 1 :])]
    lines = sorted({x for x in lines if x})
    rng.shuffle(lines)

    def near(x, y):
        if min(len(x.split()), len(y.split())) > line_dedup.FEW_WORDS[1]:
            x, y = x.split(), y.split()
        most = int(max(len(x), len(y)) * 0.2 + 1e-9)
        return abs(len(x) - len(y)) <= most and distance(x, y) <= most

    links = [(a, b) for a in range(len(lines)) for b in range(a) if near(lines[a], lines[b])]
    root = classes(len(lines), links)
    want = {(i, 0) for i in range(len(lines)) if root[i] != i}
    few = lambda i: len(lines[i].split()) <= line_dedup.FEW_WORDS[1]
    assert len(want) > 50 and {few(a) + few(b) for a, b in links} == {0, 1, 2}
    assert {tuple(r) for r in line_dedup.dropped_lines(docs(spark, [str(x) for x in lines])).collect()} == want
    # The same with parts of all lengths anywhere, and with bit maps of some lengths at a time.
    monkeypatch.setattr(line_dedup, "FEW_CHARS", 30)
    monkeypatch.setattr(line_dedup, "FEW_PARTS", 2000)
    assert {tuple(r) for r in line_dedup.dropped_lines(docs(spark, [str(x) for x in lines])).collect()} == want


def test_few_word_lines_are_spread(spark):
    """Each makes thousands of rows, so one task must not have them all."""
    rng = np.random.default_rng(22)
    lines = line_dedup.few_words(docs(spark, [prose(rng, 8, 10**6) for _ in range(200)]), "doc_id", "text", 0.8)
    assert lines.count() == 200 and len(lines.inputFiles()) >= spark.sparkContext.defaultParallelism


def test_line_dedup(spark):
    rng = np.random.default_rng(6)
    base = [prose(rng, 28, 400) for _ in range(25)]
    near = [b + "." for b in base[:12]] + [b.replace(" ", "  ").upper() for b in base[12:18]]
    lines = base + near + ["a | b | c", "d | e | f", "x", "x", "", "  "]
    texts = ["\n".join(lines[i::5]) for i in range(5)] + [None, "", lines[0]]
    rows = [(i, k, " ".join(x.lower().split())) for i, t in enumerate(texts) if t is not None for k, x in enumerate(t.split("\n"))]
    rows = [r for r in rows if r[2]]
    root = classes(len(rows), similar_lines([r[2] for r in rows]))
    want = {rows[i][:2] for i in range(len(rows)) if root[i] != i}
    assert len(want) >= 18
    out = {r.doc_id: r.text for r in line_dedup.dedup_lines(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        assert out[i] == (None if t is None else "\n".join(x for k, x in enumerate(t.split("\n")) if (i, k) not in want))


def test_line_blocks_of_a_single_line_stay(spark, monkeypatch):
    """Of the blocks, only those that lines share go on, and all of them."""
    rng = np.random.default_rng(14)
    lines = [prose(rng, 40, 10**6) for _ in range(150)]
    lines += [f"{x} more" for x in lines[:5]] + lines[5:9] + ["a b c d", "a b c"]
    went = []
    maybe_in = common.maybe_in

    def watched(values, name):
        mark = maybe_in(values, name)

        def marked(df, column):
            out = mark(df, column)
            went.append((df.count(), out.where("_maybe").count()))
            return out

        return marked

    monkeypatch.setattr(line_dedup, "maybe_in", watched)
    seen = common.checkpointed(line_dedup.occurrences(docs(spark, lines)))
    got = {(r.key, r.h1) for r in line_dedup.members(seen).collect()}
    by = collections.defaultdict(set)
    for r in seen.collect():
        for k in r.blocks:
            by[k].add(r.h1)
    assert got == {(k, h) for k, v in by.items() if len(v) > 1 for h in v} and got
    assert len(went) == 1 and went[0][1] < went[0][0] / 4


def test_lines_are_hashed_and_not_sorted(spark, monkeypatch):
    """What is kept of every distinct line is a few numbers, which no aggregate has to sort; tables of hashes have no dictionary."""
    plans, checkpointed = {}, common.checkpointed

    def watched(df, **how):
        plans[tuple(df.columns)] = (df._jdf.queryExecution().executedPlan().toString(), how)
        return checkpointed(df, **how)

    monkeypatch.setattr(line_dedup, "checkpointed", watched)
    assert line_dedup.dropped_lines(docs(spark, ["one line\nmore", "one line", None])).collect() == [(1, 0)]
    (plan, how) = next(v for k, v in plans.items() if k[:3] == ("h1", "h2", "n"))
    assert "HashAggregate" in plan and "SortAggregate" not in plan and how == {"dictionary": False}
    assert plans["id", "no", "h1", "h2", "blocks"][1] == {"dictionary": False}


def test_line_pieces(spark):
    """The pieces of lines of all levels against a plain loop over words."""
    rng = np.random.default_rng(15)
    word = lambda: "".join(rng.choice(list("abcdeimnorstuzé\U0001F600\x01"), rng.integers(1, 7)))
    lines = [" ".join(word() for _ in range(n)) for n in (1, 2, 3, 4, 9, 10, 11, 30, 89, 90, 110, 111, 180, 221, 400, 900, 2000)]
    pieces, few = [], line_dedup.FEW_WORDS
    for i, line in enumerate(lines):
        words = line.split(" ")
        if few[0] <= len(words) <= few[1]:
            pieces += [(i, 0, w) for w in [words] + [words[:k] + words[k + 1 :] for k in range(len(words))]]
        for level in range(line_dedup.LEVELS):
            size = line_dedup.PIECE_WORDS << level
            least = few[1] if level == 0 else int(size * line_dedup.PIECES / 2 * 0.9)
            most = len(words) if level == line_dedup.LEVELS - 1 else int(size * line_dedup.PIECES * 1.1)
            at = 0
            while least <= len(words) <= most and at + size <= len(words):
                end = at + size - 1
                while end < min(at + size - 1 + 2 * line_dedup.PIECE_WORDS, len(words) - 1) and words[end][-1] not in line_dedup.LAST_LETTERS:
                    end += 1
                pieces.append((i, size, words[at : end + 1]))
                at = end + 1
    rows = spark.createDataFrame(pieces, "id long, size int, words array<string>")
    block = F.when(F.col("size") == 0, F.xxhash64("words")).otherwise(F.xxhash64("size", F.array_join("words", " ")))
    got = line_dedup.occurrences(docs(spark, lines)).select("id", F.explode("blocks").alias("block"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, rows.select("id", block).collect()))


def test_line_normalisation(spark):
    texts = ["A  b\tC\x0bd\fe\r f", "One two\nÄ \t Ö", " plain text ", "\r\n", "", None]
    got = [r.x for r in docs(spark, texts).orderBy("doc_id").select(line_dedup.normalised(F.col("text")).alias("x")).collect()]
    assert got == [t and re.sub("[ \t\x0b\f\r]+", " ", t.lower()) for t in texts]


def test_line_dedup_odd_tables(spark):
    line = "the same line of words in every document here"
    rows = [(None, f"{line}\nown one", "a", 1), (None, line, "b", 2), (3, line, "c", 3), (3, line, "d", 4), (7, None, "e", 5), (8, "", "f", 6), (9, "word " * 30_000, "g", 7)]
    df = spark.createDataFrame(rows, "doc_id long, text string, gone string, _maybe int")
    out = line_dedup.dedup_lines(df)
    got = sorted(map(str, out.collect()))
    # The first occurrence is document 3, whose two rows are one document; rows without an id come after.
    want = [(None, "own one", "a", 1), (None, "", "b", 2), (3, line, "c", 3), (3, line, "d", 4), *rows[4:]]
    assert got == sorted(map(str, spark.createDataFrame(want, df.schema).collect()))
    assert out.columns == df.columns and line_dedup.dedup_lines(df.limit(0)).count() == 0


def test_words_are_counted_without_arrays(spark):
    """As the pattern counts them, and no row makes an array or strings of all its words, which had doubled an executor's heap."""
    rng = np.random.default_rng(24)
    texts = [None, "", " ", "\n\n", "one", " one\ttwo\r\nthree ", "a\x0bb\x0cc", "a\x1fb c\x00d", "é\u00a0ü\u3000x y", "\x1c a", "a  b   c"]
    texts += ["".join(rng.choice(list("ab é \n\t\r\x0b\x0c\u2028\x85"), 30)) for _ in range(200)]
    df = docs(spark, [None if t is None else str(t) for t in texts]).select("doc_id", mixing.token_count(F.col("text")).alias("n"))
    assert {r.doc_id: r.n for r in df.collect()} == {i: len(WORD.findall(t or "")) for i, t in enumerate(texts)}
    assert "split(" not in df._jdf.queryExecution().executedPlan().toString()


def test_mixing(spark):
    rng = np.random.default_rng(7)
    rows = [(i, prose(rng, int(rng.integers(1, 30))), ["en", "de", None][i % 3], f"src{i % 7}", "x") for i in range(200)] + [(200, None, "en", "src1", "x"), (None, "a b", "en", "src1", "x")]
    df = spark.createDataFrame(rows, SCHEMA + ", rest string")
    plan = mixing.MixPlan(domain_of={"src1": "web", "src2": "web"}, domain_weight={"web": 3}, language_weight={"en": 5}, max_epochs=2)
    got = mixing.mix(df, plan)
    assert got.columns == [*df.columns, "epoch", "mix_key"]
    total = sum(len((r[1] or "").split()) for r in rows)
    used = sum(len((r.text or "").split()) for r in got.collect())
    assert 0.8 * total <= used <= total
    import duckdb

    pdf = df.drop("rest").toArrow()
    sql = mixing.oracle_sql(plan, "pdf", "doc_id, lang, source")
    want = sorted(map(str, duckdb.sql(sql).fetchall()))
    assert sorted(str(tuple(r)) for r in got.select("doc_id", "lang", "source", "epoch", "mix_key").collect()) == want
    assert mixing.mix(df.limit(0), plan).count() == 0 and pdf.num_rows


def test_token_edits():
    count = token_counts.Counter(*token_counts.load_ranks())
    rng = np.random.default_rng(8)
    for _ in range(30):
        text = prose(rng, int(rng.integers(0, 600)), 500)
        tree = count.tree(text)
        assert tree.total == count(text)
        for _ in range(6):
            a = int(rng.integers(0, len(text) + 1))
            b = min(len(text), a + int(rng.integers(0, 40)))
            new = ["", " ", "x", "\n\n", prose(rng, 300)][int(rng.integers(5))]
            text = text[:a] + new + text[b:]
            tree.edit(a, b, new, count)
            assert tree.text == text and tree.total == count(text)


def ctw(train, depth):
    """P(bit) by the definition: recursion over dictionaries of counts."""
    counts = collections.defaultdict(lambda: [0, 0])
    kids = collections.defaultdict(set)
    for seq in train:
        s = [0] * depth + list(seq) + [0]
        for i in range(depth, len(s)):
            for k in range(8):
                bits, bit = (1 << k) | (s[i] >> (8 - k)), s[i] >> (7 - k) & 1
                for d in range(depth + 1):
                    c = tuple(s[i - d : i])
                    counts[bits, c][bit] += 1
                    if d:
                        kids[bits, c[1:]].add(c)

    def kt(a, b):
        return math.lgamma(a + 0.5) + math.lgamma(b + 0.5) - math.log(math.pi) - math.lgamma(a + b + 1)

    def weighted(bits, c):
        e = kt(*counts[bits, c])
        if len(c) == depth:
            return e
        return np.logaddexp(e, sum(weighted(bits, x) for x in kids[bits, c])) - math.log(2)

    def p(bits, past, d=0):
        c = tuple(past[len(past) - d :])
        if (bits, c) not in counts:
            return 0.5
        a, b = counts[bits, c]
        own = (b + 0.5) / (a + b + 1)
        if d == depth:
            return own
        w = math.exp(kt(a, b) - math.log(2) - weighted(bits, c))
        return w * own + (1 - w) * p(bits, past, d + 1)

    def score(seq):
        s, out = [0] * depth + list(seq) + [0], 0.0
        for i in range(depth, len(s)):
            for k in range(8):
                q = p((1 << k) | (s[i] >> (8 - k)), s[:i])
                out += math.log10(q if s[i] >> (7 - k) & 1 else 1 - q)
        return out

    return score


def test_context_tree(spark):
    train = ["abab abba", "The  CAT\nsat", "", "the mat"]
    test = ["abba the", "zebra", "", None, " the\tcat "]
    seqs = [" ".join(t.lower().split()).encode() for t in train]
    want = ctw(seqs, 2)
    got = context_tree.score(docs(spark, test), docs(spark, train), depth=2, least=1).orderBy("id").collect()
    for r, t in zip(got, test, strict=True):
        assert r.score == pytest.approx(want(" ".join((t or "").lower().split()).encode()), abs=1e-4)
    c = collections.Counter(w for t in train for w in [*t.lower().split(), None])
    n, v = sum(c.values()), len(c)
    for r, t in zip(got, test, strict=True):
        w = [*(t or "").lower().split(), None]
        assert r.base_score == pytest.approx(sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w))
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(w), sum(c[x] > 0 for x in w), n)
    assert context_tree.score(docs(spark, test), docs(spark, train).limit(0)).count() == 5


def test_context_tree_keeps_contexts_seen_once(spark):
    rng = np.random.default_rng(10)
    train = [prose(rng, 12, 200) for _ in range(6)] + ["once only"]
    test = [*train, "once only w1 w2", "only once", None]
    want = ctw([" ".join(t.split()).encode() for t in train], context_tree.DEPTH)
    for r in context_tree.score(docs(spark, test), docs(spark, train)).collect():
        assert r.score == pytest.approx(want((test[r.id] or "").encode()), abs=1e-3)


def test_classifiers(spark):
    rng = np.random.default_rng(9)
    texts, toxic, good = [], [], []
    for i in range(400):
        t = prose(rng, 60, 300).split(" ")
        if i % 4 == 0:
            for k in range(0, 60, 12):
                t[k] = ["nastyword", "vileness"][k % 2]
        bad = i % 5 == 1
        texts.append("\n".join(" | ".join(t[k : k + 8]) if bad else " ".join(t[k : k + 8]) + "." for k in range(0, 60, 8)))
        toxic.append(int(i % 4 == 0))
        good.append(int(not bad))
    df = docs(spark, [*texts, "", None])
    lab = spark.createDataFrame([(i, g, t) for i, (g, t) in enumerate(zip(good, toxic, strict=True))], "doc_id long, quality int, toxic int")
    rule = F.col("doc_id") % 2 == 0
    s = {r.doc_id: r.score for r in toxicity.score(df, toxicity.train(df, lab, rule)).collect()}
    assert toxicity.ranking(np.array(toxic)[1::2] if any(toxic[1::2]) else np.array(toxic), np.array([s[i] for i in (range(1, 400, 2) if any(toxic[1::2]) else range(400))])) > 0.9
    q = {r.doc_id: r.score for r in quality_crf.score(df, quality_crf.train(df, lab, rule)).collect()}
    assert toxicity.ranking(np.array(good)[1::2], np.array([q[i] for i in range(1, 400, 2)])) > 0.95
    assert all(0 <= x[i] <= 1 for x in (s, q) for i in (400, 401))
    none = lab.limit(0)
    assert {r.score for r in toxicity.score(df, toxicity.train(df, none)).collect()} == {0.0}


def test_quality_of_texts_without_words():
    x, size, first = quality_crf.line_features(*common.utf8_buffer(pa.array(["Good line here.\nAnother one.", "bad | bad\n|"] * 20, pa.string())))
    field = quality_crf.LineField(x, first, np.array([1, 0] * 20), size)
    for texts in (["", "", None], [" \n\n "], ["\n" * 200_000], [], ["", "word"]):
        s = field.scores(*common.utf8_buffer(pa.array(texts, pa.string())))
        assert len(s) == len(texts) and ((s >= 0) & (s <= 1)).all()
    one, alone = (field.scores(*common.utf8_buffer(pa.array(t, pa.string())))[0] for t in (["", "Good line here."], [None]))
    assert one == pytest.approx(alone)


def test_quality_marginals_by_enumeration():
    rng = np.random.default_rng(14)
    field = quality_crf.LineField.__new__(quality_crf.LineField)
    field.t = rng.normal(size=(2, 2))
    count = [1, 4, 6, 2]
    first = np.concatenate([[0], np.cumsum(count)])
    u = rng.normal(size=first[-1])
    p, _, _ = field._marginals(u, first)
    for k, n in enumerate(count):
        total, good = 0.0, np.zeros(n)
        for code in range(1 << n):
            y = [code >> i & 1 for i in range(n)]
            w = math.exp(sum(u[first[k] + i] * y[i] for i in range(n)) + sum(field.t[a, b] for a, b in zip(y, y[1:], strict=False)))
            total += w
            good += w * np.array(y)
        assert p[first[k] : first[k + 1]] == pytest.approx(good / total)


def test_classifier_columns_and_empty_tables(spark):
    df = spark.createDataFrame([(i, f"word{i} text | here" if i % 2 else f"Some nastyword {i}.", "kept") for i in range(40)] + [(None, None, "kept"), (1, "word1 text | here", "kept")], "doc_id long, text string, _score string")
    lab = spark.createDataFrame([(i, i % 2, 1 - i % 2) for i in range(40)], "doc_id long, quality int, toxic int")
    model = toxicity.train(df, lab)
    kept = toxicity.drop_scored(df, model, threshold=2.0)
    assert kept.columns == df.columns and kept.count() == 42 and {r[0] for r in kept.select("_score").collect()} == {"kept"}
    field = quality_crf.train(df, lab)
    for module, m in ((toxicity, model), (quality_crf, field)):
        got = module.score(df, m).select("doc_id", "score").collect()
        assert len(got) == 42 and len({r.score for r in got if r.doc_id == 1}) == 1
        assert module.score(df.limit(0), m).count() == 0


def test_classifiers_read_whole_labelled_texts(spark):
    from faintlabel.llm import labelled

    texts = ["plain words here. " * 2500 + "late nastyword", "short text", "é" * 30_000]
    lab = spark.createDataFrame([(0, 1), (1, 0), (2, 0)], "doc_id long, toxic int")
    got = labelled.sample(docs(spark, texts), lab, "toxic", F.lit(True), {1: 5, 0: 5})
    assert sorted(got) == sorted((t.encode(), y) for t, y in zip(texts, (1, 0, 0), strict=True))


def cut_passages(text, items):
    """A text without the item windows in it, again and again; None where over half of its words went."""
    windows = {tuple(w[k : k + 10]) for w in map(passages, items) for k in range(len(w) - 9)}
    total, gone = len(passages(text)), 0
    while True:
        spans = [m.span() for m in re.finditer("[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+", text)]
        w, hit = passages(text), set()
        for k in range(len(w) - 9):
            if tuple(w[k : k + 10]) in windows:
                hit |= set(range(k, k + 10))
        if not hit:
            return text
        gone += len(hit)
        if gone > 0.5 * total:
            return None
        out, end = [], 0
        for k in sorted(hit):
            if k - 1 not in hit:
                out.append(text[end : spans[k][0]])
            if k + 1 not in hit:
                end = spans[k][1]
        text = "".join([*out, text[end:]])


def test_pipeline_stages(spark, tmp_path):
    """The toxicity, decontamination and mixing stages on a planted corpus against plain Python; the line and near-copy stages have tests of their own."""
    import duckdb

    import corpus_pipeline

    rng = np.random.default_rng(15)
    word = lambda: "".join("bdfglmnprst"[rng.integers(11)] + "aeiou"[rng.integers(5)] for _ in range(rng.integers(1, 4)))
    line = lambda n: " ".join(word() for _ in range(n))
    items = [line(25) for _ in range(5)]
    texts = ["\n".join(line(24) for _ in range(rng.integers(3, 7))) for _ in range(120)]
    toxic = [i % 3 == 0 for i in range(120)]
    for i in range(120):
        if toxic[i]:
            w = texts[i].split(" ")
            for k in range(2, len(w) - 1, 9):
                w[k] = ["nastyword", "vileness"][k % 2]
            texts[i] = " ".join(w)
    common_line = line(20)
    for i in (1, 2, 4, 5):
        texts[i] += "\n" + (common_line if i != 4 else common_line.replace(" ", "  ").upper())
    texts += [f"{line(30)} {items[0]} {line(30)}", f"{line(4)} {items[1]} {line(3)}", texts[7] + " " + word(), texts[8], None, ""]
    rows = [(i, t, ["en", "de"][i % 2], f"src{i % 3}", len(t or ""), "x") for i, t in enumerate(texts)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, _score string"
    spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, int(toxic[i])) for i in range(120)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame(list(enumerate(items)), "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    sf, docs_ = str(tmp_path), spark.read.parquet(f"{tmp_path}/documents.parquet")
    stage = dict(corpus_pipeline.STAGES)

    def apply(name, df):
        out = common.checkpointed(stage[name](spark, df, sf))
        assert out.columns[: len(df.columns)] == df.columns
        return out, {r.doc_id: r.text for r in out.collect()}

    clean, kept = apply("toxicity", docs_)
    model = toxicity.train(docs_, spark.read.parquet(f"{sf}/labels.parquet"))
    score = model.scores([(t or "").encode() for t in texts])
    assert set(kept) == {i for i in range(len(texts)) if score[i] < toxicity.THRESHOLD}
    # Of the 40 toxic documents, of which half fit the dictionaries, 35 are caught here.
    assert len(set(kept) & {i for i in range(120) if toxic[i]}) <= 8 and len(set(kept) & {i for i in range(120) if not toxic[i]}) >= 78
    pure, rest = apply("decontamination", clean)
    cut = {i: t if t is None else cut_passages(t, items) for i, t in kept.items()}
    assert rest == {i: t for i, t in cut.items() if t is not None or kept[i] is None} and rest != kept
    mixed = stage["mixing"](spark, pure, sf)
    held = pure.toArrow()
    want = duckdb.sql(mixing.oracle_sql(mixing.PLAN, "held", "doc_id, text, _score")).fetchall()
    assert held.num_rows and sorted(map(str, want)) == sorted(str(tuple(r)) for r in mixed.select("doc_id", "text", "_score", "epoch", "mix_key").collect())


def test_training_gives_memory_of_the_driver_back(spark, monkeypatch):
    given = []
    monkeypatch.setattr(toxicity, "give_back", lambda: given.append(1))
    rng = np.random.default_rng(33)
    df = docs(spark, [prose(rng, 30, 300) + " vileness" * (i % 2) for i in range(40)])
    toxicity.train(df, spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, toxic int"))
    assert given


def test_toxicity_scores_a_batch_in_slices(spark, monkeypatch):
    """Only SLICE rows' texts are copied at a time; order and scores stay."""
    rng = np.random.default_rng(14)
    texts = [prose(rng, int(n)) for n in rng.integers(0, 60, 40)] + ["", "one"]
    model = toxicity.CompressionClassifier([b"w1 w2 bad"], [b"w3 w4 good"], 256, 4)
    model.calibrate([t.encode() for t in texts], [i % 2 for i in range(len(texts))])
    monkeypatch.setattr(toxicity, "SLICE", 7)
    got = {r.doc_id: r.score for r in toxicity.score(docs(spark, texts).coalesce(1), model).collect()}
    assert [got[i] for i in range(len(texts))] == model.scores([t.encode() for t in texts]).tolist()
    assert toxicity.score(docs(spark, texts).limit(0), model).count() == 0


def test_toxicity_returns_a_batch_in_slices(spark, monkeypatch):
    """What goes back to the JVM has SLICE rows at most, all rows in order and every column."""
    rng = np.random.default_rng(15)
    texts = [prose(rng, int(n)) for n in rng.integers(0, 60, 40)] + ["", None, "one"]
    model = toxicity.CompressionClassifier([b"w1 w2 bad"], [b"w3 w4 good"], 256, 4)
    model.calibrate([(t or "").encode() for t in texts], [i % 2 for i in range(len(texts))])
    df, taken = docs(spark, texts), []
    monkeypatch.setattr(toxicity, "SLICE", 7)
    monkeypatch.setattr(type(df), "mapInArrow", lambda self, scan, kind: taken.append(scan) or self)
    toxicity.score(df, model)
    batch = df.toArrow().combine_chunks().to_batches()[0]
    got = list(taken[0](iter([batch.slice(0, 20), batch.slice(0, 0), batch.slice(20)])))
    assert [b.num_rows for b in got] == [7, 7, 6, 7, 7, 7, 2]
    got = pa.Table.from_batches(got)
    assert got.drop_columns(["score"]).to_pylist() == batch.to_pylist()
    assert got["score"].to_pylist() == model.scores([(t or "").encode() for t in texts]).tolist()


@pytest.mark.parametrize("kind", ["long", "int", "string", "decimal(20,0)"])
def test_labelled_sample_starts_no_python_workers(spark, monkeypatch, kind):
    """The ids that are picked reach the executors without a Python RDD; the sample is that of the least hashes, of ids of any kind."""

    def refuse(*_, **__):
        raise AssertionError("a Python RDD")

    texts = [f"text {i}" for i in range(30)] + [None]
    df = docs(spark, texts).withColumn("doc_id", F.col("doc_id").cast(kind))
    labels = df.select("doc_id", (F.length("text") % 2).alias("toxic"))
    hashed = df.where("text is not null").select("text", (F.length("text") % 2).alias("y"), F.xxhash64("doc_id").alias("h")).collect()
    want = sorted(r.text for y in (0, 1) for r in sorted((r for r in hashed if r.y == y), key=lambda r: r.h)[:4])
    monkeypatch.setattr(type(spark.sparkContext), "parallelize", refuse)
    got = sample(df, labels, "toxic", F.lit(True), {0: 4, 1: 4})
    assert sorted(t.decode() for t, _ in got) == want and all(len(t) % 2 == y for t, y in got)
    assert sample(df, labels, "toxic", F.lit(False), {0: 4, 1: 4}) == []


def test_token_counts_in_spark(spark):
    """The Spark path against a fresh count of the whole text and of the whole edited text."""
    texts = ["two words", "", None, "x" * 20_000 + " end", "two words", prose(np.random.default_rng(16), 900, 500)]
    df = docs(spark, texts).withColumn("n_tokens", F.lit("kept out"))

    def edits(text):
        return [(0, min(3, len(text)), "new "), (len(text) // 2, len(text) // 2, "\n\nmore words")]

    def edited(text):
        for a, b, new in edits(text):
            text = text[:a] + new + text[b:]
        return text

    count = token_counts.Counter(*token_counts.load_ranks())
    got = sorted((r.id, r.n_tokens, r.edited_tokens, sum(r.leaf_tokens), sum(r.leaf_chars)) for r in token_counts.count_tokens(df, edits=edits).collect())
    assert got == [(i, count(t or ""), count(edited(t or "")), count(t or ""), len(t or "")) for i, t in enumerate(texts)]
    assert token_counts.count_tokens(df.limit(0)).count() == 0
    assert token_counts.count_tokens(spark.createDataFrame([(None, "a b"), (None, "a b")], "doc_id long, text string")).count() == 2


def test_embedding_and_simhash_odd_tables(spark):
    v = [1.0, 2.0, 3.0]
    df = spark.createDataFrame([(None, v, 1), (5, v, 1), (5, v, 1), (9, [2.0, 4.0, 6.0], 2), (7, [None, 1.0, 1.0], 3), (8, [float("inf"), 1.0, 1.0], 3)], "vec_id long, embedding array<double>, key int")
    got = sorted(str((r.id, r.n_links, r.component, r.kept)) for r in embedding_neardup.near_duplicates(df).collect())
    assert got == sorted(map(str, [(None, 3, 5, False), (5, 3, 5, True), (5, 3, 5, True), (9, 3, 5, False), (7, 0, 7, True), (8, 0, 8, True)]))
    assert embedding_neardup.near_duplicates(df.limit(0)).count() == 0
    t = "some words that are the same here"
    df = spark.createDataFrame([(None, t, 0), (4, t, 0), (4, t, 0), (6, None, 0)], "doc_id long, text string, fp int")
    got = sorted(str((r.id, r.component)) for r in simhash_neardup.near_duplicates(df).collect())
    assert got == sorted(map(str, [(None, 4), (4, 4), (4, 4), (6, 6)]))
    assert simhash_neardup.near_duplicates(df.limit(0)).count() == 0


def test_decontamination_report_names_items(spark):
    import hashlib

    item = " ".join(f"w{i}" for i in range(12))
    bench = spark.createDataFrame([(10, item), (9, item), (9, "tiny one"), (None, "w5 w6"), (3, None)], "item_id long, text string")
    df = docs(spark, [f"x {item} y", "a tiny one", "nothing", f"x {item} y"]).withColumn("n_words", F.lit(0))
    for shard in (1_500_000, 20):
        got = {r.id: r for r in decontaminate.report(df, bench, shard_chars=shard).collect()}
        sha = lambda *names: hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()
        assert (got[0].n_items, got[0].items_sha256, got[0].contaminated) == (3, sha("10", "9", ""), True)
        assert (got[1].n_items, got[1].items_sha256) == (1, sha("9")) and not got[2].contaminated and got[2].items_sha256 == sha()
        assert got[3].n_hit == got[0].n_hit == 12
    assert {r.n_hit for r in decontaminate.report(df, bench.limit(0)).collect()} == {0} and decontaminate.report(df.limit(0), bench).count() == 0


def test_mixing_odd_tables(spark):
    import duckdb

    rows = [(1, "a b", "", "", 1, "k"), (1, "a b", "", "", 1, "k"), (2, "w " * 40_000, "en", "", 1, "k"), (3, "", None, None, 1, "k"), (4, "tie", "en", "s", 1, "k"), (5, "tie", "en", "s", 1, "k")]
    df = spark.createDataFrame(rows, SCHEMA + ", weight int, leaf string")
    pdf = df.toArrow()
    want = sorted(map(str, duckdb.sql(mixing.oracle_sql(mixing.PLAN, "pdf", "doc_id, leaf")).fetchall()))
    got = mixing.mix(df, mixing.PLAN)
    assert pdf.num_rows and got.columns == [*df.columns, "epoch", "mix_key"]
    assert sorted(str(tuple(r)) for r in got.select("doc_id", "leaf", "epoch", "mix_key").collect()) == want


def test_chat_odd_tables(spark):
    schema = "conv_id long, turn long, role string, text string"
    df = spark.createDataFrame([(1, 0, "user", "same"), (1, 0, "user", "same"), (1, 1, "assistant", "z" * 100_000)], schema)
    out = chat_format.format_conversations(df).withColumn("back", chat_format.read_back(F.col("formatted"))).collect()
    assert len(out) == 1 and [t.text for t in out[0].back][-1] == "z" * 100_000
    assert "".join(t.text for t in out[0].back if t.role == "user").count("same") == 2
    assert chat_format.format_conversations(df.limit(0)).count() == 0


def test_context_tree_odd_rows(spark):
    df = spark.createDataFrame([(None, "a b"), (None, "a b"), (1, "long " * 20_000), (2, None)], "doc_id long, text string")
    got = context_tree.score(df, df).collect()
    assert len(got) == 4 and len({r.score for r in got if r.id is None}) == 1
    for r in got:
        assert r.bits_per_byte == pytest.approx(-r.score * math.log2(10) / r.coded_bytes)
    assert {r.id: r.coded_bytes for r in got if r.id} == {1: 100_000, 2: 1}


def test_pipeline_on_the_small_tables(spark):
    import os

    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    if not os.path.isdir(sf):
        pytest.skip("no test tables")
    out = corpus_pipeline.run(spark, sf)
    cols = spark.read.parquet(f"{sf}/documents.parquet").columns
    assert out.columns == [*cols, "epoch", "mix_key"] and out.count() > 0

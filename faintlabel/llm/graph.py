"""Connected components of an edge list that is too large for one machine."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, dropped, maybe_in, scratch, shuffles_freed


def components(edges: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(node, root) for every node of the undirected edges (u, v); nodes of a component share one root.

    Contraction with DataFrame operators only: in each round every node joins
    the neighbour (or itself) of the least hash, the edges are rewritten to
    what their ends joined and repeated ones dropped. The order by hash is
    random, so chains shrink by a constant factor a round; it stays the same,
    so a star is done in two.
    Minima are combined before the shuffle, so hubs cost a row per task; each
    round is cut off by a checkpoint and can be rerun if an executor is lost.
    Null ends are ignored; no edges give no rows.
    """
    with scratch() as keep:
        e = edges.select(F.col(u).alias("a"), F.col(v).alias("b")).where("a is not null and b is not null and a <> b").distinct()
        e = checkpointed(e)
        steps = []
        while not e.isEmpty():
            both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
            least = both.groupBy("a").agg(F.min(F.struct(order("b").alias("h"), F.col("b").alias("n"))).alias("m"))
            own = F.struct(order("a").alias("h"), F.col("a").alias("n"))
            joined = checkpointed(least.select("a", F.least("m", own)["n"].alias("to")))
            steps.append(joined)
            left = e.join(joined, "a").select(F.col("to").alias("x"), "b")
            left = left.join(joined, left.b == joined.a).select(F.col("x").alias("a"), F.col("to").alias("b")).where("a <> b")
            old, e = e, checkpointed(left.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
            dropped(old)
        if not steps:
            return keep(checkpointed(e.select(F.col("a").alias("node"), F.col("b").alias("root"))))
        at = steps[0].select(F.col("a").alias("node"), F.col("to").alias("root"))
        for joined in steps[1:]:
            at = at.join(joined, at.root == joined.a, "left").select("node", F.coalesce("to", "root").alias("root"))
        return keep(checkpointed(at))


def order(node: str):
    return F.xxhash64(node)


#: Groups of a bucket, on average, whose member is compared with those of all others in each round after the first.
LEADERS = 4
#: Rounds by leaders after the first are made while the pairs left to look at are over so many a row, and a round adds more than one in REST of all links.
LEFT, REST = 1000, 100
#: Pairs of a bucket, about, that one task looks at.
WORK = 50_000


def groups_in_buckets(inside: DataFrame, features: DataFrame, maybe: Callable[[str, str], Column], linked: Callable[[str, str], Column], once: bool = True, unlike: Callable[[str, str], Column] | None = None) -> DataFrame:
    """(node, root) of the nodes that `linked` links, from rows (key, node) that say which buckets a node is in.

    First every node of a bucket is compared with one leader; what that links
    is one group. Where large buckets are still in many groups, one node of
    each, another one every time, is compared with those of a few others. So
    most nodes of a large bucket come together in proportion to its size. Then
    all pairs of a bucket that are not of one group yet are compared, so no
    link is lost. One side of such a pair is outside the bucket's largest
    group, so what is looked at is the nodes outside it times all.

    `features` is (node, f, g), a row a node; `maybe` is a condition on two of
    the small structs f that all linked pairs meet, `linked` one on two of the
    structs g that says whether they are. The join of all pairs applies `maybe`
    itself, and takes a pair of several buckets in one of them only; for nodes
    that are in hundreds of buckets, whose lists of buckets would be larger than
    all else, `once` false drops its repetitions afterwards. `unlike` is true of
    two structs h, another column of features, only where the pair is not
    linked; it spares moving large g. No rows give none.
    """
    if inside.isEmpty():
        return checkpointed(inside.select("node", F.col("node").alias("root")))
    with scratch() as keep:
        group, root, turn, links = inside.withColumn("root", F.col("node")), None, 0, 0
        while True:
            left = None
            if turn == 0:  # the leader is what `components` would have the others join
                leader = group.groupBy("key").agg(F.min(F.struct(order("node").alias("o"), "node", "root")).alias("m")).select("key", "m.node", "m.root")
                pairs = _with_leaders(group, leader)
            else:
                left = _left(group)
                with shuffles_freed(left.sparkSession):
                    rows, size = left.agg(F.sum(F.col("inner") * F.col("n")), F.sum("n")).first()
                if not rows:
                    return keep(root)
                if rows > LEFT * size and new * REST > links:
                    left = dropped(left)
                    other = F.xxhash64(F.lit(turn), "node")
                    sent = checkpointed(group.groupBy("key", "root").agg(F.min(F.struct(other.alias("o"), "node")).alias("m")).select("key", "root", "m.node"))
                    several = sent.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
                    sent = sent.join(several.hint("merge"), "key")
                    share = F.shiftrightunsigned(F.xxhash64(F.lit(-turn), "root", "key"), 40) * F.col("n") < F.lit(LEADERS << 24)
                    pairs = _with_leaders(sent, sent.where(share).select("key", "node", "root"))
                else:
                    with scratch() as keep_it:
                        pairs = keep_it(checkpointed(_across(group, left, features, maybe, once)))
                    dropped(group)
            with scratch() as keep_it:
                found = keep_it(checkpointed(_among(pairs, features, maybe if left is None else None, linked, unlike)))
            dropped(pairs)
            new = found.count()
            links += new
            joined = components(found, "root_a", "root_b")
            if root is None:
                root = joined
            elif new:  # groups that came together, and those that had been single until now
                to = joined.select(F.col("node").alias("_node"), F.col("root").alias("_root"))
                old = root.join(to.hint("merge"), root["root"] == to["_node"], "left").select("node", F.coalesce("_root", "root").alias("root"))
                # A root is a node of its own group, so what is not in `root` yet was single.
                root = checkpointed(old.unionByName(joined.join(root.select("node").hint("merge"), "node", "left_anti")))
            if left is not None:
                return keep(root)
            dropped(group)
            own = root.select(F.col("node").alias("_node"), F.col("root").alias("_root")).hint("merge")
            group = checkpointed(inside.join(own, inside.node == own["_node"], "left").select("key", "node", F.coalesce("_root", "node").alias("root")))
            turn += 1


def _with_leaders(sent: DataFrame, leader: DataFrame) -> DataFrame:
    """(a, b, root_a, root_b), each pair once."""
    leader = leader.select("key", F.col("node").alias("b"), F.col("root").alias("root_b"))
    pairs = sent.join(leader.hint("merge"), "key").where("node <> b and root <> root_b")
    x, y = F.struct("node", "root"), F.struct(F.col("b").alias("node"), F.col("root_b").alias("root"))
    pairs = pairs.select(F.least(x, y).alias("x"), F.greatest(x, y).alias("y")).distinct()
    return pairs.select(F.col("x.node").alias("a"), F.col("y.node").alias("b"), F.col("x.root").alias("root_a"), F.col("y.root").alias("root_b"))


def _among(pairs: DataFrame, features: DataFrame, maybe: Callable[[str, str], Column] | None, linked: Callable[[str, str], Column], unlike: Callable[[str, str], Column] | None = None) -> DataFrame:
    """(root_a, root_b) of the linked ones of pairs. Most are turned down by `maybe` (None: they have been) and `unlike` before any g moves, and only those of the others do."""

    def wanted(v: str) -> DataFrame:
        ends = pairs.select(F.explode(F.array("a", "b")).alias("node"))
        return maybe_in(ends, "node")(features.select("node", v), "node").where("_maybe").select("node", v)

    def both(v: str, what: DataFrame) -> DataFrame:
        out = pairs
        for end in "ab":
            out = out.join(what.select(F.col("node").alias(end), F.col(v).alias(f"{v}{end}")).hint("merge"), end)
        return out

    names = ["a", "b", "root_a", "root_b"]
    if maybe is not None:
        pairs = checkpointed(both("f", features).where(maybe("fa", "fb")).select(*names), dictionary=False)
    if unlike is not None:
        pairs = checkpointed(both("h", wanted("h")).where(~unlike("ha", "hb")).select(*names), dictionary=False)
    return both("g", wanted("g")).where(linked("ga", "gb")).select("root_a", "root_b")


def _left(group: DataFrame) -> DataFrame:
    """(key, n, most, inner) of the buckets of several groups: their nodes, their largest group, and the nodes outside it."""
    parts = group.groupBy("key", "root").agg(F.count("*").alias("m"))
    parts = parts.groupBy("key").agg(F.sum("m").alias("n"), F.max(F.struct("m", "root")).alias("most"))
    return checkpointed(parts.select("key", "n", F.col("most.root").alias("most"), (F.col("n") - F.col("most.m")).alias("inner")).where("inner > 0"))


def _across(group: DataFrame, left: DataFrame, features: DataFrame, maybe: Callable[[str, str], Column], once: bool = True) -> DataFrame:
    """(a, b, root_a, root_b): the pairs of a bucket that are of two groups and may be linked, each once. The pairs of a large bucket are dealt out as a grid."""
    first = rows = checkpointed(group.join(left.hint("merge"), "key"))
    keys = features.select("node", "f")
    if once:
        keys = rows.groupBy("node").agg(F.collect_list("key").alias("keys")).join(keys.hint("merge"), "node")
    else:
        keys = keys.withColumn("keys", F.lit(None).cast("array<bigint>"))
    rows = rows.join(keys.hint("merge"), "node")
    parts = F.ceil(F.sqrt(F.col("inner") * F.col("n") / WORK)).cast("int")
    rows = checkpointed(rows.select("key", "node", "root", "f", "keys", parts.alias("parts"), (F.col("root") == F.col("most")).alias("outer")))
    dropped(first)
    tile, each = F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    x = rows.where("not outer").select("key", tile.alias("i"), each.alias("j"), F.col("node").alias("a"), F.col("root").alias("root_a"), F.col("f").alias("fa"), F.col("keys").alias("keys_a"))
    y = rows.select("key", each.alias("i"), tile.alias("j"), F.col("node").alias("b"), F.col("root").alias("root_b"), F.col("f").alias("fb"), F.col("keys").alias("keys_b"), "outer")
    apart = (F.col("root_a") != F.col("root_b")) & (F.col("outer") | (F.col("a") < F.col("b")))
    here = F.col("key") == F.array_min(F.array_intersect("keys_a", "keys_b")) if once else F.lit(True)
    pairs = x.join(y.hint("merge"), ["key", "i", "j"]).where(apart & maybe("fa", "fb") & here).select("a", "b", "root_a", "root_b")
    return pairs if once else pairs.distinct()

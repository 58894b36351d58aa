"""Mixing sources to target weights in a domain - language - source tree.

The token budget flows down the tree. Among siblings it is split by weight;
what a subtree cannot use (its tokens times the epochs allowed) goes to its
siblings first, and leaves the parent only if all of them are full. That level
of water is found exactly, without iteration: children are sorted by capacity
over weight, and the first whose share fits what is left fixes the level. All
amounts are whole tokens.

Each leaf then repeats whole epochs and takes a prefix of one more, in an order
seeded by (seed, epoch, id). The prefix is found from sums over 4096 slices of
that order, so that no leaf, however hot, is sorted in one task.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpointed


@dataclass(frozen=True)
class MixPlan:
    """Whole-number weights of the tree. A source belongs to domain_of[source], others (and null) to `other`; what has no weight of its own gets 1."""

    domain_of: dict[str, str] = field(default_factory=dict)
    domain_weight: dict[str, int] = field(default_factory=dict)
    language_weight: dict[str, int] = field(default_factory=dict)
    source_weight: dict[str, int] = field(default_factory=dict)
    other: str = "other"
    max_epochs: int = 4
    seed: int = 17
    #: Tokens asked for, as a percentage of the tokens there are.
    percent: int = 100


def _lookup(c: Column, table: dict, default) -> Column:
    out = F.lit(default)
    for k, v in table.items():
        out = F.when(c == k, F.lit(v)).otherwise(out)
    return out


def token_count(text: Column) -> Column:
    """Words of [^\\x20\\x09-\\x0D]+; none in null."""
    # Counted by the single spaces between words, which makes no string or array of all words: a task's memory is that of a text or two.
    flat = F.replace(text, F.lit("\n"), F.lit(" "))
    other = F.contains(flat, F.lit("  "))
    for blank in "\t\x0b\f\r":
        other |= F.contains(flat, F.lit(blank))
    flat = F.trim(F.when(other, F.regexp_replace(flat, r"[ \t-\r]+", " ")).otherwise(flat))
    n = F.octet_length(flat) - F.octet_length(F.replace(flat, F.lit(" "), F.lit(""))) + 1
    return F.coalesce(F.when(F.octet_length(flat) > 0, n), F.lit(0)).cast("long")


def _share(df: DataFrame, parent: list[str], weight: str, capacity: str, budget: str, out: str) -> DataFrame:
    """Splits `budget` (equal within `parent`) among rows by weight without passing capacity; rest goes by order of (ratio, name)."""
    keys = [F.col(k) for k in parent]
    # capacity/weight ascending, compared without division
    order = Window.partitionBy(*keys).orderBy(F.col("_r"), F.col("_name"))
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    after = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    df = df.withColumn("_r", F.col(capacity).cast("double") / F.col(weight))
    df = df.withColumn("_full", F.coalesce(F.sum(capacity).over(before), F.lit(0)).cast("long")).withColumn("_open", F.sum(weight).over(after))
    df = df.withColumn("_left", F.greatest(F.col(budget) - F.col("_full"), F.lit(0).cast("long")))
    # This child fills up if its fair share of what is left reaches its capacity.
    df = df.withColumn("_fills", F.col("_left") * F.col(weight) >= F.col(capacity) * F.col("_open"))
    # The first that does not fill fixes the level for itself and all after it.
    stop = F.when(~F.col("_fills"), F.struct("_r", "_name", "_left", "_open"))
    df = df.withColumn("_stop", F.min(stop).over(Window.partitionBy(*keys)))
    is_after = F.col("_stop").isNotNull() & (F.struct("_r", "_name") >= F.struct(F.col("_stop._r"), F.col("_stop._name")))
    fair = F.expr(f"(_stop._left * {weight}) div _stop._open")
    df = df.withColumn(out, F.when(is_after, F.least(fair, F.col(capacity))).otherwise(F.col(capacity)))
    return df.drop("_r", "_full", "_open", "_left", "_fills", "_stop")


def plan_budgets(leaves: DataFrame, plan: MixPlan) -> DataFrame:
    """leaves (domain, lang, source, tokens) with budget, epochs (whole ones) and rest (tokens of one more)."""
    w = lambda name, table: _lookup(F.col(name), table, 1).cast("long")
    leaves = leaves.withColumn("cap", F.col("tokens") * F.lit(plan.max_epochs))
    langs = leaves.groupBy("domain", "lang").agg(F.sum("cap").alias("cap_l"))
    domains = langs.groupBy("domain").agg(F.sum("cap_l").alias("cap_d"))
    total = leaves.agg(F.expr(f"coalesce(sum(tokens), 0) * {plan.percent} div 100").alias("total"))
    d = domains.crossJoin(F.broadcast(total))  # one row
    d = _share(d.withColumn("w", w("domain", plan.domain_weight)).withColumn("_name", F.col("domain")).withColumn("_all", F.lit(1)), ["_all"], "w", "cap_d", "total", "budget_d").select("domain", "budget_d")
    ll = langs.join(d, "domain").withColumn("w", w("lang", plan.language_weight)).withColumn("_name", F.col("lang"))
    ll = _share(ll, ["domain"], "w", "cap_l", "budget_d", "budget_l").select("domain", "lang", "budget_l")
    s = leaves.join(ll, ["domain", "lang"]).withColumn("w", w("source", plan.source_weight)).withColumn("_name", F.col("source"))
    s = _share(s, ["domain", "lang"], "w", "cap", "budget_l", "budget")
    return s.select("domain", "lang", "source", "tokens", "budget", F.expr("case when tokens > 0 then budget div tokens else 0 end").alias("epochs"), F.expr("case when tokens > 0 then budget % tokens else 0 end").alias("rest"))


def mix(docs: DataFrame, plan: MixPlan, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """docs' rows as often as the mixture takes them, with columns epoch (from 1) and mix_key (the order within the epoch).

    Null lang or source is the empty name; null text has no tokens. Rows of
    the same id share a key and are taken together or not at all. A leaf
    without tokens has no budget and gives no rows; an empty table gives none.
    The columns epoch and mix_key replace any of the same name.
    """
    cols = [c for c in docs.columns if c not in ("epoch", "mix_key")]
    lang, source = (F.coalesce(F.col(c).cast("string"), F.lit("")) for c in (lang_col, source_col))
    leaf = [F.struct(_lookup(source, plan.domain_of, plan.other).alias("domain"), lang.alias("lang"), source.alias("source")).alias("_leaf")]
    ident = F.coalesce(F.col(id_col).cast("string"), F.lit(""))
    key = lambda epoch: F.md5(F.concat_ws("|", F.lit(str(plan.seed)), epoch.cast("string"), F.col("_id")))
    slim = checkpointed(docs.select(*leaf, ident.alias("_id"), token_count(F.col(text_col)).alias("_n")))
    docs = docs.select(F.struct(*cols).alias("_row"), *leaf, ident.alias("_id"))
    leaves = slim.groupBy("_leaf").agg(F.sum("_n").alias("tokens")).select("_leaf.*", "tokens")
    budgets = checkpointed(plan_budgets(leaves, plan).select(F.struct("domain", "lang", "source").alias("_leaf"), "epochs", "rest"))
    part = slim.join(budgets.where("rest > 0"), "_leaf").withColumn("_key", key(F.col("epochs") + 1)).withColumn("_slice", F.substring("_key", 1, 3))
    sums = part.groupBy("_leaf", "rest", "_slice").agg(F.sum("_n").alias("n"))
    upto = sums.withColumn("upto", F.sum("n").over(Window.partitionBy("_leaf").orderBy("_slice")))
    # The slice in which the prefix ends, and the tokens that are left for it.
    edge = upto.where("upto > rest").groupBy("_leaf").agg(F.min(F.struct("_slice", (F.col("rest") - F.col("upto") + F.col("n")).alias("room"))).alias("e"))
    edge = checkpointed(budgets.join(edge.select("_leaf", F.col("e._slice").alias("_edge"), F.col("e.room").alias("_room")), "_leaf", "left"))
    at_edge = part.join(edge.where("_edge is not null").select("_leaf", "_edge", "_room"), "_leaf").where("_slice = _edge")
    run = Window.partitionBy("_leaf").orderBy("_key").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    taken = at_edge.withColumn("_run", F.sum("_n").over(run)).where("_run <= _room").select("_leaf", "_id").distinct().withColumn("_in", F.lit(1))
    all_rows = docs.join(edge, "_leaf")
    all_rows = all_rows.withColumn("_slice", F.substring(key(F.col("epochs") + 1), 1, 3))
    inside = (F.col("rest") > 0) & (F.col("_edge").isNull() | (F.col("_slice") < F.col("_edge")))
    on_edge = F.coalesce(F.col("_slice") == F.col("_edge"), F.lit(False))
    clear = all_rows.where(~on_edge).withColumn("_k", F.col("epochs") + inside.cast("long"))
    close = all_rows.where(on_edge).join(taken, ["_leaf", "_id"], "left").withColumn("_k", F.col("epochs") + F.coalesce("_in", F.lit(0)))
    out = clear.select("_row", "_id", "_k").unionByName(close.select("_row", "_id", "_k")).where("_k > 0")
    out = out.withColumn("epoch", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_k"))))
    return out.withColumn("mix_key", key(F.col("epoch"))).select("_row.*", "epoch", "mix_key")


#: The mixture of the registered query and of the pipeline.
PLAN = MixPlan(
    domain_of={f"src{i}": "web" if i < 8 else "reference" if i < 14 else "forum" for i in range(20)},
    domain_weight={"web": 5, "reference": 3, "forum": 2},
    language_weight={"en": 6, "de": 2, "fr": 1, "es": 1},
    source_weight={"src0": 2},
)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return mix(table(spark, sf_dir, "documents"), PLAN).select("doc_id", "lang", "source", "epoch", "mix_key")


def _case(c: str, table: dict, default) -> str:
    lit = lambda v: f"'{v}'" if isinstance(v, str) else str(v)
    return "CASE " + " ".join(f"WHEN {c} = '{k}' THEN {lit(v)}" for k, v in table.items()) + f" ELSE {lit(default)} END" if table else lit(default)


def _sql_share(src: str, parent: str, cap: str, budget: str, name: str, out: str) -> str:
    p = f"PARTITION BY {parent}" if parent else ""
    return f"""(SELECT * EXCLUDE (r, filled, opened, lft, stop), CASE WHEN stop IS NOT NULL AND (r, {name}) >= (stop.r, stop.nm) THEN least((stop.lft * w) // stop.opened, {cap}) ELSE {cap} END AS {out} FROM (
  SELECT *, min(CASE WHEN lft * w < {cap} * opened THEN {{'r': r, 'nm': {name}, 'lft': lft, 'opened': opened}} END) OVER ({p}) AS stop FROM (
    SELECT *, greatest({budget} - filled, 0) AS lft FROM (
      SELECT *, {cap}::DOUBLE / w AS r, coalesce(sum({cap}) OVER ({p} ORDER BY {cap}::DOUBLE / w, {name} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS filled, sum(w) OVER ({p} ORDER BY {cap}::DOUBLE / w, {name} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS opened FROM {src}))))"""


def oracle_sql(plan: MixPlan = PLAN, docs: str = "documents", columns: str = "doc_id, lang, source") -> str:
    sub = (
        "t AS (SELECT *, coalesce(lang, '') AS lg, coalesce(source, '') AS sc, " + _case("source", plan.domain_of, plan.other) + r" AS dm, length(regexp_extract_all(coalesce(text, ''), '[^ \t\n\x0b\f\r]+')) AS n FROM " + docs + ")",
        f"leaf AS (SELECT dm, lg, sc, sum(n)::HUGEINT AS tokens, sum(n)::HUGEINT * {plan.max_epochs} AS cap, ({_case('sc', plan.source_weight, 1)})::HUGEINT AS w FROM t GROUP BY dm, lg, sc)",
        f"lng AS (SELECT dm, lg, sum(cap)::HUGEINT AS cap_l, ({_case('lg', plan.language_weight, 1)})::HUGEINT AS w FROM leaf GROUP BY dm, lg)",
        f"dom AS (SELECT dm, sum(cap_l)::HUGEINT AS cap_d, ({_case('dm', plan.domain_weight, 1)})::HUGEINT AS w, (SELECT sum(tokens)::HUGEINT * {plan.percent} // 100 FROM leaf) AS total FROM lng GROUP BY dm)",
        "bd AS (SELECT * FROM " + _sql_share("dom", "", "cap_d", "total", "dm", "budget_d") + ")",
        "bl AS (SELECT * FROM " + _sql_share("(SELECT lng.*, budget_d FROM lng JOIN bd USING (dm))", "dm", "cap_l", "budget_d", "lg", "budget_l") + ")",
        "bs AS (SELECT * FROM " + _sql_share("(SELECT leaf.*, budget_l FROM leaf JOIN bl USING (dm, lg))", "dm, lg", "cap", "budget_l", "sc", "budget") + ")",
        "b AS (SELECT dm, lg, sc, CASE WHEN tokens > 0 THEN budget // tokens ELSE 0 END AS epochs, CASE WHEN tokens > 0 THEN budget % tokens ELSE 0 END AS rest FROM bs)",
        f"k AS (SELECT t.*, epochs, rest, md5('{plan.seed}|' || (epochs + 1)::BIGINT || '|' || coalesce(doc_id::VARCHAR, '')) AS ky FROM t JOIN b USING (dm, lg, sc))",
        "run AS (SELECT *, sum(n) OVER (PARTITION BY dm, lg, sc ORDER BY ky RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM k)",
    )
    return "WITH " + ",\n".join(sub) + f"""
SELECT {columns}, e.epoch::BIGINT AS epoch, md5('{plan.seed}|' || e.epoch::BIGINT || '|' || coalesce(doc_id::VARCHAR, '')) AS mix_key
FROM run JOIN (SELECT unnest(range(1, {plan.max_epochs} + 2)) AS epoch) e ON e.epoch <= epochs + CASE WHEN rest > 0 AND upto <= rest THEN 1 ELSE 0 END
"""


ORACLE = oracle_sql()

"""The experiment streams, planted on or taken from the given tables."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from faintlabel.functions.portable import normal, py_uniform, sql_int, sql_uniform, uniform
from faintlabel.operators.protocol import number_rows
from faintlabel.plans.state import stored

BLOCK = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def moving_dims(dims: int) -> list[int]:
    return sorted(sorted(range(1, dims + 1), key=lambda j: py_uniform("m", j))[: math.ceil(0.2 * dims)])


def drift_blocks(spark: SparkSession, blocks: int, dims: list[int], t: float, flip: float = 0.1) -> DataFrame:
    """(block, j, base, slope): a moving weight is base + slope * (share of the block that has passed)."""
    b = spark.range(blocks).withColumnRenamed("id", "block").crossJoin(spark.createDataFrame([(j,) for j in dims], "j int"))
    w = Window.partitionBy("j").orderBy("block")
    flips = F.sum(F.when((F.col("block") > 0) & (uniform("f", F.col("j"), F.col("block")) < flip), 1).otherwise(0)).over(w)
    sign = F.when(uniform("s", F.col("j")) < 0.5, 1.0).otherwise(-1.0) * F.when(flips % 2 == 0, 1.0).otherwise(-1.0)
    b = b.withColumn("sign", sign)
    past = F.coalesce(F.sum("sign").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    return b.select("block", "j", (past * t).alias("base"), (F.col("sign") * t).alias("slope"))


def _with_drift(df: DataFrame, dims: list[int], t: float, rows: int) -> DataFrame:
    """Adds drift_j for each moving dimension j by a join with one row per block."""
    spark = df.sparkSession
    blocks = drift_blocks(spark, rows // BLOCK + 1, dims, t).groupBy("block").pivot("j", dims).agg(F.first(F.struct("base", "slope")))
    df = df.withColumn("block", F.floor((F.col("pos") - 1) / BLOCK).cast("long")).join(blocks, "block")
    share = ((F.col("pos") - 1) % BLOCK).cast("double") / float(BLOCK)
    for j in dims:
        df = df.withColumn(f"drift_{j}", F.col(f"{j}.base") + F.col(f"{j}.slope") * share).drop(str(j))
    return df.drop("block")


DRIFT_COLUMNS = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_linenumber", "l_partkey", "l_suppkey", "o_totalprice", "o_day", "p_size"]
LINE_ORDER = ["l_shipdate", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]


def drift_stream(spark: SparkSession, sf_dir: str, t: float = 0.1, noise: float = 0.05) -> DataFrame:
    """(pos, f, y): moving hyperplane over ten scaled columns of the order lines; class 2 lies above it."""
    li = table(spark, sf_dir, "lineitem")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", F.datediff("o_orderdate", F.lit("1970-01-01")).alias("o_day"))
    p = table(spark, sf_dir, "part").select("p_partkey", "p_size")
    rows = number_rows(li.join(o, li.l_orderkey == o.o_orderkey).join(p, li.l_partkey == p.p_partkey).select(*LINE_ORDER, "o_totalprice", "o_day", "p_size"), LINE_ORDER)
    one = rows.agg(*(F.min(c).cast("double").alias(f"lo_{c}") for c in DRIFT_COLUMNS), *(F.max(c).cast("double").alias(f"hi_{c}") for c in DRIFT_COLUMNS), F.count("*").alias("rows")).first()
    x = [(F.col(c).cast("double") - one[f"lo_{c}"]) / (one[f"hi_{c}"] - one[f"lo_{c}"]) + 0.0 for c in DRIFT_COLUMNS]
    df = _with_drift(rows.select("pos", F.array(*x).alias("f")), moving_dims(10), t, one["rows"])
    weight = [F.lit(py_uniform("a", j)) + (F.col(f"drift_{j}") if j in moving_dims(10) else F.lit(0.0)) for j in range(1, 11)]
    above, half = F.lit(0.0), F.lit(0.0)
    for j, a in enumerate(weight):
        above, half = above + a * F.col("f")[j], half + a
    clean = F.when(F.round(above - half * 0.5, 9) > 0, 2).otherwise(1)
    return df.select("pos", "f", F.when(uniform("n", F.col("pos")) < noise, 3 - clean).otherwise(clean).alias("y"))


EVENT_TYPES = 5
WINDOWS = 8
SPREAD = 5 + 4 * math.sqrt(6.0)


def _alive(c: Column, w: Column, classes: int) -> Column:
    late = c > classes // 2
    return F.when(w <= 1, ~late).otherwise(uniform("life", c, w) >= 0.25)


def evolution_stream(spark: SparkSession, sf_dir: str, classes: int = 10, dims: int = 20, t: float = 0.1, scale: str = "range") -> DataFrame:
    """(pos, f, y): normals per class with drifting means over the events; classes come, go and return.

    Features are as drawn with scale="none", else moved into [0, 1]; the kernel
    width that the reference prints is meant for features as drawn.
    """
    ev = table(spark, sf_dir, "events")
    per = classes // EVENT_TYPES
    kinds = sorted(r[0] for r in ev.select("event_type").distinct().collect())  # a handful of types
    rank = F.array_position(F.array(*map(F.lit, kinds)), F.col("event_type")).cast("int") - 1
    n = ev.count()
    c = (rank * per + F.get_json_object("props", "$.k").cast("int") % per + 1).cast("int")
    df = ev.select("event_id", c.alias("y"), F.floor(F.col("event_id") * WINDOWS / n).cast("int").alias("w"))
    keep = _alive(F.col("y"), F.col("w"), classes) & (uniform("keep", F.col("event_id")) < F.when(uniform("q", F.col("y"), F.col("w")) < 0.5, 0.3).otherwise(1.0))
    df = number_rows(df.where(keep).select("event_id", "y"), ["event_id"])
    moving = moving_dims(dims)
    df = _with_drift(df, moving, t, n)
    most = per * len(kinds)
    means = [F.element_at(F.array(*(F.lit(-5 + 10 * py_uniform("mu", k, j)) for k in range(1, most + 1))), F.col("y")) for j in range(1, dims + 1)]
    sd = F.element_at(F.array(*(F.lit(math.sqrt(0.5 + 5.5 * py_uniform("var", k))) for k in range(1, most + 1))), F.col("y"))
    f = []
    for j in range(1, dims + 1):
        v = means[j - 1] + (F.col(f"drift_{j}") if j in moving else F.lit(0.0)) + sd * normal("z", F.col("event_id"), j)
        f.append(v if scale == "none" else F.greatest(F.least((v + SPREAD) / (2 * SPREAD), F.lit(1.0)), F.lit(0.0)))
    return df.select("pos", F.array(*f).alias("f"), "y")


#: The 34 features of the intrusion stand-in, in an SQL that Spark and DuckDB share.
INTRUSION = [
    "l_quantity", "l_extendedprice", "l_discount", "l_tax",
    "l_extendedprice * l_discount", "l_extendedprice * l_tax", "l_quantity * l_discount", "l_quantity * l_tax", "l_extendedprice / l_quantity", "l_discount * l_tax",
    "o_totalprice", "o_day", "o_day % 7", "month(o_orderdate)", "ascii(o_orderstatus)", "ascii(o_orderpriority)", "o_lines",
    "p_size", "p_retailprice", "length(p_name)", "length(p_type)", "ascii(substr(p_brand, length(p_brand), 1))",
    "s_acctbal", "s_nationkey", "l_suppkey", "length(s_name)",
    "c_acctbal", "c_nationkey", "o_custkey", "length(c_mktsegment)", "ascii(c_mktsegment)",
    "n_part", "n_supp", "n_cust",
]
ATTACKS, CHANGED, BURST = 22, 8, 5


def intrusion_stream(spark: SparkSession, sf_dir: str, size: int = 1600) -> DataFrame:
    """(pos, f, y): the flattened order lines, mostly class 1; in hashed bursts of BURST chunks an attack class changes some of its columns."""
    t = lambda n: table(spark, sf_dir, n)
    lines = t("lineitem").groupBy(F.col("l_orderkey").alias("k")).agg(F.count("*").alias("o_lines"))
    o = t("orders").withColumn("o_day", F.datediff("o_orderdate", F.lit("1970-01-01")))
    flat = t("lineitem").join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(lines, F.col("l_orderkey") == F.col("k"))
    flat = flat.join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    before = lambda c: F.least(F.row_number().over(Window.partitionBy(c).orderBy(*LINE_ORDER)) - 1, F.lit(99))
    flat = flat.withColumns({"n_part": before("l_partkey"), "n_supp": before("l_suppkey"), "n_cust": before("o_custkey")})
    rows = number_rows(flat.select(*LINE_ORDER, *(F.expr(f"CAST({e} AS DOUBLE)").alias(f"v{j}") for j, e in enumerate(INTRUSION))), LINE_ORDER)
    names = [f"v{j}" for j in range(len(INTRUSION))]
    one = rows.agg(*(g(c).alias(f"{n}_{c}") for c in names for g, n in ((F.min, "lo"), (F.max, "hi")))).first()
    x = [(F.col(c) - one[f"lo_{c}"]) / (one[f"hi_{c}"] - one[f"lo_{c}"]) if one[f"hi_{c}"] > one[f"lo_{c}"] else F.lit(0.0) for c in names]
    g = F.floor((F.col("pos") - 1) / (size * BURST)).cast("long")
    attack = (2 + F.floor(ATTACKS * uniform("atk", g))).cast("int")
    on = (uniform("quiet", g) >= 0.3) & (uniform("hit", F.col("pos")) < 0.15 + 0.75 * uniform("share", g))
    y = F.when(on, attack).otherwise(1)
    changed = [sorted(range(len(names)), key=lambda j: (py_uniform("col", a, j), j))[:CHANGED] for a in range(2, 2 + ATTACKS)]
    f = []
    for j, v in enumerate(x):
        levels = [F.lit(0.9 * py_uniform("lvl", a, j)) if j in changed[a - 2] else F.lit(None).cast("double") for a in range(2, 2 + ATTACKS)]
        level = F.element_at(F.array(F.lit(None).cast("double"), *levels), F.col("y"))
        f.append(F.coalesce(level + 0.1 * v, v))
    return rows.withColumn("y", y).select("pos", F.array(*f).alias("f"), "y")


def conversation_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(pos, f, y): turns in order; shape of the text against the role, of which one appears only at first turns."""
    d = table(spark, sf_dir, "conversations")
    text = F.coalesce("text", F.lit(""))
    f = F.array(F.least(F.length(text) / 2000.0, F.lit(1.0)), F.least(F.size(F.split(text, " ")) / 400.0, F.lit(1.0)), F.least(F.col("turn") / 8.0, F.lit(1.0)), F.when(text.contains("?"), 1.0).otherwise(0.0))
    y = F.when(F.col("role") == "system", 1).when(F.col("role") == "user", 2).otherwise(3)
    return number_rows(d.select("conv_id", "turn", f.alias("f"), y.alias("y")), ["conv_id", "turn"]).select("pos", "f", "y")


def page_stream(spark: SparkSession, sf_dir: str, letters: str = "abcdefghijklmnopqrstuvwxyzäöüßéèêçñóí") -> DataFrame:
    """(pos, f, y): letter shares of the stripped page against its declared language."""
    d = table(spark, sf_dir, "pages")
    lang = F.regexp_extract("html", r'<html[^>]*lang="(\w+)"', 1)
    y = F.when(lang == "en", 1).when(lang == "fr", 2).when(lang == "de", 3).otherwise(4)
    plain = F.lower(F.regexp_replace("html", r"<[^>]*>", " "))
    rows = d.select("page_id", plain.alias("t"), y.alias("y"))
    n = F.greatest(F.length("t"), F.lit(1))
    f = [F.least((F.length("t") - F.length(F.replace("t", F.lit(c)))) * 8.0 / n, F.lit(1.0)) for c in letters]
    return number_rows(rows.select("page_id", F.array(*f).alias("f"), "y"), ["page_id"]).select("pos", "f", "y")


def control_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(pos, f, y): embeddings whose label is at chance; no method may beat it."""
    d = table(spark, sf_dir, "embeddings")
    return number_rows(d.select("vec_id", F.col("embedding").cast("array<double>").alias("f"), (F.col("label") + 1).alias("y")), ["vec_id"]).select("pos", "f", "y")


def term_gain(docs: DataFrame, least: int = 10) -> DataFrame:
    """docs (id, words, y in 0/1) to (word, df, gain): information gain of a word's presence in bits."""
    n = docs.agg(F.count("*").alias("n"), F.sum("y").alias("pos"))
    w = docs.select("y", F.explode(F.array_distinct("words")).alias("word")).where("word <> ''").groupBy("word").agg(F.count("*").alias("df"), F.sum("y").alias("hit")).where(F.col("df") >= least)
    h = lambda a, b: F.when((a <= 0) | (b <= 0), 0.0).otherwise(-(a / (a + b)) * F.log2(a / (a + b)) - (b / (a + b)) * F.log2(b / (a + b)))
    w = w.crossJoin(F.broadcast(n))  # one row
    a, b = F.col("hit").cast("double"), (F.col("df") - F.col("hit")).cast("double")
    c, d = (F.col("pos") - F.col("hit")).cast("double"), (F.col("n") - F.col("pos") - F.col("df") + F.col("hit")).cast("double")
    p = F.col("df") / F.col("n")
    gain = h(F.col("pos").cast("double"), (F.col("n") - F.col("pos")).cast("double")) - p * h(a, b) - (1 - p) * h(c, d)
    return w.select("word", "df", F.round(gain + 0.0, 6).alias("gain"))


def report_documents(spark: SparkSession, sf_dir: str, label: str = "toxic") -> DataFrame:
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id")
    return d.select("doc_id", F.split(F.lower("text"), r"[^\p{L}\p{N}]+").alias("words"), F.col(label).cast("int").alias("y"))


REPORT_TASKS = ["en", "fr", "de", "es", "toxic", "quality"]


def report_rows(spark: SparkSession, sf_dir: str, task: str) -> DataFrame:
    """(pos, words, y) of all documents in order: class 2 has the task's language or label, 1 has not, 0 is not known."""
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    y = F.when(F.col("lang") == task, 2).otherwise(1) if task not in ("toxic", "quality") else F.coalesce(F.col(task).cast("int") + 1, F.lit(0))
    words = F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[^\p{L}\p{N}]+"))
    return number_rows(d.select("doc_id", words.alias("words"), y.cast("int").alias("y")), ["doc_id"])


def report_words(rows: DataFrame, most: int = 1000, least: int = 3, warmup: int | None = None) -> DataFrame:
    """(word, gain) of the `most` best words by information gain on rows with a class, of the first `warmup` positions only unless that is None."""
    known = rows.where("y > 0") if warmup is None else rows.where((F.col("y") > 0) & (F.col("pos") <= warmup))
    return term_gain(known.select("words", (F.col("y") - 1).alias("y")), least).orderBy(F.desc("gain"), "word").limit(most).select("word", "gain")


def report_stream(spark: SparkSession, sf_dir: str, task: str = "toxic", most: int = 1000, warmup: int | None = 300) -> DataFrame:
    """(pos, f, y): presence of the best words of the warm-up against a binary class."""
    rows = report_rows(spark, sf_dir, task)
    words = report_words(rows, most, warmup=warmup)
    words = stored(words.withColumn("ix", (F.row_number().over(Window.orderBy(F.desc("gain"), "word")) - 1).cast("int")).select("word", "ix"))  # at most `most` rows
    n = words.count()
    each = rows.select("pos", F.explode("words").alias("word")).join(F.broadcast(words), "word").groupBy("pos").agg(F.collect_set("ix").alias("have"))
    have = F.coalesce("have", F.array().cast("array<int>"))
    f = F.transform(F.sequence(F.lit(0), F.lit(max(n, 1) - 1)), lambda i: F.array_contains(have, i).cast("double"))
    return rows.select("pos", "y").join(each, "pos", "left").select("pos", f.alias("f"), "y")


def report_tasks(spark: SparkSession, sf_dir: str, least_rows: int = 3, **how) -> DataFrame:
    """report_stream of all tasks with the task as stream_key; a task of which a class has too few documents is left out."""
    out = None
    for task in REPORT_TASKS:
        part = report_stream(spark, sf_dir, task, **how).withColumn("stream_key", F.lit(task))
        sizes = part.where("y > 0").groupBy("y").agg(F.count("*").alias("n")).collect()  # two classes
        if len(sizes) == 2 and min(r.n for r in sizes) >= least_rows:
            out = part if out is None else out.unionByName(part)
    return out


# --- the same streams for DuckDB ---------------------------------------------


def _sql_drift(dims: list[int], t: float, rows: str) -> str:
    js = ", ".join(f"({j})" for j in dims)
    return f"""drift_flip AS (
  SELECT j, block, sum(CASE WHEN block > 0 AND {sql_uniform("'f'", "j", "block")} < 0.1 THEN 1 ELSE 0 END) OVER (PARTITION BY j ORDER BY block) AS k
  FROM (VALUES {js}) v(j), (SELECT unnest(range({rows} // {BLOCK} + 1)) AS block)
), drift_sign AS (
  SELECT j, block, (CASE WHEN {sql_uniform("'s'", "j")} < 0.5 THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END) * (CASE WHEN k % 2 = 0 THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END) AS sg FROM drift_flip
), drift AS (
  SELECT j, block, coalesce(sum(sg) OVER (PARTITION BY j ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * {t}::DOUBLE AS base, sg * {t}::DOUBLE AS slope FROM drift_sign
)"""


def sql_evolution(classes: int = 10, dims: int = 20, t: float = 0.1, scale: str = "range") -> str:
    """CTEs that end in evo(pos, y, j, v)."""
    per = classes // EVENT_TYPES
    z = " * ".join([f"sqrt(-2.0::DOUBLE * ln(({sql_int(chr(39) + 'z1' + chr(39), 'event_id', 'j')} + 1)::DOUBLE / 4294967297.0::DOUBLE))", f"cos({2 * math.pi!r}::DOUBLE * (({sql_int(chr(39) + 'z2' + chr(39), 'event_id', 'j')} + 1)::DOUBLE / 4294967297.0::DOUBLE))"])
    value = f"mean + coalesce(base + slope * ((pos - 1) % {BLOCK})::DOUBLE / {BLOCK}.0::DOUBLE, 0) + sd * zz"
    return f"""ev0 AS (
  SELECT event_id, ((dense_rank() OVER (ORDER BY event_type) - 1) * {per} + (json_extract_string(props, '$.k')::INT % {per}) + 1)::INT AS y,
    floor(event_id * {WINDOWS} / (SELECT count(*) FROM events))::INT AS w FROM events
), ev1 AS (
  SELECT event_id, y, row_number() OVER (ORDER BY event_id) AS pos FROM ev0
  WHERE (CASE WHEN w <= 1 THEN y <= {classes // 2} ELSE {sql_uniform("'life'", "y", "w")} >= 0.25 END)
    AND {sql_uniform("'keep'", "event_id")} < CASE WHEN {sql_uniform("'q'", "y", "w")} < 0.5 THEN 0.3 ELSE 1.0 END
), {_sql_drift(moving_dims(dims), t, "(SELECT count(*) FROM events)")}, evo AS (
  SELECT pos, y, ev2.j, {f"greatest(least(({value} + {SPREAD!r}::DOUBLE) / {2 * SPREAD!r}::DOUBLE, 1.0), 0.0)" if scale != "none" else value} AS v FROM (
    SELECT *, -5 + 10 * {sql_uniform("'mu'", "y", "j")} AS mean, sqrt(0.5 + 5.5 * {sql_uniform("'var'", "y")}) AS sd, {z} AS zz
    FROM ev1, (SELECT unnest(range(1, {dims + 1})) AS j)) ev2
  LEFT JOIN drift ON drift.j = ev2.j AND drift.block = (pos - 1) // {BLOCK}
)"""


def sql_drift(t: float = 0.1, noise: float = 0.05) -> str:
    """CTEs that end in dri(pos, y, x1..x10)."""
    order = ", ".join(LINE_ORDER)
    x = ", ".join(f"({c}::DOUBLE - min({c}::DOUBLE) OVER ()) / (max({c}::DOUBLE) OVER () - min({c}::DOUBLE) OVER ()) + 0.0::DOUBLE AS x{j}" for j, c in enumerate(DRIFT_COLUMNS, 1))
    moving = moving_dims(10)
    joins = " ".join(f"JOIN drift d{j} ON d{j}.j = {j} AND d{j}.block = (pos - 1) // {BLOCK}" for j in moving)
    a = [f"({sql_uniform(chr(39) + 'a' + chr(39), str(j))}" + (f" + (d{j}.base + d{j}.slope * ((pos - 1) % {BLOCK})::DOUBLE / {BLOCK}.0::DOUBLE))" if j in moving else ")") for j in range(1, 11)]
    above, half = " + ".join(f"{w} * x{j}" for j, w in enumerate(a, 1)), " + ".join(a)
    return f"""li AS (
  SELECT *, row_number() OVER (ORDER BY {order}) AS pos, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS o_day
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey
), lx AS (SELECT pos, {x} FROM li), {_sql_drift(moving, t, "(SELECT count(*) FROM li)")}, dri AS (
  SELECT pos, CASE WHEN {sql_uniform("'n'", "pos")} < {noise} THEN 3 - clean ELSE clean END AS y, {", ".join(f"x{j}" for j in range(1, 11))} FROM (
    SELECT lx.*, CASE WHEN round(({above}) - ({half}) * 0.5, 9) > 0 THEN 2 ELSE 1 END AS clean FROM lx {joins})
)"""


def sql_intrusion(size: int = 1600) -> str:
    """CTEs that end in itr(pos, y, v0..v33)."""
    order = ", ".join(LINE_ORDER)
    n = range(len(INTRUSION))
    g = f"((pos - 1) // {size * BURST})"
    q = lambda tag, *k: sql_uniform(f"'{tag}'", *k)
    changed = {a: sorted(n, key=lambda j: (py_uniform("col", a, j), j))[:CHANGED] for a in range(2, 2 + ATTACKS)}
    level = lambda j: "CASE y " + "".join(f"WHEN {a} THEN {0.9 * py_uniform('lvl', a, j)!r}::DOUBLE " for a in changed if j in changed[a]) + "ELSE NULL END" if any(j in c for c in changed.values()) else "NULL"
    return f"""ir0 AS (
  SELECT *, least(row_number() OVER (PARTITION BY l_partkey ORDER BY {order}) - 1, 99) AS n_part, least(row_number() OVER (PARTITION BY l_suppkey ORDER BY {order}) - 1, 99) AS n_supp,
    least(row_number() OVER (PARTITION BY o_custkey ORDER BY {order}) - 1, 99) AS n_cust, row_number() OVER (ORDER BY {order}) AS pos
  FROM (SELECT *, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS o_day, count(*) OVER (PARTITION BY l_orderkey) AS o_lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
  JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey
), ir1 AS (SELECT pos, {", ".join(f"({e})::DOUBLE AS w{j}" for j, e in enumerate(INTRUSION))} FROM ir0
), ir2 AS (SELECT pos, {", ".join(f"CASE WHEN max(w{j}) OVER () > min(w{j}) OVER () THEN (w{j} - min(w{j}) OVER ()) / (max(w{j}) OVER () - min(w{j}) OVER ()) ELSE 0 END AS x{j}" for j in n)},
  CASE WHEN {q("quiet", g)} >= 0.3 AND {q("hit", "pos")} < 0.15 + 0.75 * {q("share", g)} THEN 2 + floor({ATTACKS} * {q("atk", g)})::INT ELSE 1 END AS y FROM ir1
), itr AS (SELECT pos, y, {", ".join(f"coalesce({level(j)} + 0.1::DOUBLE * x{j}, x{j}) AS v{j}" for j in n)} FROM ir2)"""

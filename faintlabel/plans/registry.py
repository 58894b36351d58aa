"""The registered queries of the stream-classification methods and their SQL.

Checked queries run on a frozen clustering that SQL can write down (cells of
the first two features of the event stream), so each operator has an exact twin.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from faintlabel.functions.portable import sql_uniform
from faintlabel.operators import clusters as C
from faintlabel.operators import measures as M
from faintlabel.operators import models as E
from faintlabel.operators import protocol as P
from faintlabel.operators import results as X
from faintlabel.sources import streams as S

from . import batch, engine
from .state import stored

DIMS, SIZE, PERCENT, SIGMA, ALPHA = 4, 250, 20, 0.25, 0.2


def _r(c: str):
    return F.round(F.col(c) + 0.0, 6).alias(c)


def base(spark, d) -> DataFrame:
    df = P.mask_labels(P.assign_chunks(S.evolution_stream(spark, d, dims=DIMS), SIZE), PERCENT)
    return C.grid_clusters(df)


def summaries(spark, d) -> DataFrame:
    return C.summarise(C.split_pure(base(spark, d)), DIMS)


def labelled_models(spark, d) -> DataFrame:
    return summaries(spark, d).where("y > 0").withColumnRenamed("chunk_id", "model_id").select("model_id", "y", "n", "mu")


def _mu(df: DataFrame) -> DataFrame:
    cols = [c for c in df.columns if c != "mu"]
    return df.select(*cols, *(F.round(F.col("mu")[j] + 0.0, 6).alias(f"mu{j + 1}") for j in range(DIMS)))


def scores(spark, d, members: int = 3) -> DataFrame:
    return E.score_rows(base(spark, d).select("chunk_id", "pos", "y", "f"), labelled_models(spark, d), DIMS, SIGMA, members=members)


def unscaled(spark, d, **how) -> DataFrame:
    """The event stream with features as drawn, which the printed kernel width is for."""
    return stored(S.evolution_stream(spark, d, scale="none", **how))


def drift(spark, d) -> DataFrame:
    """The drift stream with features standardised on the three chunks of the warm-up."""
    df = stored(S.drift_stream(spark, d))
    return X.scaled(df, "standard", 10, df.where("pos <= 3000"))


def intrusion(spark, d) -> DataFrame:
    df = stored(S.intrusion_stream(spark, d))
    return X.scaled(df, "standard", len(S.INTRUSION), df.where("pos <= 4800"))


def flagship(spark, d) -> DataFrame:
    df = P.mask_labels(P.assign_chunks(unscaled(spark, d), 50), 40)
    s = engine.Settings(clusters=20, members=3, percent=40, size=50)
    return batch.cumulative_accuracy(batch.run(df, {"evolution": s}))


def _long(df: DataFrame) -> DataFrame:
    return df.select("pos", "y", F.posexplode("f").alias("j", "v")).select("pos", "y", (F.col("j") + 1).cast("long").alias("j"), F.round(F.col("v") + 0.0, 6).alias("v"))


#: Repetitions of a run: other hidden labels, seeds and visiting orders.
SEEDS = [str(i) for i in range(1, 6)]
EVOLUTION = {"clusters": 30, "percent": PERCENT, "size": SIZE}


def seeded(df: DataFrame, percent: float, seeds: list[str] = SEEDS) -> DataFrame:
    """The chunks of df once for each seed, labels hidden anew; a stream_key that is there becomes part of the key."""
    key = F.concat_ws("/", *(["stream_key"] if "stream_key" in df.columns else []), F.lit("seed"))
    keys = ("stream_key", "chunk_id") if "stream_key" in df.columns else ("chunk_id",)
    out = [P.mask_labels(df, percent, f"label{i}", keys).withColumn("stream_key", F.concat(key, F.lit(i))) for i in seeds]
    for o in out[1:]:
        out[0] = out[0].unionByName(o)
    return out[0]


def _keys(prefix: str, seeds: list[str], **settings) -> dict[str, engine.Settings]:
    return {f"{prefix}seed{i}": engine.Settings(seed=i, **settings) for i in seeds}


def measured(pred: DataFrame) -> DataFrame:
    """(stream_key, method, n, accuracy, auc): AUC over all pairs of a row and a class."""
    pred = stored(pred)
    keys = ("stream_key", "method")
    acc = pred.groupBy(*keys).agg(F.count("*").alias("n"), F.avg((F.col("y") == F.col("y_hat")).cast("double")).alias("accuracy"))
    return acc.join(M.auc(M.class_pairs(pred), keys), list(keys))


def averaged(each: DataFrame, by: list[str]) -> DataFrame:
    """Means and deviations over what is not in `by`."""
    return each.groupBy(*by).agg(F.count("*").alias("runs"), F.sum("n").alias("rows"), *(f(c).alias(f"{n}{c}") for c in ("accuracy", "auc") for f, n in ((F.avg, ""), (F.stddev_samp, "sd_"))))


def _run(method: str, seeds: list[str] = SEEDS, **settings):
    """One method on the event stream, a single stream, mean over seeds."""

    def q(spark, d):
        df = seeded(P.assign_chunks(unscaled(spark, d), SIZE), PERCENT, seeds)
        return averaged(measured(batch.run(df, _keys("", seeds, **(EVOLUTION | settings)), method)), ["method"])

    return q


def _curve(method: str, **settings):
    """Accuracy so far, chunk by chunk."""

    def q(spark, d):
        df = P.mask_labels(P.assign_chunks(unscaled(spark, d), SIZE), PERCENT)
        return batch.cumulative_accuracy(batch.run(df, {"evolution": engine.Settings(**(EVOLUTION | settings))}, method))

    return q


def _stream_run(stream, size: int, percent: float, **settings):
    def q(spark, d):
        df = P.mask_labels(P.assign_chunks(stream(spark, d), size), percent)
        return batch.cumulative_accuracy(batch.run(df, {"stream": engine.Settings(**({"percent": percent, "size": size} | settings))}))

    return q


def comparison(stream, size: int, percent: float, seeds: list[str] = SEEDS, **settings):
    """The method with few labels and the horizon baseline with all, both on two streams: (stream_key, method, n, accuracy, auc)."""

    def q(spark, d):
        df = stored(P.assign_chunks(stream(spark, d), size))
        keys = _keys("", seeds, **({"percent": percent, "size": size, "protocol": "two"} | settings))
        return measured(batch.compare(seeded(df, percent, seeds), keys, ["ensemble", "horizon"]))

    return q


def _compare(*a, **k):
    return lambda s, d: averaged(comparison(*a, **k)(s, d), ["method"])


def _gap(*a, **k):
    """By how much the method is above the baseline, by seed."""

    def q(spark, d):
        each = stored(comparison(*a, **k)(spark, d))
        one, other = each.where("method = 'ensemble'"), each.where("method = 'horizon'")
        return M.paired_gap(one, other, ["stream_key"], "accuracy").withColumnRenamed("gap", "accuracy_gap").join(M.paired_gap(one, other, ["stream_key"], "auc").withColumnRenamed("gap", "auc_gap"), "stream_key")

    return q


def _size(d: str) -> int:
    """Chunks of the report stream: documents are few at small scale."""
    return 500 if "0.1" in d else 100


def _reports(spark, d) -> DataFrame:
    """Both methods on every report task, then averaged over tasks and seeds."""
    size, percent = _size(d), 10 if _size(d) == 500 else 50
    df = stored(P.assign_chunks(S.report_tasks(spark, d, warmup=3 * size), size))
    tasks = [r[0] for r in df.select("stream_key").distinct().collect()]  # six at most
    keys = {k: v for t in tasks for k, v in _keys(f"{t}/", SEEDS[:2], clusters=min(50, size // 4), percent=percent, size=size, protocol="two").items()}
    each = measured(batch.compare(seeded(df, percent, SEEDS[:2]), keys, ["ensemble", "horizon"]))
    each = stored(each.withColumn("task", F.split("stream_key", "/")[0]))
    by_task = averaged(each, ["task", "method"])
    return by_task.unionByName(averaged(each, ["method"]).withColumn("task", F.lit("all")))


def _grid(name: str, values: list, **fixed):
    """One stream key per value of a setting and seed: the sweep is data-parallel."""

    def q(spark, d):
        df = P.mask_labels(P.assign_chunks(unscaled(spark, d), SIZE), PERCENT)
        s = {f"{name}={v}/seed{i}": engine.Settings(seed=i, **(EVOLUTION | fixed | {name: v})) for v in values for i in SEEDS[:3]}
        each = measured(batch.run(df, s)).withColumn(name, F.regexp_extract("stream_key", "=([^/]*)", 1))
        return averaged(each, [name])

    return q


def _unlabelled(spark, d) -> DataFrame:
    """Accuracy by the number of unlabelled rows beside a tenth of labelled ones."""
    df = P.mask_labels(P.assign_chunks(drift(spark, d), 1000), 10)
    most = [10, 200, 900]
    parts = [P.cap_unlabelled(df, u).withColumn("stream_key", F.lit(f"u={u}")) for u in most]
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    each = measured(batch.run(rows, {f"u={u}": engine.Settings() for u in most}))
    return each.select("stream_key", "n", "accuracy", "auc")


def _size_and_percent(spark, d) -> DataFrame:
    """Accuracy by chunk size and share of labels."""
    df = stored(unscaled(spark, d))
    rows, keys = None, {}
    for size in (100, 250, 500):
        for percent in (2, 10, 50, 100):
            key = f"S={size}/P={percent}"
            part = P.mask_labels(P.assign_chunks(df, size), percent).withColumn("stream_key", F.lit(key))
            rows = part if rows is None else rows.unionByName(part)
            keys[key] = engine.Settings(clusters=30, percent=percent, size=size)
    return measured(batch.run(rows, keys)).select("stream_key", "n", "accuracy", "auc")


def _scalability(spark, d) -> DataFrame:
    """Task seconds by classes and dimensions."""
    rows, keys = None, {}
    for classes in (10, 20, 40):
        for dims in (20, 40, 60):
            key = f"C={classes}/D={dims}"
            part = P.mask_labels(P.assign_chunks(unscaled(spark, d, classes=classes, dims=dims), SIZE), PERCENT).withColumn("stream_key", F.lit(key))
            rows = part if rows is None else rows.unionByName(part)
            keys[key] = engine.Settings(clusters=50, percent=PERCENT, size=SIZE)
    return rates(batch.times(rows, keys))


def rates(times: DataFrame) -> DataFrame:
    """Seconds for a thousand rows, learning and classifying together, and rows classified in a second."""
    return times.select("stream_key", "method", "rows", ((F.col("train_s") + F.col("test_s")) * 1000 / F.col("rows")).alias("s_per_thousand"), (F.col("tested") / F.col("test_s")).alias("rows_per_s"))


def _times(spark, d) -> DataFrame:
    """Rates of the method and the baseline on three streams, and the labelling time that comes on top at a second a label."""
    out = None
    for name, stream, size, percent, k in (("drift", drift, 1000, 10, 50), ("evolution", unscaled, SIZE, PERCENT, 30), ("intrusion", intrusion, 1600, 10, 50)):
        df = stored(P.mask_labels(P.assign_chunks(stream(spark, d), size), percent))
        keys = {name: engine.Settings(clusters=k, percent=percent, size=size, protocol="two")}
        for method, share in (("ensemble", percent), ("horizon", 100)):
            part = rates(batch.times(df, keys, method)).withColumn("labelling_s", M.labelling_cost(F.lit(1000.0), F.lit(float(share)), F.lit(1.0)))
            out = part if out is None else out.unionByName(part)
    return out.withColumn("total_s", F.col("s_per_thousand") + F.col("labelling_s"))


def _audit(spark, d) -> DataFrame:
    df = seeded(P.assign_chunks(unscaled(spark, d), SIZE), PERCENT)
    return batch.audit(df, _keys("", SEEDS, **EVOLUTION))


def _streamed(spark, d) -> DataFrame:
    """The event stream through Structured Streaming: accuracy chunk by chunk."""
    from faintlabel.streaming import prequential

    df = P.mask_labels(P.assign_chunks(unscaled(spark, d), SIZE, tail="drop"), PERCENT).withColumn("stream_key", F.lit("evolution"))
    return M.cumulative_accuracy(prequential.replay(df, engine.Settings(**EVOLUTION)))


def _sweep_forms(spark, d) -> DataFrame:
    """EM effort and objective of the three forms of a sweep."""
    df = P.mask_labels(P.assign_chunks(unscaled(spark, d), SIZE), PERCENT)
    out = None
    for form in ("sequential", "block", "synchronous"):
        part = batch.cluster_chunks(df.withColumn("stream_key", F.lit(form)), engine.Settings(clusters=30, sweep=form))
        part = part.groupBy("stream_key", "chunk_id").agg(F.max("em_rounds").alias("em_rounds"), F.max("sweeps").alias("sweeps"), F.max("objective").alias("objective"))
        out = part if out is None else out.unionByName(part)
    out = stored(out)
    return M.em_effort(out).join(out.groupBy("stream_key").agg(F.avg("objective").alias("objective")), "stream_key")


def _ipk(spark, d):
    df = P.mask_labels(P.assign_chunks(S.evolution_stream(spark, d), SIZE), PERCENT).withColumn("stream_key", F.lit("evolution"))
    out = batch.cluster_chunks(df, engine.Settings(clusters=30))
    return out.groupBy("chunk_id").agg(F.count("*").alias("rows"), F.countDistinct("cluster_id").alias("clusters"), F.max("em_rounds").alias("em_rounds"), F.max("sweeps").alias("sweeps"))


def _lineitem_chunks(spark, d):
    li = S.table(spark, d, "lineitem").select(*S.LINE_ORDER)
    return P.assign_chunks(li, 1000, S.LINE_ORDER).groupBy("chunk_id").agg(F.count("*").alias("n"), F.min("pos").alias("first"), F.max("pos").alias("last"), F.sum("l_orderkey").alias("keys"))


def _spread(spark, d):
    mc = summaries(spark, d)
    return E.spread(mc, E.normalise(E.affinity(mc, DIMS, SIGMA)), ALPHA, 3)


def queries() -> dict:
    ks = C.KEYS
    q = {
        "evolution_stream": lambda s, d: _long(S.evolution_stream(s, d)),
        "drift_stream": lambda s, d: _long(S.drift_stream(s, d)),
        "conversation_stream": lambda s, d: _long(S.conversation_stream(s, d)),
        "page_languages": lambda s, d: S.page_stream(s, d).select("pos", "y"),
        "report_terms_gain": lambda s, d: S.term_gain(S.report_documents(s, d)),
        "chunks_lineitem": _lineitem_chunks,
        "labels_masked": lambda s, d: base(s, d).select("pos", "chunk_id", "y", "y_obs"),
        "chunk_readiness": lambda s, d: P.ready_chunks(base(s, d), PERCENT),
        "two_stream_roles": lambda s, d: P.split_two_streams(base(s, d)).groupBy("chunk_id", "role").agg(F.count("*").alias("n")),
        "schedule_actions": lambda s, d: P.schedule(s, 12, 6),
        "unlabelled_cap": lambda s, d: P.cap_unlabelled(base(s, d), 50).select("pos", "chunk_id", "y_obs"),
        "dispersion_by_cluster": lambda s, d: C.dispersion(base(s, d), DIMS).select(*ks, "n", _r("dispersion"), _r("mean_dispersion"), _r("weight")),
        "dissimilarity_counts": lambda s, d: C.dissimilarity_count(base(s, d)).select("pos", "dc"),
        "impurity_measures": lambda s, d: C.impurity(base(s, d)).select(*ks, "n", "adc", _r("entropy"), _r("gini"), _r("compound")),
        "penalised_objective": lambda s, d: C.penalised_objective(base(s, d), DIMS).select("chunk_id", _r("dispersion"), _r("objective")),
        "centroid_update": lambda s, d: _mu(C.centroids(base(s, d), DIMS)),
        "seed_quota": lambda s, d: C.seed_quota(base(s, d), 30),
        "seed_quota_equal": lambda s, d: C.seed_quota(base(s, d), 30, "equal"),
        "farthest_first_seeds": lambda s, d: C.farthest_first(base(s, d), 3, DIMS).select("chunk_id", "y_obs", F.col("seq").cast("int").alias("seq"), "pos"),
        "synchronous_sweep": lambda s, d: C.synchronous_sweep(base(s, d), DIMS),
        "micro_summaries": lambda s, d: _mu(summaries(s, d)),
        "split_bound": lambda s, d: M.split_ratio(summaries(s, d)).select("chunk_id", "summaries", "clusters", _r("ratio")),
        "history_window": lambda s, d: E.with_history(summaries(s, d)).groupBy("target", "origin").agg(F.count("*").alias("n"), F.sum("n").alias("rows")),
        "micro_affinity": lambda s, d: E.affinity(summaries(s, d), DIMS, SIGMA).select("chunk_id", "i", "j", _r("w")),
        "micro_affinity_squared": lambda s, d: E.affinity(summaries(s, d), DIMS, SIGMA, "squared").select("chunk_id", "i", "j", _r("w")),
        "point_affinity": lambda s, d: E.affinity(summaries(s, d), DIMS, SIGMA, sized=False).select("chunk_id", "i", "j", _r("w")),
        "normalised_affinity": lambda s, d: E.normalise(E.affinity(summaries(s, d), DIMS, SIGMA)).select("chunk_id", "i", "j", _r("s")),
        "spread_rounds": lambda s, d: _spread(s, d).select("chunk_id", "mc_id", "class", _r("score")),
        "spread_labels": lambda s, d: E.decode(_spread(s, d), summaries(s, d)).select("chunk_id", "mc_id", "y", "label"),
        "score_single": lambda s, d: scores(s, d, 1).select("pos", "model_id", "class", _r("score")),
        "classify_sum": lambda s, d: E.vote(scores(s, d)),
        "classify_majority": lambda s, d: E.vote(scores(s, d), "majority"),
        "evolved_classes": lambda s, d: E.evolved_classes(summaries(s, d)),
        "closest_pair": lambda s, d: E.closest_pair(summaries(s, d), DIMS).select("chunk_id", "i", "j", _r("dist")),
        "merge_summaries": lambda s, d: _mu(E.merge_pairs(summaries(s, d), E.closest_pair(summaries(s, d), DIMS), DIMS)),
        "nn_accuracy": lambda s, d: E.nn_accuracy(base(s, d), summaries(s, d), DIMS),
        "delete_poor": lambda s, d: E.delete_poor(summaries(s, d), E.nn_accuracy(base(s, d), summaries(s, d), DIMS)).select("chunk_id", "mc_id", "y"),
        "model_ranking": lambda s, d: E.rank_models(scores(s, d), base(s, d), 2).select("chunk_id", "model_id", _r("accuracy"), "kept"),
        "majority_class": lambda s, d: E.majority_class(base(s, d)),
        "nearest_labelled": lambda s, d: E.nearest_labelled(base(s, d), DIMS),
        "horizon_frames": lambda s, d: E.retained_ticks(s.range(1, 101).withColumnRenamed("id", "tick")),
        "chunk_accuracy": lambda s, d: M.chunk_accuracy(E.vote(scores(s, d))).select("chunk_id", "n", _r("accuracy"), _r("error")),
        "cumulative_accuracy": lambda s, d: M.cumulative_accuracy(E.vote(scores(s, d))).select("chunk_id", _r("cumulative")),
        "sliding_accuracy": lambda s, d: M.sliding_accuracy(E.vote(scores(s, d))).select("chunk_id", _r("sliding")),
        "confusion": lambda s, d: M.confusion(E.vote(scores(s, d))),
        "recall_by_class": lambda s, d: M.recall_by_class(E.vote(scores(s, d))).select("y", "n", _r("recall")),
        "purity": lambda s, d: M.purity(base(s, d)).select("chunk_id", _r("purity")),
        "footprint": lambda s, d: M.footprint(summaries(s, d), DIMS),
        "roc_points": lambda s, d: M.roc_points(_scored(s, d)).select(_r("threshold"), _r("tpr"), _r("fpr")),
        "auc": lambda s, d: M.auc(_scored(s, d)).select(_r("auc")),
        "labelling_cost": lambda s, d: s.createDataFrame([("intrusion", 10.0, 1.0), ("intrusion", 100.0, 1.0), ("report", 10.0, 60.0), ("report", 100.0, 60.0)], "stream string, percent double, sec double").withColumn("cost", M.labelling_cost(F.lit(1000.0), F.col("percent"), F.col("sec"))),
        "improvement_bound": lambda s, d: _gammas(s).select("gamma", "members", F.round(M.improvement_bound(F.col("gamma"), F.col("members")), 6).alias("bound"), F.round(M.ensemble_error(F.lit(0.2), F.col("gamma") * F.col("gamma"), F.col("members")), 6).alias("error")),
        "injection_correlation": lambda s, d: M.injection_correlation(_recalls(s, d)).select("grp", _r("pairs"), _r("mean")),
        "ipk_clusters": _ipk,
        "unscaled_stream": lambda s, d: _long(unscaled(s, d, dims=4)),
        "intrusion_stream": lambda s, d: S.intrusion_stream(s, d).select("pos", "y", *(F.round(F.col("f")[j] + 0.0, 6).alias(f"v{j}") for j in range(len(S.INTRUSION)))),
        "report_words": lambda s, d: S.report_words(S.report_rows(s, d, "toxic"), 1000, warmup=3 * 100),
        "report_rows": lambda s, d: S.report_rows(s, d, "quality").select("pos", F.size("words").cast("long").alias("words"), "y"),
        "tail_chunks": lambda s, d: P.assign_chunks(base(s, d).drop("chunk_id"), SIZE, tail="drop").groupBy("chunk_id").agg(F.count("*").alias("n")),
        "full_labels": lambda s, d: P.mask_labels(base(s, d).drop("y_obs"), 100).groupBy("chunk_id").agg(F.count_if(F.col("y_obs") == F.col("y")).alias("labelled")),
        "seed_fill": lambda s, d: C.seed_fill(base(s, d), 60),
        "seed_quota_tight": lambda s, d: C.seed_quota(base(s, d), 9),
        "purity_test": lambda s, d: C.purity_test(base(s, d)),
        "cluster_advice": lambda s, d: C.cluster_advice(base(s, d), 8),
        "summary_bound": lambda s, d: C.summary_bound(summaries(s, d), 9),
        "normalised_affinity_row": lambda s, d: E.normalise(E.affinity(summaries(s, d), DIMS, SIGMA), "row").select("chunk_id", "i", "j", _r("s")),
        "label_changes": lambda s, d: _label_changes(s, d),
        "score_signed": lambda s, d: E.score_signed(base(s, d), summaries(s, d).where("y > 0"), DIMS, SIGMA, F.col("y") > 5).select("chunk_id", "pos", _r("value"), "side"),
        "score_soft": lambda s, d: _soft(s, d).select("chunk_id", "pos", "class", _r("score")),
        "inject": lambda s, d: (lambda mc: E.inject(mc, E.evolved_classes(mc), 3))(stored(summaries(s, d))),
        "horizon_difference": lambda s, d: _difference(base(s, d)),
        "auc_macro": lambda s, d: M.macro_auc(scores(s, d, 1).select("class", "score", (F.col("class") == F.col("y")).alias("positive"))).select(_r("auc")),
        "average_over_tasks": lambda s, d: M.average_over(M.chunk_accuracy(E.vote(scores(s, d))).withColumn("task", F.col("chunk_id") % 3), ["task"], "accuracy").select("task", "runs", _r("mean"), _r("sd")),
        "paired_gap": lambda s, d: (lambda sc: M.paired_gap(M.chunk_accuracy(E.vote(sc)), M.chunk_accuracy(E.vote(sc, "majority")), ["chunk_id"], "accuracy").select("chunk_id", _r("gap")))(stored(scores(s, d))),
        "propagation_purity": lambda s, d: M.propagation_purity(E.decode(_spread(s, d), summaries(s, d)), base(s, d)).select("chunk_id", "n", _r("agree")),
        "error_correlation": lambda s, d: _correlation(s, d),
        "footprint_ratio": lambda s, d: s.createDataFrame([(1000, 50, 6, 144000), (34, 50, 6, 490000), (10, 50, 6, 250000)], "dims int, clusters int, members int, rows int").select("dims", "rows", M.ensemble_numbers(F.col("dims"), F.col("clusters"), F.col("members")).cast("long").alias("ensemble"), F.round(M.horizon_numbers(F.col("dims"), F.col("clusters"), F.col("rows")), 6).alias("horizon")),
        "accuracy_rollup": lambda s, d: _groupings(s, d, "rollup"),
        "accuracy_cube": lambda s, d: _groupings(s, d, "cube"),
        "accuracy_sets": lambda s, d: _groupings(s, d, "sets"),
        "shared_classes": lambda s, d: X.shared_classes(base(s, d)),
        "vanished_classes": lambda s, d: X.vanished_classes(base(s, d)),
        "last_label": lambda s, d: X.last_label(base(s, d)),
        "label_delays": lambda s, d: X.interval_join(S.table(s, d, "events").where("event_type <> 'purchase'"), S.table(s, d, "events").where("event_type = 'purchase'"), 21600),
        "windowed_counts": lambda s, d: X.windowed_counts(S.table(s, d, "events"), "1 day").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n"),
        "scaled_standard": lambda s, d: _long(X.scaled(unscaled(s, d, dims=4), "standard", 4)),
        "entropy_udaf": lambda s, d: base(s, d).groupBy("chunk_id").agg(X.entropy_of()("y_obs").alias("entropy")).select("chunk_id", _r("entropy")),
        "frame_ticks": lambda s, d: X.frame_ticks(s, 100),
        "ensemble_curve": _curve("ensemble"),
        "horizon_curve": _curve("horizon"),
        "ensemble_run": _run("ensemble"),
        "ensemble_run_closed": _run("ensemble", spread="closed"),
        "ensemble_run_soft": _run("ensemble", labels="soft"),
        "ensemble_run_unclamped": _run("ensemble", clamp=False),
        "classwise_split_run": _run("ensemble", split="classes"),
        "full_labels_run": _run("ensemble", percent=100),
        "ensemble_run_majority": _run("ensemble", vote="majority"),
        "horizon_run": _run("horizon"),
        "no_propagation_run": _run("no_propagation"),
        "no_refinement_run": _run("no_refinement"),
        "no_ensemble_run": _run("no_ensemble"),
        "plain_kmeans_run": _run("plain_kmeans"),
        "labelled_only_run": _run("labelled_only"),
        "waiting_run": _run("waiting", SEEDS[:2]),
        "pooled_model_run": _run("pooled"),
        "long_window_run": _run("long_window"),
        "drift_run": _stream_run(drift, 1000, 10, protocol="two"),
        "drift_run_binary": _stream_run(drift, 1000, 10, protocol="two", coding="binary"),
        "drift_compare": _compare(drift, 1000, 10, SEEDS[:3]),
        "drift_gap": _gap(drift, 1000, 10, SEEDS[:3]),
        "evolution_compare": _compare(unscaled, SIZE, PERCENT, clusters=30),
        "evolution_gap": _gap(unscaled, SIZE, PERCENT, clusters=30),
        "intrusion_compare": _compare(intrusion, 1600, 10, SEEDS[:3]),
        "intrusion_ablation": lambda s, d: averaged(measured(batch.compare(seeded(P.assign_chunks(intrusion(s, d), 1600), 10, SEEDS[:2]), _keys("", SEEDS[:2], percent=10, size=1600), ["ensemble", "no_propagation", "no_refinement"])), ["method"]),
        "report_compare": _reports,
        "unlabelled_impact": _unlabelled,
        "size_and_percent": _size_and_percent,
        "scalability": _scalability,
        "run_times": _times,
        "injection_audit": _audit,
        "sweep_forms": _sweep_forms,
        "streaming_run": _streamed,
        "control_run": _stream_run(S.control_stream, 100, 50, clusters=20, members=4),
        "conversation_run": _stream_run(S.conversation_stream, 60, 20, clusters=10, members=3),
        "page_run": _stream_run(S.page_stream, 50, 20, clusters=10, members=3),
        "sweep_clusters": _grid("clusters", [10, 20, 30, 50]),
        "sweep_members": _grid("members", [1, 2, 4, 6, 8]),
        "sweep_impurity": _grid("impurity", ["compound", "entropy", "gini"]),
        "sweep_quota": _grid("quota", ["proportional", "equal"]),
    }
    return q


def _label_changes(s, d) -> DataFrame:
    mc = stored(summaries(s, d))
    edges = stored(E.normalise(E.affinity(mc, DIMS, SIGMA)))
    return E.label_changes(E.spread(mc, edges, ALPHA, 2), E.spread(mc, edges, ALPHA, 3), mc)


def _soft(s, d) -> DataFrame:
    return E.score_soft(base(s, d), summaries(s, d), _spread(s, d), DIMS, SIGMA)


def _difference(df: DataFrame) -> DataFrame:
    at = lambda chunks: df.where(F.col("chunk_id") < chunks).groupBy("cluster_id").agg(F.count("*").alias("n"), F.sum(F.col("f")[0]).alias("s"))
    return E.horizon_difference(at(3), at(1)).select("cluster_id", "n", _r("s"))


def _correlation(s, d) -> DataFrame:
    sc = scores(s, d)
    own = sc.groupBy("chunk_id", "pos", "y", "model_id").agg(F.max(F.struct(F.round("score", 9).alias("s"), (-F.col("class")).alias("c")))["c"].alias("c"))
    errors = own.select("pos", "y", (F.col("chunk_id") - F.col("model_id")).alias("model"), (F.col("y") != -F.col("c")).cast("double").alias("error"))
    return M.error_correlation(errors).select("class", _r("share"), _r("delta"))


def _groupings(s, d, how: str) -> DataFrame:
    return X.accuracy_groupings(E.vote(scores(s, d)), how).select("y", "chunk_id", "n", _r("accuracy"), "level")


def _scored(s, d) -> DataFrame:
    return scores(s, d, 1).select(F.round("score", 4).alias("score"), (F.col("class") == F.col("y")).alias("positive"))


def _gammas(s) -> DataFrame:
    return s.createDataFrame([(0.5, 10), (0.5, 2), (0.0, 6), (0.1, 6), (1.0, 6)], "gamma double, members int")


def _recalls(s, d) -> DataFrame:
    return M.chunk_accuracy(E.vote(scores(s, d))).select((F.col("chunk_id") % 3).alias("grp"), F.col("chunk_id").alias("k"), F.col("accuracy").alias("g"))


# --- DuckDB -------------------------------------------------------------------

_X = range(1, DIMS + 1)


def _d2(a: str, b: str) -> str:
    return " + ".join(f"({a}{j} - {b}{j}) * ({a}{j} - {b}{j})" for j in _X)


def _with(select: str) -> str:
    x = ", ".join(f"max(v) FILTER (j = {j}) AS x{j}" for j in _X)
    mu = ", ".join(f"avg(x{j}) AS m{j}" for j in _X)
    am, bm, mm = (", ".join(f"m{j} AS {p}{j}" for j in _X) for p in "abm")
    del mm
    near = f"exp(-sqrt({_d2('a', 'b')}) / {2 * SIGMA * SIGMA}::DOUBLE)"
    return f"""WITH {S.sql_evolution(dims=DIMS)},
w0 AS (SELECT pos, y, (pos - 1) // {SIZE} AS chunk_id, {x} FROM evo GROUP BY pos, y),
b AS (SELECT *, (least(floor(x1 * 3), 2)::INT * 3 + least(floor(x2 * 3), 2)::INT)::INT AS cluster_id,
  CASE WHEN row_number() OVER (PARTITION BY chunk_id ORDER BY {sql_uniform("'label'", "pos")}, pos) <= ceil(count(*) OVER (PARTITION BY chunk_id) * {PERCENT}.0 / 100.0) THEN y ELSE 0 END AS y_obs FROM w0),
cen AS (SELECT chunk_id, cluster_id, count(*) AS n, {mu} FROM b GROUP BY ALL),
dsp AS (SELECT chunk_id, cluster_id, count(*) AS n, sum(d) AS dispersion, avg(d) AS mean_dispersion, count(*) * avg(d) AS weight
  FROM (SELECT b.chunk_id, b.cluster_id, {_d2('x', 'm')} AS d FROM b JOIN cen USING (chunk_id, cluster_id)) GROUP BY ALL),
cnt AS (SELECT chunk_id, cluster_id, y_obs, count(*) AS c, sum(count(*)) OVER (PARTITION BY chunk_id, cluster_id) AS n FROM b GROUP BY chunk_id, cluster_id, y_obs),
imp AS (SELECT chunk_id, cluster_id, max(n)::BIGINT AS n, (max(n) * max(n) - sum(c * c))::BIGINT AS adc, sum(-(c / n) * ln(c / n)) AS entropy, 1 - sum((c / n) * (c / n)) AS gini FROM cnt GROUP BY ALL),
mc AS (SELECT chunk_id, row_number() OVER (PARTITION BY chunk_id ORDER BY cluster_id, y_obs) AS mc_id, cluster_id, y_obs AS y, count(*) AS n, CASE WHEN y_obs > 0 THEN count(*) ELSE 0 END AS n_lab, {mu} FROM b GROUP BY chunk_id, cluster_id, y_obs),
edge AS (SELECT p.chunk_id, p.mc_id AS i, q.mc_id AS j, q.n, {near} AS k, exp(-({_d2('a', 'b')}) / {2 * SIGMA * SIGMA}::DOUBLE) AS k2
  FROM (SELECT chunk_id, mc_id, {am} FROM mc) p JOIN (SELECT chunk_id, mc_id, n, {bm} FROM mc) q USING (chunk_id) WHERE p.mc_id <> q.mc_id),
deg AS (SELECT chunk_id, i, sum(k * n) AS d FROM edge GROUP BY ALL),
nrm AS (SELECT edge.chunk_id, edge.i, edge.j, k * n / sqrt(p.d * q.d) AS s FROM edge JOIN deg p ON p.chunk_id = edge.chunk_id AND p.i = edge.i JOIN deg q ON q.chunk_id = edge.chunk_id AND q.i = edge.j),
s0 AS (SELECT chunk_id, mc_id, y AS class, 1.0::DOUBLE AS score FROM mc WHERE n_lab > 0),
{"".join(f'''s{k} AS (SELECT chunk_id, mc_id, class, sum(score) AS score FROM (
  SELECT nrm.chunk_id, nrm.i AS mc_id, class, s * score * {ALPHA}::DOUBLE AS score FROM nrm JOIN s{k - 1} t ON t.chunk_id = nrm.chunk_id AND t.mc_id = nrm.j
  UNION ALL SELECT chunk_id, mc_id, class, score * {1 - ALPHA}::DOUBLE FROM s0) GROUP BY ALL),
''' for k in (1, 2, 3))}
wt AS (SELECT b.chunk_id, pos, b.y, mc.chunk_id AS model_id, mc.y AS class, sum(exp(-sqrt({_d2('x', 'm')}) / {2 * SIGMA * SIGMA}::DOUBLE) * mc.n) AS w
  FROM b JOIN mc ON mc.y > 0 AND mc.chunk_id BETWEEN b.chunk_id - 3 AND b.chunk_id - 1 GROUP BY ALL),
sc AS (SELECT chunk_id, pos, y, model_id, class, w / (sum(w) OVER (PARTITION BY chunk_id, pos, model_id) + 1e-12::DOUBLE) AS score FROM wt),
own AS (SELECT chunk_id, pos, y, model_id, class FROM sc QUALIFY row_number() OVER (PARTITION BY chunk_id, pos, model_id ORDER BY round(score, 9) DESC, class) = 1),
vs AS (SELECT chunk_id, pos, y, class AS y_hat FROM (SELECT chunk_id, pos, y, class, round(sum(score), 9) AS s FROM sc GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY chunk_id, pos ORDER BY s DESC, class) = 1),
vm AS (SELECT chunk_id, pos, y, class AS y_hat FROM (SELECT chunk_id, pos, y, class, count(*) AS s FROM own GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY chunk_id, pos ORDER BY s DESC, class) = 1),
cp AS (SELECT chunk_id, i, j, dist FROM (SELECT p.chunk_id, p.mc_id AS i, q.mc_id AS j, round(sqrt({_d2('a', 'b')}), 9) AS dist
  FROM (SELECT chunk_id, y, mc_id, {am} FROM mc WHERE y > 0) p JOIN (SELECT chunk_id, y, mc_id, {bm} FROM mc WHERE y > 0) q USING (chunk_id, y) WHERE p.mc_id < q.mc_id)
  QUALIFY row_number() OVER (PARTITION BY chunk_id ORDER BY dist, i, j) = 1),
nn AS (SELECT model_id, mc_id, count(*) AS nn_seen, count(*) FILTER (my = y_obs) AS nn_hit FROM (
  SELECT mc.chunk_id AS model_id, mc.mc_id, mc.y AS my, pos, y_obs FROM b JOIN mc ON mc.chunk_id = b.chunk_id - 1 WHERE y_obs > 0
  QUALIFY row_number() OVER (PARTITION BY pos ORDER BY round({_d2('x', 'm')}, 12), mc_id) = 1) GROUP BY ALL),
acc AS (SELECT chunk_id, count(*) AS n, avg((y = y_hat)::INT::DOUBLE) AS accuracy FROM vs GROUP BY ALL),
rs AS (SELECT round(score, 4) AS score, class = y AS positive FROM sc WHERE model_id = chunk_id - 1),
rp AS (SELECT score AS threshold, sum(p) OVER (ORDER BY score DESC) / (SELECT count(*) FILTER (positive) FROM rs) AS tpr, sum(q) OVER (ORDER BY score DESC) / (SELECT count(*) FILTER (NOT positive) FROM rs) AS fpr
  FROM (SELECT score, count(*) FILTER (positive) AS p, count(*) FILTER (NOT positive) AS q FROM rs GROUP BY score))
{select}"""


def oracle_sql() -> dict[str, str]:
    rd = lambda *c: ", ".join(f"round({k} + 0.0, 6) AS {k}" for k in c)
    rmu = ", ".join(f"round(m{j} + 0.0, 6) AS mu{j}" for j in _X)
    dist_seed = " + ".join(f"(p.x{j} - q.x{j}) * (p.x{j} - q.x{j})" for j in _X)
    def quota(share: str, k: int = 30) -> str:
        return _with(f"""SELECT chunk_id, y_obs, n_lab, (base + more - coalesce(less, 0))::BIGINT AS k_c FROM qt LEFT JOIN (
          SELECT chunk_id, y_obs, count(*) AS less FROM (SELECT chunk_id, y_obs, "left", row_number() OVER (PARTITION BY chunk_id ORDER BY round(base - t + 1 - share, 9) DESC, y_obs DESC) AS turn
            FROM (SELECT *, unnest(range(1, base)) AS t FROM qt WHERE "left" < 0)) WHERE turn <= -"left" GROUP BY ALL) USING (chunk_id, y_obs)""").replace("\nSELECT", f""",
qt AS (SELECT *, (row_number() OVER (PARTITION BY chunk_id ORDER BY round(share - floor(share + 1e-9), 9) DESC, y_obs) <= "left")::INT AS more FROM (
  SELECT *, greatest({k}, count(*) OVER (PARTITION BY chunk_id)) - sum(base) OVER (PARTITION BY chunk_id) AS "left" FROM (
    SELECT *, greatest(floor(share + 1e-9), 1)::BIGINT AS base FROM (SELECT chunk_id, y_obs, count(*) AS n_lab, {share} AS share FROM b WHERE y_obs > 0 GROUP BY chunk_id, y_obs))))
SELECT""", 1)

    kq = lambda k: f"{k}.0::DOUBLE * count(*) / sum(count(*)) OVER (PARTITION BY chunk_id)"
    rolled = lambda how: _with(f"SELECT y, chunk_id, count(*) AS n, round(avg((y = y_hat)::INT::DOUBLE) + 0.0, 6) AS accuracy, grouping(y, chunk_id)::BIGINT AS level FROM vs GROUP BY {how}")
    seeds = f"""l AS (SELECT chunk_id, y_obs, pos, {', '.join(f'x{j}' for j in _X)} FROM b WHERE y_obs > 0),
      f1 AS (SELECT *, 1 AS seq FROM l QUALIFY row_number() OVER (PARTITION BY chunk_id, y_obs ORDER BY {sql_uniform("'seed'", "pos")}, pos) = 1)"""
    for k in (2, 3):
        seeds += f""", f{k} AS (SELECT * FROM f{k - 1} UNION ALL SELECT * EXCLUDE (d), {k} FROM (
          SELECT p.*, min({dist_seed}) AS d FROM l p JOIN f{k - 1} q USING (chunk_id, y_obs) GROUP BY ALL) WHERE d > 0 QUALIFY row_number() OVER (PARTITION BY chunk_id, y_obs ORDER BY round(d, 9) DESC, pos) = 1)"""
    tail = "pos, y, j, round(v + 0.0, 6) AS v"
    return {
        "evolution_stream": f"WITH {S.sql_evolution()} SELECT {tail} FROM evo",
        "drift_stream": f"WITH {S.sql_drift()} SELECT {tail} FROM (SELECT pos, y, unnest(range(1, 11)) AS j, unnest([{', '.join(f'x{j}' for j in range(1, 11))}]) AS v FROM dri)",
        "conversation_stream": "SELECT pos, y, unnest(range(1, 5)) AS j, round(unnest([least(length(t) / 2000.0::DOUBLE, 1), least(len(string_split(t, ' ')) / 400.0::DOUBLE, 1), least(turn / 8.0::DOUBLE, 1), CASE WHEN contains(t, '?') THEN 1 ELSE 0 END]) + 0.0, 6) AS v FROM (SELECT row_number() OVER (ORDER BY conv_id, turn) AS pos, turn, coalesce(text, '') AS t, CASE role WHEN 'system' THEN 1 WHEN 'user' THEN 2 ELSE 3 END AS y FROM conversations)",
        "page_languages": """SELECT row_number() OVER (ORDER BY page_id) AS pos, CASE regexp_extract(html, '<html[^>]*lang="(\\w+)"', 1) WHEN 'en' THEN 1 WHEN 'fr' THEN 2 WHEN 'de' THEN 3 ELSE 4 END AS y FROM pages""",
        "report_terms_gain": _gain(r"SELECT list_distinct(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) AS ws, toxic AS y FROM documents JOIN labels USING (doc_id)", 10) + " SELECT * FROM g",
        "chunks_lineitem": f"SELECT chunk_id, count(*) AS n, min(pos) AS first, max(pos) AS last, sum(l_orderkey)::BIGINT AS keys FROM (SELECT *, (pos - 1) // 1000 AS chunk_id FROM (SELECT l_orderkey, row_number() OVER (ORDER BY {', '.join(S.LINE_ORDER)}) AS pos FROM lineitem)) GROUP BY chunk_id",
        "labels_masked": _with("SELECT pos, chunk_id, y, y_obs FROM b"),
        "chunk_readiness": _with(f"SELECT chunk_id, count(*) AS n, count(*) FILTER (y_obs > 0) AS n_lab, count(*) FILTER (y_obs > 0) * 100.0 >= count(*) * {PERCENT}.0 AS ready FROM b GROUP BY chunk_id"),
        "two_stream_roles": _with("SELECT chunk_id, CASE WHEN pos % 2 = 0 THEN 'train' ELSE 'test' END AS role, count(*) AS n FROM b GROUP BY ALL"),
        "schedule_actions": "WITH a AS (SELECT unnest(range(1, 13)) AS arrival), x AS (SELECT arrival, 1 AS o, 'train' AS action, arrival - 1 AS chunk FROM a WHERE arrival > 1 UNION ALL SELECT arrival, 2, 'refine', arrival - 1 FROM a WHERE arrival > 7 UNION ALL SELECT arrival, 3, 'update', arrival - 1 FROM a WHERE arrival > 7 UNION ALL SELECT arrival, 4, 'classify', arrival FROM a WHERE arrival > 6) SELECT arrival, row_number() OVER (PARTITION BY arrival ORDER BY o) - 1 AS seq, action, chunk FROM x",
        "unlabelled_cap": _with(f"SELECT pos, chunk_id, y_obs FROM b QUALIFY y_obs > 0 OR row_number() OVER (PARTITION BY chunk_id, y_obs > 0 ORDER BY {sql_uniform(chr(39) + 'cap' + chr(39), 'pos')}, pos) <= 50"),
        "dispersion_by_cluster": _with(f"SELECT chunk_id, cluster_id, n, {rd('dispersion', 'mean_dispersion', 'weight')} FROM dsp"),
        "dissimilarity_counts": _with("SELECT pos, count(*) OVER (PARTITION BY chunk_id, cluster_id) - count(*) OVER (PARTITION BY chunk_id, cluster_id, y_obs) AS dc FROM b"),
        "impurity_measures": _with(f"SELECT chunk_id, cluster_id, n, adc, {rd('entropy', 'gini')}, round(adc * entropy + 0.0, 6) AS compound FROM imp"),
        "penalised_objective": _with("SELECT chunk_id, round(sum(dispersion) + 0.0, 6) AS dispersion, round(sum(dispersion * (1 + adc * entropy)) + 0.0, 6) AS objective FROM dsp JOIN imp USING (chunk_id, cluster_id) GROUP BY chunk_id"),
        "centroid_update": _with(f"SELECT chunk_id, cluster_id, n, {rmu} FROM cen"),
        "seed_quota": quota(kq(30)),
        "seed_quota_tight": quota(kq(9), 9),
        "seed_quota_equal": quota("30.0::DOUBLE / count(*) OVER (PARTITION BY chunk_id)"),
        "farthest_first_seeds": _with("SELECT * FROM (SELECT 1)").rsplit("\n", 1)[0] + f", {seeds} SELECT chunk_id, y_obs, seq, pos FROM f3",
        "synchronous_sweep": _with(f"SELECT chunk_id, pos, cluster_id FROM (SELECT b.chunk_id, b.pos, cen.cluster_id, round(({_d2('x', 'm')}) * (1 + entropy * (imp.n - coalesce(c, 0))), 9) AS cost FROM b JOIN cen USING (chunk_id) JOIN imp ON imp.chunk_id = cen.chunk_id AND imp.cluster_id = cen.cluster_id LEFT JOIN cnt ON cnt.chunk_id = cen.chunk_id AND cnt.cluster_id = cen.cluster_id AND cnt.y_obs = b.y_obs) QUALIFY row_number() OVER (PARTITION BY pos ORDER BY cost, cluster_id) = 1"),
        "micro_summaries": _with(f"SELECT chunk_id, mc_id, cluster_id, y, 0 AS group_pred, n, n_lab, {rmu} FROM mc"),
        "split_bound": _with("SELECT chunk_id, count(*) AS summaries, count(DISTINCT cluster_id) AS clusters, round(count(*) / count(DISTINCT cluster_id) + 0.0, 6) AS ratio FROM mc GROUP BY chunk_id"),
        "history_window": _with("SELECT target, origin, count(*) AS n, sum(n)::BIGINT AS rows FROM (SELECT chunk_id AS target, 'own' AS origin, n FROM mc UNION ALL SELECT t.chunk_id, 'history', mc.n FROM mc JOIN (SELECT DISTINCT chunk_id FROM mc) t ON mc.chunk_id BETWEEN t.chunk_id - 3 AND t.chunk_id - 1 WHERE n_lab > 0) GROUP BY ALL"),
        "micro_affinity": _with("SELECT chunk_id, i, j, round(k * n + 0.0, 6) AS w FROM edge"),
        "micro_affinity_squared": _with("SELECT chunk_id, i, j, round(k2 * n + 0.0, 6) AS w FROM edge"),
        "point_affinity": _with("SELECT chunk_id, i, j, round(k + 0.0, 6) AS w FROM edge"),
        "normalised_affinity": _with(f"SELECT chunk_id, i, j, {rd('s')} FROM nrm"),
        "spread_rounds": _with(f"SELECT chunk_id, mc_id, class, {rd('score')} FROM s3"),
        "spread_labels": _with("SELECT mc.chunk_id, mc.mc_id, y, CASE WHEN n_lab > 0 THEN y ELSE coalesce(class, 0) END AS label FROM mc LEFT JOIN (SELECT * FROM s3 QUALIFY row_number() OVER (PARTITION BY chunk_id, mc_id ORDER BY round(score, 9) DESC, class) = 1) z ON z.chunk_id = mc.chunk_id AND z.mc_id = mc.mc_id"),
        "score_single": _with(f"SELECT pos, model_id, class, {rd('score')} FROM sc WHERE model_id = chunk_id - 1"),
        "classify_sum": _with("SELECT * FROM vs"),
        "classify_majority": _with("SELECT * FROM vm"),
        "evolved_classes": _with("SELECT DISTINCT chunk_id, y AS class FROM mc WHERE n_lab > 0 AND chunk_id > 0 AND NOT EXISTS (SELECT 1 FROM mc o WHERE o.n_lab > 0 AND o.y = mc.y AND o.chunk_id BETWEEN mc.chunk_id - 3 AND mc.chunk_id - 1)"),
        "closest_pair": _with(f"SELECT chunk_id, i, j, {rd('dist')} FROM cp"),
        "merge_summaries": _with("SELECT chunk_id, CASE WHEN mc_id = j THEN i ELSE mc_id END AS mc_id, max(y) AS y, sum(n)::BIGINT AS n, sum(n_lab)::BIGINT AS n_lab, " + ", ".join(f"round(sum(m{j} * n) / sum(n) + 0.0, 6) AS mu{j}" for j in _X) + " FROM mc LEFT JOIN cp USING (chunk_id) GROUP BY chunk_id, CASE WHEN mc_id = j THEN i ELSE mc_id END"),
        "nn_accuracy": _with("SELECT * FROM nn"),
        "delete_poor": _with("SELECT mc.chunk_id, mc.mc_id, y FROM mc LEFT JOIN nn ON nn.model_id = mc.chunk_id AND nn.mc_id = mc.mc_id WHERE nn_seen IS NULL OR nn_hit >= nn_seen * 0.7"),
        "model_ranking": _with("SELECT chunk_id, model_id, round(a + 0.0, 6) AS accuracy, row_number() OVER (PARTITION BY chunk_id ORDER BY round(a, 9) DESC, model_id DESC) <= 2 AS kept FROM (SELECT own.chunk_id, model_id, avg((own.y = class)::INT::DOUBLE) AS a FROM own JOIN b USING (chunk_id, pos) WHERE y_obs > 0 GROUP BY ALL)"),
        "majority_class": _with("SELECT b.chunk_id, pos, y, m.y_obs AS y_hat FROM b JOIN (SELECT chunk_id, y_obs FROM (SELECT chunk_id, y_obs, count(*) AS c FROM b WHERE y_obs > 0 GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY chunk_id ORDER BY c DESC, y_obs) = 1) m ON m.chunk_id = b.chunk_id - 1"),
        "nearest_labelled": _with("SELECT p.chunk_id, p.pos, p.y, q.y_obs AS y_hat FROM b p JOIN b q ON q.chunk_id = p.chunk_id - 1 AND q.y_obs > 0 QUALIFY row_number() OVER (PARTITION BY p.pos ORDER BY round(" + dist_seed + ", 12), q.pos) = 1"),
        "horizon_frames": "SELECT tick, frame, row_number() OVER (PARTITION BY frame ORDER BY tick DESC) <= 3 AS kept FROM (SELECT tick, max(e) AS frame FROM (SELECT unnest(range(1, 101)) AS tick) t JOIN (SELECT unnest(range(0, 20)) AS e) x ON tick % (2 ** e)::BIGINT = 0 GROUP BY tick)",
        "chunk_accuracy": _with("SELECT chunk_id, n, round(accuracy + 0.0, 6) AS accuracy, round(1 - accuracy + 0.0, 6) AS error FROM acc"),
        "cumulative_accuracy": _with("SELECT chunk_id, round(sum(accuracy * n) OVER (ORDER BY chunk_id) / sum(n) OVER (ORDER BY chunk_id) + 0.0, 6) AS cumulative FROM acc"),
        "sliding_accuracy": _with("SELECT chunk_id, round(avg(accuracy) OVER (ORDER BY chunk_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) + 0.0, 6) AS sliding FROM acc"),
        "confusion": _with("SELECT y, y_hat, count(*) AS n FROM vs GROUP BY ALL"),
        "recall_by_class": _with("SELECT y, count(*) AS n, round(avg((y = y_hat)::INT::DOUBLE) + 0.0, 6) AS recall FROM vs GROUP BY y"),
        "purity": _with("SELECT chunk_id, round(sum(top) / sum(n) + 0.0, 6) AS purity FROM (SELECT chunk_id, cluster_id, max(c) AS top, sum(c) AS n FROM (SELECT chunk_id, cluster_id, y, count(*) AS c FROM b GROUP BY ALL) GROUP BY ALL) GROUP BY chunk_id"),
        "footprint": _with(f"SELECT chunk_id, count(*) * {8 * DIMS + 40} AS bytes FROM mc GROUP BY chunk_id"),
        "roc_points": _with(f"SELECT {rd('threshold', 'tpr', 'fpr')} FROM rp"),
        "auc": _with("SELECT round(sum((fpr - pf) * (tpr + pt) / 2) + 0.0, 6) AS auc FROM (SELECT *, lag(fpr, 1, 0) OVER (ORDER BY threshold DESC) AS pf, lag(tpr, 1, 0) OVER (ORDER BY threshold DESC) AS pt FROM rp)"),
        "unscaled_stream": f"WITH {S.sql_evolution(dims=4, scale='none')} SELECT {tail} FROM evo",
        "intrusion_stream": f"WITH {S.sql_intrusion()} SELECT pos, y, {', '.join(f'round(v{j} + 0.0, 6) AS v{j}' for j in range(len(S.INTRUSION)))} FROM itr",
        "report_words": _gain("SELECT list_distinct(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+')) AS ws, toxic AS y FROM (SELECT *, row_number() OVER (ORDER BY doc_id) AS pos FROM documents) LEFT JOIN labels USING (doc_id) WHERE toxic IS NOT NULL AND pos <= 300", 3) + " SELECT word, gain FROM g ORDER BY gain DESC, word LIMIT 1000",
        "report_rows": "SELECT row_number() OVER (ORDER BY doc_id) AS pos, len(list_distinct(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+'))) AS words, coalesce(quality + 1, 0)::INT AS y FROM documents LEFT JOIN labels USING (doc_id)",
        "tail_chunks": _with(f"SELECT chunk_id, count(*) AS n FROM b GROUP BY chunk_id HAVING count(*) = {SIZE}"),
        "full_labels": _with("SELECT chunk_id, count(*) AS labelled FROM b GROUP BY chunk_id"),
        "seed_fill": quota(kq(60), 60).rsplit("SELECT chunk_id, y_obs, n_lab", 1)[0] + "SELECT chunk_id, pos FROM (SELECT chunk_id, pos, row_number() OVER (PARTITION BY chunk_id ORDER BY " + sql_uniform("'seed'", "pos") + ", pos) AS r FROM b WHERE y_obs = 0) JOIN (SELECT chunk_id, sum(greatest(base + more - n_lab, 0)) AS short FROM qt GROUP BY chunk_id) USING (chunk_id) WHERE r <= short",
        "purity_test": _with("SELECT chunk_id, cluster_id, min(y_obs) = max(y_obs) AS pure FROM b GROUP BY ALL"),
        "cluster_advice": _with("SELECT chunk_id, c AS classes, greatest(8, c + 1) AS k, c * 2 AS low, c * 5 AS high FROM (SELECT chunk_id, count(DISTINCT y_obs) AS c FROM b WHERE y_obs > 0 GROUP BY chunk_id)"),
        "summary_bound": _with("SELECT chunk_id, n AS summaries, (c + 1) * 9 AS most, n <= (c + 1) * 9 AS within FROM (SELECT chunk_id, count(*) AS n, count(DISTINCT CASE WHEN y > 0 THEN y END) AS c FROM mc GROUP BY chunk_id)"),
        "normalised_affinity_row": _with("SELECT edge.chunk_id, edge.i, edge.j, round(k * n / d + 0.0, 6) AS s FROM edge JOIN deg ON deg.chunk_id = edge.chunk_id AND deg.i = edge.i"),
        "label_changes": _with("SELECT chunk_id, count(*) FILTER (p <> q) AS changed FROM (SELECT mc.chunk_id, " + ", ".join(f"CASE WHEN n_lab > 0 THEN y ELSE coalesce(z{k}.class, 0) END AS {c}" for k, c in ((2, "p"), (3, "q"))) + " FROM mc " + " ".join(f"LEFT JOIN (SELECT * FROM s{k} QUALIFY row_number() OVER (PARTITION BY chunk_id, mc_id ORDER BY round(score, 9) DESC, class) = 1) z{k} ON z{k}.chunk_id = mc.chunk_id AND z{k}.mc_id = mc.mc_id" for k in (2, 3)) + ") GROUP BY chunk_id"),
        "score_signed": _with("SELECT chunk_id, pos, round(v + 0.0, 6) AS value, CASE WHEN round(v, 9) >= 0 THEN 1 ELSE -1 END AS side FROM (SELECT chunk_id, pos, sum(CASE WHEN class > 5 THEN w ELSE -w END) / (sum(w) + 1e-12::DOUBLE) AS v FROM wt WHERE model_id = chunk_id - 1 GROUP BY ALL)"),
        "score_soft": _with(f"SELECT chunk_id, pos, class, round(sum(w * share) / (max(total) + 1e-12::DOUBLE) + 0.0, 6) AS score FROM (SELECT b.chunk_id, pos, mc.chunk_id AS model, mc.mc_id, exp(-sqrt({_d2('x', 'm')}) / {2 * SIGMA * SIGMA}::DOUBLE) * mc.n AS w, sum(exp(-sqrt({_d2('x', 'm')}) / {2 * SIGMA * SIGMA}::DOUBLE) * mc.n) OVER (PARTITION BY pos) AS total FROM b JOIN mc ON mc.chunk_id = b.chunk_id - 1 WHERE EXISTS (SELECT 1 FROM s3 WHERE s3.chunk_id = mc.chunk_id AND s3.mc_id = mc.mc_id)) r JOIN (SELECT chunk_id AS model, mc_id, class, score / sum(score) OVER (PARTITION BY chunk_id, mc_id) AS share FROM s3) z USING (model, mc_id) GROUP BY chunk_id, pos, class"),
        "inject": _with("SELECT e.chunk_id, m.k AS model_id, e.mc_id, e.y, e.n FROM (SELECT * FROM mc WHERE n_lab > 0 AND chunk_id > 0 AND NOT EXISTS (SELECT 1 FROM mc o WHERE o.n_lab > 0 AND o.y = mc.y AND o.chunk_id BETWEEN mc.chunk_id - 3 AND mc.chunk_id - 1)) e JOIN (SELECT DISTINCT chunk_id AS k FROM mc) m ON m.k BETWEEN e.chunk_id - 3 AND e.chunk_id - 1"),
        "horizon_difference": _with("SELECT cluster_id, coalesce(p.n, 0) - coalesce(q.n, 0) AS n, round(coalesce(p.s, 0) - coalesce(q.s, 0) + 0.0, 6) AS s FROM (SELECT cluster_id, count(*) AS n, sum(x1) AS s FROM b WHERE chunk_id < 3 GROUP BY ALL) p FULL JOIN (SELECT cluster_id, count(*) AS n, sum(x1) AS s FROM b WHERE chunk_id < 1 GROUP BY ALL) q USING (cluster_id)"),
        "auc_macro": _with("SELECT round(avg(a) + 0.0, 6) AS auc FROM (SELECT class, sum((fpr - pf) * (tpr + pt) / 2) AS a FROM (SELECT *, lag(fpr, 1, 0) OVER z AS pf, lag(tpr, 1, 0) OVER z AS pt FROM (SELECT class, score, sum(p) OVER v / sum(p) OVER (PARTITION BY class) AS tpr, sum(q) OVER v / sum(q) OVER (PARTITION BY class) AS fpr FROM (SELECT class, round(score, 4) AS score, count(*) FILTER (class = y) AS p, count(*) FILTER (class <> y) AS q FROM sc WHERE model_id = chunk_id - 1 GROUP BY class, round(score, 4)) WINDOW v AS (PARTITION BY class ORDER BY score DESC)) WINDOW z AS (PARTITION BY class ORDER BY score DESC)) GROUP BY class HAVING max(tpr) IS NOT NULL AND NOT isnan(max(tpr)) AND max(fpr) IS NOT NULL)"),
        "average_over_tasks": _with("SELECT chunk_id % 3 AS task, count(*) AS runs, round(avg(accuracy) + 0.0, 6) AS mean, round(stddev_samp(accuracy) + 0.0, 6) AS sd FROM acc GROUP BY 1"),
        "paired_gap": _with("SELECT chunk_id, round(avg((vs.y = vs.y_hat)::INT::DOUBLE) - avg((vm.y = vm.y_hat)::INT::DOUBLE) + 0.0, 6) AS gap FROM vs JOIN vm USING (chunk_id, pos) GROUP BY chunk_id"),
        "propagation_purity": _with("SELECT b.chunk_id, count(*) AS n, round(avg((label = b.y)::INT::DOUBLE) + 0.0, 6) AS agree FROM b JOIN (SELECT mc.chunk_id, mc.cluster_id, mc.y, CASE WHEN n_lab > 0 THEN y ELSE coalesce(class, 0) END AS label FROM mc LEFT JOIN (SELECT * FROM s3 QUALIFY row_number() OVER (PARTITION BY chunk_id, mc_id ORDER BY round(score, 9) DESC, class) = 1) z ON z.chunk_id = mc.chunk_id AND z.mc_id = mc.mc_id) l ON l.chunk_id = b.chunk_id AND l.cluster_id = b.cluster_id AND l.y = b.y_obs GROUP BY b.chunk_id"),
        "error_correlation": _with("SELECT class, round(share + 0.0, 6) AS share, round(delta + 0.0, 6) AS delta FROM (SELECT y AS class, count(DISTINCT pos) * 1.0::DOUBLE / sum(count(DISTINCT pos)) OVER () AS share FROM own GROUP BY y) LEFT JOIN (SELECT class, avg(r) AS delta FROM (SELECT p.y AS class, p.chunk_id - p.model_id AS m, q.chunk_id - q.model_id AS l, corr((p.y <> p.class)::INT::DOUBLE, (q.y <> q.class)::INT::DOUBLE) AS r FROM own p JOIN own q USING (pos) WHERE p.model_id <> q.model_id GROUP BY ALL) WHERE r IS NOT NULL AND NOT isnan(r) GROUP BY class) USING (class)"),
        "footprint_ratio": "SELECT dims, rows, (dims * 50 * 6)::BIGINT AS ensemble, round(dims * 50 * log2(rows), 6) AS horizon FROM (VALUES (1000, 144000), (34, 490000), (10, 250000)) v(dims, rows)",
        "accuracy_rollup": rolled("ROLLUP (y, chunk_id)"),
        "accuracy_cube": rolled("CUBE (y, chunk_id)"),
        "accuracy_sets": rolled("GROUPING SETS ((y), (chunk_id))"),
        "shared_classes": _with("SELECT chunk_id, y_obs AS class FROM b WHERE y_obs > 0 INTERSECT SELECT chunk_id + 1, y_obs FROM b WHERE y_obs > 0"),
        "vanished_classes": _with("SELECT * FROM (SELECT chunk_id + 1 AS chunk_id, y_obs AS class FROM b WHERE y_obs > 0 EXCEPT SELECT chunk_id, y_obs FROM b WHERE y_obs > 0) WHERE chunk_id IN (SELECT chunk_id FROM b WHERE y_obs > 0)"),
        "last_label": _with("SELECT p.chunk_id, p.pos, q.pos AS seen_at, q.y_obs AS seen FROM b p ASOF LEFT JOIN (SELECT * FROM b WHERE y_obs > 0) q ON p.chunk_id = q.chunk_id AND p.pos > q.pos"),
        "label_delays": "SELECT e.user_id, e.event_id, l.event_id AS label_id FROM events e JOIN events l ON e.user_id = l.user_id AND e.event_type <> 'purchase' AND l.event_type = 'purchase' AND epoch(l.ts)::BIGINT IS NOT NULL AND floor(epoch(l.ts)) > floor(epoch(e.ts)) AND floor(epoch(l.ts)) <= floor(epoch(e.ts)) + 21600",
        "windowed_counts": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL",
        "scaled_standard": f"WITH {S.sql_evolution(dims=4, scale='none')} SELECT pos, y, j, round((v - avg(v) OVER (PARTITION BY j)) / stddev_pop(v) OVER (PARTITION BY j) + 0.0, 6) AS v FROM evo",
        "entropy_udaf": _with("SELECT chunk_id, round(sum(-(c / n) * ln(c / n)) + 0.0, 6) AS entropy FROM (SELECT chunk_id, count(*) AS c, sum(count(*)) OVER (PARTITION BY chunk_id) AS n FROM b GROUP BY chunk_id, y_obs) GROUP BY chunk_id"),
        "frame_ticks": "SELECT tick, frame FROM (SELECT tick, frame, row_number() OVER (PARTITION BY frame ORDER BY tick DESC) AS r FROM (SELECT tick, max(e) AS frame FROM (SELECT unnest(range(1, 101)) AS tick) t JOIN (SELECT unnest(range(0, 20)) AS e) x ON tick % (2 ** e)::BIGINT = 0 GROUP BY tick)) WHERE r <= 3",
        "labelling_cost": "SELECT stream, percent::DOUBLE AS percent, sec::DOUBLE AS sec, (1000 * percent / 100 * sec)::DOUBLE AS cost FROM (VALUES ('intrusion', 10, 1), ('intrusion', 100, 1), ('report', 10, 60), ('report', 100, 60)) v(stream, percent, sec)",
        "improvement_bound": "SELECT gamma::DOUBLE AS gamma, members, round(1 / (1 + gamma::DOUBLE * gamma * (members - 1)), 6) AS bound, round(0.2::DOUBLE * (1 + gamma::DOUBLE * gamma * (members - 1)) / members, 6) AS error FROM (VALUES (0.5, 10), (0.5, 2), (0.0, 6), (0.1, 6), (1.0, 6)) v(gamma, members)",
        "injection_correlation": _with("SELECT grp, round(pairs + 0.0, 6) AS pairs, round(mean + 0.0, 6) AS mean FROM (SELECT p.chunk_id % 3 AS grp, avg((p.accuracy + q.accuracy) / 2) AS pairs FROM acc p JOIN acc q ON p.chunk_id % 3 = q.chunk_id % 3 AND p.chunk_id <> q.chunk_id GROUP BY 1) JOIN (SELECT chunk_id % 3 AS grp, avg(accuracy) AS mean FROM acc GROUP BY 1) USING (grp)"),
    }


def _gain(docs: str, least: int) -> str:
    """CTEs that end in g(word, df, gain) over docs(ws, y)."""
    return f"""WITH d AS ({docs}),
          t AS (SELECT count(*)::DOUBLE AS n, sum(y)::DOUBLE AS pos FROM d), w AS (SELECT word, count(*) AS df, sum(y)::DOUBLE AS hit FROM (SELECT y, unnest(ws) AS word FROM d) WHERE word <> '' GROUP BY word HAVING count(*) >= {least}),
          e AS (SELECT word, df, n, [pos, n - pos, hit, df - hit, pos - hit, n - pos - df + hit] AS v FROM w, t),
          g AS (SELECT word, df, round({_H("v[1]", "v[2]")} - df / n * {_H("v[3]", "v[4]")} - (1 - df / n) * {_H("v[5]", "v[6]")} + 0.0, 6) AS gain FROM e)"""


def _H(a: str, b: str) -> str:
    return f"(CASE WHEN {a} <= 0 OR {b} <= 0 THEN 0 ELSE -({a} / ({a} + {b})) * log2({a} / ({a} + {b})) - ({b} / ({a} + {b})) * log2({b} / ({a} + {b})) END)"

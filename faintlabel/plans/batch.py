"""Whole runs as Spark jobs.

Clustering needs nothing but its chunk, so the chunks of all streams are
clustered in parallel, a task each, and packed into a row. What depends on the
chunk before - voting, splitting, spreading, refining - is a fold over those
rows, in order within a stream key and in parallel across keys; it holds one
chunk, the ensemble and a few old summaries at a time. Parameter settings,
repetitions and tasks are stream keys, not loops.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import asdict, replace
from functools import partial
from itertools import groupby
from time import perf_counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import engine, horizon

PREDICTIONS = "stream_key string, method string, chunk_id long, pos long, y int, y_hat int, score double, classes array<int>, scores array<double>"
_PACKED = "stream_key string, chunk_id long, chunk binary"


def cluster_chunks(df: DataFrame, s: engine.Settings) -> DataFrame:
    """Rows (stream_key, chunk_id, pos, f, y, y_obs) with cluster_id, rounds and sweeps: one task per chunk."""

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos")
        x = np.stack(pdf["f"].to_numpy()).astype(float)
        at, trace = engine.cluster_chunk(x, pdf["y_obs"].to_numpy(int), pdf["pos"].to_numpy(int), s)
        return pdf[["stream_key", "chunk_id", "pos", "y", "y_obs"]].assign(cluster_id=at, em_rounds=len(trace), sweeps=max(t[1] for t in trace), objective=trace[-1][3], dispersion=trace[-1][4])

    df = df.select("stream_key", "chunk_id", "pos", "f", "y", "y_obs").repartition(_tasks(df.sparkSession), "stream_key", "chunk_id")
    return df.groupBy("stream_key", "chunk_id").applyInPandas(one, "stream_key string, chunk_id long, pos long, y int, y_obs int, cluster_id int, em_rounds int, sweeps int, objective double, dispersion double")


def _tasks(spark) -> int:
    """Tasks for work whose cost is not in its bytes: stated, since adaptive execution would join tasks of few bytes into one."""
    return max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))


def pack_chunks(df: DataFrame, settings: dict[str, engine.Settings], of: str | None) -> DataFrame:
    """(stream_key, chunk_id, chunk): the rows of each chunk, packed with what clustering made of its training rows, and the seconds that took.

    `of` is "chunk" for their clusters, "window" for the summaries of them and
    the training rows of the chunks before, `members` in all; None for neither.
    """
    shared = df.sparkSession.sparkContext.broadcast({k: asdict(v) for k, v in settings.items()})
    if of == "window":
        df = df.join(F.broadcast(_windows(df, settings)), ["stream_key", "chunk_id"])
    else:
        df = df.withColumn("at", F.col("chunk_id"))

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["chunk_id", "pos"])
        key, chunk = pdf["stream_key"].iloc[0], int(pdf["at"].iloc[0])
        s = engine.Settings(**shared.value[key])
        x, y, y_obs, pos = np.stack(pdf["f"].to_numpy()).astype(float), pdf["y"].to_numpy(int), pdf["y_obs"].to_numpy(int), pdf["pos"].to_numpy(int)
        made, began = None, perf_counter()
        train, _ = engine.roles(pos, s.protocol)
        if of and (y_obs[train] > 0).any():
            made = engine.cluster_chunk(x[train], y_obs[train], pos[train], s)[0]
            if of == "window":
                made = engine.summarise(x[train], y_obs[train], made, None, chunk, s)
        took, own = perf_counter() - began, pdf["chunk_id"].to_numpy() == chunk
        return pd.DataFrame({"stream_key": [key], "chunk_id": [chunk], "chunk": [pickle.dumps((x[own], y[own], y_obs[own], pos[own], made, took))]})

    return df.repartition(_tasks(df.sparkSession), "stream_key", "at").groupBy("stream_key", "at").applyInPandas(one, _PACKED)


def _windows(df: DataFrame, settings: dict[str, engine.Settings]) -> DataFrame:
    """(stream_key, chunk_id, at): for each chunk those whose window it is in, itself and the `members` - 1 that come after it in its stream."""
    members = F.create_map(*(F.lit(v) for k, s in settings.items() for v in (k, s.members)))
    w = Window.partitionBy("stream_key").orderBy("chunk_id").rowsBetween(0, max(s.members for s in settings.values()) - 1)
    chunks = df.select("stream_key", "chunk_id").distinct()
    return chunks.withColumn("after", F.collect_list("chunk_id").over(w)).select("stream_key", "chunk_id", F.explode(F.slice("after", F.lit(1), members[F.col("stream_key")])).alias("at"))


def _unpacked(frames: Iterator[pd.DataFrame]):
    """(key, chunk number, x, y, y_obs, pos, what clustering made or None, its seconds) of packed chunks."""
    for pdf in frames:
        for key, chunk, blob in zip(pdf["stream_key"], pdf["chunk_id"], pdf["chunk"], strict=True):
            yield (key, int(chunk), *pickle.loads(blob))


def _folded(df: DataFrame, settings: dict[str, engine.Settings], of: str | None, one_key, schema: str) -> DataFrame:
    """The frames that one_key(key, settings, chunks) yields for each stream key, whose chunks come in order."""
    spark = df.sparkSession
    if "stream_key" not in df.columns:
        df = df.crossJoin(F.broadcast(spark.createDataFrame([(k,) for k in settings], "stream_key string")))  # a row a setting
    shared = spark.sparkContext.broadcast({k: asdict(v) for k, v in settings.items()})
    packed = pack_chunks(df.select("stream_key", "chunk_id", "pos", "f", "y", "y_obs"), settings, of)

    def fold(frames):
        for key, chunks in groupby(_unpacked(frames), key=lambda c: c[0]):
            s = engine.Settings(**shared.value[key])
            yield from one_key(key, s, (c[1:] for c in chunks))

    # Keys are dealt out by number: by their hashes two long folds may be one task's.
    number = F.create_map(*(F.lit(v) for i, k in enumerate(settings) for v in (k, i)))
    tasks = min(_tasks(spark), len(settings))
    rows = packed.repartitionById(tasks, number[F.col("stream_key")] % tasks).sortWithinPartitions("stream_key", "chunk_id")
    return rows.mapInPandas(fold, schema)


def run(df: DataFrame, settings: dict[str, engine.Settings], method: str = "ensemble") -> DataFrame:
    """Predictions of a prequential run for each stream key in `settings`.

    df holds (chunk_id, pos, f, y, y_obs), and stream_key where keys have
    streams of their own; without it every key runs over the same rows. Class 0
    is unknown: such rows can be learnt from but are not predicted.
    """

    def one_key(key, s, chunks):
        for k, pos, y, classify in METHODS[method]((c[:-1] for c in chunks), s):
            guess, scores, classes = classify()
            # Shares of a row's classes, so that rows far from all summaries can be ranked with the others.
            scores = scores / np.maximum(scores.sum(1, keepdims=True), 1e-300)
            known = np.flatnonzero(y > 0)
            yield pd.DataFrame({"stream_key": key, "method": method, "chunk_id": k, "pos": pos[known], "y": y[known], "y_hat": guess[known], "score": scores.max(1)[known], "classes": [classes.astype(np.int32)] * len(known), "scores": list(scores[known])})

    return _folded(df, settings, CLUSTERED.get(method), one_key, PREDICTIONS)


def times(df: DataFrame, settings: dict[str, engine.Settings], method: str = "ensemble") -> DataFrame:
    """(stream_key, method, rows, tested, train_s, test_s): seconds of the tasks that learn and that classify.

    Learning includes the seconds that the tasks of the chunks took for their clusters.
    """

    def one_key(key, s, chunks):
        seen, made_s = [0], [0.0]

        def counted():
            for *c, took in chunks:
                seen[0] += len(c[1])
                made_s[0] += took
                yield tuple(c)

        tested, test_s, began = 0, 0.0, perf_counter()
        for _, pos, _, classify in METHODS[method](counted(), s):
            t = perf_counter()
            classify()
            test_s += perf_counter() - t
            tested += len(pos)
        yield pd.DataFrame({"stream_key": [key], "method": [method], "rows": [seen[0]], "tested": [tested], "train_s": [made_s[0] + perf_counter() - began - test_s], "test_s": [test_s]})

    return _folded(df, settings, CLUSTERED.get(method), one_key, "stream_key string, method string, rows long, tested long, train_s double, test_s double")


def audit(df: DataFrame, settings: dict[str, engine.Settings]) -> DataFrame:
    """engine.audit for each stream key: a row per chunk and class that is new there."""
    names = ["chunk_id", "class", "share", "single_before", "single_after", "ensemble_before", "ensemble_after", "bound", "held"]

    def one_key(key, s, chunks):
        rows = list(engine.audit((c[:-1] for c in chunks), s))
        if rows:
            yield pd.DataFrame(rows, columns=names).assign(stream_key=key)[["stream_key", *names]]

    return _folded(df, settings, "chunk", one_key, "stream_key string, chunk_id long, class int, share double, single_before double, single_after double, ensemble_before double, ensemble_after double, bound double, held boolean")


def _labelled_only(chunks, s):
    """Learns from the labelled rows alone."""
    state = engine.State()
    for k, x, y, y_obs, pos, _ in chunks:
        train, test = engine.roles(pos, s.protocol)
        if state.models and k >= s.warmup:
            yield k, pos[test], y[test], partial(engine.vote, x[test], state.models, s)
        lab = train & (y_obs > 0)
        state = engine.step(state, x[lab], y_obs[lab], pos[lab], None, s)


def _pooled(chunks, s):
    """One model that holds the summaries of the last `members` chunks together."""
    state = engine.State()
    for k, x, y, y_obs, pos, at in chunks:
        train, test = engine.roles(pos, s.protocol)
        if state.models and k >= s.warmup:
            one = engine.Model(0, *(np.concatenate([getattr(m, f) for m in state.models[-s.members :]]) for f in ("n", "n_lab", "y", "mu")))
            yield k, pos[test], y[test], partial(engine.vote, x[test], [one], s)
        state = engine.step(state, x[train], y_obs[train], pos[train], at, replace(s, refine=False))


def _long_window(chunks, s):
    """One model of K clusters from the training rows of the last `members` chunks, helped by labelled summaries of earlier ones."""
    held, past, model = [], [], None
    for k, x, y, y_obs, pos, raw in chunks:
        train, test = engine.roles(pos, s.protocol)
        if model is not None and k >= s.warmup:
            yield k, pos[test], y[test], partial(engine.vote, x[test], [model], s)
        held = [*held, (x[train], y_obs[train], pos[train])][-s.members :]
        if any((h[1] > 0).any() for h in held):
            if raw is None:  # not made ahead
                xs, ys, ps = (np.concatenate([h[i] for h in held]) for i in range(3))
                raw = engine.summarise(xs, ys, engine.cluster_chunk(xs, ys, ps, s)[0], None, k, s)
            model = engine.propagate(raw, past[: -s.members] if len(past) > s.members else [], s)
            past = [*past, raw][-(s.members + s.history) :]


def _waiting(chunks, s):
    """Waits until the labels gathered are as many as a chunk has rows, then learns a supervised model from them."""
    held, state = [], engine.State()
    for k, x, y, y_obs, pos, _ in chunks:
        train, test = engine.roles(pos, s.protocol)
        if state.models and k >= s.warmup:
            yield k, pos[test], y[test], partial(engine.vote, x[test], state.models, s)
        lab = train & (y_obs > 0)
        held.append((x[lab], y_obs[lab], pos[lab]))
        if sum(len(h[0]) for h in held) >= s.size:
            xs, ys, ps = (np.concatenate([h[i] for h in held]) for i in range(3))
            state, held = engine.step(state, xs, ys, ps, None, s), []


METHODS = {
    "ensemble": engine.run_stream,
    "horizon": horizon.run_horizon,
    "labelled_only": _labelled_only,
    "pooled": _pooled,
    "long_window": _long_window,
    "waiting": _waiting,
    "no_propagation": lambda c, s: engine.run_stream(c, replace(s, propagate=False)),
    "no_refinement": lambda c, s: engine.run_stream(c, replace(s, refine=False)),
    "no_ensemble": lambda c, s: engine.run_stream(c, replace(s, members=1)),
    "plain_kmeans": lambda c, s: engine.run_stream(((*r[:-1], None) for r in c), replace(s, penalised=False)),
}
#: Methods that take the clusters of a chunk, or the summaries of a window, as the settings have them.
CLUSTERED = {m: "chunk" for m in ("ensemble", "pooled", "no_propagation", "no_refinement", "no_ensemble")} | {"long_window": "window"}


def compare(df: DataFrame, settings: dict[str, engine.Settings], methods: list[str]) -> DataFrame:
    """Predictions of several methods over the same rows."""
    out = [run(df, settings, m) for m in methods]
    for o in out[1:]:
        out[0] = out[0].unionByName(o)
    return out[0]


def cumulative_accuracy(pred: DataFrame) -> DataFrame:
    per = pred.groupBy("stream_key", "method", "chunk_id").agg(F.count("*").alias("n"), F.sum((F.col("y") == F.col("y_hat")).cast("long")).alias("hit"))
    w = Window.partitionBy("stream_key", "method").orderBy("chunk_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return per.select("stream_key", "method", "chunk_id", "n", (F.col("hit") / F.col("n")).alias("accuracy"), (F.sum("hit").over(w) / F.sum("n").over(w)).alias("cumulative"))

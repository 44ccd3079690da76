"""Streams: predicted and exact profiles with keyed state, windows, late data, joins, sinks and model swaps."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from uuid import uuid4

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from profilespark.baselines.incremental import IncrementalExact
from profilespark.functions.correlation import unit
from profilespark.models import NetRegistry, Registry
from profilespark.net.train import predict_examples
from profilespark.operators.motifs import model_matrix, predict_block, predict_windows
from profilespark.session import shared_dir
from profilespark.sizing import NetSpec


def source(spark: SparkSession, path: str, schema, files_per_batch: int = 1, only: str | None = None) -> DataFrame:
    """Files of a folder (or those named ``only``) as a stream; times without zone become timestamps, as watermarks need."""
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch)
    rows = (reader.option("pathGlobFilter", only) if only else reader).parquet(path)
    for name, kind in rows.dtypes:
        if kind == "timestamp_ntz":
            rows = rows.withColumn(name, F.col(name).cast("timestamp"))
    return rows


def table_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as a stream: the files of its folder, or the one file that it is."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(place).isFile():
        return source(spark, sf_dir, schema, only=f"{name}.parquet")
    return source(spark, path, schema)


def replay(series: DataFrame, parts: int = 4) -> DataFrame:
    """A stored series as a stream of ``parts`` files, each with places from all over: arrival is out of order."""
    path = f"{shared_dir(series.sparkSession)}/replay-{uuid4().hex}"
    series.repartition(parts, F.xxhash64("pos")).write.parquet(path)
    return source(series.sparkSession, path, series.schema)


def in_turn(parts: list[DataFrame]) -> DataFrame:
    """A stream whose batches are ``parts``, one after another: files are stored with times in that order."""
    spark, base = parts[0].sparkSession, f"{shared_dir(parts[0].sparkSession)}/turns-{uuid4().hex}"
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    fs = path(base).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    for number, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{base}/{number}")
        for f in fs.listStatus(path(f"{base}/{number}")):
            fs.setTimes(f.getPath(), 1_700_000_000_000 + 10_000 * number, -1)
    return source(spark, f"{base}/*", parts[0].schema)


def write_batches(batch: DataFrame, number: int, path: str) -> None:
    """A sink that may run again: a batch replaces its own folder and no other."""
    batch.write.mode("overwrite").parquet(f"{path}/batch={number:09d}")


def drain(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int, str], None] = write_batches, schema=None) -> DataFrame:
    """Run a stream over what its source holds now, and read what came out: all batches, or the last one of ``complete``.

    ``schema`` is that of what ``each`` writes, if it differs from the stream's."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid4().hex}"
    query = (
        stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(lambda b, i: each(b, i, f"{base}/out")).start()
    )
    query.awaitTermination()
    drain.progress = [p for p in query.recentProgress]
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{base}/out")
    fs = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    folders = sorted(str(f.getPath()) for f in fs.listStatus(hadoop)) if fs.exists(hadoop) else []
    if not folders:
        return spark.createDataFrame([], schema or stream.schema)
    return spark.read.schema(schema or stream.schema).parquet(*(folders[-1:] if mode == "complete" else folders))


# Keyed state

STATE = "next long, tail binary, places binary, waiting binary"
#: Places that a missing value is waited for: a value so far beyond a gap ends the wait.
PATIENCE = 1 << 16


class Line:
    """A series as it arrives: the place that comes next, the values kept before it, and those still ahead of a gap.

    A missing place is given up once a place ``patience`` beyond it has come, or when the key's timeout passes; what follows the gap
    is a new stretch, and no window spans two stretches. So state is bounded by what is kept and ``patience`` values. Places that
    have been passed, and repeated ones, are ignored. A series that begins after ``begin`` begins with a gap.
    """

    def __init__(self, state: GroupState, begin: int = 0):
        self.next, tail, places, waiting = state.get if state.exists else (begin, b"", b"", b"")
        self.tail = np.frombuffer(tail, float)
        self.ahead = dict(zip(np.frombuffer(places, np.int64).tolist(), np.frombuffer(waiting, float).tolist()))

    def take(self, frames: Iterator[pd.DataFrame], patience: int, flush: bool = False) -> list[tuple[int, np.ndarray, int]]:
        """Stretches (first place, values, how many of them were kept from before) that can be worked on now."""
        for f in frames:
            self.ahead.update((int(p), float(v)) for p, v in zip(f["pos"], f["value"]) if p >= self.next)
        out, kept = [], self.tail
        while True:
            new = []
            while self.next in self.ahead:
                new.append(self.ahead.pop(self.next))
                self.next += 1
            if new:
                x = np.concatenate([kept, new])
                out.append((self.next - len(x), x, len(kept)))
                self.tail = x
            if not self.ahead or not (flush or max(self.ahead) - self.next >= patience):
                return out
            self.next, kept = min(self.ahead), np.zeros(0)

    def keep(self, state: GroupState, n: int | None, late: int | None, seen: float | None = None) -> None:
        """Store the line with its last ``n`` values (all for None), and set the timeout that ends a wait."""
        tail = self.tail if n is None else self.tail[len(self.tail) - min(n, len(self.tail)) :]
        places = np.array(sorted(self.ahead), np.int64)
        state.update((self.next, tail.tobytes(), places.tobytes(), np.array([self.ahead[p] for p in places.tolist()], float).tobytes()))
        if late is not None and self.ahead:
            state.setTimeoutTimestamp(max(int(seen or 0), state.getCurrentWatermarkMs()) + late)


def keyed(stream: DataFrame, step: Callable, schema: str, patience: int, late: str | None, kept: int | None, extra: str = "", begin: int = 0) -> DataFrame:
    """``step(name, stretches, memory, flush)`` over the lines of ``stream(series_id, pos, value)``, with ``kept`` values of state.

    With ``late`` the stream also has ``ts``: the watermark then ends the wait for a missing value by event time. ``step``
    yields frames; ``memory`` is a dict of bytes that is stored with the line if ``extra`` names columns.
    """
    names = [c.split()[0] for c in extra.split(", ") if c]
    delay = None if late is None else int(pd.Timedelta(late).total_seconds() * 1000)

    def work(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        flush, stored = state.hasTimedOut, state.get if state.exists else None
        memory = dict(zip(names, stored[4:])) if stored else dict.fromkeys(names)
        line, frames = Line(_Short(state), begin), [] if flush else list(frames)
        seen = max((f["ts"].max().timestamp() * 1000 for f in frames if late is not None and len(f)), default=None)
        yield from step(key[0], line, line.take(iter(frames), patience, flush), memory)
        line.keep(_Longer(state, [memory[n] for n in names]), kept, delay, seen)

    timeout = GroupStateTimeout.NoTimeout if late is None else GroupStateTimeout.EventTimeTimeout
    source_ = stream if late is None else stream.withWatermark("ts", late)
    return source_.groupBy("series_id").applyInPandasWithState(work, schema, STATE + (", " + extra if extra else ""), "append", timeout)


class _Short:
    """The line's part of a state that holds more."""

    def __init__(self, state: GroupState):
        self.exists, self.get = state.exists, state.get[:4] if state.exists else None


class _Longer:
    """A state that stores further columns with the line."""

    def __init__(self, state: GroupState, more: list):
        self.state, self.more = state, more

    def update(self, row: tuple) -> None:
        self.state.update((*row, *self.more))

    def setTimeoutTimestamp(self, at: int) -> None:
        self.state.setTimeoutTimestamp(at)

    def getCurrentWatermarkMs(self) -> int:
        return self.state.getCurrentWatermarkMs()


def new_windows(first: int, x: np.ndarray, old: int, m: int) -> tuple[np.ndarray, np.ndarray]:
    """(starts, windows) of a stretch that end in its new values."""
    if len(x) < m:
        return np.zeros(0, np.int64), np.zeros((0, m))
    at = np.arange(max(0, old - m + 1), len(x) - m + 1)
    return first + at, np.lib.stride_tricks.sliding_window_view(x, m)[at]


def stream_windows(stream: DataFrame, m: int, hop: int = 1, patience: int = PATIENCE, late: str | None = None, begin: int = 0) -> DataFrame:
    """(series_id, start, w) of every window as it is completed, or of those at every ``hop``-th place. State per series is m - 1 values and
    what waits behind a gap.

    Raw values are all that is kept, so a model can be swapped without touching state.
    """

    def step(name: str, line: Line, stretches: list, memory: dict) -> Iterator[pd.DataFrame]:
        for first, x, old in stretches:
            starts, w = new_windows(first, x, old, m)
            take = starts % hop == 0
            if take.any():
                yield pd.DataFrame({"series_id": name, "start": starts[take], "w": [r.tolist() for r in w[take]]})

    return keyed(stream, step, "series_id string, start long, w array<double>", patience, late, m - 1, begin=begin)


def stream_profile(stream: DataFrame, model: DataFrame, m: int, patience: int = PATIENCE, late: str | None = None) -> DataFrame:
    """(series_id, start, corr, best_rank) of a stream with a motif model: bounded time and memory for each value."""
    return with_motifs(stream_windows(stream, m, 1, patience, late), model)


def with_motifs(windows_: DataFrame, model: DataFrame) -> DataFrame:
    rows = windows_.withColumn("key", F.to_json(F.struct("series_id", "start")))
    return predict_windows(rows, model, "key").select(
        F.get_json_object("key", "$.series_id").alias("series_id"), F.get_json_object("key", "$.start").cast("long").alias("start"), "corr", "best_rank"
    )


def stream_net(stream: DataFrame, spec: NetSpec, weights: dict[str, np.ndarray], patience: int = PATIENCE, late: str | None = None) -> DataFrame:
    """(series_id, start, corr) of a stream with the network, on disjoint inputs: each gives J S values once its last value has come.

    State per series is J S + M - 2 values, whatever the weights; work per value is constant.
    """
    return with_net(stream_windows(stream, spec.win_len, spec.n_out, patience, late), spec, weights)


def with_net(windows_: DataFrame, spec: NetSpec, weights: dict[str, np.ndarray]) -> DataFrame:
    preds = predict_examples(windows_.withColumnRenamed("w", "x"), spec, weights)
    rows = preds.select("series_id", "start", F.posexplode("preds").alias("o", "corr"))
    return rows.select("series_id", (F.col("start") + F.col("o")).alias("start"), "corr")


def stream_exact(stream: DataFrame, m: int, exclusion: int, patience: int = PATIENCE, late: str | None = None) -> DataFrame:
    """The exact baseline: state holds all values of a stretch and work for each value grows with them. History begins anew after a gap."""

    def step(name: str, line: Line, stretches: list, memory: dict) -> Iterator[pd.DataFrame]:
        for first, x, old in stretches:
            exact = IncrementalExact(m, exclusion, x[:old])
            rows = [r for v in x[old:] if (r := exact.add(v))]
            if rows:
                start, corr, nn = (np.array(c) for c in zip(*rows))
                yield pd.DataFrame({"series_id": name, "start": first + start, "corr": corr, "nn_start": first + nn})

    return keyed(stream, step, "series_id string, start long, corr double, nn_start long", patience, late, None)


def stream_detections(stream: DataFrame, model: DataFrame, m: int, threshold: float, gap: int = 1, patience: int = PATIENCE, late: str | None = None) -> DataFrame:
    """(series_id, start, end, peak, n): runs of firing windows, neighbours at most ``gap`` apart, as soon as a window further on closes them.

    State is the line and one open run for each series. A run that is still open when the stream ends has not come out.
    """
    matrix = model_matrix(model).reshape(-1, m)
    shared = stream.sparkSession.sparkContext.broadcast((matrix, unit(matrix)))

    def step(name: str, line: Line, stretches: list, memory: dict) -> Iterator[pd.DataFrame]:
        run = np.frombuffer(memory["run"], float).tolist() if memory["run"] else []
        closed = []
        for first, x, old in stretches:
            starts, w = new_windows(first, x, old, m)
            best = predict_block(w, *shared.value)[0]
            for at, value in zip(starts.tolist(), best.tolist()):
                if run and at - run[1] > gap:
                    closed.append(run)
                    run = []
                if value >= threshold:
                    run = [run[0], at, max(run[2], value), run[3] + 1] if run else [at, at, value, 1]
        memory["run"] = np.array(run, float).tobytes()
        if closed:
            start, end, peak, n = zip(*closed)
            yield pd.DataFrame({"series_id": name, "start": np.array(start, np.int64), "end": np.array(end, np.int64), "peak": peak, "n": np.array(n, np.int64)})

    return keyed(stream, step, "series_id string, start long, end long, peak double, n long", patience, late, m - 1, "run binary")


def state_bytes(stream: DataFrame, kept: int | None, patience: int = PATIENCE) -> DataFrame:
    """(series_id, place, bytes) after each batch: the bytes of values that a method with ``kept`` values of state holds (all for None)."""

    def step(name: str, line: Line, stretches: list, memory: dict) -> Iterator[pd.DataFrame]:
        held = len(line.tail) if kept is None else min(kept, len(line.tail))
        yield pd.DataFrame({"series_id": [name], "place": [line.next], "bytes": [8 * (held + 2 * len(line.ahead))]})

    return keyed(stream, step, "series_id string, place long, bytes long", patience, None, kept)


def batched(stream: DataFrame, every: int) -> DataFrame:
    """Decisions once every ``every`` values: the largest value of each block of windows, for streams already predicted."""
    return stream.groupBy("series_id", F.floor(F.col("start") / every).alias("block")).agg(F.max("corr").alias("corr"))


def swap_net_sink(registry: NetRegistry) -> Callable[[DataFrame, int, str], None]:
    """The same for networks: all versions of a registry have one shape, so what state holds fits each of them."""

    def each(batch: DataFrame, number: int, path: str) -> None:
        version = registry.active_version()
        write_batches(with_net(batch, *registry.load(version)).withColumn("version", F.lit(version)), number, path)

    return each


def swap_sink(registry: Registry) -> Callable[[DataFrame, int, str], None]:
    """A sink that predicts each micro-batch of windows with the version that is active when the batch begins."""

    def each(batch: DataFrame, number: int, path: str) -> None:
        version = registry.active_version()
        rows = batch.withColumn("key", F.to_json(F.struct("series_id", "start")))
        out = predict_windows(rows, registry.load(version), "key").withColumn("version", F.lit(version))
        write_batches(out, number, path)

    return each


# Event time


def windowed_counts(stream: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    s = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("s.start").alias("start"), "n")


def deduplicated(stream: DataFrame, key: str, late: str = "30 days") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def near_in_time(left: DataFrame, right: DataFrame, minutes: int, late: str = "2 hours") -> DataFrame:
    """Pairs whose right side lies within ``minutes`` after the left; watermarks on both sides let state go.

    Time slots give the join an equality, so state is spread over partitions; a left row stands in its slot and the next.
    """
    size = minutes * 60
    slot = lambda c: F.floor(F.unix_seconds(c) / size)
    a = left.select(F.col("event_id").alias("a"), F.col("ts").alias("at")).withWatermark("at", late)
    a = a.withColumn("sa", F.explode(F.array(slot(F.col("at")), slot(F.col("at")) + 1)))
    b = right.select(F.col("event_id").alias("b"), F.col("ts").alias("bt")).withWatermark("bt", late).withColumn("sb", slot(F.col("bt")))
    return a.join(b, F.expr(f"sa = sb AND bt >= at AND bt <= at + INTERVAL {minutes} MINUTES")).select("a", "b")

"""Streaming queries with the SQL that gives the same rows in one go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark import queries as batch
from profilespark.models import NetRegistry
from profilespark.net.layers import fixed
from profilespark.net.train import predict_net
from profilespark.sources import series as src
from profilespark.streaming import stream as st

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return register


@query("SELECT event_type, count(*) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS total FROM events GROUP BY 1")
def src_stream_file(spark: SparkSession, sf: str) -> DataFrame:
    e = st.table_stream(spark, sf, "events")
    return st.drain(e.groupBy("event_type").agg(F.count("*").alias("n"), F.sum(src.cents(F.col("value"))).alias("total")), "complete")


@query("SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def st_tumble(spark: SparkSession, sf: str) -> DataFrame:
    out = st.drain(st.windowed_counts(st.table_stream(spark, sf, "events"), "1 hour"), "complete")
    return out.withColumn("start", F.date_format("start", "yyyy-MM-dd HH"))


@query("SELECT strftime(s, '%Y-%m-%d %H') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS s FROM events) GROUP BY 1, 2")
def st_slide(spark: SparkSession, sf: str) -> DataFrame:
    out = st.drain(st.windowed_counts(st.table_stream(spark, sf, "events"), "2 hours", "1 hour"), "complete")
    return out.withColumn("start", F.date_format("start", "yyyy-MM-dd HH"))


@query("""SELECT user_id, epoch_us(min(ts))::BIGINT AS start, count(*) AS n FROM (SELECT *, sum(g) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (
  SELECT *, coalesce((ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOURS)::INT, 1) AS g FROM events)) GROUP BY user_id, s""")
def st_session(spark: SparkSession, sf: str) -> DataFrame:
    out = st.drain(st.sessions(st.table_stream(spark, sf, "events"), "6 hours"), "complete")
    return out.withColumn("start", F.unix_micros("start"))


@query("SELECT event_id, user_id FROM events")
def st_dedup(spark: SparkSession, sf: str) -> DataFrame:
    """Every event arrives twice; each comes out once."""
    e = st.table_stream(spark, sf, "events")
    return st.drain(st.deduplicated(e.unionByName(st.table_stream(spark, sf, "events")), "event_id").select("event_id", "user_id"))


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.event_type = 'error' AND b.event_type = 'click' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 10 MINUTES")
def join_interval_stream(spark: SparkSession, sf: str) -> DataFrame:
    left = st.table_stream(spark, sf, "events").filter("event_type = 'error'")
    right = st.table_stream(spark, sf, "events").filter("event_type = 'click'")
    return st.drain(st.near_in_time(left, right, 10))


@query(f"WITH RECURSIVE {batch._MODEL}, {batch.win_sql('w', 'hourly', batch.M)} {batch.predict_sql(batch.M, 'w')}")
def st_state(spark: SparkSession, sf: str) -> DataFrame:
    """The predicted profile of the hourly series as a stream that arrives out of order, equal to the batch answer."""
    return st.drain(st.stream_profile(st.replay(src.hourly(spark, sf)), batch._model(spark, sf), batch.M))


@query(f"WITH {batch.HOURLY}, {batch._ALL} SELECT series_id, start, corr, nn_start FROM ({batch.best_sql(batch.M, 'w', 'w', f'a.start - b.start > {batch.EXCL}')})")
def st_exact(spark: SparkSession, sf: str) -> DataFrame:
    """The exact baseline on the same stream."""
    return st.drain(st.stream_exact(st.replay(src.hourly(spark, sf)), batch.M, batch.EXCL))


@query(f"WITH RECURSIVE {batch._MODEL}, {batch.win_sql('w', 'hourly', batch.M)}, p AS ({batch.predict_sql(batch.M, 'w')}) SELECT series_id, start // 24 AS block, max(corr) AS corr FROM p GROUP BY 1, 2")
def st_decisions(spark: SparkSession, sf: str) -> DataFrame:
    """One decision a day instead of one an hour."""
    return st.batched(st_state(spark, sf), 24)


@query("SELECT event_id, value FROM events WHERE value >= 150")
def sink_foreach(spark: SparkSession, sf: str) -> DataFrame:
    """Batches written twice, as after a failure: nothing is doubled."""

    def twice(b: DataFrame, number: int, path: str) -> None:
        st.write_batches(b, number, path)
        st.write_batches(b, number, path)

    return st.drain(st.table_stream(spark, sf, "events").filter("value >= 150").select("event_id", "value"), each=twice)


@query("SELECT event_id, user_id FROM events")
def sink_parquet(spark: SparkSession, sf: str) -> DataFrame:
    """The file sink with its own commit log, read back."""
    from uuid import uuid4

    from profilespark.session import shared_dir

    base = f"{shared_dir(spark)}/sink-{uuid4().hex}"
    e = st.table_stream(spark, sf, "events").select("event_id", "user_id")
    e.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(e.schema).parquet(f"{base}/out")


@query("""WITH h AS (SELECT date_trunc('hour', ts) AS s, count(*) AS n FROM events GROUP BY 1) SELECT strftime(s, '%Y-%m-%d %H') AS start, n FROM h WHERE s + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 2 HOURS FROM events)""")
def st_watermark(spark: SparkSession, sf: str) -> DataFrame:
    """Hours that the watermark has closed come out once and for all; later ones wait."""
    e = st.table_stream(spark, sf, "events").withWatermark("ts", "2 hours")
    closed = e.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH").alias("start"), "n")
    return st.drain(closed)


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def sink_memory(spark: SparkSession, sf: str) -> DataFrame:
    """The driver's memory sink, for small results."""
    from uuid import uuid4

    name = f"mem_{uuid4().hex}"
    q = st.table_stream(spark, sf, "events").groupBy("event_type").agg(F.count("*").alias("n")).writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


@query("SELECT count(*) AS written FROM events")
def sink_noop(spark: SparkSession, sf: str) -> DataFrame:
    """A stream run to the end without an output, for rates; the rows that its progress reports."""
    from uuid import uuid4

    from profilespark.session import shared_dir

    e = st.table_stream(spark, sf, "events").select("event_id", "value")
    q = e.writeStream.format("noop").option("checkpointLocation", f"{shared_dir(spark)}/noop-{uuid4().hex}").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.createDataFrame([(sum(int(p["numInputRows"]) for p in q.recentProgress),)], "written long")


_N = "(SELECT count(*) FROM events)"


@query(f"SELECT (event_id % {_N} + {_N}) % {_N} AS value, count(*)::INT AS seen FROM events WHERE event_id IS NOT NULL GROUP BY 1")
def src_rate(spark: SparkSession, sf: str) -> DataFrame:
    """The rate source of numbered rows, run for one batch of as many rows as there are events: each replays the events of its number, and they are counted by value."""
    events = src.read(spark, sf, "events").select("event_id")
    n = max(1, events.count())
    numbered = events.filter("event_id IS NOT NULL").groupBy(F.pmod("event_id", F.lit(n)).alias("value")).agg(F.count("*").cast("int").alias("times"))
    rate = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", n).option("numPartitions", 4).load()
    return st.drain(rate.select("value").join(numbered, "value")).groupBy("value").agg(F.sum("times").cast("int").alias("seen"))


_LATE = "(SELECT max(ts) - INTERVAL 2 HOURS FROM events)"


@query(f"""WITH h AS (SELECT date_trunc('hour', ts) AS s, count(*) AS n FROM events GROUP BY 1)
SELECT strftime(s, '%Y-%m-%d %H') AS start, n + CASE WHEN s + INTERVAL 1 HOUR > {_LATE} THEN n ELSE 0 END AS n FROM h""")
def st_late(spark: SparkSession, sf: str) -> DataFrame:
    """All events arrive a second time, later than the watermark allows: hours that it has closed count the first time only, later ones both.

    The last count of each hour is what an updating sink would hold."""
    events = src.read(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    # The watermark of a batch holds from the next one on, so a batch that counts nothing lies between.
    turns = (events, events.orderBy(F.desc("ts")).limit(1), events)
    stream = st.in_turn([d.withColumn("part", F.lit(k)) for k, d in enumerate(turns)])
    hours = stream.withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.sum((F.col("part") != 1).cast("int")).alias("n"))
    counted = st.drain(hours.select(F.date_format("w.start", "yyyy-MM-dd HH").alias("start"), "n"), "update")
    return counted.groupBy("start").agg(F.max("n").alias("n"))


def _fixed_net_sql(m: int, n_out: int, win_len: int, slope: float, steps: float, of: str) -> str:
    """The fixed network of ``layers.fixed`` as SQL: the mean of the positive part of each input's first window, z-normalised."""
    return f"""i AS (SELECT series_id, pos AS start, w, list_sum(w) / {m} AS mu, sqrt(list_inner_product(w, w) / {m} - (list_sum(w) / {m}) * (list_sum(w) / {m})) AS sd FROM (
  SELECT series_id, pos, list(value::DOUBLE) OVER (PARTITION BY series_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {m - 1} FOLLOWING) AS w,
         count(*) OVER (PARTITION BY series_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {win_len - 1} FOLLOWING) AS n FROM {of}) WHERE n = {win_len} AND pos % {n_out} = 0),
r AS (SELECT *, list_sum(list_transform(w, lambda v: greatest(0.0, CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0.0 END))) / {m} AS mean FROM i)
SELECT series_id, start + o AS start, round(1 / (1 + exp(-({slope} * mean + {steps} * o))), 4) AS corr FROM r, (SELECT unnest(range(0, {n_out})) AS o)"""


_NET = batch.SPEC
_NET_SQL = f"WITH {batch.HOURLY}, " + _fixed_net_sql(_NET.M, _NET.n_out, _NET.win_len, -0.8, 0.01, "hourly")


@query(_NET_SQL)
def net_predict(spark: SparkSession, sf: str) -> DataFrame:
    """The network itself with weights by a rule that SQL can repeat, over the hourly series in one go."""
    out = predict_net(src.hourly(spark, sf), _NET, fixed(_NET, -0.8, 0.01), tile_len=128)
    return out.select("series_id", "start", F.round("corr", 4).alias("corr"))


@query(_NET_SQL)
def stream_net(spark: SparkSession, sf: str) -> DataFrame:
    """The same network on the series as a stream that arrives out of order: state is J S + M - 2 values."""
    out = st.stream_net(st.replay(src.hourly(spark, sf)), _NET, fixed(_NET, -0.8, 0.01))
    return st.drain(out.select("series_id", "start", F.round("corr", 4).alias("corr")))


@query(_NET_SQL.replace("start + o AS start,", "start + o AS start, 2 AS version,"))
def net_swap(spark: SparkSession, sf: str) -> DataFrame:
    """Network weights published while a stream waits are the ones that it predicts with."""
    from uuid import uuid4

    from profilespark.session import shared_dir

    registry = NetRegistry(spark, f"{shared_dir(spark)}/nets-{uuid4().hex}")
    registry.publish(_NET, fixed(_NET, 0.3, 0.0), 1)
    registry.publish(_NET, fixed(_NET, -0.8, 0.01), 2)
    windows = st.stream_windows(st.replay(src.hourly(spark, sf)), _NET.win_len, _NET.n_out)
    each, schema = st.swap_net_sink(registry), "series_id string, start long, corr double, version int"
    return st.drain(windows, each=each, schema=schema).select("series_id", "start", "version", F.round("corr", 4).alias("corr"))


_GAPPED = f"g AS (SELECT series_id, pos, value, sum(cut) OVER (PARTITION BY series_id ORDER BY pos) AS part FROM (SELECT *, coalesce((pos - lag(pos) OVER (PARTITION BY series_id ORDER BY pos) > 1)::INT, 0) AS cut FROM hourly WHERE pos >= 30 AND pos NOT IN (200, 201, 333)))"


@query(f"""WITH {batch.HOURLY}, {_GAPPED} SELECT series_id, pos AS start, list_sum(w) AS total FROM (
  SELECT series_id, pos, list(value::DOUBLE) OVER (PARTITION BY series_id, part ORDER BY pos ROWS BETWEEN CURRENT ROW AND {batch.M - 1} FOLLOWING) AS w FROM g) WHERE len(w) = {batch.M}""")
def st_gap(spark: SparkSession, sf: str) -> DataFrame:
    """A series that begins late and loses values: each gap is given up after 40 further places, and windows stay within stretches."""
    s = src.hourly(spark, sf).filter((F.col("pos") >= 30) & ~F.col("pos").isin(200, 201, 333))
    turns = [s.filter(F.floor((F.col("pos") + F.col("pos") % 7) / 100) == k) for k in range(8)]
    w = st.stream_windows(st.in_turn(turns), batch.M, patience=40)
    return st.drain(w).select("series_id", "start", F.aggregate("w", F.lit(0.0), lambda a, x: a + x).alias("total"))


@query(f"""WITH RECURSIVE {batch._MODEL}, {batch.win_sql('w', 'hourly', batch.M)}, prof AS ({batch.predict_sql(batch.M, 'w')}), {batch._DETECT.replace('0.6', '0.5')}
SELECT * FROM runs WHERE (SELECT max(start) FROM prof) - "end" > 1""")
def stream_detect(spark: SparkSession, sf: str) -> DataFrame:
    """Runs of detections as the stream closes them."""
    return st.drain(st.stream_detections(st.replay(src.hourly(spark, sf)), batch._model(spark, sf), batch.M, 0.5))


@query(f"WITH {batch.HOURLY} SELECT 'model' AS method, series_id, 8 * ({batch.M} - 1) AS bytes FROM hourly GROUP BY series_id UNION ALL SELECT 'network', series_id, 8 * ({_NET.win_len} - 1) FROM hourly GROUP BY series_id UNION ALL SELECT 'exact', series_id, 8 * count(*) FROM hourly GROUP BY series_id")
def stream_state(spark: SparkSession, sf: str) -> DataFrame:
    """Bytes of state for each series when the stream has ended: fixed for models, all of history for exact upkeep."""
    out = None
    for method, kept in (("model", batch.M - 1), ("network", _NET.win_len - 1), ("exact", None)):
        sizes = st.drain(st.state_bytes(st.replay(src.hourly(spark, sf)), kept))
        part = sizes.groupBy("series_id").agg(F.max_by("bytes", "place").alias("bytes")).select(F.lit(method).alias("method"), "series_id", "bytes")
        out = part if out is None else out.unionByName(part)
    return out

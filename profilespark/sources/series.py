"""Series from tables: (series_id, pos, value), pos dense from 0, value scaled to an integer."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EPOCH = "2024-01-01"
#: Points of a chunk when gaps are filled; no row stands for more than this.
CHUNK = 1 << 16


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def to_series(df: DataFrame, series_id: Column, pos: Column, value: Column) -> DataFrame:
    """One value for each (series_id, pos), summed; ``pos`` comes from arithmetic on a time or number, so
    aggregation is partial before the shuffle and no series is ever ordered in one task."""
    return df.groupBy(series_id.cast("string").alias("series_id"), pos.cast("long").alias("pos")).agg(F.sum(value).cast("long").alias("value"))


def ranked_series(df: DataFrame, series_id: Column, order: list[Column], value: Column) -> DataFrame:
    """Values in the given order within each id, for many short series; one long series should use to_series."""
    w = Window.partitionBy("series_id").orderBy(*order)
    return df.withColumn("series_id", series_id.cast("string")).select("series_id", (F.row_number().over(w) - 1).cast("long").alias("pos"), value.cast("long").alias("value"))


def densify(series: DataFrame, policy: str = "zero", last: int | None = None) -> DataFrame:
    """Every place from 0 to the last one: ``zero``, ``ffill`` or ``linear`` fill gaps; ``split`` starts a new series after each.

    Places are made chunk by chunk, so that one long series is filled by many tasks. ``last`` extends all series to it.
    """
    if policy == "split":
        w = Window.partitionBy("series_id").orderBy("pos")
        cutting = series.withColumn("gap", (F.col("pos") - F.lag("pos").over(w) > 1).cast("int"))
        numbered = cutting.withColumn("part", F.sum(F.coalesce("gap", F.lit(0))).over(w))
        first = Window.partitionBy("series_id", "part").orderBy("pos")
        return numbered.select(F.concat_ws("#", "series_id", "part").alias("series_id"), (F.row_number().over(first) - 1).cast("long").alias("pos"), "value")
    ends = series.groupBy("series_id").agg(F.max("pos").alias("end"))
    end = F.col("end") if last is None else F.lit(last)
    chunks = ends.select("series_id", end.cast("long").alias("end")).withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.floor(F.col("end") / CHUNK))))
    places = chunks.select("series_id", F.explode(F.sequence(F.col("chunk") * CHUNK, F.least("end", F.col("chunk") * CHUNK + CHUNK - 1))).alias("pos"))
    # Spark takes the size of places for that of the chunks they are made from, and would broadcast them.
    full = places.hint("merge").join(series, ["series_id", "pos"], "left")
    if policy == "zero":
        return full.withColumn("value", F.coalesce("value", F.lit(0).cast("long")))
    before = Window.partitionBy("series_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    if policy == "ffill":
        return full.withColumn("value", F.last("value", ignorenulls=True).over(before))
    if policy != "linear":
        raise ValueError(policy)
    after = Window.partitionBy("series_id").orderBy("pos").rowsBetween(0, Window.unboundedFollowing)
    known = F.when(F.col("value").isNotNull(), F.struct("pos", "value"))
    full = full.withColumn("p", F.last(known, ignorenulls=True).over(before)).withColumn("q", F.first(known, ignorenulls=True).over(after))
    line = F.col("p.value") + F.expr("(q.value - p.value) * (pos - p.pos) div nullif(q.pos - p.pos, 0)")
    return full.select("series_id", "pos", F.coalesce("value", line, "p.value", "q.value").alias("value"))


def hours(ts: str = "ts") -> Column:
    return F.expr(f"timestampdiff(HOUR, TIMESTAMP_NTZ'{EPOCH} 00:00:00', {ts})")


def days(date: str, first: str) -> Column:
    return F.expr(f"timestampdiff(DAY, TIMESTAMP_NTZ'{first} 00:00:00', {date})")


def hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S1: cents per hour of all events."""
    return densify(to_series(read(spark, sf_dir, "events"), F.lit("hourly"), hours(), cents(F.col("value"))), last=719)


def ticks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S2: one value per event."""
    return read(spark, sf_dir, "events").select(F.lit("tick").alias("series_id"), F.col("event_id").alias("pos"), cents(F.col("value")).alias("value"))


def per_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S3: a short series for each user."""
    return ranked_series(read(spark, sf_dir, "events"), F.col("user_id"), [F.col("ts"), F.col("event_id")], cents(F.col("value")))


def ship_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S4: quantity shipped per day."""
    return densify(to_series(read(spark, sf_dir, "lineitem"), F.lit("ship"), days("l_shipdate", "1995-01-02"), F.col("l_quantity").cast("long")))


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S5: a series of word lengths for each document."""
    docs = read(spark, sf_dir, "documents")
    tokens = F.filter(F.split("text", "[ \\t\\n\\r]+"), lambda t: t != "")
    return docs.select(F.col("doc_id").cast("string").alias("series_id"), F.posexplode(tokens).alias("pos", "token")).select("series_id", F.col("pos").cast("long").alias("pos"), F.char_length("token").cast("long").alias("value"))


STATION_DAYS = 2499


def station_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S7 without the days on which a supplier ships nothing."""
    return to_series(read(spark, sf_dir, "lineitem"), F.col("l_suppkey"), days("l_shipdate", "1995-01-02"), F.col("l_quantity").cast("long")).filter(F.col("pos").between(0, STATION_DAYS - 1))


def stations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S7: daily quantity of each supplier."""
    return densify(to_series(read(spark, sf_dir, "lineitem"), F.col("l_suppkey"), days("l_shipdate", "1995-01-02"), F.col("l_quantity").cast("long")), last=STATION_DAYS - 1)


def planted(spark: SparkSession, sf_dir: str, train: int = 480, noise: int = 700) -> DataFrame:
    """S8: an asymmetric daily wave plus S1 rescaled to a mean of ``noise`` over the training part."""
    s1 = hourly(spark, sf_dir)
    mean = s1.filter(F.col("pos") < train).agg(F.expr(f"sum(value) div {train}").alias("mean"))
    h = F.col("pos") % 24
    wave = F.when(h < 18, h * 250).otherwise((24 - h) * 750)
    return s1.join(F.broadcast(mean)).select(F.lit("planted").alias("series_id"), "pos", (wave + F.expr(f"value * {noise} div mean")).alias("value"))


def order_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S9: orders per day."""
    return densify(to_series(read(spark, sf_dir, "orders"), F.lit("orders"), days("o_orderdate", "1995-01-01"), F.lit(1)), last=2404)


def typed_hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S10: S1 for each event type."""
    return densify(to_series(read(spark, sf_dir, "events"), F.col("event_type"), hours(), cents(F.col("value"))), last=719)


def roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S11: word lengths of each conversation with the speaker's role as label."""
    turns = read(spark, sf_dir, "conversations")
    tokens = turns.select(F.col("conv_id").cast("string").alias("series_id"), "turn", "role", F.posexplode(F.filter(F.split("text", "[ \\t\\n\\r]+"), lambda t: t != "")).alias("i", "token"))
    w = Window.partitionBy("series_id").orderBy("turn", "role", "i")
    return tokens.select("series_id", (F.row_number().over(w) - 1).cast("long").alias("pos"), F.char_length("token").cast("long").alias("value"), F.col("role").alias("label"))


def tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S12: lengths of the tags of each page."""
    found = F.regexp_extract_all("html", F.lit("<([^<>]*)>"), 1)
    return read(spark, sf_dir, "pages").select(F.col("page_id").cast("string").alias("series_id"), F.posexplode(found).alias("pos", "tag")).select("series_id", F.col("pos").cast("long").alias("pos"), F.char_length("tag").cast("long").alias("value"))

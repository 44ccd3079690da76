"""Queries for each method, with DuckDB SQL that gives the same rows from the same tables."""

from __future__ import annotations

import re
from bisect import bisect_left
from collections.abc import Iterator

import ahocorasick
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark import measures, models, sizing
from profilespark.apps import detect as apps
from profilespark.baselines import classic
from profilespark.functions.correlation import corr, corr_sql, corr_to_dist
from profilespark.net import scheme
from profilespark.operators import motifs, profile, tiles
from profilespark.operators.ranking import ntiles
from profilespark.sizing import NetSpec
from profilespark.sources import series as src

M, TRAIN, EXCL, D = 24, 480, 12, 0.5
M_DAYS = 72
QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return register


# Shared SQL

HOURLY = """hourly AS (SELECT 'hourly' AS series_id, p.pos, coalesce(v.value, 0)::BIGINT AS value FROM (SELECT unnest(range(0, 720)) AS pos) p
  LEFT JOIN (SELECT date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS pos, sum(round(value * 100)::BIGINT)::BIGINT AS value FROM events GROUP BY 1) v USING (pos))"""


def win_sql(name: str, of: str, m: int, where: str = "true") -> str:
    return f"""{name} AS (SELECT *, list_sum(w) AS s, sqrt({m} * list_inner_product(w, w) - list_sum(w) * list_sum(w)) AS d FROM (
  SELECT series_id, pos AS start, list(value::DOUBLE) OVER (PARTITION BY series_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {m - 1} FOLLOWING) AS w FROM {of} WHERE {where}) WHERE len(w) = {m})"""


def pair_sql(m: int, a: str = "a", b: str = "b") -> str:
    return f"round(CASE WHEN {a}.d > 0 AND {b}.d > 0 THEN ({m} * list_inner_product({a}.w, {b}.w) - {a}.s * {b}.s) / ({a}.d * {b}.d) ELSE 0.0 END, 6)"


def best_sql(m: int, q: str, r: str, where: str = "true") -> str:
    return f"""SELECT series_id, start, corr, nn_series, nn_start FROM (
  SELECT a.series_id, a.start, {pair_sql(m)} AS corr, b.series_id AS nn_series, b.start AS nn_start,
         row_number() OVER (PARTITION BY a.series_id, a.start ORDER BY {pair_sql(m)} DESC, b.series_id, b.start) AS k FROM {q} a JOIN {r} b ON {where}) WHERE k = 1"""


PLANTED = (
    HOURLY
    + f""", planted AS (SELECT 'planted' AS series_id, pos, (CASE WHEN pos % 24 < 18 THEN 250 * (pos % 24) ELSE 750 * (24 - pos % 24) END
  + value * 700 // (SELECT sum(value) // {TRAIN} FROM hourly WHERE pos < {TRAIN}))::BIGINT AS value FROM hourly)"""
)
SHIP = """ship AS (SELECT 'ship' AS series_id, p.pos, coalesce(v.value, 0)::BIGINT AS value FROM (SELECT unnest(range(0, (SELECT max(date_diff('day', TIMESTAMP '1995-01-02', l_shipdate)) + 1 FROM lineitem))) AS pos) p
  LEFT JOIN (SELECT date_diff('day', TIMESTAMP '1995-01-02', l_shipdate) AS pos, sum(l_quantity::BIGINT)::BIGINT AS value FROM lineitem GROUP BY 1) v USING (pos))"""
WORDS = r"""words AS (SELECT doc_id::VARCHAR AS series_id, i - 1 AS pos, length(t)::BIGINT AS value FROM (
  SELECT doc_id, unnest(ts) AS t, generate_subscripts(ts, 1) AS i FROM (SELECT doc_id, list_filter(regexp_split_to_array(text, '[ \t\n\r]+'), lambda t: t <> '') AS ts FROM documents)))"""


# Series


@query(f"WITH {HOURLY} SELECT series_id, pos, value FROM hourly")
def series_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return src.hourly(spark, sf)


@query(f"WITH {SHIP} SELECT series_id, pos, value FROM ship")
def series_ship_days(spark: SparkSession, sf: str) -> DataFrame:
    return src.ship_days(spark, sf)


@query(f"WITH {WORDS} SELECT series_id, pos, value FROM words")
def series_words(spark: SparkSession, sf: str) -> DataFrame:
    return src.words(spark, sf)


@query("SELECT user_id::VARCHAR AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS pos, round(value * 100)::BIGINT AS value FROM events")
def series_users(spark: SparkSession, sf: str) -> DataFrame:
    return src.per_user(spark, sf)


@query(f"WITH {PLANTED} SELECT series_id, pos, value FROM planted")
def series_planted(spark: SparkSession, sf: str) -> DataFrame:
    return src.planted(spark, sf)


@query("""WITH v AS (SELECT l_suppkey::VARCHAR AS series_id, date_diff('day', TIMESTAMP '1995-01-02', l_shipdate) AS pos, sum(l_quantity::BIGINT)::BIGINT AS value FROM lineitem GROUP BY 1, 2)
SELECT s.series_id, p.pos, coalesce(v.value, 0)::BIGINT AS value FROM (SELECT DISTINCT series_id FROM v) s CROSS JOIN (SELECT unnest(range(0, 2499)) AS pos) p LEFT JOIN v ON v.series_id = s.series_id AND v.pos = p.pos""")
def series_stations(spark: SparkSession, sf: str) -> DataFrame:
    return src.stations(spark, sf)


@query("""WITH t AS (SELECT page_id, regexp_extract_all(html, '<([^<>]*)>', 1) AS ts FROM pages)
SELECT page_id::VARCHAR AS series_id, i - 1 AS pos, length(t)::BIGINT AS value FROM (SELECT page_id, unnest(ts) AS t, generate_subscripts(ts, 1) AS i FROM t)""")
def series_tags(spark: SparkSession, sf: str) -> DataFrame:
    return src.tags(spark, sf)


_SPARSE = "sparse AS (SELECT event_type AS series_id, date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS pos, sum(round(value * 100)::BIGINT)::BIGINT AS value FROM events GROUP BY 1, 2)"


def _sparse(spark: SparkSession, sf: str) -> DataFrame:
    return src.to_series(src.read(spark, sf, "events"), F.col("event_type"), src.hours(), src.cents(F.col("value")))


@query(f"""WITH {_SPARSE}, g AS (SELECT series_id, unnest(range(0, max(pos) + 1)) AS pos FROM sparse GROUP BY series_id)
SELECT g.series_id, g.pos, last_value(value IGNORE NULLS) OVER (PARTITION BY g.series_id ORDER BY g.pos ROWS UNBOUNDED PRECEDING) AS value FROM g LEFT JOIN sparse s ON s.series_id = g.series_id AND s.pos = g.pos""")
def densify_hours(spark: SparkSession, sf: str) -> DataFrame:
    return src.densify(_sparse(spark, sf), "ffill")


@query(f"""WITH {_SPARSE}, c AS (SELECT *, coalesce((pos - lag(pos) OVER (PARTITION BY series_id ORDER BY pos) > 1)::INT, 0) AS g FROM sparse),
p AS (SELECT *, sum(g) OVER (PARTITION BY series_id ORDER BY pos) AS part FROM c)
SELECT series_id || '#' || part AS series_id, row_number() OVER (PARTITION BY series_id, part ORDER BY pos) - 1 AS pos, value FROM p""")
def densify_split(spark: SparkSession, sf: str) -> DataFrame:
    return src.densify(_sparse(spark, sf), "split")


# Windows


@query(f"""WITH {HOURLY} SELECT series_id, pos // 128 AS chunk, min(pos) AS base_pos, len(any_value(vals)) AS n, list_sum(any_value(vals)) AS total FROM (
  SELECT h.series_id, h.pos, (SELECT list(value::DOUBLE ORDER BY x.pos) FROM hourly x WHERE x.pos >= (h.pos // 128) * 128 AND x.pos < (h.pos // 128 + 1) * 128 + {M - 1}) AS vals FROM hourly h) GROUP BY 1, 2""")
def tiles_hourly(spark: SparkSession, sf: str) -> DataFrame:
    t = tiles.tile(src.hourly(spark, sf), M, 128)
    return t.select("series_id", "chunk", "base_pos", F.size("vals").cast("long").alias("n"), F.aggregate("vals", F.lit(0.0), lambda a, x: a + x).alias("total"))


@query(f"""WITH {HOURLY} SELECT * FROM (SELECT series_id, pos AS start, (sum(value) OVER f)::BIGINT AS sx, (sum(value * value) OVER f)::BIGINT AS sxx, count(*) OVER f AS n FROM hourly
  WINDOW f AS (ORDER BY pos ROWS BETWEEN CURRENT ROW AND {M - 1} FOLLOWING)) WHERE n = {M}""".replace("SELECT * FROM", "SELECT series_id, start, sx, sxx FROM"))
def window_moments(spark: SparkSession, sf: str) -> DataFrame:
    return tiles.window_moments(src.hourly(spark, sf), M)


VEC = "vec AS (SELECT vec_id, list_transform(embedding, lambda x: round(x::DOUBLE * 10000)) AS w FROM embeddings)"


def _vectors(spark: SparkSession, sf: str) -> DataFrame:
    return src.read(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.round(x.cast("double") * 10000, 0)).alias("w"))


@query(f"""WITH {VEC}, z AS (SELECT vec_id, w, list_sum(w) AS s, sqrt(64 * list_inner_product(w, w) - list_sum(w) * list_sum(w)) AS d FROM vec)
SELECT vec_id, round((64 * w[1] - s) / d, 6) AS z_first, round((64 * w[64] - s) / d, 6) AS z_last, round(list_max(list_transform(w, lambda x: (64 * x - s) / d)), 6) AS z_max FROM z""")
def znorm_vectors(spark: SparkSession, sf: str) -> DataFrame:
    z = tiles.znorm(_vectors(spark, sf))
    return z.select("vec_id", F.round(F.col("w")[0], 6).alias("z_first"), F.round(F.col("w")[63], 6).alias("z_last"), F.round(F.array_max("w"), 6).alias("z_max"))


@query(f"""WITH {VEC} SELECT a.vec_id, round({corr_sql('a.w', 'b.w', 64)}, 6) AS corr, round(sqrt(128.0 * greatest(1 - {corr_sql('a.w', 'b.w', 64)}, 0)), 5) AS dist FROM vec a JOIN vec b ON b.vec_id = a.vec_id + 1""")
def corr_pairs(spark: SparkSession, sf: str) -> DataFrame:
    v = _vectors(spark, sf)
    pairs = v.join(v.select((F.col("vec_id") - 1).alias("vec_id"), F.col("w").alias("x")), "vec_id")
    c = corr(F.col("w"), F.col("x"))
    return pairs.select("vec_id", F.round(c, 6).alias("corr"), F.round(corr_to_dist(c, 64), 5).alias("dist"))


# Profiles


def _train(spark: SparkSession, sf: str) -> DataFrame:
    return src.hourly(spark, sf).filter(F.col("pos") < TRAIN)


def _test(spark: SparkSession, sf: str) -> DataFrame:
    return src.hourly(spark, sf).filter(F.col("pos") >= TRAIN)


_ALL, _TR, _TE = win_sql("w", "hourly", M), win_sql("r", "hourly", M, f"pos < {TRAIN}"), win_sql("q", "hourly", M, f"pos >= {TRAIN}")


@query(f"WITH {HOURLY}, {_ALL} {best_sql(M, 'w', 'w', f'abs(a.start - b.start) > {EXCL}')}")
def self_profile_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return profile.self_profile(src.hourly(spark, sf), M)


@query(f"WITH {HOURLY}, {_ALL} SELECT *, round(sqrt({2 * M}.0 * greatest(1 - corr, 0)), 6) AS dist FROM ({best_sql(M, 'w', 'w', f'abs(a.start - b.start) > {EXCL}')})")
def self_profile_grid(spark: SparkSession, sf: str) -> DataFrame:
    """The same by the grid of tile groups that large series take."""
    return profile.with_distance(profile.self_profile(src.hourly(spark, sf), M, tile_len=128, groups=3), M)


@query(f"WITH {HOURLY}, {_TR}, {_TE} {best_sql(M, 'q', 'r')}")
def cross_profile_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return profile.cross_profile(_test(spark, sf), _train(spark, sf), M)


@query(SQL["cross_profile_hourly"])
def cross_profile_grid(spark: SparkSession, sf: str) -> DataFrame:
    return profile.cross_profile(_test(spark, sf), _train(spark, sf), M, tile_len=64, broadcast=False, groups=(2, 3))


@query(SQL["cross_profile_hourly"])
def brute_profile_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return classic.brute_profile(_test(spark, sf), _train(spark, sf), M)


@query(f"WITH {HOURLY}, {_ALL} {best_sql(M, 'w', 'w', f'a.start - b.start > {EXCL} AND a.start >= {TRAIN}')}")
def oracle_causal_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return profile.oracle_profile(_train(spark, sf), _test(spark, sf), M, "causal")


@query(f"WITH {HOURLY}, {_ALL} {best_sql(M, 'w', 'w', f'abs(a.start - b.start) > {EXCL} AND a.start >= {TRAIN}')}")
def oracle_full_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return profile.oracle_profile(_train(spark, sf), _test(spark, sf), M, "full")


# Motifs

K = 40


def greedy_sql(k: int, d: float, m: int = M) -> str:
    """Recursive text of the greedy choice over ``ranked(rn, series_id, start, w, z, score)``."""
    return f"""greedy AS (
  SELECT 0::BIGINT AS rn, []::DOUBLE[][] AS kept, false AS taken
  UNION ALL
  SELECT g.rn + 1, CASE WHEN coalesce(list_max(list_transform(g.kept, lambda y: list_inner_product(y, c.z) / {m})), -2) <= {d} THEN list_append(g.kept, c.z) ELSE g.kept END,
         coalesce(list_max(list_transform(g.kept, lambda y: list_inner_product(y, c.z) / {m})), -2) <= {d}
  FROM greedy g JOIN ranked c ON c.rn = g.rn + 1 WHERE len(g.kept) < {k}),
model AS (SELECT (row_number() OVER (ORDER BY c.rn) - 1)::INT AS rank, c.series_id, c.start, c.w, c.s, c.d, c.score FROM greedy g JOIN ranked c ON c.rn = g.rn WHERE g.taken)"""


_RANKED = f"""tp AS ({best_sql(M, 'r', 'r', f'abs(a.start - b.start) > {EXCL}')}),
ranked AS (SELECT row_number() OVER (ORDER BY tp.corr DESC, r.series_id, r.start) AS rn, r.series_id, r.start, r.w, r.s, r.d, tp.corr AS score, list_transform(r.w, lambda x: ({M} * x - r.s) / r.d) AS z FROM r JOIN tp USING (series_id, start))"""
_MODEL = f"{HOURLY}, {_TR}, {_TE}, {_RANKED}, {greedy_sql(K, D)}"


def _model(spark: SparkSession, sf: str, k: int = K, d: float = D, block: int = 64) -> DataFrame:
    train = _train(spark, sf)
    return motifs.train_motifs(train, profile.self_profile(train, M), M, k, d, block)


def _shown(model: DataFrame) -> DataFrame:
    return model.select("rank", "series_id", "start", F.aggregate("w", F.lit(0.0), lambda a, x: a + x).alias("total"), "score")


@query(f"WITH RECURSIVE {_MODEL} SELECT rank, series_id, start, list_sum(w) AS total, score FROM model")
def motifs_train_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(_model(spark, sf))


@query(f"WITH RECURSIVE {HOURLY}, {_TR}, {_RANKED}, {greedy_sql(20, 0.35)} SELECT rank, series_id, start, list_sum(w) AS total, score FROM model")
def motifs_train_strict(spark: SparkSession, sf: str) -> DataFrame:
    """The variant with a lower threshold, which keeps windows further apart."""
    return _shown(_model(spark, sf, 20, 0.35, 7))


@query(f"WITH RECURSIVE {_MODEL} SELECT rank, series_id, start, list_sum(w) AS total, score FROM model WHERE rank < 10")
def motifs_truncate(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(motifs.truncate(_model(spark, sf), max_bytes=10 * M * 8 + 5, m=M))


@query(f"""WITH RECURSIVE {_MODEL} SELECT rank, series_id, start, list_sum(w) AS total, score FROM model UNION ALL
SELECT ((SELECT max(rank) + 1 FROM model) + row_number() OVER (ORDER BY start) - 1)::INT, series_id, start, list_sum(w), NULL FROM q WHERE start % 48 = 0""")
def motifs_append(spark: SparkSession, sf: str) -> DataFrame:
    extra = tiles.windows(_test(spark, sf), M, 48)
    return _shown(motifs.append(_model(spark, sf), extra))


@query(f"WITH RECURSIVE {_MODEL} SELECT q.series_id, q.start FROM q WHERE NOT EXISTS (SELECT 1 FROM model b WHERE ({M} * list_inner_product(q.w, b.w) - q.s * b.s) / (q.d * b.d) > {D})")
def motifs_diverse(spark: SparkSession, sf: str) -> DataFrame:
    return motifs.is_diverse(tiles.windows(_test(spark, sf), M), _model(spark, sf), D).select("series_id", "start")


def predict_sql(m: int, q: str) -> str:
    return f"""SELECT series_id, start, corr, rank AS best_rank FROM (SELECT a.series_id, a.start, {pair_sql(m)} AS corr, b.rank,
  row_number() OVER (PARTITION BY a.series_id, a.start ORDER BY {pair_sql(m)} DESC, b.rank) AS k FROM {q} a CROSS JOIN model b) WHERE k = 1"""


@query(f"WITH RECURSIVE {_MODEL} {predict_sql(M, 'q')}")
def motifs_predict_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return motifs.predict_motifs(_test(spark, sf), _model(spark, sf), M)


@query(f"WITH RECURSIVE {_MODEL} SELECT series_id, start, (corr >= 0.4)::INT AS fired FROM ({predict_sql(M, 'q')})")
def motifs_early_stop(spark: SparkSession, sf: str) -> DataFrame:
    out = motifs.predict_motifs(_test(spark, sf), _model(spark, sf), M, stop_at=0.4)
    return out.select("series_id", "start", (F.col("corr") >= 0.4).cast("int").alias("fired"))


@query(f"WITH {VEC} SELECT vec_id, corr, r AS best_rank FROM (SELECT a.vec_id, round({corr_sql('a.w', 'b.w', 64)}, 6) AS corr, (b.vec_id // 25)::INT AS r, row_number() OVER (PARTITION BY a.vec_id ORDER BY round({corr_sql('a.w', 'b.w', 64)}, 6) DESC, b.vec_id) AS k FROM vec a JOIN vec b ON b.vec_id % 25 = 0) WHERE k = 1")
def motifs_predict_vectors(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors that are windows already, against a model of every 25th (the model is a parameter, all vectors are predicted)."""
    v = _vectors(spark, sf)
    model = v.filter("vec_id % 25 = 0").select((F.col("vec_id") / 25).cast("int").alias("rank"), "w")
    return motifs.predict_windows(v, model, "vec_id")


@query(f"WITH {HOURLY} SELECT 'hourly' AS series_id, pos AS start, -1.0::DOUBLE AS corr, -1 AS best_rank FROM hourly WHERE pos + {M} <= (SELECT count(*) FROM hourly)")
def motifs_empty_model(spark: SparkSession, sf: str) -> DataFrame:
    from profilespark.schemas import MODEL

    return motifs.predict_motifs(src.hourly(spark, sf), spark.createDataFrame([], MODEL), M)


@query("""SELECT 1""".replace("1", "(row_number() OVER (ORDER BY pos) - 1)::BIGINT AS pos, value FROM (WITH " + HOURLY + " SELECT pos, value FROM hourly WHERE pos % 3 = 0)"))
def net_downsample(spark: SparkSession, sf: str) -> DataFrame:
    return scheme.downsampled(src.hourly(spark, sf), 3).select("pos", "value")


# Network scheme

SPEC = NetSpec(M=M, J=8, S=4, width=0.0625)
_IN = SPEC.win_len


@query(f"""WITH {HOURLY} SELECT series_id, pos AS start, len(x) AS n, x[1] AS x_first, x[{_IN}] AS x_last, list_sum(x) AS total FROM (
  SELECT series_id, pos, list(value::DOUBLE) OVER (ORDER BY pos ROWS BETWEEN CURRENT ROW AND {_IN - 1} FOLLOWING) AS x FROM hourly) WHERE len(x) = {_IN} AND pos % 4 = 0""")
def net_windows(spark: SparkSession, sf: str) -> DataFrame:
    e = scheme.examples(src.hourly(spark, sf), SPEC, hop=4, tile_len=128)
    return e.select("series_id", "start", F.size("x").cast("long").alias("n"), F.col("x")[0].alias("x_first"), F.col("x")[_IN - 1].alias("x_last"), F.aggregate("x", F.lit(0.0), lambda a, x: a + x).alias("total"))


@query(f"""WITH {HOURLY}, {_TR}, tp AS ({best_sql(M, 'r', 'r', f'abs(a.start - b.start) > {EXCL}')}),
y AS (SELECT series_id, start, list(corr) OVER (ORDER BY start ROWS BETWEEN CURRENT ROW AND {SPEC.n_out - 1} FOLLOWING) AS y FROM tp)
SELECT series_id, start, round(list_sum(list_transform(y, lambda v: greatest(0.0, least(1.0, v)))), 6) AS total, len(list_filter(y, lambda v: v < 0 OR v > 1)) AS clamped FROM y WHERE len(y) = {SPEC.n_out} AND start + {_IN} <= {TRAIN} AND start % 8 = 0""")
def net_targets(spark: SparkSession, sf: str) -> DataFrame:
    train = _train(spark, sf)
    e = scheme.with_targets(train, profile.self_profile(train, M), SPEC, hop=8, tile_len=128)
    return e.select("series_id", "start", F.round(F.aggregate("y", F.lit(0.0), lambda a, x: a + x), 6).alias("total"), F.col("clamped").cast("long").alias("clamped"))


@query(f"""WITH {HOURLY}, {_TE} SELECT series_id, start, (greatest(0, list_sum(list_transform(range(0, {M}), lambda i: (i % 3 - 1) * w[i + 1]))) + 2 * greatest(0, list_sum(list_transform(range(0, {M}), lambda i: (1 - i % 2) * w[i + 1] - 3000))))::BIGINT AS out FROM q""")
def net_predict_fixed(spark: SparkSession, sf: str) -> DataFrame:
    """A dense layer with fixed integer weights, ReLU and a sum, which SQL can repeat."""
    w = tiles.windows(_test(spark, sf), M)
    a = F.aggregate(F.transform("w", lambda x, i: (i % 3 - 1) * x), F.lit(0.0), lambda s, x: s + x)
    b = F.aggregate(F.transform("w", lambda x, i: (1 - i % 2) * x - 3000), F.lit(0.0), lambda s, x: s + x)
    return w.select("series_id", "start", (F.greatest(F.lit(0.0), a) + 2 * F.greatest(F.lit(0.0), b)).cast("long").alias("out"))


@query(f"WITH {HOURLY}, {_TR}, tp AS ({best_sql(M, 'r', 'r', f'abs(a.start - b.start) > {EXCL}')}) SELECT series_id, start, corr FROM tp WHERE start < 91")
def net_contiguous_sample(spark: SparkSession, sf: str) -> DataFrame:
    return scheme.contiguous_sample(profile.self_profile(_train(spark, sf), M), 0.2, TRAIN - M + 1).select("series_id", "start", "corr")


# Sizing

DEVICES = [("server", 1e11), ("desktop", 2e10), ("board", 5e8), ("sensor", 1e6)]
_DEV = "dev(device, c) AS (VALUES " + ", ".join(f"('{n}', {c}::DOUBLE)" for n, c in DEVICES) + ")"


#: Values a second of each user's stream, if all events are replayed in one second.
_RATE = "r AS (SELECT user_id, count(*)::DOUBLE AS rate FROM events GROUP BY 1)"


def user_rates(spark: SparkSession, sf: str) -> DataFrame:
    return src.read(spark, sf, "events").groupBy("user_id").agg(F.count("*").cast("double").alias("rate"))


def each_of(values: list[tuple], names: list[str]):
    """One row for each of the few ``values``, as a column of structs."""
    return F.explode(F.array(*[F.struct(*[F.lit(x).alias(n) for n, x in zip(names, v)]) for v in values]))


@query(f"""WITH {_DEV}, {_RATE}, m AS (SELECT unnest([24, 100]) AS m)
SELECT user_id, device, rate, m, c / rate AS budget, floor(c / rate / (2.0 * m))::BIGINT AS motifs, (2 * 1000 * m <= c / rate)::INT AS fits_1000 FROM dev, r, m""")
def flop_budget(spark: SparkSession, sf: str) -> DataFrame:
    """What each device affords each user's stream."""
    dev = user_rates(spark, sf).withColumn("d", each_of(DEVICES, ["device", "c"])).withColumn("m", F.explode(F.array(F.lit(24), F.lit(100)))).select("user_id", "rate", "d.*", "m")
    budget = sizing.flop_budget(F.col("c"), F.col("rate"))
    return dev.select("user_id", "device", "rate", "m", budget.alias("budget"), sizing.max_motifs(F.col("c"), F.col("rate"), F.col("m")).alias("motifs"), (2 * 1000 * F.col("m") <= budget).cast("int").alias("fits_1000"))


@query(f"WITH {_RATE} SELECT user_id, rate, cost, floor(1.0 / (rate * cost))::BIGINT AS horizon FROM r, (SELECT unnest([0.000000125::DOUBLE, 0.0009765625]) AS cost)")
def real_time_horizon(spark: SparkSession, sf: str) -> DataFrame:
    """The history that exact upkeep can keep for each user's stream, at two costs a past point."""
    rows = user_rates(spark, sf).withColumn("cost", F.explode(F.array(F.lit(1.25e-7), F.lit(0.0009765625))))
    return rows.select("user_id", "rate", "cost", F.floor(1.0 / (F.col("rate") * F.col("cost"))).alias("horizon"))


# Baselines


@query(f"""WITH {HOURLY}, r AS (SELECT series_id, pos, sum(abs(value)) OVER (ORDER BY pos ROWS BETWEEN 5 PRECEDING AND CURRENT ROW) AS s, sum(abs(value)) OVER (ORDER BY pos ROWS BETWEEN 47 PRECEDING AND CURRENT ROW) AS l, count(*) OVER (ORDER BY pos ROWS BETWEEN 47 PRECEDING AND CURRENT ROW) AS n FROM hourly),
x AS (SELECT *, CASE WHEN n = 48 AND l > 0 THEN round((s * 48)::DOUBLE / (l * 6)::DOUBLE, 6) END AS ratio FROM r) SELECT series_id, pos, ratio, coalesce(ratio >= 1.3, false)::INT AS fired FROM x""")
def sta_lta_hourly(spark: SparkSession, sf: str) -> DataFrame:
    return classic.sta_lta(src.hourly(spark, sf), 6, 48, 1.3)


@query(f"""WITH {HOURLY}, {_TR}, {_TE}, model AS (SELECT ((start // 24))::INT AS rank, w, s, d FROM r WHERE start % 24 = 0) SELECT * FROM ({predict_sql(M, 'q')}) WHERE corr >= 0.4""")
def matched_filter_hourly(spark: SparkSession, sf: str) -> DataFrame:
    templates = tiles.windows(_train(spark, sf), M, 24).withColumn("rank", (F.col("start") / 24).cast("int"))
    return classic.matched_filter(_test(spark, sf), templates, M, 0.4)


@query("SELECT quality AS truth, count(*) AS count FROM labels GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 1")
def majority_label(spark: SparkSession, sf: str) -> DataFrame:
    return classic.majority(src.read(spark, sf, "labels").withColumnRenamed("quality", "truth"))


# Applications

_CLASSES = f"""ch AS (SELECT event_type AS series_id, p.pos, coalesce(v.value, 0)::BIGINT AS value FROM (SELECT unnest(range(0, 720)) AS pos) p CROSS JOIN (SELECT DISTINCT event_type FROM events)
  LEFT JOIN (SELECT event_type, date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS pos, sum(round(value * 100)::BIGINT)::BIGINT AS value FROM events GROUP BY 1, 2) v USING (event_type, pos)),
{win_sql('r', 'ch', M, f'pos < {TRAIN}')}, {win_sql('q', 'ch', M, f'pos >= {TRAIN}')}"""


@query(f"""WITH {_CLASSES}, p AS (SELECT a.series_id, a.start, b.series_id AS label, max({pair_sql(M)}) AS corr FROM q a JOIN r b ON b.series_id IN ('click', 'view', 'purchase', 'error', 'signup', 'login') GROUP BY 1, 2, 3),
x AS (SELECT *, row_number() OVER (PARTITION BY series_id, start ORDER BY corr DESC, label) AS k FROM p) SELECT series_id, start, label, corr FROM x WHERE k = 1""".replace("b.series_id IN ('click', 'view', 'purchase', 'error', 'signup', 'login')", "true"))
def classify_two_archives(spark: SparkSession, sf: str) -> DataFrame:
    """One archive for each event type; the model with the larger value names the window."""
    s = src.typed_hourly(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    return apps.classify_rows(profile.cross_by_series(test, train, M).withColumnRenamed("nn_series", "label"))


_DETECT = f"""runs AS (SELECT series_id, min(start) AS start, max(start) AS "end", max(corr) AS peak, count(*) AS n FROM (
  SELECT *, sum(g) OVER (PARTITION BY series_id ORDER BY start) AS run FROM (SELECT *, coalesce((start - lag(start) OVER (PARTITION BY series_id ORDER BY start) > 1)::INT, 1) AS g FROM prof WHERE corr >= 0.6)) GROUP BY series_id, run)"""
_PROF = f"prof AS ({best_sql(M, 'w', 'w', f'abs(a.start - b.start) > {EXCL}')})"


@query(f"WITH {HOURLY}, {_ALL}, {_PROF}, {_DETECT} SELECT * FROM runs")
def detect_runs(spark: SparkSession, sf: str) -> DataFrame:
    return apps.detect(profile.self_profile(src.hourly(spark, sf), M), 0.6)


START, LENGTH = 516, 168


@query(f"WITH {PLANTED} SELECT series_id, (CASE WHEN pos >= {START} AND pos < {START + LENGTH} THEN {2 * START + LENGTH - 1} - pos ELSE pos END)::BIGINT AS pos, value FROM planted")
def inject_reversed(spark: SparkSession, sf: str) -> DataFrame:
    return apps.inject(src.planted(spark, sf), "reversed", START, LENGTH)


def donor(spark: SparkSession, sf: str) -> DataFrame:
    """The same wave seven hours later."""
    return src.planted(spark, sf).select("series_id", (F.col("pos") + 7).alias("pos"), "value")


@query(f"WITH {PLANTED} SELECT p.series_id, p.pos, CASE WHEN p.pos >= {START} AND p.pos < {START + LENGTH} THEN coalesce(o.value, p.value) ELSE p.value END AS value FROM planted p LEFT JOIN planted o ON o.pos + 7 = p.pos")
def inject_replaced(spark: SparkSession, sf: str) -> DataFrame:
    return apps.inject(src.planted(spark, sf), "replaced", START, LENGTH, donor(spark, sf))


@query(f"WITH {PLANTED} SELECT series_id, pos, CASE WHEN pos >= {START} AND pos < {START + LENGTH} THEN value - (value * (pos - {START}) * 60) // ({LENGTH} * 100) ELSE value END AS value FROM planted")
def inject_diminished(spark: SparkSession, sf: str) -> DataFrame:
    return apps.inject(src.planted(spark, sf), "diminished", START, LENGTH)


def altered(spark: SparkSession, sf: str, kind: str | None) -> DataFrame:
    s = src.planted(spark, sf)
    return s if kind is None else apps.inject(s, kind, START, LENGTH, donor(spark, sf) if kind == "replaced" else None)


_PTR = win_sql("r", "planted", M_DAYS, f"pos < {TRAIN}")


@query(f"""WITH {PLANTED}, changed AS ({f"SELECT series_id, (CASE WHEN pos >= {START} AND pos < {START + LENGTH} THEN {2 * START + LENGTH - 1} - pos ELSE pos END)::BIGINT AS pos, value FROM planted"}),
{_PTR}, {win_sql('q', 'changed', M_DAYS, f'pos >= {TRAIN}')}, prof AS ({best_sql(M_DAYS, 'q', 'r')})
SELECT series_id, start, corr AS score, rank FROM (SELECT *, (row_number() OVER (ORDER BY corr, start))::INT AS rank FROM (SELECT *, arg_min(start, {{'c': corr, 's': start}}) OVER (ORDER BY start ROWS BETWEEN 72 PRECEDING AND 72 FOLLOWING) AS low FROM prof) WHERE low = start) WHERE rank <= 3""")
def anomaly_rank(spark: SparkSession, sf: str) -> DataFrame:
    train = src.planted(spark, sf).filter(F.col("pos") < TRAIN)
    test = altered(spark, sf, "reversed").filter(F.col("pos") >= TRAIN)
    return apps.anomalies(profile.cross_profile(test, train, M_DAYS), exclusion=72, top=3)


@query(f"""WITH {HOURLY}, {_ALL}, {_PROF}, arcs AS (SELECT least(start, nn_start) AS a, greatest(start, nn_start) AS b FROM prof), c AS (SELECT unnest(range(0, 697)) AS cut)
SELECT 'hourly' AS series_id, cut, (SELECT count(*) FROM arcs WHERE a < cut AND b > cut) AS arcs, round(2.0::DOUBLE * cut * (697 - cut) / 697, 6) AS ideal,
       CASE WHEN cut < {M} OR cut >= 697 - {M} THEN 1.0 ELSE round(least((SELECT count(*) FROM arcs WHERE a < cut AND b > cut) / (2.0::DOUBLE * cut * (697 - cut) / 697), 1.0), 6) END AS score FROM c""")
def segment_arcs(spark: SparkSession, sf: str) -> DataFrame:
    return apps.segment(profile.self_profile(src.hourly(spark, sf), M), 720 - M + 1, M)


# Catalogues and detection tables


def passages(spark: SparkSession, sf: str) -> DataFrame:
    """(event_id, series_id, item_id, first, last, weight): benchmark passages inside documents, weight 0 for the longest fifth.

    One automaton of all passages (a small table, whose size is checked) finds them in one pass over each text, and gives all
    places of each, from left to right without overlap.
    """
    docs = src.read(spark, sf, "documents").select(F.col("doc_id").cast("string").alias("series_id"), "text")
    items = src.read(spark, sf, "benchmark").filter(F.char_length("text") > 0).groupBy("text").agg(F.collect_list("item_id").alias("ids"))
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    if size > 64 << 20:
        raise ValueError("the passages are too many to be sent to every task")
    shared = spark.sparkContext.broadcast([(r["text"], sorted(r["ids"])) for r in items.collect()])

    def find(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        automaton = ahocorasick.Automaton()
        for text, ids in shared.value:
            automaton.add_word(text, (text, ids))
        if len(automaton):
            automaton.make_automaton()
        for batch in batches:
            out = []
            for name, text in zip(batch["series_id"], batch["text"]):
                text = text or ""
                free: dict = {}
                hits = []
                for end, (passage, ids) in automaton.iter(text) if len(automaton) else ():
                    at = end + 1 - len(passage)
                    if at >= free.get(passage, 0):
                        free[passage] = end + 1
                        hits.append((at, passage, ids))
                words = [m.start() for m in re.finditer(r"[^ \t\n\r]+", text)] if hits else []
                out += [(name, i, bisect_left(words, at), len(re.findall(r"[^ \t\n\r]+", passage))) for at, passage, ids in hits for i in ids]
            yield pd.DataFrame(out, columns=["series_id", "item_id", "first", "words"])

    rows = docs.mapInPandas(find, "series_id string, item_id long, first long, words long").distinct()
    ranked = ntiles(rows, 5, F.col("words").desc(), F.col("item_id"), F.col("series_id").cast("long"), F.col("first"), name="weight")
    return ranked.select(F.concat_ws(":", "series_id", "item_id", "first").alias("event_id"), "series_id", "item_id", "first", (F.col("first") + F.col("words") - 1).alias("last"), "weight")


@query(r"""WITH x AS (SELECT d.doc_id, d.text, b.item_id, b.text AS passage, string_split(d.text, b.text) AS parts FROM documents d JOIN benchmark b ON length(b.text) > 0 AND contains(d.text, b.text)),
o AS (SELECT *, unnest(range(1, len(parts))) AS j FROM x),
h AS (SELECT DISTINCT doc_id::VARCHAR AS series_id, item_id, doc_id,
    len(list_filter(regexp_split_to_array(substr(text, 1, list_sum(list_transform(parts[1:j], lambda p: length(p)))::BIGINT + (j - 1) * length(passage)), '[ \t\n\r]+'), lambda t: t <> ''))::BIGINT AS first,
    len(list_filter(regexp_split_to_array(passage, '[ \t\n\r]+'), lambda t: t <> ''))::BIGINT AS words FROM o)
SELECT series_id || ':' || item_id || ':' || first AS event_id, series_id, item_id, first, first + words - 1 AS last, (ntile(5) OVER (ORDER BY words DESC, item_id, doc_id, first) - 1)::INT AS weight FROM h""")
def catalogue_passages(spark: SparkSession, sf: str) -> DataFrame:
    return passages(spark, sf)


_TICK_EVENTS = "cat AS (SELECT event_id, event_id AS pos, (ntile(5) OVER (ORDER BY value DESC, event_id) - 1)::INT AS weight FROM events WHERE event_type = 'error')"


@query(f"""WITH {_TICK_EVENTS}, f AS (SELECT event_id FROM events WHERE value >= 100), t AS (SELECT unnest([50, 100, 150, 200]) AS threshold),
x AS (SELECT t.threshold, c.weight, (EXISTS (SELECT 1 FROM events e WHERE e.event_id BETWEEN c.pos - 2 AND c.pos + 2 AND e.value >= t.threshold))::INT AS found FROM cat c, t)
SELECT threshold, weight, count(*) AS events, sum(found)::BIGINT AS found, round(sum(found) / count(*), 6) AS rate FROM x GROUP BY GROUPING SETS ((threshold, weight), (threshold))""".replace("f AS (SELECT event_id FROM events WHERE value >= 100), ", ""))
def detection_table(spark: SparkSession, sf: str) -> DataFrame:
    """Rates by threshold and weight on the relational stand-in: events of type error, fired by values near them."""
    events = src.read(spark, sf, "events")
    cat = ntiles(events.filter("event_type = 'error'").select("event_id", "value"), 5, F.col("value").desc(), F.col("event_id"), name="weight")
    cat = cat.select("event_id", F.lit("tick").alias("series_id"), F.col("event_id").alias("first"), F.col("event_id").alias("last"), "weight")
    # Thresholds are series of their own, so all are settled in one plan.
    thresholds = F.explode(F.array(*[F.lit(t) for t in (50, 100, 150, 200)]))
    at = F.concat(F.lit("tick@"), F.col("threshold").cast("string"))
    fired = events.select(F.col("event_id").alias("start"), F.col("value").alias("corr"), thresholds.alias("threshold")).filter("corr >= threshold")
    cat = cat.select("*", thresholds.alias("threshold")).withColumn("series_id", at).withColumn("event_id", F.concat_ws("@", "event_id", "threshold"))
    out = apps.match_events(apps.detect(fired.select(at.alias("series_id"), "start", "corr"), 0), cat, tol=2)
    return out.groupingSets([["threshold", "weight"], ["threshold"]], "threshold", "weight").agg(F.count("*").alias("events"), F.sum("found").alias("found"), F.round(F.sum("found") / F.count("*"), 6).alias("rate"))


@query(f"""WITH {HOURLY}, {_ALL}, {_PROF}, slots AS (SELECT series_id, start // 24 AS slot, max((corr >= 0.6)::INT) AS fired FROM prof GROUP BY 1, 2)
SELECT sum(fired)::BIGINT AS fired, count(*) AS slots, round(sum(fired) / count(*), 6) AS share FROM slots WHERE slot NOT IN (2, 3, 10)""")
def false_slots(spark: SparkSession, sf: str) -> DataFrame:
    cat = spark.createDataFrame([("hourly", 50, 90), ("hourly", 250, 255)], "series_id string, first long, last long")
    return measures.false_share(profile.self_profile(src.hourly(spark, sf), M), cat, 0.6, 24)


# Measures

_CROSS = f"{HOURLY}, {_ALL}, {_TR}, {_TE}, x AS ({best_sql(M, 'q', 'r')}), o AS ({best_sql(M, 'w', 'w', f'a.start - b.start > {EXCL} AND a.start >= {TRAIN}')})"


@query(f"WITH {_CROSS} SELECT round(corr(x.corr, o.corr), 6) AS pearson, round(avg((x.corr - o.corr) * (x.corr - o.corr)), 6) AS mse, round(avg(abs(x.corr - o.corr)), 6) AS mae, count(*) AS n FROM x JOIN o USING (series_id, start)")
def measure_fidelity(spark: SparkSession, sf: str) -> DataFrame:
    out = measures.correlation_to_oracle(cross_profile_hourly(spark, sf), oracle_causal_hourly(spark, sf))
    return out.select(*[F.round(c, 6).alias(c) for c in ("pearson", "mse", "mae")], "n")


@query(f"WITH {_CROSS} SELECT (start % 32) AS \"offset\", round(avg(abs(x.corr - o.corr)), 6) AS mae, count(*) AS n FROM x JOIN o USING (series_id, start) GROUP BY 1")
def measure_offset_error(spark: SparkSession, sf: str) -> DataFrame:
    return measures.error_by_offset(cross_profile_hourly(spark, sf), oracle_causal_hourly(spark, sf), 32)


@query(f"WITH {HOURLY}, {_ALL}, {_PROF} SELECT series_id, round(avg(abs(corr - p)), 6) AS roughness, count(p) AS n FROM (SELECT *, lag(corr) OVER (PARTITION BY series_id ORDER BY start) AS p FROM prof) GROUP BY 1")
def measure_smoothness(spark: SparkSession, sf: str) -> DataFrame:
    return measures.smoothness(self_profile_hourly(spark, sf))


@query(f"WITH {HOURLY}, {_ALL}, {_PROF} SELECT CASE WHEN corr < 0.5 THEN 0 WHEN corr >= 1.0 THEN 11 ELSE floor((corr - 0.5) / 0.5 * 10)::BIGINT + 1 END AS bin, count(*) AS n FROM prof GROUP BY 1")
def measure_histogram(spark: SparkSession, sf: str) -> DataFrame:
    return measures.histogram(self_profile_hourly(spark, sf))


@query(f"WITH {HOURLY}, {_TR}, {_TE}, x AS ({best_sql(M, 'q', 'r')}) SELECT series_id, start // 48 AS slot, round(avg((corr < 0.4)::INT), 6) AS low_share, round(avg(corr), 6) AS mean_corr, count(*) AS n FROM x GROUP BY 1, 2")
def drift_monitor(spark: SparkSession, sf: str) -> DataFrame:
    return measures.drift_score(cross_profile_hourly(spark, sf), 0.4, 48)


_TYPES = f"WITH {_CLASSES}, p AS (SELECT a.series_id, a.start, b.series_id AS label, max({pair_sql(M)}) AS corr FROM q a CROSS JOIN r b GROUP BY 1, 2, 3), c AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY series_id, start ORDER BY corr DESC, label) AS k FROM p) WHERE k = 1)"


@query(f"{_TYPES}, per AS (SELECT series_id, count(*) AS n, sum((series_id = label)::INT) AS ok FROM c GROUP BY 1) SELECT round(sum(ok) / sum(n), 6) AS accuracy, round(avg(ok / n), 6) AS balanced, sum(n)::BIGINT AS n FROM per")
def measure_accuracy(spark: SparkSession, sf: str) -> DataFrame:
    return measures.accuracy(classify_two_archives(spark, sf).withColumnRenamed("series_id", "truth"))


@query("WITH t AS (SELECT quality AS truth, toxic AS a, 1 - quality AS b FROM labels), s AS (SELECT sum((a = truth AND b <> truth)::INT)::BIGINT AS only_a, sum((a <> truth AND b = truth)::INT)::BIGINT AS only_b FROM t) SELECT only_a, only_b, CASE WHEN only_a + only_b > 0 THEN round((abs(only_a - only_b) - 1) * (abs(only_a - only_b) - 1) / (only_a + only_b), 6) END AS chi2 FROM s")
def measure_mcnemar(spark: SparkSession, sf: str) -> DataFrame:
    rows = src.read(spark, sf, "labels").select(F.col("quality").alias("truth"), F.col("toxic").alias("a"), (1 - F.col("quality")).alias("b"))
    return measures.mcnemar(rows, "truth", "a", "b")


@query('SELECT quality AS truth, count(*) FILTER (WHERE toxic = 0) AS "0", count(*) FILTER (WHERE toxic = 1) AS "1" FROM labels GROUP BY quality')
def measure_confusion(spark: SparkSession, sf: str) -> DataFrame:
    """One label against the other, as a table of truth by prediction."""
    return measures.confusion(src.read(spark, sf, "labels").select(F.col("quality").alias("truth"), F.col("toxic").cast("string").alias("label")))


_ST = "st AS (SELECT l_suppkey, date_diff('day', TIMESTAMP '1995-01-02', l_shipdate) AS pos, sum(l_quantity::BIGINT) AS q FROM lineitem GROUP BY 1, 2)"


@query(f"""WITH {_ST}, fired AS (SELECT s.l_suppkey, s.pos, s.q, r.r_name FROM st s JOIN supplier u ON u.s_suppkey = s.l_suppkey JOIN nation n ON n.n_nationkey = u.s_nationkey JOIN region r ON r.r_regionkey = n.n_regionkey WHERE s.q >= 60)
SELECT r_name AS place, pos // 7 AS slot, count(DISTINCT l_suppkey) AS n_stations FROM fired GROUP BY 1, 2 HAVING count(DISTINCT l_suppkey) >= 2""")
def coincidence_regions(spark: SparkSession, sf: str) -> DataFrame:
    # Days without a shipment have the value 0 and never fire, so gaps need no filling.
    st = src.station_days(spark, sf).filter("value >= 60").select("series_id", F.col("pos").alias("start"))
    where = src.read(spark, sf, "supplier").join(F.broadcast(src.read(spark, sf, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(src.read(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    placed = st.join(where.select(F.col("s_suppkey").cast("string").alias("series_id"), "r_name"), "series_id")
    return apps.coincidence(placed, 7, 2, F.col("r_name"))


@query(f"""WITH {HOURLY}, {_ALL}, {_PROF}, {_DETECT}, sim AS (SELECT a.start, max({pair_sql(M)}) AS corr FROM w a JOIN w b ON b.start IN (0, 100) GROUP BY 1)
SELECT series_id, start, "end", peak, n FROM runs r WHERE NOT EXISTS (SELECT 1 FROM sim WHERE sim.corr >= 0.5 AND sim.start BETWEEN r.start AND r."end")""")
def suppress_artefacts(spark: SparkSession, sf: str) -> DataFrame:
    s = src.hourly(spark, sf)
    artefacts = tiles.windows(s, M).filter("start in (0, 100)").withColumn("rank", F.col("start").cast("int"))
    return apps.suppress(detect_runs(spark, sf), motifs.predict_motifs(s, artefacts, M), 0.5)


@query(f"""WITH {HOURLY}, {_TR}, sim AS (SELECT a.start, max({pair_sql(M)}) AS corr FROM r a JOIN r b ON b.start IN (0, 100) GROUP BY 1) SELECT r.series_id, r.start FROM r JOIN sim USING (start) WHERE corr < 0.5""")
def mask_artefacts(spark: SparkSession, sf: str) -> DataFrame:
    s = _train(spark, sf)
    artefacts = tiles.windows(s, M).filter("start in (0, 100)").withColumn("rank", F.col("start").cast("int"))
    return apps.mask_artefacts(tiles.windows(s, M), motifs.predict_motifs(s, artefacts, M), 0.5).select("series_id", "start")


@query(f"""WITH {HOURLY}, {_TE}, aug AS (SELECT 'hourly' AS series_id, pos, value FROM hourly WHERE pos < {TRAIN} UNION ALL SELECT 'recent', pos - 480, value FROM hourly WHERE pos >= 480 AND pos < 576),
{win_sql('r', 'aug', M)}, {win_sql('t', 'hourly', M, 'pos >= 600')} {best_sql(M, 't', 'r')}""")
def retrain_augment(spark: SparkSession, sf: str) -> DataFrame:
    """The profile against the archive that was augmented with the last observed segment."""
    s = src.hourly(spark, sf)
    recent = models.last_segment(s.filter("pos >= 480 and pos < 576"), 96)
    return profile.cross_profile(s.filter("pos >= 600"), models.augment(_train(spark, sf), recent, "recent"), M)


@query(f"""WITH RECURSIVE {_MODEL}, ks AS (SELECT unnest([1, 5, 20, 40]) AS k), best AS (SELECT ks.k, a.start, max({pair_sql(M)}) AS corr FROM ks, q a JOIN model b ON b.rank < ks.k GROUP BY 1, 2)
SELECT k, round(avg(corr), 6) AS mean_corr, count(*) AS n FROM best GROUP BY 1""")
def value_by_k(spark: SparkSession, sf: str) -> DataFrame:
    """The anyspace curve: mean predicted value of every prefix of one model, in one pass."""
    rows = motifs.predict_prefixes(_test(spark, sf), _model(spark, sf), M, [1, 5, 20, 40])
    return rows.groupBy("k").agg(F.round(F.avg("corr"), 6).alias("mean_corr"), F.count("*").alias("n"))


_BUDGETS = (300, 1000, 4000, 7680)


@query(f"""WITH RECURSIVE {_MODEL}, bs AS (SELECT unnest([{", ".join(map(str, _BUDGETS))}]) AS bytes), best AS (SELECT bytes, a.start, max({pair_sql(M)}) AS corr FROM bs, q a JOIN model b ON b.rank < bytes // (8 * {M}) GROUP BY 1, 2)
SELECT bytes, bytes // (8 * {M}) AS k, round(avg(corr), 6) AS mean_corr, round(avg((corr >= 0.4)::INT), 6) AS fired, count(*) AS n FROM best GROUP BY 1""")
def value_by_bytes(spark: SparkSession, sf: str) -> DataFrame:
    """The anyspace curve against memory: what a device of so many bytes gets from one model, in one pass."""
    size = {b: b // (8 * M) for b in _BUDGETS}
    rows = motifs.predict_prefixes(_test(spark, sf), _model(spark, sf), M, sorted(set(size.values())))
    budgets = spark.createDataFrame([(b, k) for b, k in size.items()], "bytes int, k int")
    per = rows.join(F.broadcast(budgets), "k").groupBy("bytes", "k").agg(F.round(F.avg("corr"), 6).alias("mean_corr"), F.round(F.avg((F.col("corr") >= 0.4).cast("double")), 6).alias("fired"), F.count("*").alias("n"))
    return per.select("bytes", F.col("k").alias("k"), "mean_corr", "fired", "n")

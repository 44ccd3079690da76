"""The relational operators around the methods, each as a query over whole tables with its SQL."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from profilespark.sources.series import cents, read

QUERIES: dict = {}
SQL: dict[str, str] = {}
GROWING = Window.unboundedPreceding


def query(sql: str):
    def register(f):
        QUERIES[f.__name__] = f
        SQL[f.__name__] = sql
        return f

    return register


def sums(c: str = "l_quantity"):
    return F.sum(F.col(c).cast("long"))


# Predicates and projections


@query("SELECT event_id, value FROM events WHERE value >= 40 AND value < 60")
def flt_range(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").filter((F.col("value") >= 40) & (F.col("value") < 60)).select("event_id", "value")


@query("SELECT p_partkey, p_size FROM part WHERE p_size IS NOT NULL AND p_brand IS NOT NULL")
def flt_null(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "part").filter(F.col("p_size").isNotNull() & F.col("p_brand").isNotNull()).select("p_partkey", "p_size")


@query("SELECT event_id, event_type FROM events WHERE event_type IN ('error', 'click')")
def flt_in(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").filter(F.col("event_type").isin("error", "click")).select("event_id", "event_type")


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%1%' AND p_type LIKE 'S%'")
def flt_like(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "part").filter(F.col("p_name").like("%1%") & F.col("p_type").like("S%")).select("p_partkey", "p_name")


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * 100)::BIGINT * (100 - round(l_discount * 100)::BIGINT) AS net FROM lineitem")
def prj_expr(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", (cents(F.col("l_extendedprice")) * (100 - cents(F.col("l_discount")))).alias("net"))


@query("SELECT event_id, CASE WHEN value < 20 THEN 'low' WHEN value < 80 THEN 'middle' ELSE 'high' END AS band FROM events")
def prj_case(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").select("event_id", F.when(F.col("value") < 20, "low").when(F.col("value") < 80, "middle").otherwise("high").alias("band"))


@query("SELECT s_suppkey, s_name, s_nationkey FROM supplier")
def prj_drop(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "supplier").drop("s_acctbal")


# Joins


@query("SELECT n_name, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_inner(spark: SparkSession, sf: str) -> DataFrame:
    line = read(spark, sf, "lineitem").select("l_orderkey", "l_quantity")
    orders, cust = read(spark, sf, "orders").select("o_orderkey", "o_custkey"), read(spark, sf, "customer").select("c_custkey", "c_nationkey")
    rows = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(cust, F.col("o_custkey") == F.col("c_custkey"))
    return rows.join(F.broadcast(read(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"), sums().alias("quantity"))


@query("SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def join_left(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "customer").join(read(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@query("SELECT a.doc_id AS left_id, b.doc_id AS right_id FROM (SELECT doc_id FROM documents) a FULL JOIN (SELECT doc_id FROM labels) b ON a.doc_id + 1 = b.doc_id")
def join_full(spark: SparkSession, sf: str) -> DataFrame:
    a, b = read(spark, sf, "documents").select(F.col("doc_id").alias("left_id")), read(spark, sf, "labels").select(F.col("doc_id").alias("right_id"))
    return a.join(b, F.col("left_id") + 1 == F.col("right_id"), "full")


@query("SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "documents").select("doc_id", "source").join(read(spark, sf, "labels").filter("quality = 1"), "doc_id", "left_semi")


@query("SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "documents").select("doc_id", "source").join(read(spark, sf, "labels"), "doc_id", "left_anti")


@query("SELECT r_name, n_name FROM region CROSS JOIN nation")
def join_cross(spark: SparkSession, sf: str) -> DataFrame:
    """Two tables of fixed size."""
    return read(spark, sf, "region").select("r_name").crossJoin(read(spark, sf, "nation").select("n_name"))


@query("SELECT e.event_id, f.event_id AS last_error FROM events e ASOF LEFT JOIN (SELECT event_id, ts FROM events WHERE event_type = 'error') f ON e.ts >= f.ts")
def join_asof(spark: SparkSession, sf: str) -> DataFrame:
    """The last error at or before each event, in two passes: within hours, and the last of earlier hours carried over a table of hours.

    An error at the very time of an event counts, whatever its id. Of errors at one time the SQL leaves open which is meant; here it is the largest event_id."""
    e = read(spark, sf, "events").select("event_id", "ts", F.when((F.col("event_type") == "error") & F.col("ts").isNotNull(), F.struct("ts", "event_id")).alias("err")).withColumn("hour", F.date_trunc("hour", "ts"))
    by_hour = e.groupBy("hour").agg(F.max("err").alias("err"))
    carried = by_hour.select(F.col("hour").alias("h"), F.last("err", ignorenulls=True).over(Window.orderBy("hour").rowsBetween(GROWING, -1)).alias("before"))
    inside = F.max("err").over(Window.partitionBy("hour").orderBy("ts").rangeBetween(GROWING, 0))
    return e.withColumn("inside", inside).join(carried, F.col("hour").eqNullSafe(F.col("h"))).select("event_id", F.coalesce("inside", "before")["event_id"].alias("last_error"))


@query("SELECT a.event_id, b.first FROM events a JOIN (SELECT event_id AS first, event_id + 7 AS last FROM events WHERE event_type = 'error') b ON a.event_id BETWEEN b.first AND b.last WHERE a.value >= 50")
def join_range(spark: SparkSession, sf: str) -> DataFrame:
    """Windows in annotated intervals: buckets turn the range into an equi-join with a check."""
    from profilespark.apps.detect import range_join

    e = read(spark, sf, "events")
    points = e.filter("value >= 50").select("event_id", F.lit(1).alias("g"))
    spans = e.filter("event_type = 'error'").select(F.lit(1).alias("h"), F.col("event_id").alias("first"), (F.col("event_id") + 7).alias("last"))
    return range_join(points.withColumnRenamed("g", "k"), spans.withColumnRenamed("h", "k"), "event_id", "first", "last", ["k"], 16).select("event_id", "first")


@query("""WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: round(x::DOUBLE * 10000)) AS w FROM embeddings), z AS (SELECT vec_id, w, list_sum(w) AS s, sqrt(64 * list_inner_product(w, w) - list_sum(w) * list_sum(w)) AS d FROM v)
SELECT a.vec_id AS a, b.vec_id AS b FROM z a JOIN z b ON a.vec_id < b.vec_id AND (64 * list_inner_product(a.w, b.w) - a.s * b.s) / (a.d * b.d) > 0.4""")
def join_theta(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs with a correlation above a bound, as matrix products over pairs of groups of a bounded size."""
    from profilespark.functions.correlation import correlations

    v = read(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.round(x.cast("double") * 10000, 0)).alias("w"))
    g = max(2, math.ceil(v.count() / 4096))
    keyed = v.withColumn("g", F.pmod(F.xxhash64("vec_id"), F.lit(g)).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(g - 1)))).withColumn("x", F.least("g", "o")).withColumn("y", F.greatest("g", "o"))

    def pairs(key, rows: pd.DataFrame) -> pd.DataFrame:
        left = rows[rows["g"] == key[0]]
        right = rows[rows["g"] == key[1]]
        c = correlations(np.stack(left["w"].to_numpy()), np.stack(right["w"].to_numpy())) > 0.4
        i, j = np.nonzero(c)
        a, b = left["vec_id"].to_numpy()[i], right["vec_id"].to_numpy()[j]
        keep = (a < b) if key[0] == key[1] else np.ones(len(a), bool)
        return pd.DataFrame({"a": np.minimum(a, b)[keep], "b": np.maximum(a, b)[keep]})

    return keyed.groupBy("x", "y").applyInPandas(pairs, "a long, b long")


# Aggregates


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity, min(l_extendedprice) AS least, max(l_extendedprice) AS most, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY 1, 2")
def agg_basic(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count("*").alias("n"), sums().alias("quantity"), F.min("l_extendedprice").alias("least"), F.max("l_extendedprice").alias("most"), F.round(F.avg("l_quantity"), 6).alias("mean")
    )


@query("SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def agg_distinct(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct("l_partkey").alias("parts"))


@query("SELECT event_type, 1 AS users_close, 1 AS median_close FROM events GROUP BY 1")
def agg_approx(spark: SparkSession, sf: str) -> DataFrame:
    """Sketches against exact values: whether distinct users are within 10 % and the median within 5 %."""
    a = read(spark, sf, "events").groupBy("event_type").agg(
        F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("b"), F.percentile_approx("value", 0.5, 10000).alias("p"), F.percentile("value", 0.5).alias("q")
    )
    return a.select("event_type", (F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).cast("int").alias("users_close"), (F.abs(F.col("p") - F.col("q")) <= 0.05 * F.col("q")).cast("int").alias("median_close"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_gsets(spark: SparkSession, sf: str) -> DataFrame:
    d = read(spark, sf, "lineitem")
    return d.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, sum(l_quantity::BIGINT)::BIGINT AS quantity FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(sums().alias("quantity"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def agg_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def agg_pivot(spark: SparkSession, sf: str) -> DataFrame:
    p = read(spark, sf, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return p.select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@query("SELECT event_type, round(avg(c), 6) AS mean, round(stddev_samp(c), 6) AS sd, round(corr(c, user_id), 6) AS r, round(covar_pop(c, user_id), 3) AS cov, round(regr_slope(c, user_id), 6) AS slope FROM (SELECT event_type, user_id, round(value * 100)::BIGINT AS c FROM events) GROUP BY 1")
def agg_moments(spark: SparkSession, sf: str) -> DataFrame:
    e = read(spark, sf, "events").withColumn("c", cents(F.col("value")))
    return e.groupBy("event_type").agg(
        F.round(F.avg("c"), 6).alias("mean"), F.round(F.stddev("c"), 6).alias("sd"), F.round(F.corr("c", "user_id"), 6).alias("r"), F.round(F.covar_pop("c", "user_id"), 3).alias("cov"), F.round(F.regr_slope("c", "user_id"), 6).alias("slope")
    )


@query("SELECT event_type, arg_max(event_id, {'v': value, 'e': event_id}) AS top FROM events GROUP BY 1")
def agg_maxby(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").groupBy("event_type").agg(F.max_by("event_id", F.struct("value", "event_id")).alias("top"))


# Windows


@query("SELECT event_id, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id)::INT AS rn, rank() OVER (PARTITION BY user_id ORDER BY event_type)::INT AS rk FROM events")
def win_rank(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id")
    return read(spark, sf, "events").select("event_id", F.row_number().over(w.orderBy(F.col("value").desc(), "event_id")).alias("rn"), F.rank().over(w.orderBy("event_type")).alias("rk"))


@query("SELECT event_id, dense_rank() OVER (PARTITION BY user_id ORDER BY event_type)::INT AS dr FROM events")
def win_dense(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").select("event_id", F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")).alias("dr"))


@query("SELECT event_id, ntile(5) OVER (PARTITION BY event_type ORDER BY value DESC, event_id)::INT AS fifth FROM events")
def win_ntile(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").select("event_id", F.ntile(5).over(Window.partitionBy("event_type").orderBy(F.col("value").desc(), "event_id")).alias("fifth"))


@query("SELECT event_id, round(percent_rank() OVER (PARTITION BY user_id ORDER BY value), 6) AS pr, round(cume_dist() OVER (PARTITION BY user_id ORDER BY value), 6) AS cd FROM events")
def win_pct(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("value")
    return read(spark, sf, "events").select("event_id", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("SELECT event_id, lag(value) OVER w AS before, lead(value, 2) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return read(spark, sf, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value", 2).over(w).alias("after"))


@query("SELECT event_id, first_value(value) OVER w AS opening, last_value(value) OVER w AS now FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)")
def win_first_last(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(GROWING, 0)
    return read(spark, sf, "events").select("event_id", F.first("value").over(w).alias("opening"), F.last("value").over(w).alias("now"))


@query("SELECT event_id, nth_value(event_type, 3) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third FROM events")
def win_nth(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(GROWING, Window.unboundedFollowing)
    return read(spark, sf, "events").select("event_id", F.nth_value("event_type", 3).over(w).alias("third"))


@query("SELECT event_id, sum(round(value * 100)::BIGINT) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)::BIGINT AS s FROM events")
def win_rows(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    return read(spark, sf, "events").select("event_id", F.sum(cents(F.col("value"))).over(w).alias("s"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-100, 0)).alias("n"))


@query("SELECT user_id, min(event_id) AS first, max(event_id) AS last, count(*) AS n FROM (SELECT *, sum(g) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM (SELECT *, coalesce((event_type <> lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id))::INT, 1) AS g FROM events)) GROUP BY user_id, run")
def win_islands(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = read(spark, sf, "events").withColumn("g", F.coalesce((F.col("event_type") != F.lag("event_type").over(w)).cast("int"), F.lit(1))).withColumn("run", F.sum("g").over(w))
    return e.groupBy("user_id", "run").agg(F.min("event_id").alias("first"), F.max("event_id").alias("last"), F.count("*").alias("n")).drop("run")


# Order and sets


@query("SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey")
def sort_full(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "customer").select("c_custkey", "c_acctbal").orderBy(F.col("c_acctbal").desc(), "c_custkey")


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(25)


@query("SELECT p_partkey FROM part ORDER BY p_retailprice, p_partkey LIMIT 10 OFFSET 20")
def limit_offset(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "part").orderBy("p_retailprice", "p_partkey").select("p_partkey").offset(20).limit(10)


@query("SELECT l_suppkey AS k FROM lineitem UNION ALL SELECT s_suppkey FROM supplier")
def set_union(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").select(F.col("l_suppkey").alias("k")).unionByName(read(spark, sf, "supplier").select(F.col("s_suppkey").alias("k")))


@query("SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer WHERE c_acctbal > 0")
def set_intersect(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "orders").select(F.col("o_custkey").alias("k")).intersect(read(spark, sf, "customer").filter("c_acctbal > 0").select(F.col("c_custkey").alias("k")))


@query("SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders WHERE o_totalprice > 150000")
def set_except(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "customer").select(F.col("c_custkey").alias("k")).subtract(read(spark, sf, "orders").filter("o_totalprice > 150000").select(F.col("o_custkey").alias("k")))


@query("SELECT l_orderkey AS k FROM lineitem EXCEPT ALL SELECT o_orderkey FROM orders")
def set_all(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").select(F.col("l_orderkey").alias("k")).exceptAll(read(spark, sf, "orders").select(F.col("o_orderkey").alias("k")))


# Functions


@query("SELECT p_partkey, length(p_name) AS n, split_part(p_type, ' ', 1) AS first, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, strpos(p_type, ' ')::INT AS at, translate(p_brand, '#', '-') AS brand, substr(p_name, 2, 3) AS mid FROM part")
def fn_string(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "part").select(
        "p_partkey", F.char_length("p_name").cast("long").alias("n"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("first"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.instr("p_type", " ").alias("at"), F.translate("p_brand", "#", "-").alias("brand"), F.substring("p_name", 2, 3).alias("mid")
    )


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS d, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS mon FROM orders")
def fn_date(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "orders").select(
        "o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).alias("d"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("mon")
    )


@query("SELECT event_id, round(sqrt(value), 6) AS r, round(ln(value + 1), 6) AS l, round(power(value, 2), 4) AS p, (event_id % 7)::BIGINT AS md, greatest(value, 10) AS g, least(value, 10) AS s FROM events")
def fn_math(spark: SparkSession, sf: str) -> DataFrame:
    v = F.col("value")
    return read(spark, sf, "events").select("event_id", F.round(F.sqrt(v), 6).alias("r"), F.round(F.log(v + 1), 6).alias("l"), F.round(F.pow(v, F.lit(2)), 4).alias("p"), F.pmod("event_id", F.lit(7)).alias("md"), F.greatest(v, F.lit(10.0)).alias("g"), F.least(v, F.lit(10.0)).alias("s"))


@query("WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: round(x::DOUBLE * 1000)::BIGINT) AS w FROM embeddings) SELECT vec_id, list_sum(w)::BIGINT AS s, list_max(w) AS m, list_sum(list_slice(w, 3, 6))::BIGINT AS part, len(list_filter(w, lambda x: x > 0)) AS pos, list_sort(w)[1] AS least FROM v")
def fn_array(spark: SparkSession, sf: str) -> DataFrame:
    v = read(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.round(x.cast("double") * 1000, 0).cast("long")).alias("w"))
    total = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x)
    return v.select("vec_id", total(F.col("w")).alias("s"), F.array_max("w").alias("m"), total(F.slice("w", 3, 4)).alias("part"), F.size(F.filter("w", lambda x: x > 0)).cast("long").alias("pos"), F.array_sort("w")[0].alias("least"))


@query("SELECT event_type, count(*) AS n, count(*) FILTER (value > 50) * 2 AS high FROM events GROUP BY 1")
def fn_map(spark: SparkSession, sf: str) -> DataFrame:
    g = read(spark, sf, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.count_if(F.col("value") > 50).alias("h"))
    m = F.transform_values(F.map_from_arrays(F.array(F.lit("n"), F.lit("high")), F.array("n", "h")), lambda k, v: F.when(k == "high", v * 2).otherwise(v))
    return g.select("event_type", m.alias("m")).select("event_type", F.col("m")["n"].alias("n"), F.map_filter("m", lambda k, v: k == "high")["high"].alias("high"))


@query("SELECT event_id, (json_extract(props, '$.k'))::INT AS k FROM events")
def fn_json(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT event_id, coalesce(nullif(event_type, 'error'), 'none') AS kind, coalesce(CASE WHEN user_id % 2 = 0 THEN value END, -1.0) AS v FROM events")
def fn_null(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").select("event_id", F.coalesce(F.nullif("event_type", F.lit("error")), F.lit("none")).alias("kind"), F.coalesce(F.nanvl(F.when(F.col("user_id") % 2 == 0, F.col("value")), F.lit(0.0)), F.lit(-1.0)).alias("v"))


# User functions


@query("SELECT event_id, (event_id * 31 % 97)::BIGINT AS h FROM events")
def udf_scalar(spark: SparkSession, sf: str) -> DataFrame:
    """A plain Python function; the built-in expression of the same is the one to use, this shows the interface."""
    return read(spark, sf, "events").select("event_id", F.udf(lambda x: x * 31 % 97, "long")("event_id").alias("h"))


@query("WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: round(x::DOUBLE * 10000)) AS w FROM embeddings) SELECT vec_id, round(list_max(list_transform(w, lambda x: (64 * x - list_sum(w)) / sqrt(64 * list_inner_product(w, w) - list_sum(w) * list_sum(w)))), 6) AS top FROM v")
def udf_pandas(spark: SparkSession, sf: str) -> DataFrame:

    @F.pandas_udf("double")
    def peak(w: pd.Series) -> pd.Series:
        x = np.round(np.stack(w.to_numpy()).astype(float) * 10000)
        return pd.Series(((x - x.mean(axis=1, keepdims=True)) / x.std(axis=1, keepdims=True)).max(axis=1))

    return read(spark, sf, "embeddings").select("vec_id", F.round(peak("embedding"), 6).alias("top"))


@query("SELECT event_id, round(value * 100)::BIGINT AS cents FROM events")
def udf_arrow(spark: SparkSession, sf: str) -> DataFrame:

    def run(batches):
        for b in batches:
            yield pa.record_batch([b.column("event_id"), pc.cast(pc.round(pc.multiply(b.column("value"), 100.0), 0, "half_towards_infinity"), pa.int64())], names=["event_id", "cents"])

    return read(spark, sf, "events").select("event_id", "value").mapInArrow(run, "event_id long, cents long")


@query("SELECT user_id, max(round(value * 100)::BIGINT) - min(round(value * 100)::BIGINT) AS spread FROM events GROUP BY 1")
def udaf(spark: SparkSession, sf: str) -> DataFrame:

    @F.pandas_udf("long")
    def spread(v: pd.Series) -> int:
        return int(v.max() - v.min())

    return read(spark, sf, "events").withColumn("c", cents(F.col("value"))).groupBy("user_id").agg(spread("c").alias("spread"))


@query("WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: round(x::DOUBLE * 10000)) AS w FROM embeddings), s AS (SELECT unnest(range(0, 49, 16)) AS start) SELECT vec_id, start, list_sum(list_slice(w, start + 1, start + 16)) AS total FROM v, s")
def udtf(spark: SparkSession, sf: str) -> DataFrame:
    """windows_of(array, m, stride) as a table function, joined laterally in SQL."""
    register_sql(spark)
    read(spark, sf, "embeddings").createOrReplaceTempView("profile_embeddings")
    return spark.sql("SELECT vec_id, t.start, t.total FROM profile_embeddings, LATERAL windows_of(transform(embedding, x -> round(cast(x AS double) * 10000)), 16, 16) t")


def register_sql(spark: SparkSession) -> None:
    """The SQL surface: table function windows_of and function window_corr."""
    class WindowsOf:
        def eval(self, w, m: int, stride: int):
            for s in range(0, len(w) - m + 1, stride):
                yield s, float(sum(w[s : s + m]))

    spark.udtf.register("windows_of", F.udtf(WindowsOf, returnType="start long, total double"))

    @F.pandas_udf("double")
    def window_corr(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([float(np.corrcoef(x, y)[0, 1]) if np.std(x) > 0 and np.std(y) > 0 else 0.0 for x, y in zip(a, b)])

    spark.udf.register("window_corr", window_corr)


@query("WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS w FROM embeddings) SELECT a.vec_id, round((64 * list_inner_product(a.w, b.w) - list_sum(a.w) * list_sum(b.w)) / (sqrt(64 * list_inner_product(a.w, a.w) - list_sum(a.w) * list_sum(a.w)) * sqrt(64 * list_inner_product(b.w, b.w) - list_sum(b.w) * list_sum(b.w))), 5) AS r FROM v a JOIN v b ON b.vec_id = a.vec_id + 1")
def sql_surface(spark: SparkSession, sf: str) -> DataFrame:
    register_sql(spark)
    read(spark, sf, "embeddings").createOrReplaceTempView("profile_embeddings")
    return spark.sql("SELECT a.vec_id, round(window_corr(a.embedding, b.embedding), 5) AS r FROM profile_embeddings a JOIN profile_embeddings b ON b.vec_id = a.vec_id + 1")


# Sources and sinks


def _round_trip(df: DataFrame, kind: str, **options) -> DataFrame:
    from uuid import uuid4

    from profilespark.session import shared_dir

    path = f"{shared_dir(df.sparkSession)}/round-trip-{kind}-{uuid4().hex}"
    df.write.format(kind).options(**options).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).options(**options).load(path)


_ORDERS = "SELECT o_orderkey, o_orderstatus, o_orderpriority FROM orders"


def _orders(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority")


@query(_ORDERS)
def src_parquet(spark: SparkSession, sf: str) -> DataFrame:
    return _round_trip(_orders(spark, sf), "parquet")


@query(_ORDERS)
def src_csv(spark: SparkSession, sf: str) -> DataFrame:
    return _round_trip(_orders(spark, sf), "csv", header="true")


@query(_ORDERS)
def src_json(spark: SparkSession, sf: str) -> DataFrame:
    return _round_trip(_orders(spark, sf), "json")


@query(_ORDERS)
def src_orc(spark: SparkSession, sf: str) -> DataFrame:
    return _round_trip(_orders(spark, sf), "orc")


@query("SELECT event_id // 1024 AS chunk, min(event_id) AS base_pos, count(*) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS total FROM events GROUP BY 1")
def src_chunked(spark: SparkSession, sf: str) -> DataFrame:
    """The layout for long series: one row per chunk with its values as an array, written, read again and summed."""
    from profilespark.operators.tiles import tile
    from profilespark.sources.series import ticks

    back = _round_trip(tile(ticks(spark, sf), 1, 1024), "parquet")
    return back.select("chunk", "base_pos", F.size("vals").cast("long").alias("n"), F.aggregate("vals", F.lit(0.0), lambda a, x: a + x).cast("long").alias("total"))


@query("SELECT vec_id FROM embeddings")
def ml_vec(spark: SparkSession, sf: str) -> DataFrame:
    """Arrays as ML vectors through clustering and back; only the ids are compared, clusters depend on the library."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    v = read(spark, sf, "embeddings").select("vec_id", array_to_vector(F.col("embedding").cast("array<double>")).alias("features"))
    return KMeans(k=4, seed=1, maxIter=3).fit(v).transform(v).filter("prediction between 0 and 3").select("vec_id")

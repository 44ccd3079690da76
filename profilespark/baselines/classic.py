"""What the predicted profile is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from profilespark.functions.correlation import corr, znorm
from profilespark.operators.motifs import predict_motifs
from profilespark.operators.profile import reduce_best
from profilespark.operators.tiles import haloed, windows


def brute_profile(stream: DataFrame, archive: DataFrame, m: int, exclusion: int | None = None) -> DataFrame:
    """Every window of ``stream`` against every window of ``archive`` in column expressions: the plain answer, for small inputs only."""
    q, r = windows(stream, m), windows(archive, m).selectExpr("series_id AS nn_series", "start AS nn_start", "w AS v")
    pairs = q.join(r)
    if exclusion is not None:
        pairs = pairs.filter((F.col("series_id") != F.col("nn_series")) | (F.abs(F.col("start") - F.col("nn_start")) > exclusion))
    return reduce_best(pairs.select("series_id", "start", F.round(corr(F.col("w"), F.col("v")), 6).alias("corr"), "nn_series", "nn_start"))


def sta_lta(series: DataFrame, n_short: int, n_long: int, on: float) -> DataFrame:
    """(series_id, pos, ratio, fired): mean amplitude over the last n_short values against the last n_long; null until n_long are there."""
    w = Window.partitionBy("series_id", "chunk").orderBy("pos")
    amp = F.abs("value")
    rows = haloed(series, n_long - 1, 0).select(
        "series_id", "pos", "own", F.sum(amp).over(w.rowsBetween(1 - n_short, 0)).alias("s"), F.sum(amp).over(w.rowsBetween(1 - n_long, 0)).alias("l"), F.count("*").over(w.rowsBetween(1 - n_long, 0)).alias("n")
    )
    ratio = F.when((F.col("n") == n_long) & (F.col("l") > 0), F.round((F.col("s") * n_long) / (F.col("l") * n_short), 6))
    return rows.filter("own").select("series_id", "pos", ratio.alias("ratio"), F.coalesce(ratio >= on, F.lit(False)).cast("int").alias("fired"))


def matched_filter(series: DataFrame, templates: DataFrame, m: int, threshold: float) -> DataFrame:
    """Windows at ``threshold`` or more like one of ``templates(rank, ..., w)``."""
    return predict_motifs(series, templates, m).filter(F.col("corr") >= threshold)


def majority(labelled: DataFrame, label: str = "truth") -> DataFrame:
    """The most frequent label, ties to the smaller."""
    return labelled.groupBy(label).count().orderBy(F.col("count").desc(), label).limit(1)


def lsh_profile(stream: DataFrame, archive: DataFrame, m: int, bucket: float = 4.0, tables: int = 4, seed: int = 1) -> tuple[DataFrame, DataFrame]:
    """Approximate best matches by random projections of z-normalised windows, and the spread of candidates per query.

    Returns (profile, candidates per query); queries without a candidate are absent from the profile. The spread is the
    objection to indexing: work per query is not bounded.
    """
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    def vectors(series: DataFrame) -> DataFrame:
        z = windows(series, m).select("series_id", "start", "w", znorm(F.col("w")).alias("z"))
        return z.select("series_id", "start", "w", array_to_vector(F.transform("z", lambda x: x / F.lit(float(m) ** 0.5))).alias("v"))

    q, r = vectors(stream), vectors(archive)
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=bucket / m**0.5, numHashTables=tables, seed=seed).fit(r)
    keyed = lambda d, *names: model.transform(d).select(*names, F.posexplode("h").alias("t", "b")).withColumn("b", F.xxhash64(F.col("b").cast("string")))
    left = keyed(q, "series_id", "start", "w")
    right = keyed(r.selectExpr("series_id AS nn_series", "start AS nn_start", "w AS x", "v"), "nn_series", "nn_start", "x")
    pairs = left.join(right, ["t", "b"]).dropDuplicates(["series_id", "start", "nn_series", "nn_start"])
    spread = pairs.groupBy("series_id", "start").agg(F.count("*").alias("candidates"))
    scored = pairs.select("series_id", "start", F.round(corr(F.col("w"), F.col("x")), 6).alias("corr"), "nn_series", "nn_start")
    return reduce_best(scored), spread


def spread_summary(spread: DataFrame, queries: int) -> DataFrame:
    return spread.agg(F.percentile("candidates", 0.5).alias("p50"), F.percentile("candidates", 0.99).alias("p99"), F.max("candidates").alias("most"), F.round(F.count("*") / F.lit(queries), 6).alias("answered"))


def dictionary(archive: DataFrame, m: int, entries: int, seed: int = 1) -> DataFrame:
    """A dictionary of cluster centres of disjoint z-normalised windows, in the form of a motif model."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    z = windows(archive, m, stride=m).select(array_to_vector(znorm(F.col("w"))).alias("v"))
    centres = KMeans(featuresCol="v", k=entries, seed=seed, maxIter=10).fit(z).clusterCenters()
    from profilespark.schemas import MODEL

    return archive.sparkSession.createDataFrame([(i, "centre", i, [float(x) for x in c], None) for i, c in enumerate(centres)], MODEL)

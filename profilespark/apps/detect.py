"""Detections, anomalies, catalogues and what follows from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from profilespark.operators.tiles import haloed

#: Places whose windows are put in order by one task.
CHUNK = 4096


def detect(profile: DataFrame, threshold: float, gap: int = 1) -> DataFrame:
    """(series_id, start, end, peak, n): windows at or above the threshold, neighbours at most ``gap`` apart merged into one run.

    Runs are found chunk by chunk; only runs, not windows, of a whole series are then put in order to join those that meet.
    """
    fired = profile.filter(F.col("corr") >= threshold).withColumn("chunk", F.floor(F.col("start") / CHUNK))
    local = Window.partitionBy("series_id", "chunk").orderBy("start")
    parts = fired.withColumn("new", F.coalesce((F.col("start") - F.lag("start").over(local) > gap).cast("int"), F.lit(1))).withColumn("part", F.sum("new").over(local))
    parts = parts.groupBy("series_id", "chunk", "part").agg(F.min("start").alias("start"), F.max("start").alias("end"), F.max("corr").alias("peak"), F.count("*").alias("n"))
    w = Window.partitionBy("series_id").orderBy("start")
    runs = parts.withColumn("new", F.coalesce((F.col("start") - F.lag("end").over(w) > gap).cast("int"), F.lit(1))).withColumn("run", F.sum("new").over(w))
    return runs.groupBy("series_id", "run").agg(F.min("start").alias("start"), F.max("end").alias("end"), F.max("peak").alias("peak"), F.sum("n").alias("n")).drop("run")


def anomalies(profile: DataFrame, smooth: int = 1, exclusion: int | None = None, top: int = 1) -> DataFrame:
    """(series_id, start, score, rank): the lowest stretches of each series, by the minimum over ``smooth`` neighbours.

    A place counts only if it is the lowest within ``exclusion`` places on both sides, so that one dip is reported once.
    """
    half, around = smooth // 2, exclusion or 0
    w = Window.partitionBy("series_id", "chunk").orderBy("start")
    low = haloed(profile.select("series_id", "start", "corr"), half + around, half + around, "start")
    low = low.withColumn("score", F.min("corr").over(w.rowsBetween(-half, half)) if half else F.col("corr"))
    if around:
        low = low.withColumn("best", F.min(F.struct("score", "start")).over(w.rowsBetween(-around, around))).filter(F.col("best.start") == F.col("start"))
    order = Window.partitionBy("series_id").orderBy("score", "start")
    return low.filter("own").withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= top).select("series_id", "start", "score", "rank")


def inject(series: DataFrame, kind: str, start: int, length: int, donor: DataFrame | None = None, ratio: int = 40) -> DataFrame:
    """``series`` with an altered stretch: ``reversed``, ``replaced`` by the donor's values at the same places, or ``diminished`` to
    ``ratio`` percent along a straight line. Values stay integers."""
    inside = (F.col("pos") >= start) & (F.col("pos") < start + length)
    if kind == "reversed":
        return series.select("series_id", F.when(inside, F.lit(2 * start + length - 1) - F.col("pos")).otherwise(F.col("pos")).cast("long").alias("pos"), "value")
    if kind == "replaced":
        other = donor.filter(inside).select("pos", F.col("value").alias("other"))
        return series.join(other, "pos", "left").select("series_id", "pos", F.coalesce("other", "value").alias("value"))
    if kind == "diminished":
        cut_ = F.expr(f"value - (value * (pos - {start}) * {100 - ratio}) div ({length} * 100)")
        return series.select("series_id", "pos", F.when(inside, cut_).otherwise(F.col("value")).cast("long").alias("value"))
    raise ValueError(kind)


def segment(profile: DataFrame, n: int, m: int, chunk_len: int = CHUNK) -> DataFrame:
    """(series_id, cut, arcs, ideal, score): how many match arcs cross each place against the number that random arcs would; low scores
    part regimes. Needs exact match places in the same series of n windows.

    Arcs are summed chunk by chunk; what a chunk starts from is the sum of those before it, so only chunks, not places, of a whole series are
    put in order."""
    arcs = profile.filter(F.col("nn_series") == F.col("series_id")).select("series_id", F.least("start", "nn_start").alias("a"), F.greatest("start", "nn_start").alias("b"))
    marks = arcs.select("series_id", F.explode(F.array(F.struct((F.col("a") + 1).alias("cut"), F.lit(1).alias("d")), F.struct(F.col("b").alias("cut"), F.lit(-1).alias("d")))).alias("x"))
    sums = marks.groupBy("series_id", F.col("x.cut").alias("cut")).agg(F.sum("x.d").alias("d"))
    last = F.lit((n - 1) // chunk_len).cast("long")
    chunks = profile.select("series_id").distinct().select("series_id", F.explode(F.sequence(F.lit(0).cast("long"), last)).alias("chunk"))
    totals = sums.groupBy("series_id", F.floor(F.col("cut") / chunk_len).alias("chunk")).agg(F.sum("d").alias("t"))
    before = Window.partitionBy("series_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    chunks = chunks.join(totals, ["series_id", "chunk"], "left").select("series_id", "chunk", F.coalesce(F.sum("t").over(before), F.lit(0)).alias("base"))
    places = F.sequence(F.col("chunk") * chunk_len, F.least(F.col("chunk") * chunk_len + chunk_len, F.lit(n).cast("long")) - 1)
    spread = chunks.select("series_id", "chunk", "base", F.explode(places).alias("cut"))
    w = Window.partitionBy("series_id", "chunk").orderBy("cut").rowsBetween(Window.unboundedPreceding, 0)
    out = spread.join(sums, ["series_id", "cut"], "left").withColumn("arcs", F.col("base") + F.sum(F.coalesce("d", F.lit(0))).over(w))
    ideal = F.lit(2.0) * F.col("cut") * (n - F.col("cut")) / n
    edge = (F.col("cut") < m) | (F.col("cut") >= n - m)
    return out.select("series_id", "cut", "arcs", F.round(ideal, 6).alias("ideal"), F.when(edge | (ideal <= 0), F.lit(1.0)).otherwise(F.round(F.least(F.col("arcs") / ideal, F.lit(1.0)), 6)).alias("score"))


def range_join(points: DataFrame, intervals: DataFrame, point: str, low: str, high: str, keys: list[str], width: int, how: str = "inner") -> DataFrame:
    """Rows of ``points`` inside [low, high] of ``intervals`` with equal keys: buckets of ``width`` make it an equi-join."""
    left = points.withColumn("_bucket", F.floor(F.col(point) / width))
    right = intervals.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    cond = [left[k].eqNullSafe(right[k]) for k in keys] + [left["_bucket"] == right["_bucket"], left[point] >= right[low], left[point] <= right[high]]
    joined = left.join(right.drop(*[]), cond, how)
    return joined.drop(left["_bucket"]).drop(right["_bucket"])


def match_events(runs: DataFrame, catalogue: DataFrame, tol: int = 0, width: int = 1024) -> DataFrame:
    """``catalogue(event_id, series_id, first, last, ...)`` with ``found``: whether a run of detections overlaps it within ``tol``.

    Both sides are cut into buckets, joined on them, and the overlap is checked; each event is reported once.
    """
    a = runs.select("series_id", F.col("start").alias("s"), F.col("end").alias("e")).withColumn("b", F.explode(F.sequence(F.floor((F.col("s") - tol) / width), F.floor((F.col("e") + tol) / width))))
    c = catalogue.withColumn("b", F.explode(F.sequence(F.floor(F.col("first") / width), F.floor(F.col("last") / width))))
    hit = c.join(a, ["series_id", "b"]).filter((F.col("s") <= F.col("last") + tol) & (F.col("e") >= F.col("first") - tol)).select("event_id").distinct().withColumn("found", F.lit(1))
    return catalogue.join(hit, "event_id", "left").withColumn("found", F.coalesce("found", F.lit(0)))


def suppress(detections: DataFrame, similarity: DataFrame, threshold: float, width: int = 1024) -> DataFrame:
    """Detections none of whose windows is at ``threshold`` or more like a known artefact (``similarity``: profile against artefacts).

    Detections are cut into buckets and joined on them; those that a bad window hits are left out.
    """
    bad = similarity.filter(F.col("corr") >= threshold).select("series_id", F.col("start").alias("at"), F.floor(F.col("start") / width).alias("b"))
    cut_ = detections.select("series_id", "start", "end").withColumn("b", F.explode(F.sequence(F.floor(F.col("start") / width), F.floor(F.col("end") / width))))
    hit = cut_.join(bad, ["series_id", "b"]).filter((F.col("at") >= F.col("start")) & (F.col("at") <= F.col("end"))).select("series_id", "start", "end").distinct()
    return detections.join(hit, ["series_id", "start", "end"], "left_anti").select(*detections.columns)


def mask_artefacts(archive_windows: DataFrame, similarity: DataFrame, threshold: float) -> DataFrame:
    """Archive windows without those like a known artefact, so that a model learns to ignore them."""
    bad = similarity.filter(F.col("corr") >= threshold).select("series_id", "start")
    return archive_windows.join(bad, ["series_id", "start"], "left_anti")


def coincidence(detections: DataFrame, slot: int, least: int, place: Column | None = None) -> DataFrame:
    """(place, slot, n_stations): slots in which at least so many different stations fired."""
    keyed = detections.select((place if place is not None else F.lit("all")).alias("place"), F.floor(F.col("start") / slot).alias("slot"), "series_id")
    return keyed.groupBy("place", "slot").agg(F.count_distinct("series_id").alias("n_stations")).filter(F.col("n_stations") >= least)


def group_detections(rows: DataFrame, leaders: DataFrame, threshold: float) -> DataFrame:
    """(key columns, leader, corr): each window joins the first leader at ``threshold`` or more, or none (-1). Leaders are a motif
    model trained on the detections, so no two are alike."""
    from profilespark.operators.motifs import predict_windows

    out = predict_windows(rows, leaders, "key")
    return out.withColumn("leader", F.when(F.col("corr") >= threshold, F.col("best_rank")).otherwise(F.lit(-1)))


def classify_rows(rows: DataFrame) -> DataFrame:
    """(series_id, start, label, corr) of ``rows(series_id, start, label, corr)``: the label of the larger value, ties to the smaller label."""
    best = F.min(F.struct((-F.col("corr")).alias("c"), "label")).alias("b")
    return rows.groupBy("series_id", "start").agg(best).select("series_id", "start", F.col("b.label").alias("label"), (-F.col("b.c") + F.lit(0.0)).alias("corr"))


def classify(predictions: dict[str, DataFrame]) -> DataFrame:
    """(series_id, start, label, corr): the class whose model gives the larger value, ties to the smaller label."""
    rows = None
    for label in sorted(predictions):
        part = predictions[label].select("series_id", "start", F.lit(label).alias("label"), "corr")
        rows = part if rows is None else rows.unionByName(part)
    return classify_rows(rows)

"""Orders and frames that avoid single tasks give what the plain window functions give."""

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from profilespark.apps import detect as apps
from profilespark.operators import motifs, tiles
from profilespark.operators.ranking import ntiles, numbered
from profilespark.schemas import MODEL


@pytest.fixture(scope="module")
def values(spark):
    v = np.random.default_rng(1).integers(0, 50, 503)
    return spark.createDataFrame([("s", i, int(x), float(x)) for i, x in enumerate(v)], "series_id string, pos long, value long, corr double").persist()


def test_places_and_tiles(values):
    rows, total = numbered(values, F.col("value").desc(), F.col("pos"))
    want = {r["pos"]: r["n"] for r in values.select("pos", (F.row_number().over(Window.orderBy(F.col("value").desc(), "pos")) - 1).alias("n")).collect()}
    assert total == 503 and {r["pos"]: r["place"] for r in rows.collect()} == want
    for n in (1, 5, 7, 600):
        tile = (F.ntile(n).over(Window.orderBy(F.col("value").desc(), "pos")) - 1).alias("t")
        assert {r["pos"]: r["tile"] for r in ntiles(values, n, F.col("value").desc(), F.col("pos")).collect()} == {r["pos"]: r["t"] for r in values.select("pos", tile).collect()}
    assert ntiles(values.limit(0), 5, F.col("pos")).count() == 0


@pytest.mark.parametrize("chunk", [7, 100, 4096])
def test_frames_with_halo(values, chunk):
    w = Window.partitionBy("series_id", "chunk").orderBy("pos").rowsBetween(-3, 5)
    got = tiles.haloed(values, 3, 5, chunk_len=chunk).withColumn("s", F.sum("value").over(w)).filter("own")
    plain = values.withColumn("s", F.sum("value").over(Window.partitionBy("series_id").orderBy("pos").rowsBetween(-3, 5)))
    assert sorted((r["pos"], r["s"]) for r in got.collect()) == sorted((r["pos"], r["s"]) for r in plain.collect())


def test_anomalies_are_reported_once(spark):
    v = [0.9] * 60
    for i, x in ((20, 0.1), (21, 0.2), (22, 0.3), (45, 0.4)):
        v[i] = x
    p = spark.createDataFrame([("s", i, x) for i, x in enumerate(v)], "series_id string, start long, corr double")
    got = [(r["start"], r["score"]) for r in apps.anomalies(p, exclusion=10, top=2).orderBy("rank").collect()]
    assert got == [(20, 0.1), (45, 0.4)]
    assert apps.anomalies(p, smooth=5, exclusion=10).first()["start"] in range(18, 23)


def test_large_models_are_refused(spark, monkeypatch):
    model = spark.createDataFrame([(0, "s", 0, [1.0] * 100, 1.0)], MODEL)
    monkeypatch.setattr(motifs, "MODEL_BYTES", 100)
    with pytest.raises(ValueError):
        motifs.model_matrix(model)


@pytest.mark.parametrize("chunk", [3, 4096])
def test_runs_join_over_chunks(spark, monkeypatch, chunk):
    monkeypatch.setattr(apps, "CHUNK", chunk)
    v = [1, 1, 1, 1, 0, 1, 0, 0, 0, 1, 1, 0, 0, 1]
    p = spark.createDataFrame([("s", i, float(x)) for i, x in enumerate(v)], "series_id string, start long, corr double")
    got = lambda g: sorted((r["start"], r["end"], r["n"]) for r in apps.detect(p, 0.5, g).collect())
    assert got(1) == [(0, 3, 4), (5, 5, 1), (9, 10, 2), (13, 13, 1)]
    assert got(3) == [(0, 5, 5), (9, 13, 3)]

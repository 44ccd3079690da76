"""Sessions and shared folders."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def local_session(cpus: int = 8, partitions: int | None = None, memory: str = "8g") -> SparkSession:
    """A session for tests and benches; on a cluster the given session is used as it is."""
    return (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(partitions or cpus))
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )


def one_thread(spark: SparkSession) -> None:
    """Matrix products of the tasks made from here on use one thread each: the tasks fill the cores already, and threads of many
    workers that wait for each other slow small products down."""
    for name in ("OMP_NUM_THREADS", "OPENBLAS_NUM_THREADS", "MKL_NUM_THREADS"):
        spark.sparkContext.environment.setdefault(name, "1")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, from spark.checkpoint.dir. A temporary one stands in only where all tasks run on this machine."""
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isEmpty():
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if not configured and not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(configured or tempfile.mkdtemp(prefix="spark-shared-"))
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
    return current.get()


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder for a table that cuts lineage; ``clean`` removes all of an application's."""
    return f"{shared_dir(spark).rstrip('/')}/scratch/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, path: str) -> DataFrame:
    """Write df as Parquet at ``path`` and read it back."""
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def written(df: DataFrame, name: str) -> DataFrame:
    """``stored`` at a fresh path in the shared folder."""
    return stored(df, scratch(df.sparkSession, name))


def remove(spark: SparkSession, path: str) -> None:
    """Delete a scratch table whose results have been stored reliably."""
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def clean(spark: SparkSession) -> None:
    """Remove the scratch tables of this application, once their results have been read."""
    remove(spark, f"{shared_dir(spark).rstrip('/')}/scratch/{spark.sparkContext.applicationId}")


def cut(df: DataFrame) -> DataFrame:
    """Cut lineage by a reliable checkpoint."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def forget(spark: SparkSession) -> None:
    """Collect the driver's garbage, so that Spark deletes shuffle files and checkpoints that nothing refers to any more; else they stay until
    the driver's memory happens to run short, which a driver of many small steps does late."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()

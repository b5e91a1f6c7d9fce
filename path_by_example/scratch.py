"""The scratch folder that driver and executors share, and frames whose lineage is cut there."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_FOLDER: list[tempfile.TemporaryDirectory] = []


def _local_folder() -> str:
    if not _FOLDER:
        _FOLDER.append(tempfile.TemporaryDirectory(prefix="pbe-scratch-"))
        atexit.register(_FOLDER[0].cleanup)
    return _FOLDER[0].name


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a temporary one only where a local session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return f"file://{_local_folder()}"


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage: write ``df`` as Parquet to the shared folder and read it back."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def there(frame: DataFrame) -> bool:
    """Whether the files that a frame reads are still in place."""
    spark = frame.sparkSession
    for file in frame.inputFiles()[:1]:
        path = spark._jvm.org.apache.hadoop.fs.Path(file)
        return path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path)
    return False


def removed(*frames: DataFrame) -> None:
    """Delete the files of frames that ``written`` returned and that nothing reads any more."""
    for frame in frames:
        spark = frame.sparkSession
        for file in frame.inputFiles()[:1]:
            folder = spark._jvm.org.apache.hadoop.fs.Path(file).getParent()
            folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def released(spark: SparkSession) -> None:
    """Let go of the shuffle files of finished steps: Spark drops them when the driver collects its garbage."""
    gc.collect()
    spark._jvm.System.gc()

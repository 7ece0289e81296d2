"""Tables that cut lineage, in the folder that driver and executors share (``spark.checkpoint.dir``)."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_own = ""


def shared_dir(spark: SparkSession) -> str:
    """The shared folder; a temporary one only on one machine whose session names none, as in tests."""
    global _own
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if spark.sparkContext.master != "local" and not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    _own = _own or tempfile.mkdtemp(prefix="cubeforge-")
    return _own


def kept(df: DataFrame, name: str, **options) -> DataFrame:
    """Write as Parquet and read back; a retried task or a lost executor repeats only what wrote this table."""
    path = f"{shared_dir(df.sparkSession)}/cubeforge/{name}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._cubeforge_path = path
    return back


def discard(df: DataFrame) -> None:
    """Delete the files of a ``kept`` frame that nothing reads any more."""
    jvm, spark = df.sparkSession._jvm, df.sparkSession
    path = jvm.org.apache.hadoop.fs.Path(df._cubeforge_path)
    path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def held(df: DataFrame) -> tuple[DataFrame, int]:
    """Checkpoint into the shared folder, partitions as they are, and count the rows on the way.

    Unlike files that are read back, a checkpoint keeps which rows lie together. Spark deletes it with the frame where
    ``spark.cleaner.referenceTracking.cleanCheckpoints`` is set.
    """
    context = df.sparkSession.sparkContext
    if not context.getCheckpointDir():
        context.setCheckpointDir(f"{shared_dir(df.sparkSession)}/cubeforge")
    seen = Observation()
    back = df.observe(seen, F.count(F.lit(1)).alias("n")).checkpoint()
    return back, int(seen.get["n"])


def kept_together(df: DataFrame, keys) -> tuple[DataFrame, int]:
    """Write as Parquet, sorted by ``keys`` within partitions, count on the way and read back.

    A partition is a file of a single row group, which no reader splits: rows that lay together are read by one task, in order.
    """
    path = f"{shared_dir(df.sparkSession)}/cubeforge/together-{uuid.uuid4().hex}"
    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("n")).sortWithinPartitions(*keys).write.option("parquet.block.size", 512 << 20).parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._cubeforge_path = path
    return back, int(seen.get["n"])

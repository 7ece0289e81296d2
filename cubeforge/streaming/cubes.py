"""Cubes over streams: windowed, cascaded, complete, and kept up to date from micro-batches."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.operators.divide import divide_cube
from cubeforge.plans.spec import CubeSpec
from cubeforge.sources.store import shared_dir


def events_stream(spark: SparkSession, sf_dir: str, name: str = "events.parquet") -> DataFrame:
    """The events table as a file stream; ts as an instant, which watermarks ask for."""
    schema = spark.read.parquet(f"{sf_dir}/{name}").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def exploded(stream: DataFrame, dims, keys) -> DataFrame:
    """A row per grouping: dims null where ALL, gid; ``keys`` (the window) in all of them."""
    k = len(dims)
    copies = stream.select("*", F.explode(F.array(*[F.lit(g).cast("long") for g in range(1 << k)])).alias("gid"))
    blank = [F.when(F.col("gid").bitwiseAND(F.lit(1 << (k - 1 - i))) == 0, F.col(d)).alias(d) for i, d in enumerate(dims)]
    return copies.select(*blank, "gid", *[c for c in copies.columns if c not in (*dims, "gid")])


def windowed_cube(stream: DataFrame, dims, value: str, size: str, late: str, slide: str | None = None) -> DataFrame:
    """Per event-time window and grouping, one keyed aggregate with a watermark; state: 2^k rows a cell and window."""
    with_mark = exploded(stream.withWatermark("ts", late), dims, ("ts",))
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return with_mark.groupBy(window, *dims, "gid").agg(F.count("*").alias("n"), F.sum(value).alias("total"))


def chain_cascade(stream: DataFrame, dims, value: str, size: str, late: str) -> DataFrame:
    """One chain of the lattice as stateful aggregates on top of each other, finest first; returns the coarsest."""
    rows = stream.withWatermark("ts", late).groupBy(F.window("ts", size), *dims).agg(F.count("*").alias("n"), F.sum(value).alias("total"))
    for i in range(len(dims) - 1, 0, -1):
        rows = rows.groupBy("window", *dims[:i]).agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
    return rows


def complete_cube(stream: DataFrame, dims, value: str) -> DataFrame:
    return exploded(stream, dims, ()).groupBy(*dims, "gid").agg(F.count("*").alias("n"), F.sum(value).alias("total"))


def drained(rows: DataFrame, mode: str = "append", name: str = "stream") -> DataFrame:
    """Run a stream over what is there and return what it put out: files for append, the last table for complete.

    A stream without any input gives an empty table.
    """
    spark = rows.sparkSession
    base = f"{shared_dir(spark)}/cubeforge/{name}-{uuid.uuid4().hex}"
    writer = rows.writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).outputMode(mode)
    if mode == "append":
        query = writer.format("parquet").option("path", f"{base}/out").start()
        query.awaitTermination()
        return spark.read.schema(rows.schema).parquet(f"{base}/out") if _batches(spark, f"{base}/out") is not None else _nothing(rows)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/versions/{number}")

    writer.foreachBatch(put).start().awaitTermination()
    last = _latest(spark, f"{base}/versions")
    return _nothing(rows) if last is None else spark.read.schema(rows.schema).parquet(f"{base}/versions/{last}")


def _nothing(rows: DataFrame) -> DataFrame:
    return rows.sparkSession.createDataFrame([], rows.schema)


def _batches(spark: SparkSession, folder: str) -> list[str] | None:
    """Names in a folder of the shared store; None if there is no such folder."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    files = path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf())
    return [x.getPath().getName() for x in files.listStatus(path)] if files.exists(path) else None


def _latest(spark: SparkSession, folder: str, below: int = 1 << 62) -> int | None:
    """The greatest number under ``below`` of a batch whose version is complete."""
    done = [int(n) for n in _batches(spark, folder) or [] if n.isdigit() and int(n) < below and "_SUCCESS" in (_batches(spark, f"{folder}/{n}") or [])]
    return max(done, default=None)


def maintained_cube(stream: DataFrame, spec: CubeSpec, folder: str | None = None, **options) -> DataFrame:
    """Keep a stored cube current: the cube of each micro-batch, merged into it state by state.

    Only sums, counts, least and greatest values are kept, so a batch costs its own cube and one merge, never a look at old rows; other aggregates
    are refused. Versions lie under their batch's number in ``folder`` beside the stream's checkpoint: a batch that is tried again starts from the
    version before it and overwrites its own, and a restarted stream goes on from the last. A stream without input gives an empty cube.
    """
    merge = {"sum": F.sum, "count": F.sum, "min": F.min, "max": F.max}
    if odd := [a.kind for a in spec.aggs if a.kind not in merge]:
        raise ValueError(f"a maintained cube takes {sorted(merge)}, not {odd}")
    spark = stream.sparkSession
    base = folder or f"{shared_dir(spark)}/cubeforge/maintained-{uuid.uuid4().hex}"
    versions = f"{base}/versions"

    def put(batch: DataFrame, number: int) -> None:
        delta = divide_cube(batch, spec, **options).all()
        before = _latest(spark, versions, number)
        both = delta if before is None else spark.read.schema(delta.schema).parquet(f"{versions}/{before}").unionByName(delta)
        merged = both.groupBy(*spec.dims, "gid").agg(*[merge[a.kind](a.name).alias(a.name) for a in spec.aggs])
        merged.write.mode("overwrite").parquet(f"{versions}/{number}")
        for old in _batches(spark, versions) or []:  # the version before stays, for a batch that is tried again
            if before is not None and old.isdigit() and int(old) < before:
                path = spark._jvm.org.apache.hadoop.fs.Path(f"{versions}/{old}")
                path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)

    query = stream.writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).foreachBatch(put).start()
    query.awaitTermination()
    last = _latest(spark, versions)
    if last is None:
        return divide_cube(spark.createDataFrame([], stream.schema), spec).all()
    return spark.read.parquet(f"{versions}/{last}")


__all__ = ["chain_cascade", "complete_cube", "drained", "events_stream", "exploded", "maintained_cube", "windowed_cube"]

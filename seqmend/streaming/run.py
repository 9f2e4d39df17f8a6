"""Run a stream over the files of a folder and keep its result as files."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def shared_folder(spark: SparkSession) -> str:
    """Where checkpoints and results of streams lie: the folder all executors share; a local master without one gets its own."""
    at = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return f"file://{tempfile.mkdtemp(prefix='seqmend-')}"


def to_table(spark: SparkSession, path: str, plan: Callable[[DataFrame], DataFrame], name: str, mode: str = "append", key: str | None = None, files: int | None = None) -> DataFrame:
    """Everything that is there now, once, through Parquet files: all rows (append), or the last row of each key (update).

    ``files`` is how many files a micro-batch takes; all by default. A batch that is run
    again after a failure writes the same folder again.
    """
    if (mode == "update") != (key is not None) or mode not in ("append", "update"):
        raise ValueError("mode is append, or update with a key")
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    if at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isFile():  # a stream watches a folder
        reader, path = reader.option("pathGlobFilter", at.getName()), at.getParent().toString()
    if files:
        reader = reader.option("maxFilesPerTrigger", files)
    stream = plan(reader.parquet(path))
    base = f"{shared_folder(spark)}/seqmend-streams/{name}-{uuid.uuid4().hex}"
    writer = stream.writeStream.option("checkpointLocation", f"{base}/checkpoint").outputMode(mode).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/rows").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/rows")

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(f"{base}/rows/batch={number}")

    writer.foreachBatch(write).start().awaitTermination()
    rows = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("_batch", T.IntegerType())])).option("recursiveFileLookup", "true").parquet(f"{base}/rows")
    others = [c for c in stream.columns if c != key]
    last = rows.groupBy(key).agg(F.max_by(F.struct(*others), "_batch").alias("_last"))
    return last.select(*[F.col(c) if c == key else F.col(f"_last.{c}").alias(c) for c in stream.columns])


def to_files(stream: DataFrame, path: str, checkpoint: str, every: str | None = "1 minute"):
    """Exactly once into Parquet by status; a batch that is run again writes the same folder again. every None: what is there now."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").partitionBy("status").parquet(f"{path}/batch={number}")

    trigger = {"processingTime": every} if every else {"availableNow": True}
    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(**trigger).start()

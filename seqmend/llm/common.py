"""What the operators share: staged tables, gapless numbering and vectorised words."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Texts are worked on in slices of about so many bytes, which bounds a worker's memory.
SLICE_BYTES = 8 << 20


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. One is made only for a local master without a setting."""
    at = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    global _local
    if _local is None:
        _local = tempfile.mkdtemp(prefix="seqmend-")
    return f"file://{_local}"


_local: str | None = None
_staged: list[tuple[SparkSession, str]] = []


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it again: later stages start from the files, whoever is lost."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/seqmend-llm/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _staged.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def sweep() -> None:
    """Delete the staged tables of this process. Frames that read them are no longer usable."""
    while _staged:
        spark, path = _staged.pop()
        try:
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the session has ended: nothing can be deleted through it
            return


atexit.register(sweep)


def shipped(spark: SparkSession, value) -> Callable:
    """Broadcast value, its classes by value too, and return a function that loads it on an executor.

    A plain broadcast pickles the package's classes by name, which needs an installed
    copy on every executor. Call the function once a task.
    """
    sent = spark.sparkContext.broadcast(cloudpickle.dumps(value))
    return lambda: cloudpickle.loads(sent.value)


def shuffle_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def array_literal(values: list, kind: str) -> Column:
    """A long list of numbers as one literal: Spark folds the cast once, the plan holds no child for each."""
    if not values:
        return F.array().cast(f"array<{kind}>")
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def number_within(df: DataFrame, keys: list[str], order: list[Column], at: str, buckets: int | None = None) -> DataFrame:
    """Add ``at``: 0, 1, ... without gaps among the rows of each key, however many rows a key has.

    Rows of a key are dealt over buckets by a hash of their order columns; counts of
    the buckets give each bucket's first number, and a window numbers the rows of a
    bucket. keys must not be null.
    """
    buckets = buckets or 4 * shuffle_partitions(df.sparkSession)
    dealt = df.withColumn("_bucket", F.pmod(F.xxhash64(F.lit(7), *order), F.lit(buckets)))
    counts = dealt.groupBy(*keys, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*keys).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(*keys, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    own = Window.partitionBy(*keys, "_bucket").orderBy(*order)
    ranked = dealt.withColumn("_rank", F.row_number().over(own) - 1)
    return ranked.join(starts, [*keys, "_bucket"]).withColumn(at, F.col("_start") + F.col("_rank")).drop("_bucket", "_rank", "_start")


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each piece holds about ``most`` bytes of text, one row at least."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            done = size[at - 1] if at else 0
            end = max(at + 1, int(np.searchsorted(size, done + most, side="right")))
            yield batch.slice(at, end - at)
            at = end


def split_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Lower-case A-Z and take runs of [^\\x20\\x09-\\x0D]: each word's text, its code, and the words that codes name."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(pc.fill_null(texts, "")))
    owner = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
    flat = lists.flatten()
    full = pc.not_equal(flat, "").to_numpy(zero_copy_only=False)
    if not full.all():
        owner, flat = owner[full], flat.filter(pa.array(full))
    coded = flat.dictionary_encode()
    return owner, coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist()


def ragged_take(values: np.ndarray, starts: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """values[starts[c]:starts[c + 1]] for each c of codes, end to end."""
    length = (starts[1:] - starts[:-1])[codes]
    total = int(length.sum())
    shift = starts[codes] - (np.cumsum(length) - length)
    return values[np.repeat(shift, length) + np.arange(total)]

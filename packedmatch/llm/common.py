"""Shared pieces: bounded slices of Arrow batches and ranks without a single hot window."""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SLICE_BYTES = 2 << 20

#: Workers are kept between tasks; memory that a batch needed goes back to the system, not to a pool of the process.
pa.set_memory_pool(pa.system_memory_pool())


try:
    _trim = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError):  # another C library
    _trim = None


def trim() -> None:
    """Hand freed memory back to the system: workers wait for later tasks beside the executor's heap, with what their largest batch needed."""
    if _trim:
        _trim(0)


def documents(spark, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def bounded(batches: Iterator[pa.RecordBatch], column: str | int, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches so that `column` (binary or string) has about `most` bytes a piece; a longer value stands alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        ends = np.cumsum(lengths, dtype=np.int64)
        at = 0
        while at < batch.num_rows:
            base = ends[at - 1] if at else 0
            upto = max(at + 1, int(np.searchsorted(ends, base + most, side="right")))
            yield batch.slice(at, upto - at)
            at = upto
    batch = None
    trim()


def values(batch: pa.RecordBatch, column: str) -> np.ndarray:
    return batch.column(column).to_numpy(zero_copy_only=False)


def sql_bytes(name: str = "text") -> Column:
    """A string column as its UTF-8 bytes."""
    return F.col(name).cast("binary")


def bucketed(scratch, df: DataFrame, key: str, total: int, name: str) -> DataFrame:
    """`df` written to the shared folder in buckets by hash of `key`, so that what is learned about a key joins it without moving its rows.

    Buckets hold some 24 of the `total` megabytes each, and are as many as a shuffle has parts at least: Spark would rather shuffle a table of
    fewer buckets anew. Spark knows buckets only of tables in its catalog; the entry goes as soon as it is read.
    """
    spark = df.sparkSession
    buckets = int(min(100_000, max(int(spark.conf.get("spark.sql.shuffle.partitions")), total // (24 << 20))))
    table = f"packedmatch_{name}_{uuid.uuid4().hex}"
    df.write.format("parquet").bucketBy(buckets, key).option("path", f"{scratch.root}/{name}").saveAsTable(table)
    out = spark.table(table)
    spark.sql(f"DROP TABLE {table}")
    return out


def gapless(df: DataFrame, within: list[str], order: list[Column], out: str, spread: Column, buckets: int = 256) -> DataFrame:
    """Add `out`: 0, 1, 2 … within each value of `within`, with no task that holds a whole value.

    Rows are dealt to `buckets` by `spread`; each bucket is numbered by itself, and the numbers of rows in the
    buckets before it are added. The table of counts has (values of `within`) x `buckets` rows at most.
    """
    dealt = df.withColumn("_bucket", F.pmod(spread, F.lit(buckets)).cast("int"))
    counts = dealt.groupBy(*within, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*within).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(within)], F.col("_bucket").alias("_b"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    own = Window.partitionBy(*within, "_bucket").orderBy(*order)
    match = [dealt[c].eqNullSafe(starts[f"_k{i}"]) for i, c in enumerate(within)] + [dealt["_bucket"] == starts["_b"]]
    on = match[0]
    for m in match[1:]:
        on = on & m
    numbered = dealt.withColumn("_own", F.row_number().over(own) - 1)
    keys = [numbered[c].eqNullSafe(starts[f"_k{i}"]) for i, c in enumerate(within)]
    on = numbered["_bucket"] == starts["_b"]
    for k in keys:
        on = on & k
    joined = numbered.join(starts, on)
    return joined.select(*[numbered[c] for c in df.columns], (F.col("_start") + F.col("_own")).cast("long").alias(out))

"""Reading the given tables and the packed form; writing packed tables and matches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_texts(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options) -> DataFrame:
    """Texts from Parquet, ORC, CSV, JSON or plain files; CSV and JSON need a schema, so that nothing is inferred by a scan."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def write_packed(packed: DataFrame, path: str, rows_a_file: int = 0) -> None:
    """Packed rows sorted within files by id and block, so that row groups are skipped by id."""
    out = packed.sortWithinPartitions("id", "block_no").write.mode("overwrite")
    (out.option("maxRecordsPerFile", rows_a_file) if rows_a_file else out).parquet(path)


def write_bucketed(packed: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed by id: joins on id with tables of as many buckets do not shuffle."""
    packed.write.mode("overwrite").bucketBy(buckets, "id").sortBy("id").saveAsTable(name)


def write_matches(matches: DataFrame, path: str, by: str | None = "pattern_id", kind: str = "parquet") -> None:
    out = matches.write.mode("overwrite").format(kind)
    (out.partitionBy(by) if by and by in matches.columns else out).save(path)


def event_lines(events: DataFrame) -> DataFrame:
    """(id, text): a character for each event of a user, in order of time and event_id (v view, c click, p purchase, s signup, e error)."""
    mark = F.substring(F.col("event_type"), 1, 1)
    line = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", mark.alias("m")))), lambda x: x["m"]), "")
    return events.groupBy(F.col("user_id").alias("id")).agg(line.alias("text"))

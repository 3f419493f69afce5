"""Long texts in blocks: halos of any width, and where an end falls in the code."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from packedmatch.operators.codec import charset, is_implicit, needed, row_trie
from packedmatch.session import ensure_shipped


def tails(packed: DataFrame, width: int) -> DataFrame:
    """(id, row_key, block_no, tail): the last `width` characters of each block of texts of several, read from its last elements."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n > 0 and blocks > 1").select("id", "row_key", "block_no", *needed(packed))

    def run(batches):
        for b in batches:
            out = []
            for i in range(b.num_rows):
                t = row_trie(b, i, implicit)
                got, left, e = [], width, len(t.tokens) - 1
                while left > 0 and e >= 0:
                    got.append(t.phrase(int(t.tokens[e]), left))
                    left -= len(got[-1])
                    e -= 1
                out.append("".join(reversed(got)))
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("row_key"), b.column("block_no"), pa.array(out, pa.string())], ["id", "row_key", "block_no", "tail"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, row_key long, block_no int, tail string")


def _signatures(halo: pd.Series, signature: pd.Series) -> pd.Series:
    """Signatures of blocks that also know the characters of their halo."""
    joined = [None if s is None else (int.from_bytes(s) | int.from_bytes(charset(h))).to_bytes(len(s)) if h else s for h, s in zip(halo, signature)]
    return pd.Series(joined, dtype=object)


def widen_halo(packed: DataFrame, width: int) -> DataFrame:
    """The packed table with halos of `width` characters, for m + k beyond what was stored: tails of a few bytes a block are handed on.

    A block may be shorter than the width, so the tails of all earlier blocks within reach are joined. The signatures learn the new characters.
    """
    t = tails(packed, width)
    size = packed.agg(F.min(F.when((F.col("n") > 0) & (F.col("block_no") + 1 < F.col("blocks")), F.col("u")))).first()[0] or 1
    reach = -(-width // size)
    handed = t.select("id", "row_key", F.explode(F.sequence(F.col("block_no") + 1, F.col("block_no") + reach)).alias("_to"), "block_no", "tail")
    joined = handed.groupBy(F.col("id").alias("_i"), F.col("row_key").alias("_k"), "_to").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("block_no", "tail"))), lambda x: x["tail"]), "").alias("_before"))
    out = packed.join(joined, (packed["row_key"] == joined["_k"]) & packed["id"].eqNullSafe(joined["_i"]) & (packed["block_no"] == joined["_to"]), "left")
    wide = out.select(*[F.when(F.col("block_no") > 0, F.expr(f"right(coalesce(_before, ''), {width})")).otherwise(F.col("halo")).alias("halo") if c == "halo" else packed[c] for c in packed.columns])
    return wide.withColumn("charset", F.when(F.col("blocks") > 1, F.pandas_udf(_signatures, "binary")("halo", "charset")).otherwise(F.col("charset")))


def phrase_of_position(matches: DataFrame, lengths: DataFrame) -> DataFrame:
    """Matches with the element in which each ends (as-of): the last phrase start at or before it.

    `lengths` has (id, block_no, elem_no, u, l); a window over ends and starts together, no range join.
    """
    points = lengths.select("id", F.col("u").alias("_p"), F.lit(0).alias("_kind"), "elem_no").unionByName(matches.select("id", F.col("end_pos").alias("_p"), F.lit(1).alias("_kind"), F.lit(None).cast("int").alias("elem_no")))
    last = Window.partitionBy("id").orderBy("_p", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    return points.withColumn("elem_no", F.last("elem_no", ignorenulls=True).over(last)).where("_kind = 1").select("id", F.col("_p").alias("end_pos"), "elem_no")


def phrase_by_range(matches: DataFrame, lengths: DataFrame, width: int = 64) -> DataFrame:
    """The same as a range join: phrases are dealt to the buckets of `width` positions that they touch, ends to theirs."""
    p = lengths.select(F.col("id").alias("_i"), "elem_no", "u", "l", F.explode(F.sequence(F.floor(F.col("u") / width), F.floor((F.col("u") + F.col("l") - 1) / width))).alias("_bucket"))
    m = matches.withColumn("_own", F.floor(F.col("end_pos") / width))
    return m.join(p, (F.col("id") == F.col("_i")) & (F.col("_own") == F.col("_bucket")) & (F.col("end_pos") >= F.col("u")) & (F.col("end_pos") <= F.col("u") + F.col("l") - 1)).select("id", "end_pos", "elem_no")

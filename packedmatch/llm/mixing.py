"""Mixing sources to target weights by Pfair scheduling.

Documents of a source form blocks of ``block`` documents. With target weight w (its exact share of all weights), block i of
a source (from 0) is released at floor(i / w) and due at ceil((i + 1) / w), in slots of one block. Earliest deadline first over
the released blocks, with ties to the tighter next window and then the name, keeps every source less than one block
from its real target at every slot of a phase. The driver steps through the slots once (one step a block) with whole
numbers of any size, so nothing is rounded; the slots of blocks are written to one table, ``STEPS`` at a time, so the driver holds no
more of them however many documents there are, and a block's size never depends on their number.

A source that has fewer documents than its share runs out; then a new phase begins, with the weights of those that go on.
No document is dropped or repeated: phases go on until all are placed. There are as many phases as
sources at most. Numbers of documents within a source are counted in hash buckets, so a source that holds a third of all rows is
no single task.

Defined results: a null source is a source; repeated rows are placed each; a source without weight, or with a weight of
zero or less, is placed after all others; an empty table gives no rows. With `total`, the targets are first rounded to whole
parts of `total` (at least 1 each), and the bound holds against these.
"""

from __future__ import annotations

import heapq
import math
from fractions import Fraction
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from packedmatch.llm import bundles
from packedmatch.llm.common import documents, gapless
from packedmatch.session import Scratch, ensure_shipped

#: STEPS: slots that the driver holds at once.
BLOCK, STEPS, FILE_BYTES = 16, 1 << 18, 64 << 20
#: Shares are shown in these parts where their exact whole numbers are too large for a long.
SHOWN = 1 << 52


def whole_weights(weights: dict[str, float], total: int) -> dict[str, int]:
    """Weights as whole numbers of at least 1, with a sum of `total` (or the number of sources), by largest remainders."""
    total = max(total, len(weights))
    share = sum(Fraction(w).limit_denominator(10**12) for w in weights.values())
    exact = {s: Fraction(w).limit_denominator(10**12) * total / share for s, w in weights.items()}
    out = {s: max(1, int(x)) for s, x in exact.items()}
    by_rest = sorted(exact, key=lambda s: (-(exact[s] - int(exact[s])), s))
    left = total - sum(out.values())
    for s in by_rest[: max(0, left)]:
        out[s] += 1
    while sum(out.values()) > total:  # ones that were raised to 1 are paid for by the largest
        out[max(out, key=lambda s: (out[s], s))] -= 1
    return out


def exact_weights(weights: dict[str, float]) -> dict[str, int]:
    """Whole numbers in exactly the proportions of `weights`."""
    parts = {s: Fraction(w) for s, w in weights.items()}
    scale = math.lcm(*(x.denominator for x in parts.values()))
    whole = {s: int(x * scale) for s, x in parts.items()}
    common = math.gcd(*whole.values())
    return {s: w // common for s, w in whole.items()}


def steps(weights: dict[str, int], blocks: dict[str, int] | None = None):
    """(slot, source) of block after block by earliest deadline first: in one period, or with `blocks` to the end of the phase.

    A phase ends when the source that runs out first has all its blocks behind it.
    """
    total = sum(weights.values())
    most = weights if blocks is None else blocks
    length = min(-(-most[s] * total // w) for s, w in weights.items())
    waiting = [(0, s) for s in sorted(weights)]  # (release, source)
    heapq.heapify(waiting)
    ready: list = []
    placed = dict.fromkeys(weights, 0)
    for slot in range(length):
        while waiting and waiting[0][0] <= slot:
            _, s = heapq.heappop(waiting)
            i, w = placed[s], weights[s]
            due = -(-(i + 1) * total // w)
            after = (i + 1) * total // w  # the next block's release: an overlapping window is the tighter one
            heapq.heappush(ready, (due, after - due, s))
        if not ready:  # the last slot of a phase, whose block another source would have had
            break
        _, _, s = heapq.heappop(ready)
        placed[s] += 1
        if placed[s] < most[s]:
            heapq.heappush(waiting, (placed[s] * total // weights[s], s))
        yield slot, s


def pattern(weights: dict[str, int], blocks: dict[str, int] | None = None) -> dict[str, list[int]]:
    """Slots of each source's blocks, as `steps` places them."""
    placed: dict[str, list[int]] = {s: [] for s in weights}
    for slot, s in steps(weights, blocks):
        placed[s].append(slot)
    return placed


def phased(blocks: dict[str, int], weights: dict[str, float], total: int | None = None):
    """Of each phase: (first slot, {source: whole weight}, {source: blocks placed so far}, its steps, which are to be read to their end)."""
    left = {s: n for s, n in blocks.items() if n}
    slot = 0
    while left:
        active = [s for s in left if weights.get(s, 0) > 0] or sorted(left)
        target = {s: weights[s] if weights.get(s, 0) > 0 else 1.0 for s in active}
        whole = exact_weights(target) if total is None else whole_weights(target, total)
        took = dict.fromkeys(active, 0)

        def counted():
            for at, s in steps(whole, {s: left[s] for s in active}):
                took[s] += 1
                yield at, s

        yield slot, whole, took, counted()
        slot += sum(took.values())
        left = {s: n - took.get(s, 0) for s, n in left.items() if n > took.get(s, 0)}


def phases(blocks: dict[str, int], weights: dict[str, float], total: int | None = None):
    """Phases [(first slot, {source: (whole weight, first block, slots of its blocks from the phase's first)})]."""
    out, done = [], dict.fromkeys(blocks, 0)
    for slot, whole, took, walk in phased(blocks, weights, total):
        held: dict[str, list[int]] = {s: [] for s in took}
        for at, s in walk:
            held[s].append(at)
        out.append((slot, {s: (whole[s], done[s], held[s]) for s in took}))
        for s, n in took.items():
            done[s] += n
    return out


def schedule(docs: DataFrame, weights: dict[str, float] | None = None, power: float = 0.5, block: int = BLOCK, id_col: str = "doc_id", source_col: str = "source", total: int | None = None, row_col: str | None = None) -> DataFrame:
    """(_id, _source, _block, _slot, _place: its order in the slot, …) of every row, and _row where `row_col` names the rows.

    Without `weights` the target of a source is its number of documents to the power `power`. _w of _period is the
    target share in the phase.
    """
    spark = docs.sparkSession
    own = [F.col(row_col).alias("_row")] if row_col else []
    named = docs.select(F.col(id_col).alias("_id"), F.coalesce(F.col(source_col).cast("string"), F.lit("\u0000")).alias("_source"), *own)
    counts = {r[0]: r[1] for r in named.groupBy("_source").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row for each source
    blocks = {s: -(-n // block) for s, n in counts.items()}
    target = {s: float(n) ** power for s, n in counts.items()} if weights is None else weights
    number_of = {s: i for i, s in enumerate(sorted(counts))}
    scratch, shares, cells, following = Scratch(spark), [], [], np.zeros(len(counts), np.int64)
    path, waiting = f"{scratch.root}/slots", 0

    def told() -> None:
        """Some blocks' slots, by source, block and phase, added to the table."""
        held = [np.concatenate(c) for c in zip(*cells)] if cells else [np.zeros(0, t) for t in (np.int32, np.int32, np.int64, np.int64)]
        spark.createDataFrame(pa.table(held, names=["_t", "_phase", "_b", "_slot"])).write.mode("append").parquet(path)
        cells.clear()

    for number, (slot, whole, took, walk) in enumerate(phased(blocks, target, total)):
        while part := list(islice(walk, STEPS)):
            who = np.fromiter((number_of[s] for _, s in part), np.int32, len(part))
            order = np.argsort(who, kind="stable")
            who, slots = who[order], np.fromiter((at for at, _ in part), np.int64, len(part))[order] + slot
            first = np.flatnonzero(np.diff(who, prepend=-1))
            sizes = np.diff(first, append=len(who))
            inner = np.arange(len(who)) - np.repeat(first, sizes)
            cells.append([who, np.full(len(who), number, np.int32), following[who] + inner, slots])
            following[who[first]] += sizes
            waiting += len(part)
            if waiting >= STEPS:
                told()
                waiting = 0
        period = sum(whole.values())
        shown = period if period < 1 << 62 else SHOWN
        shares += [(s, number_of[s], number, w if shown == period else (2 * w * SHOWN + period) // (2 * period), shown) for s, w in whole.items()]
    if cells or not shares:
        told()
    slots = spark.read.schema("_t int, _phase int, _b long, _slot long").parquet(path)
    plan = spark.createDataFrame(shares, "_s string, _n int, _q int, _w long, _period long")
    names = spark.createDataFrame(list(number_of.items()), "_m string, _t2 int")
    ranked = gapless(named, ["_source"], [F.col(c) for c in named.columns if c != "_source"], "_rank", F.xxhash64("_id"), 256)
    blocked = ranked.withColumn("_block", F.floor(F.col("_rank") / block)).withColumn("_place", F.pmod(F.col("_rank"), F.lit(block)))
    coded = blocked.join(F.broadcast(names), F.col("_source") == F.col("_m"))
    slotted = coded.join(slots, (F.col("_t2") == F.col("_t")) & (F.col("_block") == F.col("_b")))
    weighed = slotted.join(F.broadcast(plan), (F.col("_t") == F.col("_n")) & (F.col("_phase") == F.col("_q")))
    return weighed.select("_id", "_source", "_block", "_place", "_slot", "_phase", "_w", "_period", *(["_row"] if row_col else []))


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", file_bytes: int = FILE_BYTES, **options) -> DataFrame:
    """The documents (all columns), laid out in the order of the schedule: files by slot, rows within a file by slot and place.

    Rows are scheduled each, also those of equal or null id. They lie in bundles while their ids and sources are scheduled, and are dealt
    to files once: slots are known, so equal stretches of them are the files, of about `file_bytes` of text each.
    """
    spark = docs.sparkSession
    ensure_shipped(spark)
    scratch = Scratch(spark)
    id_place, source_place = docs.columns.index(id_col), docs.columns.index(source_col)

    def marks(b: pa.RecordBatch) -> list[bytes]:
        held = pa.BufferOutputStream()
        sources = b.column(source_place).cast(pa.string())
        with pa.ipc.new_stream(held, pa.schema([("source", pa.string())])) as out:
            out.write_batch(pa.RecordBatch.from_arrays([sources], ["source"]))
        return [bundles.ids_of(b, id_place).astype("<i8").tobytes(), held.getvalue().to_pybytes()]

    def slim(batches):
        for b in batches:
            for bundle, ids, sources in zip(*(b.column(c).to_pylist() for c in ("bundle", "ids", "sources"))):
                ids = np.frombuffer(ids, "<i8")
                yield pa.RecordBatch.from_arrays([pa.array(bundles.rows_of(bundle, len(ids))), pa.array(ids), bundles.opened(sources).column(0)], ["row", "id", "source"])

    packed = bundles.bundled(scratch, docs, text_col, "bundles", "ids binary, sources binary", marks)
    listed = packed.select("bundle", "ids", "sources").mapInArrow(slim, "row long, id long, source string")
    placed = scratch.write(schedule(listed, id_col="id", row_col="row", **options).select(F.col("_row").alias("row"), F.struct("_slot", "_place").alias("at")), "placed")
    size, slots = packed.agg(F.sum("n_bytes")).first()[0] or 0, (placed.agg(F.max("at._slot")).first()[0] or 0) + 1
    files = int(max(1, -(-size // file_bytes)))

    def dealt(batches):
        for b in batches:
            for bundle, data, rows, at in zip(*(b.column(c) for c in ("bundle", "data", "row", "at"))):
                which, places = bundles.own(bundle.as_py(), rows.as_py())
                held = bundles.opened(data.as_py()).take(pa.array(places))
                yield pa.RecordBatch.from_arrays([at.values.take(pa.array(which)), pa.StructArray.from_arrays(held.columns, fields=list(held.schema))], ["at", "doc"])

    at = T.StructType([T.StructField("_slot", T.LongType()), T.StructField("_place", T.LongType())])
    rows = bundles.told(packed, placed, "inner").mapInArrow(dealt, T.StructType([T.StructField("at", at), T.StructField("doc", docs.schema)]))
    ordered = rows.repartitionById(files, F.expr(f"cast(floor(at._slot * {files}D / {slots}D) as int)")).sortWithinPartitions("at")
    return ordered.select(*[F.col("doc").getField(c).alias(c) for c in docs.columns])


def op6_pfair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its source, block, slot, the target share in its phase, and the phase."""
    rows = schedule(documents(spark, sf_dir))
    return rows.select(F.col("_id").alias("doc_id"), F.col("_source").alias("source"), F.col("_block").cast("long").alias("block"), F.col("_place").cast("int").alias("place"), F.col("_slot").cast("long").alias("slot"), F.col("_phase").alias("phase"), F.col("_w").alias("weight"), F.col("_period").alias("weights"))

"""Benchmark decontamination as a prefix-filtered set join.

Every window of an item (13 consecutive words, or the whole item if it is shorter) is a set of positioned word
shingles. A document contains the window only if it contains all of its shingles, so at containment 1 the necessary
prefix is one shingle: the window's rarest. Rarity is counted over all documents. A document is joined by its own shingles
with the prefix shingles; a candidate must leave room for the window on both sides (length and position), and is then
verified word for word. Hits are the document words inside any verified window.

The prefix index is built from the benchmark, which is read in blocks of at most ``block_bytes`` of text; each block
is broadcast and scanned against all documents, so the broadcast has a fixed bound and a larger benchmark means more
scans, never a larger broadcast. Shingle counts a task sends on are as many as the block has shingles at most.

Defined results: null and empty texts, on either side, have no words and hit nothing; repeated document rows each keep
their row; repeated items each count; items with a null id are named by an empty string.
"""

from __future__ import annotations

import hashlib
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from packedmatch.llm.common import bounded, documents, sql_bytes, values
from packedmatch.session import Scratch, ensure_shipped

WINDOW, SHINGLE, BLOCK_BYTES = 13, 5, 2 << 20

#: Lower-cases A-Z and turns 0x00-0x2F, 0x3A-0x60 and 0x7B-0x7F into blanks; other bytes stay.
_TABLE = bytes(32 if c < 0x30 or 0x3A <= c <= 0x40 or 0x5B <= c <= 0x60 or 0x7B <= c <= 0x7F else c + 32 if 0x41 <= c <= 0x5A else c for c in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(_TABLE).split() if text else []


def windows_of(words: list[bytes], window: int = WINDOW) -> list[tuple[bytes, ...]]:
    n = min(window, len(words))
    return [tuple(words[i : i + n]) for i in range(len(words) - n + 1)] if n else []


def _pieces(window: tuple[bytes, ...], shingle: int):
    n = min(shingle, len(window))
    return [(window[i : i + n], i) for i in range(len(window) - n + 1)]


def shingle_vocabulary(items: list[tuple[str, bytes]], window: int, shingle: int) -> set[tuple[bytes, ...]]:
    return {s for _, text in items for w in windows_of(words_of(text), window) for s, _ in _pieces(w, shingle)}


def _by_first(shingles) -> dict[bytes, dict[int, dict]]:
    """first word -> length -> {shingle: what}; looked up once for each document word."""
    out: dict = {}
    for s, what in shingles:
        out.setdefault(s[0], {}).setdefault(len(s), {})[s] = what
    return out


def _counting(held, shingle: int):
    def run(batches):
        firsts, seen = _by_first((s, i) for i, s in enumerate(held.value)), Counter()
        get = firsts.get
        for b in bounded(batches, "_bytes"):
            for text in values(b, "_bytes"):
                words = words_of(text)
                for i, w in enumerate(words):
                    if (found := get(w)) is not None:
                        for n, table in found.items():
                            if (k := table.get(tuple(words[i : i + n]))) is not None:
                                seen[k] += 1
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int64()), pa.array(list(seen.values()), pa.int64())], ["k", "n"])

    return run


def prefix_index(items: list[tuple[str, bytes]], rarity: dict[tuple[bytes, ...], int], window: int, shingle: int):
    """[(rarest shingle, [(its place in the window, window words, item numbers)])], ordered by rarity."""
    owners: dict[tuple[bytes, ...], list[int]] = defaultdict(list)
    for number, (_, text) in enumerate(items):
        for w in dict.fromkeys(windows_of(words_of(text), window)):
            owners[w].append(number)
    index: dict = defaultdict(list)
    for w, who in owners.items():
        piece, place = min(_pieces(w, shingle), key=lambda x: (rarity.get(x[0], 0), x[0], x[1]))
        index[piece].append((place, w, who))
    return sorted(index.items(), key=lambda x: (rarity.get(x[0], 0), x[0]))


def hits_of(words: list[bytes], firsts: dict) -> tuple[list[tuple[int, int]], set[int]]:
    """Spans of hit words (begin, end; in order of begin, may overlap) and the numbers of the items found."""
    spans, found = [], set()
    get, total = firsts.get, len(words)
    for i, w in enumerate(words):
        if (lengths := get(w)) is None:
            continue
        for n, table in lengths.items():
            if (entries := table.get(tuple(words[i : i + n]))) is None:
                continue
            for place, window, who in entries:
                at = i - place
                if at < 0 or at + len(window) > total:  # position and length bounds
                    continue
                if tuple(words[at : at + len(window)]) == window:
                    spans.append((at, at + len(window)))
                    found.update(who)
    return spans, found


def _covered(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, e in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([a, e])
    return [(a, e) for a, e in out]


def _joining(held, carried: bool, text_too: bool):
    """(_id, n_words, spans, items[, _bytes]); with `carried`, rows bring the spans and items of blocks before."""

    def run(batches):
        items, index = held.value
        firsts = _by_first(index)
        for b in bounded(batches, "_bytes"):
            n_words, spans, names = [], [], []
            before = (b.column("spans").to_pylist(), b.column("items").to_pylist()) if carried else None
            for row, text in enumerate(values(b, "_bytes")):
                words = words_of(text)
                got, who = hits_of(words, firsts)
                found = {items[x] for x in who}
                if before:
                    old = before[0][row]
                    got += list(zip(old[::2], old[1::2]))
                    found |= set(before[1][row])
                n_words.append(len(words))
                spans.append([x for s in _covered(got) for x in s])
                names.append(sorted(found))
            cols = [b.column("_id"), pa.array(n_words, pa.int64()), pa.array(spans, pa.list_(pa.int32())), pa.array(names, pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays([*cols, b.column("_bytes")] if text_too else cols, ["_id", "n_words", "spans", "items", "_bytes"][: 5 if text_too else 4])

    return run


def benchmark_blocks(benchmark: DataFrame, item_col: str, item_text_col: str, block_bytes: int) -> Iterator[list[tuple[str, bytes]]]:
    """Items (name, text) in blocks of at most `block_bytes` of text (a longer item is a block), one at a time on the driver."""
    listed = benchmark.select(F.coalesce(F.col(item_col).cast("string"), F.lit("")).alias("item"), sql_bytes(item_text_col).alias("t")).where("t is not null")
    block: list[tuple[str, bytes]] = []
    held = 0
    for row in listed.toLocalIterator():
        t = bytes(row["t"])
        if held and held + len(t) > block_bytes:
            yield block
            block, held = [], 0
        block.append((row["item"], t))
        held += len(t)
    yield block


def block_index(texts: DataFrame, items: list[tuple[str, bytes]], window: int, shingle: int):
    """Broadcast of (item names, prefix index) of a block, with rarity counted over all of `texts` (_bytes)."""
    sc = texts.sparkSession.sparkContext
    vocabulary = sorted(shingle_vocabulary(items, window, shingle))
    shared = sc.broadcast(vocabulary)
    counted = texts.select("_bytes").mapInArrow(_counting(shared, shingle), "k long, n long").groupBy("k").agg(F.sum("n").alias("n"))
    rarity = {vocabulary[r[0]]: r[1] for r in counted.collect()} if vocabulary else {}  # a block's shingles at most
    return sc.broadcast(([i for i, _ in items], prefix_index(items, rarity, window, shingle)))


def contamination_spans(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, shingle: int = SHINGLE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(_id, n_words, spans, items): of each document row its words, hit word spans [begin, end, …) and items found."""
    spark = docs.sparkSession
    ensure_shipped(spark)
    texts = docs.select(F.col(id_col).alias("_id"), sql_bytes(text_col).alias("_bytes"))
    told = T.StructType([texts.schema["_id"], *T._parse_datatype_string("n_words long, spans array<int>, items array<string>").fields])
    carried = T.StructType([*told.fields, T.StructField("_bytes", T.BinaryType())])
    scratch, now, blocks = Scratch(spark), None, benchmark_blocks(benchmark, item_col, item_text_col, block_bytes)
    items = next(blocks)
    while True:
        index, following = block_index(texts, items, window, shingle), next(blocks, None)
        if following is None:
            source = texts if now is None else now.select("_id", "_bytes", "spans", "items")
            return source.mapInArrow(_joining(index, now is not None, False), told)
        source = texts if now is None else now.select("_id", "_bytes", "spans", "items")
        after = scratch.write(source.mapInArrow(_joining(index, now is not None, True), carried), "block")
        if now is not None:
            scratch.drop(now)
        now, items = after, following


# spans are disjoint, as begin, end, begin, end …: their length is the signed sum
_HIT = "aggregate(transform(spans, (x, i) -> if(i % 2 = 1, x, -x)), 0L, (a, x) -> a + x)"


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", percent: int = 5, **options) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, items_sha256, contaminated): contaminated if at least `percent` of the words are hit."""
    spans = contamination_spans(docs, benchmark, id_col, **options).withColumn("hit", F.expr(_HIT))
    return spans.select(
        F.col("_id").alias(id_col),
        "n_words",
        F.col("hit").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        ((F.col("hit") > 0) & (F.col("hit") * 100 >= F.col("n_words") * percent)).alias("contaminated"),
    )


def keep_clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", percent: int = 5, **options) -> DataFrame:
    """The documents (all columns) that are not contaminated.

    Each row is judged by its own text, however many blocks the benchmark has: with one, rows are dropped where they are read, with more
    a whole row is the id that its spans carry. Rows of equal or null id are judged each; columns of any name stay as they are.
    """
    ensure_shipped(docs.sparkSession)
    window, shingle, size = (options.get(n, d) for n, d in (("window", WINDOW), ("shingle", SHINGLE), ("block_bytes", BLOCK_BYTES)))
    blocks = benchmark_blocks(benchmark, options.get("item_col", "item_id"), options.get("item_text_col", "text"), size)
    items = next(blocks)
    if next(blocks, None) is None:
        index, place = block_index(docs.select(sql_bytes(text_col).alias("_bytes")), items, window, shingle), docs.columns.index(text_col)

        def run(batches):
            firsts = _by_first(index.value[1])
            for b in bounded(batches, place):
                keep = []
                for text in b.column(place).cast(pa.binary()).to_numpy(zero_copy_only=False):
                    words = words_of(text)
                    hit = sum(e - a for a, e in _covered(hits_of(words, firsts)[0]))
                    keep.append(not (hit and hit * 100 >= len(words) * percent))
                yield b.filter(pa.array(keep, pa.bool_()))

        return docs.mapInArrow(run, docs.schema)
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(text_col).alias("text"))
    spans = contamination_spans(rows, benchmark, "row", "text", **options).withColumn("hit", F.expr(_HIT))
    clean = spans.where(~((F.col("hit") > 0) & (F.col("hit") * 100 >= F.col("n_words") * percent)))
    return clean.select(*[F.col("_id").getField(c).alias(c) for c in docs.columns])


def op3_prefix_filtered_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def brute_force(text: bytes | None, items: list[tuple[str, bytes]], window: int = WINDOW):
    """(n_words, n_hit, sorted item names): every window against every place; for tests."""
    words = words_of(text)
    hit, found = np.zeros(len(words), bool), set()
    for name, t in items:
        for w in windows_of(words_of(t), window):
            for i in range(len(words) - len(w) + 1):
                if tuple(words[i : i + len(w)]) == w:
                    hit[i : i + len(w)] = True
                    found.add(name)
    return len(words), int(hit.sum()), sorted(found)


def items_digest(names: list[str]) -> str:
    return hashlib.sha256(",".join(names).encode()).hexdigest()

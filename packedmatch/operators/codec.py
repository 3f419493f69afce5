"""Dictionary codes of texts: explicit labels, implicit labels, and a history-window code for size comparison.

A text is cut into blocks of ``block_chars`` characters that are coded by themselves, each a row of the packed table. ``row_key``
tells the blocks of one input row, whose id may be null or repeat, from all others; ``blocks`` is their number, so that what concerns a text of
one block, and most do, needs no shuffle. A row carries the ``halo_chars`` characters before its block, so that matches across blocks need no join, and a signature of
the characters of block and halo, by which blocks are skipped. Null texts have no row content (n is null);
empty texts have n = u = 0.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from packedmatch.model import EXPLICIT, IMPLICIT, Trie, code_points, explicit_trie, implicit_trie
from packedmatch.session import ensure_shipped

BLOCK_CHARS, HALO_CHARS = 4 << 20, 256


# ---- parsing ------------------------------------------------------------------------------------------------------
def parse_explicit(text: str) -> tuple[list[int], str]:
    """Greedy parse: (references, labels). The last phrase may repeat an earlier one, since a label is always left for it."""
    root: dict[str, int] = {}
    below: list[dict[str, int] | None] = [root]  # children by character, of the nodes that have any
    refs, labels, node, here = [], [], 0, root
    for c in text[:-1]:
        child = here.get(c)
        if child is None:
            refs.append(node)
            labels.append(c)
            here[c] = len(refs)
            below.append(None)
            node, here = 0, root
        else:
            node, here = child, below[child]
            if here is None:
                here = below[child] = {}
    if text:
        refs.append(node)
        labels.append(text[-1])
    return refs, "".join(labels)


def parse_implicit(text: str) -> tuple[str, list[int]]:
    """(alphabet, codes): the longest known phrase is emitted, then it is added with the next character."""
    alphabet = "".join(sorted(set(text)))
    below = {ord(c): i + 1 for i, c in enumerate(alphabet)}
    size, codes, node = len(alphabet), [], 0
    for c in map(ord, text):
        key = node << 21 | c
        child = below.get(key)
        if child is None:
            codes.append(node)
            size += 1
            below[key] = size
            node = below[c]
        else:
            node = child
    if node:
        codes.append(node)
    return alphabet, codes


def parse_history(text: str, most: int = 255) -> list[tuple[int, int, str]]:
    """(distance, length, next character) with phrases from anywhere in the text read so far; for size comparison alone."""
    out, seen, i = [], {}, 0
    while i < len(text):
        length, distance = 0, 0
        start = seen.get(text[i : i + 3])
        if start is not None:
            while length < most and i + length < len(text) - 1 and text[start + length] == text[i + length]:
                length += 1
            distance = i - start
        stop = min(i + length + 1, len(text))
        out.append((distance if length else 0, length, text[i + length]))
        for j in range(i, stop):
            seen[text[j : j + 3]] = j
        i = stop
    return out


def text_of_history(parts: list[tuple[int, int, str]]) -> str:
    out: list[str] = []
    for distance, length, c in parts:
        for _ in range(length):
            out.append(out[-distance])
        out.append(c)
    return "".join(out)


def charset(text: str) -> bytes:
    """256 bits; bit (code point mod 256) is set for each character."""
    bits = np.zeros(256, np.uint8)
    bits[np.unique(code_points(text)) % 256] = 1
    return np.packbits(bits).tobytes()


# ---- DataFrame forms ----------------------------------------------------------------------------------------------
def encode(df: DataFrame, id_col: str, text_col: str, codec: str = "explicit", block_chars: int = BLOCK_CHARS, halo_chars: int = HALO_CHARS, keep: list[str] | None = None) -> DataFrame:
    """The packed table of a text column: a row for each block, with the columns of `keep` carried along."""
    if codec not in ("explicit", "implicit"):
        raise ValueError(f"unknown codec {codec!r}")
    missing = [c for c in (id_col, text_col, *(keep or [])) if c not in df.columns]
    if missing:
        raise ValueError(f"no such column: {', '.join(missing)}")
    if dict(df.dtypes)[text_col] not in ("string",):
        raise TypeError(f"{text_col} is {dict(df.dtypes)[text_col]}, not string")
    ensure_shipped(df.sparkSession)
    carried = df.select(F.col(id_col).alias("id"), *(keep or []), F.col(text_col).alias("_text"))
    fixed = carried.columns[:-1]
    names = [f.split()[0] for f in (EXPLICIT if codec == "explicit" else IMPLICIT).split(", ")]

    def rows(text: str | None):
        if text is None:
            yield (1, 0, 1, None, None, None, None, None, None)
            return
        blocks = max(1, -(-len(text) // block_chars))
        for number, at in enumerate(range(0, max(len(text), 1), block_chars)):
            block, halo = text[at : at + block_chars], text[max(0, at - halo_chars) : at]
            body = parse_explicit(block) if codec == "explicit" else parse_implicit(block)
            n = len(body[0]) if codec == "explicit" else len(body[1])
            yield (blocks, number, at + 1, n, len(block), *body, halo, charset(halo + block))

    def run(batches):
        kinds = pa.schema([("row_key", pa.int64()), ("blocks", pa.int32()), ("block_no", pa.int32()), ("start_pos", pa.int64()), ("n", pa.int32()), ("u", pa.int32()), *([("refs", pa.list_(pa.int32())), ("labels", pa.string())] if codec == "explicit" else [("alphabet", pa.string()), ("codes", pa.list_(pa.int32()))]), ("halo", pa.string()), ("charset", pa.binary())])
        key = (TaskContext.get().partitionId() << 40) - 1
        for b in batches:
            own, cells, size = [], [], 0

            def out():
                columns = [b.column(c).take(pa.array(own, pa.int64())) for c in fixed]
                return pa.RecordBatch.from_arrays([*columns, *(pa.array(list(c), f.type) for c, f in zip(zip(*cells), kinds))], [*fixed, *names])

            texts = b.column("_text")
            for i in range(b.num_rows):
                key += 1
                for r in rows(texts[i].as_py()):
                    own.append(i)
                    cells.append((key, *r))
                    size += r[4] or 0
                    if size > 4 << 20:
                        yield out()
                        own, cells, size = [], [], 0
            if own:
                yield out()

    fields = ", ".join(f"`{c}` {t}" for c, t in carried.dtypes[:-1])
    return carried.mapInArrow(run, f"{fields}, {EXPLICIT if codec == 'explicit' else IMPLICIT}")


def is_implicit(packed: DataFrame) -> bool:
    return "codes" in packed.columns


def row_trie(batch: pa.RecordBatch, row: int, implicit: bool) -> Trie | None:
    """The dictionary of a packed row (None for a null text)."""
    if implicit:
        codes = batch.column("codes")[row]
        return implicit_trie(batch.column("alphabet")[row].as_py(), codes.values.to_numpy()) if codes.is_valid else None
    refs = batch.column("refs")[row]
    return explicit_trie(refs.values.to_numpy(), batch.column("labels")[row].as_py()) if refs.is_valid else None


def halo_of(batch: pa.RecordBatch, row: int, width: int) -> str:
    """The characters before a block; too few of them for a search that looks back `width` would lose matches, and are refused."""
    halo = batch.column("halo")[row].as_py() or ""
    if len(halo) < min(width, batch.column("start_pos")[row].as_py() - 1):
        raise ValueError(f"blocks carry {len(halo)} characters before them, the search needs {width}: use blocks.widen_halo(packed, {width})")
    return halo


def needed(packed: DataFrame) -> list[str]:
    return ["alphabet", "codes"] if is_implicit(packed) else ["refs", "labels"]


def decode(packed: DataFrame) -> DataFrame:
    """(id, text): the texts again, blocks put together in order; texts of one block are not shuffled."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.select("id", "row_key", "blocks", "block_no", *needed(packed))

    def run(batches):
        for b in batches:
            texts = [None if t is None else t.text() for t in (row_trie(b, i, implicit) for i in range(b.num_rows))]
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("row_key"), b.column("block_no"), pa.array(texts, pa.string())], ["id", "row_key", "block_no", "text"])

    schema = f"id {dict(cols.dtypes)['id']}, row_key long, block_no int, text string"
    single = cols.where("blocks = 1").mapInArrow(run, schema).select("id", "text")
    whole = F.transform(F.array_sort(F.collect_list(F.struct("block_no", "text"))), lambda x: x["text"])
    parts = cols.where("blocks > 1").mapInArrow(run, schema).groupBy("row_key", "id").agg(F.array_join(whole, "").alias("text"))
    return single.unionByName(parts.select("id", "text"))


def convert(packed: DataFrame, to: str) -> DataFrame:
    """The packed table under the other code, block by block."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    if (to == "implicit") == implicit:
        return packed
    cols = packed.select("id", "row_key", "blocks", "block_no", "start_pos", "u", *needed(packed), "halo", "charset")
    schema = IMPLICIT if to == "implicit" else EXPLICIT

    def run(batches):
        for b in batches:
            tries = [row_trie(b, i, implicit) for i in range(b.num_rows)]
            got = [(None, None) if t is None else (parse_implicit if to == "implicit" else parse_explicit)(t.text()) for t in tries]
            first = pa.array([g[0] for g in got], pa.string() if to == "implicit" else pa.list_(pa.int32()))
            second = pa.array([g[1] for g in got], pa.list_(pa.int32()) if to == "implicit" else pa.string())
            codes = second if to == "implicit" else first
            n = pa.array([None if c is None else len(c) for c in codes.to_pylist()], pa.int32())
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("id", "row_key", "blocks", "block_no", "start_pos")), n, b.column("u"), first, second, b.column("halo"), b.column("charset")], ["id", *[f.split()[0] for f in schema.split(", ")]])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, {schema}")


def elements(packed: DataFrame) -> DataFrame:
    """(id, block_no, elem_no, ref, label) of an explicit-label table; elem_no from 1."""
    spread = packed.select("id", "block_no", "labels", F.posexplode("refs").alias("_i", "ref"))
    return spread.select("id", "block_no", (F.col("_i") + 1).alias("elem_no"), "ref", F.substring("labels", F.col("_i") + 1, F.lit(1)).alias("label"))


def code_rows(packed: DataFrame) -> DataFrame:
    """(id, block_no, elem_no, code) of an implicit-label table."""
    return packed.select("id", "block_no", F.posexplode("codes").alias("_i", "code")).select("id", "block_no", (F.col("_i") + 1).alias("elem_no"), "code")


def validate(packed: DataFrame) -> DataFrame:
    """(id, block_no, rule) of every broken invariant of an explicit-label table; empty if all holds."""
    basic = packed.where("n is not null").select(
        "id",
        "block_no",
        F.array_compact(
            F.array(
                F.when(F.size("refs") != F.length("labels"), "a label for each reference"),
                F.when(F.exists(F.transform("refs", lambda r, i: (r < 0) | (r > i)), lambda x: x), "references point back"),
                F.when(F.col("n").cast("long") * (F.col("n") + 1) / 2 < F.col("u"), "n(n+1)/2 is at least u"),
            )
        ).alias("rules"),
    ).select("id", "block_no", F.explode("rules").alias("rule"))
    tokens = elements(packed)
    last = packed.select(F.col("id").alias("_id"), F.col("block_no").alias("_b"), F.col("n").alias("_n"))
    inner = tokens.join(last, (tokens["id"] == last["_id"]) & (tokens["block_no"] == last["_b"])).where(F.col("elem_no") < F.col("_n"))
    twice = inner.groupBy("id", "block_no", "ref", "label").count().where("count > 1").select("id", "block_no", F.lit("phrases but the last are unique").alias("rule"))
    from packedmatch.operators.trie import token_lengths

    total = token_lengths(packed).groupBy("id", "block_no").agg(F.sum("l").alias("s")).join(packed.select(F.col("id").alias("_i"), F.col("block_no").alias("_k"), "u"), (F.col("id") == F.col("_i")) & (F.col("block_no") == F.col("_k"))).where("s <> u").select("id", "block_no", F.lit("lengths add up to u").alias("rule"))
    return basic.unionByName(twice.distinct()).unionByName(total)


def stats(packed: DataFrame) -> DataFrame:
    """Sums by row: (id, block_no, n, u, ratio, bits, max_depth, tail_repeats)."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", "n", "u", *needed(packed))

    def run(batches):
        for b in batches:
            bits, deep, tail = [], [], []
            for i in range(b.num_rows):
                t = row_trie(b, i, implicit)
                each = max(1, int(t.nodes - 1).bit_length())
                bits.append(len(t.tokens) * (each + (0 if implicit else 8)))
                deep.append(int(t.depth.max(initial=0)))
                again = not implicit and len(t.tokens) > 1 and bool(((t.parent[1:-1] == t.parent[-1]) & (t.label[1:-1] == t.label[-1])).any())
                tail.append(again)
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("block_no"), b.column("n"), b.column("u"), pa.array(bits, pa.int64()), pa.array(deep, pa.int32()), pa.array(tail, pa.bool_())], ["id", "block_no", "n", "u", "bits", "max_depth", "tail_repeats"])

    out = cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, n int, u int, bits long, max_depth int, tail_repeats boolean")
    return out.withColumn("ratio", F.try_divide(F.col("n"), F.col("u")))


def may_contain(signature: Column, chars: str, absent: int) -> Column:
    """False only if more than `absent` characters of `chars` (repeats count) cannot be in a block, by its signature."""
    parts = []
    for bit, times in Counter(ord(c) % 256 for c in chars).items():
        byte = F.conv(F.hex(F.substring(signature, bit // 8 + 1, 1)), 16, 10).cast("int")
        parts.append(F.when(byte.bitwiseAND(F.lit(1 << (7 - bit % 8))) == 0, times).otherwise(0))
    while len(parts) > 1:  # a balanced sum: long patterns must not nest deeply
        parts = [parts[i] + parts[i + 1] if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    lacking = parts[0] if parts else F.lit(0)
    return lacking <= absent


def sizes_by_code(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, u, elc, ilc, hwc): characters and elements under each code."""
    ensure_shipped(df.sparkSession)
    cols = df.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("_text"))

    def run(batches):
        for b in batches:
            texts = b.column("_text").to_pylist()
            got = [(len(t), len(parse_explicit(t)[0]), len(parse_implicit(t)[1]), len(parse_history(t))) for t in texts]
            yield pa.RecordBatch.from_arrays([b.column("id"), *(pa.array(list(c), pa.int64()) for c in zip(*got))], ["id", "u", "elc", "ilc", "hwc"]) if got else pa.RecordBatch.from_arrays([b.column("id")] + [pa.array([], pa.int64())] * 4, ["id", "u", "elc", "ilc", "hwc"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, u long, elc long, ilc long, hwc long")


def running_starts(lengths: DataFrame) -> DataFrame:
    """Adds u, the 1-based position in the block of each element's phrase: one more than the lengths before it."""
    before = Window.partitionBy("id", "block_no").orderBy("elem_no").rowsBetween(Window.unboundedPreceding, -1)
    return lengths.withColumn("u", (F.coalesce(F.sum("l").over(before), F.lit(0)) + 1).cast("long"))

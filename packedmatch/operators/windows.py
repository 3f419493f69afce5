"""Relevant prefixes and suffixes of elements, read through references alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packedmatch.operators.anchors import Anchors, check_tau


class Windows:
    """Reads the parts of phrases that a search of width m + k needs; counts the labels read and the cases met."""

    def __init__(self, anchors: Anchors, width: int):
        self.a, self.width = anchors, width
        self.short = anchors.shortcuts(width)
        self.label = memoryview(anchors.trie.label)
        self.read = 0
        self.cases = [0, 0, 0]

    def length(self, v: int) -> int:
        anchor, steps = self.a.nearest(v)
        return steps + self.a.length[anchor]

    def up(self, v: int, n: int) -> str:
        """The last n labels of the phrase of v, read forward."""
        out, parent, label = [], self.a.parent, self.label
        for _ in range(n):
            out.append(label[v])
            v = parent[v]
        self.read += n
        out.reverse()
        return "".join(map(chr, out))

    def prefix(self, v: int, length: int) -> str:
        """The first min(width, length) characters of the phrase of v."""
        if length <= self.width:
            self.cases[0] += 1
            return self.up(v, length)
        anchor, steps = self.a.nearest(v)
        if anchor in self.short:
            self.cases[1] += 1
            return self.up(self.short[anchor], self.width)
        self.cases[2] += 1  # the element is deeper than the width, its anchor is not: fewer than 2 tau steps
        for _ in range(length - self.width):
            v = self.a.parent[v]
            self.read += 1
        return self.up(v, self.width)

    def suffix(self, before: str, v: int, length: int) -> tuple[str, str]:
        """(the last `width` characters of the text up to here, those of them in the phrase of v)."""
        own = self.up(v, min(length, self.width))
        return (before + own)[-self.width :] if self.width else "", own


def windows(packed: DataFrame, m: int, k: int, tau: int) -> DataFrame:
    """(id, block_no, elem_no, u, l, rpre, rsuf) of every element."""
    check_tau(tau)
    import pyarrow as pa

    from packedmatch.operators.codec import is_implicit, needed, row_trie
    from packedmatch.session import ensure_shipped

    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", "halo", *needed(packed))

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                w = Windows(Anchors(row_trie(b, i, implicit), tau), m + k)
                rows, u, suffix = [], 1, b.column("halo")[i].as_py() or ""
                for e, v in enumerate(w.a.trie.tokens.tolist(), 1):
                    n = w.length(v)
                    suffix, _ = w.suffix(suffix, v, n)
                    rows.append((e, u, n, w.prefix(v, n), suffix))
                    u += n
                if rows:
                    at = pa.array([i] * len(rows), pa.int64())
                    kinds = [pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.string()]
                    yield pa.RecordBatch.from_arrays([b.column("id").take(at), b.column("block_no").take(at), *(pa.array(list(c), t) for c, t in zip(zip(*rows), kinds))], ["id", "block_no", "elem_no", "u", "l", "rpre", "rsuf"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, elem_no int, u long, l int, rpre string, rsuf string")


def windows_of_text(lengths: DataFrame, texts: DataFrame, m: int, k: int) -> DataFrame:
    """The same from plain texts (id, text) and element positions (id, block_no, elem_no, u, l), by substrings; for checks."""
    w = m + k
    joined = lengths.join(texts.select(F.col("id").alias("_i"), F.col("text").alias("_t")), F.col("id") == F.col("_i"))
    last = F.col("u") + F.col("l") - 1
    first = F.greatest(F.lit(1), last - w + 1)
    return joined.select("id", "block_no", "elem_no", "u", "l", F.substring("_t", F.col("u").cast("int"), F.least(F.lit(w), F.col("l"))).alias("rpre"), F.substring("_t", first.cast("int"), (last - first + 1).cast("int")).alias("rsuf"))

"""The dictionary trie as tables: nodes, depths, ancestors, children, heights.

These relational forms serve inspection and cross-checks on small tables; searches use kernels on packed rows, whose
work does not shuffle. Iterations double pointers, so rounds grow with the logarithm of the depth, and each round is
written to the shared folder.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packedmatch.operators.codec import is_implicit, needed, row_trie
from packedmatch.session import Scratch, ensure_shipped


def nodes(packed: DataFrame) -> DataFrame:
    """(id, block_no, node_id, parent, label, depth, height), root left out."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", *needed(packed))

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                t = row_trie(b, i, implicit)
                n = t.nodes - 1
                if n:
                    at = pa.array([i] * n, pa.int64())
                    yield pa.RecordBatch.from_arrays([b.column("id").take(at), b.column("block_no").take(at), pa.array(range(1, n + 1), pa.int32()), pa.array(t.parent[1:], pa.int32()), pa.array(list(map(chr, t.label[1:].tolist()))), pa.array(t.depth[1:], pa.int32()), pa.array(t.heights()[1:], pa.int32())], ["id", "block_no", "node_id", "parent", "label", "depth", "height"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, node_id int, parent int, label string, depth int, height int")


def token_lengths(packed: DataFrame) -> DataFrame:
    """(id, block_no, elem_no, node_id, l): phrase length of every element."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", *needed(packed))

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                t = row_trie(b, i, implicit)
                n = len(t.tokens)
                if n:
                    at = pa.array([i] * n, pa.int64())
                    yield pa.RecordBatch.from_arrays([b.column("id").take(at), b.column("block_no").take(at), pa.array(range(1, n + 1), pa.int32()), pa.array(t.tokens, pa.int32()), pa.array(t.lengths(), pa.int32())], ["id", "block_no", "elem_no", "node_id", "l"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, elem_no int, node_id int, l int")


def phrases(packed: DataFrame) -> DataFrame:
    """(id, block_no, elem_no, phrase) of every element."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", *needed(packed))

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                t = row_trie(b, i, implicit)
                n = len(t.tokens)
                if n:
                    at = pa.array([i] * n, pa.int64())
                    yield pa.RecordBatch.from_arrays([b.column("id").take(at), b.column("block_no").take(at), pa.array(range(1, n + 1), pa.int32()), pa.array([t.phrase(v) for v in t.tokens.tolist()])], ["id", "block_no", "elem_no", "phrase"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, elem_no int, phrase string")


def depths_by_doubling(edges: DataFrame) -> DataFrame:
    """(id, block_no, node_id, depth) from (id, block_no, node_id, parent) alone, by doubling pointers."""
    scratch = Scratch(edges.sparkSession)
    now = scratch.write(edges.select("id", "block_no", "node_id", F.col("parent").alias("far"), F.lit(1).alias("depth")), "far")
    while not now.where("far > 0").isEmpty():
        up = now.select(F.col("id").alias("_i"), F.col("block_no").alias("_b"), F.col("node_id").alias("_n"), F.col("far").alias("_far"), F.col("depth").alias("_d"))
        step = now.join(up, (F.col("id") == F.col("_i")) & (F.col("block_no") == F.col("_b")) & (F.col("far") == F.col("_n")), "left")
        after = scratch.write(step.select("id", "block_no", "node_id", F.coalesce("_far", F.lit(0)).alias("far"), (F.col("depth") + F.coalesce("_d", F.lit(0))).alias("depth")), "far")
        scratch.drop(now)
        now = after
    return now.select("id", "block_no", "node_id", "depth")


def ancestors(nodes_df: DataFrame, rounds: int = 64) -> DataFrame:
    """(id, block_no, node_id, ancestor, distance): every proper ancestor but the root."""
    scratch = Scratch(nodes_df.sparkSession)
    parents = nodes_df.where("parent > 0").select("id", "block_no", "node_id", F.col("parent").alias("ancestor"), F.lit(1).alias("distance"))
    known = scratch.write(parents, "ancestors")
    reach = 1
    while reach < (1 << rounds):
        tail = known.select(F.col("id").alias("_i"), F.col("block_no").alias("_b"), F.col("node_id").alias("_n"), F.col("ancestor").alias("_a"), F.col("distance").alias("_d"))
        longer = known.where(F.col("distance") == reach).join(tail, (F.col("id") == F.col("_i")) & (F.col("block_no") == F.col("_b")) & (F.col("ancestor") == F.col("_n"))).select("id", "block_no", "node_id", F.col("_a").alias("ancestor"), (F.col("distance") + F.col("_d")).alias("distance"))
        longer = scratch.write(longer, "longer")
        if longer.isEmpty():
            return known
        known = scratch.write(known.unionByName(longer), "ancestors")
        reach *= 2
    return known


def children(nodes_df: DataFrame) -> DataFrame:
    """(id, block_no, node_id, n_children) of nodes that have any; node 0 is the root."""
    return nodes_df.groupBy("id", "block_no", F.col("parent").alias("node_id")).agg(F.count(F.lit(1)).alias("n_children"))


def heights_by_ancestors(nodes_df: DataFrame) -> DataFrame:
    """(id, block_no, node_id, height): the deepest descendant, from the ancestor closure."""
    deepest = ancestors(nodes_df).groupBy("id", "block_no", F.col("ancestor").alias("node_id")).agg(F.max("distance").alias("height"))
    return nodes_df.select("id", "block_no", "node_id").join(deepest, ["id", "block_no", "node_id"], "left").select("id", "block_no", "node_id", F.coalesce("height", F.lit(0)).alias("height"))


def is_ancestor(pairs: DataFrame, nodes_df: DataFrame, upper: str, lower: str) -> DataFrame:
    """`pairs` (id, block_no, upper, lower) with `is_ancestor`."""
    closure = ancestors(nodes_df).select(F.col("id").alias("_i"), F.col("block_no").alias("_b"), F.col("node_id").alias("_n"), F.col("ancestor").alias("_a"))
    found = pairs.join(closure, (F.col("id") == F.col("_i")) & (F.col("block_no") == F.col("_b")) & (F.col(lower) == F.col("_n")) & (F.col(upper) == F.col("_a")), "left")
    return found.withColumn("is_ancestor", F.col("_a").isNotNull() | (F.col(upper) == 0) & (F.col(lower) > 0)).drop("_i", "_b", "_n", "_a")


def distance(nodes_df: DataFrame, pairs: DataFrame, a: str, b: str) -> DataFrame:
    """`pairs` (id, block_no, a, b) with the number of edges between the two nodes: depths less twice that of the lowest common ancestor."""
    depth = nodes_df.select(F.col("id").alias("_i"), F.col("block_no").alias("_b"), F.col("node_id").alias("_n"), F.col("depth").alias("_d"))
    up = ancestors(nodes_df).select("id", "block_no", "node_id", "ancestor").unionByName(nodes_df.select("id", "block_no", "node_id", F.col("node_id").alias("ancestor")))
    left = pairs.join(up.select(F.col("id").alias("_i1"), F.col("block_no").alias("_b1"), F.col("node_id").alias("_n1"), F.col("ancestor").alias("_a1")), (F.col("id") == F.col("_i1")) & (F.col("block_no") == F.col("_b1")) & (F.col(a) == F.col("_n1")))
    both = left.join(up.select(F.col("id").alias("_i2"), F.col("block_no").alias("_b2"), F.col("node_id").alias("_n2"), F.col("ancestor").alias("_a2")), (F.col("id") == F.col("_i2")) & (F.col("block_no") == F.col("_b2")) & (F.col(b) == F.col("_n2")) & (F.col("_a1") == F.col("_a2")))
    meet = both.join(depth, (F.col("id") == F.col("_i")) & (F.col("block_no") == F.col("_b")) & (F.col("_a1") == F.col("_n"))).groupBy("id", "block_no", a, b).agg(F.max("_d").alias("_m"))
    out = pairs.join(meet, ["id", "block_no", a, b], "left")
    for side, name in ((a, "_da"), (b, "_db")):
        d = nodes_df.select("id", "block_no", F.col("node_id").alias(side), F.col("depth").alias(name))
        out = out.join(d, ["id", "block_no", side])
    return out.select("id", "block_no", a, b, (F.col("_da") + F.col("_db") - 2 * F.coalesce("_m", F.lit(0))).cast("long").alias("distance"))

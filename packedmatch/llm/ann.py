"""Approximate nearest neighbours by learned partitions.

A bounded sample of vectors gives a neighbour graph; the graph is cut into balanced parts that cut few edges (bisection
at the median of a spectral order, then swaps of equal numbers across the cut); a small network learns to tell a vector's
parts from the vector, with the parts of its graph neighbours as soft targets. Every row of the table goes to its most
probable part. A query is routed to its most probable parts, whose rows are scored exactly. How many parts
that takes is measured on the sample: the smallest number that finds ``recall`` of the sample's own neighbours. The way is the same
at every size: a table has as many parts as its sample allows, some hundreds at most, and from 64 different vectors on it is routed.

Scale: only the sample (``SAMPLE`` rows at most) and the network reach the driver. Rows of a part are dealt into blocks of about
``BLOCK`` rows and queries into blocks of ``QUERIES``, so a part or a vector that holds a third of all rows is many
small tasks; blocks of queries meet blocks of rows, and a task gives its best few rows a query (those of ``HELD_ROWS`` rows at a time).

Defined results: rows whose vector is null, zero, of another length than the sample's commonest, or holds null or
non-finite components take no part; all rows with the query's own id are left out; repeated rows count each; ties go to the smaller id; an
empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from packedmatch.session import Scratch, ensure_shipped

SAMPLE, GRAPH_NEAR, PART_ROWS, BLOCK, QUERIES, HIDDEN, RECALL = 8192, 10, 32, 4096, 512, 128, 0.95

HELD_ROWS = 400_000


def usable(v: Column) -> Column:
    finite = F.forall(v, lambda x: F.coalesce(x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")), F.lit(False)))
    return F.coalesce(v.isNotNull() & finite & F.exists(v, lambda x: x != 0), F.lit(False))


# ---- the learned partition ----------------------------------------------------------------------------------------
def neighbour_lists(x: np.ndarray, near: int, queries: np.ndarray | None = None) -> np.ndarray:
    """Rows of the `near` largest inner products, the own row left out."""
    q = np.arange(len(x)) if queries is None else queries
    near = min(near, len(x) - 1)
    out = np.zeros((len(q), max(near, 0)), np.int64)
    for at in range(0, len(q), 512):
        own = q[at : at + 512]
        s = x[own] @ x.T
        s[np.arange(len(own)), own] = -np.inf
        if near > 0:
            out[at : at + 512] = np.argpartition(-s, near - 1, axis=1)[:, :near]
    return out


def balanced_parts(lists: np.ndarray, depth: int, rng: np.random.Generator) -> np.ndarray:
    """Parts 0 … 2^depth - 1, of sizes at most one apart at each cut, of the graph of neighbour lists."""
    n = len(lists)
    a = np.repeat(np.arange(n), lists.shape[1])
    b = lists.ravel()
    heads, tails = np.concatenate([a, b]), np.concatenate([b, a])
    part = np.zeros(n, np.int64)
    for _ in range(depth):
        inside = part[heads] == part[tails]  # edges that earlier cuts kept
        h, t = heads[inside], tails[inside]
        degree = np.maximum(np.bincount(h, minlength=n), 1)
        y = rng.standard_normal(n)
        groups = [np.flatnonzero(part == p) for p in range(part.max() + 1)]
        for _ in range(60):  # smoothing along edges, orthogonal to the constant: the slowest-varying order
            y = 0.5 * y + 0.5 * np.bincount(h, weights=y[t], minlength=n) / degree
            for g in groups:
                w = degree[g]
                y[g] -= (y[g] * w).sum() / w.sum()
                y[g] /= np.sqrt((y[g] ** 2).sum()) + 1e-12
        side = np.zeros(n, np.int64)
        for g in groups:
            side[g[np.argsort(y[g], kind="stable")[len(g) // 2 :]]] = 1
        for _ in range(8):  # swap the same number from both sides, largest gains first
            across = (side[h] != side[t]).astype(np.float64)
            gain = np.bincount(h, weights=2 * across - 1, minlength=n)
            moved = 0
            for g in groups:
                zero, one = g[side[g] == 0], g[side[g] == 1]
                zero, one = zero[np.argsort(-gain[zero], kind="stable")], one[np.argsort(-gain[one], kind="stable")]
                m = min(len(zero), len(one))
                k = int(((gain[zero[:m]] + gain[one[:m]]) > 2).sum()) // 2
                side[zero[:k]], side[one[:k]] = 1, 0
                moved += k
            if not moved:
                break
        part = part * 2 + side
    return part


class Router:
    """A network of one hidden layer: the probability of each part for a vector."""

    def __init__(self, x: np.ndarray, targets: np.ndarray, rng: np.random.Generator, hidden: int = HIDDEN, epochs: int = 30):
        d, p = x.shape[1], targets.shape[1]
        self.scale = 1 / max(float(np.sqrt((x**2).sum(1).mean())), 1e-12)
        w = [rng.standard_normal((d, hidden)) * np.sqrt(2 / d) * np.sqrt(d) / 4, np.zeros(hidden), rng.standard_normal((hidden, p)) * np.sqrt(1 / hidden), np.zeros(p)]
        m, v, step = [np.zeros_like(a) for a in w], [np.zeros_like(a) for a in w], 0
        x = x * self.scale
        for epoch in range(epochs):
            order = rng.permutation(len(x))
            for at in range(0, len(x), 256):
                rows = order[at : at + 256]
                z = x[rows] @ w[0] + w[1]
                h = np.maximum(z, 0)
                o = h @ w[2] + w[3]
                q = np.exp(o - o.max(1, keepdims=True))
                q /= q.sum(1, keepdims=True)
                g = (q - targets[rows]) / len(rows)
                gh = (g @ w[2].T) * (z > 0)
                grads = [x[rows].T @ gh, gh.sum(0), h.T @ g, g.sum(0)]
                step += 1
                rate = 0.003 * (1 - epoch / epochs)
                for i, gr in enumerate(grads):
                    gr = gr + 1e-4 * w[i]
                    m[i] = 0.9 * m[i] + 0.1 * gr
                    v[i] = 0.999 * v[i] + 0.001 * gr * gr
                    w[i] -= rate * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
        self.w = w

    def order(self, x: np.ndarray) -> np.ndarray:
        """Parts of each vector, most probable first."""
        h = np.maximum(x * self.scale @ self.w[0] + self.w[1], 0)
        return np.argsort(-(h @ self.w[2] + self.w[3]), axis=1, kind="stable")


class Partition:
    """Parts of a table as told by its sample: 2^depth of them, so many that each has `PART_ROWS` of the sample's different vectors."""

    def __init__(self, x: np.ndarray, top: int, recall: float, seed: int = 11):
        rng = np.random.default_rng(seed)
        different = np.unique(x.astype(np.float64), axis=0)
        self.depth = int(np.log2(max(len(different) / PART_ROWS, 1)))
        self.parts = 1 << self.depth
        if self.parts == 1:  # hardly any vector to learn from
            self.router, self.probes = None, 1
            return
        lists = neighbour_lists(different, GRAPH_NEAR)
        part = balanced_parts(lists, self.depth, rng)
        targets = np.zeros((len(different), self.parts))
        np.add.at(targets, (np.arange(len(different)), part), 2.0)
        for j in range(lists.shape[1]):
            np.add.at(targets, (np.arange(len(different)), part[lists[:, j]]), 1.0)
        targets /= targets.sum(1, keepdims=True)
        held = rng.permutation(len(different))[: min(256, len(different) // 8)]
        kept = np.setdiff1d(np.arange(len(different)), held)
        self.router = Router(different[kept], targets[kept], rng)
        order = self.router.order(different)
        truth = neighbour_lists(different, top, held)
        home = order[:, 0]
        place = np.argsort(order[held], axis=1)  # where each part stands in a query's order
        found = np.sort(np.take_along_axis(place, home[truth], axis=1).ravel())
        self.probes = int(found[min(len(found) - 1, int(np.ceil(recall * len(found))) - 1)]) + 1

    def routes(self, x: np.ndarray, n: int) -> np.ndarray:
        return self.router.order(x)[:, :n] if self.router else np.zeros((len(x), 1), np.int64)


# ---- search -------------------------------------------------------------------------------------------------------
def vectors(column: pa.Array, dims: int) -> np.ndarray:
    """Rows of a list column whose lists all have `dims` values."""
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dims)


def best_rows(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, top: int):
    """(query id, row id, score): each query's best `top` rows; x sorted by id. Scores are sums in one fixed order, so that equal vectors tie."""
    rough = q @ x.T
    names, rows, scores = [], [], []
    for i in range(len(q)):
        s = rough[i].copy()
        s[ids == q_ids[i]] = -np.inf
        if len(s) > top:
            edge = np.partition(s, len(s) - top)[len(s) - top]
            near = np.flatnonzero(s >= edge - 1e-9 * max(1.0, abs(edge)))
        else:
            near = np.arange(len(s))
        near = near[s[near] > -np.inf]
        exact = np.add.reduce(x[near] * q[i], axis=1)
        pick = np.lexsort((ids[near], -exact))[:top]
        names.append(np.full(len(pick), q_ids[i]))
        rows.append(ids[near[pick]])
        scores.append(exact[pick])
    return np.concatenate(names), np.concatenate(rows), np.concatenate(scores)


def partition(rows: DataFrame, dims: int, top: int = 20, recall: float = RECALL, sample: int = SAMPLE) -> Partition:
    """Learned from the `sample` rows of (id, v) of least hash."""
    drawn = rows.select("id", "v").orderBy(F.xxhash64("id"), "id").limit(sample).select("v").toArrow()
    return Partition(vectors(drawn.column("v").combine_chunks(), dims), top, recall)


def usable_rows(table: DataFrame, queries: Column, id_col: str, vector_col: str) -> tuple[DataFrame, int]:
    """((id, v, asks) of the rows that take part, number of components); 0 if there is none."""
    rows = table.where(usable(F.col(vector_col)) & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v"), queries.alias("asks"))
    sizes = rows.groupBy(F.size("v").alias("d")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "d").first()
    return (rows.where(F.size("v") == sizes["d"]), sizes["d"]) if sizes else (rows, 0)


def neighbours(table: DataFrame, queries: Column, top: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", recall: float = RECALL, sample: int = SAMPLE) -> DataFrame:
    """(query_id, rank, vec_id, score): of each row for which `queries` holds, its nearest rows found."""
    spark = table.sparkSession
    ensure_shipped(spark)
    schema = "query_id long, rank int, vec_id long, score double"
    rows, dims = usable_rows(table, queries, id_col, vector_col)
    if not dims:
        return spark.createDataFrame([], schema)
    plan = partition(rows, dims, top, recall, sample)
    held = spark.sparkContext.broadcast(plan)
    scratch = Scratch(spark)

    def route(batches):
        p = held.value
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                c = b.slice(at, 4096)
                if c.num_rows:
                    homes = p.routes(vectors(c.column("v"), dims), p.probes)
                    yield pa.RecordBatch.from_arrays([*c.columns, pa.array(homes.astype(np.int32).tolist(), pa.list_(pa.int32()))], ["id", "v", "asks", "parts"])

    routed = scratch.write(rows.mapInArrow(route, "id long, v array<double>, asks boolean, parts array<int>"), "routed")
    tally = routed.groupBy(F.element_at("parts", 1).alias("part")).agg(F.count(F.lit(1)).alias("n"))
    cuts = F.broadcast(tally.select(F.col("part").alias("_p"), F.ceil(F.col("n") / BLOCK).alias("_cuts")))  # a row for each part
    homes = routed.select("id", "v", F.element_at("parts", 1).alias("part")).join(cuts, F.col("part") == F.col("_p"))
    held_rows = homes.groupBy("part", F.pmod(F.xxhash64("id"), F.col("_cuts")).alias("blk")).agg(F.sort_array(F.collect_list(F.struct("id", "v"))).alias("rows"))
    asked = routed.where("asks").select("id", "v", F.explode("parts").alias("part"))
    q_cuts = F.broadcast(asked.groupBy(F.col("part").alias("_p")).agg(F.ceil(F.count(F.lit(1)) / QUERIES).alias("_cuts")))
    asking = asked.join(q_cuts, F.col("part") == F.col("_p")).groupBy(F.col("part").alias("qpart"), F.pmod(F.xxhash64("id"), F.col("_cuts")).alias("qblk")).agg(F.collect_list(F.struct("id", "v")).alias("asks"))
    met = held_rows.join(asking, F.col("part") == F.col("qpart")).select("rows", "asks")

    def unpack(scalar):
        cells = scalar.values
        return cells.field("id").to_numpy(zero_copy_only=False), vectors(cells.field("v"), dims)

    def score(batches):
        held = [], [], []

        def reduce():
            """The best of each query so far."""
            q, v, x = (np.concatenate(h) for h in held)
            order = np.lexsort((v, -x, q))
            q, v, x = q[order], v[order], x[order]
            first = np.flatnonzero(np.concatenate([[True], q[1:] != q[:-1]]))
            place = np.arange(len(q)) - np.repeat(first, np.diff(np.concatenate([first, [len(q)]])))
            keep = place < top
            for h, c in zip(held, (q, v, x)):
                h[:] = [c[keep]]

        size = 0
        for b in batches:
            for i in range(b.num_rows):
                ids, x = unpack(b.column("rows")[i])
                q_ids, q = unpack(b.column("asks")[i])
                for h, c in zip(held, best_rows(q_ids, q, ids, x, top)):
                    h.append(c)
                size += len(held[0][-1])
                if size > HELD_ROWS:
                    reduce()
                    size = len(held[0][0])
                    if size > HELD_ROWS // 2:
                        yield pa.RecordBatch.from_arrays([pa.array(h[0]) for h in held], ["query_id", "vec_id", "score"])
                        held, size = ([], [], []), 0
        if size:
            reduce()
            yield pa.RecordBatch.from_arrays([pa.array(h[0]) for h in held], ["query_id", "vec_id", "score"])

    found = met.mapInArrow(score, "query_id long, vec_id long, score double")
    first = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(first)).where(F.col("rank") <= top)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op5_learned_partition_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.pmod(F.col("vec_id"), F.lit(20)) == 0)

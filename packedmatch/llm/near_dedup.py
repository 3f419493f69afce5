"""SimHash near-dedup by multi-index hashing.

A fingerprint has 64 bits; two texts are linked when their fingerprints differ in at most three bits. Cut a
fingerprint into two segments of 32 bits: of three differing bits at most one falls into one of the segments, so
every link shows in a segment as a Hamming ball of radius one. The table of a segment holds each fingerprint once;
each fingerprint looks up its own value and the values with one zero bit set (a pair that differs in one bit is seen
from its smaller side, so half of each ball is enough). Complete distances are verified over all 64 bits.

Only connectivity is needed, so a bucket never gives all its pairs: its links are folded by union-find into at most
one edge a member. A bucket of over ``bucket_most`` members (many near copies sharing 32 bits) is cut again: its
members agree on one half (but for a bit), so the other half is cut in two and looked up in the same way, down to
pieces of 8 bits; the number of different fingerprints that can meet there is a constant. All links are found at each
level; nothing is capped.

Defined results: null and empty texts, and texts without words, have fingerprint zero and link like any other; equal
rows have equal components; rows whose doc_id is null keep their row, and take no part as representatives.

The pipeline's stage (`keep_one`) has another contract: two texts are near copies when the sets of their five-word
shingles have a Jaccard similarity of at least 0.8. Its first candidates are texts whose fingerprints (of five-word shingles) are linked, found by
the same multi-index hashing: each component of linked fingerprints is a key of its texts. A pair at 0.8 differs in about ten of 64 bits, too many for
segments that tell texts apart, so further keys come from least hashes: ``BANDS`` keys, each of ``BAND_ROWS`` least
hashes of a text's shingles. A pair at exactly 0.8 shares none of the latter with probability 3.2e-6, a closer pair less often.
Candidates are only gathered by the keys; within each gathered group the links are decided on the whole shingle sets.
Texts that shared keys connect into more than ``GROUP_MOST`` are not gathered together: first each is compared with some ``LEADERS`` of them,
which links a large group of true copies, then what is not linked so meets key by key, and a key of too many texts is cut by the texts' other keys. Documents lie in a bucketed table of bundles: their texts travel only where they are compared.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packedmatch.llm import bundles
from packedmatch.llm.common import bounded, documents, sql_bytes, values
from packedmatch.session import Scratch, ensure_shipped

WIDTH, LINK_BITS, BUCKET_MOST = 3, 3, 2048
COPY_WIDTH, BANDS, BAND_ROWS, GROUP_MOST, LEADERS, LEVELS = 5, 24, 4, 4096, 16, 3


# ---- fingerprints -----------------------------------------------------------------------------------------------
def shingle_hashes(text: bytes, width: int = WIDTH) -> list[int]:
    """XXH64 (seed 42) of each shingle of the lower-cased words; a shorter text is one shingle, no words give none."""
    words = text.lower().split()  # for bytes: A-Z only, and split at 0x20, 0x09-0x0D only
    if not words:
        return []
    line, h = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= width:
        return [h(line, 42)]
    ends = list(accumulate(len(w) + 1 for w in words))
    starts = [0, *ends[: len(words) - width]]
    return [h(line[s : e - 1], 42) for s, e in zip(starts, ends[width - 1 :])]


def fingerprints(texts, width: int = WIDTH) -> np.ndarray:
    """uint64 fingerprint of each text (bytes or None)."""
    hashes, counts = [], np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        if t:
            got = shingle_hashes(t, width)
            counts[i] = len(got)
            hashes += got
    return majorities(hashes, counts)


def majorities(hashes: list[int] | np.ndarray, counts: np.ndarray) -> np.ndarray:
    """uint64 fingerprints of texts that have `counts` of the hashes each, one text after the other."""
    out = np.zeros(len(counts), np.uint64)
    if len(hashes):
        some = np.flatnonzero(counts)
        bits = np.unpackbits(np.array(hashes, dtype=">u8").view(np.uint8).reshape(-1, 8), axis=1)
        at = np.concatenate([[0], np.cumsum(counts[some])[:-1]])
        ones = np.add.reduceat(bits, at, axis=0, dtype=np.int32)
        out[some] = np.packbits(ones * 2 > counts[some][:, None], axis=1).view(">u8").ravel()
    return out


# ---- links within buckets ----------------------------------------------------------------------------------------
class Forest:
    """Union-find over ids; the root is the smallest id."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def find(self, x: int) -> int:
        up = self.up
        root = x
        while (p := up.get(root, root)) != root:
            root = p
        while x != root:
            up[x], x = root, up.get(x, x)
        return root

    def link(self, a: int, b: int) -> None:
        a, b = self.find(a), self.find(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)


#: Bits of a looked-up piece at each level.
LEVEL_BITS = (32, 16, 8)
_MIX_A, _MIX_B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_ROWS = ("_key", "_fp", "_rep", "_low")


def lookups(fps: np.ndarray, low: np.ndarray, parent: np.ndarray, bits: int):
    """Table rows and half-ball lookups of the two pieces of `bits` bits that begin at bit `low`.

    Gives (key, who, low of the part that stays free). A key's lowest bit is 0 for a table row, 1 for a lookup; the
    rest tells the parent bucket, the piece and its value (as a hash beyond the first level: a collision only adds
    distances to verify).
    """
    one, keys, whos, lows = np.uint64(1), [], [], []
    every = np.arange(len(fps))
    for half in (0, 1):
        at = low.astype(np.uint64) + np.uint64(half * bits)
        piece = (fps >> at) & np.uint64((1 << bits) - 1)
        free = low + bits * (1 - half)
        for b in range(-1, bits):
            who = every if b < 0 else np.flatnonzero((piece >> np.uint64(b)) & one == 0)
            value = piece[who] | (np.uint64(0) if b < 0 else one << np.uint64(b))
            if bits == LEVEL_BITS[0]:
                key = np.uint64(half) << np.uint64(32) | value
            else:
                key = (((parent[who] * _MIX_A) ^ (value + np.uint64(half << 32))) * _MIX_B) >> np.uint64(2)
            keys.append(key << one | np.uint64(b >= 0))
            whos.append(who)
            lows.append(free[who])
    return np.concatenate(keys).view(np.int64), np.concatenate(whos), np.concatenate(lows)


def _lookup_batches(level: int):
    bits = LEVEL_BITS[level]

    def run(batches):
        for b in batches:
            fps, reps = values(b, "_fp").view(np.uint64), values(b, "_rep")
            low, parent = (values(b, "_low"), values(b, "_key").view(np.uint64) >> np.uint64(1)) if level else (np.zeros(len(fps), np.int32), np.zeros(len(fps), np.uint64))
            for at in range(0, len(fps), 4096):
                part = slice(at, at + 4096)
                keys, who, free = lookups(fps[part], low[part], parent[part], bits)
                yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(fps[part][who].view(np.int64)), pa.array(reps[part][who]), pa.array(free.astype(np.int32))], list(_ROWS))

    return run


def _bucket_batches(bucket_most: int | None):
    """Over rows sorted by _key: fold the links of each bucket; rows of a bucket of over `bucket_most` come out as they are, marked hot."""

    def run(batches):
        forest, hot = Forest(), []
        carry = [np.zeros(0, np.int64)] * 4
        going = None  # (bucket, kept): a large bucket whose rows are passed on, or dropped if it has no table row

        def shown(final=False):
            if hot and (final or sum(len(x[0]) for x in hot) > 50_000):
                cols = [np.concatenate(c) for c in zip(*hot)]
                hot.clear()
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols[:3]] + [pa.array(cols[3].astype(np.int32)), pa.array(np.ones(len(cols[0]), bool))], [*_ROWS, "hot"])

        def settle(cols):
            k = cols[0]
            if not len(k):
                return
            starts = np.concatenate([[0], np.flatnonzero(np.diff(k >> 1)) + 1])
            sizes = np.diff(np.concatenate([starts, [len(k)]]))
            tables = np.add.reduceat((k & 1) == 0, starts, dtype=np.int64)
            for i in np.flatnonzero((tables > 0) & (sizes > 1)).tolist():
                s, e = int(starts[i]), int(starts[i] + sizes[i])
                if bucket_most and sizes[i] > bucket_most:
                    hot.append([c[s:e] for c in cols])
                    continue
                fps, reps = cols[1][s:e].view(np.uint64), cols[2][s:e]
                for j in range(min(int(tables[i]), e - s - 1)):  # table rows come first
                    for n in np.flatnonzero(np.bitwise_count(fps[j + 1 :] ^ fps[j]) <= LINK_BITS).tolist():
                        forest.link(int(reps[j]), int(reps[j + 1 + n]))

        for b in batches:
            cols = [values(b, c) for c in _ROWS]
            if going is not None:
                n = int(np.searchsorted(cols[0] >> 1, going[0], side="right"))
                if going[1] and n:
                    hot.append([c[:n] for c in cols])
                    yield from shown()
                cols = [c[n:] for c in cols]
            if not len(cols[0]):
                continue
            going = None
            cols = [np.concatenate(x) for x in zip(carry, cols)]
            last = int(np.searchsorted(cols[0] >> 1, cols[0][-1] >> 1))
            settle([c[:last] for c in cols])
            carry = [c[last:] for c in cols]
            if bucket_most and len(carry[0]) > bucket_most:
                going = (int(carry[0][0] >> 1), not carry[0][0] & 1)
                if going[1]:
                    hot.append(carry)
                carry = [np.zeros(0, np.int64)] * 4
            yield from shown()
        settle(carry)
        yield from shown(final=True)
        nodes = list(forest.up)
        for at in range(0, len(nodes), 50_000):
            part = nodes[at : at + 50_000]
            root = np.array([forest.find(x) for x in part], np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.array(part, np.int64)), pa.array(root), pa.array(root), pa.array(np.zeros(len(part), np.int32)), pa.array(np.zeros(len(part), bool))], [*_ROWS, "hot"])

    return run


def fingerprint_links(spark: SparkSession, distinct: DataFrame, scratch: Scratch, bucket_most: int = BUCKET_MOST) -> DataFrame:
    """Edges (a, b), b < a, that connect the fingerprints of `distinct` (_fp, _rep: one row each) as all links would."""
    rows, found = distinct, []
    schema = "_key long, _fp long, _rep long, _low int"
    for level in range(len(LEVEL_BITS)):
        most = bucket_most if level + 1 < len(LEVEL_BITS) else None
        probes = rows.mapInArrow(_lookup_batches(level), schema)
        seen = scratch.write(_by_bucket(probes).mapInArrow(_bucket_batches(most), schema + ", hot boolean"), f"links{level}")
        found.append(seen.where(~F.col("hot")).select(F.col("_key").alias("a"), F.col("_fp").alias("b")))
        rows = seen.where("hot").select(*_ROWS)
        if most is None or rows.isEmpty():
            break
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out


def _by_bucket(probes: DataFrame) -> DataFrame:
    return probes.repartition(F.shiftright("_key", 1)).sortWithinPartitions("_key")


# ---- components ---------------------------------------------------------------------------------------------------
def components(spark: SparkSession, edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component): the smallest node reachable, for every node that has an edge (a, b).

    Alternating stars: each node hands its larger neighbours to its smallest one, then its smaller ones, until the
    edges stop changing; the number of rounds grows with the logarithm of the size. Each round is written to the
    shared folder. Sums of minima are combined before the shuffle, and a node with very many neighbours is one side
    of a join that adaptive execution may split.
    """
    now = scratch.write(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    mark = None
    while True:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy(F.col("a").alias("u")).agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.where("b > a").join(least, F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = scratch.write(large.distinct(), "large")
        small_min = large.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
        joined = large.join(small_min, F.col("a") == F.col("u"))
        small = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(joined.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        after = scratch.write(small, "small")
        scratch.drop(now), scratch.drop(large)
        now = after
        got = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(got) == mark:
            return now.select(F.col("a").alias("node"), F.col("b").alias("component"))
        mark = tuple(got)


# ---- the operator -------------------------------------------------------------------------------------------------
def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, bucket_most: int = BUCKET_MOST) -> DataFrame:
    """(doc_id, fingerprint, component_id) of every row."""
    spark = docs.sparkSession
    ensure_shipped(spark)
    scratch = Scratch(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("_id"), sql_bytes(text_col).alias("_bytes"))
    marked = scratch.write(texts.mapInArrow(_kernel(width), "_id long, _fp long"), "fingerprints")
    distinct = marked.where("_id is not null").groupBy("_fp").agg(F.min("_id").alias("_rep"))
    edges = fingerprint_links(spark, distinct, scratch, bucket_most)
    found = components(spark, edges, scratch)
    classes = distinct.join(found, F.col("_rep") == F.col("node"), "left").select(F.col("_fp").alias("_f"), F.coalesce("component", "_rep").alias("component_id"))
    # written, so that both sides of the next join are plain shuffles and a fingerprint that very many rows share can be split
    classes = scratch.write(classes, "classes")
    out = marked.join(classes, F.col("_fp") == F.col("_f"), "left")
    return out.select(F.col("_id").alias(id_col), F.lower(F.lpad(F.hex("_fp"), 16, "0")).alias("fingerprint"), "component_id")


def _kernel(width: int):
    def run(batches):
        for b in bounded(batches, "_bytes", 1 << 20):
            yield pa.RecordBatch.from_arrays([b.column("_id"), pa.array(fingerprints(values(b, "_bytes"), width).view(np.int64))], ["_id", "_fp"])

    return run


# ---- near copies by exact shingle similarity ----------------------------------------------------------------------
_SALTS = np.random.default_rng(11).integers(1, 1 << 63, (BANDS * BAND_ROWS, 2), dtype=np.uint64) | np.uint64(1)


def shingle_sets(texts, width: int = COPY_WIDTH) -> list[np.ndarray]:
    """Sorted different shingle hashes of each text (bytes or None)."""
    return [np.unique(np.array(shingle_hashes(t, width) if t else [], np.uint64)) for t in texts]


def band_keys(sets: list[np.ndarray]) -> np.ndarray:
    """(sets x BANDS) keys; every set must have a shingle."""
    every = np.concatenate(sets)
    starts = np.cumsum([0] + [len(x) for x in sets[:-1]])
    out = np.zeros((len(sets), BANDS), np.uint64)
    for i, (a, b) in enumerate(_SALTS):
        least = np.minimum.reduceat((every ^ b) * a, starts)
        out[:, i // BAND_ROWS] = ((out[:, i // BAND_ROWS] ^ least) + a) * _MIX_A
    return out


def _marks(id_place: int, text_place: int):
    """Of a bundle's rows: ids, digests of the shingle sets, fingerprints, band keys."""

    def run(b: pa.RecordBatch) -> list[bytes]:
        texts = [None if t is None else t.encode() for t in b.column(text_place).to_pylist()]
        hashes = [np.array(shingle_hashes(t, COPY_WIDTH) if t else [], np.uint64) for t in texts]
        sets, fps = [np.unique(x) for x in hashes], np.zeros(len(texts), np.uint64)
        ends = np.cumsum([len(x) for x in hashes])
        at = 0
        while at < len(hashes):  # some thousands of hashes become bits at a time
            upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + (1 << 16), side="right")))
            fps[at:upto] = majorities(np.concatenate(hashes[at:upto]), np.array([len(x) for x in hashes[at:upto]], np.int64))
            at = upto
        keys = np.zeros((len(sets), BANDS), np.uint64)
        some = [i for i, x in enumerate(sets) if len(x)]
        if some:
            keys[some] = band_keys([sets[i] for i in some])
        return [bundles.ids_of(b, id_place).astype("<i8").tobytes(), b"".join(xxhash.xxh3_128_digest(x.tobytes()) for x in sets), fps.astype("<u8").tobytes(), keys.astype("<u8").tobytes()]

    return run


def _mark_batches(batches):
    """(row, id, shingle set, fingerprint, bands; none for a text without words) of every row of the bundles."""
    nothing = xxhash.xxh3_128_digest(b"")
    for b in batches:
        for bundle, ids, sets, fps, bands in zip(*(b.column(c).to_pylist() for c in ("bundle", "ids", "sets", "fps", "bands"))):
            ids, keys = np.frombuffer(ids, "<i8"), np.frombuffer(bands, "<i8").reshape(-1, BANDS)
            marks = [sets[16 * i : 16 * i + 16] for i in range(len(ids))]
            kept = pa.array([[] if m == nothing else k for m, k in zip(marks, keys)], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(bundles.rows_of(bundle, len(ids))), pa.array(ids), pa.array(marks, pa.binary()), pa.array(np.frombuffer(fps, "<i8")), kept], ["row", "id", "mark", "fp", "bands"])


def similar_groups(ids: list[int], sets: list[np.ndarray]) -> dict[int, int]:
    """The smallest id reachable from each id over links of similarity >= 0.8; rows of one id belong together.

    A text is compared at once with all that no text has reached yet, so a group of near copies is not compared pair by pair.
    """
    forest = Forest()
    sizes = np.array([len(x) for x in sets], np.int64)
    _, inner = np.unique(np.concatenate(sets), return_inverse=True)
    ends = np.cumsum(sizes)
    parts = np.split(inner, ends[:-1])
    marked = np.zeros(len(inner) + 1, bool)
    rest = np.arange(len(sets))
    while len(rest):
        queue, rest = [int(rest[0])], rest[1:]
        flat, starts = _joined(parts, sizes, rest)
        while queue and len(rest):
            one = queue.pop()
            marked[parts[one]] = True
            shared = np.add.reduceat(marked[flat], starts, dtype=np.int64)
            marked[parts[one]] = False
            near = 9 * shared >= 4 * (sizes[rest] + sizes[one])
            if near.any():
                for j in rest[near].tolist():
                    forest.link(ids[one], ids[j])
                    queue.append(j)
                rest = rest[~near]
                flat, starts = _joined(parts, sizes, rest)
    return {i: forest.find(i) for i in ids}


def _joined(parts, sizes, rest):
    return (np.concatenate([parts[j] for j in rest]), np.cumsum(sizes[rest]) - sizes[rest]) if len(rest) else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _gather_batches(text_place: int):
    """Texts of the rows that each bundle is asked for, with the group they are compared in."""

    def run(batches):
        for b in batches:
            for bundle, data, asked, groups in zip(*(b.column(c).to_pylist() for c in ("bundle", "data", "row", "group"))):
                which, places = bundles.own(bundle, asked)
                if len(which):
                    texts = bundles.opened(data).column(text_place).take(pa.array(places))
                    yield pa.RecordBatch.from_arrays([pa.array(np.array(groups, np.int64)[which]), pa.array(np.array(asked, np.int64)[which]), texts.cast(pa.binary())], ["group", "row", "text"])

    return run


def _group_batches(batches):
    """Over rows sorted by group: (row, smallest row of its near copies in the group) of every row that is not the smallest."""
    now, rows, sets = None, [], []

    def settled():
        found = similar_groups(rows, sets) if len(rows) > 1 else {}
        linked = sorted((i, root) for i, root in found.items() if i != root)
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in linked], pa.int64()), pa.array([x[1] for x in linked], pa.int64())], ["a", "b"])

    for b in bounded(batches, "text", 1 << 20):
        for group, i, one in zip(values(b, "group").tolist(), values(b, "row").tolist(), shingle_sets(values(b, "text"))):
            if group != now:
                yield settled()
                now, rows, sets = group, [], []
            rows.append(i)
            sets.append(one)
    yield settled()


def _leader_batches(text_place: int):
    """(a, b): rows of each bundle that are near copies of a leader of their component."""

    def run(batches):
        for b in batches:
            for bundle, data, asked, groups, leaders in zip(*(b.column(c).to_pylist() for c in ("bundle", "data", "row", "group", "leaders"))):
                which, places = bundles.own(bundle, asked)
                if not len(which):
                    continue
                sets_of = {x["group"]: list(zip(x["rows"], shingle_sets(x["texts"]))) for x in leaders or []}
                texts = bundles.opened(data).column(text_place).take(pa.array(places)).cast(pa.binary()).to_pylist()
                found = []
                for i, own in zip(which.tolist(), shingle_sets(texts)):
                    for row, one in sets_of.get(groups[i], ()):
                        if row != asked[i] and 9 * len(np.intersect1d(one, own, assume_unique=True)) >= 4 * (len(one) + len(own)):
                            found.append((asked[i], row))
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64())], ["a", "b"])

    return run


def _leader_links(packed: DataFrame, hot: DataFrame, text_place: int, scratch: Scratch) -> DataFrame:
    """(a, b) of rows (group, n, row) of large components and the near copies among some ``LEADERS`` of their component, chosen by hash."""
    chosen = hot.where(F.pmod(F.xxhash64("row"), F.col("n")) < LEADERS)
    texts = bundles.told(packed, chosen.select("row", "group"), "inner").mapInArrow(_gather_batches(text_place), "group long, row long, text binary")
    leaders = scratch.write(texts.groupBy("group").agg(F.collect_list("row").alias("rows"), F.collect_list("text").alias("texts")), "leaders")
    near = hot.select(bundles.home().alias("_g"), "group").distinct().join(leaders, "group").groupBy("_g").agg(F.collect_list(F.struct("group", "rows", "texts")).alias("leaders"))
    asked = hot.groupBy(bundles.home().alias("_h")).agg(F.collect_list("row").alias("row"), F.collect_list("group").alias("group"))
    told = asked.join(near, F.col("_h") == F.col("_g"), "left")
    joined = packed.select("home", "bundle", "data").join(told.hint("shuffle_hash"), F.col("home") == F.col("_h"))
    return scratch.write(joined.select("bundle", "data", "row", "group", "leaders").mapInArrow(_leader_batches(text_place), "a long, b long"), "led")


def _shared_keys(keys: DataFrame, most: int, levels: int, scratch: Scratch) -> DataFrame:
    """(group, row): groups of rows (row, cluster, band, key) that share a key, such that rows of different clusters meet that share enough keys.

    Rows of one cluster are linked already, and a key whose rows are all of one cluster gives no group. A key of more than `most` rows is cut
    by the rows' other keys (a pair at similarity 0.8 shares ten of 24 on average, a pair at 0.3 mostly none), up to `levels` times.
    Keys held by the same rows give one group.
    """
    out = []
    at = keys.select("key", "row", "cluster", F.col("band").alias("last"))
    for level in range(levels):
        tally = at.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("row").cast("decimal(38,0)")).alias("who"), F.min("cluster").alias("_x"), F.max("cluster").alias("_y"))
        tally = scratch.write(tally.where("_x <> _y"), "tally")
        end = level + 1 == levels
        fine = (tally if end else tally.where(F.col("n") <= most)).groupBy("n", "who").agg(F.min("key").alias("group"))
        out.append(at.join(fine.select("group"), F.col("key") == F.col("group")).select("group", "row"))
        if end:
            break
        hot = scratch.write(at.join(tally.where(F.col("n") > most).select(F.col("key").alias("_k")), F.col("key") == F.col("_k"), "left_semi"), "hot")
        if hot.isEmpty():
            break
        other = keys.select(F.col("row").alias("_r"), F.col("band").alias("_b"), F.col("key").alias("_o"))
        finer = hot.join(other, (F.col("row") == F.col("_r")) & (F.col("_b") > F.col("last")))
        at = scratch.write(finer.select(F.xxhash64("key", "_o").alias("key"), "row", "cluster", F.col("_b").alias("last")), "finer")
    groups = out[0]
    for g in out[1:]:
        groups = groups.unionByName(g)
    return groups


def _simhash_keys(alone: DataFrame, scratch: Scratch) -> DataFrame:
    """(row, band, key): a key (of band -1) of the rows (row, fp, bands) whose fingerprints are linked, which multi-index hashing finds as for `near_duplicates`."""
    spark = alone.sparkSession
    worded = alone.where(F.size("bands") > 0)
    distinct = worded.groupBy(F.col("fp").alias("_fp")).agg(F.min("row").alias("_rep"), F.count(F.lit(1)).alias("_n"))
    found = components(spark, fingerprint_links(spark, distinct.select("_fp", "_rep"), scratch), scratch)
    classes = distinct.join(found.unionByName(found.select(F.col("component").alias("node"), "component").distinct()), F.col("_rep") == F.col("node"), "left")
    several = classes.where(F.col("component").isNotNull() | (F.col("_n") > 1)).select("_fp", F.coalesce("component", "_rep").alias("_c"))
    linked = worded.join(scratch.write(several, "linked"), F.col("fp") == F.col("_fp"))
    return scratch.write(linked.select("row", F.lit(-1).alias("band"), F.xxhash64(F.lit("fingerprint"), F.col("_c")).alias("key")), "simhash")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", group_most: int = GROUP_MOST) -> DataFrame:
    """The documents (all columns) that come first in their group of near copies: smallest id, then first row.

    Defined results: texts without words (null ones too) are near copies of each other only; of rows that repeat an id and are
    near copies one stays; a row of null id comes after all others of its group, and stays if it has no near copy.
    """
    spark = docs.sparkSession
    ensure_shipped(spark)
    scratch = Scratch(spark)
    id_place, text_place = docs.columns.index(id_col), docs.columns.index(text_col)
    packed = bundles.bundled(scratch, docs, text_col, "bundles", "ids binary, sets binary, fps binary, bands binary", _marks(id_place, text_place))
    marks = packed.select("bundle", "ids", "sets", "fps", "bands").mapInArrow(_mark_batches, "row long, id long, mark binary, fp long, bands array<long>")

    # rows of equal shingle sets: one goes on
    alone = marks.groupBy("mark").agg(F.min(F.struct("id", "row")).alias("m"), F.min_by("fp", F.struct("id", "row")).alias("fp"), F.any_value("bands").alias("bands"))
    alone = scratch.write(alone.select("mark", F.col("m.id").alias("id"), F.col("m.row").alias("row"), "fp", "bands"), "sets")
    ones = alone.select(F.col("mark").alias("_m"), F.col("row").alias("_one"))
    copies = marks.select("mark", "row").join(ones, F.col("mark") == F.col("_m")).where("row <> _one").select("row")

    # rows that share a key are linked as candidates; what that connects is compared, in groups of bounded size
    keys = alone.select("row", F.posexplode("bands").alias("band", "key")).unionByName(_simhash_keys(alone, scratch))
    least = keys.groupBy("key").agg(F.min("row").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("key").alias("_k"), "b")
    found = components(spark, keys.join(least, F.col("key") == F.col("_k")).select(F.col("row").alias("a"), "b"), scratch)
    members = scratch.write(found.unionByName(found.select(F.col("component").alias("node"), "component").distinct()), "members")
    large = scratch.write(members.groupBy("component").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > group_most).select(F.col("component").alias("_c"), "n"), "large")
    groups, overlap = members.select(F.col("component").alias("group"), F.col("node").alias("row")), not large.isEmpty()
    if overlap:
        hot = scratch.write(groups.join(large, F.col("group") == F.col("_c")).select("group", "n", "row"), "hotrows")
        led = _leader_links(packed, hot, text_place, scratch)
        clusters = components(spark, led, scratch)
        named = hot.select(F.col("row").alias("_n")).join(clusters, F.col("_n") == F.col("node"), "left").select("_n", F.coalesce("component", "_n").alias("cluster"))
        held = scratch.write(keys.join(named, F.col("row") == F.col("_n")).select("row", "cluster", "band", "key"), "hotkeys")
        groups = groups.join(large, F.col("group") == F.col("_c"), "left_anti").unionByName(_shared_keys(held, group_most, LEVELS, scratch))
    texts = bundles.told(packed, groups.select("row", "group"), "inner").mapInArrow(_gather_batches(text_place), "group long, row long, text binary")
    links = scratch.write(texts.repartition("group").sortWithinPartitions("group", "row").mapInArrow(_group_batches, "a long, b long"), "links")
    if overlap:
        links = components(spark, links.unionByName(led), scratch).select(F.col("node").alias("a"), F.col("component").alias("b"))

    # of each group the first stays
    linked = links.unionByName(links.select(F.col("b").alias("a"), "b").distinct())
    named = scratch.write(linked.join(alone.select("row", "id"), F.col("a") == F.col("row")).select("row", "id", "b"), "named")
    first = named.groupBy("b").agg(F.min(F.struct("id", "row")).alias("m")).select(F.col("b").alias("_b"), F.col("m.row").alias("_first"))
    near = named.join(first, F.col("b") == F.col("_b")).where("row <> _first").select("row")
    return bundles.without(packed, scratch.write(copies.unionByName(near), "lost"), docs.schema)


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir))

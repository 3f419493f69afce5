"""Removal of repeated passages: byte strings of length ``GRAM`` that also start in a document with a smaller id.

Texts lie in bundles of about a megabyte in one bucketed table, so that text is never shuffled: what is learned about a
bundle is sent to it. Copies of whole texts are told by digest first, and only the one of smallest id goes on.

1. Every window of GRAM bytes has a minimizer, the least hash of its K-byte strings; a run is a stretch of windows with
   the same one. Equal windows have equal minimizers, so a window can only be repeated if another document has a run of
   the same minimizer. Each bundle sends the minimizers it has, and hears which of them others have.
2. Runs of such minimizers are cut out with the bytes of their windows, as pieces of at most 64 windows, and gathered
   by minimizer. Equal pieces are one, with the smallest id that has it.
3. Pieces of the same minimizer that are not equal are decided by their suffix order. They are dealt to shards; each
   shard's Burrows-Wheeler transform is built by itself, and the transforms are merged by refining an interleave: the order
   of all suffixes by their first h characters, told only by the shard of each, gives the order by h + 1 characters when its items
   are dealt stably by the character before them. No suffix is compared or sorted again. The step at which two neighbours part
   is their common prefix; intervals that are whole after GRAM steps are the repeated strings, and each
   takes the smallest id of its suffixes.
4. The windows found come back to their bundles, where the bytes they cover are removed.

Scale: anchors of a bundle are some 7 % of its bytes and travel in six bytes each; the pieces of one minimizer are
merged in units of bounded size. Where bundles send more than ``GROUP_MOST`` pieces of one minimizer, equal pieces are made one first, and
more different ones than that are parted by the minimizers of other hashes, so no task holds a common passage's pieces. Everything but
texts shuffles in packed rows.

Defined results: null texts are empty; a text shorter than GRAM loses nothing; rows of equal id never remove each other's bytes;
rows of null id lose nothing and remove nothing; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packedmatch.llm.common import bounded, bucketed, documents, sql_bytes, values
from packedmatch.session import Scratch, ensure_shipped

GRAM, K, PIECE, BUNDLE, UNIT, SHARD, GROUP_MOST, LEVELS = 50, 24, 64, 1 << 20, 1 << 20, 1 << 18, 1024, 4
_NO_ID = np.iinfo(np.int64).max
_BASE = 0x9E3779B97F4A7C15
_MIX = np.uint64(0xBF58476D1CE4E5B9)


# ---- minimizers ----------------------------------------------------------------------------------------------------
#: Bytes hashed together: their arrays stay in a core's cache.
STRETCH = 1 << 14
_UP, _DOWN = (np.cumprod(np.array([1, *[b] * (STRETCH + 255)], np.uint64)) for b in (_BASE, pow(_BASE, -1, 1 << 64)))


def minimizers(data: np.ndarray, gram: int = GRAM, k: int = K, salt: int = 0) -> np.ndarray:
    """The least mixed hash of the k-byte strings in each window of `gram` bytes; depends on the window's bytes (and the salt) alone."""
    n, want = len(data), gram - k + 1
    out = np.empty(max(0, n - gram + 1), np.uint64)
    for at in range(0, len(out), STRETCH):
        x = data[at : at + STRETCH + gram - 1].astype(np.uint64)
        m = len(x)
        x += np.uint64(1)
        x *= _UP[:m]
        sums = np.cumsum(x)
        h = sums[k - 1 :].copy()
        h[1:] -= sums[: m - k]
        h *= _DOWN[: len(h)]
        h ^= np.uint64(salt * _BASE & (1 << 64) - 1)
        h ^= h >> np.uint64(29)
        h *= _MIX
        h ^= h >> np.uint64(32)
        span = 1
        while span < want:
            step = min(span, want - span)
            h = np.minimum(h[:-step], h[step:])
            span += step
        out[at : at + len(h)] = h
    return out


def runs(data: np.ndarray, lengths: np.ndarray, live: np.ndarray, gram: int = GRAM, k: int = K, salt: int = 0):
    """(document, start in data, windows, minimizer with its lowest 17 bits cleared) of every run of the live documents."""
    ends = np.cumsum(lengths)
    own = np.flatnonzero(live & (lengths >= gram))
    if not len(own):
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),)
    v = minimizers(data, gram, k, salt)
    first, last = (ends - lengths)[own], (ends - gram)[own] + 1  # windows of a document: first … last - 1
    change = np.flatnonzero(v[1:] != v[:-1]) + 1
    cut = np.union1d(change, np.concatenate([first, last[last < len(v)]]))
    where = np.searchsorted(first, cut, side="right") - 1
    inside = (where >= 0) & (cut < last[np.maximum(where, 0)])
    size = np.diff(np.concatenate([cut, [len(v)]]))[inside]
    cut, where = cut[inside], where[inside]
    return own[where], cut, size, (v[cut] >> np.uint64(17)) << np.uint64(17)


def six_bytes(x: np.ndarray) -> bytes:
    """The highest 48 bits of each value."""
    return np.ascontiguousarray(x.astype(">u8").view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()


def from_six_bytes(b: bytes) -> np.ndarray:
    out = np.zeros((len(b) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(b, np.uint8).reshape(-1, 6)
    return out.reshape(-1).view(">u8").astype(np.uint64)


# ---- bundles -------------------------------------------------------------------------------------------------------
_BUNDLES = "bundle long, ids binary, lengths binary, digests binary, data binary"


def _bundled(size: int):
    def run(batches):
        task, number = TaskContext.get().partitionId(), 0
        ids, lengths, digests, data, held = [], [], [], [], 0

        def out():
            return pa.RecordBatch.from_arrays([pa.array([task << 32 | number], pa.int64()), pa.array([np.array(ids, "<i8").tobytes()]), pa.array([np.array(lengths, "<i8").tobytes()]), pa.array([b"".join(digests)]), pa.array([b"".join(data)])], [f.split()[0] for f in _BUNDLES.split(", ")])

        for b in batches:
            for i, t in zip(b.column("_id").to_pylist(), b.column("_bytes").to_pylist()):
                t = t or b""
                ids.append(_NO_ID if i is None else i)
                lengths.append(len(t))
                digests.append(hashlib.sha256(t).digest())
                data.append(t)
                held += len(t)
                if held >= size or len(ids) >= 50_000:
                    yield out()
                    ids, lengths, digests, data, held, number = [], [], [], [], 0, number + 1
        if ids:
            yield out()

    return run


def _digest_rows(batches):
    for b in batches:
        for bundle, ids, digests in zip(b.column("bundle").to_pylist(), b.column("ids").to_pylist(), b.column("digests").to_pylist()):
            own = np.frombuffer(ids, "<i8")
            n = len(own)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, bundle)), pa.array(np.arange(n, dtype=np.int32)), pa.array(own), pa.array([digests[32 * i : 32 * i + 32] for i in range(n)])], ["bundle", "place", "id", "digest"])


def _opened(b: pa.RecordBatch, i: int):
    """(ids, lengths, data, copy of an earlier text?) of a bundle."""
    ids, lengths = (np.frombuffer(b.column(c)[i].as_py(), "<i8") for c in ("ids", "lengths"))
    copy = np.zeros(len(ids), bool)
    places = b.column("copies")[i].as_py()
    if places:
        copy[places] = True
    return ids, lengths, np.frombuffer(b.column("data")[i].as_py(), np.uint8), copy


def _anchor_batches(parts: int, gram: int, k: int):
    """Each bundle's minimizers, by part of their range: six bytes each, the lowest bit set if two documents of the bundle have it."""

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                ids, lengths, data, copy = _opened(b, i)
                doc, _, _, v = runs(data, lengths, ~copy & (ids != _NO_ID), gram, k)
                if not len(v):
                    continue
                each = np.unique(v | doc.astype(np.uint64))  # the document in the cleared bits
                v = (each >> np.uint64(17)) << np.uint64(17)
                first = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
                several = np.diff(np.concatenate([first, [len(v)]])) > 1
                v = v[first] | (several.astype(np.uint64) << np.uint64(16))
                part = ((v >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)
                cut = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]]))
                ends = [*cut[1:].tolist(), len(v)]
                yield pa.RecordBatch.from_arrays([pa.array(part[cut].astype(np.int32)), pa.array([b.column("bundle")[i].as_py()] * len(cut), pa.int64()), pa.array([six_bytes(v[a:e]) for a, e in zip(cut.tolist(), ends)])], ["part", "bundle", "data"])

    return run


def _shared_batches(batches):
    """Rows sorted by part: each bundle hears which of its minimizers of a part two documents have."""

    def settle(bundles, packed):
        v = [from_six_bytes(p) for p in packed]
        who = np.repeat(np.arange(len(v)), [len(x) for x in v])
        v = np.concatenate(v)
        several = (v >> np.uint64(16)) & np.uint64(1)
        v = (v >> np.uint64(17)) << np.uint64(17)
        order = np.argsort(v, kind="stable")
        s = v[order]
        first = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]]))
        sizes = np.diff(np.concatenate([first, [len(s)]]))
        keep = np.repeat((sizes > 1) | (np.maximum.reduceat(several[order], first) > 0), sizes)
        got = order[keep]
        got = got[np.argsort(who[got], kind="stable")]
        if len(got):
            own = who[got]
            cut = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            ends = [*cut[1:].tolist(), len(got)]
            yield pa.RecordBatch.from_arrays([pa.array([bundles[own[a]] for a in cut.tolist()], pa.int64()), pa.array([six_bytes(v[got[a:e]]) for a, e in zip(cut.tolist(), ends)])], ["bundle", "data"])

    now, bundles, packed = None, [], []
    for b in batches:
        for part, bundle, data in zip(*(b.column(c).to_pylist() for c in ("part", "bundle", "data"))):
            if part != now and bundles:
                yield from settle(bundles, packed)
                bundles, packed = [], []
            now = part
            bundles.append(bundle)
            packed.append(data)
    if bundles:
        yield from settle(bundles, packed)


class Pieces:
    """The pieces of a bundle whose minimizers others have: where they are, and each different one once."""

    def __init__(self, ids, lengths, data, copy, heard: list[bytes], gram: int, k: int):
        doc, at, n, v = runs(data, lengths, ~copy & (ids != _NO_ID), gram, k)
        shared = np.sort(np.concatenate([from_six_bytes(h) for h in heard])) if heard else np.zeros(0, np.uint64)
        if len(shared):
            where = np.minimum(np.searchsorted(shared, v), len(shared) - 1)
            own = shared[where] == v
        else:
            own = np.zeros(len(v), bool)
        doc, at, n, v = doc[own], at[own], n[own], v[own]
        cuts = -(-n // PIECE)  # long runs of one minimizer are cut; equal windows still meet under it
        inner = np.arange(int(cuts.sum())) - np.repeat(np.cumsum(cuts) - cuts, cuts)
        self.doc, self.at = np.repeat(doc, cuts), np.repeat(at, cuts) + inner * PIECE
        self.n = np.minimum(PIECE, np.repeat(n, cuts) - inner * PIECE)
        v = np.repeat(v, cuts)
        raw, number = data.tobytes(), {}
        self.which = np.fromiter((number.setdefault(raw[a : a + m], len(number)) for a, m in zip(self.at.tolist(), (self.n + gram - 1).tolist())), np.int64, len(self.at))
        self.texts = list(number)
        self.least = np.full(len(number), _NO_ID)
        np.minimum.at(self.least, self.which, ids[self.doc])
        self.value = np.zeros(len(number), np.uint64)
        self.value[self.which] = v
        self.ids = ids


def _piece_batches(gram: int, k: int):
    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                p = Pieces(*_opened(b, i), b.column("heard")[i].as_py() or [], gram, k)
                n = len(p.texts)
                if n:
                    yield pa.RecordBatch.from_arrays([pa.array(p.value.view(np.int64)), pa.array(p.texts), pa.array([b.column("bundle")[i].as_py()] * n, pa.int64()), pa.array(p.least), pa.array(np.arange(n, dtype=np.int32))], ["h", "piece", "bundle", "least", "place"])

    return run


# ---- merging transforms --------------------------------------------------------------------------------------------
def rotation_order(t: np.ndarray, depth: int) -> np.ndarray:
    """Rotations of t in the order of their first `depth` (or more) characters, by doubling ranks."""
    n = len(t)
    wide = np.concatenate([t, np.resize(t, 8)]).astype(np.uint64)
    key = np.zeros(n, np.uint64)
    for j in range(8):
        key = key << np.uint64(8) | wide[j : j + n]
    h = 8
    while True:
        order = np.argsort(key)
        s = key[order]
        step = np.concatenate([[False], s[1:] != s[:-1]])
        if h >= depth or step[1:].all():
            return order
        rank = np.empty(n, np.uint64)
        rank[order] = np.cumsum(step).astype(np.uint64)
        key = rank << np.uint64(32) | rank[(np.arange(n) + h) % n]
        h *= 2


def merge_transforms(transforms: list[np.ndarray], depth: int):
    """(shard of each merged place, block of each, common prefix with the place before) by iterative interleave refinement.

    Blocks are maximal ranges of places whose suffixes agree in their first `depth` characters; common prefixes are capped at depth.
    """
    sizes = [len(x) for x in transforms]
    z = np.repeat(np.arange(len(sizes)), sizes).astype(np.uint8 if len(sizes) < 256 else np.uint16)
    before = np.concatenate(transforms)
    n = len(z)
    block = np.zeros(n, np.int32)
    parted = np.zeros(n, bool)
    parted[0] = True
    common = np.full(n, depth, np.uint8)
    common[0] = 0
    c = np.empty(n, np.uint8)
    for h in range(1, depth + 1):
        c[np.argsort(z, kind="stable")] = before  # the next character of each shard, in the order of the interleave
        order = np.argsort(c, kind="stable")
        z, b, c_sorted = z[order], block[order], c[order]
        now = np.empty(n, bool)
        now[0] = True
        now[1:] = (c_sorted[1:] != c_sorted[:-1]) | (b[1:] != b[:-1])
        common[now & ~parted] = h - 1
        done = bool((now == parted).all())
        parted = now
        block = np.cumsum(now, dtype=np.int32) - 1
        if done:
            break
    return z, block, common


def merge_blocks(texts: list[np.ndarray], orders: list[np.ndarray], depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(shard of each merged place, block of each) of shards and their rotation orders, as `merge_transforms` tells them.

    The interleave is refined by four characters at a time: dealing the items stably by the four before them is dealing them by one four times. Where
    the shards hold more than 2^16 different fours, it goes on by pairs.
    """

    def ranks(values: list[np.ndarray], most: int) -> tuple[list[np.ndarray], int]:
        seen = np.zeros(most, bool)
        for x in values:
            seen[x] = True
        number = np.cumsum(seen, dtype=np.int32) - 1
        return [number[x] for x in values], int(number[-1]) + 1

    pairs, n = ranks([np.roll(t, 2).astype(np.int32) << 8 | np.roll(t, 1) for t in texts], 1 << 16)
    keys = {1: [np.roll(t, 1) for t in texts], 2: pairs}
    if n * n <= 1 << 23:
        fours, m = ranks([np.roll(x, 2) * n + x for x in pairs], n * n)
        if m <= 1 << 16:
            keys[4] = fours
    if 4 in keys:
        steps = [1] * (depth % 2) + [2] * (depth // 2 % 2) + [4] * (depth // 4)
    else:
        steps = [1] * (depth % 2) + [2] * (depth // 2)
    before = {g: np.concatenate([x[o] for x, o in zip(keys[g], orders)]).astype(np.uint8 if g == 1 else np.uint16) for g in set(steps)}
    parted = {g: np.diff(np.sort(x), prepend=x.min()) != 0 for g, x in before.items()}  # where dealt items change their key, the same at each step
    z = np.repeat(np.arange(len(texts)), [len(t) for t in texts]).astype(np.uint8 if len(texts) < 256 else np.uint16)
    block = np.zeros(len(z), np.int32)
    for g in steps:
        c = np.empty(len(z), before[g].dtype)
        c[np.argsort(z, kind="stable")] = before[g]
        order = np.argsort(c, kind="stable")
        z, block = z[order], block[order]
        now = parted[g].copy()
        now[1:] |= block[1:] != block[:-1]
        block = np.cumsum(now, dtype=np.int32)
    return z, block


_CLEAN = bytes([0xFF, *range(1, 256)])  # no UTF-8 text holds 0xFF, so 0 is free to end pieces


def earlier_windows(pieces: list[bytes], least: np.ndarray, gram: int = GRAM, shard: int = SHARD) -> list[int]:
    """For each of some different pieces, with the smallest id that has it, a mask of the windows that a smaller id has."""
    texts, owners, places, size = [[]], [[]], [], 0
    for i, p in enumerate(pieces):
        if size > shard:
            texts.append([])
            owners.append([])
            size = 0
        texts[-1].append(p.translate(_CLEAN) + b"\0")
        owners[-1].append(i)
        size += len(p) + 1
    joined = [np.frombuffer(b"".join(t), np.uint8) for t in texts]
    orders = [rotation_order(t, gram) for t in joined]
    z, block = merge_blocks(joined, orders, gram)
    # each suffix of each shard gets its merged place
    lengths = np.array([len(p) + 1 for p in pieces])
    owner = np.repeat(np.arange(len(pieces)), lengths)
    inner = np.arange(len(owner)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    bases = np.cumsum([0, *(len(t) for t in joined)])
    suffix = np.concatenate([o + base for o, base in zip(orders, bases)])  # by shard, then by rank in it
    merged = np.empty(len(z), np.int64)
    merged[np.argsort(z, kind="stable")] = suffix
    whole = inner < lengths[owner] - gram
    ids = np.where(whole[merged], least[owner[merged]], _NO_ID)
    starts = np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]]))
    first = np.minimum.reduceat(ids, starts)[block]
    hit = merged[(first < ids) & whole[merged]]
    masks = np.zeros(len(pieces), np.uint64)
    np.bitwise_or.at(masks, owner[hit], np.uint64(1) << inner[hit].astype(np.uint64))
    return masks.tolist()


def _merge_batches(gram: int):
    """Rows sorted by (h, piece): for each bundle, places of pieces and masks of their windows that a smaller id has."""

    def run(batches):
        unit: list[tuple[list[bytes], list[int], list[list[tuple[int, int, int]]]]] = []
        symbols, held = 0, 0

        def settle():
            texts = [t for g in unit for t in g[0]]
            least = np.array([x for g in unit for x in g[1]], np.int64)
            several = [len(g[0]) > 1 for g in unit for _ in g[0]]
            mixed = [i for i, s in enumerate(several) if s]
            masks = [0] * len(texts)
            if mixed:
                for i, m in zip(mixed, earlier_windows([texts[i] for i in mixed], least[mixed], gram)):
                    masks[i] = m
            out: dict[int, tuple[list[int], list[int]]] = {}
            for i, rows in enumerate(r for g in unit for r in g[2]):
                full = (1 << (len(texts[i]) - gram + 1)) - 1
                for bundle, q, place in rows:
                    m = full if q > least[i] else masks[i]
                    if m:
                        got = out.setdefault(bundle, ([], []))
                        got[0].append(place)
                        got[1].append(m)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(list(out), pa.int64()), pa.array([np.array(p, "<u4").tobytes() for p, _ in out.values()]), pa.array([np.array(m, "<u8").tobytes() for _, m in out.values()])], ["bundle", "places", "masks"])

        group, now = ([], [], []), None
        for b in batches:
            hs = values(b, "h").tolist()
            for h, piece, bundle, q, place in zip(hs, b.column("piece").to_pylist(), values(b, "bundle").tolist(), values(b, "least").tolist(), values(b, "place").tolist()):
                if h != now:
                    if group[0]:
                        unit.append(group)
                        held += sum(map(len, group[2]))
                        symbols += sum(map(len, group[0])) if len(group[0]) > 1 else 0
                        if symbols > UNIT or held > 100_000:
                            yield from settle()
                            unit, symbols, held = [], 0, 0
                    group, now = ([], [], []), h
                if not group[0] or group[0][-1] != piece:
                    group[0].append(piece)
                    group[1].append(q)
                    group[2].append([])
                elif q < group[1][-1]:
                    group[1][-1] = q
                group[2][-1].append((bundle, q, place))
        if group[0]:
            unit.append(group)
        yield from settle()

    return run


# ---- hot minimizers ------------------------------------------------------------------------------------------------
def _distinct_batches(gram: int):
    """Over different pieces (h, piece, first: the smallest id that has it) sorted by h: masks of the windows that a smaller id has, where there are any."""

    def run(batches):
        unit, several, now, symbols = [], [], None, 0

        def settle():
            groups = [g for g in unit if len(g) > 1]
            rows = [r for g in groups for r in g]
            if rows:
                masks = earlier_windows([r[1] for r in rows], np.array([r[2] for r in rows], np.int64), gram)
                hit = [(r[0], r[1], m) for r, m in zip(rows, masks) if m]
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in hit], pa.int64()), pa.array([x[1] for x in hit], pa.binary()), pa.array(np.array([x[2] for x in hit], np.uint64).view(np.int64))], ["h", "piece", "mask"])

        for b in batches:
            for row in zip(values(b, "h").tolist(), b.column("piece").to_pylist(), values(b, "first").tolist()):
                if row[0] != now:
                    if symbols > UNIT:
                        yield from settle()
                        unit, symbols = [], 0
                    unit.append([])
                    now = row[0]
                unit[-1].append(row)
                symbols += len(row[1])
        yield from settle()

    return run


def _recut_batches(gram: int, k: int, salt: int):
    """Pieces cut again where their windows' minimizers under another hash change; equal windows still meet."""

    def run(batches):
        for b in bounded(batches, "piece", 1 << 20):
            pieces = b.column("piece").to_pylist()
            lengths = np.array([len(x) for x in pieces], np.int64)
            own, at, n, v = runs(np.frombuffer(b"".join(pieces), np.uint8), lengths, np.ones(len(pieces), bool), gram, k, salt)
            raw = b"".join(pieces)
            off = at - (np.cumsum(lengths) - lengths)[own]
            h = (values(b, "h").view(np.uint64)[own] ^ v) * _MIX
            cells = [b.column(c).take(pa.array(own)) for c in ("bundle", "place", "least")]
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array([raw[a : a + m + gram - 1] for a, m in zip(at.tolist(), n.tolist())], pa.binary()), *cells, pa.array((values(b, "off")[own] + off).astype(np.int32))], ["h", "piece", "bundle", "place", "least", "off"])

    return run


def _hot_masks(pieces: DataFrame, scratch: Scratch, gram: int, k: int, group_most: int, level: int = 1) -> DataFrame:
    """(bundle, place, mask) of pieces (h, piece, bundle, place, least, off) of hot minimizers.

    Equal pieces are made one before they meet, and what is decided about a piece joins its rows by the piece. A minimizer of more than
    `group_most` different pieces is cut by the minimizers of another hash, up to ``LEVELS`` times; what still is too large then (windows that
    agree under every hash, and so nearly everywhere) is grouped by whole windows, of which equal ones are one.
    """
    distinct = scratch.write(pieces.groupBy("h", "piece").agg(F.min("least").alias("first")), "distinct")
    large = scratch.write(distinct.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > group_most).select(F.col("h").alias("_l")), "large")
    small = distinct.join(large, F.col("h") == F.col("_l"), "left_anti")
    masks = small.repartition("h").sortWithinPartitions("h").mapInArrow(_distinct_batches(gram), "h long, piece binary, mask long")
    decided = small.join(masks.select(F.col("h").alias("_h"), F.col("piece").alias("_p"), "mask"), (F.col("h") == F.col("_h")) & (F.col("piece") == F.col("_p")), "left").select(F.col("h").alias("_h"), F.col("piece").alias("_p"), "first", "mask")
    told = pieces.join(decided, (F.col("h") == F.col("_h")) & (F.col("piece") == F.col("_p")))
    windows = F.length("piece") - gram + 1
    full = F.when(windows >= 64, F.lit(-1).cast("long")).otherwise(F.bitwise_not(F.call_function("shiftleft", F.lit(-1).cast("long"), windows)))
    mine = F.when(F.col("least") > F.col("first"), full).otherwise(F.coalesce("mask", F.lit(0)))
    out = told.select("bundle", "place", F.call_function("shiftleft", mine, F.col("off")).alias("mask")).where("mask <> 0")
    if large.isEmpty():
        return out
    rest = pieces.join(large, F.col("h") == F.col("_l"), "left_semi")
    if level < LEVELS:
        finer = rest.mapInArrow(_recut_batches(gram, k, level), "h long, piece binary, bundle long, place int, least long, off int")
        return out.unionByName(_hot_masks(scratch.write(finer, "finer"), scratch, gram, k, group_most, level + 1))
    spread = rest.select("bundle", "least", "place", "off", "piece", F.explode(F.sequence(F.lit(0), F.length("piece") - gram)).alias("_o"))
    each = spread.select("bundle", "least", "place", (F.col("off") + F.col("_o")).alias("off"), F.expr(f"substring(piece, _o + 1, {gram})").alias("w"))
    first = each.groupBy("w").agg(F.min("least").alias("first")).withColumnRenamed("w", "_w")
    hit = each.join(first, F.col("w") == F.col("_w")).where("first < least")
    return out.unionByName(hit.select("bundle", "place", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("off")).alias("mask")))


def _packed_batches(batches):
    """(bundle, mask of each place) as the lists that bundles take."""
    for b in batches:
        places, masks = b.column("places").to_pylist(), b.column("masks").to_pylist()
        yield pa.RecordBatch.from_arrays([b.column("bundle"), pa.array([np.array(x, "<u4").tobytes() for x in places], pa.binary()), pa.array([np.array(x, "<i8").tobytes() for x in masks], pa.binary())], ["bundle", "places", "masks"])


# ---- removal -------------------------------------------------------------------------------------------------------
def _cleaned_batches(gram: int, k: int, keep_text: bool):
    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                ids, lengths, data, copy = _opened(b, i)
                p = Pieces(ids, lengths, data, copy, b.column("heard")[i].as_py() or [], gram, k)
                masks = np.zeros(len(p.texts), np.uint64)
                for places, got in zip(b.column("places")[i].as_py() or [], b.column("masks")[i].as_py() or []):
                    np.bitwise_or.at(masks, np.frombuffer(places, "<u4").astype(np.int64), np.frombuffer(got, "<u8"))
                # documents beyond the smallest of the bundle that has a piece lose all its windows
                full = np.where(p.n < 64, (np.uint64(1) << np.minimum(p.n, 63).astype(np.uint64)) - np.uint64(1), np.uint64(2**64 - 1))
                mine = np.where(ids[p.doc] > p.least[p.which], full, masks[p.which])
                hit = np.zeros(len(data) + 1, np.int32)
                some = np.flatnonzero(mine)
                bits = (mine[some, None] >> np.arange(PIECE, dtype=np.uint64)) & np.uint64(1)
                which, off = np.nonzero(bits)
                begin = p.at[some[which]] + off
                np.add.at(hit, begin, 1)
                np.add.at(hit, begin + gram, -1)
                covered = np.cumsum(hit[:-1]) > 0
                ends = np.cumsum(lengths)
                begins = ends - lengths
                digests = b.column("digests")[i].as_py()
                removed, spans, shas, kept = [], [], [], []
                raw = data.tobytes()
                for d, (a, e) in enumerate(zip(begins.tolist(), ends.tolist())):
                    if copy[d] and e - a >= gram:
                        own = np.ones(e - a, bool)
                    else:
                        own = covered[a:e]
                    n = int(own.sum())
                    removed.append(n)
                    spans.append(int(own[0]) + int((own[1:] & ~own[:-1]).sum()) if n else 0)
                    left = raw[a:e] if not n else data[a:e][~own].tobytes()
                    shas.append(hashlib.sha256(left).hexdigest() if n else digests[32 * d : 32 * d + 32].hex())
                    kept.append(left)
                names = pa.array([None if x == _NO_ID else x for x in ids.tolist()], pa.int64())
                cols = [names, pa.array(lengths), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(shas)]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(kept, pa.binary())] if keep_text else cols, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: 6 if keep_text else 5])

    return run


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", gram: int = GRAM, k: int = K, bundle: int = BUNDLE, group_most: int = GROUP_MOST, keep_text: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, kept]) of every row; `kept` are the remaining bytes."""
    spark = docs.sparkSession
    ensure_shipped(spark)
    scratch = Scratch(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("_id"), sql_bytes(text_col).alias("_bytes"))
    total = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    bundles = bucketed(scratch, texts.mapInArrow(_bundled(bundle), _BUNDLES), "bundle", total, "bundles")

    # whole copies of texts with a smaller id
    digests = bundles.select("bundle", "ids", "digests").mapInArrow(_digest_rows, "bundle long, place int, id long, digest binary")
    rows = scratch.write(digests, "digests")
    twice = rows.groupBy("digest").agg(F.min("id").alias("first"), F.count(F.lit(1)).alias("c")).where("c > 1").select(F.col("digest").alias("_d"), "first")
    copies = rows.where(F.col("id") != _NO_ID).join(twice, F.col("digest") == F.col("_d")).where("id > first").groupBy(F.col("bundle").alias("_cb")).agg(F.collect_list("place").alias("copies"))
    copies = scratch.write(copies, "copies")
    known = bundles.join(copies.hint("shuffle_hash"), F.col("bundle") == F.col("_cb"), "left").drop("_cb")

    # minimizers that two documents have
    parts = int(max(1, min(1 << 31, total // (3 << 20))))
    anchored = known.select("bundle", "ids", "lengths", "data", "copies").mapInArrow(_anchor_batches(parts, gram, k), "part int, bundle long, data binary")
    heard = anchored.repartition("part").sortWithinPartitions("part").mapInArrow(_shared_batches, "bundle long, data binary")
    heard = scratch.write(heard.groupBy(F.col("bundle").alias("_hb")).agg(F.collect_list("data").alias("heard")), "heard")
    told = known.join(heard.hint("shuffle_hash"), F.col("bundle") == F.col("_hb"), "left").drop("_hb")

    # pieces under them, decided where they meet
    pieces = told.select("bundle", "ids", "lengths", "data", "copies", "heard").mapInArrow(_piece_batches(gram, k), "h long, piece binary, bundle long, least long, place int")
    pieces = scratch.write(pieces, "pieces")
    hot = scratch.write(pieces.groupBy("h").agg(F.count(F.lit(1)).alias("rows")).where(F.col("rows") > group_most).select(F.col("h").alias("_h")), "hot")
    some = not hot.isEmpty()
    ordinary = pieces.join(hot, F.col("h") == F.col("_h"), "left_anti") if some else pieces
    merged = ordinary.repartition("h").sortWithinPartitions("h", "piece").mapInArrow(_merge_batches(gram), "bundle long, places binary, masks binary")
    if some:
        rows = scratch.write(pieces.join(hot, F.col("h") == F.col("_h"), "left_semi").withColumn("off", F.lit(0)), "rows")
        masks = _hot_masks(rows, scratch, gram, k, group_most)
        merged = merged.unionByName(masks.groupBy("bundle").agg(F.collect_list("place").alias("places"), F.collect_list("mask").alias("masks")).mapInArrow(_packed_batches, "bundle long, places binary, masks binary"))
    found = scratch.write(merged.groupBy(F.col("bundle").alias("_fb")).agg(F.collect_list("places").alias("places"), F.collect_list("masks").alias("masks")), "found")
    scratch.drop(pieces)
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if keep_text else "")
    last = told.join(found.hint("shuffle_hash"), F.col("bundle") == F.col("_fb"), "left").drop("_fb")
    return last.mapInArrow(_cleaned_batches(gram, k, keep_text), schema).withColumnRenamed("doc_id", id_col)


def op10_merged_transforms_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir))


def brute_force(rows: list[tuple[int, bytes]], gram: int = GRAM) -> dict[int, tuple[int, int, int, str]]:
    """doc_id -> (n_bytes, n_removed, n_spans, kept_sha256) by a table of all windows; for tests."""
    first: dict[bytes, int] = {}
    for i, t in rows:
        for j in range(len(t) - gram + 1):
            w = t[j : j + gram]
            if first.get(w, _NO_ID) > i:
                first[w] = i
    out = {}
    for i, t in rows:
        own = np.zeros(len(t), bool)
        for j in range(len(t) - gram + 1):
            if first[t[j : j + gram]] < i:
                own[j : j + gram] = True
        spans = (int(own[0]) if len(own) else 0) + int((own[1:] & ~own[:-1]).sum())
        out[i] = (len(t), int(own.sum()), spans, hashlib.sha256(np.frombuffer(t, np.uint8)[~own].tobytes()).hexdigest())
    return out

"""Search with at most k errors in packed texts, without expanding them.

Each element's phrase is looked at once. Matches that end in it either start in it (internal) or before it (overlapping).
Overlapping ends come from an engine run over the last m + k characters before the phrase and the first m + k of
it. Internal ends are those of the phrase's parent and, if a match ends with the phrase, its last position.

Two kernels give the same answers. `walk` follows the references of one element after another with anchors spaced by
tau, and keeps a rolling record: beside the code itself, which is read where it lies, space is O(n / tau + m + occ), and everything it does is counted. `lanes` needs an
explicit dictionary (depths and shortcuts as arrays) and steps all elements of a block together, a character a step,
with the two bit vectors of each in 64-bit words. `method='auto'` takes lanes where the dictionary may be explicit
and the pattern has at most 64 characters.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from packedmatch.model import Trie, code_points
from packedmatch.operators.anchors import Anchors
from packedmatch.operators.codec import halo_of, is_implicit, may_contain, needed, row_trie
from packedmatch.operators.engines import ENGINES, Work, bits
from packedmatch.operators.forest import depths
from packedmatch.operators.windows import Windows
from packedmatch.plans.planner import ApproxPlan, plan_approx
from packedmatch.session import ensure_shipped

#: Elements stepped together, and nodes of the blocks that are searched together.
LANES, NODES = 1 << 14, 1 << 18


# ---- kernels ------------------------------------------------------------------------------------------------------
class Found:
    """What a block's search has found and counted."""

    def __init__(self):
        self.ends: list[int] = []
        self.internal: set[int] = set()
        self.overlap: set[int] = set()
        self.rows: list[tuple] = []
        self.counters: dict[str, float] = {}


def walk(trie: Trie, plan: ApproxPlan, halo: str = "", describe: bool = False, classify: bool = False, first_only: bool = False) -> Found:
    """One element after another, by references and anchors."""
    p, k, m = plan.pattern, plan.k, plan.m
    engine, work, out = ENGINES[plan.engine].ends, Work(), Found()
    anchors = Anchors(trie, plan.tau, plan.dictionary)
    selection_hops = anchors.hops
    w = Windows(anchors, m + k)
    parent = anchors.parent
    inside: dict[int, tuple[int, ...]] = {}  # node -> its internal ends, kept only if there are any
    # an element of the explicit-label code refers to an earlier element; codes of the other kind may leave entries out, which its explicit
    # dictionary (of n cells) tells
    seen = bytearray(trie.nodes) if plan.dictionary == "explicit" else None
    suffix = halo[-(m + k) :] if m + k else ""
    u, overlap_sum, overlap_most, inside_sum, longest = 1, 0, 0, 0, 0
    peak = 0
    for e, v in enumerate(memoryview(trie.tokens), 1):
        n = w.length(v)
        longest = max(longest, n)
        prefix = w.prefix(v, n)
        line = suffix + prefix
        over = engine(p, line, k, work) if suffix or describe else []
        overlap_sum += len(over)
        overlap_most = max(overlap_most, len(over))
        shift = u - 1 - len(suffix)
        crossing = [j + shift for j in over if j > len(suffix)]
        chain = [v]
        if seen is not None:
            chain, x = [], v
            while x and not seen[x]:
                seen[x] = 1
                chain.append(x)
                x = parent[x]
        for y, d in zip(reversed(chain), range(n - len(chain) + 1, n + 1)):
            inside_sum += _inside(y, d, w, engine, p, k, work, parent, inside)
        mi = inside.get(v, ())
        peak = max(peak, inside_sum + len(line) + len(suffix))
        within = [u - 1 + j for j in mi]
        suffix, _ = w.suffix(suffix, v, n)
        found = sorted({*crossing, *within})
        if describe:
            out.rows.append((e, u, n, prefix, suffix, list(mi), over, found))
        if classify:
            out.internal.update(within)
            out.overlap.update(_true_overlaps(p, k, line, u - 1 - shift, crossing, shift))
        out.ends += found
        u += n
        if first_only and out.ends:
            break
    n_tokens = len(trie.tokens)
    out.counters = {
        "n": n_tokens,
        "u": u - 1,
        "occ": len(out.ends),
        "anchors": len(anchors.length),
        "selection_hops": selection_hops,
        "farthest": anchors.farthest,
        "window_chars": w.read,
        "engine_work": work.cells,
        "overlap_entries": overlap_sum,
        "overlap_most": overlap_most,
        "internal_entries": inside_sum,
        "cells": len(anchors.length) + len(w.short) + m + peak,
        "prefix_cases": sum(c > 0 for c in w.cases),
    }
    return out


def _inside(v, depth, w, engine, p, k, work, parent, inside) -> int:
    """Keep the internal ends of v: its parent's, and its own depth if a match ends with the phrase; gives how many they are."""
    up = inside.get(parent[v], ())
    if depth >= len(p) - k:
        tail = w.up(v, min(depth, w.width))
        got = engine(p, tail, k, work)
        if got and got[-1] == len(tail):
            inside[v] = (*up, depth)
            return len(up) + 1
    if up:
        inside[v] = up
    return len(up)


def _true_overlaps(p, k, line, before, crossing, shift) -> list[int]:
    """Of the ends in the phrase, those that have a start before it: by distances of the substrings that begin there."""
    out = []
    for end in crossing:
        j = end - shift
        low = max(0, j - len(p) - k)
        if any(_distance(p, line[i:j]) <= k for i in range(low, min(before, j))):
            out.append(end)
    return out


def _distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, c in enumerate(a, 1):
        corner, row[0] = row[0], i
        for j, d in enumerate(b, 1):
            corner, row[j] = row[j], min(corner + (c != d), row[j] + 1, row[j - 1] + 1)
    return row[-1]


def lanes(trie: Trie, plan: ApproxPlan, halo: str = "") -> np.ndarray:
    """Ends in one block."""
    return lanes_of([trie], plan, [halo])[1]


def lanes_of(tries: list[Trie], plan: ApproxPlan, halos: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(number of the block, end in it), sorted, with all elements of some blocks stepped together; needs m <= 64 and k < m."""
    p, k, m = plan.pattern, plan.k, plan.m
    width = m + k
    counts = np.array([len(t.tokens) for t in tries], np.int64)
    n = int(counts.sum())
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    sizes = np.array([t.nodes for t in tries], np.int64)
    roots = np.cumsum(sizes) - sizes
    parent = np.concatenate([t.parent.astype(np.int64) + r for t, r in zip(tries, roots.tolist())])
    label = np.concatenate([t.label for t in tries])
    tokens = np.concatenate([t.tokens.astype(np.int64) + r for t, r in zip(tries, roots.tolist())])
    depth = depths(parent, roots)
    below = depth > 0
    block = np.repeat(np.arange(len(tries)), counts)
    first = (np.cumsum(counts) - counts)[block]  # the first element of each element's block
    length = depth[tokens]
    start = np.cumsum(length) - length
    start = start - start[first] + 1
    # a character's number: 0 for none or one that the pattern lacks
    chars = {ord(c): i + 1 for i, c in enumerate(dict.fromkeys(p))}
    known, which = np.array(sorted(chars), np.uint32), np.array([chars[c] for c in sorted(chars)], np.uint8)
    at = np.minimum(np.searchsorted(known, label), len(known) - 1)
    number = np.where((known[at] == label) & below, which[at], 0).astype(np.uint8)
    masks = np.zeros(len(chars) + 1, np.uint64)
    back = np.zeros(len(chars) + 1, np.uint64)
    for i, c in enumerate(p):
        masks[chars[ord(c)]] |= np.uint64(1 << i)
        back[chars[ord(c)]] |= np.uint64(1 << (m - 1 - i))

    # does a match end with the phrase of a node? The reversed pattern is read down the labels towards the root.
    ends = np.zeros(len(parent), bool)
    nodes = np.flatnonzero(below)
    for a in range(0, len(nodes), LANES):
        v = nodes[a : a + LANES]
        own, score = v, _State(len(v), m, anchored=True)
        for _ in range(width):
            score.step(back[number[v]])
            ends[own] |= score.value <= k
            v = parent[v]
            live = below[v]
            if not live.all():
                v, own = v[live], own[live]
                score.keep(live)
            if not len(v):
                break

    # nearest node at or above each at which a match ends, and the ancestor of depth m + k
    last, top = np.where(ends, np.arange(len(parent)), -1), np.arange(len(parent))
    order = np.argsort(depth, kind="stable")
    cuts = np.searchsorted(depth[order], np.arange(1, int(depth.max()) + 2))
    for a, e in zip(cuts, cuts[1:]):
        level = order[a:e]
        up = parent[level]
        last[level] = np.where(ends[level], level, last[up])
        top[level] = np.where(depth[level] > width, top[up], level)
    got = []  # (block, end) as one number
    v, base, whose = last[tokens], start - 1, block << 40
    while True:
        live = v >= 0
        v, base, whose = v[live], base[live], whose[live]
        if not len(v):
            break
        got.append(whose + base + depth[v])
        v = last[parent[v]]

    # overlapping ends
    held = np.zeros((len(tries), width), np.uint8)  # numbers of the characters before each block, nearest first
    reach = np.array([min(width, len(h)) for h in halos], np.int64)
    for i, h in enumerate(halos):
        if h:
            held[i, : reach[i]] = [chars.get(ord(c), 0) for c in reversed(h[-width:])]
    for a in range(0, n, LANES):
        own = np.arange(a, min(a + LANES, n))
        mine, begin = block[own], first[own]
        before = np.zeros((width, len(own)), np.uint8)
        there = np.zeros((width, len(own)), bool)
        tok = own - 1
        cur = np.where(tok >= begin, tokens[tok], -1)
        h = np.zeros(len(own), np.int64)
        for s in range(width):  # from the nearest character backwards, phrase after phrase, then the halo
            inside = cur >= 0
            from_halo = ~inside & (h < reach[mine])
            before[s] = np.where(inside, number[cur], np.where(from_halo, held[mine, np.minimum(h, width - 1)], 0))
            there[s] = inside | from_halo
            h = h + from_halo
            up = parent[cur]
            turn = inside & ~below[up]
            tok = tok - turn
            cur = np.where(turn, np.where(tok >= begin, tokens[tok], -1), np.where(inside, up, -1))
        state = _State(len(own), m)
        for s in range(width - 1, -1, -1):
            state.step(masks[before[s]], None if there[s].all() else there[s])
        head = top[tokens[own]]
        size = depth[head]
        front = np.zeros((width, len(own)), np.uint8)
        v = head.copy()
        for s in range(width):
            live = np.flatnonzero(below[v])
            if not len(live):
                break
            front[size[live] - 1 - s, live] = number[v[live]]
            v = parent[v]
        base = (mine << 40) + start[own]
        alive = np.arange(len(own))
        for s in range(width):
            live = size[alive] > s
            if not live.all():
                alive = alive[live]
                state.keep(live)
            if not len(alive):
                break
            state.step(masks[front[s, alive]])
            hit = state.value <= k
            if hit.any():
                got.append(base[alive[hit]] + s)
    both = np.unique(np.concatenate(got)) if got else np.zeros(0, np.int64)
    return both >> 40, both & ((1 << 40) - 1)


class _State:
    """The bit vectors and the last cell of many columns."""

    def __init__(self, n: int, m: int, anchored: bool = False):
        self.plus = np.full(n, np.uint64((1 << m) - 1))
        self.minus = np.zeros(n, np.uint64)
        self.value = np.full(n, m, np.int64)
        self.ones, self.top, self.first = np.uint64((1 << m) - 1), np.uint64(m - 1), np.uint64(1 if anchored else 0)

    def keep(self, live) -> None:
        self.plus, self.minus, self.value = self.plus[live], self.minus[live], self.value[live]

    def step(self, eq: np.ndarray, live: np.ndarray | None = None) -> None:
        one = np.uint64(1)
        x = eq | self.minus
        h = (((eq & self.plus) + self.plus) ^ self.plus) | eq
        up = self.minus | ~(h | self.plus)
        down = self.plus & h
        change = ((up >> self.top) & one).astype(np.int64) - ((down >> self.top) & one).astype(np.int64)
        up = (up << one) | self.first
        plus, minus = ((down << one) | ~(x | up)) & self.ones, up & x & self.ones
        if live is None:
            self.plus, self.minus, self.value = plus, minus, self.value + change
        else:
            self.plus = np.where(live, plus, self.plus)
            self.minus = np.where(live, minus, self.minus)
            self.value = np.where(live, self.value + change, self.value)


def block_ends(trie: Trie, plan: ApproxPlan, halo: str, length: int) -> np.ndarray:
    if plan.k >= plan.m:
        return np.arange(1, length + 1)
    if plan.method == "lanes":
        return lanes(trie, plan, halo)
    return np.array(walk(trie, plan, halo).ends, np.int64)


# ---- DataFrame forms ----------------------------------------------------------------------------------------------
def _searched(packed: DataFrame, plan: ApproxPlan, skip: bool, extra: list[str]) -> DataFrame:
    """The rows and columns that a search reads: blocks that cannot match are left out by their signature."""
    rows = packed.where("n > 0")
    if skip and plan.k < plan.m:
        rows = rows.where(may_contain(F.col("charset"), plan.pattern, plan.k))
    return rows.select("id", "block_no", "start_pos", "u", *needed(packed), "halo", *extra)


def _run(packed: DataFrame, plan: ApproxPlan, skip: bool, kernel, fields: list[tuple[str, pa.DataType, str]], most: int = 1 << 20, extra: tuple[str, ...] = ()) -> DataFrame:
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = _searched(packed, plan, skip, list(extra))
    names = [n for n, _, _ in fields]

    def run(batches):
        for b in batches:
            own, held, size = [], [], 0
            for i in range(b.num_rows):
                got = kernel(b, i, row_trie(b, i, implicit))
                n = len(got[0]) if got else 0
                if not n:
                    continue
                own.append(np.full(n, i))
                held.append(got)
                size += n
                if size > most:
                    yield _batch(b, own, held, fields, names)
                    own, held, size = [], [], 0
            if own:
                yield _batch(b, own, held, fields, names)

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, " + ", ".join(f"{n} {t}" for n, _, t in fields))


def _lanes_rows(packed: DataFrame, plans: list[tuple[int, ApproxPlan]], skip: bool, named: bool) -> DataFrame:
    """(id[, pattern_id], end_pos) of lanes searches, some blocks at a time."""
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = _searched(packed, plans[0][1], skip, [])

    def run(batches):
        for b in batches:
            i = 0
            while i < b.num_rows:
                tries, at = [], i
                while i < b.num_rows and (not tries or sum(t.nodes for t in tries) < NODES):
                    tries.append(row_trie(b, i, implicit))
                    i += 1
                base = b.column("start_pos").to_numpy()[at:i] - 1
                for number, plan in plans:
                    own, ends = lanes_of(tries, plan, [halo_of(b, j, plan.m + plan.k) for j in range(at, i)])
                    if len(own):
                        names = [pa.array(np.full(len(own), number, np.int32))] if named else []
                        yield pa.RecordBatch.from_arrays([b.column("id").take(pa.array(own + at)), *names, pa.array(ends + base[own])], ["id", *(["pattern_id"] if named else []), "end_pos"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, " + ("pattern_id int, " if named else "") + "end_pos long")


def _batch(b, own, held, fields, names):
    columns = []
    for (_, kind, _), parts in zip(fields, zip(*held)):
        columns.append(pa.array(np.concatenate(parts), kind) if isinstance(parts[0], np.ndarray) else pa.array([x for part in parts for x in part], kind))
    return pa.RecordBatch.from_arrays([b.column("id").take(pa.array(np.concatenate(own))), *columns], ["id", *names])


_END = [("end_pos", pa.int64(), "long")]


def search(packed: DataFrame, pattern: str, k: int = 0, tau: int | None = None, engine: str = "auto", preset: str | None = None, dictionary: str | None = None, method: str = "auto", first_only: bool = False, classify: bool = False, skip: bool = True) -> DataFrame:
    """(id, end_pos): all ends of substrings within k errors of the pattern.

    One narrow stage over the packed rows. With ``classify`` also is_internal and is_overlap (has a start in the phrase in which
    it ends; before it); with ``first_only`` the first end of each block alone.
    """
    plan = plan_approx(pattern, k, tau, engine, preset, dictionary, method if not (classify or first_only) else "walk", is_implicit(packed))

    def ends(b, i, trie):
        halo = halo_of(b, i, plan.m + plan.k) if plan.k < plan.m else ""
        return (block_ends(trie, plan, halo, len_of(b, i)) + (b.column("start_pos")[i].as_py() - 1),)

    def first(b, i, trie):
        got = [1] if plan.k >= plan.m else walk(trie, plan, halo_of(b, i, plan.m + plan.k), first_only=True).ends[:1]
        return (np.array(got, np.int64) + (b.column("start_pos")[i].as_py() - 1),)

    def classes(b, i, trie):
        found = walk(trie, plan, halo_of(b, i, plan.m + plan.k), classify=True)
        at = b.column("start_pos")[i].as_py() - 1
        return (np.array(found.ends, np.int64) + at, [e in found.internal for e in found.ends], [e in found.overlap for e in found.ends])

    if plan.method == "lanes" and plan.k < plan.m:
        return _lanes_rows(packed, [(0, plan)], skip, False)
    if classify:
        return _run(packed, plan, skip, classes, [*_END, ("is_internal", pa.bool_(), "boolean"), ("is_overlap", pa.bool_(), "boolean")])
    return _run(packed, plan, skip, first if first_only else ends, _END)


def len_of(b, i) -> int:
    return b.column("u")[i].as_py()


def describe(packed: DataFrame, pattern: str, k: int, tau: int | None = None, engine: str = "bits") -> DataFrame:
    """(id, elem_no, u, l, rpre, rsuf, mi, mo, m): every element's description; mo in the coordinates of its window."""
    plan = plan_approx(pattern, k, tau, engine, None, None, "walk", is_implicit(packed))
    ints = pa.list_(pa.int32())

    def rows(b, i, trie):
        got = walk(trie, plan, halo_of(b, i, plan.m + plan.k), describe=True).rows
        return tuple(map(list, zip(*got)))

    fields = [("elem_no", pa.int32(), "int"), ("u", pa.int64(), "long"), ("l", pa.int32(), "int"), ("rpre", pa.string(), "string"), ("rsuf", pa.string(), "string"), ("mi", ints, "array<int>"), ("mo", ints, "array<int>"), ("m", pa.list_(pa.int64()), "array<long>")]
    return _run(packed, plan, False, rows, fields)


def search_many(packed: DataFrame, patterns: list[tuple[int, str, int]], tau: int | None = None, method: str = "auto") -> DataFrame:
    """(id, pattern_id, end_pos) for patterns (pattern_id, pattern, k): one scan of the packed rows, each dictionary built once."""
    plans = [(i, plan_approx(p, k, tau, "auto", None, None, method, is_implicit(packed))) for i, p, k in patterns]
    if not plans:
        return packed.sparkSession.createDataFrame([], f"id {dict(packed.dtypes)['id']}, pattern_id int, end_pos long")
    if all(plan.method == "lanes" and plan.k < plan.m for _, plan in plans):
        return _lanes_rows(packed, plans, False, True)

    def kernel(b, i, trie):
        at, names, ends = b.column("start_pos")[i].as_py() - 1, [], []
        for number, plan in plans:
            halo = halo_of(b, i, plan.m + plan.k) if plan.k < plan.m else ""
            got = block_ends(trie, plan, halo, len_of(b, i)) + at
            names.append(np.full(len(got), number))
            ends.append(got)
        return np.concatenate(names), np.concatenate(ends)

    return _run(packed, plans[0][1], False, kernel, [("pattern_id", pa.int32(), "int"), *_END])


def search_table(packed: DataFrame, patterns: DataFrame, most: int = 1000, **options) -> DataFrame:
    """`search_many` for a table of patterns (pattern_id, pattern, k) of any size: a scan of the packed rows for each block of `most` patterns."""
    found, block = search_many(packed, [], **options), []
    for r in patterns.orderBy("pattern_id").toLocalIterator():
        block.append((r["pattern_id"], r["pattern"], r["k"]))
        if len(block) == most:
            found, block = found.unionByName(search_many(packed, block, **options)), []
    return found.unionByName(search_many(packed, block, **options)) if block else found


def search_probes(packed: DataFrame, patterns: DataFrame, most: int = 10_000) -> DataFrame:
    """(id, pattern_id, end_pos) for a table of many patterns (pattern_id, pattern, k < m): one pass over a block's text for all of them.

    Of k + 1 pieces of a pattern one occurs unchanged in every match. Pieces are told by hashes of their first characters, looked up for all
    places of a block at once; around each place the pattern is verified. A scan takes `most` patterns at most, a larger table more scans.
    """
    found, block = None, []

    def scan(rows):
        out = _probe_scan(packed, rows)
        return out if found is None else found.unionByName(out)

    for r in patterns.orderBy("pattern_id").toLocalIterator():
        block.append((r["pattern_id"], r["pattern"], r["k"]))
        if len(block) == most:
            found, block = scan(block), []
    return scan(block) if block or found is None else found


def _piece_hashes(points: np.ndarray, n: int) -> np.ndarray:
    """A hash of the n characters at each place."""
    out = np.zeros(max(0, len(points) - n + 1), np.uint64)
    for i in range(n):
        out = (out ^ points[i : i + len(out)]) * np.uint64(0x9E3779B97F4A7C15)
    return out


def _probe_scan(packed: DataFrame, patterns: list[tuple[int, str, int]]) -> DataFrame:
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cut: dict[int, dict[int, list[tuple[int, int]]]] = {}  # characters of a piece -> its hash -> (pattern, characters before the piece)
    for number, (_, p, k) in enumerate(patterns):
        if not 0 <= k < len(p):
            raise ValueError(f"a probe has fewer errors than characters: {p!r}, {k}")
        size = len(p) // (k + 1)
        hashes = _piece_hashes(code_points(p), size)
        for i in range(k + 1):
            cut.setdefault(size, {}).setdefault(int(hashes[i * size]), []).append((number, i * size))
    tables = [(n, np.array(sorted(held), np.uint64), [held[h] for h in sorted(held)]) for n, held in sorted(cut.items())]
    width = max((len(p) + k for _, p, k in patterns), default=0)
    cols = packed.where("n > 0").select("id", "start_pos", "halo", *needed(packed))

    def ends_of(text: str, before: int):
        """(patterns, ends beyond the first `before` characters) of a text."""
        points, spans = code_points(text), {}
        for n, keys, held in tables:
            h = _piece_hashes(points, n)
            at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            for place in np.flatnonzero(keys[at] == h).tolist():
                for number, offset in held[at[place]]:
                    spans.setdefault(number, []).append(place - offset)
        names, ends = [], []
        for number, starts in spans.items():
            _, p, k = patterns[number]
            got = set()
            for s in sorted(set(starts)):
                low = max(0, s - k)
                got.update(low + j for j in bits(p, text[low : s + len(p) + k], k))
            kept = sorted(e for e in got if e > before)
            names += [patterns[number][0]] * len(kept)
            ends += kept
        return names, ends

    def run(batches):
        for b in batches:
            own, names, ends = [], [], []
            for i in range(b.num_rows):
                halo = halo_of(b, i, width)[-width:]
                got = ends_of(halo + row_trie(b, i, implicit).text(), len(halo))
                own += [i] * len(got[0])
                names += got[0]
                base = b.column("start_pos")[i].as_py() - 1 - len(halo)
                ends += [base + e for e in got[1]]
            yield pa.RecordBatch.from_arrays([b.column("id").take(pa.array(own, pa.int64())), pa.array(names, pa.int32()), pa.array(ends, pa.int64())], ["id", "pattern_id", "end_pos"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, pattern_id int, end_pos long")


#: What `counters` counts.
COUNTERS = ("n", "u", "occ", "anchors", "selection_hops", "farthest", "window_chars", "engine_work", "overlap_entries", "overlap_most", "internal_entries", "cells", "prefix_cases")


def counters(packed: DataFrame, pattern: str, k: int, taus: int | list[int], engine: str = "bits") -> DataFrame:
    """(id, row_key, block_no, tau, counter, value) of the walking search: what it kept, read and found in each block, for one spacing or several over one scan."""
    plans = [plan_approx(pattern, k, t, engine, None, None, "walk", is_implicit(packed)) for t in (taus if isinstance(taus, list) else [taus])]

    def kernel(b, i, trie):
        out, halo = [], halo_of(b, i, len(pattern) + k)
        for plan in plans:
            got = walk(trie, plan, halo).counters
            out += [(b.column("row_key")[i].as_py(), b.column("block_no")[i].as_py(), plan.tau, c, float(got[c])) for c in COUNTERS]
        return tuple(map(list, zip(*out)))

    fields = [("row_key", pa.int64(), "long"), ("block_no", pa.int32(), "int"), ("tau", pa.int32(), "int"), ("counter", pa.string(), "string"), ("value", pa.float64(), "double")]
    return _run(packed, plans[0], False, kernel, fields, extra=("row_key",))


# ---- plain texts --------------------------------------------------------------------------------------------------
def match_text(df: DataFrame, id_col: str, text_col: str, pattern: str, k: int, engine: str = "bits") -> DataFrame:
    """(id, end_pos) in plain texts, by an engine; `native` is `native_windows`."""
    if engine == "native":
        return native_windows(df, id_col, text_col, pattern, k)
    plan_approx(pattern, k, None, engine, None, None, "walk", False)
    ensure_shipped(df.sparkSession)
    ends = ENGINES[engine].ends
    cols = df.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("_text"))

    def run(batches):
        for b in batches:
            got = [list(range(1, len(t) + 1)) if k >= len(pattern) else ends(pattern, t, k) for t in b.column("_text").to_pylist()]
            own = np.repeat(np.arange(len(got)), [len(g) for g in got])
            yield pa.RecordBatch.from_arrays([b.column("id").take(pa.array(own, pa.int64())), pa.array([x for g in got for x in g], pa.int64())], ["id", "end_pos"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, end_pos long")


def native_windows(df: DataFrame, id_col: str, text_col: str, pattern: str, k: int) -> DataFrame:
    """The same with SQL functions alone: every end, every length from m - k to m + k."""
    m = len(pattern)
    t = F.col("_text")
    ends = df.where(F.col(text_col).isNotNull() & (F.length(text_col) > 0)).select(F.col(id_col).alias("id"), F.col(text_col).alias("_text")).select("id", "_text", F.explode(F.sequence(F.lit(1), F.length("_text"))).alias("_j"))
    ok = F.lit(False)
    for length in range(max(1, m - k), m + k + 1):
        ok = ok | ((F.col("_j") >= length) & (F.levenshtein(F.substring(t, F.col("_j") - length + 1, F.lit(length)), F.lit(pattern), k) >= 0))
    if k >= m:
        ok = F.lit(True)
    return ends.where(ok).select("id", F.col("_j").cast("long").alias("end_pos"))


def starts(matches: DataFrame, texts: DataFrame, id_col: str, text_col: str, pattern: str, k: int) -> DataFrame:
    """(id, end_pos, start_pos, distance): all starts of each end, within the interval that bounds them."""
    m = len(pattern)
    joined = matches.join(texts.select(F.col(id_col).alias("_i"), F.col(text_col).alias("_text")), F.col("id") == F.col("_i"))
    low, high = F.greatest(F.lit(1), F.col("end_pos") - m + 1 - k), F.least(F.col("end_pos"), F.col("end_pos") - m + 1 + k)
    spread = joined.where(high >= 1).select("id", "end_pos", "_text", F.explode(F.sequence(low.cast("int"), high.cast("int"))).alias("start_pos"))
    d = F.levenshtein(F.substring("_text", F.col("start_pos"), (F.col("end_pos") - F.col("start_pos") + 1).cast("int")), F.lit(pattern))
    return spread.withColumn("distance", d).where(F.col("distance") <= k).select("id", "end_pos", F.col("start_pos").cast("int").alias("start_pos"), F.col("distance").cast("int").alias("distance"))


def best(starts_df: DataFrame) -> DataFrame:
    """(id, end_pos, start_pos, distance): the match of least distance of each id; ties to the first end, then the last start."""
    order = Window.partitionBy("id").orderBy("distance", "end_pos", F.desc("start_pos"))
    return starts_df.withColumn("_r", F.row_number().over(order)).where("_r = 1").drop("_r")


def contains_approx(text: Column, pattern: str, k: int) -> Column:
    """Whether a plain text has a match, with SQL functions alone."""
    m = len(pattern)

    def within(n: int):
        return lambda i: F.levenshtein(F.substring(text, i, F.lit(n)), F.lit(pattern), k) >= 0

    hit = F.lit(False)
    for n in range(max(1, m - k), m + k + 1):
        hit = hit | (F.length(text) >= n) & F.exists(F.sequence(F.lit(1), F.greatest(F.lit(1), F.length(text) - n + 1)), within(n))
    return hit & (F.length(text) > 0)


def may_match(text: Column, pattern: str, k: int) -> Column:
    """False only if the text has no match: one of k + 1 pieces of the pattern occurs unchanged in every match."""
    m = len(pattern)
    if k >= m:
        return F.lit(True)
    size, rest = divmod(m, k + 1)
    found, at = F.lit(False), 0
    for i in range(k + 1):
        n = size + (i < rest)
        found = found | F.contains(text, F.lit(pattern[at : at + n]))
        at += n
    return found

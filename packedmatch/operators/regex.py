"""Search of a regular expression in packed texts, without expanding them.

At anchors the kernel keeps, for each state, the states that the anchor's phrase leads to, and one restart row: the
states of matches that begin inside the phrase. The set of states after an element is the restart row of its nearest
anchor joined with the rows of the states before it, carried on over the labels between. For every node a backward walk
from the final state to its anchor tells which states accept its phrase and whether a match inside the phrase ends
with it; each state's pointer names the deepest node at or above whose phrase it accepts. An element's matches are
the chains of the pointers of the states that are active before it.

Sets of states are whole numbers (`bitset='int'`), 64-bit words (`words`) or plain sets (`set`); chains are merged by a
heap, a bitmap of depths or a set; with `dup_policy='paper'` every state's pointers also hold the matches inside the phrase, with
`split` those have one pointer of their own. Nullable expressions never report by the empty string.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packedmatch.model import Trie
from packedmatch.operators.anchors import Anchors
from packedmatch.operators.codec import is_implicit, needed, row_trie
from packedmatch.operators.forest import CELLS, CELLS_MOST, Table, batch_ends
from packedmatch.operators.nfa import Automaton, build
from packedmatch.plans.planner import RegexPlan, plan_regex
from packedmatch.session import ensure_shipped


# ---- sets of states -----------------------------------------------------------------------------------------------
def _pack(kind: str, rows: list[int], n: int):
    if kind == "words":
        words = -(-n // 64)
        return np.array([[r >> (64 * w) & (1 << 64) - 1 for w in range(words)] for r in rows], np.uint64)
    if kind == "set":
        return [frozenset(i for i in range(n) if r >> i & 1) for r in rows]
    return rows


def _union(kind: str, rows, mask: int) -> int:
    """The union of the rows of the states of a mask."""
    states = []
    while mask:
        low = mask & -mask
        states.append(low.bit_length() - 1)
        mask ^= low
    if not states:
        return 0
    if kind == "words":
        return sum(int(w) << (64 * i) for i, w in enumerate(np.bitwise_or.reduce(rows[states], axis=0).tolist()))
    if kind == "set":
        return sum(1 << i for i in frozenset().union(*(rows[s] for s in states)))
    out = 0
    for s in states:
        out |= rows[s]
    return out


class Rows:
    """Anchors with their rows; `plain` are the rows as whole numbers, `held` as the chosen kind of set."""

    def __init__(self, trie: Trie, nfa: Automaton, plan: RegexPlan):
        self.trie, self.nfa, self.kind = trie, nfa, plan.bitset
        self.anchors = Anchors(trie, plan.tau, plan.dictionary)
        self.label = [chr(c) for c in trie.label.tolist()]
        self.parent = self.anchors.parent
        self.plain: dict[int, list[int]] = {0: [1 << s for s in range(nfa.n)]}
        self.restart: dict[int, int] = {0: 0}
        for a in self.anchors.members()[1:]:
            path, x = [], a
            while True:
                path.append(x)
                x = self.parent[x]
                if x in self.plain:
                    break
            rows, restart = self.plain[x], self.restart[x]
            for v in reversed(path):
                c = self.label[v]
                rows = [nfa.step(r, c) if r else 0 for r in rows]
                restart = nfa.step(restart | 1, c)
            self.plain[a], self.restart[a] = rows, restart
        self.held = {a: _pack(plan.bitset, r, nfa.n) for a, r in self.plain.items()}
        self._after: dict[tuple[int, int], int] = {}
        self._accepting: dict[tuple[int, int], int] = {}

    def way(self, v: int) -> tuple[int, list[int]]:
        """(nearest anchor, nodes below it on the way to v, from the top)."""
        path = []
        while v not in self.plain:
            path.append(v)
            v = self.parent[v]
        path.reverse()
        return v, path

    def after(self, mask: int, v: int) -> int:
        """States after the phrase of v, with restarts, from the states of a mask."""
        key = (mask, v)
        got = self._after.get(key)
        if got is None:
            y, path = self.way(v)
            got = self.restart[y] | _union(self.kind, self.held[y], mask)
            for x in path:
                got = self.nfa.step(got | 1, self.label[x])
            self._after[key] = got
        return got

    def accepting(self, v: int) -> tuple[int, bool]:
        """(states that accept the phrase of v, whether a match that begins in the phrase ends with it)."""
        nfa, reach, inside, x = self.nfa, 1 << self.nfa.final, False, v
        while x not in self.plain:
            reach = nfa.back(reach, self.label[x])
            inside |= bool(reach & 1)
            x = self.parent[x]
            if not reach:
                return 0, inside
        inside |= bool(self.restart[x] & reach)
        key = (x, reach)
        states = self._accepting.get(key)
        if states is None:
            states = sum(1 << s for s, r in enumerate(self.plain[x]) if r & reach)
            self._accepting[key] = states
        return states, inside


class Pointers:
    """lastmatch of every node and state, and of matches inside the phrase (`inner`).

    A node at which nothing matches shares its parent's row, so space is what the matches need, n x states at most.
    """

    def __init__(self, rows: Rows, dup_policy: str):
        nfa, trie = rows.nfa, rows.trie
        root = [0 if nfa.closed[s] >> nfa.final & 1 else -1 for s in range(nfa.n)]
        self.of: list[list[int]] = [root] * trie.nodes
        self.inner = [-1] * trie.nodes
        self.cells = nfa.n
        parent, every = rows.parent, (1 << nfa.n) - 1
        for v in range(1, trie.nodes):
            states, inside = rows.accepting(v)
            if inside and dup_policy == "paper":
                states = every
            own = self.of[parent[v]]
            if states:
                own = list(own)
                self.cells += nfa.n
                while states:
                    low = states & -states
                    own[low.bit_length() - 1] = v
                    states ^= low
            self.of[v] = own
            self.inner[v] = v if inside else self.inner[parent[v]]

    def chain(self, s: int, v: int, parent: list[int]) -> list[int]:
        """Nodes at or above v whose phrase state s accepts, deepest first; the root is none of them."""
        out, x = [], self.of[v][s]
        while x > 0:
            out.append(x)
            x = self.of[parent[x]][s]
        return out

    def inner_chain(self, v: int, parent: list[int]) -> list[int]:
        out, x = [], self.inner[v]
        while x > 0:
            out.append(x)
            x = self.inner[parent[x]]
        return out


def merge(chains: list[list[int]], how: str, depth: np.ndarray, counts: dict) -> list[int]:
    """Depths of all chains once each, in increasing order."""
    pops = sum(map(len, chains))
    counts["pops"] = counts.get("pops", 0) + pops
    out = _merged(chains, how, depth)
    counts["duplicates"] = counts.get("duplicates", 0) + pops - len(out)
    return out


def _merged(chains: list[list[int]], how: str, depth: np.ndarray) -> list[int]:
    if how == "heap":
        out: list[int] = []
        for d in heapq.merge(*([int(depth[x]) for x in reversed(c)] for c in chains)):
            if not out or out[-1] != d:
                out.append(d)
        return out
    if how == "bitmap":
        bits = 0
        for c in chains:
            for x in c:
                bits |= 1 << int(depth[x])
        out = []
        while bits:
            low = bits & -bits
            out.append(low.bit_length() - 1)
            bits ^= low
        return out
    return sorted({int(depth[x]) for c in chains for x in c})


def block_matches(trie: Trie, nfa: Automaton, plan: RegexPlan, entry: int = 0, describe: bool = False):
    """(ends, counters, description rows) of a block that is entered with the states `entry` (without the start)."""
    before = nfa.deltas
    rows = Rows(trie, nfa, plan)
    pointers = Pointers(rows, plan.dup_policy)
    parent, depth = rows.parent, trie.depth
    ends: list[int] = []
    counts: dict = {}
    told, known = [], {}
    s, u = entry, 1
    for e, v in enumerate(trie.tokens.tolist(), 1):
        key = (s, v)
        got = known.get(key)
        if got is None:
            chains, mask = [], s | (1 if plan.dup_policy == "paper" else 0)
            while mask:
                low = mask & -mask
                c = pointers.chain(low.bit_length() - 1, v, parent)
                if c:
                    chains.append(c)
                mask ^= low
            if plan.dup_policy == "split":
                c = pointers.inner_chain(v, parent)
                if c:
                    chains.append(c)
            got = known[key] = merge(chains, plan.merge, depth, counts) if chains else []
        ends += [u - 1 + d for d in got]
        s = rows.after(s, v)
        if describe:
            closed = nfa.closure(s | 1)
            told.append((e, u, int(depth[v]), [i for i in range(nfa.n) if closed >> i & 1], list(pointers.of[v])))
        u += int(depth[v])
    counters = {"n": len(trie.tokens), "u": u - 1, "occ": len(ends), "anchors": len(rows.plain), "selection_hops": rows.anchors.hops, "transitions": nfa.deltas - before, "row_cells": len(rows.plain) * (nfa.n + 1) * -(-nfa.n // 64), "pointer_cells": pointers.cells, "pops": counts.get("pops", 0), "duplicates": counts.get("duplicates", 0), "states": nfa.n, "edges": len(nfa.edges) + len(nfa.empty), "length": nfa.length}
    return ends, counters, told


def block_rows(trie: Trie, nfa: Automaton) -> tuple[list[int], int]:
    """(plain rows, restart row) of a whole block, by following its elements."""
    plan = RegexPlan("", max(1, nfa.n), "int", "set", "split", "explicit")
    rows = Rows(trie, nfa, plan)
    plain, restart = [1 << s for s in range(nfa.n)], 0
    for v in trie.tokens.tolist():
        y, path = rows.way(v)
        step = rows.plain[y]
        plain = [_union("int", step, r) for r in plain]
        for x in path:
            plain = [nfa.step(r, rows.label[x]) if r else 0 for r in plain]
        restart = rows.after(restart, v)
    return plain, restart


def compose(first: tuple[list[int], int], second: tuple[list[int], int]) -> tuple[list[int], int]:
    """Rows of two neighbouring blocks as rows of both."""
    (a, ra), (b, rb) = first, second
    return [_union("int", b, r) for r in a], rb | _union("int", b, ra)


# ---- DataFrame forms ----------------------------------------------------------------------------------------------
def _plan(packed, regex, tau, bitset, merge_by, dup_policy, dictionary, preset):
    nfa = build(regex)
    return plan_regex(regex, nfa.n, tau, bitset, merge_by, dup_policy, "explicit" if is_implicit(packed) else dictionary, preset)


def _forest_batches(regex: str, plan: RegexPlan, implicit: bool):
    """Ends by tables, some blocks at a time; by walking where the expression has too many sets of states, or a block's tables would be too large."""

    def run(batches):
        table = _table(regex)
        for b in batches:
            entered, i = "entries" in b.schema.names, 0
            while i < b.num_rows:
                tries, entries, cells, first = [], [], 0, i
                while i < b.num_rows:
                    trie = row_trie(b, i, implicit)
                    more = trie.nodes * (table.sets if table else 1)
                    if tries and cells + more > CELLS:
                        break
                    tries.append(trie)
                    entries.append(int.from_bytes(b.column("entries")[i].as_py()[0], "little") if entered else 0)
                    cells += more
                    i += 1
                if table and cells <= CELLS_MOST:
                    own, ends = batch_ends(tries, entries, table)
                else:
                    got = [block_matches(t, _automaton(regex), plan, e)[0] for t, e in zip(tries, entries)]
                    own, ends = np.repeat(np.arange(len(got)), [len(g) for g in got]), np.array([x for g in got for x in g], np.int64)
                at = pa.array(own + first)
                base = b.column("start_pos").to_numpy()[own + first] - 1
                yield pa.RecordBatch.from_arrays([b.column("id").take(at), pa.array(ends + base)], ["id", "end_pos"])

    return run


_TABLES: dict[str, Table | None] = {}


def _table(regex: str) -> Table | None:
    if regex not in _TABLES:
        _TABLES[regex] = Table.of(_automaton(regex))
    return _TABLES[regex]


def _kernel_rows(packed: DataFrame, kernel, fields: list[tuple[str, pa.DataType, str]], regexes: list[str], blocked: bool = True, told: tuple[str, ...] = (), run=None) -> DataFrame:
    """kernel(trie, states in which the block is entered for each expression, characters before it) -> columns, with id and those of `told`.

    Texts of one block are one narrow stage. For the others the states in which each block is entered are folded from the
    blocks' rows, a few hundred bytes each. Without `blocked` all texts are known to have one block.
    """
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n > 0").select("id", "row_key", "blocks", "block_no", "start_pos", *needed(packed))
    keep, names = ["id", *told], [n for n, _, _ in fields]

    def by_block(batches):
        for b in batches:
            own, held, size = [], [], 0

            def out():
                columns = [pa.array([x for part in parts for x in part], kind) for (_, kind, _), parts in zip(fields, zip(*held))]
                at = pa.array(own, pa.int64())
                return pa.RecordBatch.from_arrays([*(b.column(c).take(at) for c in keep), *columns], [*keep, *names])

            entered = "entries" in b.schema.names
            for i in range(b.num_rows):
                entries = [int.from_bytes(e, "little") for e in b.column("entries")[i].as_py()] if entered else [0] * len(regexes)
                got = kernel(row_trie(b, i, implicit), entries, b.column("start_pos")[i].as_py() - 1)
                n = len(got[0])
                if n:
                    own += [i] * n
                    held.append(got)
                    size += n
                if size > 1 << 19:
                    yield out()
                    own, held, size = [], [], 0
            if own:
                yield out()

    kinds, run = dict(cols.dtypes), run or by_block
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in keep), *(f"{n} {t}" for n, _, t in fields)])
    if not blocked:
        return cols.mapInArrow(run, schema)
    e = block_entries(packed, regexes).select(F.col("id").alias("_i"), F.col("row_key").alias("_k"), F.col("block_no").alias("_b"), "entries")
    many = cols.where("blocks > 1").join(e, (F.col("row_key") == F.col("_k")) & F.col("id").eqNullSafe(F.col("_i")) & (F.col("block_no") == F.col("_b"))).drop("_i", "_k", "_b")
    found = many.mapInArrow(run, schema)
    return cols.where("blocks = 1").mapInArrow(run, schema).unionByName(found)


def search(packed: DataFrame, regex: str, tau: int | None = None, bitset: str = "int", merge: str = "bitmap", dup_policy: str = "split", dictionary: str | None = None, preset: str | None = None, blocked: bool = True, method: str = "auto") -> DataFrame:
    """(id, end_pos): all ends of non-empty substrings in the language of the expression.

    Texts of one block are one narrow stage, those of several are folded; ``blocked=False`` says that there are none of these.
    Two kernels give the same answers: `walk` is the method with anchors, rows and backward walks, which the other options shape; `lanes`
    (what `auto` takes where none of them is asked for) numbers the sets of states and fills tables for many blocks at once.
    """
    if method not in ("auto", "walk", "lanes"):
        raise ValueError(f"unknown method {method!r}")
    shaped = tau is not None or preset or dictionary or (bitset, merge, dup_policy) != ("int", "bitmap", "split")
    plan = _plan(packed, regex, tau, bitset, merge, dup_policy, dictionary, preset)

    def kernel(trie, entries, base):
        nfa = _automaton(plan.regex)
        return ([e + base for e in block_matches(trie, nfa, plan, entries[0])[0]],)

    run = None if method == "walk" or method == "auto" and shaped else _forest_batches(regex, plan, is_implicit(packed))
    return _kernel_rows(packed, kernel, [("end_pos", pa.int64(), "long")], [regex], blocked, run=run)


_AUTOMATA: dict[str, Automaton] = {}


def _automaton(regex: str) -> Automaton:
    """A worker's automaton, with the transitions it has met (begun anew when they are many)."""
    nfa = _AUTOMATA.get(regex)
    if nfa is None or len(nfa._steps) + len(nfa._backs) > 200_000:
        if len(_AUTOMATA) > 64:
            _AUTOMATA.clear()
        nfa = _AUTOMATA[regex] = build(regex)
    return nfa


def describe(packed: DataFrame, regex: str, tau: int | None = None) -> DataFrame:
    """(id, block_no, elem_no, u, l, states, lastmatch): sets after each element (start added, closed) and the pointer of each state (-1: none, 0: root).

    Elements and pointers are numbered within their block, u counts over the whole text.
    """
    plan = _plan(packed, regex, tau, "int", "set", "split", None, None)
    ints = pa.list_(pa.int32())

    def kernel(trie, entries, base):
        told = block_matches(trie, build(plan.regex), plan, entries[0], describe=True)[2]
        return tuple(map(list, zip(*((e, base + u, *rest) for e, u, *rest in told)))) if told else ([],) * 5

    return _kernel_rows(packed, kernel, [("elem_no", pa.int32(), "int"), ("u", pa.int64(), "long"), ("l", pa.int32(), "int"), ("states", ints, "array<int>"), ("lastmatch", ints, "array<int>")], [regex], told=("block_no",))


def search_many(packed: DataFrame, regexes: list[tuple[int, str]], **options) -> DataFrame:
    """(id, pattern_id, end_pos) of several expressions over one scan of the packed rows."""
    plans = [(i, _plan(packed, r, options.get("tau"), options.get("bitset", "int"), options.get("merge", "bitmap"), options.get("dup_policy", "split"), None, None)) for i, r in regexes]

    def kernel(trie, entries, base):
        names, ends = [], []
        for (i, plan), entry in zip(plans, entries):
            got = block_matches(trie, _automaton(plan.regex), plan, entry)[0]
            names += [i] * len(got)
            ends += [e + base for e in got]
        return names, ends

    return _kernel_rows(packed, kernel, [("pattern_id", pa.int32(), "int"), ("end_pos", pa.int64(), "long")], [r for _, r in regexes])


#: What `counters` counts.
COUNTERS = ("n", "u", "occ", "anchors", "selection_hops", "transitions", "row_cells", "pointer_cells", "pops", "duplicates", "states", "edges", "length")


def counters(packed: DataFrame, regex: str, taus: int | list[int] | None = None, **options) -> DataFrame:
    """(id, row_key, block_no, tau, counter, value) of the search in each block, for one spacing or several over one scan."""
    plans = [_plan(packed, regex, t, options.get("bitset", "int"), options.get("merge", "heap"), options.get("dup_policy", "split"), options.get("dictionary"), None) for t in (taus if isinstance(taus, list) else [taus])]

    def kernel(trie, entries, base):
        out = []
        for plan in plans:
            got = block_matches(trie, build(plan.regex), plan, entries[0])[1]
            out += [(plan.tau, c, float(got[c])) for c in COUNTERS]
        return tuple(map(list, zip(*out)))

    fields = [("tau", pa.int32(), "int"), ("counter", pa.string(), "string"), ("value", pa.float64(), "double")]
    return _kernel_rows(packed, kernel, fields, [regex], told=("row_key", "block_no"))


def block_entries(packed: DataFrame, regexes: list[str]) -> DataFrame:
    """(id, row_key, block_no, entries): for each expression the states (without the start) in which each block of a text of several blocks is entered.

    Each block gives its rows; those of a text, a few hundred bytes a block, are folded in order.
    """
    numbers = [build(r).n for r in regexes]
    sizes = [-(-n // 8) for n in numbers]
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    kind = dict(packed.dtypes)["id"]
    cols = packed.where("n > 0 and blocks > 1").select("id", "row_key", "block_no", *needed(packed))

    def rows(batches):
        for b in batches:
            steps = []
            for i in range(b.num_rows):
                trie = row_trie(b, i, implicit)
                got = [block_rows(trie, _automaton(r)) for r in regexes]
                steps.append([b"".join(x.to_bytes(size, "little") for x in (restart, *plain)) for (plain, restart), size in zip(got, sizes)])
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("row_key"), b.column("block_no"), pa.array(steps, pa.list_(pa.binary()))], ["id", "row_key", "block_no", "steps"])

    def fold(table: pa.Table) -> pa.Table:
        table = table.sort_by("block_no")
        states, out = [0] * len(regexes), []
        for steps in table.column("steps").to_pylist():
            out.append([s.to_bytes(size, "little") for s, size in zip(states, sizes)])
            for j, (step, n, size) in enumerate(zip(steps, numbers, sizes)):
                restart, *plain = (int.from_bytes(step[i * size : (i + 1) * size], "little") for i in range(n + 1))
                states[j] = restart | _union("int", plain, states[j])
        return pa.table({"id": table.column("id"), "row_key": table.column("row_key"), "block_no": table.column("block_no"), "entries": pa.array(out, pa.list_(pa.binary()))})

    tiny = cols.mapInArrow(rows, f"id {kind}, row_key long, block_no int, steps array<binary>")
    return tiny.groupBy("row_key", "id").applyInArrow(fold, f"id {kind}, row_key long, block_no int, entries array<binary>")


# ---- plain texts --------------------------------------------------------------------------------------------------
class WordSteps:
    """Plain simulation in 64-bit words: a set of states is a row of words, and a character's move of eight states at a time is a table entry."""

    def __init__(self, nfa: Automaton):
        self.nfa, self.words, self.tables = nfa, -(-nfa.n // 64), {}

    def table(self, c: str) -> np.ndarray:
        """words of the states reached, for each group of eight states and each subset of it."""
        got = self.tables.get(c)
        if got is None:
            groups = -(-self.nfa.n // 8)
            got = np.zeros((groups, 256, self.words), np.uint64)
            for g in range(groups):
                for bit in range(min(8, self.nfa.n - 8 * g)):
                    reached = self.nfa._move(c)[0][8 * g + bit]
                    words = np.array([reached >> (64 * w) & (1 << 64) - 1 for w in range(self.words)], np.uint64)
                    got[g, 1 << bit : 2 << bit] = got[g, : 1 << bit] | words
            self.tables[c] = got
        return got

    def ends(self, text: str) -> list[int]:
        out, s = [], np.zeros(self.words, np.uint64)
        at, bit, groups = self.nfa.final // 64, np.uint64(1 << self.nfa.final % 64), np.arange(-(-self.nfa.n // 8))
        for j, c in enumerate(text, 1):
            s[0] |= np.uint64(1)
            s = np.bitwise_or.reduce(self.table(c)[groups, s.view(np.uint8)[: len(groups)]], axis=0)
            if s[at] & bit:
                out.append(j)
        return out


def match_text(df: DataFrame, id_col: str, text_col: str, regex: str, bitset: str = "int") -> DataFrame:
    """(id, end_pos) in plain texts, by simulation of the automaton; `bitset='words'` steps whole words of states by tables."""
    if bitset not in ("int", "words"):
        raise ValueError(f"unknown bitset {bitset!r}")
    build(regex)
    ensure_shipped(df.sparkSession)
    cols = df.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("_text"))

    def run(batches):
        for b in batches:
            steps = _automaton(regex) if bitset == "int" else WordSteps(_automaton(regex))
            got = [steps.ends(t) for t in b.column("_text").to_pylist()]
            own = np.repeat(np.arange(len(got)), [len(g) for g in got])
            yield pa.RecordBatch.from_arrays([b.column("id").take(pa.array(own, pa.int64())), pa.array([x for g in got for x in g], pa.int64())], ["id", "end_pos"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, end_pos long")


def accepts(df: DataFrame, id_col: str, text_col: str, regex: str) -> DataFrame:
    """(id, accepted): whether whole texts are in the language."""
    build(regex)
    ensure_shipped(df.sparkSession)
    cols = df.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("_text"))

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array([_automaton(regex).accepts(t) for t in b.column("_text").to_pylist()], pa.bool_())], ["id", "accepted"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, accepted boolean")

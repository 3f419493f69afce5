"""What the packed searches are compared with.

Of the earlier compressed searches only bounds and roles are known here, so they appear as what their bounds
describe: every node an anchor (all transition sets, all descriptions kept), or only the root.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packedmatch.model import Trie
from packedmatch.operators import approx, regex
from packedmatch.operators.codec import decode, halo_of, is_implicit, needed, row_trie
from packedmatch.operators.nfa import Automaton, build
from packedmatch.plans.planner import plan_approx
from packedmatch.session import ensure_shipped

STATES_MOST = 16


def decompress_then_approx(packed: DataFrame, pattern: str, k: int, engine: str = "bits") -> DataFrame:
    return approx.match_text(decode(packed), "id", "text", pattern, k, engine)


def decompress_then_regex(packed: DataFrame, expression: str) -> DataFrame:
    return regex.match_text(decode(packed), "id", "text", expression)


def full_trie_approx(packed: DataFrame, pattern: str, k: int) -> DataFrame:
    """(id, end_pos): explicit trie, every node an anchor, and the descriptions of all elements kept until the matches are read off them."""
    return _kept(packed, pattern, k).select("id", F.explode("ends").alias("end_pos"))


def kept_cells(packed: DataFrame, pattern: str, k: int) -> DataFrame:
    """(id, row_key, block_no, n, cells, bound): what the kept descriptions take (characters of prefixes and suffixes, entries of match sets) against 10 n (m + k)."""
    return _kept(packed, pattern, k).select("id", "row_key", "block_no", "n", "cells", (F.col("n") * 10 * (len(pattern) + k)).cast("long").alias("bound"))


def _kept(packed: DataFrame, pattern: str, k: int) -> DataFrame:
    plan = plan_approx(pattern, k, 1, "bits", None, "explicit", "walk", is_implicit(packed))

    def kernel(b, i, trie):
        at, n = b.column("start_pos")[i].as_py() - 1, len(trie.tokens)
        if plan.k >= plan.m:
            kept, ends = [], range(1, approx.len_of(b, i) + 1)
        else:
            kept = approx.walk(trie, plan, halo_of(b, i, plan.m + plan.k), describe=True).rows
            ends = sorted({e for row in kept for e in row[-1]})
        cells = sum(len(x) for row in kept for x in row[3:])
        return [b.column("row_key")[i].as_py()], [b.column("block_no")[i].as_py()], [n], [cells], [[at + e for e in ends]]

    fields = [("row_key", pa.int64(), "long"), ("block_no", pa.int32(), "int"), ("n", pa.int64(), "long"), ("cells", pa.int64(), "long"), ("ends", pa.list_(pa.int64()), "array<long>")]
    return approx._run(packed, plan, False, kernel, fields, extra=("row_key",))


def full_trie_regex(packed: DataFrame, expression: str) -> DataFrame:
    """All transition sets for all nodes."""
    return regex.search(packed, expression, tau=1)


def root_only_exact(packed: DataFrame, pattern: str) -> DataFrame:
    """k = 0 with the root as the only anchor: least space, longest walks."""
    return approx.search(packed, pattern, 0, tau=1 << 30, method="walk")


def exact_border(trie: Trie, pattern: str, halo: str = "") -> list[int]:
    """Ends of the pattern itself: a border automaton over the elements, begun with the characters before them; a node's moves are read once for each state met."""
    m = len(pattern)
    border = [0] * (m + 1)
    j = 0
    for i in range(1, m):
        while j and pattern[i] != pattern[j]:
            j = border[j]
        j += pattern[i] == pattern[j]
        border[i + 1] = j

    def step(state: int, c: str) -> int:
        if state == m:
            state = border[m]
        while state and pattern[state] != c:
            state = border[state]
        return state + (pattern[state] == c)

    label, parent = [chr(c) for c in trie.label.tolist()], trie.parent.tolist()
    known: dict[tuple[int, int], tuple[int, tuple[int, ...]]] = {}

    def after(state: int, v: int) -> tuple[int, tuple[int, ...]]:
        """(state after the phrase of v, depths at which the pattern ends)."""
        path, x = [], v
        while x and (state, x) not in known:
            path.append(x)
            x = parent[x]
        s, depths = known[state, x] if x else (state, ())
        d = int(trie.depth[x])
        for y in reversed(path):
            d += 1
            s = step(s, label[y])
            if s == m:
                depths = (*depths, d)
            known[state, y] = s, depths
        return s, depths

    out, s, u = [], 0, 0
    for c in halo:
        s = step(s, c)
    for v in trie.tokens.tolist():
        s, depths = after(s, v)
        out += [u + d for d in depths]
        u += int(trie.depth[v])
    return out


def exact_implicit(packed: DataFrame, pattern: str) -> DataFrame:
    """(id, end_pos) of exact occurrences in a packed table (made for implicit labels; either code will do)."""
    ensure_shipped(packed.sparkSession)
    implicit, back = is_implicit(packed), len(pattern) - 1
    cols = packed.where("n > 0").select("id", "start_pos", "halo", *needed(packed))

    def run(batches):
        for b in batches:
            bases = (b.column("start_pos")[i].as_py() - 1 for i in range(b.num_rows))
            got = [[x + base for x in exact_border(row_trie(b, i, implicit), pattern, halo_of(b, i, back)[-back:] if back else "")] for i, base in enumerate(bases)]
            own = np.repeat(np.arange(len(got)), [len(g) for g in got])
            yield pa.RecordBatch.from_arrays([b.column("id").take(pa.array(own, pa.int64())), pa.array([x for g in got for x in g], pa.int64())], ["id", "end_pos"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, end_pos long")


class PositionTable:
    """Sets of positions of an expression of few characters, each move a table entry: 2^positions rows at most, built ahead."""

    def __init__(self, nfa: Automaton, alphabet: str):
        if len(nfa.edges) > STATES_MOST:
            raise ValueError(f"the table takes at most {STATES_MOST} positions, not {len(nfa.edges)}")
        self.targets = [b for _, _, _, b in nfa.edges]
        final = 1 << nfa.final
        follows = []
        for b in self.targets:
            follows.append(sum(1 << j for j, (a, _, _, _) in enumerate(nfa.edges) if nfa.closed[b] >> a & 1))
        first = sum(1 << j for j, (a, _, _, _) in enumerate(nfa.edges) if nfa.closed[0] >> a & 1)
        self.last = sum(1 << j for j, b in enumerate(self.targets) if nfa.closed[b] & final)
        n = len(self.targets)
        self.follow = np.zeros(1 << n, np.int64)
        self.follow[0] = first
        for j in range(n):
            self.follow[1 << j : 2 << j] = self.follow[: 1 << j] | follows[j] | first
        self.first, self.heads, self.closed = first, [a for a, _, _, _ in nfa.edges], nfa.closed
        self.of = {c: sum(1 << j for j, (_, chars, negated, _) in enumerate(nfa.edges) if (c in chars) != negated) for c in set(alphabet)}

    def ends(self, text: str, entry: int = 0) -> list[int]:
        """Ends in a text that is entered with the states `entry` of the automaton (without the start)."""
        out, follow = [], self.follow.tolist() if len(self.follow) < 4096 else self.follow
        reach = 0
        for state, closed in enumerate(self.closed):
            if entry >> state & 1:
                reach |= closed
        may = self.first | sum(1 << j for j, a in enumerate(self.heads) if reach >> a & 1)
        for j, c in enumerate(text, 1):
            s = may & self.of[c]
            if s & self.last:
                out.append(j)
            may = int(follow[s])
        return out


def position_automaton(packed: DataFrame, expression: str) -> DataFrame:
    """Regular-expression search by a table of position sets, on expanded blocks; blocks are entered with the states of those before."""
    nfa = build(expression)
    if len(nfa.edges) > STATES_MOST:
        raise ValueError(f"the table takes at most {STATES_MOST} positions, not {len(nfa.edges)}")

    def kernel(trie, entries, base):
        text = trie.text()
        return ([e + base for e in PositionTable(build(expression), text).ends(text, entries[0])],)

    return regex._kernel_rows(packed, kernel, [("end_pos", pa.int64(), "long")], [expression])


def rlike_documents(df: DataFrame, id_col: str, text_col: str, expression: str) -> DataFrame:
    """(id): texts that hold a match, by the JVM's own matcher."""
    return df.where(F.col(text_col).rlike(f"(?s){expression}")).select(F.col(id_col).alias("id"))

"""Regular expressions in many packed blocks at once, by tables of the deterministic automaton.

The sets of states that a text can reach, with the start added before every character, are few for most expressions. They are numbered
once; then each node of a dictionary has a map of numbers to numbers (where its phrase leads from each set) and, for each number, a pointer to the
deepest node at or above it at which a match ends. Both follow from the parent's, so all nodes of one depth of all blocks of a
batch are filled in together. A text's sets follow its elements by table lookups, and its matches are chains of pointers: work is
proportional to elements x sets and matches, never to characters. Space is elements x sets, which is what an explicit dictionary costs.
"""

from __future__ import annotations

import numpy as np

from packedmatch.model import Trie
from packedmatch.operators.nfa import Automaton

#: Most sets that are numbered (a byte tells one); cells (of five bytes) of a batch's tables, and the most that one block's may have.
SETS, CELLS, CELLS_MOST = 255, 1 << 22, 1 << 25


class Table:
    """The deterministic automaton of an expression, over classes of characters that it does not tell apart; None if it has too many sets."""

    def __init__(self, nfa: Automaton, number: dict[int, int], moves: np.ndarray, chars: np.ndarray, kinds: np.ndarray):
        self.number, self.moves, self.chars, self.kinds = number, moves, chars, kinds
        self.ends = np.array([m >> nfa.final & 1 == 1 for m in number], bool)
        self.sets = len(number)

    @staticmethod
    def of(nfa: Automaton) -> Table | None:
        told = sorted({c for _, chars, _, _ in nfa.edges for c in chars})
        other = next(c for c in map(chr, range(0x10000)) if c not in set(told))  # stands for all that the expression does not name
        kinds: dict[tuple, int] = {}
        kind_of, examples = [], []
        for c in (other, *told):
            key = tuple((c in chars) != negated for _, chars, negated, _ in nfa.edges)
            if key not in kinds:
                kinds[key] = len(kinds)
                examples.append(c)
            kind_of.append(kinds[key])
        number, todo, rows = {0: 0}, [0], []
        for mask in todo:
            row = []
            for c in examples:
                after = nfa.step(mask | 1, c)
                if after not in number:
                    if len(number) > SETS:
                        return None
                    number[after] = len(number)
                    todo.append(after)
                row.append(number[after])
            rows.append(row)
        return Table(nfa, number, np.array(rows, np.uint8).T.copy(), np.array([ord(c) for c in told], np.uint32), np.array(kind_of, np.int64))

    def classes(self, labels: np.ndarray) -> np.ndarray:
        if not len(self.chars):
            return np.zeros(len(labels), np.int64)
        at = np.minimum(np.searchsorted(self.chars, labels), len(self.chars) - 1)
        return self.kinds[np.where(self.chars[at] == labels, at + 1, 0)]


def depths(parent: np.ndarray, roots: np.ndarray) -> np.ndarray:
    far = parent.copy()
    d = np.ones(len(far), np.int64)
    d[roots] = 0
    while True:
        more = d[far]
        if not more.any():
            return d
        d += more
        far = far[far]


def batch_ends(tries: list[Trie], entries: list[int], table: Table) -> tuple[np.ndarray, np.ndarray]:
    """(number of the block, end in it) of all matches, sorted; entries: the set in which each block is entered (without the start)."""
    sizes = np.array([t.nodes for t in tries], np.int64)
    roots = np.cumsum(sizes) - sizes
    parent = np.concatenate([t.parent.astype(np.int64) + r for t, r in zip(tries, roots.tolist())])
    kinds = table.classes(np.concatenate([t.label for t in tries]))
    depth = depths(parent, roots)
    order = np.argsort(depth, kind="stable")
    cuts = np.searchsorted(depth[order], np.arange(1, int(depth.max()) + 2))
    leads = np.empty((len(parent), table.sets), np.uint8)
    leads[roots] = np.arange(table.sets, dtype=np.uint8)
    last = np.full((len(parent), table.sets), -1, np.int32)
    for a, e in zip(cuts, cuts[1:]):
        own = order[a:e]
        up = parent[own]
        to = table.moves[kinds[own][:, None], leads[up]]
        leads[own] = to
        last[own] = np.where(table.ends[to], own[:, None].astype(np.int32), last[up])
    counts = np.array([len(t.tokens) for t in tries], np.int64)
    tokens = np.concatenate([t.tokens.astype(np.int64) + r for t, r in zip(tries, roots.tolist())])
    flat, rows, held, at = leads.tobytes(), (tokens * table.sets).tolist(), bytearray(len(tokens)), 0
    for n, entry in zip(counts.tolist(), entries):
        s = table.number[entry]
        for i in range(at, at + n):
            held[i] = s
            s = flat[rows[i] + s]
        at += n
    states = np.frombuffer(held, np.uint8).astype(np.int64)
    block = np.repeat(np.arange(len(tries)), counts)
    length = depth[tokens]
    before = np.cumsum(length) - length
    first = np.cumsum(counts) - counts
    before -= np.repeat(before[np.minimum(first, max(len(before) - 1, 0))], counts) if len(before) else 0
    x = last[tokens, states].astype(np.int64)
    blocks, ends = [], []
    while True:
        live = np.flatnonzero(x >= 0)
        if not len(live):
            break
        x, states, before, block = x[live], states[live], before[live], block[live]
        blocks.append(block)
        ends.append(before + depth[x])
        x = last[parent[x], states].astype(np.int64)
    if not blocks:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    blocks, ends = np.concatenate(blocks), np.concatenate(ends)
    order = np.lexsort((ends, blocks))
    return blocks[order], ends[order]

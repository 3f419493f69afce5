"""Schemas and the in-memory form of a packed block."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

EXPLICIT = "row_key long, blocks int, block_no int, start_pos long, n int, u int, refs array<int>, labels string, halo string, charset binary"
IMPLICIT = "row_key long, blocks int, block_no int, start_pos long, n int, u int, alphabet string, codes array<int>, halo string, charset binary"
MATCHES = "end_pos long"


def code_points(s: str) -> np.ndarray:
    return np.frombuffer(s.encode("utf-32-le", "surrogatepass"), np.uint32)


def to_text(points: np.ndarray) -> str:
    return np.ascontiguousarray(points, np.uint32).tobytes().decode("utf-32-le", "surrogatepass")


@dataclass
class Trie:
    """Dictionary of a block: node 0 is the root, `parent[v] < v`, and `tokens` spells the text as nodes.

    Explicit labels: token i is node i. Implicit labels: nodes are the alphabet, then the added entries.
    """

    parent: np.ndarray
    label: np.ndarray
    tokens: np.ndarray
    _depth: np.ndarray | None = None

    @property
    def nodes(self) -> int:
        return len(self.parent)

    @property
    def depth(self) -> np.ndarray:
        """Phrase length of every node, by pointer doubling."""
        if self._depth is None:
            far = self.parent.astype(np.int64)
            d = (np.arange(len(far)) > 0).astype(np.int64)
            while far.any():
                d += d[far]
                far = far[far]
            self._depth = d
        return self._depth

    def levels(self):
        """Nodes of each depth, from 1."""
        order = np.argsort(self.depth, kind="stable")
        cut = np.searchsorted(self.depth[order], np.arange(1, int(self.depth.max(initial=0)) + 2))
        for a, e in zip(cut, cut[1:]):
            yield order[a:e]

    def lengths(self) -> np.ndarray:
        return self.depth[self.tokens]

    def starts(self) -> np.ndarray:
        """1-based position of each token's phrase."""
        n = self.lengths()
        return np.cumsum(n) - n + 1

    def phrase(self, node: int, most: int | None = None) -> str:
        """Labels towards the root, read forward; `most` of the last ones only."""
        out, v = [], int(node)
        while v and (most is None or len(out) < most):
            out.append(int(self.label[v]))
            v = int(self.parent[v])
        return "".join(map(chr, reversed(out)))

    def heights(self) -> np.ndarray:
        h = np.zeros(self.nodes, np.int64)
        for own in reversed(list(self.levels())):
            np.maximum.at(h, self.parent[own], h[own] + 1)
        return h

    def text(self) -> str:
        """All phrases, filled in from their ends."""
        n = self.lengths()
        out = np.zeros(int(n.sum()), np.uint32)
        at, v = np.cumsum(n) - 1, self.tokens.astype(np.int64)
        while len(v):
            out[at] = self.label[v]
            v, at = self.parent[v].astype(np.int64), at - 1
            live = v > 0
            v, at = v[live], at[live]
        return to_text(out)


def explicit_trie(refs, labels: str) -> Trie:
    refs = np.asarray(refs, np.int32)
    return Trie(np.concatenate([[0], refs]).astype(np.int32), np.concatenate([[0], code_points(labels)]).astype(np.uint32), np.arange(1, len(refs) + 1, dtype=np.int32))


def implicit_trie(alphabet: str, codes) -> Trie:
    """Entry e hangs below code e; its label is the first character of code e + 1's phrase (of its own parent, if that code is the entry itself)."""
    sigma, codes = len(alphabet), np.asarray(codes, np.int32)
    added = max(0, len(codes) - 1)
    parent = np.zeros(1 + sigma + added, np.int32)
    first = np.zeros(1 + sigma + added, np.uint32)
    label = np.zeros(1 + sigma + added, np.uint32)
    label[1 : sigma + 1] = first[1 : sigma + 1] = code_points(alphabet)
    for e in range(added):
        v = sigma + 1 + e
        up = int(codes[e])
        parent[v] = up
        first[v] = first[up]
        label[v] = first[int(codes[e + 1])]
    return Trie(parent, label, codes)

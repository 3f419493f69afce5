"""Anchors: a sparse set of dictionary nodes such that every node is near one.

`scan` reads references from left to right and keeps the set in a hash dictionary, or in a dense array where the
dictionary is explicit. `closed_form` gives the same set without an order: the root and the nodes whose depth is a
multiple of tau and which have a descendant tau - 1 below them. tau = 1 makes every node an anchor, tau >= n only the root.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packedmatch.model import Trie
from packedmatch.operators.codec import is_implicit, needed, row_trie
from packedmatch.session import ensure_shipped


def check_tau(tau: int) -> None:
    if tau < 1:
        raise ValueError(f"tau must be 1 at least, not {tau}")


class Anchors:
    """The set, with what a search keeps at each member; `hops` and `farthest` count reference steps."""

    def __init__(self, trie: Trie, tau: int, dictionary: str = "hash"):
        check_tau(tau)
        self.trie, self.tau = trie, min(tau, max(1, trie.nodes - 1))
        self.length: dict[int, int] = {0: 0}
        dense = None
        if dictionary == "explicit":
            dense = bytearray(trie.nodes)
            dense[0] = 1
        elif dictionary != "hash":
            raise ValueError(f"unknown dictionary {dictionary!r}")
        self.hops = self.farthest = 0
        parent, known, most = memoryview(trie.parent), self.length, 2 * self.tau  # references are read where they lie
        for v in range(1, trie.nodes):
            path, x = [], v
            while not (dense[x] if dense is not None else x in known):
                path.append(x)
                x = parent[x]
            self.hops += len(path)
            if len(path) + 1 == most:  # elements counted with the anchor itself
                chosen = path[self.tau - 1]
                known[chosen] = known[x] + len(path) - self.tau + 1
                if dense is not None:
                    dense[chosen] = 1
        self.parent = parent

    def members(self) -> list[int]:
        return sorted(self.length)

    def nearest(self, v: int) -> tuple[int, int]:
        """(nearest anchor on the way to the root, steps to it)."""
        steps, parent, known = 0, self.parent, self.length
        while v not in known:
            v, steps = parent[v], steps + 1
        self.hops += steps
        self.farthest = max(self.farthest, steps)
        return v, steps

    def shortcuts(self, depth: int) -> dict[int, int]:
        """For each anchor deeper than `depth`, its ancestor of that depth: read from the nearest higher anchor."""
        out: dict[int, int] = {}
        for a in self.members():
            if self.length[a] <= depth:
                continue
            x, at = self.parent[a], self.length[a] - 1
            while at > depth:
                if x in out:
                    x, at = out[x], depth
                    break
                x, at = self.parent[x], at - 1
            out[a] = x
        return out


def closed_form_nodes(trie: Trie, tau: int) -> list[int]:
    check_tau(tau)
    tau = min(tau, max(1, trie.nodes - 1))
    own = (trie.depth % tau == 0) & (trie.heights() >= tau - 1)
    own[0] = True
    return np.flatnonzero(own).tolist()


def _emit(packed: DataFrame, kernel, fields: str) -> DataFrame:
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", *needed(packed))
    names = [f.split()[0] for f in fields.split(", ")]
    kinds = {"int": pa.int32(), "long": pa.int64()}
    types = [kinds[f.split()[1]] for f in fields.split(", ")]

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                got = list(zip(*kernel(row_trie(b, i, implicit))))
                if got:
                    at = pa.array([i] * len(got[0]), pa.int64())
                    yield pa.RecordBatch.from_arrays([b.column("id").take(at), b.column("block_no").take(at), *(pa.array(list(c), t) for c, t in zip(got, types))], ["id", "block_no", *names])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, {fields}")


def scan(packed: DataFrame, tau: int, dictionary: str | None = None) -> DataFrame:
    """(id, block_no, node_id, depth) of the anchors, by the left-to-right scan."""
    check_tau(tau)
    dictionary = dictionary or ("explicit" if is_implicit(packed) else "hash")

    def kernel(trie):
        return sorted(Anchors(trie, tau, dictionary).length.items())

    return _emit(packed, kernel, "node_id int, depth int")


def closed_form(packed: DataFrame, tau: int) -> DataFrame:
    """(id, block_no, node_id, depth) of the anchors, from depths and heights."""
    check_tau(tau)

    def kernel(trie):
        return [(v, int(trie.depth[v])) for v in closed_form_nodes(trie, tau)]

    return _emit(packed, kernel, "node_id int, depth int")


def closed_form_relational(nodes_df: DataFrame, tau: int) -> DataFrame:
    """The same from a table of nodes with depth and height (root left out), as a filter that Catalyst may push."""
    check_tau(tau)
    return nodes_df.where((F.pmod("depth", F.lit(tau)) == 0) & (F.col("height") >= tau - 1)).select("id", "block_no", "node_id", "depth")


def nearest(packed: DataFrame, tau: int) -> DataFrame:
    """(id, block_no, elem_no, anchor, hops): each element's nearest anchor."""
    check_tau(tau)

    def kernel(trie):
        c = Anchors(trie, tau)
        return [(i + 1, *c.nearest(v)) for i, v in enumerate(trie.tokens.tolist())]

    return _emit(packed, kernel, "elem_no int, anchor int, hops int")


def with_shortcut(packed: DataFrame, tau: int, m: int, k: int) -> DataFrame:
    """(id, block_no, node_id, len, shortcut): anchors with their phrase length and, if longer than m + k, the ancestor of that depth."""
    check_tau(tau)

    def kernel(trie):
        c = Anchors(trie, tau)
        short = c.shortcuts(m + k)
        return [(v, n, short.get(v)) for v, n in sorted(c.length.items())]

    return _emit(packed, kernel, "node_id int, len int, shortcut int")


def check(packed: DataFrame, taus: int | list[int]) -> DataFrame:
    """(id, block_no, tau, n, anchors, bound, farthest, hops): the two properties of the set, measured for one spacing or several over one scan."""
    taus = taus if isinstance(taus, list) else [taus]
    for t in taus:
        check_tau(t)

    def kernel(trie):
        out, n = [], trie.nodes - 1
        for t in taus:
            c = Anchors(trie, t)
            selection = c.hops
            for v in range(1, trie.nodes):
                c.nearest(v)
            out.append((t, n, len(c.length), 1 + n // t, c.farthest, selection))
        return out

    return _emit(packed, kernel, "tau int, n long, anchors long, bound long, farthest long, hops long")


def with_transitions(packed: DataFrame, tau: int, expression: str) -> DataFrame:
    """(id, block_no, node_id, len, plain, restart): anchors with the states that their phrase leads to from each state, and from
    matches that begin inside it, as sets of state numbers."""
    from packedmatch.operators.nfa import build
    from packedmatch.operators.regex import Rows
    from packedmatch.plans.planner import plan_regex

    check_tau(tau)
    ensure_shipped(packed.sparkSession)
    implicit = is_implicit(packed)
    cols = packed.where("n is not null").select("id", "block_no", *needed(packed))
    plan = plan_regex(expression, build(expression).n, tau, "int", "set", "split", None, None)
    ints = pa.list_(pa.int32())

    def run(batches):
        for b in batches:
            nfa = build(expression)
            for i in range(b.num_rows):
                rows = Rows(row_trie(b, i, implicit), nfa, plan)
                own = rows.anchors.members()
                at = pa.array([i] * len(own), pa.int64())
                sets = [[[s for s in range(nfa.n) if r >> s & 1] for r in rows.plain[a]] for a in own]
                restart = [[s for s in range(nfa.n) if rows.restart[a] >> s & 1] for a in own]
                yield pa.RecordBatch.from_arrays([b.column("id").take(at), b.column("block_no").take(at), pa.array(own, pa.int32()), pa.array([rows.anchors.length[a] for a in own], pa.int32()), pa.array(sets, pa.list_(ints)), pa.array(restart, ints)], ["id", "block_no", "node_id", "len", "plain", "restart"])

    return cols.mapInArrow(run, f"id {dict(cols.dtypes)['id']}, block_no int, node_id int, len int, plain array<array<int>>, restart array<int>")

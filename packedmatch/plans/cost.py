"""Measured counters against the bounds of the methods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from packedmatch.operators import anchors, approx, regex
from packedmatch.operators.engines import ENGINES
from packedmatch.operators.nfa import build


def _wide(counters: DataFrame, names: tuple[str, ...]) -> DataFrame:
    """A row for each block and spacing, a column for each counter."""
    return counters.groupBy("id", "row_key", "block_no", "tau").pivot("counter", list(names)).agg(F.first("value"))


#: How often an engine's bound of time its counted work may be: extensions and pieces are tried for each of the errors.
_TRIES = {"diagonal": lambda k: 4 * (k + 1), "filter": lambda k: 4 * (k + 1), "cutoff": lambda k: 2 * (k + 1)}


def approx_bounds(m: int, k: int, engine: str = "bits") -> dict[str, Column]:
    """Bound of each counter, in terms of n, u, occ and tau (n at most)."""
    n, occ, tau = F.col("n"), F.col("occ"), F.least(F.col("tau"), F.greatest(F.col("n"), F.lit(1)))
    w, plugged = m + k, ENGINES["exact" if engine == "bits" and k == 0 else engine]
    step = _TRIES.get(engine, lambda k: 1)(k) * (plugged.cost(m, 2 * w, k) + plugged.cost(m, w, k))
    return {
        "u": n * (n + 1) / 2,
        "anchors": 1 + F.floor(n / tau),
        "selection_hops": n * F.greatest(2 * tau - 1, F.lit(1)),
        "farthest": 2.0 * tau,
        "window_chars": n * (3 * w + 2 * tau),
        "engine_work": n * float(step),
        "overlap_entries": n * 2 * w,
        "overlap_most": F.lit(2.0 * w),
        "internal_entries": 2 * occ + n + 1,
        "cells": 4 * (1 + n / tau) + 8 * w + m + 2 * occ + n,
    }


def regex_bounds(states: int) -> dict[str, Column]:
    n, occ, tau = F.col("n"), F.col("occ"), F.least(F.col("tau"), F.greatest(F.col("n"), F.lit(1)))
    return {
        "u": n * (n + 1) / 2,
        "anchors": 1 + F.floor(n / tau),
        "selection_hops": n * F.greatest(2 * tau - 1, F.lit(1)),
        "transitions": n * 4 * tau + (1 + n / tau) * 2 * tau * (states + 1),
        "row_cells": (states + 1) * (1 + F.floor(n / tau)) * -(-states // 64),
        "pointer_cells": (n + 1) * states,
        "pops": (occ + 1) * states + n,
        "duplicates": (occ + 1) * states + n,
        "states": 2 * F.col("length"),
        "edges": 4 * F.col("length"),
    }


def report(counters: DataFrame, names: tuple[str, ...], bounds: dict[str, Column], method: str, m: int, k: int | None = None) -> DataFrame:
    """(id, row_key, block_no, method, tau, m, k, n, u, occ, counter, measured, bound, ratio) of every block."""
    rows = F.explode(F.array(*[F.struct(F.lit(c).alias("counter"), F.col(c).alias("measured"), b.cast("double").alias("bound")) for c, b in bounds.items()]))
    whole = [F.col(c).cast("long").alias(c) for c in ("n", "u", "occ")]
    base = _wide(counters, names).select("id", "row_key", "block_no", F.lit(method).alias("method"), "tau", F.lit(m).alias("m"), F.lit(k).cast("int").alias("k"), *whole, rows.alias("x"))
    return base.select(*base.columns[:-1], "x.counter", "x.measured", "x.bound", F.try_divide("x.measured", "x.bound").alias("ratio"))


def approx_report(packed: DataFrame, pattern: str, k: int, taus: int | list[int], engine: str = "bits") -> DataFrame:
    return report(approx.counters(packed, pattern, k, taus, engine), approx.COUNTERS, approx_bounds(len(pattern), k, engine), f"approx/{engine}", len(pattern), k)


def regex_report(packed: DataFrame, expression: str, taus: int | list[int], **options) -> DataFrame:
    states = build(expression).n
    return report(regex.counters(packed, expression, taus, **options), regex.COUNTERS, regex_bounds(states), "regex", states)


def summary(reports: DataFrame) -> DataFrame:
    """(method, tau, counter, measured, bound, worst ratio) over all blocks."""
    return reports.groupBy("method", "tau", "counter").agg(F.sum("measured").alias("measured"), F.sum("bound").alias("bound"), F.max("ratio").alias("worst"))


def space_gain(packed: DataFrame, pattern: str, k: int, expression: str) -> DataFrame:
    """(id, block_no, n, approx_full, approx_sparse, regex_full, regex_sparse, regex_words, approx_gain, regex_gain, word_gain) of every block.

    Cells kept at anchors: with every node one against tau = m k (two cells each), and against tau = states (a set of states for
    each state and one more, in single cells and in 64-bit words).
    """
    states = build(expression).n
    sets, words = (states + 1) * states, (states + 1) * -(-states // 64)
    near, far = max(1, len(pattern) * k), states

    def kernel(trie):
        full, a, r = (len(anchors.Anchors(trie, t).length) for t in (1, near, far))
        return [(trie.nodes - 1, 2 * full, 2 * a, full * sets, r * sets, r * words)]

    cells = anchors._emit(packed, kernel, "n long, approx_full long, approx_sparse long, regex_full long, regex_sparse long, regex_words long")
    return cells.select("*", (F.col("approx_full") / F.col("approx_sparse")).alias("approx_gain"), (F.col("regex_full") / F.col("regex_sparse")).alias("regex_gain"), (F.col("regex_sparse") / F.col("regex_words")).alias("word_gain"))


def agreement(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row (found, true, both, precision, recall) of two sets of (id, end_pos)."""
    sides = found.select("id", "end_pos", F.lit(1).alias("f"), F.lit(0).alias("t")).unionByName(truth.select("id", "end_pos", F.lit(0).alias("f"), F.lit(1).alias("t")))
    each = sides.groupBy("id", "end_pos").agg(F.max("f").alias("f"), F.max("t").alias("t"))
    counts = each.agg(F.coalesce(F.sum("f"), F.lit(0)).alias("found"), F.coalesce(F.sum("t"), F.lit(0)).alias("true"), F.coalesce(F.sum(F.col("f") * F.col("t")), F.lit(0)).alias("both"))
    return counts.select("found", "true", "both", F.coalesce(F.try_divide("both", "found"), F.lit(1.0)).alias("precision"), F.coalesce(F.try_divide("both", "true"), F.lit(1.0)).alias("recall"))

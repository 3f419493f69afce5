"""Choices of tau, engine, kernel and dictionary."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class ApproxPlan:
    pattern: str
    m: int
    k: int
    tau: int
    engine: str
    dictionary: str
    method: str


def plan_approx(pattern: str, k: int, tau: int | None, engine: str, preset: str | None, dictionary: str | None, method: str, implicit: bool, memory_cells: int | None = None, n: int | None = None) -> ApproxPlan:
    """Validate and fill in a k-error search.

    Presets: `diagonal` spaces anchors by m k and plugs the diagonal engine in, `filter` by k^4 + m with the filter
    engine. Without a preset tau is m k (1 at least). With a budget of `memory_cells` for n elements tau grows until the anchors fit.
    Implicit labels force an explicit dictionary: their labels cannot be read without one.
    """
    from packedmatch.operators.engines import ENGINES

    if not pattern:
        raise ValueError("empty pattern")
    if k < 0:
        raise ValueError(f"k must not be negative: {k}")
    m = len(pattern)
    if preset is not None:
        if preset not in ("diagonal", "filter"):
            raise ValueError(f"unknown preset {preset!r}")
        engine, tau, method = preset, (max(1, m * k) if preset == "diagonal" else k**4 + m), "walk"
    if tau is not None and tau < 1:
        raise ValueError(f"tau must be 1 at least, not {tau}")
    if engine not in (*ENGINES, "auto", "native"):
        raise ValueError(f"unknown engine {engine!r}")
    if method not in ("auto", "walk", "lanes"):
        raise ValueError(f"unknown method {method!r}")
    if method == "auto":
        method = "lanes" if engine == "auto" and tau is None and dictionary != "hash" and m <= 64 else "walk"
    if method == "lanes" and m > 64:
        raise ValueError("lanes take patterns of at most 64 characters")
    if engine in ("auto", "native"):
        engine = "exact" if k == 0 else "bits"
    if engine == "exact" and k:
        raise ValueError("the exact engine takes k = 0")
    tau = tau or max(1, m * k)
    if memory_cells and n:
        tau = max(tau, -(-2 * n // max(1, memory_cells)))
    return ApproxPlan(pattern, m, k, tau, engine, "explicit" if implicit else dictionary or "hash", method)


@dataclass(frozen=True)
class RegexPlan:
    regex: str
    tau: int
    bitset: str
    merge: str
    dup_policy: str
    dictionary: str


def plan_regex(regex: str, states: int, tau: int | None, bitset: str, merge: str, dup_policy: str, dictionary: str | None, preset: str | None, memory_cells: int | None = None, n: int | None = None) -> RegexPlan:
    """Validate and fill in a regular-expression search; the default (and the preset `linear`) spaces anchors by the number of states."""
    if preset is not None and preset != "linear":
        raise ValueError(f"unknown preset {preset!r}")
    if preset == "linear" or tau is None:
        tau = states
    if tau < 1:
        raise ValueError(f"tau must be 1 at least, not {tau}")
    for name, value, allowed in (("bitset", bitset, ("int", "words", "set")), ("merge", merge, ("heap", "bitmap", "set")), ("dup_policy", dup_policy, ("split", "paper"))):
        if value not in allowed:
            raise ValueError(f"unknown {name} {value!r}")
    if memory_cells and n:
        tau = max(tau, -(-n * (states + 1) // max(1, memory_cells)))
    return RegexPlan(regex, tau, bitset, merge, dup_policy, dictionary or "explicit")

"""SQL functions: pack and unpack texts, phrases of elements, searches as predicates and as table functions.

`register` adds them to a session; as column functions they are called like those of pyspark. A packed value is a struct of references and labels (explicit labels, one block).
"""

from __future__ import annotations

from functools import lru_cache

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from packedmatch.model import explicit_trie
from packedmatch.operators import approx, regex
from packedmatch.operators.codec import parse_explicit
from packedmatch.plans.planner import plan_approx, plan_regex
from packedmatch.session import ensure_shipped

PACKED = "refs array<int>, labels string"


def _pack(text: pd.Series) -> pd.DataFrame:
    """A text as its elements."""
    got = [(None, None) if t is None else parse_explicit(t) for t in text]
    return pd.DataFrame({"refs": [g[0] for g in got], "labels": [g[1] for g in got]})


def _tries(packed: pd.DataFrame):
    return (None if labels is None else explicit_trie(refs, labels) for refs, labels in zip(packed["refs"], packed["labels"]))


def _unpack(packed: pd.DataFrame) -> pd.Series:
    """The text of packed elements."""
    return pd.Series([None if t is None else t.text() for t in _tries(packed)], dtype=object)


def _phrase(packed: pd.DataFrame, elem_no: pd.Series) -> pd.Series:
    """The phrase of element elem_no (from 1)."""
    return pd.Series([None if t is None or not 0 < e < t.nodes else t.phrase(e) for t, e in zip(_tries(packed), elem_no)], dtype=object)


def _path_label(packed: pd.DataFrame, elem_no: pd.Series, r: pd.Series) -> pd.Series:
    """The last r characters of the phrase of element elem_no, read by following r references."""
    return pd.Series([None if t is None or not 0 < e < t.nodes else t.phrase(e, n) for t, e, n in zip(_tries(packed), elem_no, r)], dtype=object)


def _count_approx(packed: pd.DataFrame, pattern: pd.Series, k: pd.Series) -> pd.Series:
    """The number of ends of matches within k errors."""
    return pd.Series([None if t is None else _ends(t, p, int(n)) for t, p, n in zip(_tries(packed), pattern, k)], dtype="Int64")


@lru_cache(256)
def _approx_plan(p: str, k: int, tau: int | None = None, method: str = "auto"):
    """Rows mostly repeat the pattern."""
    return plan_approx(p, k, tau, "auto", None, None, method, False)


@lru_cache(256)
def _regex_plan(expression: str, tau: int | None = None):
    return plan_regex(expression, regex._automaton(expression).n, tau, "int", "bitmap", "split", None, None)


def _ends(t, p: str, k: int) -> int:
    return len(approx.block_ends(t, _approx_plan(p, k), "", int(t.lengths().sum())))


def _matches_regex(packed: pd.DataFrame, expression: pd.Series) -> pd.Series:
    """Whether a non-empty substring is in the language."""
    return pd.Series([None if t is None else _has(t, e) for t, e in zip(_tries(packed), expression)], dtype=object)


def _has(t, expression: str) -> bool:
    nfa = regex._automaton(expression)
    return bool(regex.block_matches(t, nfa, _regex_plan(expression))[0])


class ApproxMatches:
    """approx_matches(packed, pattern, k, tau): ends of matches, by the walking search."""

    def eval(self, packed, pattern: str, k: int, tau: int):
        if packed is not None and packed["labels"] is not None:
            t = explicit_trie(packed["refs"], packed["labels"])
            for e in approx.block_ends(t, _approx_plan(pattern, k, tau, "walk"), "", int(t.lengths().sum())):
                yield (int(e),)


class RegexMatches:
    """regex_matches(packed, expression, tau): ends of matches."""

    def eval(self, packed, expression: str, tau: int):
        if packed is not None and packed["labels"] is not None:
            t = explicit_trie(packed["refs"], packed["labels"])
            nfa = regex._automaton(expression)
            for e in regex.block_matches(t, nfa, _regex_plan(expression, tau))[0]:
                yield (int(e),)


class Elements:
    """packed_elements(packed): (elem_no, ref, label, u, l) of every element."""

    def eval(self, packed):
        if packed is not None and packed["labels"] is not None:
            t = explicit_trie(packed["refs"], packed["labels"])
            for e, (r, c, u, n) in enumerate(zip(packed["refs"], packed["labels"], t.starts().tolist(), t.lengths().tolist()), 1):
                yield (e, r, c, u, n)


class Phrases:
    """packed_phrases(packed): (elem_no, phrase) of every element."""

    def eval(self, packed):
        if packed is not None and packed["labels"] is not None:
            t = explicit_trie(packed["refs"], packed["labels"])
            for e in range(1, t.nodes):
                yield (e, t.phrase(e))


#: name -> (function over series, type)
SCALAR = {
    "pack": (_pack, PACKED),
    "unpack": (_unpack, "string"),
    "phrase": (_phrase, "string"),
    "path_label": (_path_label, "string"),
    "count_approx": (_count_approx, "long"),
    "matches_regex": (_matches_regex, "boolean"),
}


def call(name: str, *columns):
    """A scalar function on columns. The functions are wrapped when called: workers import this module without a session."""
    return F.pandas_udf(*SCALAR[name])(*columns)


def pack(text):
    return call("pack", text)


def unpack(packed):
    return call("unpack", packed)


def pack_agg(df, key: str, text: str, *order: str):
    """(key, packed): the texts of a key joined in an order, then packed."""
    line = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(*order, F.col(text).alias("_t")))), lambda x: x["_t"]), "")
    return df.groupBy(key).agg(line.alias("_line")).select(key, pack("_line").alias("packed"))


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL texts."""
    ensure_shipped(spark)
    for name, (f, kind) in SCALAR.items():
        spark.udf.register(name, F.pandas_udf(f, kind))
    for name, cls, schema in (
        ("approx_matches", ApproxMatches, "end_pos long"),
        ("regex_matches", RegexMatches, "end_pos long"),
        ("packed_elements", Elements, "elem_no int, ref int, label string, u long, l int"),
        ("packed_phrases", Phrases, "elem_no int, phrase string"),
    ):
        spark.udtf.register(name, F.udtf(cls, returnType=schema))

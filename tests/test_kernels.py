"""Kernels against brute force, and the worked examples."""

import random
import re

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from packedmatch.model import explicit_trie, implicit_trie
from packedmatch.operators import approx, engines, nfa, regex
from packedmatch.operators.anchors import Anchors, closed_form_nodes
from packedmatch.operators.baseline import PositionTable, exact_border
from packedmatch.operators.codec import parse_explicit, parse_history, parse_implicit, text_of_history
from packedmatch.plans.planner import plan_approx, plan_regex

THIRTEEN = "ananasbananer"
TEXTS = ["", "a", "aba", "a" * 300, "abcdefghijklmnop", "ab" * 90, "éàéàü\nç", THIRTEEN]


def tries(text):
    return explicit_trie(*parse_explicit(text)), implicit_trie(*parse_implicit(text))


def plan(p, k, tau=None, engine="bits", method="walk", implicit=False, dictionary=None):
    return plan_approx(p, k, tau, engine, None, dictionary, method, implicit)


def brute(p, t, k):
    return [j for j in range(1, len(t) + 1) if any(approx._distance(p, t[i:j]) <= k for i in range(j))]


def test_parse_of_examples():
    assert parse_explicit("ananas") == ([0, 0, 1, 1], "anns")
    assert parse_explicit("aba") == ([0, 0, 0], "aba")


@pytest.mark.parametrize("text", TEXTS)
def test_round_trips(text):
    for t in tries(text):
        assert t.text() == text
    assert text_of_history(parse_history(text)) == text


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet="abé", max_size=60))
def test_round_trips_random(text):
    for t in tries(text):
        assert t.text() == text
        n = len(t.tokens)
        assert n * (n + 1) / 2 >= len(text)


@pytest.mark.parametrize("text", TEXTS)
@pytest.mark.parametrize("tau", [1, 2, 3, 5, 8, 10_000])
def test_anchors_scan_is_closed_form(text, tau):
    for t in tries(text):
        a = Anchors(t, tau)
        assert a.members() == closed_form_nodes(t, tau)
        assert Anchors(t, tau, "explicit").length == a.length
        assert len(a.length) <= 1 + (t.nodes - 1) // min(tau, max(1, t.nodes - 1))
        for v in range(1, t.nodes):
            anchor, steps = a.nearest(v)
            assert steps <= 2 * tau and a.length[anchor] + steps == t.depth[v]


def test_worked_descriptions():
    t, _ = tries(THIRTEEN)
    got = approx.walk(t, plan("base", 2, 2), describe=True)
    assert got.ends == [6, 7, 8, 9, 10, 12]
    assert got.rows[3] == (4, 5, 2, "as", "ananas", [2], [6], [6])
    assert got.rows[5][5:] == ([], [5, 6, 7, 8, 9], [8, 9, 10])
    assert got.rows[6][5:] == ([], [2, 3, 4, 5, 6, 8], [12])


def test_worked_state_sets():
    t, _ = tries(THIRTEEN)
    a = nfa.build("(b|n)an")
    assert (a.n, a.final) == (8, 7)
    ends, counters, told = regex.block_matches(t, a, plan_regex("(b|n)an", a.n, 2, "int", "heap", "split", None, None), describe=True)
    assert ends == [4, 9, 11]
    assert [r[3] for r in told][2:5] == [[0, 1, 3, 4, 5, 7], [0, 1, 3], [0, 1, 2, 3, 5]]
    assert told[5][4] == [-1, -1, 3, -1, 3, 3, -1, 0]


def test_approx_against_brute_force():
    random.seed(11)
    for i in range(250):
        alphabet = random.choice(["ab", "abc", "abcd"])
        text = random.choice("ab") * random.randint(1, 50) if i % 5 == 0 else "".join(random.choices(alphabet, k=random.randint(0, 45)))
        m = random.randint(1, 6)
        k = random.randint(0, m - 1)
        p = "".join(random.choices(alphabet, k=m))
        want = brute(p, text, k)
        for name, e in engines.ENGINES.items():
            if name != "exact" or k == 0:
                assert e.ends(p, text, k) == want, (name, p, text, k)
        for t, implicit in zip(tries(text), (False, True)):
            for tau in (1, 3, 1000):
                assert approx.walk(t, plan(p, k, tau, implicit=implicit)).ends == want
            assert approx.lanes(t, plan(p, k, engine="auto", method="lanes", implicit=implicit)).tolist() == want
        cut = random.randint(0, len(text))
        t = explicit_trie(*parse_explicit(text[cut:]))
        later = [j - cut for j in want if j > cut]
        assert approx.walk(t, plan(p, k, 2), text[:cut]).ends == later
        assert approx.lanes(t, plan(p, k, engine="auto", method="lanes"), text[:cut]).tolist() == later


def test_engines_with_k_at_least_m():
    for name, e in engines.ENGINES.items():
        if name != "exact":
            assert e.ends("ab", "xyzxy", 2) == [1, 2, 3, 4, 5], name


def expression(depth):
    if depth == 0 or random.random() < 0.3:
        return random.choice(["a", "b", "c", ".", "[ab]", "[^a]"])
    x = random.random()
    if x < 0.4:
        return f"({expression(depth - 1)})({expression(depth - 1)})"
    if x < 0.65:
        return f"({expression(depth - 1)}|{expression(depth - 1)})"
    if x < 0.85:
        return f"({expression(depth - 1)})*"
    return f"({expression(depth - 1)})" + random.choice(["+", "?", "{2}", "{1,2}", "{0,2}", "{1,}"])


def test_regex_against_brute_force():
    random.seed(5)
    for _ in range(200):
        e, text = expression(random.randint(1, 3)), "".join(random.choices("abc", k=random.randint(0, 10)))
        check = re.compile(e, re.S)
        want = [j for j in range(1, len(text) + 1) if any(check.fullmatch(text, i, j) for i in range(j))]
        a = nfa.build(e)
        assert a.n <= 2 * a.length and len(a.edges) + len(a.empty) <= 4 * a.length
        assert a.ends(text) == want
        assert a.accepts(text) == bool(check.fullmatch(text))
        for t in tries(text):
            for bits in ("int", "words", "set"):
                for merge in ("heap", "bitmap", "set"):
                    dup = random.choice(["paper", "split"])
                    p = plan_regex(e, a.n, random.choice([1, 2, 5, 1000]), bits, merge, dup, random.choice([None, "hash"]), None)
                    assert regex.block_matches(t, a, p)[0] == want, (e, text, p)
        cut = random.randint(0, len(text))
        left, right = explicit_trie(*parse_explicit(text[:cut])), explicit_trie(*parse_explicit(text[cut:]))
        assert regex.compose(regex.block_rows(left, a), regex.block_rows(right, a)) == regex.block_rows(explicit_trie(*parse_explicit(text)), a)


def test_many_states():
    e = "(" + "|".join("abcdefgh"[i % 8] * 9 + str(i) for i in range(8)) + ")*"
    text = "aaaaaaaaa0bbbbbbbbb1x"
    a = nfa.build(e)
    assert a.n > 64
    want = [j for j in range(1, len(text) + 1) if any(re.fullmatch(e, text[i:j]) for i in range(j))]
    for bits in ("int", "words", "set"):
        assert regex.block_matches(explicit_trie(*parse_explicit(text)), a, plan_regex(e, a.n, 3, bits, "heap", "split", None, None))[0] == want


@pytest.mark.parametrize("bad", ["(", "a)", "*a", "[a", "a{3,1}", "^a", "a$", "(?=a)", r"\1", "a*?", "\\"])
def test_refused_expressions(bad):
    with pytest.raises(nfa.RegexError):
        nfa.parse(bad)


def test_language():
    assert nfa.language(nfa.parse("(a|b)c*"), 3, "abc") == {"a", "b", "ac", "bc", "acc", "bcc"}


def test_refused_plans():
    for args in (("", 0), ("a", -1)):
        with pytest.raises(ValueError):
            plan(*args)
    with pytest.raises(ValueError):
        plan("a", 0, 0)
    with pytest.raises(ValueError):
        plan_approx("a", 0, None, "none", None, None, "auto", False)


def test_exact_baselines():
    for text in TEXTS:
        for p in ("a", "an", "ab", "aa", "na"):
            want = [i + len(p) for i in range(len(text) - len(p) + 1) if text[i : i + len(p)] == p]
            for t in tries(text):
                assert exact_border(t, p) == want
    a = nfa.build("(b|n)an")
    assert PositionTable(a, THIRTEEN).ends(THIRTEEN) == [4, 9, 11]
    with pytest.raises(ValueError):
        PositionTable(nfa.build("abcdefghijklmnopqrst"), "a")

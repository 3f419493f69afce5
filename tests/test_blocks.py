"""Texts in blocks against texts in one: searches, descriptions, counters, baselines, containers; ids that repeat or are null."""

import random
import tracemalloc

import pytest
from pyspark.sql import functions as F

from packedmatch import workloads
from packedmatch.functions import sql as S
from packedmatch.model import explicit_trie, implicit_trie
from packedmatch.operators import anchors, approx, baseline, blocks, codec, engines, nfa, regex, trie
from packedmatch.operators.forest import Table, batch_ends
from packedmatch.plans import cost
from packedmatch.sources import packed as container

TEXT = "bananasbananerananbanannan"


def table(spark, rows, **options):
    return codec.encode(spark.createDataFrame(rows, "id long, text string"), "id", "text", **options)


def pairs(df, *columns):
    return sorted((tuple(r[c] for c in columns) for r in df.collect()), key=str)


@pytest.fixture(scope="module")
def texts():
    random.seed(9)
    lines = [TEXT, "", None, "a", *("".join(random.choices("abn ", k=n)) for n in (3, 4, 5, 17, 60, 200))]
    return [(i if i % 4 else None, t) for i, t in enumerate(lines)] + [(1, "banan"), (1, "nanban"), (None, "banan")]


@pytest.mark.parametrize("size", [1, 4, 7, 1000])
@pytest.mark.parametrize("coding", ["explicit", "implicit"])
def test_blocked_equals_whole(spark, texts, size, coding):
    whole, cut = table(spark, texts, codec=coding), table(spark, texts, codec=coding, block_chars=size, halo_chars=8)
    assert pairs(codec.decode(cut), "id", "text") == sorted(texts, key=str)
    for pattern, k in (("banan", 1), ("nan", 0), ("anb", 2)):
        assert pairs(approx.search(cut, pattern, k), "id", "end_pos") == pairs(approx.search(whole, pattern, k, method="walk"), "id", "end_pos")
    for expression in ("(b|n)an", "b(a|n)*b", "a*"):
        want = pairs(regex.search(whole, expression, blocked=False), "id", "end_pos")
        assert pairs(regex.search(cut, expression), "id", "end_pos") == want == pairs(regex.search(cut, expression, method="walk"), "id", "end_pos")
        assert pairs(baseline.position_automaton(cut, expression), "id", "end_pos") == want
        assert pairs(baseline.full_trie_regex(cut, expression), "id", "end_pos") == want
    many = [(1, "(b|n)an"), (2, "b(a|n)*b")]
    assert pairs(regex.search_many(cut, many), "id", "pattern_id", "end_pos") == pairs(regex.search_many(whole, many), "id", "pattern_id", "end_pos")
    assert pairs(baseline.exact_implicit(cut, "nan"), "id", "end_pos") == pairs(approx.search(whole, "nan", 0), "id", "end_pos")
    assert pairs(codec.decode(codec.convert(cut, "implicit" if coding == "explicit" else "explicit")), "id", "text") == sorted(texts, key=str)


def test_counters_of_all_blocks(spark):
    cut = table(spark, [(1, TEXT), (1, TEXT[:9])], block_chars=4)
    for report, n in ((cost.approx_report(cut, "ban", 1, [1, 3]), 10), (cost.regex_report(cut, "(b|n)an", [1, 3]), 10)):
        rows = report.where("counter = 'u' and tau = 3").collect()
        assert len(rows) == n and sum(r["u"] for r in rows) == len(TEXT) + 9
        assert sum(r["occ"] for r in rows) == (approx.search(cut, "ban", 1) if "approx" in rows[0]["method"] else regex.search(cut, "(b|n)an")).count()
        assert report.where("ratio > 1").count() == 0
    described = regex.describe(cut.where("blocks > 5"), "(b|n)an")
    last = described.orderBy(F.desc("block_no"), F.desc("elem_no")).first()
    assert last["u"] + last["l"] - 1 == len(TEXT)


def test_short_halos_are_refused_and_widened(spark):
    cut = table(spark, [(1, TEXT)], block_chars=4, halo_chars=1)
    with pytest.raises(Exception, match="widen_halo"):
        approx.search(cut, "banan", 1).collect()
    want = pairs(approx.search(table(spark, [(1, TEXT)]), "banan", 1), "id", "end_pos")
    for width in (6, 9, 30):
        wide = blocks.widen_halo(cut, width)
        assert pairs(approx.search(wide, "banan", 1), "id", "end_pos") == want  # blocks are skipped by signatures that know the new halo
        assert wide.where("block_no > 1").select(F.min(F.length("halo"))).first()[0] >= min(width, 8)
    # a pattern wider than the usual halo
    long = "x" * 300 + "y"
    text = "ab" * 50 + long + "cd"
    wide = table(spark, [(1, text)], block_chars=128)
    with pytest.raises(Exception, match="widen_halo"):
        approx.search(wide, long, 1).collect()
    assert pairs(approx.search(blocks.widen_halo(wide, len(long) + 1), long, 1), "end_pos") == pairs(approx.search(table(spark, [(1, text)]), long, 1), "end_pos")


def test_container_keeps_all_columns(spark, texts, tmp_path):
    container.register(spark)
    cut = table(spark, texts, block_chars=5, halo_chars=8)
    cut.write.format("packedtext").mode("append").save(str(tmp_path / "c"))
    back = spark.read.format("packedtext").load(str(tmp_path / "c"))
    assert back.columns == cut.columns
    assert sorted(map(str, back.collect())) == sorted(map(str, cut.collect()))
    assert pairs(approx.search(back, "banan", 1), "id", "end_pos") == pairs(approx.search(cut, "banan", 1), "id", "end_pos")


def test_pattern_tables_of_any_size(spark, sf):
    p = workloads.packed(spark, sf, "benchmark")
    patterns = spark.createDataFrame([(i, w, 0) for i, w in enumerate(["the", "and", "ing", "ed ", "of"])], "pattern_id int, pattern string, k int")
    want = pairs(approx.search_table(p, patterns), "id", "pattern_id", "end_pos")
    assert want and pairs(approx.search_table(p, patterns, most=2), "id", "pattern_id", "end_pos") == want
    assert pairs(approx.search_probes(p, patterns, most=2), "id", "pattern_id", "end_pos") == want
    assert approx.search_table(p, patterns.where("false")).count() == 0 == approx.search_probes(p, patterns.where("false")).count()


def test_probes_cover_passages_and_find_what_brute_force_finds(spark, sf):
    rows = workloads.probes(spark, sf).collect()
    items = {r["item_id"]: r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    for i, text in items.items():
        own = [r for r in rows if r["pattern_id"] // 1000 == i]
        covered = set()
        for r in own:
            at = text.find(r["pattern"])
            assert at >= 0
            covered.update(range(at, at + len(r["pattern"])))
        assert covered == set(range(len(text)))
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = {(r["item_id"], r["doc_id"]): (r["probes"], r["ends"]) for r in workloads.queries()["approx_contamination"](spark, sf).collect()}
    want = {}
    shortest = sorted(docs, key=lambda i: len(docs[i]))[:40] + sorted(d for _, d in got)[:3]
    for r in rows:
        for d in shortest:
            ends = engines.bits(r["pattern"], docs[d], r["k"])
            if ends:
                a, b = want.get((r["pattern_id"] // 1000, d), (0, 0))
                want[r["pattern_id"] // 1000, d] = a + 1, b + len(ends)
    assert got and {x: v for x, v in got.items() if x[1] in set(shortest)} == want
    assert any(docs[d].find(items[i]) >= 0 for i, d in got)


def test_tables_against_plain_simulation():
    random.seed(12)
    pool = ["(b|n)an", "a*", "(a|b)*(c|d)", "[^ab]{1,3}a", ".", "a(b(c)*)*d", "(a|ab|abc)(c|d)*", "x"]
    for _ in range(60):
        expression = random.choice(pool)
        a = nfa.build(expression)
        table = Table.of(a)
        lines = ["".join(random.choices("abcd é", k=random.randint(1, 80))) for _ in range(random.randint(1, 6))]
        tries = [explicit_trie(*codec.parse_explicit(t)) if i % 2 else implicit_trie(*codec.parse_implicit(t)) for i, t in enumerate(lines)]
        entries = []
        for _ in lines:
            s = 0
            for c in random.choices("abcd ", k=random.randint(0, 5)):
                s = a.step(s | 1, c)
            entries.append(s)
        want = []
        for i, (t, s) in enumerate(zip(lines, entries)):
            for j, c in enumerate(t, 1):
                s = a.step(s | 1, c)
                if s >> a.final & 1:
                    want.append((i, j))
        got = batch_ends(tries, entries, table)
        assert list(zip(got[0].tolist(), got[1].tolist())) == want
        for t in lines:
            assert regex.WordSteps(a).ends(t) == a.ends(t)
    wide = nfa.build("(a|b)*a" + "(a|b)" * 12)
    assert Table.of(wide) is None and regex.WordSteps(wide).ends("ab" * 20) == wide.ends("ab" * 20)


def test_expressions_of_many_sets_fall_back(spark):
    df = spark.createDataFrame([(1, "abab" * 20), (2, "b" * 30)], "id long, text string")
    expression = "(a|b)*a" + "(a|b)" * 12
    for size in (7, 1000):
        p = codec.encode(df, "id", "text", block_chars=size)
        assert pairs(regex.search(p, expression), "id", "end_pos") == pairs(regex.match_text(df, "id", "text", expression, "words"), "id", "end_pos")


def test_blocks_of_large_tables_are_walked(spark, texts, monkeypatch):
    p = table(spark, texts, block_chars=50)
    want = pairs(regex.search(p, "(b|n)an", method="walk"), "id", "end_pos")
    implicit = False
    cols = p.where("n > 0 and blocks = 1").select("id", "start_pos", "refs", "labels").toArrow().to_batches()
    plan = regex._plan(p, "(b|n)an", None, "int", "bitmap", "split", None, None)
    got = {}
    for most, cells in ((0, 0), (1 << 25, 0), (1 << 25, 1 << 22)):
        monkeypatch.setattr(regex, "CELLS_MOST", most)
        monkeypatch.setattr(regex, "CELLS", cells)
        found = [b for b in regex._forest_batches("(b|n)an", plan, implicit)(iter(cols))]
        got[most, cells] = sorted(((i, e) for b in found for i, e in zip(b.column("id").to_pylist(), b.column("end_pos").to_pylist())), key=str)
    assert len(set(map(str, got.values()))) == 1 and set(got[0, 0]) <= set(want) and got[0, 0]


def test_probes_against_search(spark, texts):
    random.seed(2)
    for options in ({}, {"block_chars": 6, "halo_chars": 16}):
        p = table(spark, texts, **options)
        patterns = [(i, "".join(random.choices("abn ", k=random.randint(2, 9))), k) for i, k in enumerate([0, 1, 1, 2, 0, 1])]
        patterns = [(i, w, min(k, len(w) - 1)) for i, w, k in patterns]
        df = spark.createDataFrame(patterns, "pattern_id int, pattern string, k int")
        assert pairs(approx.search_probes(p, df), "id", "pattern_id", "end_pos") == pairs(approx.search_many(p, patterns, method="walk"), "id", "pattern_id", "end_pos")


def test_start_interval_holds_all_starts():
    random.seed(5)
    for _ in range(200):
        text = "".join(random.choices("ab", k=random.randint(1, 12)))
        p, k = "".join(random.choices("ab", k=random.randint(1, 4))), random.randint(0, 2)
        if k >= len(p):
            continue
        for end in range(1, len(text) + 1):
            low, high = engines.start_interval(len(p), k, end, len(text))
            for start in range(1, end + 1):
                if approx._distance(p, text[start - 1 : end]) <= k:
                    assert low <= start <= high


def test_engines_give_sorted_ends():
    """The contract by which a search plugs an engine in."""
    random.seed(6)
    for _ in range(300):
        text, p, k = "".join(random.choices("abc", k=random.randint(0, 40))), "".join(random.choices("abc", k=random.randint(1, 9))), random.randint(0, 3)
        want = engines.column(p, text, k) if k < len(p) else list(range(1, len(text) + 1))
        for name, e in engines.ENGINES.items():
            if name == "exact" and k or k >= len(p):
                continue
            assert e.ends(p, text, k) == want, name
            assert want == sorted(set(want))


def test_path_labels(spark):
    df = spark.createDataFrame([(1, TEXT)], "id long, text string")
    refs, labels = codec.parse_explicit(TEXT)
    t = explicit_trie(refs, labels)
    from packedmatch.session import ensure_shipped

    ensure_shipped(spark)
    spread = df.select(S.pack("text").alias("p")).select("p", F.explode(F.sequence(F.lit(0), F.lit(len(refs) + 1))).alias("e"))
    for r in spread.select("e", S.call("path_label", "p", "e", F.lit(2)).alias("two"), S.call("phrase", "p", "e").alias("all")).collect():
        whole = t.phrase(r["e"]) if 0 < r["e"] <= len(refs) else None
        assert r["all"] == whole and r["two"] == (whole and whole[-2:])


def test_anchor_payloads(spark, sf):
    p = workloads.packed(spark, sf, "benchmark")
    a = nfa.build("(b|n)an")
    phrases = {(r["id"], r["elem_no"]): r["phrase"] for r in trie.phrases(p).collect()}
    held = anchors.with_transitions(p, 2, "(b|n)an").collect()
    assert {(r["id"], r["node_id"], r["len"]) for r in held} == {(r["id"], r["node_id"], r["depth"]) for r in anchors.scan(p, 2).collect()}
    for r in random.Random(1).sample(held, 300):
        word = phrases.get((r["id"], r["node_id"]), "")
        plain, restart = [1 << s for s in range(a.n)], 0
        for c in word:
            plain, restart = [a.step(x, c) if x else 0 for x in plain], a.step(restart | 1, c)
        assert r["plain"] == [[s for s in range(a.n) if x >> s & 1] for x in plain] and r["restart"] == [s for s in range(a.n) if restart >> s & 1]


def test_space_gains_grow_with_the_pattern(spark, sf):
    p = workloads.packed(spark, sf, "conversations")
    gains = []
    for pattern, k, expression in (("th", 1, "(b|n)an"), ("thread", 1, "(b|n)an(a|e)n"), ("thread", 2, "(b|n)(an|er)*(a|e)n(d|t)")):
        r = cost.space_gain(p, pattern, k, expression).agg(*[F.sum(c).alias(c) for c in ("approx_full", "approx_sparse", "regex_full", "regex_sparse", "regex_words")]).first()
        gains.append((r["approx_full"] / r["approx_sparse"], r["regex_full"] / r["regex_sparse"], r["regex_sparse"] / r["regex_words"]))
    assert all(a <= b for x, y in zip(gains, gains[1:]) for a, b in zip(x, y)) and gains[-1][0] > 4 and gains[-1][2] > 8


def test_bound_ratios_are_flat_over_scale(spark):
    worst = {}
    for scale in ("sf0.001", "sf0.01"):
        p = workloads.packed(spark, f"/root/testdata/{scale}", "conversations")
        for r in cost.summary(cost.approx_report(p, "thread", 1, 6).unionByName(cost.regex_report(p, "(b|n)an", 8))).collect():
            worst.setdefault((r["method"], r["counter"]), []).append(r["measured"] / r["bound"])
    steady = {"u", "anchors", "selection_hops", "window_chars", "engine_work", "cells", "transitions", "row_cells", "pointer_cells", "states", "edges"}
    for (method, counter), (small, large) in worst.items():
        assert large <= 1
        if counter in steady:  # the others count matches, of which there are few
            assert 0.5 * small <= large <= 2 * small, (method, counter)


def test_work_of_every_engine_is_within_its_bound(spark, sf):
    p = workloads.packed(spark, sf, "conversations")
    for engine in ("column", "cutoff", "diagonal", "filter", "bits"):
        for pattern, k in (("thread", 1), ("worthless", 2)):
            assert cost.approx_report(p, pattern, k, [1, 5], engine).where("ratio > 1").count() == 0, engine


def test_space_beside_the_code_shrinks_with_the_spacing():
    """Bytes that the walking search takes beside the code, measured while it runs; the earlier way keeps all descriptions."""
    random.seed(3)
    words = ["".join(random.choices("abcdef", k=random.randint(2, 7))) for _ in range(60)]
    text = " ".join(random.choices(words, k=30_000))
    t = explicit_trie(*codec.parse_explicit(text))
    taken = {}
    for tau in (1, 4, 16):
        plan = approx.plan_approx("zzzzzz", 1, tau, "auto", None, None, "walk", False)
        tracemalloc.start()
        approx.walk(t, plan)
        taken[tau] = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
    tracemalloc.start()
    approx.walk(t, approx.plan_approx("zzzzzz", 1, 1, "auto", None, None, "walk", False), describe=True)
    kept = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert taken[1] > 3 * taken[4] > 3 * taken[16] and kept > 4 * taken[1]
    assert taken[16] < t.nodes  # o(n): less than a byte an element

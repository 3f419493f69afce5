"""Registered queries against their SQL in DuckDB, and what has no SQL against brute force."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from packedmatch import workloads
from packedmatch.operators import approx, codec, nfa, regex, trie
from packedmatch.plans import cost

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Queries whose SQL is quick at the smallest scale; the driver compares all.
QUICK = [n for n in workloads.oracle_sql() if n.startswith(("fig", "elc", "ilc", "anchors", "trie", "approx", "regex", "baseline", "blocked", "op_", "cost", "accuracy", "windows", "stream", "code"))]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def rows(cells):
    return sorted(tuple(f"{c:.6g}" if isinstance(c, float) else str(c) for c in r) for r in cells)


@pytest.mark.parametrize("name", QUICK)
def test_query(spark, sf, duck, name):
    got = workloads.queries()[name](spark, sf)
    want = duck.sql(workloads.oracle_sql()[name])
    names = sorted(got.columns)
    assert names == sorted(want.columns)
    at = [want.columns.index(c) for c in names]
    assert rows(got.select(*names).collect()) == rows([r[i] for i in at] for r in want.fetchall())


def test_worked_examples(spark):
    """The queries fig1 … fig4 read a given table; these are the lines that they are about."""
    w = workloads

    def got(df, *columns):
        return [tuple(r) for r in df.orderBy(*(c for c in ("elem_no", "end_pos", "state") if c in df.columns)).select(*columns).collect()]

    six, thirteen = w.literal(spark, w.SIX), w.literal(spark, w.THIRTEEN)
    assert got(codec.elements(six), "elem_no", "ref", "label") == [(1, 0, "a"), (2, 0, "n"), (3, 1, "n"), (4, 1, "s")]
    assert codec.decode(six).first()["text"] == w.SIX
    assert got(w.worked_windows(thirteen), "prefix", "suffix") == [(1, 1), (1, 2), (2, 4), (2, 6), (1, 6), (3, 6), (2, 6), (1, 6)]
    assert got(w.worked_descriptions(thirteen), "u", "rpre", "rsuf", "mi", "mo", "m")[3:7] == [(5, "as", "ananas", "2", "6", "6"), (7, "b", "nanasb", "", "6,7", "7"), (8, "ana", "asbana", "", "5,6,7,8,9", "8,9,10"), (11, "ne", "banane", "", "2,3,4,5,6,8", "12")]
    assert got(approx.search(thirteen, "base", 2, tau=2), "end_pos") == [(6,), (7,), (8,), (9,), (10,), (12,)]
    assert [x for x, in got(w.worked_sets(thirteen), "states")] == ["0,1,3", "0,1,3,4,5", "0,1,3,4,5,7", "0,1,3", "0,1,2,3,5", "0,1,3,6", "0,1,3", "0,1,3"]
    assert [x for x in got(w.worked_pointers(thirteen), "elem_no", "state", "node") if x[1] < 7] == [(2, 6, 2), (3, 2, 3), (3, 4, 3), (3, 5, 3), (6, 2, 3), (6, 4, 3), (6, 5, 3), (7, 6, 2)]
    assert got(regex.search(thirteen, w.EXPRESSION, tau=2), "end_pos") == [(4,), (9,), (11,)]


@pytest.mark.parametrize("name", ["fig1_parse", "fig1_roundtrip", "fig2_windows", "fig3_descriptions", "fig3_matches", "fig4_statesets", "fig4_lastmatch", "fig4_matches"])
def test_worked_examples_read_a_table(spark, sf, name):
    texts = spark.read.parquet(f"{sf}/conversations.parquet").where("text <> ''")
    found = workloads.queries()[name](spark, sf).select("id").distinct().count()
    assert 0 < found <= texts.count() and (name.endswith("_matches") or found == texts.count())


def test_edit_distances_of_odd_parts(spark, duck, tmp_path):
    """Null and repeated names, repeated and null keys, null brands; a distance is measured once for two names, not for two parts."""
    rows = [(1, "ab", "x", 1), (2, "ab", "x", 1), (2, "ab", "x", 1), (3, "acd", "x", 1), (2, "acd", "x", 1), (None, "ab", "x", 1), (5, None, "x", 1), (6, None, "x", 1), (7, "", "x", 2), (8, "q", "x", 2), (9, "ab", None, 1), (10, "ab", None, 1)]
    spark.createDataFrame(rows, "p_partkey long, p_name string, p_brand string, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    df = workloads.queries()["edit_distance_pairs"](spark, str(tmp_path))
    sql = workloads.oracle_sql()["edit_distance_pairs"]
    duck.execute(f"CREATE TEMP VIEW part AS SELECT * FROM '{tmp_path}/part.parquet/*.parquet'")
    want = duck.sql(sql).fetchall()
    duck.execute("DROP VIEW temp.part")
    assert rows_of(df.select("a", "b", "distance").collect()) == rows_of(want)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("explode") < plan.index("levenshtein")  # nearer to the result than the distances


def test_edit_distances_are_dealt_out(spark, tmp_path):
    """Pairs of a small table are made by several tasks for each core, and names that many parts share are told in lists of bounded length."""
    n = 3 * workloads.KEYS + 5
    spark.range(n).selectExpr("id as p_partkey", "'ab' as p_name", "'x' as p_brand", "1 as p_size").write.parquet(f"{tmp_path}/part.parquet")
    df = workloads.queries()["edit_distance_pairs"](spark, str(tmp_path))
    assert df.groupBy().agg(F.count(F.lit(1)), F.count_distinct("a", "b"), F.sum("distance"), F.sum(F.expr("int(a >= b)"))).first()[:] == (n * (n - 1) // 2, n * (n - 1) // 2, 0, 0)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "slice(keys" in plan and f"{workloads.TASKS * spark.sparkContext.defaultParallelism}" in next(x for x in plan.splitlines() if "RepartitionByExpression" in x)


def rows_of(cells):
    return sorted(tuple(map(str, r)) for r in cells)


def test_entry(spark):
    out = entry.entry(spark)
    assert out.columns == ["id", "end_pos"]
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_documents_against_brute_force(spark, sf):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    for name, pattern, k in (("approx_docs_k1", "thread", 1), ("approx_docs_k2", "worthless", 2), ("approx_docs_accented", "réaution", 1)):
        from packedmatch.operators.engines import column

        got = {(r["id"], r["end_pos"]) for r in workloads.queries()[name](spark, sf).collect()}
        chosen = sorted(texts, key=lambda i: len(texts[i]))[:60]
        assert {x for x in got if x[0] in set(chosen)} == {(i, j) for i in chosen for j in column(pattern, texts[i], k)}
    got = {(r["id"], r["end_pos"]) for r in workloads.queries()["regex_fig4_docs"](spark, sf).collect()}
    a = nfa.build("(b|n)an")
    assert got == {(i, j) for i, t in texts.items() for j in a.ends(t)}


def test_nulls_and_empties(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, "ananas"), (None, "ana")], "id long, text string")
    for coding in ("explicit", "implicit"):
        p = codec.encode(df, "id", "text", coding)
        assert {(r["id"], r["text"]) for r in codec.decode(p).collect()} == {(1, None), (2, ""), (3, "ananas"), (None, "ana")}
        assert {(r["id"], r["end_pos"]) for r in approx.search(p, "ana", 0).collect()} == {(3, 3), (3, 5), (None, 3)}
        assert {(r["id"], r["end_pos"]) for r in regex.search(p, "an(a)*", blocked=True).collect()} == {(3, 2), (3, 3), (3, 4), (3, 5), (None, 2), (None, 3)}
    assert codec.encode(df.where("false"), "id", "text").count() == 0


def test_refused_input(spark):
    df = spark.createDataFrame([(1, "a")], "id long, text string")
    with pytest.raises(ValueError):
        codec.encode(df, "id", "missing")
    with pytest.raises(TypeError):
        codec.encode(df, "text", "id")
    with pytest.raises(ValueError):
        approx.search(codec.encode(df, "id", "text"), "", 0)
    with pytest.raises(nfa.RegexError):
        regex.search(codec.encode(df, "id", "text"), "(")


def test_passthrough_columns(spark):
    df = spark.createDataFrame([(1, "en", "ananas")], "id long, lang string, text string")
    assert codec.encode(df, "id", "text", keep=["lang"]).select("lang").first()[0] == "en"


def test_trie_relations(spark):
    p = codec.encode(spark.createDataFrame([(1, "aaaaaaabab")], "id long, text string"), "id", "text")
    nodes = trie.nodes(p)
    assert {(r[0], r[1]) for r in trie.depths_by_doubling(nodes).select("node_id", "depth").collect()} == {(r[0], r[1]) for r in nodes.select("node_id", "depth").collect()}
    assert {(r[0], r[1]) for r in trie.heights_by_ancestors(nodes).select("node_id", "height").collect()} == {(r[0], r[1]) for r in nodes.select("node_id", "height").collect()}
    pairs = nodes.select("id", "block_no", F.lit(1).alias("a"), F.col("node_id").alias("b"))
    far = {r["b"]: r["distance"] for r in trie.distance(nodes, pairs, "a", "b").collect()}
    assert far[1] == 0 and far[2] == 1
    assert trie.is_ancestor(pairs, nodes, "a", "b").where("is_ancestor and b = 2").count() == 1


def test_bounds_and_gain(spark, sf):
    p = workloads.packed(spark, sf, "documents")
    assert cost.approx_report(p, "thread", 1, 6).where("ratio > 1").count() == 0
    assert cost.regex_report(p, "(b|n)an", 8).where("ratio > 1").count() == 0
    # fewer anchors as tau grows; work of the search does not depend on the text's copies
    kept = [cost.approx_report(p, "thread", 1, t).where("counter = 'anchors'").agg(F.sum("measured")).first()[0] for t in (1, 2, 4, 8)]
    assert kept == sorted(kept, reverse=True) and kept[0] > 4 * kept[-1]

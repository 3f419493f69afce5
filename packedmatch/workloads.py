"""Registered queries: the worked examples, the analysed settings and the text kinds the methods are meant for, on the given tables.

Every query runs over whole tables and whole texts. Where SQL can answer it in reasonable time over the whole table, the
answer's SQL stands beside it; the others are tested against brute force. Texts are packed once for a session and searched often.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packedmatch import oracles as O
from packedmatch.operators import anchors, approx, baseline, blocks, codec, regex, trie, windows
from packedmatch.plans import cost
from packedmatch.session import Scratch
from packedmatch.sources.tables import event_lines, table

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def queries() -> dict:
    _operators()
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    _operators()
    return dict(SQL)


def _operators() -> None:
    from packedmatch import surface

    surface.register(query)


# ---- texts ---------------------------------------------------------------------------------------------------------
def spread(df: DataFrame) -> DataFrame:
    """A table of fewer files than cores is dealt out, so that a small input keeps all cores busy; a large one is left as it lies."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores, "id") if len(df.inputFiles()) < cores else df


def texts(spark: SparkSession, d: str, name: str) -> DataFrame:
    """(id, text) of a text column of the given tables."""
    if name == "conversations":
        return spread(table(spark, d, name).select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "text"))
    if name == "events":
        return event_lines(table(spark, d, "events"))
    if name == "dna":
        return texts(spark, d, "conversations").select("id", F.translate(F.lower("text"), "abcdefghijklmnopqrstuvwxyz", O._ACGT).alias("text"))
    t, i, c = {"documents": ("documents", "doc_id", "text"), "benchmark": ("benchmark", "item_id", "text"), "part": ("part", "p_partkey", "p_name"), "customer": ("customer", "c_custkey", "c_name"), "url": ("pages", "page_id", "url"), "html": ("pages", "page_id", "html")}[name]
    return spread(table(spark, d, t).select(F.col(i).alias("id"), F.col(c).alias("text")))


_STORED: dict[tuple, tuple[Scratch, DataFrame]] = {}


def packed(spark: SparkSession, d: str, name: str, coding: str = "explicit", **options) -> DataFrame:
    """A table's packed texts, written to the shared folder when they are first asked for in a session."""
    key = (spark.sparkContext.applicationId, d, name, coding, *sorted(options.items()))
    if key not in _STORED:
        scratch = Scratch(spark)
        _STORED[key] = scratch, scratch.write(codec.encode(texts(spark, d, name), "id", "text", coding, **options), "packed")
    return _STORED[key][1]


def literal(spark: SparkSession, *lines: str, **options) -> DataFrame:
    return codec.encode(spark.createDataFrame(list(enumerate(lines, 1)), "id long, text string"), "id", "text", **options)


SOURCES = {"conversations": O.CONVERSATIONS, "benchmark": O.BENCHMARK, "part": O.PARTS, "customer": O.CUSTOMERS, "url": O.URLS, "html": O.HTML, "documents": O.DOCUMENTS, "events": O.EVENTS, "dna": O.DNA}
SIX, THIRTEEN = "ananas", "ananasbananer"
EXPRESSION = "(b|n)an"


def flagship(spark: SparkSession, d: str) -> DataFrame:
    return approx.search(packed(spark, d, "documents"), "thread", 1)


# ---- worked examples: what they show of one line, shown of every conversation; the lines themselves are in the tests ----
@query("fig1_parse", O.parse_long(O.CONVERSATIONS) + "SELECT id, e AS elem_no, ref, label FROM elc")
def fig1_parse(spark, d):
    return codec.elements(packed(spark, d, "conversations")).select("id", "elem_no", "ref", "label")


@query("fig1_roundtrip", O.CONVERSATIONS)
def fig1_roundtrip(spark, d):
    return codec.decode(packed(spark, d, "conversations"))


@query("fig2_windows", O.sizes_of_windows(O.CONVERSATIONS, 6))
def fig2_windows(spark, d):
    return worked_windows(packed(spark, d, "conversations"))


def worked_windows(p: DataFrame) -> DataFrame:
    return windows.windows(p, 4, 2, 2).select("id", "elem_no", F.length("rpre").alias("prefix"), F.length("rsuf").alias("suffix"))


@query("fig3_descriptions", O.descriptions(O.CONVERSATIONS, "base", 2))
def fig3_descriptions(spark, d):
    return worked_descriptions(packed(spark, d, "conversations"))


def worked_descriptions(p: DataFrame) -> DataFrame:
    def line(c):
        return F.array_join(F.col(c).cast("array<string>"), ",").alias(c)

    return approx.describe(p, "base", 2, tau=2).select("id", "elem_no", F.col("u").cast("int").alias("u"), "l", "rpre", "rsuf", line("mi"), line("mo"), line("m"))


@query("fig3_matches", O.approx(O.CONVERSATIONS, "base", 2))
def fig3_matches(spark, d):
    return approx.search(packed(spark, d, "conversations"), "base", 2, tau=2)


@query("fig4_statesets", O.state_sets(O.CONVERSATIONS))
def fig4_statesets(spark, d):
    return worked_sets(packed(spark, d, "conversations"))


def worked_sets(p: DataFrame) -> DataFrame:
    return regex.describe(p, EXPRESSION, tau=2).select("id", "elem_no", F.array_join(F.col("states").cast("array<string>"), ",").alias("states"))


@query("fig4_lastmatch", O.last_matches(O.CONVERSATIONS))
def fig4_lastmatch(spark, d):
    return worked_pointers(packed(spark, d, "conversations"))


def worked_pointers(p: DataFrame) -> DataFrame:
    return regex.describe(p, EXPRESSION, tau=2).select("id", "elem_no", F.posexplode("lastmatch").alias("state", "node")).where("node >= 0")


@query("fig4_matches", O.regex(O.CONVERSATIONS, EXPRESSION, 3))
def fig4_matches(spark, d):
    return regex.search(packed(spark, d, "conversations"), EXPRESSION, tau=2)


# ---- codes and dictionary ------------------------------------------------------------------------------------------
_TOKENS = "SELECT id, e AS elem_no, ref, label FROM elc"
for _name in ("part", "customer", "benchmark"):
    query(f"elc_parse_{_name}", O.parse(SOURCES[_name]) + _TOKENS)(lambda spark, d, n=_name: codec.elements(packed(spark, d, n)).select("id", "elem_no", "ref", "label"))
query("ilc_parse_part", O.parse_implicit(O.PARTS) + "SELECT id, e AS elem_no, code FROM ilc")(lambda spark, d: codec.code_rows(packed(spark, d, "part", "implicit")).select("id", "elem_no", "code"))
for _name in ("documents", "html", "conversations"):
    for _code in ("explicit", "implicit"):
        query(f"{'elc' if _code == 'explicit' else 'ilc'}_roundtrip_{'pages' if _name == 'html' else _name}", f"SELECT id, md5(text) AS digest FROM ({SOURCES[_name]})")(lambda spark, d, n=_name, c=_code: codec.decode(packed(spark, d, n, c)).select("id", F.md5("text").alias("digest")))


@query("code_convert", "SELECT item_id AS id, text FROM benchmark")
def code_convert(spark, d):
    return codec.decode(codec.convert(codec.convert(packed(spark, d, "benchmark"), "implicit"), "explicit"))


@query("elc_validate", "SELECT CAST(NULL AS BIGINT) AS id, 0 AS block_no, '' AS rule WHERE false")
def elc_validate(spark, d):
    return codec.validate(packed(spark, d, "conversations"))


@query("elc_stats_by_lang", "SELECT lang, CAST(sum(len(text)) AS BIGINT) AS u, CAST(sum(len(text)) AS BIGINT) AS sum_l, count(*) AS docs FROM documents GROUP BY lang")
def elc_stats_by_lang(spark, d):
    rows = codec.encode(table(spark, d, "documents"), "doc_id", "text", keep=["lang"])
    lengths = trie.token_lengths(rows).groupBy("id").agg(F.sum("l").alias("s"))
    return rows.groupBy("id", "lang").agg(F.sum("u").alias("u")).join(lengths, "id", "left").groupBy("lang").agg(F.sum("u").alias("u"), F.coalesce(F.sum("s"), F.lit(0)).alias("sum_l"), F.count(F.lit(1)).alias("docs"))


@query("elc_stats_part", O.parse(O.PARTS) + "SELECT id, CAST(count(*) AS INTEGER) AS n, CAST(sum(l) AS INTEGER) AS u, CAST(max(l) AS INTEGER) AS longest FROM elc GROUP BY id")
def elc_stats_part(spark, d):
    return codec.stats(packed(spark, d, "part")).select("id", "n", "u", F.col("max_depth").alias("longest"))


@query("phrase_of_element", O.parse(O.BENCHMARK) + "SELECT id, e AS elem_no, phrase FROM elc")
def phrase_of_element(spark, d):
    return trie.phrases(packed(spark, d, "benchmark")).select("id", "elem_no", "phrase")


for _name in ("part", "benchmark"):
    query(f"trie_depth_histogram_{_name}", O.parse(SOURCES[_name]) + "SELECT CAST(l AS INTEGER) AS depth, count(*) AS nodes FROM elc GROUP BY l")(lambda spark, d, n=_name: trie.nodes(packed(spark, d, n)).groupBy("depth").agg(F.count(F.lit(1)).alias("nodes")))


@query("trie_children_topk", O.parse(O.BENCHMARK) + "SELECT id, CAST(ref AS INTEGER) AS node_id, count(*) AS n_children FROM elc GROUP BY id, ref ORDER BY n_children DESC, id, node_id LIMIT 20")
def trie_children_topk(spark, d):
    return trie.children(trie.nodes(packed(spark, d, "benchmark"))).select("id", "node_id", "n_children").orderBy(F.desc("n_children"), "id", "node_id").limit(20)


@query("trie_depths_by_doubling", O.parse(O.BENCHMARK) + "SELECT id, e AS node_id, CAST(l AS INTEGER) AS depth FROM elc")
def trie_depths_by_doubling(spark, d):
    e = codec.elements(packed(spark, d, "benchmark")).select("id", "block_no", F.col("elem_no").alias("node_id"), F.col("ref").alias("parent"))
    return trie.depths_by_doubling(e).select("id", "node_id", "depth")


@query("trie_ancestors", O.parse(O.PARTS) + "SELECT a.id, a.e AS node_id, b.e AS ancestor, CAST(a.l - b.l AS INTEGER) AS distance FROM elc a JOIN elc b ON a.id = b.id AND a.l > b.l AND starts_with(a.phrase, b.phrase) AND b.e < a.e")
def trie_ancestors(spark, d):
    return trie.ancestors(trie.nodes(packed(spark, d, "part"))).select("id", "node_id", "ancestor", "distance")


@query("phrase_starts", O.parse(O.BENCHMARK) + "SELECT id, e AS elem_no, u, CAST(l AS INTEGER) AS l FROM elc")
def phrase_starts(spark, d):
    return codec.running_starts(trie.token_lengths(packed(spark, d, "benchmark"))).select("id", "elem_no", "u", "l")


@query("code_size_compare")
def code_size_compare(spark, d):
    sizes = codec.sizes_by_code(table(spark, d, "documents"), "doc_id", "text").join(table(spark, d, "documents").select(F.col("doc_id").alias("_d"), "source"), F.col("id") == F.col("_d"))
    return sizes.groupBy("source").agg(*[F.sum(c).alias(c) for c in ("u", "elc", "ilc", "hwc")])


# ---- anchors -------------------------------------------------------------------------------------------------------
for _tau in (1, 2, 4, 8):
    query(f"anchors_tau{_tau}", O.anchors(O.BENCHMARK, _tau))(lambda spark, d, t=_tau: anchors.scan(packed(spark, d, "benchmark"), t).select("id", "node_id", "depth"))
query("anchors_part_tau2", O.anchors(O.PARTS, 2))(lambda spark, d: anchors.scan(packed(spark, d, "part"), 2).select("id", "node_id", "depth"))
query("anchors_closed_form", O.anchors(O.BENCHMARK, 3))(lambda spark, d: anchors.closed_form(packed(spark, d, "benchmark"), 3).select("id", "node_id", "depth"))
query("anchors_explicit_dictionary", O.anchors(O.BENCHMARK, 3))(lambda spark, d: anchors.scan(packed(spark, d, "benchmark"), 3, "explicit").select("id", "node_id", "depth"))


@query("anchors_size_bound", "SELECT 0 AS tau, CAST(NULL AS BIGINT) AS id WHERE false")
def anchors_size_bound(spark, d):
    """Documents whose anchors are too many or too far, for each tau: none."""
    checked = anchors.check(packed(spark, d, "documents"), [1, 2, 4, 8, 16])
    return checked.where((F.col("anchors") > F.col("bound")) | (F.col("farthest") > 2 * F.col("tau"))).select("tau", "id")


@query("anchors_closed_form_relational", f"SELECT * FROM ({O.anchors(O.BENCHMARK, 2)}) WHERE node_id > 0")
def anchors_closed_form_relational(spark, d):
    return anchors.closed_form_relational(trie.nodes(packed(spark, d, "benchmark")), 2).select("id", "node_id", "depth")


@query("nearest_anchor", O.nearest(O.BENCHMARK, 3))
def nearest_anchor(spark, d):
    return anchors.nearest(packed(spark, d, "benchmark"), 3).select("id", "elem_no", "anchor", "hops")


@query("anchor_shortcuts", O.shortcuts(O.BENCHMARK, 2, 3))
def anchor_shortcuts(spark, d):
    return anchors.with_shortcut(packed(spark, d, "benchmark"), 2, 2, 1).select("id", "node_id", "len", "shortcut")


@query("anchor_transitions")
def anchor_transitions(spark, d):
    return anchors.with_transitions(packed(spark, d, "benchmark"), 2, EXPRESSION)


# ---- k-error search ------------------------------------------------------------------------------------------------
CONV = ("thread", 1)


def on(name: str, pattern: str, k: int, **options):
    return lambda spark, d: approx.search(packed(spark, d, name), pattern, k, **options)


query("approx_docs_k1", O.approx_filtered(O.DOCUMENTS, "thread", 1))(on("documents", "thread", 1))
query("approx_docs_k2", O.approx_filtered(O.DOCUMENTS, "worthless", 2))(on("documents", "worthless", 2))
query("approx_docs_accented", O.approx_filtered(O.DOCUMENTS, "réaution", 1))(on("documents", "réaution", 1))
query("approx_exact_k0", O.exact(O.DOCUMENTS, "worthless"))(on("documents", "worthless", 0))
query("approx_exact_walk", O.exact(O.DOCUMENTS, "worthless"))(on("documents", "worthless", 0, method="walk"))
query("approx_conversations_k2", O.approx(O.CONVERSATIONS, "worthless", 2))(on("conversations", "worthless", 2))
query("approx_conversations_accented", O.approx(O.CONVERSATIONS, "réaution", 1))(on("conversations", "réaution", 1))
for _e in ("column", "cutoff", "diagonal", "filter", "bits"):
    query(f"approx_engine_{_e}", O.approx(O.CONVERSATIONS, *CONV))(on("conversations", *CONV, engine=_e, method="walk"))
    query(f"plain_engine_{_e}", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d, e=_e: approx.match_text(texts(spark, d, "conversations"), "id", "text", *CONV, engine=e))
query("approx_engine_native", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: approx.native_windows(texts(spark, d, "conversations"), "id", "text", *CONV))
query("approx_lanes", O.approx(O.CONVERSATIONS, *CONV))(on("conversations", *CONV, method="lanes"))
for _tau, _label in ((1, "1"), (4, "4"), (16, "16"), (1 << 30, "n")):
    query(f"approx_tau_{_label}", O.approx(O.CONVERSATIONS, *CONV))(on("conversations", *CONV, tau=_tau))
query("approx_dictionary_explicit", O.approx(O.CONVERSATIONS, *CONV))(on("conversations", *CONV, dictionary="explicit", method="walk"))
query("approx_preset_diagonal", O.approx(O.CONVERSATIONS, *CONV))(on("conversations", *CONV, preset="diagonal"))
query("approx_preset_filter", O.approx(O.CONVERSATIONS, *CONV))(on("conversations", *CONV, preset="filter"))
query("approx_ilc", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: approx.search(packed(spark, d, "conversations", "implicit"), *CONV))
query("approx_ilc_walk", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: approx.search(packed(spark, d, "conversations", "implicit"), *CONV, method="walk"))
query("approx_first_only", f"SELECT id, min(end_pos) AS end_pos FROM ({O.approx(O.CONVERSATIONS, *CONV)}) GROUP BY id")(on("conversations", *CONV, first_only=True))


@query("approx_starts", O.starts(O.BENCHMARK, "ation", 1))
def approx_starts(spark, d):
    t = texts(spark, d, "benchmark")
    return approx.starts(approx.search(packed(spark, d, "benchmark"), "ation", 1), t, "id", "text", "ation", 1)


@query("approx_best_per_text", f"SELECT id, end_pos, start_pos, distance FROM ({O.starts(O.BENCHMARK, 'ation', 1)}) QUALIFY row_number() OVER (PARTITION BY id ORDER BY distance, end_pos, start_pos DESC) = 1")
def approx_best_per_text(spark, d):
    return approx.best(approx_starts(spark, d))


_CLASSIFIED = O.parse(O.BENCHMARK).replace("WITH RECURSIVE", "WITH RECURSIVE st AS (" + O.starts(O.BENCHMARK, "ation", 1) + "),", 1) + "SELECT st.id, end_pos, bool_or(start_pos >= u) AS is_internal, bool_or(start_pos < u) AS is_overlap FROM st JOIN elc ON st.id = elc.id AND end_pos BETWEEN u AND u + l - 1 GROUP BY st.id, end_pos"


@query("approx_classify", _CLASSIFIED)
def approx_classify(spark, d):
    return approx.search(packed(spark, d, "benchmark"), "ation", 1, classify=True)


WORD = "ation"
_COUNTED = f"CAST((len(text) - len(replace(text, '{WORD}', ''))) / {len(WORD)} AS BIGINT)"


@query("approx_counts_by_lang", f"SELECT lang, CAST(sum({_COUNTED}) AS BIGINT) AS ends FROM documents GROUP BY lang")
def approx_counts_by_lang(spark, d):
    found = approx.search(packed(spark, d, "documents"), WORD, 0).groupBy("id").agg(F.count(F.lit(1)).alias("c"))
    docs = table(spark, d, "documents").select("doc_id", "lang")
    return docs.join(found, docs["doc_id"] == found["id"], "left").groupBy("lang").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("ends"))


@query("approx_top_docs", f"SELECT doc_id AS id, {_COUNTED} AS ends FROM documents WHERE contains(text, '{WORD}') ORDER BY ends DESC, id LIMIT 20")
def approx_top_docs(spark, d):
    return approx.search(packed(spark, d, "documents"), WORD, 0).groupBy("id").agg(F.count(F.lit(1)).alias("ends")).orderBy(F.desc("ends"), "id").limit(20)


query("approx_urls", O.approx(O.URLS, "exampel", 2))(on("url", "exampel", 2))
query("approx_html_tags", O.approx_filtered(O.HTML, "<scrpt>", 1))(on("html", "<scrpt>", 1))
query("approx_customer_names", O.approx(O.CUSTOMERS, "r#00001", 1))(on("customer", "r#00001", 1))
query("approx_part_names", O.approx(O.PARTS, "wigdet", 2))(on("part", "wigdet", 2))
query("approx_event_pattern", O.approx(O.EVENTS, "vcp", 1))(on("events", "vcp", 1))
query("biological_like", O.approx(O.DNA, "gattaca", 1))(on("dna", "gattaca", 1))
query("kgem_k_ge_m", O.approx(O.BENCHMARK, "ab", 2))(on("benchmark", "ab", 2))
_MANY = [(1, "thread", 1), (2, "worthless", 2), (3, "ation", 0), (4, "heed", 1)]
query("approx_many_patterns", O.many(O.CONVERSATIONS, _MANY))(lambda spark, d: approx.search_many(packed(spark, d, "conversations"), _MANY))


@query("approx_pattern_table", O.many(O.BENCHMARK, _MANY))
def approx_pattern_table(spark, d):
    return approx.search_table(packed(spark, d, "benchmark"), spark.createDataFrame(_MANY, "pattern_id int, pattern string, k int"))


PROBE, PROBE_ERRORS = 40, 4


def probes(spark, d) -> DataFrame:
    """(pattern_id, pattern, k): each benchmark passage in probes of 40 characters that cover all of it (the last one ends with it), with four
    errors; a shorter passage is one probe, with an error for each ten characters. The item is pattern_id / 1000."""
    t = table(spark, d, "benchmark").where(F.length("text") > 0).select("item_id", "text", F.length("text").alias("n"))
    last = F.ceil(F.col("n") / PROBE).cast("int") - 1
    cut = t.select("item_id", "text", "n", F.explode(F.sequence(F.lit(0), last)).alias("i"))
    start = F.greatest(F.lit(0), F.least(F.col("i") * PROBE, F.col("n") - PROBE))
    return cut.select((F.col("item_id") * 1000 + F.col("i")).cast("int").alias("pattern_id"), F.substring("text", start + 1, F.lit(PROBE)).alias("pattern"), F.least(F.lit(PROBE_ERRORS), F.floor(F.col("n") / 10)).cast("int").alias("k"))


@query("approx_contamination")
def approx_contamination(spark, d):
    """Documents with a probe of a benchmark passage within its errors: (item_id, doc_id, probes, ends)."""
    found = approx.search_probes(packed(spark, d, "documents"), probes(spark, d))
    return found.groupBy(F.floor(F.col("pattern_id") / 1000).cast("long").alias("item_id"), F.col("id").alias("doc_id")).agg(F.count_distinct("pattern_id").alias("probes"), F.count(F.lit(1)).alias("ends"))


#: Of `edit_distance_pairs`: keys in a list, tasks for each core.
KEYS, TASKS = 256, 4


@query("edit_distance_pairs", "SELECT a.p_partkey AS a, b.p_partkey AS b, CAST(levenshtein(a.p_name, b.p_name) AS INTEGER) AS distance FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.p_partkey < b.p_partkey")
def edit_distance_pairs(spark, d):
    """Distances of the whole names of parts of one brand and size: measured for two names of a brand and size, then told of all pairs of their parts.

    The result grows with the square of a brand and size, which the input's bytes do not tell: the number of tasks is given, else few of them would make
    all pairs. Keys of a name are ordered and cut into lists of `KEYS`; a task holds the pairs of two lists at a time, however many parts share a name.
    """
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), TASKS * spark.sparkContext.defaultParallelism)
    named = table(spark, d, "part").where("p_brand is not null and p_size is not null").repartition(parts, "p_brand", "p_size").groupBy("p_brand", "p_size", "p_name").agg(F.sort_array(F.collect_list("p_partkey")).alias("keys"))
    lists = F.transform(F.sequence(F.lit(0), F.floor((F.size("keys") - 1) / KEYS).cast("int")), lambda i: F.slice("keys", i * KEYS + 1, KEYS))
    listed = named.where(F.size("keys") > 0).select("p_brand", "p_size", "p_name", F.explode(lists).alias("keys"))
    a, b = (listed.select(F.col("p_name").alias(f"n{x}"), F.col("p_brand").alias(f"b{x}"), F.col("p_size").alias(f"s{x}"), F.col("keys").alias(f"k{x}")) for x in "ab")
    met = a.join(b.hint("merge"), (F.col("ba") == F.col("bb")) & (F.col("sa") == F.col("sb")) & (F.get("ka", F.lit(0)) < F.element_at("kb", -1)))
    told = met.select("ka", "kb", F.levenshtein("na", "nb").alias("distance"))
    return told.select(F.explode("ka").alias("a"), "kb", "distance").select("a", F.explode("kb").alias("b"), "distance").where("a < b")


@query("windows_equal_substrings", "SELECT CAST(NULL AS BIGINT) AS id, 0 AS elem_no WHERE false")
def windows_equal_substrings(spark, d):
    """Elements whose windows, read by references, differ from substrings of the text: none."""
    p = packed(spark, d, "conversations")
    read = windows.windows(p, 6, 1, 2)
    plain = windows.windows_of_text(read.select("id", "block_no", "elem_no", "u", "l"), texts(spark, d, "conversations"), 6, 1)
    return read.select("id", "elem_no", "rpre", "rsuf").exceptAll(plain.select("id", "elem_no", "rpre", "rsuf")).select("id", "elem_no")


# ---- regular expressions -------------------------------------------------------------------------------------------
def rx(name: str, expression: str, **options):
    return lambda spark, d: regex.search(packed(spark, d, name), expression, **options)


_FIG4 = O.regex(O.CONVERSATIONS, EXPRESSION, 3)
query("regex_fig4_docs", O.words(O.DOCUMENTS, ["ban", "nan"]))(rx("documents", EXPRESSION))
query("regex_conversations", _FIG4)(rx("conversations", EXPRESSION))
query("regex_plain", _FIG4)(lambda spark, d: regex.match_text(texts(spark, d, "conversations"), "id", "text", EXPRESSION))
query("regex_plain_words", _FIG4)(lambda spark, d: regex.match_text(texts(spark, d, "conversations"), "id", "text", EXPRESSION, bitset="words"))
query("regex_union_concat", O.regex(O.BENCHMARK, "th(e|at|is)", 4))(rx("benchmark", "th(e|at|is)"))
query("regex_star", O.regex(O.BENCHMARK, "e(r|n)*t", None))(rx("benchmark", "e(r|n)*t"))
query("regex_nested_star", O.regex(O.PARTS, "(e(r)*)*d", None))(rx("part", "(e(r)*)*d"))
query("regex_nullable", O.regex(O.PARTS, "l(l)*", None))(rx("part", "l*"))
query("regex_classes", O.regex(O.CONVERSATIONS, "[0-9]{2,4}|[A-Z][a-z]{3}", 4))(rx("conversations", "[0-9]{2,4}|[A-Z][a-z]{3}"))
for _tau, _label in ((1, "1"), (4, "4"), (16, "16"), (1 << 30, "n")):
    query(f"regex_tau_{_label}", _FIG4)(rx("conversations", EXPRESSION, tau=_tau))
query("regex_preset_linear", _FIG4)(rx("conversations", EXPRESSION, preset="linear"))
for _o, _vs in (("bitset", ("int", "words", "set")), ("merge", ("heap", "bitmap", "set")), ("dup_policy", ("paper", "split"))):
    for _v in _vs:
        query(f"regex_{'dup' if _o == 'dup_policy' else _o}_{_v}", _FIG4)(rx("conversations", EXPRESSION, method="walk", **{_o: _v}))
query("regex_dictionary_hash", _FIG4)(rx("conversations", EXPRESSION, dictionary="hash"))
query("regex_ilc", _FIG4)(lambda spark, d: regex.search(packed(spark, d, "conversations", "implicit"), EXPRESSION))
query("regex_ilc_walk", _FIG4)(lambda spark, d: regex.search(packed(spark, d, "conversations", "implicit"), EXPRESSION, method="walk"))
query("regex_walk", _FIG4)(rx("conversations", EXPRESSION, method="walk"))
_RX = [(1, EXPRESSION), (2, "th(e|at)")]
query("regex_many", f"SELECT id, 1 AS pattern_id, end_pos FROM ({O.regex(O.CONVERSATIONS, EXPRESSION, 3)}) UNION ALL SELECT id, 2, end_pos FROM ({O.regex(O.CONVERSATIONS, 'th(e|at)', 4)})")(lambda spark, d: regex.search_many(packed(spark, d, "conversations"), _RX))
query("regex_accepts", "SELECT p_partkey AS id, regexp_full_match(p_type, '(STANDARD|SMALL|MEDIUM|LARGE|ECONOMY|PROMO).*(TIN|STEEL)') AS accepted FROM part")(lambda spark, d: regex.accepts(table(spark, d, "part"), "p_partkey", "p_type", "(STANDARD|SMALL|MEDIUM|LARGE|ECONOMY|PROMO).*(TIN|STEEL)"))
query("regex_accepts_urls", "SELECT page_id AS id, regexp_full_match(url, 'https?://[a-z.]+/.*') AS accepted FROM pages")(lambda spark, d: regex.accepts(table(spark, d, "pages"), "page_id", "url", "https?://[a-z.]+/.*"))
query("regex_urls", O.regex(O.URLS, "/(en|de|fr|es)/[0-9]", 5))(rx("url", "/(en|de|fr|es)/[0-9]"))
query("regex_html_tags", O.words(O.HTML, [f"<{s}{t}>" for s in ("", "/") for t in ("p", "div", "span")]))(rx("html", "</?(p|div|span)>"))
query("regex_event_funnel", O.regex(O.EVENTS, "vc*p", None))(rx("events", "vc*p"))


# ---- baselines -----------------------------------------------------------------------------------------------------
query("baseline_decompress_approx", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: baseline.decompress_then_approx(packed(spark, d, "conversations"), *CONV))
query("baseline_decompress_regex", _FIG4)(lambda spark, d: baseline.decompress_then_regex(packed(spark, d, "conversations"), EXPRESSION))
query("baseline_full_trie", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: baseline.full_trie_approx(packed(spark, d, "conversations"), *CONV))
query("baseline_kept_cells", "SELECT CAST(NULL AS BIGINT) AS id, CAST(0 AS BIGINT) AS cells WHERE false")(lambda spark, d: baseline.kept_cells(packed(spark, d, "conversations"), *CONV).where("cells > bound").select("id", "cells"))
query("baseline_tau1_regex", _FIG4)(lambda spark, d: baseline.full_trie_regex(packed(spark, d, "conversations"), EXPRESSION))
query("baseline_root_only_exact", O.exact(O.CONVERSATIONS, WORD))(lambda spark, d: baseline.root_only_exact(packed(spark, d, "conversations"), WORD))
query("baseline_exact_implicit", O.exact(O.CONVERSATIONS, WORD))(lambda spark, d: baseline.exact_implicit(packed(spark, d, "conversations", "implicit"), WORD))
query("baseline_exact_documents", O.exact(O.DOCUMENTS, "worthless"))(lambda spark, d: baseline.exact_implicit(packed(spark, d, "documents", "implicit"), "worthless"))
query("baseline_dfa", _FIG4)(lambda spark, d: baseline.position_automaton(packed(spark, d, "conversations"), EXPRESSION))
query("baseline_rlike", "SELECT doc_id AS id FROM documents WHERE regexp_matches(text, '(?s)(b|n)an')")(lambda spark, d: baseline.rlike_documents(table(spark, d, "documents"), "doc_id", "text", EXPRESSION))


# ---- cost and accuracy ---------------------------------------------------------------------------------------------
@query("cost_tau_sweep_approx")
def cost_tau_sweep_approx(spark, d):
    return cost.summary(cost.approx_report(packed(spark, d, "conversations"), *CONV, [1, 4, 16]))


@query("cost_tau_sweep_regex")
def cost_tau_sweep_regex(spark, d):
    return cost.summary(cost.regex_report(packed(spark, d, "conversations"), EXPRESSION, [1, 4, 16]))


_SWEPT = "SELECT tau, CAST((SELECT sum(len(text)) FROM conversations) AS DOUBLE) AS u, CAST(count(*) AS DOUBLE) AS occ FROM ({}), (VALUES (1), (4), (16)) AS t(tau) GROUP BY tau"


@query("cost_sweep_totals_approx", _SWEPT.format(O.approx(O.CONVERSATIONS, *CONV)))
def cost_sweep_totals_approx(spark, d):
    """Characters and matches counted by the walking search, the same at every spacing."""
    return approx.counters(packed(spark, d, "conversations"), *CONV, [1, 4, 16]).groupBy("tau").pivot("counter", ["u", "occ"]).sum("value")


@query("cost_sweep_totals_regex", _SWEPT.format(_FIG4))
def cost_sweep_totals_regex(spark, d):
    return regex.counters(packed(spark, d, "conversations"), EXPRESSION, [1, 4, 16]).groupBy("tau").pivot("counter", ["u", "occ"]).sum("value")


@query("cost_bounds_hold", "SELECT '' AS counter, CAST(NULL AS BIGINT) AS id WHERE false")
def cost_bounds_hold(spark, d):
    """Counters that exceed their bound in some conversation: none."""
    p = packed(spark, d, "conversations")
    return cost.approx_report(p, *CONV, [1, 4, 16]).unionByName(cost.regex_report(p, EXPRESSION, [1, 4, 16])).where("ratio > 1").select("counter", "id")


@query("space_gain")
def space_gain(spark, d):
    return cost.space_gain(packed(spark, d, "documents"), *CONV, EXPRESSION)


@query("accuracy_approx", f"SELECT CAST(count(*) AS BIGINT) AS found, CAST(count(*) AS BIGINT) AS true, CAST(count(*) AS BIGINT) AS both, 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall FROM ({O.approx(O.CONVERSATIONS, *CONV)})")
def accuracy_approx(spark, d):
    t = texts(spark, d, "conversations")
    return cost.agreement(approx.search(packed(spark, d, "conversations"), *CONV, tau=3), approx.native_windows(t, "id", "text", *CONV))


# ---- blocks --------------------------------------------------------------------------------------------------------
query("blocked_approx", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: approx.search(packed(spark, d, "conversations", block_chars=100, halo_chars=16), *CONV))
query("blocked_wide_halo", O.approx(O.CONVERSATIONS, *CONV))(lambda spark, d: approx.search(blocks.widen_halo(packed(spark, d, "conversations", block_chars=50, halo_chars=0), 8), *CONV))
query("blocked_regex", _FIG4)(lambda spark, d: regex.search(packed(spark, d, "conversations", block_chars=100), EXPRESSION))
query("blocked_regex_many", SQL["regex_many"])(lambda spark, d: regex.search_many(packed(spark, d, "conversations", block_chars=100), _RX))
query("blocked_dfa", _FIG4)(lambda spark, d: baseline.position_automaton(packed(spark, d, "conversations", block_chars=100), EXPRESSION))
query("blocked_exact_implicit", O.exact(O.CONVERSATIONS, WORD))(lambda spark, d: baseline.exact_implicit(packed(spark, d, "conversations", "implicit", block_chars=60), WORD))
query("blocked_docs_k2", O.approx_filtered(O.DOCUMENTS, "worthless", 2))(lambda spark, d: approx.search(packed(spark, d, "documents", block_chars=2000), "worthless", 2))
query("blocked_docs_regex", O.words(O.DOCUMENTS, ["ban", "nan"]))(lambda spark, d: regex.search(packed(spark, d, "documents", block_chars=2000), EXPRESSION))
query("blocked_docs_many", " UNION ALL ".join(f"SELECT id, {i} AS pattern_id, end_pos FROM ({O.approx_filtered(O.DOCUMENTS, p, k)})" for i, p, k in ((1, "worthless", 2), (2, "thread", 1))))(lambda spark, d: approx.search_many(packed(spark, d, "documents", block_chars=2000), [(1, "worthless", 2), (2, "thread", 1)]))
query("blocked_docs_exact", O.exact(O.DOCUMENTS, "worthless"))(lambda spark, d: baseline.exact_implicit(packed(spark, d, "documents", "implicit", block_chars=2000), "worthless"))
query("blocked_roundtrip_documents", f"SELECT id, md5(text) AS digest FROM ({O.DOCUMENTS})")(lambda spark, d: codec.decode(packed(spark, d, "documents", block_chars=2000)).select("id", F.md5("text").alias("digest")))


# ---- matches joined with the other tables --------------------------------------------------------------------------
@query("quality_by_match", f"SELECT quality, toxic, CAST(count(*) AS BIGINT) AS docs, CAST(sum({_COUNTED}) AS BIGINT) AS ends FROM documents JOIN labels USING (doc_id) GROUP BY quality, toxic")
def quality_by_match(spark, d):
    found = approx.search(packed(spark, d, "documents"), WORD, 0).groupBy("id").agg(F.count(F.lit(1)).alias("c"))
    labels, docs = table(spark, d, "labels"), table(spark, d, "documents").select("doc_id")
    joined = labels.join(docs, "doc_id").join(found, F.col("doc_id") == F.col("id"), "left")
    return joined.groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("docs"), F.coalesce(F.sum("c"), F.lit(0)).alias("ends"))


_MATCHED_PARTS = f"SELECT DISTINCT id FROM ({O.approx(O.PARTS, 'wigdet', 2)})"


@query(
    "sales_by_part_match",
    f"SELECT r_name, n_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(*) AS lines FROM lineitem JOIN ({_MATCHED_PARTS}) p ON l_partkey = p.id JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
)
def sales_by_part_match(spark, d):
    parts = approx.search(packed(spark, d, "part"), "wigdet", 2).select("id").distinct()
    t = lambda n: table(spark, d, n)
    lines = t("lineitem").join(parts, F.col("l_partkey") == F.col("id")).join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return lines.rollup("r_name", "n_name").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.count(F.lit(1)).alias("lines"))


@query("supplier_anti", f"SELECT s_suppkey FROM supplier WHERE NOT EXISTS (SELECT 1 FROM lineitem JOIN (SELECT DISTINCT id FROM ({O.approx(O.PARTS, 'large wigdet', 2)})) p ON l_partkey = p.id WHERE l_suppkey = s_suppkey AND l_quantity = 50)")
def supplier_anti(spark, d):
    """Suppliers that sold none of the matched parts fifty at a time."""
    parts = approx.search(packed(spark, d, "part"), "large wigdet", 2).select("id").distinct()
    sold = table(spark, d, "lineitem").where("l_quantity = 50").join(parts, F.col("l_partkey") == F.col("id"), "left_semi").select("l_suppkey")
    return table(spark, d, "supplier").join(sold, F.col("s_suppkey") == F.col("l_suppkey"), "left_anti").select("s_suppkey")


@query("embeddings_passthrough", "SELECT vec_id, label, CAST(len(embedding) AS INTEGER) AS dims FROM embeddings")
def embeddings_passthrough(spark, d):
    return table(spark, d, "embeddings").select("vec_id", "label", F.size("embedding").alias("dims"))



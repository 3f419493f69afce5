"""Queries over the operators around the searches: sources, joins, aggregates, windows, set operations, functions, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from packedmatch import oracles as O
from packedmatch.functions import sql as S
from packedmatch.operators import approx, blocks, codec, regex, trie
from packedmatch.session import shared_dir
from packedmatch.sources import packed as container
from packedmatch.sources import tables
from packedmatch.sources.tables import table
from packedmatch.streaming import carry

_M = O.approx(O.CONVERSATIONS, "thread", 1)
_DONE = False


def _folder(spark, name: str) -> str:
    return f"{shared_dir(spark)}/packedmatch-{name}-{uuid.uuid4().hex}"


def register(query) -> None:
    global _DONE
    if _DONE:
        return
    _DONE = True
    from packedmatch.workloads import packed, texts

    def matches(spark, d):
        return approx.search(packed(spark, d, "conversations"), "thread", 1)

    def small(spark, d):
        return approx.search(packed(spark, d, "benchmark"), "ation", 1)

    def tokens(spark, d):
        return codec.running_starts(trie.token_lengths(packed(spark, d, "benchmark")))

    small_sql = O.approx(O.BENCHMARK, "ation", 1)
    elc = O.parse(O.BENCHMARK)
    inside = elc.replace("WITH RECURSIVE", f"WITH RECURSIVE m AS ({small_sql}),", 1)

    # ---- scans and sources
    @query("op_scan_projection_filter", "SELECT doc_id, CASE WHEN n_chars < 1000 THEN 'short' WHEN n_chars BETWEEN 1000 AND 5000 THEN 'middle' ELSE 'long' END AS size FROM documents WHERE lang IN ('en', 'fr') AND text IS NOT NULL AND n_chars BETWEEN 100 AND 20000")
    def op_scan(spark, d):
        kept = table(spark, d, "documents").where(F.col("lang").isin("en", "fr") & F.col("text").isNotNull() & F.col("n_chars").between(100, 20000))
        return kept.select("doc_id", F.when(F.col("n_chars") < 1000, "short").when(F.col("n_chars").between(1000, 5000), "middle").otherwise("long").alias("size"))

    @query("op_packed_container_roundtrip", "SELECT item_id AS id, text FROM benchmark")
    def op_container(spark, d):
        container.register(spark)
        path = _folder(spark, "container")
        packed(spark, d, "benchmark").write.format("packedtext").mode("append").save(path)
        return codec.decode(spark.read.format("packedtext").load(path))

    @query("op_packed_container_search", small_sql)
    def op_container_search(spark, d):
        container.register(spark)
        path = _folder(spark, "container")
        packed(spark, d, "benchmark", block_chars=40).write.format("packedtext").mode("append").save(path)
        return approx.search(spark.read.format("packedtext").load(path), "ation", 1)

    @query("op_csv_json_orc_roundtrip", f"SELECT kind, CAST(count(*) AS BIGINT) AS n, CAST(sum(end_pos) AS BIGINT) AS s FROM ({_M}) JOIN (VALUES ('csv'), ('json'), ('orc')) AS k(kind) ON true GROUP BY kind")
    def op_files(spark, d):
        out, found = None, matches(spark, d)
        for kind in ("csv", "json", "orc"):
            path = _folder(spark, kind)
            tables.write_matches(found, path, None, kind)
            back = tables.read_texts(spark, path, kind, "id long, end_pos long" if kind != "orc" else None)
            row = back.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"), F.sum("end_pos").alias("s"))
            out = row if out is None else out.unionByName(row)
        return out

    query("op_block_skip_equivalence", _M)(lambda spark, d: approx.search(packed(spark, d, "conversations", block_chars=200), "thread", 1, skip=True))
    query("op_block_no_skip", _M)(lambda spark, d: approx.search(packed(spark, d, "conversations", block_chars=200), "thread", 1, skip=False))

    # ---- joins
    @query("op_broadcast_join_roles", f"SELECT role, CAST(count(*) AS BIGINT) AS ends FROM ({_M}) m JOIN conversations c ON m.id = c.conv_id * 1000 + c.turn GROUP BY role")
    def op_broadcast(spark, d):
        c = table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("cid"), "role")
        m = matches(spark, d)
        return m.join(c, m["id"] == c["cid"]).groupBy("role").agg(F.count(F.lit(1)).alias("ends"))

    @query("op_broadcast_join_labels", "SELECT doc_id, lang, quality, toxic FROM documents LEFT JOIN labels USING (doc_id)")
    def op_labels(spark, d):
        return table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels"), "doc_id", "left").select("doc_id", "lang", "quality", "toxic")

    @query("op_sort_merge_join", f"SELECT m.id, end_pos, role FROM ({_M}) m JOIN conversations c ON m.id = c.conv_id * 1000 + c.turn")
    def op_merge(spark, d):
        c = table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "role")
        return matches(spark, d).hint("merge").join(c, "id").select("id", "end_pos", "role")

    @query("op_shuffle_hash_join", f"SELECT o_orderkey, p.id FROM orders JOIN (SELECT DISTINCT id FROM ({O.approx(O.CUSTOMERS, 'r#00001', 1)})) p ON o_custkey = p.id")
    def op_hash(spark, d):
        c = approx.search(packed(spark, d, "customer"), "r#00001", 1).select("id").distinct()
        return table(spark, d, "orders").join(c.hint("shuffle_hash"), F.col("o_custkey") == F.col("id")).select("o_orderkey", "id")

    @query("op_theta_join_patterns", "SELECT k, CAST(count(*) AS BIGINT) AS n FROM part JOIN (VALUES (8, 1), (12, 2), (20, 3)) AS p(m, k) ON len(p_name) >= m - k GROUP BY k")
    def op_theta(spark, d):
        p = spark.createDataFrame([(8, 1), (12, 2), (20, 3)], "m int, k int")
        return table(spark, d, "part").join(F.broadcast(p), F.length("p_name") >= F.col("m") - F.col("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))

    in_phrase = inside + "SELECT m.id, end_pos, e AS elem_no FROM m JOIN elc ON m.id = elc.id AND end_pos BETWEEN u AND u + l - 1"
    query("op_range_join_phrase", in_phrase)(lambda spark, d: blocks.phrase_by_range(small(spark, d), tokens(spark, d)))
    query("op_asof_phrase", in_phrase)(lambda spark, d: blocks.phrase_of_position(small(spark, d), tokens(spark, d)))

    @query("op_asof_events", "SELECT p.event_id, max_by(v.event_id, (v.ts, v.event_id)) AS view_id FROM events p LEFT JOIN events v ON p.user_id = v.user_id AND v.event_type = 'view' AND (v.ts < p.ts OR v.ts = p.ts AND v.event_id < p.event_id) WHERE p.event_type = 'purchase' GROUP BY p.event_id")
    def op_asof(spark, d):
        w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
        e = table(spark, d, "events").withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
        return e.where("event_type = 'purchase'").select("event_id", "view_id")

    @query("op_interval_join_events", "SELECT c.event_id AS click_id, e.event_id AS error_id FROM events c JOIN events e ON c.user_id = e.user_id AND c.event_type = 'click' AND e.event_type = 'error' AND e.ts >= c.ts AND e.ts <= c.ts + INTERVAL 1 HOUR")
    def op_interval(spark, d):
        e = table(spark, d, "events")
        hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(3_600_000_000))
        c = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("ct"), F.explode(F.array(hour, hour + 1)).alias("ch"))
        x = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", "ts", hour.alias("h"))
        return c.join(x, (F.col("cu") == F.col("user_id")) & (F.col("ch") == F.col("h")) & (F.col("ts") >= F.col("ct")) & (F.col("ts") <= F.col("ct") + F.expr("interval 1 hour"))).select("click_id", "error_id")

    @query("op_semi_docs_with_match", "SELECT doc_id FROM documents WHERE contains(text, 'worthless')")
    def op_semi(spark, d):
        return table(spark, d, "documents").join(approx.search(packed(spark, d, "documents"), "worthless", 0), F.col("doc_id") == F.col("id"), "left_semi").select("doc_id")

    @query("op_anti_docs_without_match", "SELECT doc_id FROM documents WHERE NOT contains(text, 'worthless')")
    def op_anti(spark, d):
        return table(spark, d, "documents").join(approx.search(packed(spark, d, "documents"), "worthless", 0), F.col("doc_id") == F.col("id"), "left_anti").select("doc_id")

    @query("op_self_join_parent", elc + "SELECT a.id, a.e AS elem_no, b.label AS parent_label FROM elc a JOIN elc b ON a.id = b.id AND a.ref = b.e")
    def op_parent(spark, d):
        e = codec.elements(packed(spark, d, "benchmark"))
        a, b = e.alias("a"), e.alias("b")
        return a.join(b, (F.col("a.id") == F.col("b.id")) & (F.col("a.ref") == F.col("b.elem_no"))).select(F.col("a.id").alias("id"), F.col("a.elem_no").alias("elem_no"), F.col("b.label").alias("parent_label"))

    @query("op_lateral_udtf", small_sql)
    def op_lateral(spark, d):
        S.register(spark)
        table(spark, d, "benchmark").select("item_id", S.pack("text").alias("packed")).createOrReplaceTempView("packedmatch_items")
        return spark.sql("SELECT i.item_id AS id, m.end_pos FROM packedmatch_items i, LATERAL approx_matches(i.packed, 'ation', 1, 4) m")

    # ---- aggregates
    query("op_agg_partial_final", f"SELECT id, CAST(count(*) AS BIGINT) AS n, min(end_pos) AS first, max(end_pos) AS last, avg(end_pos) AS mean FROM ({_M}) GROUP BY id")(lambda spark, d: matches(spark, d).groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.min("end_pos").alias("first"), F.max("end_pos").alias("last"), F.avg("end_pos").alias("mean")))
    query("op_agg_distinct", f"SELECT CAST(count(DISTINCT id) AS BIGINT) AS texts FROM ({_M})")(lambda spark, d: matches(spark, d).agg(F.count_distinct("id").alias("texts")))
    query("op_agg_having", f"SELECT id, CAST(count(*) AS BIGINT) AS n FROM ({_M}) GROUP BY id HAVING count(*) >= 2")(lambda spark, d: matches(spark, d).groupBy("id").agg(F.count(F.lit(1)).alias("n")).where("n >= 2"))
    query("op_cube_lang_source", "SELECT lang, source, CAST(sum(n_chars) AS BIGINT) AS chars, count(*) AS docs FROM documents GROUP BY CUBE (lang, source)")(lambda spark, d: table(spark, d, "documents").cube("lang", "source").agg(F.sum("n_chars").alias("chars"), F.count(F.lit(1)).alias("docs")))

    @query("op_rollup_region_nation", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
    def op_rollup(spark, d):
        j = table(spark, d, "customer").join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
        return j.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))

    @query("op_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
    def op_sets(spark, d):
        table(spark, d, "documents").createOrReplaceTempView("packedmatch_documents")
        return spark.sql("SELECT lang, source, count(*) AS n FROM packedmatch_documents GROUP BY GROUPING SETS ((lang), (source), ())")

    by_k = " UNION ALL ".join(f"({O.approx(O.CONVERSATIONS, 'thread', k, f'id, {k} AS k')})" for k in (0, 1, 2))

    @query("op_pivot_k", f"SELECT id, count(*) FILTER (k = 0) AS k0, count(*) FILTER (k = 1) AS k1, count(*) FILTER (k = 2) AS k2 FROM ({by_k}) GROUP BY id")
    def op_pivot(spark, d):
        found = approx.search_many(packed(spark, d, "conversations"), [(k, "thread", k) for k in (0, 1, 2)])
        wide = found.groupBy("id").pivot("pattern_id", [0, 1, 2]).agg(F.count(F.lit(1)))
        return wide.select("id", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"k{k}") for k in (0, 1, 2)])

    @query("op_collect_positions", f"SELECT id, string_agg(CAST(end_pos AS VARCHAR), ',' ORDER BY end_pos) AS ends FROM ({_M}) GROUP BY id")
    def op_collect(spark, d):
        return matches(spark, d).groupBy("id").agg(F.array_join(F.array_sort(F.collect_list("end_pos")).cast("array<string>"), ",").alias("ends"))

    @query("op_exact_distinct_phrases", elc + "SELECT CAST(count(DISTINCT phrase) AS BIGINT) AS phrases FROM elc")
    def op_distinct(spark, d):
        return trie.phrases(packed(spark, d, "benchmark")).agg(F.count_distinct("phrase").alias("phrases"))

    @query("op_approx_distinct_phrases")
    def op_sketch(spark, d):
        p = trie.phrases(packed(spark, d, "benchmark"))
        return p.agg(F.approx_count_distinct("phrase").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("phrase")).alias("sketch"))

    @query("op_quantiles_phrase_len", elc + "SELECT CAST(quantile_disc(l, 0.5) AS INTEGER) AS median, CAST(max(l) AS INTEGER) AS longest FROM elc")
    def op_quantile(spark, d):
        return trie.token_lengths(packed(spark, d, "benchmark")).agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY l)").cast("int").alias("median"), F.max("l").alias("longest"))

    # ---- windows, sorts, sets
    @query("op_window_rank", f"SELECT id, CAST(n AS BIGINT) AS n, CAST(rank() OVER (ORDER BY n DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (ORDER BY n DESC) AS INTEGER) AS dr FROM (SELECT id, count(*) AS n FROM ({_M}) GROUP BY id)")
    def op_rank(spark, d):
        # ranks of the different counts, of which there are few, then of the texts that have them: no window over all texts
        n = matches(spark, d).groupBy("id").agg(F.count(F.lit(1)).alias("n"))
        higher = Window.orderBy(F.desc("n")).rowsBetween(Window.unboundedPreceding, -1)
        ranks = n.groupBy("n").agg(F.count(F.lit(1)).alias("c")).select("n", (F.coalesce(F.sum("c").over(higher), F.lit(0)) + 1).cast("int").alias("r"), F.dense_rank().over(Window.orderBy(F.desc("n"))).alias("dr"))
        return n.join(ranks, "n").select("id", "n", "r", "dr")

    @query("op_window_lag_gap", f"SELECT id, end_pos, end_pos - lag(end_pos) OVER (PARTITION BY id ORDER BY end_pos) AS gap FROM ({_M})")
    def op_gap(spark, d):
        return matches(spark, d).withColumn("gap", F.col("end_pos") - F.lag("end_pos").over(Window.partitionBy("id").orderBy("end_pos")))

    query("op_window_running_u", elc + "SELECT id, e AS elem_no, u FROM elc")(lambda spark, d: tokens(spark, d).select("id", "elem_no", "u"))

    @query("op_window_range_100", f"SELECT id, end_pos, count(*) OVER (PARTITION BY id ORDER BY end_pos RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS near FROM ({_M})")
    def op_range(spark, d):
        return matches(spark, d).withColumn("near", F.count(F.lit(1)).over(Window.partitionBy("id").orderBy("end_pos").rangeBetween(-100, 0)))

    query("op_topk", f"SELECT id, end_pos FROM ({_M}) ORDER BY end_pos DESC, id LIMIT 5")(lambda spark, d: matches(spark, d).orderBy(F.desc("end_pos"), "id").limit(5))

    @query("op_topk_per_lang", "SELECT lang, doc_id, n_chars FROM documents QUALIFY row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) <= 3")
    def op_topk_lang(spark, d):
        w = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
        return table(spark, d, "documents").withColumn("r", F.row_number().over(w)).where("r <= 3").select("lang", "doc_id", "n_chars")

    query("op_limit_sorted", f"SELECT id, end_pos FROM ({_M}) ORDER BY id, end_pos LIMIT 10")(lambda spark, d: matches(spark, d).orderBy("id", "end_pos").limit(10))

    @query("op_union_internal_overlap", small_sql)
    def op_union(spark, d):
        c = approx.search(packed(spark, d, "benchmark"), "ation", 1, classify=True)
        return c.where("is_internal").select("id", "end_pos").unionByName(c.where("is_overlap").select("id", "end_pos")).dropDuplicates()

    query("op_intersect_engines", small_sql)(lambda spark, d: approx.search(packed(spark, d, "benchmark"), "ation", 1, engine="column", method="walk").intersect(approx.search(packed(spark, d, "benchmark"), "ation", 1, engine="filter", method="walk")))
    query("op_except_engines", "SELECT CAST(NULL AS BIGINT) AS id, CAST(NULL AS BIGINT) AS end_pos WHERE false")(lambda spark, d: approx.search(packed(spark, d, "benchmark"), "ation", 1, engine="diagonal", method="walk").exceptAll(small(spark, d)))

    # ---- scalar functions
    @query("op_string_fns", "SELECT doc_id, substr(text, 1, 5) AS head, reverse(substr(text, 1, 5)) AS back, len(text) AS n, instr(text, 'the') AS at, lower(lang) || '-' || source AS tag FROM documents")
    def op_strings(spark, d):
        return table(spark, d, "documents").select("doc_id", F.substring("text", 1, 5).alias("head"), F.reverse(F.substring("text", 1, 5)).alias("back"), F.length("text").cast("long").alias("n"), F.instr("text", "the").cast("long").alias("at"), F.concat(F.lower("lang"), F.lit("-"), F.col("source")).alias("tag"))

    @query("op_array_fns", "SELECT item_id, len(string_split(text, ' ')) AS words, list_aggregate(list_transform(string_split(text, ' '), lambda x: len(x)), 'sum')::BIGINT AS chars, string_split(text, ' ')[2] AS second FROM benchmark")
    def op_arrays(spark, d):
        w = F.split("text", " ")
        return table(spark, d, "benchmark").select("item_id", F.size(w).cast("long").alias("words"), F.aggregate(F.transform(w, F.length), F.lit(0), lambda a, x: a + x).cast("long").alias("chars"), F.get(w, F.lit(1)).alias("second"))

    @query("op_map_fns", "SELECT p_partkey, map_extract(MAP {p_brand: p_size}, p_brand)[1] AS size, 1 AS n FROM part")
    def op_maps(spark, d):
        m = F.map_concat(F.create_map("p_brand", "p_size"), F.create_map(F.lit("x"), F.lit(0)))
        return table(spark, d, "part").select("p_partkey", F.element_at(m, F.col("p_brand")).alias("size"), (F.size(F.map_keys(m)) - 1).alias("n"))

    @query("op_math_bit_fns", "SELECT p_partkey, CAST(ceil(log2(p_partkey + 1)) AS BIGINT) AS bits, CAST(bit_count(p_partkey) AS INTEGER) AS ones, p_partkey & 7 AS low, p_partkey | 8 AS with8, p_partkey << 2 AS four FROM part")
    def op_math(spark, d):
        k = F.col("p_partkey")
        return table(spark, d, "part").select("p_partkey", F.ceil(F.log2(k + 1)).alias("bits"), F.bit_count(k).alias("ones"), k.bitwiseAND(F.lit(7)).alias("low"), k.bitwiseOR(F.lit(8)).alias("with8"), F.shiftleft(k, 2).alias("four"))

    @query("op_date_fns", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")
    def op_dates(spark, d):
        return table(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"))

    query("op_json_props", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")))

    # ---- subqueries
    @query("op_subquery_scalar", "SELECT item_id FROM benchmark WHERE len(text) > (SELECT avg(len(text)) FROM benchmark)")
    def op_scalar(spark, d):
        table(spark, d, "benchmark").createOrReplaceTempView("packedmatch_benchmark")
        return spark.sql("SELECT item_id FROM packedmatch_benchmark WHERE length(text) > (SELECT avg(length(text)) FROM packedmatch_benchmark)")

    @query("op_subquery_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
    def op_exists(spark, d):
        table(spark, d, "customer").createOrReplaceTempView("packedmatch_customer")
        table(spark, d, "orders").createOrReplaceTempView("packedmatch_orders")
        return spark.sql("SELECT c_custkey FROM packedmatch_customer WHERE EXISTS (SELECT 1 FROM packedmatch_orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")

    @query("op_cte_recursive_ancestors", elc + "SELECT id, e AS elem_no, CAST(l AS INTEGER) AS steps FROM elc")
    def op_cte(spark, d):
        codec.elements(packed(spark, d, "benchmark")).createOrReplaceTempView("packedmatch_elements")
        return spark.sql("""WITH RECURSIVE up(id, elem_no, at, steps) AS (
            SELECT id, elem_no, ref, 1 FROM packedmatch_elements
            UNION ALL SELECT u.id, u.elem_no, e.ref, u.steps + 1 FROM up u JOIN packedmatch_elements e ON u.id = e.id AND u.at = e.elem_no)
            SELECT id, elem_no, max(steps) AS steps FROM up GROUP BY id, elem_no""")

    # ---- user functions
    query("op_udf_pack_unpack", f"SELECT id, md5(text) AS digest FROM ({O.CONVERSATIONS})")(lambda spark, d: _shipped(spark, texts(spark, d, "conversations")).select("id", F.md5(S.unpack(S.pack("text"))).alias("digest")))

    @query("op_udaf_pack_agg", "SELECT conv_id, md5(string_agg(text, '' ORDER BY turn, text)) AS digest FROM conversations GROUP BY conv_id")
    def op_pack_agg(spark, d):
        c = _shipped(spark, table(spark, d, "conversations"))
        return S.pack_agg(c, "conv_id", "text", "turn").select("conv_id", F.md5(S.unpack("packed")).alias("digest"))

    @query("op_udtf_elements", elc + "SELECT id, e AS elem_no, ref, label, u, CAST(l AS INTEGER) AS l FROM elc")
    def op_elements(spark, d):
        S.register(spark)
        table(spark, d, "benchmark").select("item_id", S.pack("text").alias("packed")).createOrReplaceTempView("packedmatch_items")
        return spark.sql("SELECT i.item_id AS id, e.* FROM packedmatch_items i, LATERAL packed_elements(i.packed) e")

    @query("op_udtf_phrases", elc + "SELECT id, e AS elem_no, phrase FROM elc")
    def op_phrases(spark, d):
        S.register(spark)
        table(spark, d, "benchmark").select("item_id", S.pack("text").alias("packed")).createOrReplaceTempView("packedmatch_items")
        return spark.sql("SELECT i.item_id AS id, e.* FROM packedmatch_items i, LATERAL packed_phrases(i.packed) e")

    @query("op_udtf_regex", O.regex(O.BENCHMARK, "(b|n)an", 3))
    def op_regex_udtf(spark, d):
        S.register(spark)
        table(spark, d, "benchmark").select("item_id", S.pack("text").alias("packed")).createOrReplaceTempView("packedmatch_items")
        return spark.sql("SELECT i.item_id AS id, m.end_pos FROM packedmatch_items i, LATERAL regex_matches(i.packed, '(b|n)an', 4) m")

    @query("op_sql_functions", f"SELECT b.item_id AS id, CAST(coalesce(n, 0) AS BIGINT) AS ends FROM benchmark b LEFT JOIN (SELECT id, count(*) AS n FROM ({small_sql}) GROUP BY id) m ON b.item_id = m.id")
    def op_functions(spark, d):
        S.register(spark)
        table(spark, d, "benchmark").createOrReplaceTempView("packedmatch_benchmark")
        return spark.sql("SELECT item_id AS id, count_approx(pack(text), 'ation', 1) AS ends FROM packedmatch_benchmark")

    query("op_contains_native", f"SELECT DISTINCT id FROM ({small_sql})")(lambda spark, d: texts(spark, d, "benchmark").where(approx.contains_approx(F.col("text"), "ation", 1)).select("id"))

    # ---- streams: a file a micro-batch, in order of time, so that state is carried from one to the next
    def stream(spark, d, name, late=False):
        order = ["ts", "event_id"] if name == "events" else ["turn", "conv_id"]
        folder = _in_order(spark, f"{d}/{name}.parquet", name, order, late)
        # event time is a timestamp with a zone: the session's
        cast = {"ts": F.col("ts").cast("timestamp")} if name == "events" else {}
        return spark.readStream.schema(spark.read.parquet(folder).schema).option("maxFilesPerTrigger", 1).parquet(folder).withColumns(cast)

    def ran(spark, df, mode="append"):
        return carry.run_to_end(df, _folder(spark, "stream"), mode)

    @query("stream_approx_conversations", O.approx("SELECT conv_id AS id, string_agg(text, '' ORDER BY turn, text) AS text FROM conversations GROUP BY conv_id", "thread", 1, "id AS conv_id, j AS end_pos"))
    def stream_approx(spark, d):
        return ran(spark, carry.approx_stream(stream(spark, d, "conversations"), "conv_id", "text", ["turn", "text"], "thread", 1))

    funnel = O.regex(O.EVENTS, "vc*p", None).replace("SELECT id, j AS end_pos", "SELECT id AS user_id, j AS end_pos", 1)

    @query("stream_regex_events", funnel)
    def stream_regex(spark, d):
        e = stream(spark, d, "events").withColumn("m", F.substring("event_type", 1, 1))
        return ran(spark, carry.regex_stream(e, "user_id", "m", ["ts", "event_id"], "vc*p"))

    @query("op_stream_tumbling", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M') AS w, event_type, count(*) AS n FROM events GROUP BY 1, 2")
    def tumbling(spark, d):
        out = ran(spark, carry.window_counts(stream(spark, d, "events"), "ts", "1 hour", by=["event_type"]), "complete")
        return out.select(F.date_format("w_start", "yyyy-MM-dd HH:mm").alias("w"), "event_type", "n")

    @query("op_stream_sliding", "SELECT strftime(w, '%Y-%m-%d %H:%M') AS w, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 1 HOUR, ts), time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR]) AS w FROM events) GROUP BY 1")
    def sliding(spark, d):
        return ran(spark, carry.window_counts(stream(spark, d, "events"), "ts", "2 hours", "1 hour"), "complete").select(F.date_format("w_start", "yyyy-MM-dd HH:mm").alias("w"), "n")

    @query("op_stream_session", "SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events) WHERE p IS NULL OR ts - p > INTERVAL 30 MINUTE GROUP BY user_id")
    def session(spark, d):
        out = ran(spark, carry.window_counts(stream(spark, d, "events"), "ts", "", gap="30 minutes", by=["user_id"]), "complete")
        return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))

    @query("op_stream_dedup", "SELECT CAST(count(DISTINCT event_id) AS BIGINT) AS n FROM events")
    def dedup(spark, d):
        e = stream(spark, d, "events")
        twice = e.unionByName(e).withWatermark("ts", "60 days")
        return ran(spark, twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id")).agg(F.count(F.lit(1)).alias("n"))

    @query("op_stream_static_join", "SELECT event_id, w FROM events JOIN (VALUES ('purchase', 3), ('click', 1)) AS x(t, w) ON event_type = t")
    def static(spark, d):
        weights = spark.createDataFrame([("purchase", 3), ("click", 1)], "t string, w int")
        return ran(spark, stream(spark, d, "events").join(F.broadcast(weights), F.col("event_type") == F.col("t")).select("event_id", "w"))

    @query("op_stream_watermark_late", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M') AS w, count(*) AS n FROM events GROUP BY 1, time_bucket(INTERVAL 1 HOUR, ts) HAVING time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events)")
    def late(spark, d):
        """Windows closed by the watermark; the first day's events come again at the end, and are late."""
        out = ran(spark, carry.window_counts(stream(spark, d, "events", late=True), "ts", "1 hour", late="2 hours"))
        return out.select(F.date_format("w_start", "yyyy-MM-dd HH:mm").alias("w"), "n")

    @query("op_stream_stateful_carry", O.many("SELECT conv_id AS id, string_agg(text, '' ORDER BY turn, text) AS text FROM conversations GROUP BY conv_id", [(1, "thread", 1), (2, "ation", 0)]))
    def stateful(spark, d):
        """Two searches with state of their own over the same stream of turns."""
        out = None
        for i, p, k in ((1, "thread", 1), (2, "ation", 0)):
            found = ran(spark, carry.approx_stream(stream(spark, d, "conversations"), "conv_id", "text", ["turn", "text"], p, k))
            found = found.select(F.col("conv_id").alias("id"), F.lit(i).alias("pattern_id"), "end_pos")
            out = found if out is None else out.unionByName(found)
        return out

    query("regex_decomposed_blocks", O.regex(O.BENCHMARK, "(b|n)an", 3))(lambda spark, d: regex.search(packed(spark, d, "benchmark", block_chars=7), "(b|n)an"))


def _shipped(spark, df):
    from packedmatch.session import ensure_shipped

    ensure_shipped(spark)
    return df


def _in_order(spark, path: str, name: str, order: list[str], late: bool, files: int = 4) -> str:
    """A table as files that follow each other in `order`, also by their times, by which a stream takes them; `late` adds one that repeats the first."""
    folder = _folder(spark, f"stream-{name}")
    rows = spark.read.parquet(path)
    rows.repartitionByRange(files, *order).sortWithinPartitions(*order).write.parquet(folder)
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(folder)
    fs = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def parts():
        return sorted((s.getPath() for s in fs.listStatus(target) if s.getPath().getName().startswith("part-")), key=lambda p: p.getName())

    held = parts()
    if late and len(held) > 1:
        spark.read.parquet(held[0].toString()).coalesce(1).write.mode("append").parquet(folder)
        names = {p.getName() for p in held}
        held += [p for p in parts() if p.getName() not in names]
    latest = fs.getFileStatus(held[-1]).getModificationTime()
    for i, p in enumerate(held):
        fs.setTimes(p, latest - 10_000 * (len(held) - i), -1)
    return folder

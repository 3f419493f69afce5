"""The training-data operators against brute force, exact round trips and held-out accuracy, with the odd cases of their tables."""

import collections
import hashlib
import random
import zlib

import numpy as np
from packedmatch import _tokenizer_assets
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F
from pyspark.sql import types as T

import corpus_pipeline
from tests.llm.test_whole_jobs import plain_kept
from packedmatch.llm import ann, decontaminate, langid, mixing, near_dedup, sharding, simple8b, spans, tokens, toxicity, warc
from packedmatch.llm import entry as registered

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [
    (1, None, None, None, None),
    (2, "", "en", "a", 0),
    (3, " \n\t ", "en", "a", 4),
    (4, "one", "en", None, 3),
    (5, "One two THREE four five six seven eight nine ten eleven twelve thirteen fourteen", "en", "a", 80),
    (6, "one two three four five six seven eight nine ten eleven twelve thirteen fourteen", "en", "b", 80),
    (7, "word " * 30_000, "en", "a", 150_000),
    (8, "das ist ein Satz über Äpfel 123 <|endoftext|> und 中文  doppelt \n neu", "de", "b", 60),
    (8, "das ist ein Satz über Äpfel 123 <|endoftext|> und 中文  doppelt \n neu", "de", "b", 60),
    (None, "no id here", "en", "a", 10),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS).withColumn("size", F.lit("x")).withColumn("shard", F.lit(1)).withColumn("_id", F.lit(2)).withColumn("score", F.lit(3))


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"].encode() for r in docs.select("doc_id", "text").collect()}


# ---- 1 -------------------------------------------------------------------------------------------------------------
def plain_fingerprint(text: bytes | None) -> int:
    words = (text or b"").lower().split()
    shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)) if hs else 0


def components(fps: dict[int, int]) -> dict[int, int]:
    f, ids = near_dedup.Forest(), sorted(fps)
    a = np.array([fps[i] for i in ids], np.uint64)
    for i in range(len(a)):
        for j in np.flatnonzero(np.bitwise_count(a[i + 1 :] ^ a[i]) <= 3).tolist():
            f.link(ids[i], ids[i + 1 + j])
    return {i: f.find(i) for i in ids}


@pytest.mark.parametrize("most", [near_dedup.BUCKET_MOST, 3])
def test_near_duplicates(docs, texts, most):
    got = {r["doc_id"]: r for r in near_dedup.near_duplicates(docs, bucket_most=most).collect()}
    fps = {i: plain_fingerprint(t) for i, t in texts.items()}
    want = components(fps)
    assert {i: r["fingerprint"] for i, r in got.items()} == {i: f"{f:016x}" for i, f in fps.items()}
    assert {i: r["component_id"] for i, r in got.items()} == want


@pytest.mark.parametrize("most", [2048, 4])
def test_links_of_dense_fingerprints(spark, most):
    """Many fingerprints within a few bits of each other, chains among them."""
    from packedmatch.session import Scratch, ensure_shipped

    ensure_shipped(spark)
    random.seed(3)
    centres = [random.getrandbits(64) for _ in range(3)]
    values = {random.choice(centres) ^ sum(1 << b for b in random.sample(range(64), random.randint(0, 5))) for _ in range(500)}
    fps = dict(enumerate(sorted(values)))
    df = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f, i) for i, f in fps.items()], "_fp long, _rep long")
    scratch = Scratch(spark)
    found = {r[0]: r[1] for r in near_dedup.components(spark, near_dedup.fingerprint_links(spark, df, scratch, most), scratch).collect()}
    assert {i: found.get(i, i) for i in fps} == components(fps)


def test_components_of_a_long_chain(spark):
    from packedmatch.session import Scratch

    ids = list(range(200))
    random.seed(1)
    random.shuffle(ids)
    edges = spark.createDataFrame([(a, b) for a, b in zip(ids, ids[1:])], "a long, b long")
    assert {r[1] for r in near_dedup.components(spark, edges, Scratch(spark)).collect()} == {0}


def test_near_duplicates_odd(odd, empty):
    got = near_dedup.near_duplicates(odd).collect()
    assert len(got) == len(ODD)
    zero = {r["doc_id"]: r["component_id"] for r in got if r["fingerprint"] == "0" * 16}
    assert zero == {1: 1, 2: 1, 3: 1}
    assert {r["component_id"] for r in got if r["doc_id"] in (5, 6)} == {5}
    assert near_dedup.near_duplicates(empty).count() == 0


# ---- 2 -------------------------------------------------------------------------------------------------------------
def test_treap_and_best_fit():
    random.seed(2)
    tree, plain = sharding.Treap(), set()
    for _ in range(500):
        key = (random.randint(0, 50), random.randint(0, 9))
        if key in plain:
            tree.delete(key)
            plain.discard(key)
        else:
            tree.insert(key)
            plain.add(key)
        bound = (random.randint(0, 55), -1)
        assert tree.ceiling(bound) == min((x for x in plain if x >= bound), default=None)
    sizes = [(random.randint(1, 60), random.randint(1, 4)) for _ in range(40)]
    sizes = list(collections.Counter({s: c for s, c in sizes}).items())
    runs, remaining = sharding.best_fit_decreasing(sizes, 100)
    bins: list[int] = []
    for s in sorted((s for s, c in sizes for _ in range(c)), reverse=True):  # one item at a time
        fit = [(r, i) for i, r in enumerate(bins) if r >= s]
        if fit:
            bins[min(fit)[1]] -= s
        else:
            bins.append(100 - s)
    assert sorted(remaining) == sorted(bins)


def test_shards(docs, texts):
    got = sharding.shard(docs).collect()
    assert len(got) == len(texts)
    size, slots, group = collections.Counter(), collections.defaultdict(list), collections.defaultdict(set)
    for r in got:
        t = texts[r["doc_id"]]
        assert r["size"] == len(t) + 8 and r["text_crc32"] == zlib.crc32(t) and r["law"] == "bytes"
        size[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
        group[t].add(r["shard"])
    assert set(size) == set(range(24)) and max(size.values()) - min(size.values()) <= max(map(len, texts.values()))
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert all(len(g) == 1 for g in group.values())


def test_one_huge_group_gets_a_shard_of_its_own():
    runs = sharding.pack([(1000, 1), (10, 100)], 5)
    load = collections.Counter()
    for s, a, e, b in runs:
        load[b] += s * (e - a)
    assert sorted(load.values()) == [250, 250, 250, 250, 1000]
    assert sharding.pack([], 24) == []


def test_shards_odd(odd, empty):
    got = sharding.shard(odd, 3).collect()
    assert len(got) == len(ODD) and [r["size"] for r in got if r["doc_id"] == 1] == [8]
    assert sharding.shard(empty).count() == 0


# ---- 3 -------------------------------------------------------------------------------------------------------------
@pytest.mark.parametrize("block", [decontaminate.BLOCK_BYTES, 2000])
def test_decontamination(spark, sf, docs, texts, block):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    items = [(str(r["item_id"]), r["text"].encode()) for r in bench.collect()]
    for r in decontaminate.decontaminate(docs, bench, block_bytes=block).collect():
        n, hit, names = decontaminate.brute_force(texts[r["doc_id"]], items)
        assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) == (n, hit, len(names), decontaminate.items_digest(names), hit > 0 and 20 * hit >= n)


def test_decontamination_odd(spark, odd, empty):
    items = [(1, "one two"), (2, None), (3, ""), (4, " ".join(["four five six seven eight nine ten eleven twelve thirteen fourteen", "x y z"])), (None, "ONE"), (1, "one two")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    plain = [("" if i is None else str(i), t.encode()) for i, t in items if t]
    got = decontaminate.decontaminate(odd, bench).collect()
    assert len(got) == len(ODD)
    by_text = {r[0]: r[1] for r in ODD}
    for r in got:
        n, hit, names = decontaminate.brute_force((by_text[r["doc_id"]] or "").encode(), plain)
        assert (r["n_words"], r["n_hit"], r["items_sha256"]) == (n, hit, decontaminate.items_digest(sorted(set(names))))
    assert decontaminate.decontaminate(empty, bench).count() == 0
    assert decontaminate.decontaminate(odd, bench.where("false")).where("n_hit > 0").count() == 0


# ---- 4 -------------------------------------------------------------------------------------------------------------
def test_simple8b():
    rng = np.random.default_rng(1)
    for n in (0, 1, 5, 1023, 1024, 1025, 3000):
        for high in (1, 2, 300, 50_257, 2**40, 2**63):
            v = rng.integers(0, high, n, dtype=np.uint64)
            if n > 100:
                v[20:90] = 0
            words, starts = simple8b.encode(v)
            assert (simple8b.decode(words, starts, n) == v).all()
            assert words.tolist() == simple8b.encode_plain([int(x) for x in v])
    v = np.array([2**60 - 1, 2**60, 2**63, 0, 0, 2**64 - 1, 5], np.uint64)
    assert (simple8b.decode(*simple8b.encode(v), len(v)) == v).all()


def plain_tokens(rows):
    from tokenizers import Tokenizer

    tok, at, out = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), 0, []
    for i, t in rows:
        ids = tok.encode(t or "", add_special_tokens=False).ids + [2]
        out.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    return out


def test_tokens(spark, sf, texts):
    got = sorted((r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in tokens.op4_simple8b_tokens(spark, sf).collect())
    assert got == plain_tokens(sorted((i, t.decode()) for i, t in texts.items()))


def test_tokens_odd(spark, odd, empty, tmp_path):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tokens.write_tokens(odd, f"file://{tmp_path}/a", path, block_ids=50)
    got = tokens.read_tokens(spark, f"file://{tmp_path}/a").orderBy("start").collect()
    rows = sorted(((r[0], r[1]) for r in ODD), key=lambda r: -1 if r[0] is None else r[0])
    assert [(r["doc_id"], r["start"], r["n_tokens"]) for r in got] == [x[:3] for x in plain_tokens(rows)]
    tokens.write_tokens(empty, f"file://{tmp_path}/b", path)
    assert tokens.read_tokens(spark, f"file://{tmp_path}/b").count() == 0


def test_pieces_give_the_same_ids():
    e = tokens.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"), kept=200)
    random.seed(2)
    lines = ["", None, " ", "a  b", "a   b", "a \n b", "a\x1c b\x1cb!", "don't  we're", " 　 x"] + ["".join(random.choice(" a\n\tb!'s1 \x1c　é") for _ in range(random.randint(0, 30))) for _ in range(800)]
    for part in (lines[:400], lines[400:]):
        ids, counts = e.encode(part)
        want = [e.tok.encode(t or "", add_special_tokens=False).ids + [2] for t in part]
        assert counts.tolist() == list(map(len, want)) and ids.tolist() == [i for w in want for i in w]


def test_different_pieces_are_looked_up_once():
    e = tokens.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"))
    asked, numbers = [], e._numbers
    e._numbers = lambda line: asked.append(len(line)) or numbers(line)
    special = e.special[0] if e.special else "x"
    lines = [None, "to be, or not to be\n" * 500 + "that", "", "été! " * 300 + "été", f"a {special} b", "or\n\nnot $$$", "\nÉté&&", " ", "or\t be"]
    ids, counts = e.encode(pa.array([*lines, "left out"]).slice(0, len(lines)))
    want = [e.tok.encode(t or "", add_special_tokens=False).ids + [2] for t in lines]
    assert counts.tolist() == list(map(len, want)) and ids.tolist() == [i for w in want for i in w]
    assert sum(asked) < 60


# ---- 5 -------------------------------------------------------------------------------------------------------------
def recall(spark, rows, **options):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = collections.defaultdict(list)
    for r in ann.neighbours(df, F.pmod(F.col("vec_id"), F.lit(20)) == 0, top=10, **options).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
        assert r["rank"] == len(got[r["query_id"]])
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], np.float32).astype(np.float64)
    hit = total = 0
    for q in ids[ids % 20 == 0]:
        s = x @ x[ids == q][0]
        want = [i for i in ids[np.lexsort((ids, -s))] if i != q][:10]
        hit += len(set(want) & set(got[q]))
        total += len(want)
    return hit / total


def test_neighbours_recall(spark):
    rng = np.random.default_rng(4)
    centres = rng.standard_normal((60, 16))
    x = centres[rng.integers(0, 60, 10_000)] + 0.4 * rng.standard_normal((10_000, 16))
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)]
    assert recall(spark, rows, sample=2000) >= 0.9


@pytest.mark.parametrize("folder", ["/root/testdata/sf0.001", "/root/testdata/sf0.1"])
def test_embeddings_are_searched_through_learned_parts(spark, folder):
    table = spark.read.parquet(f"{folder}/embeddings.parquet")
    rows, dims = ann.usable_rows(table, F.lit(True), "vec_id", "embedding")
    plan = ann.partition(rows, dims)
    assert plan.parts >= 8 and plan.probes < plan.parts and plan.router is not None
    print(folder, "parts", plan.parts, "probes", plan.probes)
    ids, x = zip(*((r["id"], r["v"]) for r in rows.collect()))
    ids, x = np.array(ids), np.array(x)
    got = collections.defaultdict(dict)
    for r in ann.op5_learned_partition_neighbours(spark, folder).collect():
        got[r["query_id"]][r["rank"]] = (r["vec_id"], r["score"])
    assert sorted(got) == sorted(ids[ids % 20 == 0])
    hit = 0
    for q, found in got.items():
        s = x @ x[ids == q][0]
        best = [ids[i] for i in np.lexsort((ids, -s)) if ids[i] != q][:20]
        assert sorted(found) == list(range(1, 21)) and [found[r][1] for r in sorted(found)] == sorted((v[1] for v in found.values()), reverse=True)
        assert all(abs(score - s[ids == i][0]) < 1e-9 for i, score in found.values())
        hit += len({i for i, _ in found.values()} & set(best))
    assert hit >= 0.9 * 20 * len(got)


def test_partition_is_balanced():
    rng = np.random.default_rng(0)
    x = rng.standard_normal((512, 8))
    part = ann.balanced_parts(ann.neighbour_lists(x, 8), 3, rng)
    assert np.bincount(part).tolist() == [64] * 8


def test_neighbours_odd(spark):
    schema = T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType())), T.StructField("id", T.StringType())])
    v = [1.0, 0.0]
    rows = [(0, v, "x"), (1, v, "x"), (2, v, "x"), (2, v, "x"), (3, None, "x"), (4, [0.0, 0.0], "x"), (5, [None, 1.0], "x"), (6, [float("nan"), 1.0], "x"), (7, [float("inf"), 1.0], "x"), (8, [1.0], "x"), (9, [-1.0, 0.5], "x"), (None, v, "x")]
    got = [tuple(r) for r in ann.neighbours(spark.createDataFrame(rows, schema), F.col("vec_id") == 0).orderBy("rank").collect()]
    assert got == [(0, 1, 1, 1.0), (0, 2, 2, 1.0), (0, 3, 2, 1.0), (0, 4, 9, -1.0)]
    assert ann.neighbours(spark.createDataFrame([], schema), F.col("vec_id") == 0).count() == 0


# ---- 6 -------------------------------------------------------------------------------------------------------------
def test_pattern_stays_within_a_block():
    for weights in ({"a": 5, "b": 3, "c": 2}, {"a": 1}, {str(i): 1 + i * i for i in range(9)}):
        total = sum(weights.values())
        held = mixing.pattern(weights)
        assert sorted(x for v in held.values() for x in v) == list(range(total))
        for s, v in held.items():
            for t in range(total + 1):
                assert abs(sum(x < t for x in v) - t * weights[s] / total) < 1
    w = mixing.whole_weights({"a": 0.5, "b": 1 / 3, "c": 1e-9}, 100)
    assert sum(w.values()) == 100 and min(w.values()) >= 1


def test_schedule(docs, odd, empty):
    rows = mixing.schedule(docs, block=2, total=40).collect()
    assert len(rows) == docs.count() and len({(r["_slot"], r["_place"]) for r in rows}) == len(rows)
    slots = {}
    for r in rows:
        assert slots.setdefault(r["_slot"], (r["_source"], r["_block"])) == (r["_source"], r["_block"])
    first = [r for r in rows if r["_phase"] == 0]
    period = first[0]["_period"]
    w = {r["_source"]: r["_w"] for r in first}
    last = max(r["_slot"] for r in first)
    for s in w:
        mine = sorted({r["_slot"] for r in first if r["_source"] == s})
        for t in range(0, last + 1):
            n = sum(x < t for x in mine)
            assert n == len(mine) or abs(n - t * w[s] / period) < 1
    assert mixing.schedule(odd).count() == len(ODD) and mixing.schedule(empty).count() == 0
    out = mixing.mixed(odd)
    assert out.count() == len(ODD) and out.columns == odd.columns
    weighted = mixing.schedule(docs, weights={"src0": 3.0, "src1": 1.0}, block=1, total=4).collect()
    assert len(weighted) == docs.count()


# ---- 7 -------------------------------------------------------------------------------------------------------------
def test_windows_cover_every_word():
    for n in (0, 1, 31, 32, 33, 48, 100):
        starts = toxicity.window_starts(n)
        assert {i for s in starts for i in range(s, min(n, s + toxicity.WINDOW))} == set(range(n))


def test_gradients_are_those_of_the_loss():
    rng = np.random.default_rng(0)
    net = toxicity.Network(1)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    net.p["word"][:6] = rng.standard_normal((6, toxicity.DIM)) * 0.3
    words = [b"w%d" % i for i in range(6)]
    net.vocabulary = {w: i for i, w in enumerate(words)}
    rows = toxicity.feature_rows(words, net.vocabulary)
    index, mask = rng.integers(0, 6, (3, 5)), np.array([[1, 1, 1, 1, 1], [1, 1, 1, 0, 0], [1, 0, 0, 0, 0]], bool)
    y = np.array([1.0, 0.0, 1.0])

    def loss():
        z = net.gradients(rows, index, mask, y)[0].astype(np.float64)
        return float(np.mean(np.log1p(np.exp(z)) - y * z))

    grads = net.gradients(rows, index, mask, y)[1]
    for name in ("wo", "va", "wa", "uf", "ub", "wf", "wb", "bf", "word", "char"):
        g = np.asarray(grads[name], np.float64)
        at = np.unravel_index(np.abs(g).argmax(), g.shape)
        old, e = net.p[name][at], 1e-2
        net.p[name][at] = old + e
        up = loss()
        net.p[name][at] = old - e
        down = loss()
        net.p[name][at] = old
        assert abs((up - down) / (2 * e) - g[at]) < 0.03 * max(1e-3, abs(g[at])) + 1e-4, name


def test_toxicity_learns(spark):
    random.seed(8)
    common = ["".join(random.choices("abcdefghij", k=random.randint(3, 8))) for _ in range(400)]
    bad = ["vile", "scum", "trash", "idiot"]

    def text(toxic):
        w = random.choices(common, k=random.randint(5, 120))
        if toxic:
            for _ in range(3):
                w.insert(random.randint(0, len(w)), random.choice(bad))
        return " ".join(w)

    rows = [(i, text(i % 4 == 0), int(i % 4 == 0)) for i in range(500)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows] + [(900, None), (901, ""), (902, "?!")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows] + [(900, None)], "doc_id long, toxic int")
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs, toxicity.fit(docs, labels)).collect()}
    held = [i for i, _, _ in rows if zlib.crc32(str(i).encode()) % 5 == 0]
    assert sum((got[i] >= 0.5) == (i % 4 == 0) for i in held) / len(held) > 0.93
    assert got[900] == got[901] == got[902] == 0.0
    assert toxicity.fit(docs, labels.where("false")) is None
    assert toxicity.score(docs.where("false"), None).count() == 0


# ---- 8 -------------------------------------------------------------------------------------------------------------
def test_parse_tables_count_as_the_plain_parse():
    random.seed(6)
    for _ in range(60):
        line = [random.randint(0, 4) for _ in range(random.randint(1, 60))]
        line = [c for c in line if c != 1]
        query = [random.randint(0, 5) for _ in range(random.randint(0, 50))]
        table, to = langid.parse_table(line, 6), langid.suffix_automaton(line, 6)
        state = count = 0
        for c in query:
            v = table[state + c]
            count += int(v & 3)
            state = int(v >> 2)
        assert count + (state > 0) == langid.phrases_of(query, to)
        text = "".join(map(str, line))  # longest matches by search in the sample
        n = i = 0
        while i < len(query):
            m = 1
            while i + m <= len(query) and "".join(map(str, query[i : i + m])) in text:
                m += 1
            n += 1
            i += max(1, m - 1)
        assert langid.phrases_of(query, to) == n


def test_language_accuracy(spark, sf, docs):
    lang = {r["doc_id"]: r["lang"] for r in docs.select("doc_id", "lang").collect()}
    got = langid.op8_cross_parsing_language(spark, sf).collect()
    held = [r for r in got if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in got)
    assert sum(r["lang_pred"] == lang[r["doc_id"]] for r in held) / len(held) > 0.95
    assert all(0 <= r["score"] <= 1 for r in got)


def test_language_odd(docs, odd, empty):
    model = langid.fit(docs)
    got = {r["doc_id"]: r for r in langid.identify(odd, model).collect()}
    assert [got[i]["lang_pred"] for i in (1, 2, 3)] == ["und"] * 3 and got[5]["lang_pred"] != "und"
    assert langid.identify(empty, model).count() == 0
    none = langid.fit(empty)
    assert {r["lang_pred"] for r in langid.identify(odd, none).collect()} == {"und"}


# ---- 9 -------------------------------------------------------------------------------------------------------------
def test_canonical_url(spark):
    cases = {
        "HTTP://www.Example.com:80/a/?utm_source=x&b=2&a=1#top": "example.com/a?a=1&b=2",
        "https://example.com/a?a=1&b=2": "example.com/a?a=1&b=2",
        "https://example.com/": "example.com",
        "http://example.com/p?ref=x&page=2": "example.com/p?page=2",
    }
    df = spark.createDataFrame(list(cases.items()), "u string, want string")
    assert df.where(warc.canonical_url(F.col("u")) != F.col("want")).count() == 0


def plain_revisits(rows):
    out = {}
    for r in rows:
        if r[1] == "revisit" and r[2] is not None:
            earlier = [s for s in rows if s[1] == "response" and s[2] == r[2] and s[3] < r[3]]
            best = max(earlier, key=lambda s: s[3], default=None)
            out[r[0]] = best and best[0]
    return out


@pytest.mark.parametrize("ranges", [1, 7, 64])
def test_revisits(spark, ranges):
    random.seed(ranges)
    rows = [(f"x{i}", random.choice(["response", "response", "revisit", "metadata"]), random.choice(["http://a/1", "http://a/2", None]), i, {"etag": random.choice(["1", "W/1", "2"]), "X-Keep": str(i), "Date": str(i)}, f"b{i}") for i in random.sample(range(500), 120)]
    df = spark.createDataFrame(rows, "record_id string, record_type string, url string, ts long, headers map<string,string>, body string").withColumn("extra", F.lit(1))
    got = {r["record_id"]: r for r in warc.resolve_revisits(df, ranges).collect()}
    want, by = plain_revisits(rows), {r[0]: r for r in rows}
    assert {i: r["source_id"] for i, r in got.items()} == want
    for i, r in got.items():
        s = by.get(want[i])
        if s is None:
            assert r["resolution"] == "unresolved" and r["body"] is None
            continue
        same = by[i][4]["etag"].removeprefix("W/") == s[4]["etag"].removeprefix("W/")
        assert r["resolution"] == ("resolved" if same else "mismatch")
        if same:
            assert r["body"] == s[5] and r["headers"]["X-Keep"] == s[4]["X-Keep"] and r["headers"]["Date"] == by[i][4]["Date"]
    assert warc.resolve_revisits(df.where("false")).count() == 0


def test_warc_files(spark, tmp_path):
    http = b"HTTP/1.1 200 OK\r\nETag: \"1\"\r\nContent-Type: text/html\r\n\r\n<p>hi</p>"
    data = warc.format_record({"WARC-Type": "response", "WARC-Record-ID": "<r1>", "WARC-Target-URI": "http://a/x", "WARC-Date": "2024-01-01T00:00:00Z"}, http)
    data += warc.format_record({"WARC-Type": "revisit", "WARC-Record-ID": "<r2>", "WARC-Target-URI": "https://www.a/x", "WARC-Date": "2024-02-01T00:00:00Z"}, b"HTTP/1.1 304 Not Modified\r\nETag: \"1\"\r\nDate: today\r\n\r\n")
    (tmp_path / "a.warc").write_bytes(data)
    got = warc.resolve_revisits(warc.read_warc(spark, f"file://{tmp_path}/a.warc")).collect()
    assert [(r["record_id"], r["resolution"], r["body"]) for r in got] == [("<r2>", "resolved", "<p>hi</p>")]
    assert got[0]["headers"] == {"etag": '"1"', "content-type": "text/html", "date": "today"}


def test_revisit_query_against_sql(spark, sf):
    import duckdb

    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{sf}/pages.parquet'")
    got = warc.op9_revisit_resolution(spark, sf)
    want = con.sql(warc.OP9_SQL)
    assert sorted(map(str, map(tuple, got.select(*want.columns).collect()))) == sorted(map(str, want.fetchall()))


# ---- 10 ------------------------------------------------------------------------------------------------------------
def test_merged_transforms():
    random.seed(4)
    for _ in range(20):
        texts = ["".join(random.choices("ab", k=random.randint(3, 40))).encode() + b"\0" for _ in range(random.randint(2, 6))]
        ts = [np.frombuffer(t, np.uint8) for t in texts]
        orders = [spans.rotation_order(t, 12) for t in ts]
        z, block, common = spans.merge_transforms([t[o - 1] for t, o in zip(ts, orders)], 12)
        rotations = sorted((bytes(np.resize(np.roll(t, -i), 12)) for t in ts for i in range(len(t))))
        want = [0]
        for a, b in zip(rotations, rotations[1:]):
            want.append(next((i for i in range(12) if a[i] != b[i]), 12))
        assert common.tolist() == want
        assert (np.diff(block) > 0).tolist() == [w < 12 for w in want[1:]]


def test_minimizers_depend_on_content_alone_and_are_sparse():
    assert (spans._UP * spans._DOWN == 1).all() and len(np.unique(spans._UP)) == len(spans._UP)
    rng = np.random.default_rng(3)
    data = rng.integers(97, 123, 60_000).astype(np.uint8)
    whole = spans.minimizers(data)
    for a, e in ((7, 5_007), (16_000, 17_000), (20_000, 60_000)):
        part = spans.minimizers(data[a:e])
        assert (part == whole[a : a + len(part)]).all()
    lengths = np.array([10, 30_000, 40, 29_950])
    doc, at, n, v = spans.runs(data, lengths, np.ones(4, bool))
    assert 0.05 < len(v) / len(data) < 0.09
    ends = np.cumsum(lengths)
    windows = sorted(x for a, m in zip(at.tolist(), n.tolist()) for x in range(a, a + m))
    assert windows == [x for e, m in zip(ends.tolist(), lengths.tolist()) for x in range(e - m, e - spans.GRAM + 1)]
    assert (doc == np.searchsorted(ends, at, side="right")).all()
    assert ((v & np.uint64((1 << 17) - 1)) == 0).all()


def test_earlier_windows():
    random.seed(4)
    for _ in range(40):
        g = random.choice([5, 8])
        base = ["".join(random.choices("ab", k=30)).encode() for _ in range(4)]
        pieces = [p for p in {b[random.randint(0, 8) :][: random.randint(g, 20)] for b in base for _ in range(6)} if len(p) >= g]
        least = np.array([random.randint(0, 6) for _ in pieces])
        masks = spans.earlier_windows(pieces, least, g, shard=random.choice([10, 40, 1000]))
        for i, p in enumerate(pieces):
            for j in range(len(p) - g + 1):
                assert bool(masks[i] >> j & 1) == (min(least[n] for n, q in enumerate(pieces) if p[j : j + g] in q) < least[i])


def digest(rows):
    return {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in rows}


def test_repeats(spark, sf, texts):
    assert digest(spans.op10_merged_transforms_dedup(spark, sf).collect()) == spans.brute_force(list(texts.items()))


@pytest.mark.parametrize("most", [spans.GROUP_MOST, 3, 1])
def test_repeats_dense(spark, most):
    random.seed(9)
    rows = [(i, ("".join(random.choices("ab", k=random.randint(0, 60))) * random.randint(1, 5)).encode()) for i in range(60)]
    df = spark.createDataFrame([(i, t.decode()) for i, t in rows], "doc_id long, text string").repartition(3)
    got = spans.remove_repeats(df, gram=12, k=5, bundle=300, group_most=most, keep_text=True).collect()
    assert digest(got) == spans.brute_force(rows, 12)
    assert all(hashlib.sha256(r["kept"]).hexdigest() == r["kept_sha256"] for r in got)


def test_repeats_odd(odd, empty):
    got = spans.remove_repeats(odd).collect()
    assert len(got) == len(ODD)
    assert [r["n_bytes"] for r in got if r["doc_id"] == 1] == [0]
    assert {r["n_removed"] for r in got if r["doc_id"] in (7, 8)} == {0}
    assert [r["n_removed"] > 0 for r in got if r["doc_id"] == 6] == [True]
    assert spans.remove_repeats(empty).count() == 0


# ---- pipeline ------------------------------------------------------------------------------------------------------
def test_pipeline(spark, sf, docs, texts, tmp_path):
    now = docs
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, sf)
        if name != "sharding":
            assert out.columns == docs.columns
        out.write.parquet(f"file://{tmp_path}/{name}")
        now = spark.read.parquet(f"file://{tmp_path}/{name}")
        kept[name] = [r["doc_id"] for r in now.select("doc_id").collect()]
    assert sorted(kept["simhash_near_dedup"]) == plain_kept([(i, texts[i].decode()) for i in kept["language_id"]])  # five words, 0.8 or more
    items = [(str(r["item_id"]), r["text"].encode()) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]

    def clean(i):
        n, hit, _ = decontaminate.brute_force(texts[i], items)
        return not (hit and 20 * hit >= n)

    assert sorted(kept["decontamination"]) == sorted(filter(clean, kept["simhash_near_dedup"]))
    assert sorted(kept["mixing"]) == sorted(kept["sharding"]) == sorted(kept["decontamination"])
    # the mixed order is the order of the files, and slots of a shard follow it
    order = {d: i for i, d in enumerate(kept["mixing"])}
    rows = collections.defaultdict(list)
    for r in now.collect():
        rows[r["shard"]].append((r["slot"], order[r["doc_id"]]))
    assert all([x[1] for x in sorted(v)] == sorted(x[1] for x in v) for v in rows.values())
    assert sorted(r["doc_id"] for r in corpus_pipeline.run(spark, sf).collect()) == sorted(kept["sharding"])


def test_pipeline_odd(spark, odd, empty, sf):
    for name, stage in corpus_pipeline.STAGES[1:4]:
        assert stage(spark, odd, sf).count() > 0, name
        assert stage(spark, empty, sf).count() == 0, name


def test_registered():
    names = {n.split("_")[0] for n in registered.queries()}
    assert names == {f"op{i}" for i in range(1, 11)}

"""Cases in which an operator once did less than its whole job."""

import gzip
import hashlib
import random
import zlib
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from packedmatch.llm import decontaminate, langid, mixing, near_dedup, spans, toxicity, warc
from packedmatch.session import Scratch

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


# ---- pipeline: near copies -----------------------------------------------------------------------------------------
def plain_kept(rows):
    """Ids that are the smallest of their group, by comparing all pairs."""
    sets = {}
    for i, t in rows:
        w = (t or "").lower().split()
        sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a in sets:
        for b in sets:
            if a < b and (sets[a] == sets[b] or 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]) > 0):
                x, y = sorted((root(a), root(b)))
                up[y] = x
    return sorted(i for i in up if up[i] == i)


def test_near_copies_at_four_fifths(spark):
    random.seed(3)
    rows = [(1, None), (2, ""), (3, "one two"), (4, "One  two"), (5, "one")]
    for group in range(40):
        base = [f"w{random.randint(0, 5000)}" for _ in range(random.choice([9, 30, 120, 400]))]
        for _ in range(6):
            text = list(base)
            for _ in range(random.choice([0, 1, 1, 2, len(base) // 50, len(base) // 30])):
                text[random.randrange(len(text))] = f"x{random.randint(0, 10**6)}"
            base = text if random.random() < 0.3 else base
            rows.append((len(rows) + 1, " ".join(text)))
    df = spark.createDataFrame([(i, t, "en", "a", 0) for i, t in rows], DOCS)
    want = plain_kept(rows)
    assert sorted(r["doc_id"] for r in near_dedup.keep_one(df).collect()) == want
    for most in (3, 8):  # groups too large to be gathered together
        assert sorted(r["doc_id"] for r in near_dedup.keep_one(df, group_most=most).collect()) == want
    bits = near_dedup.near_duplicates(df).where("doc_id = component_id").count()
    assert bits > len(want) + 10  # what three bits leave in


def test_rows_without_id_and_clashing_names_stay(spark):
    schema = DOCS + ", _kept long, row string, home map<string,int>, lost array<int>"
    texts = [(None, "one two three four five six"), (7, "one two three four five six"), (7, "another text of seven words in all"), (None, "a b"), (None, None), (3, None), (3, "a b c"), (None, "a  B"), (None, "x y z")]
    rows = [(i, t, None, "s", 0, n, "r", {"k": n}, [n]) for n, (i, t) in enumerate(texts)]
    for parts in (1, 3):
        got = near_dedup.keep_one(spark.createDataFrame(rows, schema).repartition(parts)).collect()
        assert sorted((str(r["doc_id"]), str(r["text"])) for r in got) == sorted([("7", texts[1][1]), ("7", texts[2][1]), ("3", "None"), ("3", "a b c"), ("None", "x y z"), ("None", next(r["text"] for r in got if r["text"] in ("a b", "a  B")))])
        assert all(r["home"] == {"k": r["_kept"]} and r["lost"] == [r["_kept"]] for r in got)
    assert near_dedup.keep_one(spark.createDataFrame([], schema)).collect() == []


def test_clean_rows_are_the_same_for_any_block_size(spark):
    words = [f"w{i}" for i in range(200)]
    bad = " ".join(words[:30])
    benchmark = spark.createDataFrame([(i, " ".join(words[15 * i : 15 * i + 15])) for i in range(12)] + [(99, None), (None, "")], "item_id long, text string")
    rows = [(1, "clean row same id"), (1, bad), (None, bad), (None, "a clean one"), (2, None), (3, ""), (4, "x " * 700 + bad), (5, "y " * 400 + bad)]
    docs = spark.createDataFrame([(*r, {"k": i}, i, True) for i, r in enumerate(rows)], "doc_id long, text string, _bad map<string,int>, spans int, hit boolean")
    want = sorted(i for i, (_, t) in enumerate(rows) if t != bad and i != 7)
    for size in (1, 100, 300, 1 << 20):
        out = decontaminate.keep_clean(docs, benchmark, block_bytes=size)
        assert out.columns == docs.columns
        assert sorted(r["spans"] for r in out.collect()) == want, size


def test_files_follow_the_schedule_whatever_the_names(spark, tmp_path):
    schema = DOCS + ", _at string, at int, doc string, row long, _source int"
    rows = [(None if i % 7 == 0 else i // 2, f"t{i}", None, f"s{i % 3}" if i % 11 else None, i, "x", 1, "y", i, 2) for i in range(200)]
    docs = spark.createDataFrame(rows, schema).repartition(3)
    mixing.mixed(docs, file_bytes=100, block=4).write.parquet(f"file://{tmp_path}/m")
    out = spark.read.parquet(f"file://{tmp_path}/m")
    got = sorted((r["f"], r["i"], r["row"], r["source"]) for r in out.select(F.col("_metadata.file_name").alias("f"), F.col("_metadata.row_index").alias("i"), "row", "source").collect())
    assert out.columns == docs.columns and sorted(r[2] for r in got) == list(range(200)) and len({r[0] for r in got}) > 4
    slots = sorted((r["_slot"], r["_place"], r["_source"]) for r in mixing.schedule(docs, block=4).collect())
    assert [r[3] or "\0" for r in got] == [s for _, _, s in slots]


ODD = [
    (1, None, None, None, None),
    (2, "", "en", "a", 0),
    (3, " \n\t ", "en", "a", 4),
    (4, "one", "en", None, 3),
    (5, "One two THREE four five six seven", "en", "a", 33),
    (6, "one two three four five six seven", "en", "b", 33),
    (7, "word " * 30_000, "en", "a", 150_000),
    (8, "das ist ein Satz", "de", "b", 16),
    (8, "das ist ein Satz", "de", "b", 16),
    (8, "a row of the same id with another text", "en", "b", 38),
    (None, "no id here", "en", "a", 10),
    (None, "no id here either, nor the same text", "en", "a", 36),
]


def test_every_stage_takes_odd_rows(spark, sf):
    clashing = {n: F.lit(i) for i, n in enumerate(("size", "shard", "slot", "row", "home", "bundle", "at", "doc", "spans", "_id", "_kept", "_bad", "_at", "_text", "score", "lang_pred"))}
    odd = spark.createDataFrame(ODD, DOCS).withColumns(clashing)
    lettered = sorted((str(r[0]), r[1]) for r in ODD[3:])

    def told(df):
        return sorted((str(r["doc_id"]), r["text"]) for r in df.collect())

    stages = dict(corpus_pipeline.STAGES)
    out = stages["language_id"](spark, odd, sf)
    assert out.columns == odd.columns and told(out) == lettered
    out = stages["simhash_near_dedup"](spark, odd, sf)
    assert out.columns == odd.columns
    # texts without words are copies of each other, so are 5 and 6 and the two rows of 8; rows without an id stay
    assert told(out) == sorted((str(r[0]), r[1] if r[1] is not None else None) for i, r in enumerate(ODD) if i in (0, 3, 4, 6, 7, 9, 10, 11))
    for name in ("decontamination", "mixing"):
        out = stages[name](spark, odd, sf)
        assert out.columns == odd.columns and sorted(map(str, told(out))) == sorted(str((str(r[0]), r[1])) for r in ODD), name
    out = stages["sharding"](spark, spark.read.parquet(_stored(spark, odd)), sf).collect()
    assert len(out) == len(ODD) and {r["law"] for r in out} == {"bytes"}
    by = {}
    for r in out:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in by.values())
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, spark.read.parquet(_stored(spark, odd.where("false"))), sf).count() == 0, name


def _stored(spark, df):
    path = f"{Scratch(spark).root}/odd"
    df.write.parquet(path)
    return path


# ---- 6 -------------------------------------------------------------------------------------------------------------
def furthest(blocks, weights):
    """Largest distance in blocks from the real targets, over all slots of each phase (checked where a source's count steps)."""
    worst, seen, end = Fraction(0), {s: 0 for s in blocks}, 0
    for slot, took in mixing.phases(blocks, weights):
        share = sum(Fraction(weights[s]) for s in took)
        assert slot == end
        end = slot + sum(len(h) for _, _, h in took.values())
        assert sorted(x for _, _, h in took.values() for x in h) == list(range(end - slot))
        for s, (_, first, held) in took.items():
            w = Fraction(weights[s]) / share
            assert first == seen[s]
            seen[s] += len(held)
            for i, t in enumerate(held):  # before and after its slot; between them the distance is between these
                worst = max(worst, abs(i - t * w), abs(i + 1 - (t + 1) * w))
            worst = max(worst, abs(len(held) - (end - slot) * w))
    assert seen == blocks
    return worst


def test_mixing_stays_within_a_block_of_the_real_targets():
    sizes = {"hot": 25_000} | {f"s{i:02}": 2_500 for i in range(20)}
    docs = {s: n * 16 for s, n in sizes.items()}
    assert furthest(sizes, {s: float(n) ** 0.5 for s, n in docs.items()}) < 1
    many = {f"s{i:04}": 3 for i in range(1199)} | {"hot": 1800}
    weights = {s: 1.0 for s in many} | {"hot": 600.0}
    assert furthest(many, weights) < 1
    first = mixing.phases(many, weights)[0][1]
    assert abs(len(first["hot"][2]) / sum(len(h) for _, _, h in first.values()) - 600 / 1799) < 0.001
    random.seed(4)
    for _ in range(60):
        some = {str(i): random.randint(1, 40) for i in range(random.randint(1, 12))}
        assert furthest(some, {s: random.choice([0.1, 1.0, 2**0.5, n**0.5, 1e-6]) for s, n in some.items()}) < 1


def test_schedule_of_more_sources_than_1024(spark):
    rows = [(i, "t", "en", f"s{i % 1100}" if i % 3 else "hot", 1) for i in range(6600)]
    got = mixing.schedule(spark.createDataFrame(rows, DOCS), block=1).collect()
    assert sorted(r["_slot"] for r in got) == list(range(6600))
    hot = [r["_slot"] for r in got if r["_source"] == "hot" and r["_phase"] == 0]
    share = next(r["_w"] / r["_period"] for r in got if r["_source"] == "hot" and r["_phase"] == 0)
    assert share > 10 / 1100 and all(abs(i - t * share) < 1 for i, t in enumerate(sorted(hot)))


# ---- 9 -------------------------------------------------------------------------------------------------------------
RECORDS = "record_id string, record_type string, url string, ts long, headers map<string,string>, body string"


def test_revisits_without_url_or_time_stay(spark, sf, tmp_path):
    rows = [("r", "response", "http://a/1", 1, {"etag": "1"}, "b"), ("v", "revisit", "http://a/1", 2, {"etag": "1"}, None), ("u", "revisit", None, 3, {"etag": "1"}, None), ("t", "revisit", "http://a/1", None, {"etag": "1"}, None), ("n", "response", None, 0, {"etag": "1"}, "b"), ("m", "metadata", None, 3, None, None)]
    got = {r["record_id"]: r for r in warc.resolve_all(spark.createDataFrame(rows, RECORDS)).collect()}
    assert {i: (r["resolution"], r["source_id"], r["body"]) for i, r in got.items()} == {"v": ("resolved", "r", "b"), "u": ("unresolved", None, None), "t": ("unresolved", None, None)}


def test_revisit_query_with_null_urls_against_sql(spark, sf, tmp_path):
    import duckdb

    pages = spark.read.parquet(f"{sf}/pages.parquet").withColumn("url", F.when(F.col("page_id") % 5 != 0, F.col("url")))
    pages.write.parquet(f"file://{tmp_path}/pages.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    got, want = warc.op9_revisit_resolution(spark, f"file://{tmp_path}"), con.sql(warc.OP9_SQL)
    assert sorted(map(str, map(tuple, got.select(*want.columns).collect()))) == sorted(map(str, want.fetchall()))


def test_only_full_responses_are_repeated(spark, tmp_path):
    def record(kind, number, day, line, tag, body=b""):
        return warc.format_record({"WARC-Type": kind, "WARC-Record-ID": f"<{number}>", "WARC-Target-URI": "http://a/x", "WARC-Date": f"2024-01-{day:02}T00:00:00Z"}, b"HTTP/1.1 " + line + b"\r\n" + (b"ETag: " + tag + b"\r\n" if tag else b"") + b"\r\n" + body)

    data = record("response", 1, 1, b"200 OK", b'"1"', b"whole")
    for day, line, tag in ((2, b"206 Partial Content", b'"2"'), (3, b"404 Not Found", b""), (4, b"503 Busy", b'"3"'), (5, b"304 Not Modified", b'"1"'), (6, b"301 Moved", b"")):
        data += record("response", day, day, line, tag, b"part")
    data += record("revisit", 9, 9, b"304 Not Modified", b'"1"')
    (tmp_path / "a.warc").write_bytes(data)
    for ranges in (1, 3, 64):
        got = warc.resolve_all(warc.read_warc(spark, f"file://{tmp_path}/a.warc"), ranges).collect()
        assert [(r["record_id"], r["source_id"], r["resolution"], r["body"]) for r in got] == [("<9>", "<1>", "resolved", "whole")]


def test_repeated_responses_and_header_names_in_any_case(spark):
    rows = [("r", "response", "http://a/1", 1, {"ETag": "1", "Date": "x", "X-Keep": "k"}, "b")] * 3
    rows += [("r", "response", "http://a/2", 1, {"etag": "7"}, "other"), (None, "response", "http://a/1", 2, {"etag": "9"}, "none")]
    rows += [("v", "revisit", "http://a/1", 5, {"etag": "1", "date": "y", "x-keep": "no"}, None)] * 2 + [("w", "revisit", "http://a/1", 6, {"etag": "2"}, None), ("z", "revisit", "http://a/2", 6, {"ETAG": "W/7"}, None)]
    for ranges in (1, 64):
        got = sorted((r["record_id"], r["source_id"], r["resolution"], r["body"], tuple(sorted((r["headers"] or {}).items()))) for r in warc.resolve_all(spark.createDataFrame(rows, RECORDS), ranges).collect())
        merged = (("X-Keep", "k"), ("date", "y"), ("etag", "1"))
        assert got == [("v", "r", "resolved", "b", merged)] * 2 + [("w", "r", "mismatch", None, ()), ("z", "r", "resolved", "other", (("ETAG", "W/7"),))]


def test_damaged_and_compressed_archives():
    def record(n):
        return warc.format_record({"WARC-Type": "response", "WARC-Record-ID": str(n)}, b"HTTP/1.1 200 OK\r\n\r\nbody %d" % n)

    def ids(data):
        return [r["fields"]["warc-record-id"] for r in warc.parse_records(data)]

    whole = record(1) + record(2) + record(3)
    assert ids(whole) == ["1", "2", "3"] and ids(b"") == [] and ids(b"junk") == []
    assert ids(whole[:-12]) == ["1", "2"] and ids(record(1) + b"\xff\x00junk\r\n" + record(2)) == ["1", "2"]
    assert ids(record(1).replace(b"Content-Length: ", b"Content-Length: x") + record(2)) == ["1", "2"]
    packed = b"".join(gzip.compress(record(n)) for n in (1, 2, 3))
    assert ids(packed) == ["1", "2", "3"] and ids(packed[:-5])[:2] == ["1", "2"]


# ---- 10 ------------------------------------------------------------------------------------------------------------
@pytest.mark.parametrize("most", [spans.GROUP_MOST, 4, 1])
def test_repeats_of_every_length(spark, most):
    """Runs of one minimizer with 1 to 64 windows and more, shared by documents that go on differently."""
    random.seed(10)
    low = "".join(random.choices("bcdefgh", k=400))
    rows = []
    for i in range(90):
        n = 40 + random.randint(0, 120)
        rows.append((random.randint(0, 70), ("".join(random.choices("xyz", k=random.randint(0, 30))) + low[:n] + "".join(random.choices("uvw", k=random.randint(0, 60))) + low[100 : 100 + n])))
    rows += [(200 + i, "a" * random.randint(45, 300)) for i in range(6)]
    df = spark.createDataFrame([(i, t, "en", "a", 0) for i, t in rows], DOCS).repartition(5)
    got = sorted((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in spans.remove_repeats(df, bundle=300, group_most=most).collect())
    first = {}
    for i, t in rows:
        for j in range(len(t) - 49):
            first[t[j : j + 50]] = min(i, first.get(t[j : j + 50], 1 << 60))
    want = []
    for i, t in rows:
        own = [False] * len(t)
        for j in range(len(t) - 49):
            if first[t[j : j + 50]] < i:
                own[j : j + 50] = [True] * 50
        kept = "".join(c for c, o in zip(t, own) if not o)
        want.append((i, len(t), sum(own), sum(o and (x == 0 or not own[x - 1]) for x, o in enumerate(own)), hashlib.sha256(kept.encode()).hexdigest()))
    assert got == sorted(want)


# ---- 7 -------------------------------------------------------------------------------------------------------------
def test_toxic_words_late_in_a_text_are_learned(spark):
    random.seed(3)
    plain = [f"word{i}" for i in range(200)]
    rows, labels = [], []
    for i in range(160):
        text = random.choices(plain, k=5000 if i % 8 == 0 else 40)
        if i % 2 == 0:
            text[-3:] = ["vile", "foul", "nasty"]
        rows.append((i, " ".join(text), "en", "a", 0))
        labels.append((i, 0, (i + 1) % 2))
    net = toxicity.fit(spark.createDataFrame(rows, DOCS), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"))
    late = [("late " + " ".join(random.choices(plain, k=4500)) + " vile foul nasty").encode(), " ".join(random.choices(plain, k=4500)).encode()]
    a, b = toxicity.Scorer(net).scores(late)
    assert a > 0.5 > b


def test_registered_toxicity_on_held_out_labels(spark):
    folder = "/root/testdata/sf0.1"
    got = {r["doc_id"]: r for r in toxicity.op7_recurrent_toxicity(spark, folder).collect()}
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{folder}/labels.parquet").collect() if r["toxic"] is not None}
    held = [(got[i]["predicted"], y) for i, y in labels.items() if i in got and zlib.crc32(str(i).encode()) % 5 == 0]
    assert len(got) == spark.read.parquet(f"{folder}/documents.parquet").count() and all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) for i in got)
    assert all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in got.values())
    caught, toxic = sum(p for p, y in held if y), sum(y for _, y in held)
    assert toxic > 50 and caught >= 0.85 * toxic and sum(p for p, y in held if not y) <= 0.02 * (len(held) - toxic)


def test_toxicity_takes_odd_rows(spark):
    rows = [(i, "fine words here" if i % 2 else "vile words here") for i in range(60)] + [(100, None), (101, ""), (102, "fine " * 40_000 + "vile"), (None, "vile words here"), (5, "fine words here"), (5, "fine words here")]
    docs = spark.createDataFrame([(i, t, 1, "x", 2.5) for i, t in rows], "doc_id long, text string, toxic int, _bytes string, score double")
    labels = spark.createDataFrame([(i, (i + 1) % 2, "t") for i in range(60)] + [(7, None, "t")], "doc_id long, toxic int, text string")
    out = toxicity.score(docs, toxicity.fit(docs, labels)).collect()
    assert len(out) == len(rows) and all(0 <= r["score"] <= 1 for r in out)
    assert [r["score"] for r in out if r["doc_id"] in (100, 101)] == [0, 0] and len([r for r in out if r["doc_id"] == 5]) == 3


def test_all_of_a_long_run_is_read():
    random.seed(7)
    run = "".join(chr(random.randint(0x4E00, 0x9FFF)) for _ in range(300))
    for text in (run, "é" * 61, "a" * 500, run + " short " + "b" * 41):
        words = toxicity.words_of(text.encode())
        assert b"".join(words) == text.replace(" ", "").encode() and max(map(len, words)) <= toxicity.WORD_BYTES
        assert all(w.decode() for w in words)
    assert b"".join(toxicity.words_of(b"\x80" * 200)) == b"\x80" * 200
    assert toxicity.words_of("a short Text".encode()) == [b"a", b"short", b"text"]
    model = toxicity.Scorer(toxicity.Network())
    for at in (0, 14, 60, 150, 297):
        other = run[:at] + "毒害人" + run[at + 3 :]
        a, b = model.scores([run.encode(), other.encode()])
        assert a != b, at


# ---- 8 -------------------------------------------------------------------------------------------------------------
def scripts():
    """Three languages in letters of their own or shared ones, far more than 60 in all: {name: texts}."""
    random.seed(8)
    words = {
        "la": ["".join(random.choices("abcdefghijklmnopqrstuvwxyzäöüéèß", k=random.randint(2, 8))) for _ in range(300)],
        "han1": ["".join(chr(0x4E00 + random.randint(0, 1500)) for _ in range(3)) for _ in range(400)],
        "han2": ["".join(chr(0x4E00 + random.randint(0, 1500)) for _ in range(3)) for _ in range(400)],
        "th": ["".join(chr(0x0E01 + random.randint(0, 45)) for _ in range(4)) for _ in range(300)],
    }
    return {s: [" ".join(random.choices(w, k=150)) for _ in range(12)] for s, w in words.items()}


def test_languages_of_large_alphabets():
    texts = scripts()
    model = langid.Model({s: t[:8] for s, t in texts.items()}, dense_most=1_000_000)
    kinds = {n: type(t).__name__ for n, t in zip(model.names, model.tables)}
    assert kinds["la"] == "Dense" and kinds["han1"] == "Sparse"
    for s, t in texts.items():
        names, _ = model.predict(t[8:])
        assert names == [s] * 4
    sparse = langid.Model({s: t[:8] for s, t in texts.items()}, dense_most=0)
    tests = [t[9] for t in texts.values()] + ["a", "一 ж", texts["la"][10] + texts["th"][10], ""]
    assert (model.rates(tests)[0] == sparse.rates(tests)[0]).all()
    for j, s in enumerate(model.names):  # against a parse one letter at a time over code points
        line = [c for x in texts[s][:8] for c in [0, *(ord(ch) if ch.isalpha() else 0 for ch in x.lower())]]
        to = langid.suffix_automaton(line, 0)
        for i, x in enumerate(tests[:3]):
            low = [ord(ch) if ch.isalpha() else 0 for ch in x.lower()]
            assert model.rates([x])[0][0][j] * len(low) == pytest.approx(langid.phrases_of(low, to))


def test_parse_of_long_texts_is_that_of_the_whole(monkeypatch):
    random.seed(5)
    samples = {s: ["".join(random.choices("ab ", [5, 4, 1], k=300)) for _ in range(3)] for s in "xyz"}
    texts = ["".join(random.choices("abc ", [5, 4, 0.05, 1], k=n)) for n in (1, 7, 8, 9, 40, 400, 3000)] + ["a" * 500, "", "ab" * 300]
    for dense in (0, 1 << 20):
        model = langid.Model(samples, dense_most=dense)
        monkeypatch.setattr(langid, "BLOCK", 1 << 20)
        whole = model.rates(texts)[0]
        for block in (1, 2, 8, 33):
            monkeypatch.setattr(langid, "BLOCK", block)
            monkeypatch.setattr(langid, "SETTLE", max(1, block // 4))
            assert (model.rates(texts)[0] == whole).all()


def test_many_languages_are_learned(spark):
    random.seed(6)
    letters = [chr(c) for c in range(0x61, 0x7B)]
    words = {f"l{i:02}": ["".join(random.choices(letters, k=6)) for _ in range(20)] for i in range(80)}
    rows = [(i, " ".join(random.choices(words[s], k=30)), s, "a", 0) for i, s in enumerate(list(words) * 4)] + [(999, "q " * 100_000 + "zebra end", "l00", "a", 0)]
    df = spark.createDataFrame(rows, DOCS)
    model = langid.fit(df)
    assert model.names == sorted(words)
    got = {r["doc_id"]: r["lang_pred"] for r in langid.identify(df.where("doc_id < 999"), model).collect()}
    assert sum(got[i] == r[2] for i, r in enumerate(rows[:-1])) > 0.95 * len(got)
    assert df.select(langid.spread(F.col("text"), 80)).where("doc_id = 999").first()[0].endswith("q q q") and df.select(langid.spread(F.lit("short"), 80)).first()[0] == "short"


def test_ties_between_languages_drop_no_document(spark):
    model = langid.Model({s: ["the same words for each of them"] for s in ("x", "y", "z")})
    rows = [(1, "the words", "x", "a", 0), (2, "...", "x", "a", 0), (3, None, "x", "a", 0), (4, "A.", "y", "a", 0)]
    assert sorted(r["doc_id"] for r in langid.keep_identified(spark.createDataFrame(rows, DOCS), model).collect()) == [1, 4]


def test_blocks_of_mixing_do_not_depend_on_their_number(spark, monkeypatch):
    docs = spark.createDataFrame([(i, "t", None, f"s{i % 3 if i % 5 else 0}", 1) for i in range(600)], DOCS)

    def cells():
        return sorted(tuple(r) for r in mixing.schedule(docs).collect())

    want = cells()
    assert max(r[3] for r in want) == 15 and len({r[4] for r in want}) > 30
    monkeypatch.setattr(mixing, "BLOCKS_MOST", 8, raising=False)  # the bound at which blocks once grew
    monkeypatch.setattr(mixing, "STEPS", 7, raising=False)  # slots are handed on in several portions
    assert cells() == want


def test_near_copies_of_the_pipeline_come_from_fingerprints_too(spark, monkeypatch):
    words = [f"w{i}" for i in range(900)]
    near = [*words[:450], "other", *words[451:]]
    docs = spark.createDataFrame([(1, " ".join(words), None, None, 1), (2, " ".join(near), None, None, 1), (3, "quite another text of some words", None, None, 1)], DOCS)
    found, links = [], near_dedup.fingerprint_links
    monkeypatch.setattr(near_dedup, "fingerprint_links", lambda *a: found.append(links(*a)) or found[0])
    assert sorted(r[0] for r in near_dedup.keep_one(docs).select("doc_id").collect()) == [1, 3]
    assert found and found[0].where("a <> b").count() == 1


@pytest.mark.parametrize("depth", [1, 2, 3, 5, 8, 50])
def test_merge_by_fours_is_the_merge_by_one(depth):
    for alphabet, sizes in ((3, (1, 40, 700)), (255, (90_000, 3, 60_000)), (20, (500, 500))):
        rng = np.random.default_rng(depth)
        texts = [rng.integers(1, alphabet + 1, n).astype(np.uint8) for n in sizes]
        texts[-1][: min(len(texts[0]), 30)] = texts[0][:30]
        orders = [spans.rotation_order(t, max(depth, 8)) for t in texts]
        z, block, _ = spans.merge_transforms([t[o - 1] for t, o in zip(texts, orders)], depth)
        got, blocks = spans.merge_blocks(texts, orders, depth)
        assert (got == z).all() and (blocks - blocks[0] == block).all()

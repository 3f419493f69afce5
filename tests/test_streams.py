"""Searches over streams of several micro-batches: state is carried, late pieces are told."""

import json
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from packedmatch.operators import approx, nfa
from packedmatch.operators.engines import column
from packedmatch.streaming import carry

PIECES = [("a", 1, "ban"), ("b", 1, "xx"), ("a", 2, "anas"), ("b", 2, None), ("a", 3, ""), ("a", 4, "bananer"), ("b", 5, "ananas")]


def fed(spark, folder, batches):
    """A stream that takes a file a micro-batch."""
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, "key string, turn int, text string").coalesce(1).write.json(f"{folder}/{i}")
    parts = sorted(Path(folder).glob("*/part-*.json"))
    for i, p in enumerate(parts):
        import os

        os.utime(p, (1_700_000_000 + i * 10,) * 2)
    return spark.readStream.schema("key string, turn int, text string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).json(str(folder))


def batches_of(folder):
    return [json.loads(p.read_text().splitlines()[1]) for p in sorted(Path(folder, "checkpoint", "offsets").iterdir()) if p.name.isdigit()]


def test_state_is_carried_over_batches(spark, tmp_path):
    whole = {k: "".join(t or "" for key, _, t in PIECES if key == k) for k in "ab"}
    for name, run, plain in (
        ("approx", lambda s: carry.approx_stream(s, "key", "text", ["turn"], "banan", 1), lambda t: column("banan", t, 1)),
        ("regex", lambda s: carry.regex_stream(s, "key", "text", ["turn"], "b(a|n)*n"), lambda t: nfa.build("b(a|n)*n").ends(t)),
    ):
        source = fed(spark, tmp_path / f"{name}-in", [[p] for p in PIECES])
        out = carry.run_to_end(run(source), str(tmp_path / name))
        got = sorted((r["key"], r["end_pos"]) for r in out.collect())
        assert got == sorted((k, e) for k, t in whole.items() for e in plain(t)) and any(e > 3 for _, e in got)
        assert len(batches_of(tmp_path / name)) >= len(PIECES)


def test_late_pieces_are_refused_or_left_out(spark, tmp_path):
    late = [[("a", 1, "ban")], [("a", 3, "an")], [("a", 2, "XXX")], [("a", 4, "as")]]
    with pytest.raises(Exception, match="had been searched"):
        carry.run_to_end(carry.approx_stream(fed(spark, tmp_path / "x", late), "key", "text", ["turn"], "banan", 0), str(tmp_path / "o"))
    out = carry.run_to_end(carry.approx_stream(fed(spark, tmp_path / "y", late), "key", "text", ["turn"], "banan", 0, late="skip"), str(tmp_path / "p"))
    assert [(r["key"], r["end_pos"]) for r in out.collect()] == [("a", 5)]
    with pytest.raises(ValueError):
        carry.lateness(fed(spark, tmp_path / "z", late), "turn", "1 hour")
    df = spark.createDataFrame([("2024-01-01 00:00:00",), ("2024-01-01 05:00:00",)], "t string").select(F.col("t").cast("timestamp").alias("ts"))
    assert sorted(r["is_late"] for r in carry.lateness(df, "ts", "2 hours").collect()) == [False, True]


def test_registered_streams_run_in_several_batches(spark, sf):
    from packedmatch import surface, workloads

    workloads.queries()
    folder = surface._in_order(spark, f"{sf}/events.parquet", "events", ["ts", "event_id"], True)
    source = spark.readStream.schema(spark.read.parquet(folder).schema).option("maxFilesPerTrigger", 1).parquet(folder)
    seen = []
    source.writeStream.foreachBatch(lambda b, n: seen.append(tuple(b.agg(F.min("ts"), F.max("ts")).first()))).option("checkpointLocation", f"{folder}-c").trigger(availableNow=True).start().awaitTermination()
    assert len(seen) == 5 and [a for a, _ in seen[:4]] == sorted(a for a, _ in seen[:4]) and seen[4] == seen[0]
    assert all(e <= a for (_, e), (a, _) in zip(seen[:3], seen[1:4]))


def test_plain_baseline(spark):
    df = spark.createDataFrame([(1, "ananas bananer"), (2, None)], "id long, text string")
    assert {r["end_pos"] for r in approx.match_text(df, "id", "text", "banan", 1).collect()} == set(column("banan", "ananas bananer", 1))

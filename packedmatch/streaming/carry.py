"""Searches over streams of text pieces: a key's pieces, in order, are one text.

The state of a key is small: for k errors the last m + k characters and the number of characters so far, for an expression the set
of states and that number, and the place of the last piece. Pieces of one micro-batch are put in order within their key. A piece that
comes in a later micro-batch than one that belongs behind it is late: it stops the query (``late='refuse'``) or is left out
(``'skip'``), as the text before it has been searched without it. Keys that stay idle may be timed out (`ttl`), which forgets them.
"""

from __future__ import annotations

import pickle

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from packedmatch.operators.engines import ENGINES
from packedmatch.operators.regex import _automaton
from packedmatch.plans.planner import plan_approx
from packedmatch.session import ensure_shipped


def _pieces(pdfs, order: list[str], text: str, held: bytes | None, late: str) -> tuple[list[str], bytes | None]:
    """(texts of the pieces in order, place of the last one)."""
    rows = pd.concat(list(pdfs), ignore_index=True).sort_values(order, kind="stable")
    rows = rows[[isinstance(t, str) for t in rows[text]]]
    places = list(rows[order].itertuples(index=False, name=None))
    last, out = pickle.loads(held) if held else None, []
    for place, t in zip(places, rows[text]):
        if last is None or place >= last:
            last = place
            out.append(t)
        elif late == "refuse":
            raise ValueError(f"a piece at {place} came after one at {last} had been searched")
    return out, pickle.dumps(last) if last is not None else None


def approx_stream(stream: DataFrame, key: str, text: str, order: list[str], pattern: str, k: int, engine: str = "bits", ttl_ms: int | None = None, late: str = "refuse") -> DataFrame:
    """(key, end_pos): ends within k errors, counted over the whole text of the key."""
    plan = plan_approx(pattern, k, None, engine, None, None, "walk", False)
    ends, width = ENGINES[plan.engine].ends, plan.m + k
    ensure_shipped(stream.sparkSession)

    def run(keys, pdfs, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        tail, seen, last = state.get if state.exists else ("", 0, None)
        out: list[int] = []
        pieces, last = _pieces(pdfs, order, text, last, late)
        for piece in pieces:
            line = tail + piece
            got = range(1, len(line) + 1) if k >= plan.m else ends(pattern, line, k)
            out += [seen - len(tail) + j for j in got if j > len(tail)]
            seen += len(piece)
            tail = line[-width:]
        state.update((tail, seen, last))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame({key: [keys[0]] * len(out), "end_pos": out})

    kind = dict(stream.dtypes)[key]
    return stream.groupBy(key).applyInPandasWithState(run, f"{key} {kind}, end_pos long", "tail string, seen long, last binary", "append", GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout)


def regex_stream(stream: DataFrame, key: str, text: str, order: list[str], expression: str, ttl_ms: int | None = None, late: str = "refuse") -> DataFrame:
    """(key, end_pos): ends of substrings in the language, counted over the whole text of the key."""
    _automaton(expression)
    ensure_shipped(stream.sparkSession)

    def run(keys, pdfs, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        nfa = _automaton(expression)
        held, seen, last = state.get if state.exists else (b"", 0, None)
        s, final, out = int.from_bytes(held, "little"), 1 << nfa.final, []
        pieces, last = _pieces(pdfs, order, text, last, late)
        for piece in pieces:
            for c in piece:
                seen += 1
                s = nfa.step(s | 1, c)
                if s & final:
                    out.append(seen)
        state.update((s.to_bytes(-(-nfa.n // 8), "little"), seen, last))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame({key: [keys[0]] * len(out), "end_pos": out})

    kind = dict(stream.dtypes)[key]
    return stream.groupBy(key).applyInPandasWithState(run, f"{key} {kind}, end_pos long", "states binary, seen long, last binary", "append", GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout)


def window_counts(matches: DataFrame, ts: str, length: str, slide: str | None = None, gap: str | None = None, late: str = "1 hour", by: list[str] | None = None) -> DataFrame:
    """Counts in tumbling, sliding (`slide`) or session (`gap`) windows; rows later than `late` are dropped by the watermark."""
    w = F.session_window(ts, gap) if gap else F.window(ts, length, slide) if slide else F.window(ts, length)
    counted = matches.withWatermark(ts, late).groupBy(w.alias("w"), *(by or [])).agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), *(by or []), "n")


def lateness(batch: DataFrame, ts: str, late: str) -> DataFrame:
    """Rows of a micro-batch with `is_late`: whether they lie further back than `late` behind its latest time (a side measure, in foreachBatch)."""
    if batch.isStreaming:
        raise ValueError("lateness is told of a micro-batch: call it in foreachBatch")
    latest = batch.agg(F.max(ts)).first()[0]
    return batch.withColumn("is_late", F.col(ts) < F.lit(latest) - F.expr(f"interval {late}"))


def dedup(stream: DataFrame, ts: str, keys: list[str], late: str = "1 hour") -> DataFrame:
    """Rows whose keys repeat within the watermark are dropped."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def run_to_end(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Run a query over all there is, into Parquet below `folder`, and return what it wrote.

    Appended rows go to the file sink; a complete result is written anew by each micro-batch, and the last one counts.
    """
    spark, out, done = stream.sparkSession, f"{folder}/out", []
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", out).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{number}")
        done.append(number)

    writer.foreachBatch(put).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/{done[-1]}") if done else spark.createDataFrame([], stream.schema)

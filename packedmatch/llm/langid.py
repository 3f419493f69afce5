"""Language ID by cross-parsing entropy.

The text of each language, from a bounded sample of labelled documents, becomes a suffix automaton. A text is parsed
with each automaton: from a position the longest match is read, then the parse begins again after it. The number of
phrases, divided by the symbols read, tells how badly the language's text explains it; the language with the fewest
normalised phrases wins, ties to the smaller name. The score is the winner's share of the softmax of -rate / `TEMPERATURE`.

Every letter of a language's sample is a symbol of its own automaton. An automaton is a dense table state x symbol that
holds the next state and the phrases that end there, so a parse is a table lookup a symbol; with an alphabet so large that
the table would pass ``DENSE_MOST`` entries, its transitions are kept sorted and looked up. Many parses step together: texts are cut into blocks of ``BLOCK`` symbols
that are parsed side by side, and again from the state in which the block before ends until no state changes, which gives the parse of the whole text
(a block is left as it was where its parse is in the same state after ``SETTLE`` symbols). Symbols are lower-cased letters; every
run of other characters is one blank; letters that a language's sample lacks are one symbol, which its automaton does not know.

Sample bound: ``DOCS_EACH`` labelled documents a language, by hash of the id, and ``CHARS_EACH`` symbols of them, less where more than
``CHARS_ALL`` / ``CHARS_EACH`` languages share the bound; a longer text of the sample gives stretches from all over it. The
languages are all values of lang that labelled rows have.

Defined results: `und` and score 0 for a null text or one without a letter; an empty table gives no rows; without any
labelled row every text is `und`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from packedmatch.llm.common import bounded, documents
from packedmatch.session import ensure_shipped

DOCS_EACH, CHARS_EACH, CHARS_ALL, STRETCHES, BLOCK, SETTLE, TEMPERATURE, DENSE_MOST = 64, 60_000, 1_920_000, 8, 256, 48, 0.02, 8_000_000
FOLDS, HELD = 4, 2


def _letters() -> np.ndarray:
    """Lower-cased code point of every letter, 0 for what is no letter."""
    out = np.zeros(0x110000, np.int32)
    for c in range(0x110000):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


_LETTERS: np.ndarray | None = None


def letters() -> np.ndarray:
    global _LETTERS
    if _LETTERS is None:
        _LETTERS = _letters()
    return _LETTERS


def points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def suffix_automaton(line: list[int], symbols: int):
    """Transitions of the smallest automaton that reads exactly the substrings of `line`."""
    to, link, length = [{}], [-1], [0]
    last = 0
    for c in line:
        cur = len(to)
        to.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and c not in to[p]:
            to[p][c] = cur
            p = link[p]
        if p >= 0:
            q = to[p][c]
            if length[q] == length[p] + 1:
                link[cur] = q
            else:
                copy = len(to)
                to.append(dict(to[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                while p >= 0 and to[p].get(c) == q:
                    to[p][c] = copy
                    p = link[p]
                link[q] = link[cur] = copy
        last = cur
    return to


def parse_table(line: list[int], symbols: int) -> np.ndarray:
    """table[state * symbols + symbol] = next state * symbols * 4 + phrases that this symbol brings to an end.

    A symbol that even the start does not know is a phrase of its own and leads back to the start.
    """
    to = suffix_automaton(line, symbols)
    first = np.zeros(symbols, np.int32)
    for c, t in to[0].items():
        first[c] = t
    table = np.tile(np.where(first > 0, first * symbols * 4 + 1, 2), (len(to), 1)).astype(np.int32)
    table[0] = 1
    for s, row in enumerate(to):
        for c, t in row.items():
            table[s, c] = t * symbols * 4
    return table.ravel()


class Sparse:
    """The same steps from sorted transitions, for large alphabets; states are state * symbols."""

    def __init__(self, to: list[dict[int, int]], symbols: int):
        steps = sorted((s * symbols + c, t * symbols) for s, row in enumerate(to) for c, t in row.items())
        self.keys = np.array([k for k, _ in steps] + [np.iinfo(np.int64).max], np.int64)
        self.next = np.array([t for _, t in steps] + [0], np.int64)
        self.first = np.zeros(symbols, np.int64)
        for c, t in to[0].items():
            self.first[c] = t * symbols

    def step(self, state: np.ndarray, sym: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(next states, phrases that the symbols bring to an end)."""
        key = state + sym
        at = np.searchsorted(self.keys, key)
        goes = self.keys[at] == key
        first = self.first[sym]
        return np.where(goes, self.next[at], first), np.where(goes, 0, (state > 0).astype(np.int32) + (first == 0))


class Dense:
    def __init__(self, line: list[int], symbols: int):
        self.table = parse_table(line, symbols)

    def step(self, state, sym):
        v = self.table[state + sym]
        return v >> 2, v & 3


def phrases_of(line: list[int], to: list[dict[int, int]]) -> int:
    """The number of phrases, one symbol at a time; for tests."""
    n, s = 0, 0
    for c in line:
        if c in to[s]:
            s = to[s][c]
        else:
            n += 1 if s else 0
            s = to[0].get(c, 0)
            if not s:
                n += 1
    return n + (1 if s else 0)


class Model:
    """Languages, their automata, and the symbol of every code point in each."""

    def __init__(self, samples: dict[str, list[str]], chars: int = CHARS_EACH, dense_most: int = DENSE_MOST):
        lows = {}
        for lang, texts in sorted(samples.items()):
            got, n = [], 0
            for t in texts:
                if n >= chars:
                    break
                x = letters()[points(t)]
                got.append(x[: chars - n])
                n += len(got[-1])
            lows[lang] = got
        every = np.concatenate([x for g in lows.values() for x in g] or [np.zeros(0, np.int32)])
        self.known = np.unique(every[every > 0])
        self.symbols = len(self.known) + 2  # 0: blank, 1: a letter that all samples lack
        self.names, self.tables, self.own = [], [], []
        for lang, got in lows.items():
            line = np.concatenate([np.concatenate([[0], self.line(x)]) for x in got] or [np.zeros(0)]).astype(np.int64)
            letters_of = np.unique(line[line > 1])
            own = np.ones(self.symbols, np.int32)  # the language's own symbol of each; 1: a letter that its sample lacks
            own[0], own[letters_of] = 0, np.arange(2, len(letters_of) + 2)
            symbols, mine = len(letters_of) + 2, own[line[line != 1]].tolist()
            self.names.append(lang)
            self.own.append(own)
            self.tables.append(Dense(mine, symbols) if 2 * (len(mine) + 1) * symbols <= dense_most else Sparse(suffix_automaton(mine, symbols), symbols))

    def line(self, low: np.ndarray) -> np.ndarray:
        """Symbols of lower-cased letters (0 for others), with runs of blanks made one."""
        at = np.searchsorted(self.known, low)
        at[at == len(self.known)] = 0
        sym = np.where(low == 0, 0, np.where(self.known[at] == low if len(self.known) else False, at + 2, 1))
        keep = np.ones(len(sym), bool)
        keep[1:] = (sym[1:] != 0) | (sym[:-1] != 0)
        return sym[keep]

    def rates(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(texts x languages phrases a symbol, has a letter)."""
        sizes = np.array([len(t) for t in texts], np.int64)
        low = letters()[points("".join(texts))]
        owner = np.repeat(np.arange(len(texts)), sizes)
        has = np.bincount(owner, weights=low > 0, minlength=len(texts)) > 0
        at = np.searchsorted(self.known, low)
        at[at == len(self.known)] = 0
        sym = np.where(low == 0, 0, np.where(self.known[at] == low, at + 2, 1)).astype(np.int32) if len(self.known) else np.zeros(len(low), np.int32)
        keep = np.ones(len(sym), bool)
        keep[1:] = (sym[1:] != 0) | (sym[:-1] != 0) | (owner[1:] != owner[:-1])
        sym, owner = sym[keep], owner[keep]
        n = np.bincount(owner, minlength=len(texts))
        # blocks of BLOCK symbols of one text, longest first, so that the ones that still run are a prefix
        blocks = -(-n // BLOCK)
        text_at = np.concatenate([[0], np.cumsum(n)[:-1]])
        who = np.repeat(np.arange(len(texts)), blocks)
        inner = np.arange(len(who)) - np.repeat(np.cumsum(blocks) - blocks, blocks)
        start = text_at[who] + inner * BLOCK
        length = np.minimum(BLOCK, n[who] - inner * BLOCK)
        order = np.argsort(-length, kind="stable")
        who, start, length = who[order], start[order], length[order]
        # the block before each in its text, and whether it is its text's last
        at = np.empty(len(who), np.int64)
        at[order] = np.arange(len(who))
        prev = np.where(inner[order] > 0, at[np.maximum(order - 1, 0)], -1)
        final = inner[order] + 1 == blocks[who]
        out = np.zeros((len(texts), len(self.names)))
        for j, (table, own) in enumerate(zip(self.tables, self.own) if len(who) else ()):
            mine = own[sym]

            def parse(which: np.ndarray, state: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
                """(states after at most `most` symbols, phrases ended) of some blocks, longest first, from the states in which they are entered."""
                state, count, begin = state.copy(), np.zeros(len(which), np.int32), start[which]
                running = np.searchsorted(-length[which], -np.arange(min(most, int(length[which[0]]))), side="left")  # blocks longer than t
                for t, m in enumerate(running.tolist()):
                    state[:m], ended = table.step(state[:m], mine[begin[:m] + t])
                    count[:m] += ended
                return state, count

            entry = np.zeros(len(who), np.int64 if isinstance(table, Sparse) else np.int32)
            early, begun = parse(np.arange(len(who)), entry, SETTLE)
            end, count = parse(np.arange(len(who)), entry, BLOCK)
            while True:  # a parse soon falls into step wherever it begins, so what is carried on settles in a round or two
                carried = np.where(prev >= 0, end[prev], 0).astype(entry.dtype)
                changed = np.flatnonzero(carried != entry)
                if not len(changed):
                    break
                entry[changed] = carried[changed]
                after, got = parse(changed, entry[changed], SETTLE)
                same = after == early[changed]  # from here on it goes as before
                count[changed[same]] += got[same] - begun[changed[same]]
                early[changed], begun[changed] = after, got
                rest = changed[~same]
                if len(rest):
                    end[rest], count[rest] = parse(rest, entry[rest], BLOCK)
            out[:, j] = np.bincount(who, weights=count + (final & (end > 0)), minlength=len(texts))
        return out / np.maximum(n, 1)[:, None], has

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        if not self.names:
            return ["und"] * len(texts), np.zeros(len(texts))
        rate, has = self.rates([t or "" for t in texts])
        best = rate.argmin(axis=1)
        odds = np.exp((rate.min(axis=1)[:, None] - rate) / TEMPERATURE)
        score = np.where(has, 1 / odds.sum(axis=1), 0.0)
        return [self.names[b] if h else "und" for b, h in zip(best, has)], score


def fold(id_col: str, folds: int):
    return F.crc32(F.col(id_col).cast("string")) % folds


def spread(text: Column, most: int) -> Column:
    """A text, or equal stretches from all over it, `most` characters together, where it is longer."""
    n, each = F.length(text), most // STRETCHES
    parts = [F.substring(text, F.floor(n * i / STRETCHES).cast("int") + 1, F.lit(each)) for i in range(STRETCHES)]
    return F.when(n > most, F.concat_ws(" ", *parts)).otherwise(text)


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", folds: int = FOLDS, held: int | None = HELD, docs_each: int = DOCS_EACH) -> Model:
    """A model of at most `docs_each` labelled documents a language, those of least hash; fold `held` is not learned from."""
    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    if held is not None:
        rows = rows.where(fold(id_col, folds) != held)
    first = Window.partitionBy(lang_col).orderBy(F.xxhash64(F.col(id_col)), F.col(id_col))
    chosen = rows.select(id_col, lang_col).withColumn("_r", F.row_number().over(first)).where(F.col("_r") <= docs_each).select(id_col, lang_col, "_r").collect()
    ids = sorted({r[0] for r in chosen if r[0] is not None})
    texts = {r[0]: r[1] for r in rows.where(F.col(id_col).isin(ids)).select(id_col, spread(F.col(text_col), CHARS_EACH)).dropDuplicates([id_col]).collect()} if ids else {}
    samples: dict[str, list[str]] = {}
    for i, lang, _ in sorted(chosen, key=lambda r: (r[1], r[2])):
        if i in texts:
            samples.setdefault(lang, []).append(texts[i])
    return Model(samples, min(CHARS_EACH, CHARS_ALL // max(1, len(samples))))


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, lang_pred, score) of every row."""
    spark = docs.sparkSession
    ensure_shipped(spark)
    held = spark.sparkContext.broadcast(model)
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))

    def run(batches):
        m = held.value
        for b in bounded(batches, "_text", 1 << 20):
            names, score = m.predict(b.column("_text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("_id"), pa.array(names), pa.array(score)], ["_id", "lang_pred", "score"])

    out = texts.mapInArrow(run, f"_id {dict(texts.dtypes)['_id']}, lang_pred string, score double")
    return out.withColumnRenamed("_id", id_col)


def keep_identified(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The documents (all columns) whose language is told, that is not `und`; a tie between languages drops none."""
    spark = docs.sparkSession
    ensure_shipped(spark)
    held = spark.sparkContext.broadcast(model)
    place = docs.columns.index(text_col)

    def run(batches):
        m = held.value
        for b in bounded(batches, place, 1 << 20):
            names, _ = m.predict(b.column(place).to_pylist())
            yield b.filter(pa.array(np.array(names) != "und"))

    return docs.mapInArrow(run, docs.schema)


def op8_cross_parsing_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    out = identify(docs, fit(docs))
    held = F.coalesce(fold("doc_id", FOLDS) == HELD, F.lit(True))  # a row without an id is not learned from
    return out.select("doc_id", held.alias("held_out"), "lang_pred", "score")

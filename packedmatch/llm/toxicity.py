"""Toxicity by a bidirectional gated recurrent network with attention pooling, in numpy.

A run of more than ``WORD_BYTES`` bytes without a break (text written without blanks, joined words) is cut, between
characters, into consecutive pieces that are words each, so all of it is read. A word's input is the sum of its word
vector and the mean of its hashed character-trigram vectors; words of fewer than
``SEEN`` learned documents share one word vector and differ by their characters alone. Windows of
``WINDOW`` words that overlap by half are read in both directions by gated recurrent units; attention over the window's
states pools them; a text's score is the largest of its windows, and every window of the whole text is scored.

Learning: documents have labels, windows do not, so each step learns from a document's highest window (of clean
documents also from others). In the first epochs the highest is told by word counts alone: the window that holds the word seen
in the most toxic documents for its number of clean ones. Gradients are written out by hand (back through time), steps
are Adam's. ``SAMPLE`` labelled documents at most are learned from, those of least hash; of these, whole texts of up to ``LEARN_BYTES`` bytes
(longer ones are not in the sample, which bounds it by SAMPLE x LEARN_BYTES). Scoring has no such bounds.

Inference keeps, for each different word, its input to both directions' gates, so that a step is one gather and one small
product for all windows of a batch.

Defined results: null and empty texts, and texts without words, have score 0; without any labelled row, or any toxic one,
every score is 0; rows of labels with a null label are passed over; repeated rows are scored each.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packedmatch.llm.common import bounded, documents, sql_bytes, values
from packedmatch.session import ensure_shipped

WINDOW, STRIDE, HIDDEN, DIM, ATTEND = 32, 16, 8, 16, 12
WORD_ROWS, CHAR_ROWS, SEEN, SAMPLE, LEARN_BYTES, KEPT_WORDS = 1 << 15, 1 << 13, 4, 4000, 1 << 16, 200_000
FOLDS, HELD, WORD_BYTES = 5, 0, 40

#: Words are runs of digits, ASCII letters (lower-cased), `@`, `$`, `*`, `!` inside words, and non-ASCII bytes.
_TABLE = bytes(c + 32 if 0x41 <= c <= 0x5A else c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 or c in b"@$*" else 32 for c in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    words = text.translate(_TABLE).split() if text else []
    if words and len(max(words, key=len)) > WORD_BYTES:
        return [p for w in words for p in (pieces(w) if len(w) > WORD_BYTES else (w,))]
    return words


def pieces(run: bytes) -> list[bytes]:
    """Consecutive parts of at most WORD_BYTES bytes, cut where a UTF-8 character begins."""
    out, at = [], 0
    while len(run) - at > WORD_BYTES:
        end = at + WORD_BYTES
        while end > at and run[end] & 0xC0 == 0x80:
            end -= 1
        end = end if end > at else at + WORD_BYTES  # not UTF-8
        out.append(run[at:end])
        at = end
    return [*out, run[at:]]


def features(word: bytes, vocabulary: dict[bytes, int]) -> tuple[int, list[int]]:
    """Row of the word table (0: not in the vocabulary) and rows of the character table."""
    framed = b"<" + word + b">"
    return vocabulary.get(word, 0), [zlib.crc32(framed[i : i + 3], 7) % CHAR_ROWS for i in range(len(framed) - 2)]


def window_starts(n: int) -> list[int]:
    """Starts of the windows of n words; the last one ends with the text."""
    if n <= WINDOW:
        return [0] if n else []
    out = list(range(0, n - WINDOW + 1, STRIDE))
    return out if out[-1] == n - WINDOW else [*out, n - WINDOW]


def _sigmoid(x):
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Network:
    """Both directions step together: states are (windows, 2H), and U has a block for each direction."""

    def __init__(self, seed: int = 5):
        r = np.random.default_rng(seed)
        self.vocabulary: dict[bytes, int] = {}

        def rand(*shape, scale=None):
            return (r.standard_normal(shape) * (scale or 1 / np.sqrt(shape[0]))).astype(np.float32)

        h = HIDDEN
        self.p = {
            "word": np.zeros((WORD_ROWS, DIM), np.float32),
            "char": rand(CHAR_ROWS, DIM, scale=0.1),
            "wf": rand(DIM, 3 * h),
            "wb": rand(DIM, 3 * h),
            "bf": np.zeros(3 * h, np.float32),
            "bb": np.zeros(3 * h, np.float32),
            "uf": rand(h, 3 * h),
            "ub": rand(h, 3 * h),
            "wa": rand(2 * h, ATTEND),
            "va": rand(ATTEND),
            "wo": rand(2 * h),
            "bo": np.zeros(1, np.float32),
        }

    # gates are laid out (update, reset, candidate), each for both directions: columns [z_f z_b r_f r_b n_f n_b]
    @staticmethod
    def _lay(f: np.ndarray, b: np.ndarray) -> np.ndarray:
        h = HIDDEN
        return np.concatenate([f[..., :h], b[..., :h], f[..., h : 2 * h], b[..., h : 2 * h], f[..., 2 * h :], b[..., 2 * h :]], axis=-1)

    def _recurrent(self) -> np.ndarray:
        h, p = HIDDEN, self.p
        zero = np.zeros((h, 3 * h), np.float32)
        return np.concatenate([self._lay(p["uf"], zero), self._lay(zero, p["ub"])])

    def inputs(self, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Gate inputs of word vectors, for the forward and the backward direction."""
        p = self.p
        return e @ p["wf"] + p["bf"], e @ p["wb"] + p["bb"]

    def embed(self, word_rows: np.ndarray, char_rows: np.ndarray, char_owner: np.ndarray) -> np.ndarray:
        """Vectors of words; char_owner (sorted) tells the word of each character row."""
        n = len(word_rows)
        counts = np.maximum(np.bincount(char_owner, minlength=n), 1)
        at = np.searchsorted(char_owner, np.arange(n))
        sums = np.add.reduceat(self.p["char"][char_rows], at, axis=0) if n else np.zeros((0, DIM), np.float32)
        return self.p["word"][word_rows] + sums / counts[:, None].astype(np.float32)

    def states(self, gates_f: np.ndarray, gates_b: np.ndarray, index: np.ndarray, mask: np.ndarray | None, keep: list | None = None) -> np.ndarray:
        """(steps, windows, 2H) states; the backward half at [t] has read the words from the last to t."""
        n, steps, h = *index.shape, HIDDEN
        u = self._recurrent()
        uzr, un = np.ascontiguousarray(u[:, : 4 * h]), np.ascontiguousarray(u[:, 4 * h :])
        state = np.zeros((n, 2 * h), np.float32)
        out = np.empty((steps, n, 2 * h), np.float32)
        x = np.empty((n, 6 * h), np.float32)
        for t in range(steps):
            f, b = gates_f[index[:, t]], gates_b[index[:, steps - 1 - t]]
            for j in range(3):
                x[:, 2 * j * h : (2 * j + 1) * h] = f[:, j * h : (j + 1) * h]
                x[:, (2 * j + 1) * h : (2 * j + 2) * h] = b[:, j * h : (j + 1) * h]
            zr = _sigmoid(x[:, : 4 * h] + state @ uzr)
            z, r = zr[:, : 2 * h], zr[:, 2 * h :]
            c = np.tanh(x[:, 4 * h :] + (r * state) @ un)
            new = c + z * (state - c)
            if mask is not None:
                live = np.concatenate([np.repeat(mask[:, t : t + 1], h, 1), np.repeat(mask[:, steps - 1 - t : steps - t], h, 1)], 1)
                new = np.where(live, new, state)
            if keep is not None:
                keep.append((state, z, r, c, live if mask is not None else None))
            state = new
            out[t, :, :h] = state[:, :h]
            out[steps - 1 - t, :, h:] = state[:, h:]
        return out

    def pool(self, states: np.ndarray, mask: np.ndarray | None):
        """(logits, attention, hidden part of the attention, pooled)."""
        p = self.p
        a = np.tanh(states @ p["wa"])
        s = a @ p["va"]
        if mask is not None:
            s = np.where(mask.T, s, -1e9)
        w = np.exp(s - s.max(0))
        w /= w.sum(0)
        pooled = np.einsum("tn,tnh->nh", w, states)
        return pooled @ p["wo"] + p["bo"][0], w, a, pooled

    def gradients(self, rows: dict, index: np.ndarray, mask: np.ndarray, labels: np.ndarray):
        """(logits, gradient of each parameter) of the mean cross entropy; rows: features of the words that index names."""
        p, h, kept = self.p, HIDDEN, []
        e = self.embed(rows["word"], rows["char"], rows["owner"])
        gf, gb = self.inputs(e)
        states = self.states(gf, gb, index, mask, kept)
        logits, w, a, pooled = self.pool(states, mask)
        n, steps = index.shape
        g = ((_sigmoid(logits) - labels) / n).astype(np.float32)
        out = {"wo": pooled.T @ g, "bo": np.array([g.sum()], np.float32)}
        d_pool = g[:, None] * p["wo"]
        d_states = w[:, :, None] * d_pool
        d_w = np.einsum("nh,tnh->tn", d_pool, states)
        d_s = w * (d_w - (w * d_w).sum(0))
        out["va"] = np.einsum("tn,tna->a", d_s, a)
        d_a = d_s[:, :, None] * p["va"] * (1 - a * a)
        out["wa"] = np.einsum("tnh,tna->ha", states, d_a)
        d_states = d_states + d_a @ p["wa"].T
        u = self._recurrent()
        uzr, un = u[:, : 4 * h], u[:, 4 * h :]
        d_u = np.zeros_like(u)
        d_gf, d_gb = np.zeros_like(gf), np.zeros_like(gb)
        d = np.zeros((n, 2 * h), np.float32)
        for t in range(steps - 1, -1, -1):
            state, z, r, c, live = kept[t]
            d = d + np.concatenate([d_states[t, :, :h], d_states[steps - 1 - t, :, h:]], 1)
            passed = np.where(live, 0, d)
            dn = np.where(live, d, 0)
            d_c = dn * (1 - z) * (1 - c * c)
            d_z = dn * (state - c) * z * (1 - z)
            d_rs = d_c @ un.T
            d_r = d_rs * state * r * (1 - r)
            d_zr = np.concatenate([d_z, d_r], 1)
            d_u[:, : 4 * h] += state.T @ d_zr
            d_u[:, 4 * h :] += (r * state).T @ d_c
            d = passed + dn * z + d_rs * r + d_zr @ uzr.T
            np.add.at(d_gf, index[:, t], np.concatenate([d_z[:, :h], d_r[:, :h], d_c[:, :h]], 1))
            np.add.at(d_gb, index[:, steps - 1 - t], np.concatenate([d_z[:, h:], d_r[:, h:], d_c[:, h:]], 1))
        cols = [[0, 1], [2, 3], [4, 5]]
        out["uf"] = np.concatenate([d_u[:h, c[0] * h : (c[0] + 1) * h] for c in cols], 1)
        out["ub"] = np.concatenate([d_u[h:, c[1] * h : (c[1] + 1) * h] for c in cols], 1)
        out["wf"], out["wb"], out["bf"], out["bb"] = e.T @ d_gf, e.T @ d_gb, d_gf.sum(0), d_gb.sum(0)
        d_e = d_gf @ p["wf"].T + d_gb @ p["wb"].T
        out["word"], out["char"] = np.zeros_like(p["word"]), np.zeros_like(p["char"])
        np.add.at(out["word"], rows["word"], d_e)
        counts = np.maximum(np.bincount(rows["owner"], minlength=len(e)), 1).astype(np.float32)
        np.add.at(out["char"], rows["char"], (d_e / counts[:, None])[rows["owner"]])
        return logits, out


def feature_rows(words: list[bytes], vocabulary: dict[bytes, int]) -> dict:
    """Features of a list of words; `owner` names the word of each character row."""
    got = [features(w, vocabulary) for w in words]
    sizes = np.fromiter((len(c) for _, c in got), np.int64, len(got))
    return {"word": np.fromiter((w for w, _ in got), np.int64, len(got)), "char": np.fromiter((i for _, c in got for i in c), np.int64, int(sizes.sum())), "owner": np.repeat(np.arange(len(got)), sizes)}


def _windowed(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(windows x WINDOW indexes, mask) of one text's word numbers."""
    starts = np.array(window_starts(len(ids)), np.int64)
    at = starts[:, None] + np.arange(WINDOW)
    mask = at < len(ids)
    return ids[np.where(mask, at, 0)], mask


def train(samples: list[tuple[bytes, int]], epochs: int = 14, steps: int = 450, batch: int = 128, seed: int = 5) -> Network | None:
    """A network from (text, label) pairs, in `epochs` rounds or as many as make `steps` steps; None if a label is missing altogether."""
    texts = [(words_of(t), y) for t, y in samples]
    texts = [(w, y) for w, y in texts if w]
    if len({y for _, y in texts}) < 2:
        return None
    number: dict[bytes, int] = {}
    docs = [np.array([number.setdefault(w, len(number)) for w in ws], np.int64) for ws, _ in texts]
    y = np.array([v for _, v in texts], np.float32)
    in_toxic, in_clean = np.zeros(len(number)), np.zeros(len(number))
    for d, v in zip(docs, y):
        (in_toxic if v else in_clean)[np.unique(d)] += 1
    often = np.argsort(-(in_toxic + in_clean), kind="stable")[: WORD_ROWS - 1]
    words = list(number)
    net, rng = Network(seed), np.random.default_rng(seed)
    net.vocabulary = {words[i]: n + 1 for n, i in enumerate(often.tolist()) if in_toxic[i] + in_clean[i] >= SEEN}
    rows = feature_rows(words, net.vocabulary)
    odds = np.log((in_toxic + 0.1) / max(y.sum(), 1)) - np.log((in_clean + 0.5) / max((1 - y).sum(), 1)) + np.log1p(in_toxic)
    cut = [_windowed(d) for d in docs]
    index, mask = np.concatenate([i for i, _ in cut]), np.concatenate([m for _, m in cut])
    owner = np.repeat(np.arange(len(docs)), [len(i) for i, _ in cut])
    first = np.searchsorted(owner, np.arange(len(docs)))
    m1, m2, step = {k: np.zeros_like(v) for k, v in net.p.items()}, {k: np.zeros_like(v) for k, v in net.p.items()}, 0
    toxic = np.flatnonzero(y == 1)
    epochs = max(epochs, -(-steps * batch // (3 * len(docs))))
    for epoch in range(epochs):
        rank = np.where(mask, odds[index], -99).max(1) if 4 * epoch < epochs else net_logits(net, rows, index, mask)
        order = np.lexsort((-rank, owner))
        top = order[first]  # the highest window of each document
        other = rng.integers(0, len(owner), len(docs))
        other = other[y[owner[other]] == 0]  # more windows of clean documents
        weight = max(1, int(round((len(docs) + len(other) - len(toxic)) / (4 * max(len(toxic), 1)))))
        chosen = np.concatenate([top, other, *[top[toxic]] * (weight - 1)])
        rng.shuffle(chosen)
        for at in range(0, len(chosen), batch):
            own = chosen[at : at + batch]
            words, local = np.unique(index[own], return_inverse=True)
            part = sub_rows(rows, words)
            _, grads = net.gradients(part, local.reshape(index[own].shape), mask[own], y[owner[own]])
            step += 1
            rate = 0.01 * min(1.0, step / 20) * (1 - 0.8 * epoch / epochs)
            for k, g in grads.items():
                m1[k] = 0.9 * m1[k] + 0.1 * g
                m2[k] = 0.99 * m2[k] + 0.01 * g * g
                net.p[k] -= (rate * (m1[k] / (1 - 0.9**step)) / (np.sqrt(m2[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
    return net


def sub_rows(rows: dict, words: np.ndarray) -> dict:
    """Features of some of the words (sorted numbers)."""
    begin, end = np.searchsorted(rows["owner"], words), np.searchsorted(rows["owner"], words, side="right")
    sizes = end - begin
    at = np.repeat(begin - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))
    return {"word": rows["word"][words], "char": rows["char"][at], "owner": np.repeat(np.arange(len(words)), sizes)}


def net_logits(net: Network, rows: dict, index: np.ndarray, mask: np.ndarray) -> np.ndarray:
    gf, gb = net.inputs(net.embed(rows["word"], rows["char"], rows["owner"]))
    out = [net.pool(net.states(gf, gb, index[at : at + 1024], mask[at : at + 1024]), mask[at : at + 1024])[0] for at in range(0, len(index), 1024)]
    return np.concatenate(out)


class Scorer:
    """Scores of whole texts; keeps the gate inputs of the words it has met (at most KEPT_WORDS, then it begins anew)."""

    def __init__(self, net: Network | None):
        self.net = net
        self._begin()

    def _begin(self):
        self.number: dict[bytes, int] = {}
        self.f = np.zeros((1 << 14, 3 * HIDDEN), np.float32)
        self.b = np.zeros((1 << 14, 3 * HIDDEN), np.float32)

    def _learn(self, new: list[bytes]) -> None:
        n = len(self.number)
        while n + len(new) > len(self.f):
            self.f, self.b = np.concatenate([self.f, np.zeros_like(self.f)]), np.concatenate([self.b, np.zeros_like(self.b)])
        rows = feature_rows(new, self.net.vocabulary)
        self.f[n : n + len(new)], self.b[n : n + len(new)] = self.net.inputs(self.net.embed(rows["word"], rows["char"], rows["owner"]))
        self.number.update(zip(new, range(n, n + len(new))))

    def scores(self, texts) -> np.ndarray:
        out = np.zeros(len(texts))
        if self.net is None:
            return out
        if len(self.number) > KEPT_WORDS:
            self._begin()
        cut = [words_of(t) for t in texts]
        new = {w for ws in cut for w in ws}.difference(self.number)
        if new:
            self._learn(sorted(new))
        get, index, owner, short = self.number.__getitem__, [], [], []
        for i, ws in enumerate(cut):
            if not ws:
                continue
            ids = np.fromiter(map(get, ws), np.int64, len(ws))
            if len(ws) < WINDOW:
                short.append((i, ids))
                continue
            starts = np.array(window_starts(len(ws)))
            index.append(ids[starts[:, None] + np.arange(WINDOW)])
            owner.append(np.full(len(starts), i))
        if index:
            index, owner = np.concatenate(index), np.concatenate(owner)
            for at in range(0, len(index), 1024):
                part = index[at : at + 1024]
                logits = self.net.pool(self.net.states(self.f, self.b, part, None), None)[0]
                np.maximum.at(out, owner[at : at + 1024], _sigmoid(logits.astype(np.float64)))
        for at in range(0, len(short), 1024):
            cuts = [_windowed(ids) for _, ids in short[at : at + 1024]]
            part, mask = np.concatenate([c for c, _ in cuts]), np.concatenate([m for _, m in cuts])
            logits = self.net.pool(self.net.states(self.f, self.b, part, mask), mask)[0]
            out[[i for i, _ in short[at : at + 1024]]] = _sigmoid(logits.astype(np.float64))
        return out


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", folds: int = FOLDS, held: int | None = HELD, sample: int = SAMPLE) -> Network | None:
    """A network from at most `sample` labelled documents outside fold `held`, half of them toxic where there are so many."""
    known = labels.where(F.col(label_col).isNotNull()).select(F.col(id_col).alias("_l"), F.col(label_col).cast("int").alias("_y"))
    if held is not None:
        known = known.where(F.crc32(F.col("_l").cast("string")) % folds != held)
    drawn = []
    for y in (1, 0):
        drawn += known.where(F.col("_y") == y).orderBy(F.xxhash64("_l"), "_l").limit(sample // 2).collect()
    label = {r[0]: r[1] for r in sorted(drawn, key=lambda r: (r[0], r[1]))}
    if not label:
        return None
    chosen = docs.sparkSession.createDataFrame([(i,) for i in label], f"_l {dict(docs.dtypes)[id_col]}")
    texts = docs.select(F.col(id_col).alias("_i"), sql_bytes(text_col).alias("_t")).join(F.broadcast(chosen), F.col("_i") == F.col("_l")).where(F.octet_length("_t") <= LEARN_BYTES)
    got = {r["_i"]: bytes(r["_t"]) for r in texts.select("_i", "_t").collect()}
    return train([(got[i], label[i]) for i in sorted(got)])


def score(docs: DataFrame, net: Network | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every row."""
    spark = docs.sparkSession
    ensure_shipped(spark)
    shared = spark.sparkContext.broadcast(net)
    texts = docs.select(F.col(id_col).alias("_id"), sql_bytes(text_col).alias("_bytes"))

    def run(batches):
        scorer = Scorer(shared.value)
        for b in bounded(batches, "_bytes", 1 << 20):
            yield pa.RecordBatch.from_arrays([b.column("_id"), pa.array(scorer.scores(values(b, "_bytes")))], ["_id", "score"])

    return texts.mapInArrow(run, f"_id {dict(texts.dtypes)['_id']}, score double").withColumnRenamed("_id", id_col)


def op7_recurrent_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    out = score(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return out.select("doc_id", F.coalesce(F.crc32(F.col("doc_id").cast("string")) % FOLDS == HELD, F.lit(True)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))

"""Simple-8b: word-aligned coding of non-negative integers, in numpy.

A 64-bit word has a selector in its four highest bits and up to 120 values of equal width below. Values are coded in
chunks of ``CHUNK``; a chunk begins at a new word, so that chunks are coded and decoded side by side, and the word at
which each begins is stored. A value of 2^60 or more follows an escape word as it is.
"""

from __future__ import annotations

import numpy as np

CHUNK = 1024
#: Fixed values: (values in a word, bits of each) by selector; selector 0 is the escape.
SELECTORS = ((1, 64), (120, 0), (60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))
COUNTS = np.array([c for c, _ in SELECTORS], np.int64)
_LONGEST = 120


def widths(values: np.ndarray) -> np.ndarray:
    """Bits that each value needs."""
    v = values.astype(np.uint64)
    if len(v) and v.max() < 1 << 52:  # the exponent of a double tells the width exactly
        return np.where(v == 0, 0, (v.astype(np.float64).view(np.uint64) >> np.uint64(52)).astype(np.int64) - 1022).astype(np.uint8)
    w = np.zeros(len(v), np.uint8)
    for b in (32, 16, 8, 4, 2, 1):
        big = v >= np.uint64(1) << np.uint64(b)
        w[big] += b
        v = np.where(big, v >> np.uint64(b), v)
    return w + (v > 0).astype(np.uint8)


def encode(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(words, first word of each chunk and the end)."""
    values = np.ascontiguousarray(values, np.uint64)
    n = len(values)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(1, np.uint32)
    rows = -(-n // CHUNK)
    held = np.zeros((rows, CHUNK + _LONGEST), np.uint64)
    flat = np.zeros(rows * CHUNK, np.uint64)
    flat[:n] = values
    held[:, :CHUNK] = flat.reshape(rows, CHUNK)
    w = np.zeros(held.shape, np.uint8)
    w[:, :CHUNK] = widths(flat).reshape(rows, CHUNK)
    # widest of the next c values, for each c of a selector, from narrower windows
    best = np.full((rows, CHUNK), 0, np.uint8)
    widest, span = w, 1
    for s in range(len(SELECTORS) - 1, 0, -1):
        count, bits = SELECTORS[s]
        while span < count:
            step = min(span, count - span)
            nxt = widest.copy()
            np.maximum(widest[:, : widest.shape[1] - step], widest[:, step:], out=nxt[:, : widest.shape[1] - step])
            widest, span = nxt, span + step
        fits = widest[:, :CHUNK] <= bits
        if not fits.any():
            break  # a wider window with narrower values cannot fit either
        best[fits] = s
    # all chunks take their next word together: word t of each that still has values
    ends = np.minimum(CHUNK, n - np.arange(rows) * CHUNK)
    at, live = np.zeros(rows, np.int64), np.arange(rows)
    base_of = np.arange(rows) * CHUNK
    flat_best = best.ravel()
    steps = []
    while len(live):
        p = at[live]
        s = flat_best[base_of[live] + p]
        steps.append((live, p, s))
        p = p + COUNTS[s]
        at[live] = p
        more = p < ends[live]
        if not more.all():
            live = live[more]
    table = np.zeros((rows, len(steps)), np.int32)  # 1 + place and selector of each word; 0 where a chunk has no more
    for t, (own, p, s) in enumerate(steps):
        table[own, t] = 1 + (p << 4 | s)
    which, step = np.nonzero(table)
    coded = table[which, step] - 1
    where, picked = (coded >> 4).astype(np.int64), (coded & 15).astype(np.int64)
    escaped = picked == 0
    takes = 1 + escaped.astype(np.int64)
    place = np.cumsum(takes) - takes
    words = np.zeros(int(takes.sum()), np.uint64)
    base = which * (CHUNK + _LONGEST) + where
    flat = held.ravel()
    for s in np.unique(picked).tolist():
        own = np.flatnonzero(picked == s)
        if s == 0:
            words[place[own] + 1] = flat[base[own]]
            continue
        count, bits = SELECTORS[s]
        word = np.full(len(own), np.uint64(s) << np.uint64(60))
        if bits:
            for j in range(count):
                word |= flat[base[own] + j] << np.uint64(j * bits)
        words[place[own]] = word
    starts = np.concatenate([[0], np.cumsum(np.bincount(which, weights=takes, minlength=rows))]).astype(np.uint32)
    return words, starts


def decode(words: np.ndarray, starts: np.ndarray, n: int) -> np.ndarray:
    """The n values."""
    if not n:
        return np.zeros(0, np.uint64)
    rows = len(starts) - 1
    selector = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    for i in np.flatnonzero(selector == 0).tolist():  # an escape, unless it is itself what follows an escape
        if not raw[i]:
            raw[i + 1] = True
    row = np.repeat(np.arange(rows), np.diff(starts.astype(np.int64)))
    takes = np.where(raw, 0, COUNTS[selector])
    upto = np.cumsum(takes) - takes
    local = upto - upto[starts[:-1].astype(np.int64)][row]
    out = np.zeros(rows * (CHUNK + _LONGEST), np.uint64)
    base = row * (CHUNK + _LONGEST) + local
    for s in np.unique(selector[~raw]).tolist():
        own = np.flatnonzero((selector == s) & ~raw)
        if s == 0:
            out[base[own]] = words[own + 1]
            continue
        count, bits = SELECTORS[s]
        if bits:
            mask = np.uint64((1 << bits) - 1)
            for j in range(count):
                out[base[own] + j] = (words[own] >> np.uint64(j * bits)) & mask
    return out.reshape(rows, -1)[:, :CHUNK].ravel()[:n]


def encode_plain(values: list[int]) -> list[int]:
    """The same words, one value at a time; for tests."""
    out, i = [], 0
    while i < len(values):
        end = min(len(values), (i // CHUNK + 1) * CHUNK)
        for s in range(1, len(SELECTORS)):
            count, bits = SELECTORS[s]
            part = values[i : min(end, i + count)]
            if all(v < 1 << bits for v in part):
                out.append(s << 60 | sum(v << (j * bits) for j, v in enumerate(part)))
                i += count
                break
        else:
            out += [0, values[i]]
            i += 1
        i = min(i, end)
    return out

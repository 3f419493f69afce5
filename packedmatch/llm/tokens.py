"""Token-id output: whole texts to ids, ids to Simple-8b files in ascending doc_id order, and back.

Ids come from a byte-level BPE vocabulary of the `tokenizers` library. Such a vocabulary never merges across the start of a
blank that follows a non-blank, so a text is cut there and the ids of each different piece are asked from the library
once and kept (``KEPT`` pieces a worker, more until the next slice begins); a text that holds a special token's string is encoded in one go.

File format: a block holds the ids of consecutive documents, about ``BLOCK_IDS`` of them (a longer document is a block), as
one binary value of a Parquet row, which Spark writes and commits:

    "S8T1" | documents u32 | ids u64 | chunks u32 | doc ids i64[documents] | lengths u32[documents] | first words u32[chunks + 1] | words u64[]

Rows also carry the number of the writing task, of the block in it and of the task's ids before it. Documents are
range-partitioned by doc_id and sorted, so (task, block) is the order of doc_id; a block's first position is that number and the sum
over earlier tasks, of which there is a row each.

Defined results: a null or empty text is its end id alone; rows that repeat a doc_id follow each other; a null doc_id comes
first, as the smallest number; an empty table gives an empty file.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from itertools import chain, compress, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from packedmatch.llm import simple8b
from packedmatch.llm.common import bounded, documents
from packedmatch.session import Scratch, ensure_shipped

END_ID, BLOCK_IDS, KEPT, LINE = 2, 1 << 20, 1_200_000, 4096
#: Bytes of text whose different pieces are looked up together.
SLICE = 2 << 20
_MAGIC, _HEAD, _NULL_ID = b"S8T1", struct.Struct("<4sIQI"), -(2**63)
#: A blank that follows a non-blank; texts without white space before a blank or a line feed are cut at all of both.
_CUT = re.compile(r"(?<=\S) ")
_RUN = -2
#: Keys of the kept pieces that are no strings: a text's first piece (which has no blank before it) and the end id.
_END = ("end",)
#: Marks that the vocabulary's pattern parts, in one piece, from the letters before them.
_MARKS = "".join(chr(c) for c in range(0x21, 0x7F) if not chr(c).isalnum())
#: Letters below this are letters in every version of Unicode.
_STABLE = 0x220
#: A piece of such letters, perhaps after a line feed or before marks.
_WORD = r"\A\n?[" + "".join(chr(c) for c in range(_STABLE) if chr(c).isalpha()) + "]+[" + "".join(f"\\{c}" for c in _MARKS) + r"]*\z"


def _alphabet(feed: bool = False) -> dict[int, str]:
    """The byte-level alphabet: printable bytes of Latin-1 stand for themselves, the others follow from U+0100; without `feed`, line feeds stay to part words."""
    out, n = {}, 0
    for b in range(256):
        if not (0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b):
            out[b] = chr(256 + n)
            n += 1
    if not feed:
        del out[10]
    return out


_ALPHABET = _alphabet()


def _askable(piece: str | tuple) -> bool:
    """Whether a piece can be asked by itself: it does not end in white space, which a next one could go on, or stands whole."""
    if type(piece) is tuple:
        return piece[0] == "blank" or not piece[1][-1].isspace()
    return bool(piece) and not piece[-1].isspace()


def _strings(pieces: pa.Array) -> list[str]:
    """Pieces without blanks as strings of Python, many at once."""
    if not len(pieces):
        return []
    joined = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(pieces)], pa.int32()), pieces), " ")
    return joined[0].as_py().split(" ")


class Encoder:
    """Ids of texts, with the ids of pieces kept."""

    def __init__(self, path: str, end: int | None = END_ID, kept: int = KEPT):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, models, pre_tokenizers

        self.tok, self.end, self.kept = Tokenizer.from_file(path), end, kept
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        # the file's model without its pattern, for pieces that the pattern leaves whole; a cache of words would only miss
        model = json.loads(self.tok.to_str())["model"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.letters = Tokenizer(models.BPE(vocab=model["vocab"], merges=merges, cache_capacity=0))
        self.letters.pre_tokenizer = pre_tokenizers.CharDelimiterSplit("\n")
        self.bytes_of = np.zeros(max(model["vocab"].values()) + 1, np.int64)  # a character of the byte-level alphabet is a byte
        self.bytes_of[list(model["vocab"].values())] = [len(t) for t in model["vocab"]]
        self.feed = model["vocab"][_alphabet(feed=True)[10]]
        self._forget()

    def _forget(self) -> None:
        self.number: dict[str, int] = {}
        self.ids, self.used = np.zeros(1 << 20, np.uint32), 0
        self.first, self.length, self.asked = (np.zeros(1 << 16, np.int32) for _ in range(3))
        if self.end is not None:
            self._add([_END], np.ones(1, np.int64), np.array([self.end], np.uint32))
            self.asked[0] = 2

    def _purge(self) -> None:
        """Keep the pieces asked for more than once, those asked for most if these are over half of what may be kept."""
        n = len(self.number)
        asked = self.asked[:n]
        least = 2 if np.count_nonzero(asked > 1) <= self.kept // 2 else int(np.partition(asked, n - self.kept // 2)[n - self.kept // 2]) + 1
        stay = asked >= least
        stay[0] &= self.end is None  # the end id, which is added anew
        old, ids, first, length = np.flatnonzero(stay), self.ids, self.first, self.length
        pieces = list(compress(self.number, stay.tolist()))  # numbers follow the order in which pieces were added
        self._forget()
        sizes = length[old].astype(np.int64)
        at = np.repeat(first[old] - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))
        self._add(pieces, sizes, ids[at])

    def _add(self, pieces: list[str], sizes: np.ndarray, flat: np.ndarray) -> np.ndarray:
        """Keep the ids of new pieces: their numbers."""
        n = len(self.number)
        while n + len(pieces) > len(self.first):
            self.first, self.length, self.asked = (np.concatenate([x, np.zeros_like(x)]) for x in (self.first, self.length, self.asked))
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.first[n : n + len(pieces)] = self.used + np.cumsum(sizes) - sizes
        self.length[n : n + len(pieces)] = sizes
        self.ids[self.used : self.used + len(flat)] = flat
        self.used += len(flat)
        self.number.update(zip(pieces, range(n, n + len(pieces))))
        return np.arange(n, n + len(pieces))

    def _learn(self, pieces: list) -> np.ndarray:
        """Numbers of different pieces not known yet, with their ids kept from now on; `_RUN` for those that end in white space.

        Letters are asked in long joined lines; a line feed before them and marks after them are added; others go one by one.
        """
        out = np.full(len(pieces), _RUN, np.int64)
        held = pa.array([None if type(p) is tuple else p for p in pieces], pa.string())
        worded = pc.fill_null(pc.match_substring_regex(held, _WORD), False)
        own = np.flatnonzero(worded.to_numpy(zero_copy_only=False))
        others = np.ones(len(pieces), bool)
        others[own] = False
        others = [i for i in np.flatnonzero(others).tolist() if _askable(pieces[i])]
        out[others] = self._learn_whole([pieces[i] for i in others])
        words = held.filter(worded)
        coded = pc.ascii_rtrim(words, _MARKS).dictionary_encode()
        heads, which = _strings(coded.dictionary), coded.indices.to_numpy()
        number = np.fromiter(map(self.number.get, heads, repeat(-1)), np.int64, len(heads))
        fed, plain = (f(coded.dictionary).to_numpy(zero_copy_only=False) for f in (lambda x: pc.starts_with(x, "\n"), pc.string_is_ascii))
        for before in (True, False):
            for ascii_only in (True, False):
                line = np.flatnonzero((number < 0) & (fed == before) & (plain == ascii_only))
                for at in range(0, len(line), LINE):
                    part = line[at : at + LINE]
                    number[part] = self._learn_line([heads[i] for i in part.tolist()], before, ascii_only)
        out[own] = number[which]
        marked = pc.binary_length(words).to_numpy() > pc.binary_length(coded.dictionary).to_numpy()[which]
        if marked.any():
            own, which = own[marked], which[marked]
            made = [pieces[i] for i in own.tolist()]
            ends_of = [p[len(heads[i]) :] for p, i in zip(made, which.tolist())]
            tails = {t: i for i, t in enumerate(dict.fromkeys(ends_of))}
            ids = [self.tok.encode(t, add_special_tokens=False).ids for t in tails]
            held, sizes_of = np.array(list(chain.from_iterable(ids)), np.uint32), np.array(list(map(len, ids)), np.int64)
            first_of = np.cumsum(sizes_of) - sizes_of
            head, tail = number[which], np.fromiter(map(tails.get, ends_of), np.int64, len(made))
            less, more = self.length[head], sizes_of[tail]
            ends = np.cumsum(less + more)
            flat = np.empty(int(ends[-1]), np.uint32)
            for sizes, starts, source, base in ((less, self.first[head], self.ids, ends - less - more), (more, first_of[tail], held, ends - more)):
                inner = np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes)
                flat[np.repeat(base, sizes) + inner] = source[np.repeat(starts, sizes) + inner]
            out[own] = self._add(made, less + more, flat)
        return out

    def _learn_line(self, words: list[str], before: bool, ascii_only: bool) -> np.ndarray:
        """Words of letters, after a blank or after a line feed: the model reads them in one line, and bytes of its ids tell where each ends."""
        sent = words if not before else [w[1:] for w in words]
        raw = "\n".join(sent).encode()
        sizes = np.diff(np.flatnonzero(np.frombuffer(raw, np.uint8) == 10), prepend=-1, append=len(raw)) - 1
        line = raw.decode("latin-1")
        if not ascii_only:
            line = line.translate(_ALPHABET)
        if not before:
            line = "Ġ" + line.replace("\n", "\nĠ")
        got = self.letters.encode_batch_fast([line], add_special_tokens=False)[0].ids
        flat = np.fromiter(got, np.uint32, len(got))
        ends = np.searchsorted(np.cumsum(self.bytes_of[flat]), np.cumsum(sizes + (0 if before else 1)), side="left") + 1
        counts = np.diff(ends, prepend=0)
        if before:
            flat = np.insert(flat, ends - counts, self.feed)
            counts += 1
        return self._add(words, counts, flat)

    def _learn_whole(self, pieces: list) -> np.ndarray:
        if not pieces:
            return np.zeros(0, np.int64)
        asked = [p[1] if isinstance(p, tuple) else p if p[:1] == "\n" else " " + p for p in pieces]
        got = [e.ids for e in self.tok.encode_batch_fast(asked, add_special_tokens=False)]
        sizes = np.fromiter(map(len, got), np.int64, len(got))
        return self._add(pieces, sizes, np.fromiter(chain.from_iterable(got), np.uint32, int(sizes.sum())))

    @staticmethod
    def careful_pieces(text: str) -> list:
        """A text's pieces, whatever it is: only blanks after a non-blank part them. Each stands for a blank and itself, but for tuples (their string)."""
        cut = _CUT.split(text)
        cut[1:] = [("blank", " " + p) if not p or p[0] == "\n" or p[-1].isspace() else p for p in cut[1:]]
        if cut[0]:
            cut[0] = ("first", cut[0])
        elif len(cut) > 1:
            del cut[0]
        return cut

    def _pieces(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(numbers of all pieces of texts that have white space only as blanks and line feeds, how many each text has).

        A piece stands for a blank and itself, but for one that begins with a line feed (itself), a text's first (a tuple) and the end id. Each different piece is
        looked up once.
        """
        cut = pc.split_pattern(pc.replace_substring(texts, "\n", " \n"), " ")
        flat, lengths = cut.flatten(), pc.list_value_length(cut).to_numpy()
        begins = np.cumsum(lengths, dtype=np.int64) - lengths
        inner = np.ones(len(flat), bool)
        inner[begins] = False
        coded = flat.filter(pa.array(inner)).dictionary_encode()
        firsts = flat.filter(pa.array(~inner)).to_pylist()
        opened = np.fromiter(map(bool, firsts), bool, len(firsts))
        ended = self.end is not None
        sizes = lengths - 1 + opened + ended
        ends = np.cumsum(sizes, dtype=np.int64)
        which = np.empty(int(ends[-1]), np.int32)
        rest = np.ones(len(which), bool)
        at = (ends - sizes)[opened]
        rest[at] = False
        rest[ends[: len(ends) if ended else 0] - 1] = False
        which[rest] = self._numbers(_strings(coded.dictionary)).astype(np.int32)[coded.indices.to_numpy()]
        which[at] = self._numbers([("first", p) for p in firsts if p])
        if ended:
            which[ends - 1] = self.number[_END]
        return which, sizes

    def _numbers(self, line: list) -> np.ndarray:
        """Numbers of pieces, learned where new; `_RUN` for white space before a cut."""
        which = np.fromiter(map(self.number.get, line, repeat(-1)), np.int64, len(line))
        missing = np.flatnonzero(which < 0).tolist()
        if missing:
            unknown = [line[i] for i in missing]
            different = dict.fromkeys(unknown)
            learned = self._learn(list(different))
            if len(different) < len(unknown):
                different = dict(zip(different, learned.tolist()))
                learned = np.fromiter(map(different.get, unknown), np.int64, len(unknown))
            which[missing] = learned
        return which

    def _ids(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of numbered pieces, where those of each end, from 0)."""
        lengths = self.length[which]
        ends = np.concatenate([[0], np.cumsum(lengths)])
        at = np.repeat(self.first[which] - ends[:-1], lengths)
        at += np.arange(ends[-1])
        return self.ids[at], ends

    def encode(self, texts: pa.Array | list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, with the end id after each; number of ids of each)."""
        if len(self.number) > self.kept:
            self._purge()
        if not len(texts):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        texts = pc.fill_null(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string()), "")
        whole, special = {}, np.zeros(len(texts), bool)
        for s in self.special:
            special |= pc.match_substring(texts, s).to_numpy(zero_copy_only=False)
        if special.any():
            for i in np.flatnonzero(special).tolist():
                whole[i] = np.array(self.tok.encode(texts[i].as_py(), add_special_tokens=False).ids, np.uint32)
            texts = pc.if_else(pa.array(special), "", texts)
        which, sizes = self._pieces(texts)
        starts = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        runs = np.flatnonzero(which == _RUN)
        if len(runs):  # texts with white space before a cut
            rest = np.ones(len(which), bool)
            for i in np.unique(np.searchsorted(starts, runs, side="right") - 1).tolist():
                own = [("blank", p[1]) if type(p) is tuple and p[1][-1].isspace() else p for p in self.careful_pieces(texts[i].as_py())]
                whole[i] = self._ids(self._numbers(own))[0]
                sizes[i] = 1 if self.end is not None else 0
                rest[starts[i] : starts[i + 1] - sizes[i]] = False
            which, starts = which[rest], np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        self.asked[: len(self.number)] += np.bincount(which, minlength=len(self.number))
        ids, ends = self._ids(which)
        counts = np.diff(ends[starts])
        if whole:
            parts = np.split(ids, np.cumsum(counts)[:-1])
            for i, own in whole.items():
                parts[i] = np.concatenate([own, parts[i]])
                counts[i] += len(own)
            ids = np.concatenate(parts)
        return ids, counts


_ENCODERS: dict[tuple, Encoder] = {}


def encoder(path: str, end: int | None) -> Encoder:
    """The worker process's encoder; what it has kept serves its later tasks."""
    if (path, end) not in _ENCODERS:
        _ENCODERS[path, end] = Encoder(path, end)
    return _ENCODERS[path, end]


def pack_block(doc_ids: np.ndarray, lengths: np.ndarray, ids: np.ndarray) -> bytes:
    words, starts = simple8b.encode(ids)
    return b"".join([_HEAD.pack(_MAGIC, len(doc_ids), len(ids), len(starts) - 1), doc_ids.astype("<i8").tobytes(), lengths.astype("<u4").tobytes(), starts.astype("<u4").tobytes(), words.astype("<u8").tobytes()])


def unpack_block(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc ids, lengths, ids)."""
    magic, docs, n, chunks = _HEAD.unpack_from(data)
    if magic != _MAGIC:
        raise ValueError("not a block of token ids")
    at = _HEAD.size
    doc_ids = np.frombuffer(data, "<i8", docs, at)
    at += 8 * docs
    lengths = np.frombuffer(data, "<u4", docs, at)
    at += 4 * docs
    starts = np.frombuffer(data, "<u4", chunks + 1, at)
    at += 4 * (chunks + 1)
    words = np.frombuffer(data, "<u8", int(starts[-1]), at)
    return doc_ids, lengths, simple8b.decode(words, starts, n).astype(np.uint32)


_BLOCKS = "task int, block int, n_docs int, n_ids long, before long, data binary"


def encoded_blocks(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", end_id: int | None = END_ID, block_ids: int = BLOCK_IDS) -> DataFrame:
    """Blocks (_BLOCKS) of the ids of all rows, in ascending order of id."""
    ensure_shipped(docs.sparkSession)
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(_NULL_ID)).alias("_id"), F.col(text_col).alias("_text"))

    def run(batches):
        coder, task, block, before = encoder(tokenizer_path, end_id), TaskContext.get().partitionId(), 0, 0
        names, sizes, held, n = [], [], [], 0

        def out():
            doc_ids, lengths, ids = np.concatenate(names), np.concatenate(sizes), np.concatenate(held)
            return pa.RecordBatch.from_arrays([pa.array([task], pa.int32()), pa.array([block], pa.int32()), pa.array([len(doc_ids)], pa.int32()), pa.array([len(ids)], pa.int64()), pa.array([before], pa.int64()), pa.array([pack_block(doc_ids, lengths, ids)])], ["task", "block", "n_docs", "n_ids", "before", "data"])

        for b in bounded(batches, "_text", SLICE):
            ids, counts = coder.encode(b.column("_text"))
            names.append(b.column("_id").to_numpy())
            sizes.append(counts)
            held.append(ids)
            n += len(ids)
            if n >= block_ids:
                yield out()
                names, sizes, held, n, block, before = [], [], [], 0, block + 1, before + n
        if names:
            yield out()

    return rows.repartitionByRange("_id").sortWithinPartitions("_id").mapInArrow(run, _BLOCKS)


def decoded(blocks: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids): every document of the blocks with its ids, start counted over all documents before it."""
    return _read(blocks, "doc_id long, start long, n_tokens long, ids array<int>", lambda x: x.tolist())


def digests(blocks: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document of the blocks."""
    return _read(blocks, "doc_id long, start long, n_tokens long, ids_crc32 long", lambda x: zlib.crc32(x.astype("<u4").tobytes()))


def _read(blocks: DataFrame, schema: str, told) -> DataFrame:
    ensure_shipped(blocks.sparkSession)
    # as many rows as tasks wrote, so that they are broadcast: what the tasks before each wrote
    tasks = blocks.groupBy("task").agg(F.sum("n_ids").alias("_n"))
    bases = tasks.select(F.col("task").alias("_t"), F.coalesce(F.sum("_n").over(Window.orderBy("task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    placed = blocks.join(F.broadcast(bases), F.col("task") == F.col("_t")).select((F.col("_base") + F.col("before")).alias("first"), "data")
    name = schema.split(", ")[-1].split()[0]
    kind = pa.list_(pa.int32()) if name == "ids" else pa.int64()

    def run(batches):
        for b in batches:
            for first, data in zip(b.column("first").to_pylist(), b.column("data").to_pylist()):
                doc_ids, lengths, ids = unpack_block(data)
                ends = np.cumsum(lengths.astype(np.int64))
                begins = ends - lengths
                what = [told(ids[a:e]) for a, e in zip(begins.tolist(), ends.tolist())]
                names = pa.array(doc_ids)
                names = pc.if_else(pc.equal(names, _NULL_ID), pa.scalar(None, pa.int64()), names)
                yield pa.RecordBatch.from_arrays([names, pa.array(first + begins), pa.array(lengths.astype(np.int64)), pa.array(what, kind)], ["doc_id", "start", "n_tokens", name])

    return placed.mapInArrow(run, schema)


def write_tokens(docs: DataFrame, path: str, tokenizer_path: str, **options) -> None:
    """Write the files; the values are dense already, so Parquet does not compress them again."""
    encoded_blocks(docs, tokenizer_path, **options).write.option("compression", "none").parquet(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    return decoded(spark.read.schema(_BLOCKS).parquet(path))


def op4_simple8b_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    from packedmatch import _tokenizer_assets

    scratch = Scratch(spark)
    path = f"{scratch.root}/tokens"
    write_tokens(documents(spark, sf_dir), path, _tokenizer_assets.path("byte_bpe_50k.json"))
    return digests(spark.read.schema(_BLOCKS).parquet(path))

"""BPE encoding and decoding through a table of distinct words.

Texts are split into words as the tokenizer's file says, each distinct word is
encoded once and decoded once, and both come back by position.  The table has
two parts.  Frequent words, at most HOT_WORDS of them, are found by counts and
sent to every task, which lays a text out as their numbers and leaves a mark
for every other word.  The other words go, with the text's digest and their
place, to the task that owns the word; it encodes each once and sends ids and
pieces back to the text, sorted by place.  So no frequent word is ever a key, a
text of many copies has frequent words only, and what is broadcast does not
grow with the corpus.  A text without marks is finished where it was read.

Decoding joins the ids of every distinct word with the table (id, piece), whose
size the vocabulary fixes; a text's pieces are its words' pieces in order.

Counts that only choose frequent words are taken over runs of texts; a word met
once in a run is left out, so it can miss the frequent ones with at most one
occurrence a run, and is then handled like any rare word.

A word is recognised by hash and then compared by its characters.  Literal
special tokens are words of their own.  Texts of characters beyond the range in
which the splitting here was compared with the library's are split by the
library and use the same table.

Results by case: null counts as empty and gives no ids; repeated rows get
equal values each, null and repeated ids included; a very long text is one row
of packed numbers; equally frequent words are all taken or all left; other
columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
import os
import pickle
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import islice

import numpy as np
import pyarrow as pa
import regex
from pyspark import Broadcast, TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrounds.llm import common, wordscan

HOT_WORDS, HOT_LENGTH = 400_000, 40
RUN_CHARS = 16_000_000  # characters of texts that one count of words covers
DIGEST = 12  # bytes of a text's digest: for 10 ** 11 texts, odds of 10 ** -7 that any two differ and agree here
PLAIN = regex.compile(r"[\x00-ɏ‐-‧€]*")
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
# Word endings that the tokenizer's pattern takes together with the apostrophe before them.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")


def tokenizer_path(name: str) -> str:
    from gridrounds import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Vocabulary:
    """The library's tokenizer and the type that its ids fit into."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.library = Tokenizer.from_file(path)
        self.special = sorted(t.content for t in self.library.get_added_tokens_decoder().values())
        self.literal = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.kind = np.dtype("<u2") if self.library.get_vocab_size(with_added_tokens=True) <= 1 << 16 else np.dtype("<u4")

    def pieces(self) -> dict[int, str]:
        return {i: p for p, i in self.library.get_vocab(with_added_tokens=True).items()}

    def is_plain(self, text: str) -> bool:
        return bool(PLAIN.fullmatch(text)) and not any(s in text for s in self.special)

    def spans(self, text: str) -> tuple[str, list[tuple[int, int]]]:
        """The text as the library normalizes it, and its words' bounds; literal special tokens are words."""
        parts, spans, at = [], [], 0
        for k, part in enumerate(self.literal.split(text) if self.literal else [text]):
            if k % 2:
                spans.append((at, at + len(part)))
            else:
                part = self.library.normalizer.normalize_str(part) if self.library.normalizer else part
                spans += [(at + a, at + b) for _, (a, b) in self.library.pre_tokenizer.pre_tokenize_str(part)]
            parts.append(part)
            at += len(part)
        return "".join(parts), spans

    def encode(self, words: list[str]) -> list[list[int]]:
        """Ids of every word; a word of unusual characters is not normalized a second time."""
        out = [e.ids for e in self.library.encode_batch(words, add_special_tokens=False)]
        for i, word in enumerate(words):
            if not word.isascii() and not PLAIN.fullmatch(word):
                out[i] = [t.id for piece, _ in self.library.pre_tokenizer.pre_tokenize_str(word) for t in self.library.model.tokenize(piece)]
        return out


@lru_cache(maxsize=2)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


def piece_table(spark: SparkSession, path: str) -> DataFrame:
    """id and piece of the whole vocabulary."""
    found = vocabulary(path).pieces()
    return spark.createDataFrame(pa.table({"id": pa.array(list(found), pa.int32()), "piece": pa.array(list(found.values()), pa.string())}))


@lru_cache(maxsize=1)
def _classes() -> np.ndarray:
    """Class of every code point that a plain text has in lower case: letters 1, digits 2, white space 0, others 3."""
    table = np.full(0x3000, 3, np.uint8)
    for kind, pattern in ((1, r"\p{L}"), (2, r"\p{N}"), (0, r"\s")):
        table[[m.start() for m in regex.finditer(pattern, "".join(map(chr, range(len(table)))))]] = kind
    return table


def _plain_words(points: np.ndarray, at: np.ndarray, cls: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and lengths of words: runs of letters, single digits, runs of other signs; an apostrophe that begins a run goes with an ending behind it."""
    n = len(points)
    edge = np.ones(n, bool)
    edge[1:] = (cls[1:] != cls[:-1]) | (cls[1:] == 2)
    edge[at[:-1][at[:-1] < n]] = True
    signs = np.flatnonzero((points == ord("'")) & edge)
    if len(signs):
        ends = at[1:][np.searchsorted(at, signs, "right") - 1]
        free = np.ones(len(signs), bool)
        for ending in ENDINGS:
            fits = free & (signs + len(ending) < ends)
            for k, c in enumerate(ending, 1):
                fits &= points[np.minimum(signs + k, n - 1)] == ord(c)
            free &= ~fits
            edge[signs[fits] + 1] = False
            after = signs[fits] + 1 + len(ending)
            edge[after[after < n]] = True
    bounds = np.flatnonzero(edge)
    word = cls[bounds] > 0
    return bounds[word], np.diff(np.append(bounds, n))[word]


def split_words(texts: list[str], vocab: Vocabulary) -> tuple[wordscan.Words | None, str]:
    """Words of all texts (None if there is none), and the normalized text that their positions refer to."""
    shown, own = [], {}
    for i, text in enumerate(texts):
        if vocab.is_plain(text):
            shown.append(text.lower())
        else:
            text, own[i] = vocab.spans(text)
            shown.append(text)
    joined = "".join(shown)
    points, at = wordscan.points_of(shown)
    cls = _classes()[np.minimum(points, 0x2FFF)]
    for i in own:
        cls[at[i] : at[i + 1]] = 0
    start, length = _plain_words(points, at, cls) if cls.any() else (np.zeros(0, np.int64), np.zeros(0, np.int64))
    others = np.array([(at[i] + a, b - a) for i, spans in own.items() for a, b in spans], np.int64).reshape(-1, 2)
    if len(others):
        start, length = np.append(start, others[:, 0]), np.append(length, others[:, 1])
        order = np.argsort(start)
        start, length = start[order], length[order]
        step = np.zeros(len(points) + 1, np.int8)
        step[start] += 1
        step[start + length] -= 1
        inside = np.cumsum(step[:-1]) > 0
    else:
        inside = cls > 0
    return (wordscan.hashed(points, at, inside, start, length), joined) if len(start) else (None, joined)


class _Count:
    """Occurrences of words over a run of texts, by hash; keeps the texts, to name the words that are met twice or more."""

    def __init__(self) -> None:
        self.shown: list[str] = []
        self.kinds: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # hash, occurrences, place
        self.size = 0

    def add(self, words: wordscan.Words | None, joined: str) -> None:
        if words is not None:
            kinds, first, n = np.unique(words.hash[words.length <= HOT_LENGTH], return_index=True, return_counts=True)
            at = np.flatnonzero(words.length <= HOT_LENGTH)[first]
            self.kinds.append((kinds, n.astype(np.int32), len(self.shown) << 40 | words.start[at] << 8 | words.length[at]))
            self.shown.append(joined)
            self.size += len(joined)

    def often(self) -> pa.RecordBatch:
        hashes, counts, places = (np.concatenate(c) for c in zip(*self.kinds))
        order = np.argsort(hashes, kind="stable")
        first = np.flatnonzero(np.append(True, np.diff(hashes[order]) > 0))
        total = np.add.reduceat(counts[order].astype(np.int64), first) if len(first) else counts.astype(np.int64)
        place = places[order[first]][total >= 2]
        found = [self.shown[text][start : start + length] for text, start, length in zip((place >> 40).tolist(), (place >> 8 & 0xFFFFFFFF).tolist(), (place & 255).tolist())]
        return pa.RecordBatch.from_arrays([pa.array(found, pa.string()), pa.array(total[total >= 2])], ["word", "n"])


def frequent_words(docs: DataFrame, path: str, text_col: str = "text", run_chars: int = RUN_CHARS) -> DataFrame:
    """word and n, its occurrences over all runs of texts that hold it twice or more; words beyond HOT_LENGTH are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, count = vocabulary(path), _Count()
        for batch in batches:
            for _, _, part in wordscan.arrow_chunks(batch.column(0)):
                count.add(*split_words(part, vocab))
                if count.size >= run_chars:
                    yield count.often()
                    count = _Count()
        if count.kinds:
            yield count.often()

    return docs.select(F.col(text_col).alias("text")).mapInArrow(common.lean(run), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


def encoded_words(words: DataFrame, path: str) -> DataFrame:
    """word, ids and an empty `at` of a table of distinct words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab = vocabulary(path)
        for batch in batches:
            for begin in range(0, batch.num_rows, 5_000):
                part = batch.column(0).slice(begin, 5_000)
                yield pa.RecordBatch.from_arrays([part, pa.array(vocab.encode(part.to_pylist()), pa.list_(pa.int32())), pa.nulls(len(part), pa.binary())], ["word", "ids", "at"])

    return words.select("word").mapInArrow(common.lean(run), "word string, ids array<int>, at binary")


def with_pieces(encoded: DataFrame, pieces: DataFrame) -> DataFrame:
    """The rows (word, ids, at), one for each id in order: place, id, its piece; word and `at` stand in the first.

    The pieces are a broadcast side, whose join keeps the order of the rows.
    """
    each = encoded.select("word", "at", F.posexplode("ids").alias("place", "id"))
    first = F.col("place") == 0
    return each.select(F.when(first, F.col("word")).alias("word"), F.when(first, F.col("at")).alias("at"), "place", "id").join(F.broadcast(pieces), "id").select("word", "at", "place", "id", "piece")


def _whole(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple[bytes | str | None, list[int], str]]]:
    """Words put together from rows of with_pieces (a column of the word's own, place, id, piece), batch by batch: own, ids, decoded text."""
    held: pa.Table | None = None

    def words(rows: pa.Table, begins: np.ndarray) -> list[tuple]:
        place, ids, pieces = rows.column(1).to_numpy(), rows.column(2).to_pylist(), rows.column(3).to_pylist()
        if (place != np.arange(len(place)) - np.repeat(begins, np.diff(np.append(begins, len(place))))).any():
            raise ValueError("pieces of a word came apart")
        bounds = [*begins.tolist(), len(place)]
        return [(own, ids[a:b], " ".join(pieces[a:b])) for own, a, b in zip(rows.column(0).take(pa.array(begins)).to_pylist(), bounds, bounds[1:])]

    for batch in batches:
        rows = pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
        begins = np.flatnonzero(rows.column(1).to_numpy() == 0)
        if len(begins) > 1:
            yield words(rows.slice(0, begins[-1]), begins[:-1])
            rows = rows.slice(begins[-1])
        held = rows
    if held is not None and held.num_rows:
        yield words(held, np.zeros(1, np.int64))


def decoded_words(rows: DataFrame, kind: np.dtype) -> DataFrame:
    """word, ids (packed) and decoded text, from rows of with_pieces."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for words in _whole(batches):
            found = [(w, np.array(ids, kind).tobytes(), text) for w, ids, text in words]
            columns = list(zip(*found)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.string(), pa.binary(), pa.string()))], ["word", "ids", "decoded"])

    return rows.select("word", "place", "id", "piece").mapInArrow(common.lean(run), "word string, ids binary, decoded string")


_ZSTD = pa.Codec("zstd", compression_level=3)


def pack(numbers: np.ndarray) -> bytes:
    """Word numbers under 2 ** 22: lead bytes, then the second and third bytes of those that have them, compressed."""
    small, middle = numbers < 128, numbers < 16384
    lead = np.where(small, numbers, np.where(middle, 128 | numbers >> 8, 192 | numbers >> 16))
    data = b"".join(x.astype(np.uint8).tobytes() for x in (lead, numbers[~small] & 255, numbers[~middle] >> 8 & 255))
    return struct.pack("<II", len(numbers), len(data)) + _ZSTD.compress(data, asbytes=True)


def unpack(packed: bytes) -> np.ndarray:
    n, size = struct.unpack_from("<II", packed)
    data = np.frombuffer(_ZSTD.decompress(packed[8:], size, asbytes=True), np.uint8).astype(np.int64)
    lead, rest = data[:n], data[n:]
    two, three = np.flatnonzero(lead >= 128), np.flatnonzero(lead >= 192)
    out = lead.copy()
    out[two] = (lead[two] & 63) << 8 | rest[: len(two)]
    out[three] = (lead[three] & 63) << 16 | rest[len(two) :] << 8 | rest[: len(two)][lead[two] >= 192]
    return out


class HotWords:
    """Frequent words, numbered from 1: numbers by the words' characters, ids and decoded text by number; 0 marks every other word."""

    SLOT_BITS = 21

    def __init__(self, words: list[str], packed: list[bytes], decoded: list[str], kind: np.dtype):
        self.state = "\n".join(words), np.array([len(i) // kind.itemsize for i in packed], np.int32), b"".join(packed), "\n".join(decoded), kind.str
        self.kind = kind
        self.points, bounds = wordscan.points_of(words)
        bounds = bounds.astype(np.int32)
        length = np.diff(bounds)
        hashes = wordscan.hashed(self.points, bounds, np.ones(len(self.points), bool), bounds[:-1], length).hash if words else np.zeros(0, np.uint64)
        self.hashes, order = np.unique(hashes, return_index=True)  # of two words with one hash, the other is found by no text and so is rare
        self.numbers, self.begin, self.length = order.astype(np.int32) + 1, bounds[:-1][order], length[order]
        self.sizes = np.append(np.int32(0), self.state[1])
        self.first = np.append(0, np.cumsum(self.sizes))[:-1]
        self.ids = np.frombuffer(self.state[2], kind)
        self.decoded = np.array(["", *decoded], object)
        falling = np.argsort(-self.numbers)  # of the words that share a slot, the most frequent one has it
        self.slots = np.zeros(1 << self.SLOT_BITS, np.int32)
        self.slots[(self.hashes[falling] >> np.uint64(64 - self.SLOT_BITS)).astype(np.int64)] = falling

    def __getstate__(self) -> bytes:
        """What is sent to tasks: no table that can be made again there."""
        return zlib.compress(pickle.dumps(self.state), 6)

    def __setstate__(self, state: bytes) -> None:
        words, sizes, ids, decoded, kind = pickle.loads(zlib.decompress(state))
        width = np.dtype(kind).itemsize
        upto = np.append(0, np.cumsum(sizes.astype(np.int64))) * width
        self.__init__(words.split("\n") if len(sizes) else [], [ids[a:b] for a, b in zip(upto[:-1].tolist(), upto[1:].tolist())], decoded.split("\n") if len(sizes) else [], np.dtype(kind))

    def _found(self, hashes: np.ndarray) -> np.ndarray:
        """Places in self.hashes where the given ones are, or may be."""
        at = self.slots[(hashes >> np.uint64(64 - self.SLOT_BITS)).astype(np.int64)]
        missed = np.flatnonzero(self.hashes[at] != hashes)
        at[missed] = np.minimum(np.searchsorted(self.hashes, hashes[missed]), len(self.hashes) - 1)
        return at

    def numbers_of(self, words: wordscan.Words) -> np.ndarray:
        numbers = np.zeros(len(words.hash), np.int64)
        if not len(self.hashes):
            return numbers
        at = self._found(words.hash)
        like = np.flatnonzero((self.hashes[at] == words.hash) & (self.length[at] == words.length))
        if not len(like):
            return numbers
        length, at, start = words.length[like], at[like], words.start[like].astype(np.int32)
        upto = np.cumsum(length)
        here = np.arange(upto[-1], dtype=np.int32) + np.repeat(start - (upto - length).astype(np.int32), length)
        there = here + np.repeat(self.begin[at] - start, length)
        numbers[like] = self.numbers[at]
        other = np.flatnonzero(words.points[here] != self.points[there])  # the same hash, another word
        numbers[like[np.searchsorted(upto, other, "right")]] = 0
        return numbers

    def laid_back(self, numbers: np.ndarray, fills: list[tuple[np.ndarray, str]]) -> tuple[np.ndarray, str]:
        """Ids and decoded text of numbered words in order; the marks take the fills, in order."""
        marks = np.flatnonzero(numbers == 0)
        if len(marks) != len(fills):
            raise ValueError(f"{len(marks)} words of a text are marked, {len(fills)} came back")
        sizes, texts = self.sizes[numbers].astype(np.int64), self.decoded[numbers]
        if len(marks):
            sizes[marks] = [len(f) for f, _ in fills]
            texts[marks] = [t for _, t in fills]
        upto = np.concatenate([[0], np.cumsum(sizes)])
        at = np.repeat(self.first[numbers] - upto[:-1], sizes) + np.arange(upto[-1])
        decoded = " ".join(texts.tolist())
        if not len(marks):
            return self.ids[at], decoded
        filled = np.repeat(numbers == 0, sizes)
        ids = np.empty(len(at), self.ids.dtype)
        ids[filled] = np.concatenate([f for f, _ in fills])
        ids[~filled] = self.ids[at[~filled]]
        return ids, decoded


def hot_words(docs: DataFrame, path: str, pieces: DataFrame, text_col: str = "text", most: int = HOT_WORDS) -> HotWords:
    """The most frequent words, encoded and decoded: all at or above the least count, by steps of a quarter octave, that at most `most` words reach."""
    spark = docs.sparkSession
    stored = common.scratch_path(spark, "words")
    frequent_words(docs, path, text_col).write.option("compression", "zstd").parquet(stored)
    counted = spark.read.schema("word string, n long").parquet(stored)
    steps = counted.groupBy(F.floor(F.log2("n") * 4).alias("step")).count().orderBy(F.desc("step")).collect()
    least, room = math.inf, most
    for row in steps:
        room -= row["count"]
        if room < 0:
            break
        least = row["step"]
    # numbers follow the counts, so that frequent words have short codes; the bound on words makes the sort small
    chosen = counted.filter(F.floor(F.log2("n") * 4) >= least) if least < math.inf else counted.limit(0)
    kind = vocabulary(path).kind
    order = chosen.orderBy(F.desc("n"), "word").select("word").toArrow()["word"].to_pylist()
    rows = decoded_words(with_pieces(encoded_words(chosen, path), pieces), kind).toArrow()
    common.remove(spark, stored)
    place = {w: k for k, w in enumerate(rows["word"].to_pylist())}
    rows = rows.take(pa.array([place[w] for w in order], pa.int64()))
    return HotWords(order, rows["ids"].to_pylist(), rows["decoded"].to_pylist(), kind)


def digests(ids: np.ndarray, decoded: str) -> tuple[bytes, bytes]:
    return hashlib.sha256(ids.astype("<u4").tobytes()).digest(), hashlib.sha256(decoded.encode("utf-8")).digest()


def _marked(docs: DataFrame, hot: Broadcast, path: str, text_col: str) -> DataFrame:
    """Marked words with their text's digest and their place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab = vocabulary(path)
        for batch in batches:
            for _, _, part in wordscan.arrow_chunks(batch.column(0)):
                words, joined = split_words(part, vocab)
                if words is None:
                    continue
                marks = np.flatnonzero(hot.value.numbers_of(words) == 0)
                if not len(marks):
                    continue
                owner = np.searchsorted(words.first, marks, "right") - 1
                key = {i: hashlib.md5(part[i].encode()).digest()[:DIGEST] for i in np.unique(owner).tolist()}
                found = [joined[a : a + k] for a, k in zip(words.start[marks].tolist(), words.length[marks].tolist())]
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.string()), pa.array([key[i] for i in owner.tolist()], pa.binary()), pa.array((marks - words.first[owner]).astype(np.int32))], ["word", "key", "place"])

    return docs.select(F.col(text_col).alias("text")).mapInArrow(common.lean(run), "word string, key binary, place int")


def rare_words(marked: DataFrame, path: str) -> DataFrame:
    """word, ids and `at`, the packed keys and places of its marks: one row for each distinct word, from the task that owns it."""

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[str, bytes]]:
        word, held = None, []
        for batch in batches:
            place = batch.column(2).to_numpy().astype("<i4").tobytes()
            for k, (name, key) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())):
                if name != word:
                    if word is not None:
                        yield word, b"".join(held)
                    word, held = name, []
                held.append(key + place[4 * k : 4 * k + 4])
        if word is not None:
            yield word, b"".join(held)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, found = vocabulary(path), words(batches)
        while part := list(islice(found, 5_000)):
            names, at = zip(*part)
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(vocab.encode(list(names)), pa.list_(pa.int32())), pa.array(at, pa.binary())], ["word", "ids", "at"])

    return marked.repartition("word").sortWithinPartitions("word").mapInArrow(common.lean(run), "word string, ids array<int>, at binary")


def _fills(rows: DataFrame, kind: np.dtype) -> DataFrame:
    """key, place and data (ids, then decoded text) of every mark, from rows of with_pieces."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = DIGEST + 4
        for words in _whole(batches):
            keys, places, data = [], [], []
            for at, ids, text in words:
                value = struct.pack("<I", len(ids)) + np.array(ids, kind).tobytes() + text.encode("utf-8")
                for k in range(0, len(at), step):
                    keys.append(at[k : k + DIGEST])
                    places.append(at[k + DIGEST : k + step])
                    data.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), pa.array(np.frombuffer(b"".join(places), "<i4").astype(np.int32)), pa.array(data, pa.binary())], ["key", "place", "data"])

    return rows.select("at", "place", "id", "piece").mapInArrow(common.lean(run), "key binary, place int, data binary")


def _laid_out(docs: DataFrame, hot: Broadcast, path: str, finish: bool, id_col: str, text_col: str) -> DataFrame:
    """key, doc_id and data of every text: its packed numbers under its digest, or, without marks and with `finish`, its results under a key of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, task, row = vocabulary(path), TaskContext.get().partitionId(), 0
        for batch in batches:
            for begin, end, part in wordscan.arrow_chunks(batch.column(1)):
                words, _ = split_words(part, vocab)
                numbers, first = (hot.value.numbers_of(words), words.first) if words else (np.zeros(0, np.int64), np.zeros(len(part) + 1, np.int64))
                keys, data = [], []
                for text, a, b in zip(part, first[:-1].tolist(), first[1:].tolist()):
                    mine, row = numbers[a:b], row + 1
                    if mine.all():
                        keys.append(hashlib.md5(b"%d:%d" % (task, row)).digest()[:DIGEST] + b"\0")
                    else:
                        keys.append(hashlib.md5(text.encode()).digest()[:DIGEST])
                    if finish and len(keys[-1]) > DIGEST:
                        ids, decoded = hot.value.laid_back(mine, [])
                        data.append(b"f" + struct.pack("<Q", len(ids)) + b"".join(digests(ids, decoded)))
                    else:
                        data.append(b"w" + pack(mine))
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), batch.column(0).slice(begin, end - begin), pa.array(data, pa.binary())], ["key", "doc_id", "data"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(common.lean(run), "key binary, doc_id long, data binary")


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, most: int = HOT_WORDS) -> DataFrame:
    """Per document: number of ids and digests of ids and decoded text; `with_ids` adds the ids and the decoded text themselves."""
    pieces = piece_table(docs.sparkSession, path)
    hot = docs.sparkSession.sparkContext.broadcast(hot_words(docs, path, pieces, text_col, most))
    kind = hot.value.kind  # known here, so that tasks which only put ids together load no tokenizer
    fills = _fills(with_pieces(rare_words(_marked(docs, hot, path, text_col), path), pieces), kind).select("key", "place", F.lit(None).cast("long").alias("doc_id"), "data")
    texts = _laid_out(docs, hot, path, not with_ids, id_col, text_col).select("key", F.lit(None).cast("int").alias("place"), "doc_id", "data")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, {}
        for batch in batches:
            for begin in range(0, batch.num_rows, 250):
                out: list[list] = [[] for _ in range(6)]
                for key, place, doc, data in zip(*(c.to_pylist() for c in batch.slice(begin, 250).columns)):
                    if key != last:
                        last, held = key, {}
                    if place is not None:
                        cut = 4 + kind.itemsize * struct.unpack_from("<I", data)[0]
                        held[place] = np.frombuffer(data[4:cut], kind), data[cut:].decode("utf-8")
                        continue
                    if data[:1] == b"f":
                        row = (doc, struct.unpack_from("<Q", data, 1)[0], data[9:41].hex(), data[41:].hex())
                    else:
                        ids, decoded = hot.value.laid_back(unpack(data[1:]), list(held.values()))
                        row = (doc, len(ids), *(d.hex() for d in digests(ids, decoded)))
                        if with_ids:
                            row += (ids.astype(np.int64), decoded)
                    for column, value in zip(out, row):
                        column.append(value)
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.int64()), pa.string()]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded"]
                shown = 6 if with_ids else 4
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out[:shown], kinds)], names[:shown])

    met = fills.unionByName(texts).repartition("key").sortWithinPartitions("key", F.col("place").asc_nulls_last()).select("key", "place", "doc_id", "data")
    return met.mapInArrow(common.lean(run), SCHEMA + (", ids array<long>, decoded string" if with_ids else ""))


def decode_ids(encoded: DataFrame, pieces: DataFrame, joiner: str = " ") -> DataFrame:
    """Decodes an `ids` column of any table through a join with the vocabulary table (id, piece); the vocabulary's size bounds the broadcast."""
    parts = encoded.select("doc_id", F.posexplode("ids").alias("pos", "id")).join(F.broadcast(pieces), "id")
    text = parts.groupBy("doc_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "piece"))), lambda x: x["piece"]), joiner).alias("decoded"))
    return encoded.select("doc_id").join(text, "doc_id", "left").select("doc_id", F.coalesce("decoded", F.lit("")).alias("decoded"))

"""Best-fit packing in rounds: local packing, then a tree of merges of what is left.

Every task packs its own items best fit, longest first.  Nearly full bins leave
for good; the others become items of the next round, where fewer tasks meet
them.  Rounds go on until one task has met all that is left, or until fewer
tasks would give one more than `task_items` of the bins still open.

Only item numbers and lengths move; texts are tokenised once and never again.

Results by case: null counts as empty (one piece, the end mark); a text of any
length is cut into full pieces behind a shorter first one; rows with null or
repeated ids, and repeated rows, are items of their own; of bins that fit an
item equally well, and of items of equal length, the earlier one is taken; other columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import base64
import math
import os
import zlib
from collections.abc import Iterator
from functools import cached_property, lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrounds.llm import common, wordscan
from gridrounds.llm.bpe_words import PLAIN, tokenizer_path

LIMIT = 2048
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


class ByteTokenizer:
    """Ids of a byte-level BPE: from its ranks where splitting is known to agree with the library's, else from the library."""

    def __init__(self, path: str, ranks_path: str):
        import json

        from gridrounds import _tokenizer_assets
        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        with open(path, encoding="utf-8") as f:
            self.special = [t["content"] for t in json.load(f)["added_tokens"]]
        self.path = path

    @cached_property
    def whole(self):
        """The library's tokenizer, loaded once a text needs it."""
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        return Tokenizer.from_file(self.path)

    def ids(self, text: str) -> np.ndarray:
        if any(s in text for s in self.special) or not PLAIN.fullmatch(text):
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, np.uint32)
        return np.array(self.fast.encode_ordinary(text), np.uint32)


@lru_cache(maxsize=1)
def byte_tokenizer(path: str, ranks_path: str) -> ByteTokenizer:
    return ByteTokenizer(path, ranks_path)


def cuts(n: int, limit: int = LIMIT) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: full ones behind a first that takes the remainder."""
    head = n % limit or min(n, limit)
    return [(0, head)] + [(s, limit) for s in range(head, n, limit)]


def token_pieces(docs: DataFrame, path: str, ranks_path: str, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece of every document's ids and the end mark 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = byte_tokenizer(path, ranks_path)
        for batch in batches:
            rows: list[tuple] = []
            docs_of = batch.column(0).to_pylist()
            for begin, end, part in wordscan.arrow_chunks(batch.column(1)):
                for doc, text in zip(docs_of[begin:end], part):
                    ids = np.append(tokenizer.ids(text), np.uint32(0)).astype("<u4")
                    rows += [(doc, k, s, n, zlib.crc32(ids[s : s + n].tobytes())) for k, (s, n) in enumerate(cuts(len(ids), limit))]
            columns = list(zip(*rows)) or [()] * 5
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(common.lean(run), PIECES)


def best_fit(lengths: np.ndarray, limit: int = LIMIT) -> tuple[np.ndarray, np.ndarray]:
    """For each item the first item of its bin and its offset there; longest first, each into the bin that it leaves least room in."""
    bins = np.empty(len(lengths), np.int64)
    offsets = np.empty(len(lengths), np.int64)
    by_room: list[list[int]] = [[] for _ in range(limit + 1)]
    rooms = 0  # bit r: some bin has room r
    for i in np.argsort(-lengths, kind="stable").tolist():
        need = int(lengths[i])
        fitting = rooms >> need
        if fitting:
            room = need + (fitting & -fitting).bit_length() - 1
            at = by_room[room].pop()
            if not by_room[room]:
                rooms &= ~(1 << room)
        else:
            room, at = limit, i
        bins[i], offsets[i] = at, limit - room
        left = room - need
        if left:
            by_room[left].append(at)
            rooms |= 1 << left
    return bins, offsets


def packed_round(items: DataFrame, tasks: int, limit: int, slack: int) -> DataFrame:
    """item -> bin, offset, and the bin's fill; a bin is numbered by its first item."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = list(frames)
        if not parts:
            return
        mine = pd.concat(parts).sort_values("item", ignore_index=True)
        item, length = mine["item"].to_numpy(), mine["fill"].to_numpy()
        first, offset = best_fit(length, limit)
        fill = np.bincount(first, length, len(item)).astype(np.int64)
        yield pd.DataFrame({"item": item, "bin": item[first], "bin_offset": offset, "fill": fill[first], "open": fill[first] < limit - slack})

    return items.repartition(tasks).mapInPandas(run, "item long, bin long, bin_offset long, fill long, open boolean")


def pack(pieces: DataFrame, limit: int = LIMIT, slack: int = 16, task_items: int = 200_000, fan_in: int = 8) -> DataFrame:
    """Adds sequence_id and offset to pieces (a pinned table with a `length` column)."""
    numbered = common.pinned(pieces.withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long")))
    full, placed = numbered.filter(F.col("length") >= limit), numbered.filter(F.col("length") < limit)
    items = placed.select(F.col("sequence_id").alias("item"), F.col("length").alias("fill"))
    left, tasks = items.count(), None
    while left:
        least = max(1, math.ceil(left / task_items))
        if tasks and least >= tasks:
            break
        tasks = max(least, math.ceil(tasks / fan_in)) if tasks else max(least, min(common.parts_for(pieces), math.ceil(left / 5_000)))
        moved = common.pinned(packed_round(items, tasks, limit, slack))
        placed = placed.join(moved.select(F.col("item").alias("sequence_id"), "bin", "bin_offset"), "sequence_id", "left").select(
            *[c for c in placed.columns if c not in ("sequence_id", "offset")],
            F.coalesce("bin", "sequence_id").alias("sequence_id"),
            (F.col("offset") + F.coalesce("bin_offset", F.lit(0))).alias("offset"),
        )
        items = moved.filter((F.col("bin_offset") == 0) & F.col("open")).select(F.col("bin").alias("item"), "fill")
        if tasks == 1:
            break
        left = items.count()
    return full.unionByName(placed)


def pack_documents(docs: DataFrame, path: str | None = None, ranks_path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """One row per piece with its sequence and place there."""
    pieces = token_pieces(docs, path or tokenizer_path("byte_bpe_50k.json"), ranks_path or tokenizer_path("byte_bpe_50k.tiktoken"), limit)
    return pack(pieces, limit).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")

"""Quality rules: repetition inside a text by a suffix array over its words.

Words are numbered per text, so that one suffix array over many texts side by
side never matches across texts.  Adjacent suffixes' longest common prefixes
give, for every word position, the longest string that starts there and occurs
elsewhere in the text.  Those strings are the leaves of the LCP intervals, the
maximal repeated substrings; the union of their spans of at least
``min_repeat`` words is the covered part.

Results by case: null and empty texts have no words and fail the base rules;
rows with null or repeated ids are judged by their own text; repeated rows get
equal values each; a very long text is sorted as one, with eight bytes a word
and doubling level (as many levels as its longest repeat has binary digits);
equal suffixes, repeats that touch a limit included, count as within it; columns
other than the two named ones are ignored, whatever their names; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import ArrowUDFType

from gridrounds.llm import common, wordscan

SYMBOLS = "#*$%&|<>"
SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, covered_words long, longest_repeat long"


def suffix_ranks(symbols: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Suffix order of a sequence by prefix doubling; also the class of every window of 1, 2, 4 ... symbols.

    Only positions whose window is not unique yet are sorted again, so that
    ordinary prose costs a few rounds over a shrinking rest.
    """
    n = len(symbols)
    order = np.argsort(symbols, kind="stable")
    new = np.ones(n, bool)
    new[1:] = symbols[order[1:]] != symbols[order[:-1]]
    begins = np.flatnonzero(new)
    rank = np.empty(n, np.int64)
    rank[order] = np.repeat(begins, np.diff(np.append(begins, n)))
    levels, width = [rank], 1
    while True:
        size = np.bincount(rank, minlength=n)
        rest = np.flatnonzero(size[rank] > 1)
        if not len(rest):
            return rank, levels
        follow = np.where(rest + width < n, rank[np.minimum(rest + width, n - 1)] + 1, 0)
        key = rank[rest] * np.int64(n + 1) + follow
        by = np.argsort(key, kind="stable")
        rest, key = rest[by], key[by]
        fresh = np.ones(len(key), bool)
        fresh[1:] = key[1:] != key[:-1]
        old = rank[rest]
        group = np.ones(len(key), bool)
        group[1:] = old[1:] != old[:-1]
        where = np.arange(len(key))
        within = where - np.maximum.accumulate(np.where(group, where, 0))
        place = np.maximum.accumulate(np.where(fresh, where, 0))
        rank = rank.copy()
        rank[rest] = old + within[place]
        levels.append(rank)
        width *= 2


def repeats(symbols: np.ndarray) -> np.ndarray:
    """For every position, the length of the longest string that starts there and at some other position."""
    n = len(symbols)
    if n < 2:
        return np.zeros(n, np.int64)
    rank, levels = suffix_ranks(symbols)
    order = np.empty(n, np.int64)
    order[rank] = np.arange(n)
    left, right = order[:-1], order[1:]
    common = np.zeros(n - 1, np.int64)
    live = np.flatnonzero(levels[0][left] == levels[0][right])
    a, b = left[live], right[live]
    off = np.zeros(len(live), np.int64)
    for k in range(len(levels) - 1, -1, -1):
        ia, ib = a + off, b + off
        inside = (ia < n) & (ib < n)
        same = inside & (levels[k][np.minimum(ia, n - 1)] == levels[k][np.minimum(ib, n - 1)])
        off = off + (same.astype(np.int64) << k)
    common[live] = off
    longest = np.zeros(n, np.int64)
    longest[left] = common
    longest[right] = np.maximum(longest[right], common)
    return longest


def covered(longest: np.ndarray, least: int, span: int | None = None) -> np.ndarray:
    """Positions under a repeat of at least `least` symbols; spans are cut to `span` symbols if that is given."""
    n = len(longest)
    at = np.flatnonzero(longest >= least)
    ends = np.zeros(n + 1, np.int64)
    length = longest[at] if span is None else np.full(len(at), span)
    np.maximum.at(ends, at, at + length)
    return np.maximum.accumulate(ends)[:n] > np.arange(n)


def measure(texts: list[str], min_repeat: int) -> dict[str, np.ndarray]:
    """All counts of the rules for each text."""
    words = wordscan.split(texts)
    first, text_of = words.first, words.text_of
    longest = repeats(words.hash ^ wordscan.mix(text_of.astype(np.uint64) + np.uint64(1)))
    total = lambda values: wordscan.segment_reduce(np.add, values.astype(np.int64), first, 0)
    signs = np.isin(words.points, [ord(c) for c in SYMBOLS])
    upto = np.concatenate([[0], np.cumsum(signs)])
    dup = np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        if "\n" in t:
            seen: set[str] = set()
            for line in t.split("\n"):
                if line.strip(" \t\n\v\f\r"):
                    dup[i] += line in seen
                    seen.add(line)
    return {
        "n_words": words.counts,
        "word_chars": total(words.length),
        "n_symbols": upto[words.text_at[1:]] - upto[words.text_at[:-1]],
        "n_dup_lines": dup,
        "n_repeat_words": total(covered(longest, 3, 3)),
        "covered_words": total(covered(longest, min_repeat)),
        "longest_repeat": wordscan.segment_reduce(np.maximum, longest, first, 0),
    }


def repetition(docs: DataFrame, min_repeat: int = 8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document with the counts of SCHEMA; whole texts, nothing shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0)
            for begin, end, part in wordscan.arrow_chunks(batch.column(1)):
                found = measure(part, min_repeat)
                yield pa.RecordBatch.from_arrays([ids.slice(begin, end - begin), *(pa.array(v.astype(np.int64)) for v in found.values())], ["doc_id", *found])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(common.lean(run), SCHEMA)


def judged(counts: DataFrame, max_covered: float = 0.3, max_longest: int = 100) -> DataFrame:
    """Adds base_failed and kept: covered share and longest repeat within their limits."""
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    fine = (F.col("covered_words") <= max_covered * F.col("n_words")) & (F.col("longest_repeat") <= max_longest)
    return counts.withColumn("base_failed", base).withColumn("kept", ~F.col("base_failed") & fine)


def quality_rules(docs: DataFrame, min_repeat: int = 8, max_covered: float = 0.3, max_longest: int = 100) -> DataFrame:
    """One row per document: counts, base_failed and kept."""
    return judged(repetition(docs, min_repeat), max_covered, max_longest)


def keep_documents(docs: DataFrame, min_repeat: int = 8, max_covered: float = 0.3, max_longest: int = 100, text_col: str = "text") -> DataFrame:
    """The rows of docs that the rules keep, all columns as they were; only the text goes to Python and only the verdict comes back."""

    def verdicts(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for column in columns:
            kept = [np.zeros(0, bool)]
            for _, _, part in wordscan.arrow_chunks(column):
                m = measure(part, min_repeat)
                n = m["n_words"]
                kept.append((n >= 50) & (100 * m["n_repeat_words"] <= 50 * n) & (m["covered_words"] <= max_covered * n) & (m["longest_repeat"] <= max_longest))
            yield pa.array(np.concatenate(kept))

    return docs.filter(F.arrow_udf(common.lean(verdicts), "boolean", ArrowUDFType.SCALAR_ITER)(F.col(text_col)))

"""Similarity self-join of documents on word n-grams by a MinHash LSH forest.

Equal word sequences form a class, named by a digest.  Every class gets a
signature per tree; a tree is the sorted list of its signatures, a prefix trie.
Matched prefixes start at full length and are shortened.  The shortest is the
one at which two texts of just the similarity wanted still meet in some tree
with the target recall; branches that meet no other there are dropped.  Inside
a trie node the longest common prefixes go first: records under one are
compared by their sketches (one byte of every MinHash), and those that are
nearly a leader's copy need no shorter prefix, since the leader goes on for
them.  Leaders go up, prefix by prefix, to the shortest.  What is likely to be
similar is linked, and only what hangs together by such links is verified
exactly: shingle sets of a linked group are compared in blocks, inside tasks,
so that no pair of a large group is ever a row.

Trees are dealt by ranges that end with the record itself, so a node of very
many records spans several tasks; only its leaders meet in one.

A record absorbed by a leader is at an estimated 0.9 or more from it.  By the
triangle inequality of the Jaccard distance whatever is at 0.8 from the record
is at 0.7 or so from the leader, and links ask for an estimated 0.5 only.

Results by case: null and empty texts, having no words, are linked to nothing
and keep their own id for class_id; texts under n words have one shingle, the
whole; repeated rows are copies of one class; ids play no part in the matching,
so rows with null ids, and different texts under one id, are linked as any
others; class_id is the least id of the class, null if all of them are null,
and class_key names the class even then; of equally early documents of a class
the one with the lesser digest of its text stays; very long texts are one row
of one group; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridrounds.llm import common, wordscan
from gridrounds.operators.components import connected_components

NGRAM, SIMILARITY, TREES, DEEPEST, TARGET = 5, 0.8, 16, 8, 0.9995
LIKELY, ABSORBED = 0.5, 0.9  # estimated similarities at which records are linked, and stand for one another
BLOCK_ROWS, BLOCK_CHARS = 800, 4_000_000


def expected_recall(depth: int, trees: int, similarity: float) -> float:
    return 1 - (1 - similarity**depth) ** trees


def prefix_depth(trees: int = TREES, deepest: int = DEEPEST, similarity: float = SIMILARITY, target: float = TARGET) -> int:
    """Longest matched prefix that keeps the target recall at the similarity wanted."""
    depth = deepest
    while depth > 1 and expected_recall(depth, trees, similarity) < target:
        depth -= 1
    return depth


def shingles_of(texts: list[str], n: int = NGRAM) -> tuple[np.ndarray, np.ndarray, wordscan.Words]:
    """Hashes of all word n-grams, first of each text (one more entry at the end), and the words."""
    words = wordscan.split(texts)
    counts, first = words.counts, words.first
    sums = np.zeros(len(words.hash), np.uint64)
    rate = np.uint64(1)
    for k in range(min(n, len(words.hash))):
        sums[: len(sums) - k] += words.hash[k:] * rate
        rate = np.uint64(int(rate) * 0xD6E8FEB86659FD93 % (1 << 64))
    full = counts >= n
    last = np.repeat(first[1:] - n, counts)
    valid = (np.arange(len(sums)) <= last) & np.repeat(full, counts)
    short = np.flatnonzero((counts > 0) & ~full)
    for i in short.tolist():
        a, b = first[i], first[i + 1]
        value = int(b - a)
        for h in words.hash[a:b].tolist():
            value = (value * int(wordscan.BASE) + h) % (1 << 64)
        sums[a], valid[a] = np.uint64(value), True
    upto = np.concatenate([[0], np.cumsum(valid)])
    return wordscan.mix(sums[valid]), upto[first], words


def _parameters(count: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(0, 1 << 63, count, np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, count, np.uint64)


def mark_of(text: Column) -> Column:
    """Digest of a text as it stands; null counts as empty."""
    return F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def signatures(docs: DataFrame, trees: int = TREES, deepest: int = DEEPEST, n: int = NGRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, mark of the text, key of its word sequence (null without words), characters, and the trees' signatures, two bytes a MinHash."""
    schema = "doc_id long, mark binary, key binary, chars long, signature binary"
    count = trees * deepest

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        odd, noise = _parameters(count)
        for batch in batches:
            for begin, end, part in wordscan.arrow_chunks(batch.column(2)):
                shingles, first, words = shingles_of(part, n)
                some = np.flatnonzero(np.diff(first) > 0)
                least = np.zeros((len(part), count), ">u2")
                if len(some):
                    at = first[:-1][some]
                    for k in range(count):
                        least[some, k] = np.minimum.reduceat((shingles ^ noise[k]) * odd[k], at) >> np.uint64(24) & np.uint64(0xFFFF)
                has = np.zeros(len(part), bool)
                has[some] = True
                keys = [hashlib.md5(words.hash[words.first[i] : words.first[i + 1]].tobytes()).digest() if has[i] else None for i in range(len(part))]
                marks = [least[i].tobytes() if has[i] else None for i in range(len(part))]
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(begin, end - begin) for i in (0, 1)), pa.array(keys, pa.binary()), pa.array([len(t) for t in part], pa.int64()), pa.array(marks, pa.binary())], ["doc_id", "mark", "key", "chars", "signature"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), mark_of(F.col(text_col)).alias("mark"), F.col(text_col).alias("text")).mapInArrow(common.lean(run), schema)


def met_records(classes: DataFrame, depth: int, trees: int = TREES, deepest: int = DEEPEST) -> DataFrame:
    """rep of every class that shares its shortest prefix with another in some tree."""
    of_tree = lambda t: F.xxhash64(t, F.substring("signature", t * 2 * deepest + 1, F.lit(2 * depth)))
    nodes = classes.select("rep", F.explode(F.transform(F.sequence(F.lit(0), F.lit(trees - 1)), of_tree)).alias("node"))
    shared = nodes.groupBy("node").agg(F.min("rep").alias("low"), F.max("rep").alias("high")).filter("low < high")
    return nodes.join(shared.select("node"), "node", "left_semi").select("rep").distinct()


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Estimated similarity of every row of sketch a with every row of b; equal bytes of unequal MinHashes are allowed for."""
    out = np.empty((len(a), len(b)))
    for i in range(0, len(b), 512):
        out[:, i : i + 512] = (a[:, None, :] == b[None, i : i + 512, :]).sum(2)
    return np.maximum(0, (out / a.shape[1] - 1 / 256) / (1 - 1 / 256))


def _gather(sketch: np.ndarray, records: np.ndarray, root: np.ndarray, leads: np.ndarray) -> None:
    """Links the records given among themselves (root), and ends the lead of those that an earlier leader absorbs."""
    leaders = np.zeros(0, np.int64)
    for k in range(0, len(records), 128):
        block = records[k : k + 128]
        among = np.concatenate([leaders, block])
        near = likeness(sketch[block], sketch[among])
        for i, r in enumerate(block.tolist()):
            free = np.flatnonzero(leads[among[: len(leaders) + i]])
            value = near[i, free]
            others = np.unique(root[among[free[value >= LIKELY]]])
            others = others[others != root[r]]
            if len(others):
                least = min(int(others[0]), int(root[r]))
                root[np.isin(root, np.append(others, root[r]))] = least
            if len(value) and value.max() >= ABSORBED:
                leads[r] = False
        leaders = among[leads[among]]


def settled(prefix: np.ndarray, sketch: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """For the sorted records of one node: the first record that each hangs together with, and whether it leads still."""
    n, deepest = prefix.shape
    root, leads = np.arange(n), np.ones(n, bool)
    if n == 2:
        value = likeness(sketch[:1], sketch[1:])[0, 0]
        return np.array([0, 0 if value >= LIKELY else 1]), np.array([True, value < ABSORBED])
    common_ = np.cumprod(prefix[1:] == prefix[:-1], 1).sum(1)  # longest common prefix of neighbours
    for d in range(deepest, depth - 1, -1):
        cuts = np.flatnonzero(common_ < d) + 1
        for a, b in zip(np.append(0, cuts), np.append(cuts, n)):
            if b - a > 1 and (d == deepest or (common_[a : b - 1] == d).any()):  # something new meets here
                records = a + np.flatnonzero(leads[a:b])
                if len(records) > 1:
                    _gather(sketch, records, root, leads)
    return root, leads


_WALKED = "a long, b long, tree int, prefix binary, sketch binary"


def _walk(records: DataFrame, depth: int, last: bool) -> DataFrame:
    """Links (a, b) inside nodes, over records (tree, prefix, rep, sketch) in order; unless `last`, leaders of nodes that may go on in another task follow."""

    def nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, bool]]:
        held: list[tuple] = []
        key, at_start = None, True

        def whole(ends: bool) -> tuple:
            tree, prefix, rep, sketch = (np.concatenate(c) for c in zip(*held))
            return tree[0], prefix, rep, sketch, at_start or ends

        for batch in batches:
            if not batch.num_rows:
                continue
            tree, rep = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            prefix = np.frombuffer(b"".join(batch.column(1).to_pylist()), ">u2").reshape(len(tree), -1)
            sketch = np.frombuffer(b"".join(batch.column(3).to_pylist()), np.uint8).reshape(len(tree), -1)
            cuts = np.flatnonzero((prefix[1:, :depth] != prefix[:-1, :depth]).any(1) | (tree[1:] != tree[:-1])) + 1
            for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(tree)]):
                mine = (int(tree[a]), prefix[a, :depth].tobytes())
                if held and mine != key:
                    yield whole(False)
                    held, at_start = [], False
                key = mine
                held.append((tree[a:b], prefix[a:b], rep[a:b], sketch[a:b]))
        if held:
            yield whole(True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        for tree, prefix, rep, sketch, open_ in nodes(batches):
            root, leads = settled(prefix, sketch, depth) if len(rep) > 1 else (np.zeros(1, int), np.ones(1, bool))
            out += [(int(rep[i]), int(rep[root[i]]), None, None, None) for i in np.flatnonzero(root != np.arange(len(rep)))]
            if open_ and not last:
                out += [(int(rep[i]), None, int(tree), prefix[i].tobytes(), sketch[i].tobytes()) for i in np.flatnonzero(leads)]
            if len(out) > 20_000:
                yield _listed(out)
                out = []
        if out:
            yield _listed(out)

    def _listed(out: list[tuple]) -> pa.RecordBatch:
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], ["a", "b", "tree", "prefix", "sketch"])

    return records.select("tree", "prefix", "rep", "sketch").mapInArrow(common.lean(run), _WALKED)


def likely_links(classes: DataFrame, depth: int, trees: int = TREES, deepest: int = DEEPEST) -> DataFrame:
    """Links (a, b) between classes that are likely to be similar, enough of them to hold together whatever is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 1000):
                part = batch.slice(begin, 1000)
                full = np.frombuffer(b"".join(part.column(1).to_pylist()), np.uint8).reshape(part.num_rows, trees, 2 * deepest)
                sketch = pa.array([r.tobytes() for r in full.reshape(part.num_rows, -1)[:, 1::2]], pa.binary())  # the second byte of each MinHash
                for t in range(trees):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(part.num_rows, t, np.int32)), pa.array([r.tobytes() for r in full[:, t]], pa.binary()), part.column(0), sketch], ["tree", "prefix", "rep", "sketch"])

    met = classes.select("rep", "signature").join(met_records(classes, depth, trees, deepest), "rep", "left_semi")
    records = met.mapInArrow(common.lean(run), "tree int, prefix binary, rep long, sketch binary")
    parts = common.parts_for(classes)
    walked = common.pinned(_walk(records.repartitionByRange(parts, "tree", "prefix", "rep").sortWithinPartitions("tree", "prefix", "rep"), depth, False))
    leaders = walked.filter("tree is not null").select("tree", "prefix", F.col("a").alias("rep"), "sketch")
    met_again = _walk(leaders.repartition("tree", F.substring("prefix", 1, 2 * depth)).sortWithinPartitions("tree", "prefix", "rep"), depth, True)
    return walked.filter("tree is null").select("a", "b").union(met_again.select("a", "b"))


def compare(texts: list[str], side: np.ndarray, cross: bool, similarity: float, n: int = NGRAM) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For each text in turn (its place, later texts similar to it, their similarities), exact; across sides only, if so asked."""
    shingles, first, _ = shingles_of(texts, n)
    owner = np.repeat(np.arange(len(texts)), np.diff(first))
    order = np.lexsort((shingles, owner))
    shingles, owner = shingles[order], owner[order]
    fresh = np.ones(len(shingles), bool)
    fresh[1:] = (shingles[1:] != shingles[:-1]) | (owner[1:] != owner[:-1])
    shingles, owner = shingles[fresh], owner[fresh]
    size = np.bincount(owner, minlength=len(texts))
    _, local, shared = np.unique(shingles, return_inverse=True, return_counts=True)
    useful = shared[local] > 1
    local, owner = local[useful], owner[useful]
    at = np.searchsorted(owner, np.arange(len(texts) + 1))
    marked = np.zeros(len(shared), np.int32)
    for i in range(len(texts) - 1):
        mine = local[at[i] : at[i + 1]]
        if not len(mine):
            continue
        marked[mine] = 1
        upto = np.concatenate([[0], np.cumsum(marked[local[at[i + 1] :]])])
        common_ = np.diff(upto[at[i + 1 :] - at[i + 1]])
        marked[mine] = 0
        value = common_ / np.maximum(size[i] + size[i + 1 :] - common_, 1)
        near = value >= similarity - 1e-12
        if cross:
            near &= side[i + 1 :] != side[i]
        found = np.flatnonzero(near)
        if len(found):
            yield i, found + i + 1, value[found]


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Rows of one (component, first, second) at a time, from batches sorted by them."""
    held: list[pa.Table] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = np.stack([batch.column(i).to_numpy() for i in range(3)], 1)
        cut = np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1
        bounds = [0, *cut.tolist(), len(keys)]
        for a, b in zip(bounds, bounds[1:]):
            key = tuple(keys[a])
            if last is not None and key != last:
                yield pa.concat_tables(held)
                held = []
            held.append(pa.Table.from_batches([batch.slice(a, b - a)]))
            last = key
    if held:
        yield pa.concat_tables(held)


def in_blocks(members: DataFrame, block_rows: int = BLOCK_ROWS, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """Members (component, rep, copies, chars, text) dealt to pairs of blocks: component, first, second, side, rep, copies, text.

    A small component is one block; a large one has so many that each stays within its bounds, and every two of them meet in one task.
    """
    sizes = members.groupBy("component").agg(F.greatest(F.ceil(F.count("*") / block_rows), F.ceil(F.sum("chars") / block_chars)).cast("int").alias("blocks"))
    mine = F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")
    meets = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least(o, F.col("side")).alias("first"), F.greatest(o, F.col("side")).alias("second")))
    return members.join(sizes, "component").withColumn("side", mine).select("component", F.explode(meets).alias("m"), "side", "rep", "copies", "text").select("component", "m.first", "m.second", "side", "rep", "copies", "text")


def verified(dealt: DataFrame, similarity: float = SIMILARITY, n: int = NGRAM, pairs: bool = False) -> DataFrame:
    """Exact comparison inside each pair of blocks: (rep, links, root) per text that has a link, or the pairs (a, b, similarity) themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        for group in _groups(batches):
            first, second = group["first"][0].as_py(), group["second"][0].as_py()
            side, rep, copies = (group[c].to_numpy() for c in ("side", "rep", "copies"))
            links, label = np.zeros(len(rep), np.int64), np.arange(len(rep))
            for i, others, value in compare(group["text"].to_pylist(), side, first != second, similarity, n):
                if pairs:
                    out += [(int(min(rep[i], rep[j])), int(max(rep[i], rep[j])), float(v)) for j, v in zip(others, value)]
                    continue
                links[i] += copies[others].sum()
                links[others] += copies[i]
                roots = np.unique(label[np.append(others, i)])
                if len(roots) > 1:
                    label[np.isin(label, roots)] = roots[0]
            if not pairs:
                least = np.full(len(rep), np.iinfo(np.int64).max)
                np.minimum.at(least, label, rep)
                out += [(int(rep[i]), int(links[i]), int(least[label[i]])) for i in np.flatnonzero(links)]
            if len(out) > 20_000:
                yield _rows(out, pairs)
                out = []
        if out:
            yield _rows(out, pairs)

    def _rows(out: list[tuple], pairs: bool) -> pa.RecordBatch:
        names = ["a", "b", "similarity"] if pairs else ["rep", "links", "root"]
        kinds = [pa.int64(), pa.int64(), pa.float64() if pairs else pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names)

    keys = ["component", "first", "second"]
    sorted_ = dealt.repartition(*keys).sortWithinPartitions(*keys, "rep")
    return sorted_.mapInArrow(common.lean(run), "a long, b long, similarity double" if pairs else "rep long, links long, root long")


def _classes(docs: DataFrame, n: int, trees: int) -> tuple[DataFrame, DataFrame]:
    """Every document's signature row; and one row per class: rep (a number), key, copies, chars, signature, and the first of its documents."""
    marked = common.pinned(signatures(docs, trees, DEEPEST, n))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "mark")).alias("first")
    grouped = marked.filter(F.col("key").isNotNull()).groupBy("key").agg(F.count("*").alias("copies"), F.max("chars").alias("chars"), F.first("signature").alias("signature"), first)
    return marked, common.pinned(grouped.withColumn("rep", F.monotonically_increasing_id()))


def _dealt(docs: DataFrame, classes: DataFrame, similarity: float, trees: int, target: float) -> DataFrame:
    """Texts of classes that may be similar, dealt to pairs of blocks."""
    groups = connected_components(likely_links(classes, prefix_depth(trees, DEEPEST, similarity, target), trees))
    members = classes.select("rep", "copies", "chars", F.col("first.mark").alias("mark")).join(groups.withColumnRenamed("node", "rep"), "rep")
    texts = docs.select(mark_of(F.col("text")).alias("mark"), "text").groupBy("mark").agg(F.first("text").alias("text"))  # copies are one before the shuffle
    return in_blocks(members.join(texts, "mark"))


def jaccard_pairs(docs: DataFrame, similarity: float = SIMILARITY, n: int = NGRAM, trees: int = TREES, target: float = TARGET) -> DataFrame:
    """Similar pairs of classes (a, b: least ids, key_a, key_b, similarity); for corpora whose groups are small enough to list."""
    _, classes = _classes(docs, n, trees)
    found = verified(_dealt(docs, classes, similarity, trees, target), similarity, n, pairs=True).distinct()
    side = lambda x: classes.select(F.col("rep").alias(x), F.struct(F.col("first.nameless").alias("nameless"), F.col("first.doc_id").alias("doc_id"), "key").alias(f"{x}_"))
    both = found.join(side("a"), "a").join(side("b"), "b").select(F.least("a_", "b_").alias("x"), F.greatest("a_", "b_").alias("y"), "similarity")
    return both.select(F.col("x.doc_id").alias("a"), F.col("y.doc_id").alias("b"), F.hex("x.key").alias("key_a"), F.hex("y.key").alias("key_b"), "similarity")


def _joined(docs: DataFrame, similarity: float, n: int, trees: int, target: float) -> tuple[DataFrame, DataFrame]:
    """Every document's signature row; and per class: key, copies, links, and the class that it belongs to: its first document, least key."""
    marked, classes = _classes(docs, n, trees)
    found = common.pinned(verified(_dealt(docs, classes, similarity, trees, target), similarity, n))
    linked = connected_components(found.select(F.col("rep").alias("a"), F.col("root").alias("b"))).select(F.col("node").alias("rep"), "component")
    counts = found.groupBy("rep").agg(F.sum("links").alias("links"))
    each = common.pinned(
        classes.select("key", "rep", "copies", "first").join(counts, "rep", "left").join(linked, "rep", "left")
        .select("key", "copies", "first", F.coalesce("component", "rep").alias("component"), F.coalesce("links", F.lit(0)).alias("links"))
    )
    groups = common.pinned(each.groupBy("component").agg(F.count("*").alias("members"), F.min("first").alias("group_first"), F.min("key").alias("group_key")))
    return marked, common.pinned(common.join_heavy(each, groups, "component", "members", each.count()).select("key", "copies", "links", "group_first", "group_key"))


def jaccard_join(docs: DataFrame, similarity: float = SIMILARITY, n: int = NGRAM, trees: int = TREES, target: float = TARGET) -> DataFrame:
    """One row per document: class_id (least id that links lead to), n_links (documents at or above the similarity, copies included), n_copies, class_key (hex; null without words)."""
    marked, by_key = _joined(docs, similarity, n, trees, target)
    rows = marked.select("doc_id", "key")
    worded = common.join_heavy(rows.filter("key is not null"), by_key, "key", "copies", marked.count())
    shown = worded.select("doc_id", F.col("group_first.doc_id").alias("class_id"), (F.col("links") + F.col("copies") - 1).cast("long").alias("n_links"), F.col("copies").cast("long").alias("n_copies"), F.hex("group_key").alias("class_key"))
    wordless = rows.filter("key is null").select("doc_id", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links"), F.lit(1).cast("long").alias("n_copies"), F.lit(None).cast("string").alias("class_key"))
    return shown.unionByName(wordless)


def keep_one_of_each(docs: DataFrame, similarity: float = SIMILARITY, n: int = NGRAM) -> DataFrame:
    """One row of docs for every class, its first document, all columns as they were; rows without words all stay."""
    _, by_key = _joined(docs, similarity, n, TREES, TARGET)
    name = lambda c: F.coalesce(F.col(c).cast("long").cast("string"), F.lit(""))
    kept = by_key.select(name("group_first.doc_id").alias("__name"), F.col("group_first.mark").alias("__mark")).distinct()
    worded = F.coalesce(F.col("text"), F.lit("")).rlike(r"[^\x20\x09-\x0D]")
    rows = docs.filter(worded).select(name("doc_id").alias("__name"), mark_of(F.col("text")).alias("__mark"), F.struct("*").alias("__row"))
    once = rows.groupBy("__name", "__mark").agg(F.first("__row").alias("__row"))  # equal rows are one before the shuffle
    return once.join(kept, ["__name", "__mark"], "left_semi").select("__row.*").unionByName(docs.filter(~worded))

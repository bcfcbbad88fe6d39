"""Graphs on the given tables: every function returns edges (src, dst, w), all bigint; `vertex_count` gives n."""

from __future__ import annotations

import functools
import itertools
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrounds.prep import densify_labels
from gridrounds.session import table

LINE_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")


def _long(*names: str) -> list[Column]:
    return [F.col(n).cast("long").alias(n) for n in names]


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part to the next part of the same order; w = least of 1 + change of quantity."""
    after = Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER)
    steps = table(spark, sf_dir, "lineitem").select(
        F.col("l_partkey").alias("src"), F.lead("l_partkey").over(after).alias("dst"), (1 + F.abs(F.lead("l_quantity").over(after) - F.col("l_quantity"))).cast("long").alias("w")
    )
    return steps.filter("dst is not null and src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w")).select(*_long("src", "dst", "w"))


def next_in_time(events: DataFrame, bucket: str = "hour") -> DataFrame:
    """user and next_user of each event and the one after it in (ts, event_id) order.

    Events are ordered inside time buckets; only the buckets' ends meet in one
    place, and those are as many as the time span has buckets.
    """
    timed = events.select("event_id", "user_id", "ts", F.date_trunc(bucket, "ts").alias("bucket"))
    inside = Window.partitionBy("bucket").orderBy("ts", "event_id")
    within = timed.withColumn("next_user", F.lead("user_id").over(inside)).withColumn("last", F.lead("event_id").over(inside).isNull())
    ends = timed.groupBy("bucket").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"))
    follow = ends.select("bucket", F.lead("first_user").over(Window.orderBy("bucket")).alias("first_user"))
    return within.join(follow, "bucket").select("user_id", F.when(F.col("last"), F.col("first_user")).otherwise(F.col("next_user")).alias("next_user"))


def handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User of an event to the user of the next event; w = how often."""
    steps = next_in_time(table(spark, sf_dir, "events")).select(F.col("user_id").alias("src"), F.col("next_user").alias("dst"))
    return steps.filter("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").alias("w")).select(*_long("src", "dst", "w"))


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page to link label; labels are numbered after the pages, in label order."""
    pages = table(spark, sf_dir, "pages")
    links = pages.select(F.col("page_id").alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("label")).distinct()
    n = pages.agg(F.max("page_id")).first()[0]
    ids = densify_labels(links.select("label").distinct(), "label", (n or 0) + 1 if n is not None else 0)
    return links.join(ids, "label").select(F.col("src").cast("long").alias("src"), F.col("vid").alias("dst"), F.lit(1).cast("long").alias("w"))


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event to the same user's next event."""
    after = Window.partitionBy("user_id").orderBy("ts", "event_id")
    steps = table(spark, sf_dir, "events").select(F.col("event_id").alias("src"), F.lead("event_id").over(after).alias("dst"))
    return steps.filter("dst is not null").select(*_long("src", "dst"), F.lit(1).cast("long").alias("w"))


def session_rev(spark: SparkSession, sf_dir: str) -> DataFrame:
    return session(spark, sf_dir).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def docline(spark: SparkSession, sf_dir: str, least: int = 2, most: int = 20) -> DataFrame:
    """Documents that share lines of at least 40 characters found in 2 to 20 documents; w = shared lines; both directions."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter(F.length("line") >= 40).select("doc_id", F.md5(F.encode("line", "utf-8")).alias("line")).distinct()
    shared = lines.groupBy("line").agg(F.count("*").alias("docs")).filter(F.col("docs").between(least, most)).select("line")
    kept = lines.join(shared, "line")
    other = kept.select("line", F.col("doc_id").alias("dst"))
    return kept.join(other, "line").filter("doc_id <> dst").groupBy(F.col("doc_id").alias("src"), "dst").agg(F.count("*").alias("w")).select(*_long("src", "dst", "w"))


def _orders_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to supplier (numbered after the customers); w = least quantity."""
    n = table(spark, sf_dir, "customer").count()
    return _orders_lines(spark, sf_dir).groupBy(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + n).alias("dst")).agg(F.min("l_quantity").alias("w")).select(*_long("src", "dst", "w"))


def trade_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to part (numbered after the customers), lines of quantity 50 only."""
    n = table(spark, sf_dir, "customer").count()
    lines = _orders_lines(spark, sf_dir).filter("l_quantity = 50")
    return lines.groupBy(F.col("o_custkey").alias("src"), (F.col("l_partkey") + n).alias("dst")).agg(F.min("l_quantity").alias("w")).select(*_long("src", "dst", "w"))


def web_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The web graph and the document graph side by side."""
    first = web(spark, sf_dir)
    n = vertex_count(first)
    second = docline(spark, sf_dir).select((F.col("src") + n).alias("src"), (F.col("dst") + n).alias("dst"), "w")
    return first.unionByName(second)


#: Multiplier, increment and modulus of the congruential generator behind the synthetic graph.
LCG = (1103515245, 12345, 2147483648)


def _drawn(ids: DataFrame, scale: int) -> DataFrame:
    """Recursive-matrix graph of 2^scale vertices, one draw per id; quadrant odds 57, 19, 19 and 5 in a hundred, level by level."""
    a, c, m = LCG
    rate, step, odds, state = 1, 0, [], F.col("s")
    for _ in range(scale):  # the generator's state after each step, straight from its first one, so that no expression nests
        rate, step = rate * a % m, (step * a + c) % m
        state = (F.col("s") * rate + step) % m
        odds.append(F.call_function("div", state, F.lit(65536).cast("long")) % 100)
    drawn = ids.select(((F.col("id") * 7919 + 17) % m).alias("s")).select(F.array(*odds).alias("odds"), (state % 16 + 1).alias("weight"))

    def folded(bit) -> Column:
        return F.aggregate("odds", F.lit(0).cast("long"), lambda acc, x: acc * 2 + bit(x).cast("long"))

    edges = drawn.select(folded(lambda x: x >= 76).alias("src"), folded(lambda x: ((x >= 57) & (x < 76)) | (x >= 95)).alias("dst"), "weight")
    return edges.groupBy("src", "dst").agg(F.min("weight").alias("w")).filter("src <> dst").select(*_long("src", "dst", "w"))


def kron(spark: SparkSession, sf_dir: str, scale: int = 9, factor: int = 8) -> DataFrame:
    """Synthetic recursive-matrix graph, ids from 0."""
    return _drawn(spark.range(0, factor << scale), scale)


def kron_events(spark: SparkSession, sf_dir: str, scale: int = 9) -> DataFrame:
    """Recursive-matrix graph with one draw per event."""
    return _drawn(table(spark, sf_dir, "events").select(F.col("event_id").alias("id")), scale)


def geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Region to nation to customer and supplier, ids in that order."""
    region, nation, customer, supplier = (table(spark, sf_dir, t) for t in ("region", "nation", "customer", "supplier"))
    r, n, c = region.count(), nation.count(), customer.count()
    one = F.lit(1).cast("long").alias("w")
    return (
        nation.select(F.col("n_regionkey").cast("long").alias("src"), (F.col("n_nationkey") + r).cast("long").alias("dst"), one)
        .union(customer.select((F.col("c_nationkey") + r).cast("long"), (F.col("c_custkey") + r + n).cast("long"), one))
        .union(supplier.select((F.col("s_nationkey") + r).cast("long"), (F.col("s_suppkey") + r + n + c).cast("long"), one))
    )


#: Vectors of a label in one block, and numbers in a block at most; every two blocks of a label meet in one group.
#: A label of r times as many vectors has the root of r blocks, as each vector is sent once for each block.
KNN_BLOCK, KNN_NUMBERS = 8192, 1 << 22
#: Pairs of vectors looked at in one go, pairs whose distance is worked out in one go, and vectors of a chunk at most.
KNN_TILE, KNN_PAIRS, KNN_CHUNK = 1 << 21, 1 << 16, 64


def _in_order(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of rows, summed from the first dimension to the last, as SQL does."""
    total = np.zeros(len(a))
    for d in range(a.shape[1]):
        total += a[:, d] * b[:, d]
    return total


def _half_up(x: np.ndarray) -> np.ndarray:
    """Halves away from zero."""
    return np.copysign(np.floor(np.abs(x) + 0.5), x)


def _block(ids: np.ndarray, vectors: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ids, vectors (shorter ones filled up with zeros), lengths (-1 where no distance is defined) and norms, in id order."""
    order = np.argsort(ids, kind="stable")
    given = [vectors[i] for i in order]
    size = np.array([-1 if v is None else len(v) for v in given], dtype=np.int64)
    filled = np.zeros((len(given), max(1, size.max(initial=0))))
    if (size > 0).any():
        filled[np.arange(filled.shape[1]) < size[:, None]] = np.concatenate([v for v in given if v is not None]).astype(np.float64)
    with np.errstate(over="ignore", invalid="ignore"):
        norm = np.sqrt(_in_order(filled, filled))
    size[(norm == 0) | ~np.isfinite(norm)] = -1
    return np.asarray(ids, dtype=np.int64)[order], filled, size, norm


def _distances(a: np.ndarray, b: np.ndarray, norm_a: np.ndarray, norm_b: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Rounded distances of rows i of a and rows j of b.

    Products may be added in another order than SQL's; where that could change
    the rounded distance, it is worked out again in SQL's order.
    """
    dots = (a @ b.T)[i, j] if len(i) * 20 > len(a) * len(b) else None
    w = np.empty(len(i), dtype=np.int64)
    for lo in range(0, len(i), KNN_PAIRS):
        p, q = i[lo : lo + KNN_PAIRS], j[lo : lo + KNN_PAIRS]
        norms = norm_a[p] * norm_b[q]
        x = 10000 * (1 - (np.einsum("nd,nd->n", a[p], b[q]) if dots is None else dots[lo : lo + KNN_PAIRS]) / norms)
        near_half = np.flatnonzero(np.abs(np.abs(x) % 1 - 0.5) < 1e-6)
        x[near_half] = 10000 * (1 - _in_order(a[p[near_half]], b[q[near_half]]) / norms[near_half])
        w[lo : lo + KNN_PAIRS] = _half_up(x).astype(np.int64)
    return w


def _slots(i: np.ndarray) -> np.ndarray:
    """Places of entries within their rows; rows ascend."""
    return np.arange(len(i)) - np.searchsorted(i, np.arange(i.max(initial=0) + 1))[i]


def _keys(i: np.ndarray, slot: np.ndarray, keys: np.ndarray, rows: int) -> np.ndarray:
    """Keys by row and slot, the greatest number where there is none."""
    out = np.full((rows, slot.max() + 1), np.iinfo(np.int64).max)
    out[i, slot] = keys
    return out


def _nearest_defined(left: tuple, right: tuple, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of the left block, the rows of the right one that are their k nearest by (w, id), and w; vectors are of one length and have norms.

    A product in single precision tells which pairs can be among the nearest:
    k chunks of the right block have a vector each at least as near as the
    k-th nearest chunk, so pairs farther than that by more than a rounding
    step and the product's error are out. Distances are worked out for the others.
    """
    (src, a, norm_a), (dst, b, norm_b) = left, right
    n, wide = b.shape
    chunk = max(1, min(KNN_CHUNK, n // (8 * k)))
    chunks = -(-n // chunk)
    slack = np.float32(1.01e-4 + 2 * (wide + 16) * 2.0**-24)
    unit_a = (a / norm_a[:, None]).astype(np.float32)
    unit_b = np.zeros((chunks * chunk, wide), dtype=np.float32)
    unit_b[:n] = b / norm_b[:, None]
    first = np.searchsorted(dst, src)
    same = np.searchsorted(dst, src, side="right") - first
    out = []
    step = max(1, KNN_TILE // len(unit_b))
    for lo in range(0, len(a), step):
        near = unit_a[lo : lo + step] @ unit_b.T
        near[:, n:] = -3
        own = np.repeat(np.arange(len(near)), same[lo : lo + step])
        if len(own):
            at = _slots(own) + first[lo : lo + step][own]
            near[own, at] = -3
        near = near.reshape(len(near), chunks, chunk)
        best = near.max(axis=2)
        least = np.partition(best, chunks - k, axis=1)[:, chunks - k] if chunks >= k else np.full(len(near), -2, dtype=np.float32)
        least = np.maximum(least - slack, np.float32(-2))
        row, c = np.nonzero(best >= least[:, None])
        found = near[row, c]
        hit, place = np.nonzero(found >= least[row][:, None])
        i, j = row[hit], c[hit] * chunk + place
        if not len(i):
            continue
        far = functools.partial(_distances, a[lo : lo + step], b, norm_a[lo : lo + step], norm_b)
        slot = _slots(i)
        if slot.max() >= 32 * k:  # many ties: ids ascend, so after a row's first ones only nearer ones count
            early = slot < 4 * k
            limit = np.partition(_keys(i[early], slot[early], far(i[early], j[early]), len(near)), k - 1, axis=1)[:, k - 1]
            kept = early | (found[hit, place] >= 1 - 1e-4 * (limit[i] - 0.5) - slack + 1e-4)
            i, j = i[kept], j[kept]
            slot = _slots(i)
        key = _keys(i, slot, far(i, j) * n + j, len(near))  # by w, then by id, as the ids are in order
        if k < key.shape[1]:
            key = np.partition(key, k - 1, axis=1)[:, :k]
        at, slot = np.nonzero(key < np.iinfo(np.int64).max)
        found, place = np.divmod(key[at, slot], n)
        out.append((at + lo, place, found))
    return tuple(np.concatenate(x) for x in zip(*out)) if out else (np.zeros(0, dtype=np.int64),) * 3


def nearest_between(left: tuple, right: tuple, k: int) -> pd.DataFrame:
    """The k nearest in the right block of each vector of the left one, by (w, dst); pairs without a distance come last."""
    (src, a, size_a, norm_a), (dst, b, size_b, norm_b) = left, right
    parts = []
    for size in np.unique(size_a):
        ours, theirs, count = np.flatnonzero(size_a == size), np.flatnonzero(size_b == size), np.zeros(len(src), dtype=np.int64)
        if size >= 0 and len(theirs):
            i, j, w = _nearest_defined((src[ours], a[ours, :size], norm_a[ours]), (dst[theirs], b[theirs, :size], norm_b[theirs]), k)
            count = np.bincount(ours[i], minlength=len(src))
            parts.append((src[ours[i]], dst[theirs[j]], w, np.zeros(len(i), dtype=bool)))
        rest = dst[(size_b != size) | (size < 0)]
        for at in ours[count[ours] < k] if len(rest) else ():
            last = rest[rest != src[at]][: k - count[at]]
            parts.append((np.full(len(last), src[at]), last, np.zeros(len(last), dtype=np.int64), np.ones(len(last), dtype=bool)))
    from_, to, w, missing = (np.concatenate(x) for x in zip(*parts)) if parts else (np.zeros(0, dtype=t) for t in (np.int64, np.int64, np.int64, bool))
    return pd.DataFrame({"src": from_, "dst": to, "w": pd.arrays.IntegerArray(w, missing)})


def knn(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """Each vector to its k nearest by cosine among those of its label; w = round(10000 x distance).

    A label's vectors are dealt over blocks by their ids' hash, as many as its
    rows need; every two blocks of a label, and each with itself, meet in one
    group, and the nearest of all groups are merged by (w, dst).
    """
    e = table(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").alias("v")).filter("vec_id is not null and label is not null")
    counts = e.groupBy("label").agg(F.greatest(F.ceil(F.sqrt(F.count("*") / KNN_BLOCK)), F.ceil(F.sum(F.size("v")) / KNN_NUMBERS)).alias("blocks"))
    dealt = e.join(F.broadcast(counts), "label").withColumn("own", F.pmod(F.xxhash64("vec_id"), F.col("blocks")))
    spread = dealt.withColumn("with", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    pairs = spread.select("label", F.least("own", "with").alias("block"), F.greatest("own", "with").alias("other"), "own", "vec_id", "v")

    nothing = pd.DataFrame({"src": [], "dst": [], "w": []}, dtype="int64")

    def compare(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        blocks = [_block(x["vec_id"].to_numpy(), x["v"].to_numpy()) for _, x in rows.groupby("own")]
        if key[1] == key[2]:
            return nearest_between(*blocks, *blocks, k)
        return pd.concat([nearest_between(x, y, k) for x, y in itertools.permutations(blocks, 2)] or [nothing])

    near = pairs.groupBy("label", "block", "other").applyInPandas(compare, "src long, dst long, w long")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.asc_nulls_last("w"), "dst"))
    return near.withColumn("r", rank).filter(F.col("r") <= k).select(*_long("src", "dst", "w"))


#: Six vertices, seven edges, weights: the hand-checked example.
TINY6 = ((0, 4, 1), (1, 3, 1), (2, 5, 1), (3, 0, 2), (3, 2, 3), (4, 1, 1), (5, 1, 4))


def tiny6(spark: SparkSession, sf_dir: str = "") -> DataFrame:
    return spark.createDataFrame(list(TINY6), "src long, dst long, w long")


def folded_orders(spark: SparkSession, sf_dir: str, classes: int = 6) -> DataFrame:
    """Class of a customer to the class of its orders; w = how many."""
    return table(spark, sf_dir, "orders").groupBy((F.col("o_custkey") % classes).alias("src"), (F.col("o_orderkey") % classes).alias("dst")).agg(F.count("*").alias("w")).select(*_long("src", "dst", "w"))


def vertex_count(edges: DataFrame) -> int:
    """Largest id and one; 0 without edges."""
    top = edges.agg(F.max(F.greatest("src", "dst"))).first()[0]
    return 0 if top is None else top + 1


GRAPHS: dict[str, Callable[..., DataFrame]] = {
    "copurchase": copurchase, "handoff": handoff, "web": web, "session": session, "session_rev": session_rev, "docline": docline, "trade": trade,
    "trade_sparse": trade_sparse, "web_union": web_union, "kron": kron, "kron_events": kron_events, "geo": geo, "knn": knn, "tiny6": tiny6,
}

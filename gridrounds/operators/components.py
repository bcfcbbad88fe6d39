"""Connected components of a link table by alternating star contractions.

Each pass hangs every node's neighbours under the least of them, first the
larger neighbours, then the smaller ones, until all links are stars around
their component's least node.  The number of passes grows with the logarithm of
the component size; no component is ever gathered in one task.

A hub's links would all meet in the task that owns the hub.  Nodes with more
than a thousandth of all links (and more than HUB_LINKS) are at most a thousand
or two; their least neighbours are sent to every task, and their links stay
where they are.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrounds.session import pinned

HUB_LINKS = 1000
#: Most links that one task may bring together, a few hundred MB; more of them are contracted by passes.
ONE_TASK_LINKS = 2_000_000


def _least(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("u").agg(F.min("v").alias("m"))


def _with_least(rows: DataFrame, least: DataFrame, hubs: list) -> DataFrame:
    """rows (u, v) with the least neighbour m of u; hubs by broadcast."""
    if not hubs:
        return rows.join(least, "u")
    is_hub = F.col("u").isin(hubs)
    few = rows.filter(is_hub).join(F.broadcast(least.filter(is_hub)), "u")
    return few.unionByName(rows.filter(~is_hub).join(least.filter(~is_hub), "u"))


def _hang_larger(links: DataFrame, hubs: list) -> DataFrame:
    both = links.select("u", "v").union(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = _least(both).select("u", F.least("m", "u").alias("m"))
    return _with_least(both.filter("v > u"), least, hubs).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _hang_smaller(links: DataFrame) -> DataFrame:
    least = _least(links)
    moved = links.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).distinct()


def _mark(links: DataFrame) -> tuple[int, int, int]:
    """Number of links, their checksum, and the most that one smaller end has."""
    each = links.groupBy("v").agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")).alias("h"))
    row = each.agg(F.coalesce(F.sum("n"), F.lit(0)), F.sum(F.col("h").cast("decimal(38,0)")), F.coalesce(F.max("n"), F.lit(0))).first()
    return int(row[0]), int(row[1] or 0), int(row[2])


def _hubs(links: DataFrame, mark: tuple[int, int, int]) -> list:
    """Smaller ends of very many links; at most a thousand."""
    bound = max(HUB_LINKS, mark[0] // 1000)
    return [r["v"] for r in links.groupBy("v").count().filter(F.col("count") > bound).collect()] if mark[2] > bound else []


def star_links(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links with the same components, from each of their nodes to the least one of its component."""
    nodes, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
    u, v = ends[: len(src)], ends[len(src) :]
    root = np.arange(len(nodes))
    while True:
        a, b = root[u], root[v]
        apart = a != b
        if not apart.any():
            break
        u, v, a, b = u[apart], v[apart], a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while (root != root[root]).any():
            root = root[root]
    moved = root != np.arange(len(nodes))
    return nodes[moved], nodes[root[moved]]


def _numbers(batches: Iterable[pa.RecordBatch]) -> list[np.ndarray]:
    """The two columns of links, end to end."""
    columns = [[column.to_numpy(zero_copy_only=False) for column in batch.columns] for batch in batches]
    return [np.concatenate([x[k] for x in columns]) if columns else np.zeros(0, dtype=np.int64) for k in (0, 1)]


def _stars(links: DataFrame, a: str, b: str, names: tuple[str, str], whole: bool) -> DataFrame:
    def contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for some in [batches] if whole else ([batch] for batch in batches):
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in star_links(*_numbers(some))], names=names)

    ends = links.select(F.col(a).cast("long"), F.col(b).cast("long")).filter(F.col(a).isNotNull() & F.col(b).isNotNull())
    return ends.mapInArrow(contract, f"{names[0]} long, {names[1]} long")


def contracted(links: DataFrame) -> DataFrame:
    """Links (src, dst) whose components are those of the links given: chains that lie together become stars, batch by batch, where they are."""
    return _stars(links, "src", "dst", ("src", "dst"), False)


def components_in_one_task(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for every node but the least of each component, by one task; only for links that are counted, and at most ONE_TASK_LINKS."""
    return _stars(links.coalesce(1), a, b, ("node", "component"), True)


def connected_components(links: DataFrame, a: str = "a", b: str = "b", max_passes: int | None = None) -> DataFrame:
    """(node, component) for every node of a proper link; component is the least node.  Null ends and self links are left out.

    Ends when a pass changes nothing.  With max_passes, links that are not stars by then are an error.
    """
    now = pinned(links.filter(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct())
    mark, passes = _mark(now), 0
    while mark[0]:
        if passes == max_passes:
            raise RuntimeError(f"components are not complete after {max_passes} passes")
        now, passes = pinned(_hang_smaller(_hang_larger(now, _hubs(now, mark)))), passes + 1
        before, mark = mark, _mark(now)
        if before == mark:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())

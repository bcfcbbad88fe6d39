"""A bounded buffer of trailing blocks, kept by priority."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

Key = tuple[int, int]  # (src_iv, dst_iv)


@dataclass
class BlockBuffer:
    """Which blocks are kept.  evict: if_lower (a newcomer must beat the least kept), always (it always enters), fifo, lru, or all (no bound)."""

    capacity: int
    evict: str = "if_lower"
    kept: OrderedDict = field(default_factory=OrderedDict)  # Key -> [bytes, priority]
    hits: int = 0
    evictions: int = 0
    refused: int = 0

    @property
    def used(self) -> int:
        return sum(b for b, _ in self.kept.values())

    @property
    def ranked(self) -> bool:
        """Whether priorities decide which blocks are kept."""
        return self.evict in ("if_lower", "always")

    def offer(self, key: Key, size: int, priority: int) -> bool:
        """A block that has just been read; True if it is kept from now on."""
        if key in self.kept:
            self.kept[key][1] = priority
            if self.evict == "lru":
                self.kept.move_to_end(key)
            return True
        if self.evict == "all":
            self.kept[key] = [size, priority]
            return True
        if size > self.capacity:
            self.refused += 1
            return False
        leaving: list[Key] = []
        free = self.capacity - self.used
        order = list(self.kept) if self.evict in ("fifo", "lru") else sorted(self.kept, key=lambda k: (self.kept[k][1], k))
        for k in order:
            if free >= size:
                break
            if self.evict == "if_lower" and self.kept[k][1] >= priority:
                self.refused += 1
                return False
            leaving.append(k)
            free += self.kept[k][0]
        for k in leaving:
            del self.kept[k]
            self.evictions += 1
        self.kept[key] = [size, priority]
        return True

    def update(self, priorities: dict[Key, int]) -> None:
        """New priorities of kept blocks; blocks without active edges fall to 0."""
        for k in self.kept:
            self.kept[k][1] = priorities.get(k, 0)

    def use(self, key: Key) -> bool:
        if key not in self.kept:
            return False
        self.hits += 1
        if self.evict == "lru":
            self.kept.move_to_end(key)
        return True


def priorities(index: DataFrame, active: DataFrame) -> dict[Key, int]:
    """Active edges of every trailing block; one row per block reaches the driver."""
    rows = index.filter("src_iv > dst_iv").join(active.select(F.col("vid").alias("src")), "src", "left_semi").groupBy("src_iv", "dst_iv").agg(F.sum("cnt").alias("edges")).collect()
    return {(r["src_iv"], r["dst_iv"]): int(r["edges"]) for r in rows}


def is_one_of(keys: list[Key]):
    """Predicate on src_iv and dst_iv, literal, so that it prunes directories."""
    if not keys:
        return F.lit(False)
    out = F.lit(False)
    by_row: dict[int, list[int]] = {}
    for i, j in keys:
        by_row.setdefault(i, []).append(j)
    for i, js in sorted(by_row.items()):
        out = out | ((F.col("src_iv") == i) & F.col("dst_iv").isin(sorted(js)))
    return out


@dataclass
class KeptBlocks:
    """The kept blocks' edges, held by the executors: a frame for every set of blocks that entered together and are read together.

    A frame fills when the pass that it takes part in reads its blocks, so keeping a block costs no read of its own.
    """

    frames: list[tuple[set[Key], DataFrame]] = field(default_factory=list)

    @property
    def keys(self) -> set[Key]:
        return set().union(*(k for k, _ in self.frames)) if self.frames else set()

    def hold(self, edges: DataFrame, keys: set[Key], apart: Callable[[Key], bool] = lambda key: False) -> None:
        """Holds these blocks from the next pass on, and lets go of all others; those that `apart` tells from the rest get a frame of their own."""
        left = []
        for held, frame in self.frames:
            if held & keys:
                left.append((held & keys, frame))
            else:
                frame.unpersist()
        self.frames = left
        new = keys - self.keys
        for which in (False, True):
            if some := {k for k in new if apart(k) == which}:
                self.frames.append((some, edges.filter(is_one_of(sorted(some))).persist(StorageLevel.MEMORY_AND_DISK)))

    def parts(self, keys: set[Key]) -> list[tuple[set[Key], DataFrame]]:
        """The frames that hold some of the kept blocks, and which of these."""
        return [(held & keys, frame) for held, frame in self.frames if held & keys]

    def drop(self) -> None:
        for _, frame in self.frames:
            frame.unpersist()
        self.frames = []

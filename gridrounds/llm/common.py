"""What the training-data operators share with the rest of the library."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa

from gridrounds.session import join_heavy, parts_for, pinned, remove, scratch_path, shared_dir, ship_package, stored, table

__all__ = ["lean", "join_heavy", "parts_for", "pinned", "remove", "scratch_path", "shared_dir", "ship_package", "stored", "table"]


def lean(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """run, with what Arrow holds back given back at the end of every task: workers wait beside the JVM through stages that need none."""

    def released(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()

    return released

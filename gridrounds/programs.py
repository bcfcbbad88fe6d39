"""Vertex programs as Column expressions.

A program names its value columns and says how a vertex starts, what it sends
along an edge, how messages combine, what a vertex makes of them and when it
counts as changed.  Everything stays inside generated code.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

Values = dict[str, Column]
SCALE, DAMPING = 1_000_000_000, 85
BASE = (100 - DAMPING) * SCALE // 100


@dataclass(frozen=True)
class VertexProgram:
    name: str
    values: dict[str, str]
    combine: str
    start: Callable[[Column, Column], tuple[Values, Column]]  # (vid, out_deg) -> values, in frontier
    message: Callable[[Values, Column, Column], Column]  # (source's values, w, source's out_deg)
    apply: Callable[[Values, Column], Values]
    changed: Callable[[Values, Values], Column]
    everyone: bool = False  # apply to vertices without messages too
    rounds: int | None = None
    weighted: bool = False
    acc: str = "bigint"
    ahead_message: Callable[[Values, Column, Column], Column] | None = None  # another message for pushes ahead, if they differ
    open: Callable[[Values], Column] | None = None  # vertices that can still change; others need not pull

    def merge(self, column: str) -> Column:
        return {"min": F.min, "max": F.max, "sum": F.sum}[self.combine](column).cast(self.acc)


def div(a: Column, b: Column | int) -> Column:
    """Whole division of longs, toward zero."""
    return F.call_function("div", a, b if isinstance(b, Column) else F.lit(b).cast("long"))


def components() -> VertexProgram:
    """Least id of the component, by label propagation; edges must hold both directions."""
    return VertexProgram(
        "components", {"label": "bigint"}, "min",
        lambda vid, deg: ({"label": vid}, F.lit(True)),
        lambda v, w, deg: v["label"],
        lambda old, acc: {"label": F.least(old["label"], acc)},
        lambda old, new: new["label"] < old["label"],
        open=lambda v: v["label"] > 0,
    )


def shortest_paths(root: int = 0, weighted: bool = True) -> VertexProgram:
    """Least distance from a root; null where it cannot be reached."""
    far = F.lit(None).cast("bigint")
    return VertexProgram(
        "shortest_paths" if weighted else "bfs", {"dist": "bigint"}, "min",
        lambda vid, deg: ({"dist": F.when(vid == root, F.lit(0).cast("bigint")).otherwise(far)}, vid == root),
        lambda v, w, deg: v["dist"] + (w if weighted else 1),
        lambda old, acc: {"dist": F.least(old["dist"], acc)},
        lambda old, new: new["dist"].isNotNull() & (old["dist"].isNull() | (new["dist"] < old["dist"])),
        weighted=weighted, open=(lambda v: v["dist"].isNull() | (v["dist"] > 0)) if weighted else (lambda v: v["dist"].isNull()),
    )


def bfs(root: int = 0) -> VertexProgram:
    return shortest_paths(root, weighted=False)


def from_state(values: dict[int, int | None], frontier: set[int]) -> VertexProgram:
    """Shortest paths started from given distances and frontier."""
    base = shortest_paths(0)
    known = {k: v for k, v in values.items() if v is not None}

    def start(vid: Column, deg: Column) -> tuple[Values, Column]:
        dist = F.lit(None).cast("bigint")
        for k, v in known.items():
            dist = F.when(vid == k, F.lit(v).cast("bigint")).otherwise(dist)
        return {"dist": dist}, vid.isin(sorted(frontier))

    return VertexProgram(base.name, base.values, base.combine, start, base.message, base.apply, base.changed, weighted=True)


def page_rank(rounds: int = 5, roots: tuple[int, ...] = ()) -> VertexProgram:
    """Ranks in fixed point, every vertex active in every round; with roots, only those get the base share."""
    share = lambda vid: F.lit(BASE).cast("bigint") if not roots else F.when(vid.isin(list(roots)), F.lit(BASE)).otherwise(F.lit(0)).cast("bigint")
    return VertexProgram(
        "page_rank", {"rank": "bigint", "base": "bigint"}, "sum",
        lambda vid, deg: ({"rank": F.lit(SCALE).cast("bigint"), "base": share(vid)}, F.lit(True)),
        lambda v, w, deg: div(v["rank"], deg),
        lambda old, acc: {"rank": old["base"] + div(F.coalesce(acc, F.lit(0)) * DAMPING, 100), "base": old["base"]},
        lambda old, new: F.lit(True),
        everyone=True, rounds=rounds,
    )


def page_rank_delta(theta: int = 10_000_000, rounds: int = 20) -> VertexProgram:
    """Ranks in fixed point by accumulated changes; a vertex pushes once its residual exceeds theta."""

    def apply(old: Values, acc: Column) -> Values:
        gain = div(F.coalesce(acc, F.lit(0)) * DAMPING, 100)
        resid = old["resid"] + gain
        over = F.abs(resid) > theta
        return {"rank": old["rank"] + gain, "resid": F.when(over, F.lit(0)).otherwise(resid).cast("bigint"), "delta": F.when(over, resid).otherwise(F.lit(0)).cast("bigint")}

    return VertexProgram(
        "page_rank_delta", {"rank": "bigint", "resid": "bigint", "delta": "bigint"}, "sum",
        lambda vid, deg: ({"rank": F.lit(BASE).cast("bigint"), "resid": F.lit(0).cast("bigint"), "delta": F.lit(BASE).cast("bigint")}, F.lit(True)),
        lambda v, w, deg: div(v["delta"], deg),
        apply,
        lambda old, new: new["delta"] != 0,
        everyone=True, rounds=rounds,
    )


def pandas_program(name: str, combine: str, start: Callable[[Column, Column], tuple[Column, Column]], message: Callable, apply: Callable, rounds: int | None = None, weighted: bool = True) -> VertexProgram:
    """A program over one bigint value whose message(value, w, degree) and apply(old, inbox) are functions of pandas Series.

    For what Columns cannot say; batches travel by Arrow.  A vertex counts as
    changed when its value differs.
    """
    import pandas as pd
    from pyspark.sql.types import LongType

    def send(value: pd.Series, w: pd.Series, degree: pd.Series) -> pd.Series:
        return message(value, w, degree)

    def take(old: pd.Series, inbox: pd.Series) -> pd.Series:
        return apply(old, inbox)

    send.__annotations__ = {"value": pd.Series, "w": pd.Series, "degree": pd.Series, "return": pd.Series}
    take.__annotations__ = {"old": pd.Series, "inbox": pd.Series, "return": pd.Series}
    send_udf, take_udf = F.pandas_udf(send, LongType()), F.pandas_udf(take, LongType())

    def begin(vid: Column, degree: Column) -> tuple[Values, Column]:
        value, active = start(vid, degree)
        return {"value": value}, active

    return VertexProgram(
        name, {"value": "bigint"}, combine, begin,
        lambda v, w, degree: send_udf(v["value"], w, degree),
        lambda old, acc: {"value": take_udf(old["value"], acc)},
        lambda old, new: ~new["value"].eqNullSafe(old["value"]),
        rounds=rounds, weighted=weighted,
    )

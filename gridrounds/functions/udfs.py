"""User-defined functions of every kind Spark offers, on the edges; for programs that Columns cannot express."""

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import LongType, StructField, StructType

from gridrounds import graphs, oracles, prep

G1 = oracles.edges("copurchase")


@F.udf(LongType())
def damped(w: int) -> int:
    """A row at a time; for comparison only."""
    return w * 85 // 100


@F.udf(LongType(), useArrow=True)
def damped_arrow(w: int) -> int:
    return w * 85 // 100


@F.pandas_udf(LongType())
def damped_batch(w: pd.Series) -> pd.Series:
    return w * 85 // 100


@F.pandas_udf(LongType())
def least_sum(w: pd.Series, src: pd.Series) -> int:
    """Grouped aggregate: least of source and weight together."""
    return int((w + src).min())


@udtf(returnType=StructType([StructField(n, LongType()) for n in ("first", "last", "vertices")]))
class RunRanges:
    """Ranges of consecutive ids of an ordered table, one partition at a time."""

    def __init__(self) -> None:
        self.first = self.last = None

    def eval(self, row) -> Iterator[tuple[int, int, int]]:
        vid = row["vid"]
        if self.last is not None and vid != self.last + 1:
            yield self.first, self.last, self.last - self.first + 1
            self.first = vid
        if self.first is None:
            self.first = vid
        self.last = vid

    def terminate(self) -> Iterator[tuple[int, int, int]]:
        if self.last is not None:
            yield self.first, self.last, self.last - self.first + 1


def udf_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.copurchase(spark, sf_dir).select("src", "dst", damped("w").alias("w"))


def udf_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.copurchase(spark, sf_dir).select("src", "dst", damped_arrow("w").alias("w"))


def udf_pandas(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.copurchase(spark, sf_dir).select("src", "dst", damped_batch("w").alias("w"))


def udaf_pandas(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.copurchase(spark, sf_dir).groupBy("dst").agg(least_sum("w", "src").alias("best"))


def udtf_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of the active set of every third to fifth of ten ids, per interval."""
    n = graphs.vertex_count(graphs.copurchase(spark, sf_dir))
    prep.vertices_of(spark, n).filter("vid % 10 between 3 and 5").select("vid", prep.interval_of(F.col("vid"), n, 4).alias("iv")).createOrReplaceTempView("__active_ids")
    spark.udtf.register("run_ranges", RunRanges)
    return spark.sql("SELECT first, last, vertices FROM run_ranges(TABLE(SELECT vid, iv FROM __active_ids) PARTITION BY iv ORDER BY vid)")


def pandas_program(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One round of a program written with pandas: destinations gather the least damped weight."""
    return graphs.copurchase(spark, sf_dir).withColumn("msg", damped_batch("w")).groupBy("dst").agg(F.min("msg").alias("value"))


_RUNS = f"""WITH n AS (SELECT max(greatest(src, dst)) + 1 AS n FROM ({G1})), a AS (SELECT range::BIGINT AS vid, range * 4 // n AS iv FROM n, range((SELECT n FROM n)) WHERE range % 10 BETWEEN 3 AND 5),
i AS (SELECT vid, iv, vid - row_number() OVER (PARTITION BY iv ORDER BY vid) AS run FROM a) SELECT min(vid)::BIGINT AS "first", max(vid)::BIGINT AS "last", count(*)::BIGINT AS vertices FROM i GROUP BY iv, run"""
_DAMPED = f"SELECT src, dst, (w * 85 // 100)::BIGINT AS w FROM ({G1})"


def queries() -> dict:
    return {f.__name__: f for f in (udf_scalar, udf_arrow, udf_pandas, udaf_pandas, udtf_runs, pandas_program)}


def oracle_sql() -> dict[str, str]:
    return {"udf_scalar": _DAMPED, "udf_arrow": _DAMPED, "udf_pandas": _DAMPED, "udaf_pandas": f"SELECT dst, min(w + src)::BIGINT AS best FROM ({G1}) GROUP BY dst", "udtf_runs": _RUNS, "pandas_program": f"SELECT dst, min(w * 85 // 100)::BIGINT AS value FROM ({G1}) GROUP BY dst"}

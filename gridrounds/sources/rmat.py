"""A Python data source that generates the synthetic recursive-matrix graph, partition by partition."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from gridrounds.session import table

#: Ids of a partition; a stripe without any id of the table is not drawn.
STRIPE = 65_536


class RmatPartition(InputPartition):
    def __init__(self, begin: int, end: int):
        super().__init__((begin, end))
        self.begin, self.end = begin, end


class RmatReader(DataSourceReader):
    """Draws of the stripes of ids asked for, each a partition."""

    def __init__(self, options: dict[str, str]):
        self.scale, self.stripe = int(options.get("scale", 9)), int(options.get("stripe", STRIPE))
        self.stripes = [int(x) for x in options.get("stripes", "").split(",") if x]

    def partitions(self) -> list[InputPartition]:
        return [RmatPartition(k * self.stripe, (k + 1) * self.stripe) for k in self.stripes] or [RmatPartition(0, 0)]

    def read(self, partition: RmatPartition) -> Iterator[pa.RecordBatch]:
        from gridrounds.graphs import LCG

        a, c, m = LCG
        for begin in range(partition.begin, partition.end, 65_536):
            i = np.arange(begin, min(begin + 65_536, partition.end), dtype=np.int64)
            s, src, dst = (i * 7919 + 17) % m, np.zeros_like(i), np.zeros_like(i)
            for _ in range(self.scale):
                s = (s * a + c) % m
                odds = s // 65_536 % 100
                src = src * 2 + (odds >= 76)
                dst = dst * 2 + (((odds >= 57) & (odds < 76)) | (odds >= 95))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (i, src, dst, s % 16 + 1)], ["id", "src", "dst", "w"])


class RmatSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "rmat"

    def schema(self) -> str:
        return "id long, src long, dst long, w long"

    def reader(self, schema) -> RmatReader:
        return RmatReader(self.options)


def datasource_kron(spark: SparkSession, sf_dir: str, scale: int = 9, stripe: int = STRIPE):
    """The synthetic graph read from the data source, one draw per event, canonical."""
    from gridrounds.prep import canonical

    spark.dataSource.register(RmatSource)
    ids = table(spark, sf_dir, "events").select(F.col("event_id").alias("id")).filter("id is not null")
    stripes = [r[0] for r in ids.select(F.floor(F.col("id") / stripe).alias("k")).distinct().orderBy("k").collect()]
    draws = spark.read.format("rmat").option("scale", scale).option("stripe", stripe).option("stripes", ",".join(map(str, stripes))).load()
    return canonical(draws.join(ids, "id", "left_semi")).select("src", "dst", "w")

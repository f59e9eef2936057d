"""A generated grid network as a data source: ``spark.read.format("road_grid").option("w", 100).load()``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RoadGrid(DataSource):
    @classmethod
    def name(cls) -> str:
        return "road_grid"

    def schema(self) -> str:
        return "u long, v long, wt long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(int(self.options.get("w", 10)), int(self.options.get("partitions", 4)))


class _Reader(DataSourceReader):
    """Rows of the grid are dealt over partitions; each makes its own arcs."""

    def __init__(self, w: int, parts: int):
        self.w, self.parts = w, parts

    def partitions(self) -> list[InputPartition]:
        return [InputPartition((i * self.w // self.parts, (i + 1) * self.w // self.parts)) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple[int, int, int]]:
        w = self.w
        for y in range(*partition.value):
            for x in range(w):
                u = y * w + x
                for dx, dy in ((1, 0), (-1, 0), (0, 1), (0, -1)):
                    if 0 <= x + dx < w and 0 <= y + dy < w:
                        v = u + dx + dy * w
                        yield u, v, 1 + (7919 * min(u, v) + 104729 * max(u, v)) % 97


def grid_network(spark: SparkSession, w: int, parts: int = 4) -> DataFrame:
    spark.dataSource.register(RoadGrid)
    return spark.read.format("road_grid").option("w", w).option("partitions", parts).load()


def round_trip(df: DataFrame, path: str, fmt: str, **options) -> DataFrame:
    """Written and read again with the schema given, not inferred."""
    df.write.format(fmt).options(**options).mode("overwrite").save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


def write_by_cluster(objects: DataFrame, path: str) -> None:
    """One folder per cluster, so that a routed query reads only its own."""
    objects.repartition("cid").write.mode("overwrite").partitionBy("cid").parquet(path)

"""`format("binstrata")`: bitvectors of a stored index as a data source, one partition for each group of bins."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Group(InputPartition):
    def __init__(self, path: str):
        self.path = path


class IndexReader(DataSourceReader):
    """Reads the groups of bins that option `bins` needs; conditions stay with Spark, so they never pass a sampler."""

    def __init__(self, options: dict[str, str]):
        self.root = os.path.join(options["path"], f"variable={options['variable']}", f"level={options.get('level', 'low')}")
        self.bins = {int(b) for b in options["bins"].split(",")} if options.get("bins") else None
        self.group = int(options.get("group", 64))

    def partitions(self) -> list[InputPartition]:
        wanted = None if self.bins is None else {f"bin_group={b // self.group}" for b in self.bins}
        names = sorted(n for n in os.listdir(self.root) if n.startswith("bin_group=") and (wanted is None or n in wanted))
        return [Group(os.path.join(self.root, n)) for n in names]

    def read(self, partition: Group) -> Iterator[tuple]:
        import pyarrow.dataset as ds

        for batch in ds.dataset(partition.path, format="parquet").to_batches(columns=["bin", "chunk", "bits", "ones"]):
            for row in batch.to_pylist():
                if self.bins is None or row["bin"] in self.bins:
                    yield row["bin"], row["chunk"], row["bits"], row["ones"]


class IndexSource(DataSource):
    """For folders that all executors see as files; `store.load_index` reads any Spark file system."""

    @classmethod
    def name(cls) -> str:
        return "binstrata"

    def schema(self) -> str:
        return "bin int, chunk long, bits binary, ones long"

    def reader(self, schema) -> DataSourceReader:
        return IndexReader(dict(self.options))


def register(spark: SparkSession) -> None:
    from pyspark import cloudpickle

    import binstrata.sources.datasource as module

    cloudpickle.register_pickle_by_value(module)
    spark.dataSource.register(IndexSource)

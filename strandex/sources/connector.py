"""A data source over written block indexes: spark.read.format("strandex").load(path).

Rows are (shard, term_id, start, stop), runs not written out. Partitions are the index's files, so shards are read where
Parquet has them; filters on term_id and shard reach the reader, which skips row groups by their statistics.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow.dataset as ds
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition

from strandex.functions.coders import CODERS

COLUMNS = ("term_id", "base", "last_doc", "n_docs", "codec", "doc_payload")


class File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class IndexReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.wanted = path, {}

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            name = f.attribute[0] if len(getattr(f, "attribute", ())) == 1 else None
            if name in ("term_id", "shard") and isinstance(f, (EqualTo, In)):
                values = set(f.value) if isinstance(f, In) else {f.value}
                self.wanted[name] = self.wanted.get(name, values) & values
            else:
                yield f

    def partitions(self) -> list[File]:
        found = ds.dataset(self.path, format="parquet", partitioning="hive")
        keep = self.wanted.get("shard")
        parts = [(f.path, ds.get_partition_keys(f.partition_expression).get("shard")) for f in found.get_fragments()]
        return [File(p) for p, shard in parts if keep is None or shard in keep] or [File("")]

    def read(self, partition: File):
        if not partition.path:
            return
        found = ds.dataset(partition.path, format="parquet")
        terms = self.wanted.get("term_id")
        pick = ds.field("term_id").isin(sorted(terms)) if terms is not None else None
        shard = int(partition.path.split("shard=")[1].split("/")[0])
        for batch in found.to_batches(columns=list(COLUMNS), filter=pick):
            for term, base, last, n, codec, data in zip(*(batch.column(c).to_pylist() for c in COLUMNS)):
                for a, b in zip(*(x.tolist() for x in CODERS[codec].intervals(data, n, base, last))):
                    yield shard, term, a, b


class IndexSource(DataSource):
    """Reads what write_index wrote. The path must be one that every executor can open."""

    @classmethod
    def name(cls) -> str:
        return "strandex"

    def schema(self) -> str:
        return "shard int, term_id int, start long, stop long"

    def reader(self, schema) -> IndexReader:
        return IndexReader(self.options["path"].removeprefix("file://"))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(IndexSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")

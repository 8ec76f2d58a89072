"""The stored index as a Python data source that takes a term to its reader: one bucket's files, filtered by row group."""

from __future__ import annotations

import xxhash
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition

from ..operators.index import BUCKETS

SCHEMA = "term string, cell int, seg int, n int"


def bucket_of(term: str, buckets: int) -> int:
    """The bucket that ``operators.index.bucket_of`` deals a term to: Spark's xxhash64 has the seed 42 and is signed."""
    value = xxhash.xxh64_intdigest(term.encode(), seed=42)
    return (value - (1 << 64) * (value >> 63)) % buckets


class IndexReader(DataSourceReader):
    """Reads the postings of the manifest's batches, one bucket of them where a term is asked for.

    The path may be local or of any store that Arrow's file systems open.
    """

    def __init__(self, path: str) -> None:
        self.path, self.term = path, None

    def _store(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path.removeprefix("file:"))

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("term",):
                self.term = f.value
            yield f

    def partitions(self):
        import pyarrow.parquet as pq
        from pyarrow import fs

        store, root = self._store()
        named = [f.path for f in store.get_file_info(fs.FileSelector(f"{root}/manifest")) if f.path.endswith(".parquet")]
        batches = sorted({b for f in named for b in pq.read_table(f, filesystem=store).column("batch").to_pylist()})
        found = []
        for batch in batches:
            at = f"{root}/postings/batch={batch}"
            wanted = at if self.term is None else f"{at}/tbucket={bucket_of(self.term, BUCKETS)}"
            files = store.get_file_info(fs.FileSelector(wanted, recursive=True, allow_not_found=True))
            found += [InputPartition(f.path) for f in files if f.path.endswith(".parquet")]
        return found or [InputPartition(None)]

    def read(self, partition):
        import pyarrow.parquet as pq

        if partition.value is None:
            return
        wanted = [("term", "=", self.term)] if self.term is not None else None
        table = pq.read_table(partition.value, filesystem=self._store()[0], columns=["term", "cell", "seg", "n"], filters=wanted, partitioning=None)
        yield from table.to_batches()


class AreaIndex(DataSource):
    @classmethod
    def name(cls) -> str:
        return "area_index"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema):
        return IndexReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(AreaIndex)

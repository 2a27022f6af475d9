"""`spark.read.format("listpack")`: encoded files as (key, id) rows.

One partition for each file, decoded where it is read. Files are opened by pyarrow, so the path has to be one that pyarrow's file systems know
(local, HDFS, S3, GCS) and that executors reach; `tables.read_encoded` with `codec.decode_ids` reads any path that Spark reads.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

COLUMNS = ("n", "header", "payload", "residual", "m1_width", "parameter", "prev_id")


def _dataset(path: str):
    import pyarrow.dataset as ds

    return ds.dataset(path.removeprefix("file:"), format="parquet", partitioning="hive")


class _Files(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.key, self.lo, self.hi = options["path"], options.get("key"), options.get("lo"), options.get("hi")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(f) for f in _dataset(self.path).files] or [InputPartition(None)]

    def read(self, partition: InputPartition) -> Iterator:
        import pyarrow as pa
        import pyarrow.compute as pc

        from ..operators import codec as C

        if partition.value is None:
            return
        whole = _dataset(self.path)
        own = next(f for f in whole.get_fragments() if f.path == partition.value)
        wanted = [pc.field("key").cast(pa.string()) == self.key] if self.key is not None else []
        wanted += [pc.field("last_id") >= int(self.lo)] if self.lo else []
        wanted += [pc.field("first_id") <= int(self.hi)] if self.hi else []
        keep = wanted[0] if wanted else None
        for w in wanted[1:]:
            keep = keep & w
        names = ["key", "codec", *COLUMNS]
        for batch in own.to_batches(schema=whole.schema, columns=names, filter=keep):
            if batch.num_rows:
                codecs = pa.array([str(x) for x in batch.column("codec").to_pylist()])
                fields = [codecs if n == "codec" else batch.column(n) for n in names]
                keys, ids = C.rows_of(pa.RecordBatch.from_arrays(fields, names=names), {})
                yield pa.RecordBatch.from_arrays([keys.cast(pa.string()), ids], names=["key", "id"])


class ListpackSource(DataSource):
    """Options: path, and optionally key, lo and hi, which leave out segments without decoding them."""

    @classmethod
    def name(cls) -> str:
        return "listpack"

    def schema(self) -> str:
        return "key string, id long"

    def reader(self, schema) -> DataSourceReader:
        return _Files(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ListpackSource)

"""A data source for ``spark.read.format("treepaths")``: the nodes of html documents kept in Parquet files.

Options: ``path`` (a file or folder that Arrow's file systems can open), ``id`` and ``html`` (column names; ``page_id`` and
``html``). Each row group is a partition, so nothing is read twice and a lost task reads its own rows again. A null id or
html gives no nodes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "doc_id long, node_id long, end_id long, parent_id long, level int, name string, value string"
ROWS = 64


def _open(path: str):
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        return fs.FileSystem.from_uri(path if "://" in path else path.replace("file:", "file://", 1))
    return fs.LocalFileSystem(), path


@dataclass
class RowGroup(InputPartition):
    file: str
    group: int


class NodeReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.id, self.html = options["path"], options.get("id", "page_id"), options.get("html", "html")

    def partitions(self) -> list[RowGroup]:
        import pyarrow.dataset as ds

        system, root = _open(self.path)
        found = ds.dataset(root, filesystem=system, format="parquet")
        return [RowGroup(f.path, g.id) for f in found.get_fragments() for g in f.row_groups]

    def read(self, partition: RowGroup) -> Iterator[pa.RecordBatch]:
        import pyarrow.parquet as pq

        from treepaths.tree import shred_html

        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string()]
        with _open(self.path)[0].open_input_file(partition.file) as file:
            for part in pq.ParquetFile(file).iter_batches(ROWS, [partition.group], [self.id, self.html]):
                out = []
                for i, h in zip(part.column(self.id).to_pylist(), part.column(self.html).to_pylist()):
                    if i is not None and h:
                        t = shred_html(h)
                        out += [(i, v, t.end[v], t.parent[v] or None, t.level[v], t.names[v], t.value[v]) for v in range(1, len(t.names))]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], [c.split()[0] for c in SCHEMA.split(", ")])


class TreeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "treepaths"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> NodeReader:
        return NodeReader(self.options)


def read(spark: SparkSession, path: str, **options: str) -> DataFrame:
    spark.dataSource.register(TreeSource)
    return spark.read.format("treepaths").options(path=path, **options).load()

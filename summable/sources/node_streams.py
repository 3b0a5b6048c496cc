"""A Python data source that replays Parquet files as the streams of ``nodes`` nodes.

``spark.read`` and ``spark.readStream`` of format ``node_streams`` give rows (node, element, cnt). A
partition is one row group of one file, so tasks read disjoint parts and a lost one is read again; a stream's
offset counts row groups, files in the order they were written, and a batch is what came since the last one.
Options: ``path``, ``node`` and ``element`` (columns), ``count`` (a column; 1 where it is not given), ``nodes``.

Elements are text. Null elements are left out, null counts are zero and rows without a node go to node 0,
as in ``updates.as_updates``. Footers are read where the plan is made: one small read a file.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

SCHEMA = "node long, element string, cnt long"


class RowGroup(InputPartition):
    def __init__(self, file: str, group: int):
        self.file, self.group = file, group


def _opened(uri: str):
    """(file system, path) of a URI or a local path."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if ":" in uri else (fs.LocalFileSystem(), uri)


class RowGroups:
    """What batches and streams share: the parts of the input, and how one of them is read."""

    def __init__(self, options):
        self.path, self.node, self.element = options["path"], options["node"], options["element"]
        self.count, self.nodes = options.get("count"), int(options.get("nodes", "100"))
        if self.nodes < 1:
            raise ValueError("nodes is at least 1")

    def parts(self) -> list[RowGroup]:
        import pyarrow.parquet as pq
        from pyarrow import fs

        files, path = _opened(self.path)
        found = files.get_file_info(path)
        if found.type == fs.FileType.NotFound:
            raise FileNotFoundError(self.path)
        names = [path]
        if found.type == fs.FileType.Directory:
            listed = files.get_file_info(fs.FileSelector(path, recursive=True))
            names = [x.path for x in sorted(listed, key=lambda x: (x.mtime_ns or 0, x.path)) if x.is_file and x.base_name.endswith(".parquet") and x.base_name[0] not in "._"]
        out = []
        for name in names:
            with files.open_input_file(name) as f:
                out += [RowGroup(name, i) for i in range(pq.ParquetFile(f).num_row_groups)]
        return out

    def rows(self, part: RowGroup):
        import pyarrow as pa
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        files, _ = _opened(self.path)
        wanted = list(dict.fromkeys(filter(None, (self.node, self.element, self.count))))
        with files.open_input_file(part.file) as f:
            for batch in pq.ParquetFile(f).iter_batches(8192, row_groups=[part.group], columns=wanted):
                batch = batch.filter(pc.is_valid(batch.column(self.element)))
                node = pc.fill_null(batch.column(self.node).cast(pa.int64()), 0)
                node = pa.array(node.to_numpy(zero_copy_only=False) % self.nodes, pa.int64())
                ones = pa.array([1] * batch.num_rows, pa.int64())
                cnt = pc.fill_null(batch.column(self.count).cast(pa.int64(), safe=False), 0) if self.count else ones
                yield pa.RecordBatch.from_arrays([node, batch.column(self.element).cast(pa.string()), cnt], ["node", "element", "cnt"])


class BatchReader(DataSourceReader):
    def __init__(self, options):
        self.groups = RowGroups(options)

    def partitions(self):
        return self.groups.parts()

    def read(self, partition):
        return self.groups.rows(partition)


class StreamReader(DataSourceStreamReader):
    def __init__(self, options):
        self.groups = RowGroups(options)

    def initialOffset(self):
        return {"groups": 0}

    def latestOffset(self):
        return {"groups": len(self.groups.parts())}

    def partitions(self, start, end):
        return self.groups.parts()[start["groups"]: end["groups"]]

    def read(self, partition):
        return self.groups.rows(partition)

    def commit(self, end):
        """Nothing to release: the files stay."""


class NodeStreams(DataSource):
    @classmethod
    def name(cls):
        return "node_streams"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return BatchReader(self.options)

    def streamReader(self, schema):
        return StreamReader(self.options)


def _loaded(how, path: str, node: str, element: str, nodes: int, count: str | None) -> DataFrame:
    options = {"path": path, "node": node, "element": element, "nodes": str(nodes)} | ({"count": count} if count else {})
    return how.format("node_streams").options(**options).load()


def read(spark: SparkSession, path: str, node: str, element: str, nodes: int = 100, count: str | None = None) -> DataFrame:
    """All updates of the nodes."""
    spark.dataSource.register(NodeStreams)
    return _loaded(spark.read, path, node, element, nodes, count)


def read_stream(spark: SparkSession, path: str, node: str, element: str, nodes: int = 100, count: str | None = None) -> DataFrame:
    """The same as a stream."""
    spark.dataSource.register(NodeStreams)
    return _loaded(spark.readStream, path, node, element, nodes, count)

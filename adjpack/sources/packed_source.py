"""A Python data source `packedgraph`: reads a written packed graph as lists. With the option push it takes over equality
filters on node; the session must then have spark.sql.python.filterPushdown.enabled.

    spark.dataSource.register(PackedSource)
    spark.read.format("packedgraph").option("push", "true").load(path).where("node = 7")

The folder is opened by Arrow's file systems, on the driver and on the workers: a local or shared path, or a uri that Arrow knows (file, hdfs, s3,
gs). A pushed node is looked for in its shard's file alone.
"""

from __future__ import annotations

import json

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition

from ..params import ADJ, PackParams


def opened(path: str):
    """(file system, path in it)."""
    from pyarrow import fs

    if path.startswith("file:"):
        path = "/" + path.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)


def listed(path: str) -> list[str]:
    from pyarrow import fs

    at, inner = opened(path)
    return sorted(f.base_name for f in at.get_file_info(fs.FileSelector(inner)))


class ShardPart(InputPartition):
    def __init__(self, path: str, wanted: list[int] | None):
        self.path, self.wanted = path, wanted


class PackedSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "packedgraph"

    def schema(self) -> str:
        return ADJ

    def reader(self, schema):
        kind = PushingReader if self.options.get("push", "false").lower() == "true" else PackedReader
        return kind(self.options["path"])


class PackedReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        meta = next(f for f in listed(f"{path}/meta") if f.startswith("part-"))
        at, inner = opened(f"{path}/meta/{meta}")
        with at.open_input_stream(inner) as f:
            m = json.loads(f.read())
        self.params, self.n = m["params"], m["n"]
        self.wanted: list[int] | None = None

    def partitions(self):
        import bisect

        first = sorted(int(d.split("=")[1]) for d in listed(f"{self.path}/lists") if d.startswith("shard="))
        at = lambda s: f"{self.path}/lists/shard={s}"
        if self.wanted is None:
            return [ShardPart(at(s), None) for s in first]
        by: dict[int, list[int]] = {}
        for x in self.wanted:
            if first and 0 <= x < self.n:
                by.setdefault(first[bisect.bisect_right(first, x) - 1], []).append(x)
        return [ShardPart(at(s), w) for s, w in sorted(by.items())] or [ShardPart("", [])]

    def read(self, part: ShardPart):
        import numpy as np
        import pyarrow as pa
        import pyarrow.parquet as pq

        from ..operators.packed import adjacency_batches, blocks_of

        if not part.path:
            return
        fs, inner = opened(part.path)
        tables = [pq.ParquetFile(fs.open_input_file(f"{inner}/{f}")).read() for f in listed(part.path) if f.endswith(".parquet")]
        b = blocks_of(pa.concat_tables(tables).sort_by("first_node"), PackParams(**self.params))
        if part.wanted is None:
            b.parse_all()
            yield from adjacency_batches(b.node, *b.lists())
            return
        at = np.searchsorted(b.node, np.unique(part.wanted))
        offs, succ = b.lists(b.parse_for(at))
        for x in at.tolist():
            yield (int(b.node[x]), int(b.deg[x]), succ[offs[x] : offs[x + 1]].tolist())


class PushingReader(PackedReader):
    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("node",):
                self.wanted = [f.value] if self.wanted is None else [v for v in self.wanted if v == f.value]
            else:
                yield f

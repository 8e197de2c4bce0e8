"""``format("chunkgrid")``: SQL access to a chunk store at a checkpoint.

Options: path, epoch (0), and asof (a checkpoint) or between ("c1,c2": versions born or dead in (c1, c2]).
Folders are pruned before they are listed, files are planned as partitions, row groups are passed over
by their statistics, and rows come as Arrow batches.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from chunkgrid.sources.chunk_store import DIED_SPAN, LIVE

SCHEMA = "table_id string, key bigint, col bigint, died bigint, val bigint"


@dataclass
class File(InputPartition):
    path: str
    table_id: str


class Reader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]
        self.epoch = int(options.get("epoch", 0))
        self.asof = int(options["asof"]) if "asof" in options else None
        self.between = tuple(map(int, options["between"].split(","))) if "between" in options else None

    def _fs(self):
        from pyarrow import fs

        path = self.path
        if path.startswith("file:/") and not path.startswith("file://"):
            path = "file://" + path[5:]
        if path.startswith(("s3a://", "s3n://")):
            path = "s3://" + path[6:]
        return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)

    def partitions(self):
        from urllib.parse import unquote

        from pyarrow import fs as pfs

        fs, base = self._fs()
        below = lambda path: fs.get_file_info(pfs.FileSelector(path))
        value = lambda info, name: unquote(info.base_name[len(name) + 1 :]) if info.base_name.startswith(name + "=") else None
        out = []
        for table in below(base):
            if (table_id := value(table, "table_id")) is None:
                continue
            for epoch in below(table.path):
                if value(epoch, "epoch") != str(self.epoch):
                    continue
                for bucket in below(epoch.path):
                    died = value(bucket, "died_bucket")
                    if died is None or self.asof is not None and int(died) < self.asof // DIED_SPAN:
                        continue
                    out += [File(f.path, table_id) for f in below(bucket.path) if f.path.endswith(".parquet")]
        return out or [File("", "")]

    def _may_match(self, least: dict, most: dict) -> bool:
        """By the least and the most of col and died in a row group."""
        if self.asof is not None:
            return least["col"] <= self.asof < most["died"]
        if self.between is not None:
            a, b = self.between
            return any(most[c] > a and least[c] <= b for c in ("col", "died"))
        return True

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        if not partition.path:
            return
        fs, _ = self._fs()
        file = pq.ParquetFile(fs.open_input_file(partition.path))
        groups = []
        for g in range(file.num_row_groups):
            meta = file.metadata.row_group(g)
            stats = {meta.column(i).path_in_schema: meta.column(i).statistics for i in range(meta.num_columns)}
            known = all(stats.get(c) is not None and stats[c].has_min_max for c in ("col", "died"))
            if not known or self._may_match({c: stats[c].min for c in ("col", "died")}, {c: stats[c].max for c in ("col", "died")}):
                groups.append(g)
        for rows in file.iter_batches(row_groups=groups, columns=["key", "col", "died", "val"]) if groups else ():
            if self.asof is not None:
                rows = rows.filter(pc.and_(pc.less_equal(rows["col"], self.asof), pc.greater(rows["died"], self.asof)))
            if self.between is not None:
                a, b = self.between
                inside = lambda c, rows=rows: pc.and_(pc.greater(rows[c], a), pc.less_equal(rows[c], b))
                rows = rows.filter(pc.or_(inside("col"), inside("died")))
            died = pc.if_else(pc.equal(rows["died"], LIVE), pa.scalar(None, pa.int64()), rows["died"])
            yield pa.RecordBatch.from_arrays([pa.array([partition.table_id] * len(rows), pa.string()), rows["key"], rows["col"], died, rows["val"]], ["table_id", "key", "col", "died", "val"])


class ChunkGridSource(DataSource):
    @classmethod
    def name(cls):
        return "chunkgrid"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ChunkGridSource)

"""Python data source `edgetile`: edges of a tile store where equality filters on src and dst become grid lists."""

from __future__ import annotations

import json
import re

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition


def _open(path: str):
    """(file system, path on it): any that pyarrow knows by the URI."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


def _files(system, folder: str):
    from pyarrow import fs

    return system.get_file_info(fs.FileSelector(folder, recursive=True))


class GridFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class EdgeReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        system, root = _open(path)
        name = next(f.path for f in _files(system, f"{root}/manifest") if "/part-" in f.path)
        with system.open_input_stream(name) as f:
            self.manifest = json.loads(f.read().decode().splitlines()[0])
        self.wanted: dict[str, int] = {}

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and len(f.attribute) == 1 and f.attribute[0] in ("src", "dst"):
                self.wanted[f.attribute[0]] = f.value
            yield f  # Spark filters the decoded rows once more

    def partitions(self):
        m = self.manifest
        gr = self.wanted["src"] // m["width"] // m["rows_per_grid"] if "src" in self.wanted else None
        gc = self.wanted["dst"] // m["width_dst"] // m["cols_per_grid"] if "dst" in self.wanted else None
        system, root = _open(self.path)
        grid = re.compile(rf"/gr={r'\d+' if gr is None else gr}/gc={r'\d+' if gc is None else gc}/[^/]*\.parquet$")
        return [GridFile(f.path) for f in sorted(_files(system, f"{root}/tiles"), key=lambda f: f.path) if grid.search(f.path)]

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        from edgetile.functions.codecs import edges_of

        m = self.manifest
        t = pq.ParquetFile(_open(self.path)[0].open_input_file(partition.path))
        for b in t.iter_batches(columns=["p", "q", "l_p", "l_q", "m", "codec", "payload", "weights"]):
            for column, end, width in ((0, "src", m["width"]), (1, "dst", m["width_dst"])):
                if end in self.wanted:
                    b = b.filter(pc.equal(b.column(column), self.wanted[end] // width))
            for found in edges_of(b, m["width"], m["width_dst"]):
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["src", "dst", "weight"])


class EdgeSource(DataSource):
    @classmethod
    def name(cls):
        return "edgetile"

    def schema(self):
        return "src bigint, dst bigint, weight double"

    def reader(self, schema):
        return EdgeReader(self.options["path"])


def register(spark: SparkSession) -> None:
    from ..shipping import ship

    ship(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(EdgeSource)

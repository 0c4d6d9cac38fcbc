"""A Spark data source for the headers of a page store, with pushed time filters."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThanOrEqual, InputPartition, LessThanOrEqual

from ..functions.ship import ensure

SCHEMA = "series_id string, page_id long, t_start long, t_end long, n long, n_out long, cost long"


class _Part(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path.removeprefix("file://")
        self.low: int | None = None
        self.high: int | None = None

    def pushFilters(self, filters):
        """t_end >= and t_start <= are answered here, by row groups; all others stay with Spark."""
        for f in filters:
            if isinstance(f, GreaterThanOrEqual) and f.attribute == ("t_end",):
                self.low = f.value
            elif isinstance(f, LessThanOrEqual) and f.attribute == ("t_start",):
                self.high = f.value
            else:
                yield f

    def partitions(self):
        import pyarrow.fs as fs

        at, root = fs.FileSystem.from_uri(f"{self.path}/headers") if "://" in self.path else (fs.LocalFileSystem(), f"{self.path}/headers")
        found = at.get_file_info(fs.FileSelector(root, recursive=True))
        return [_Part(f.path) for f in found if f.path.endswith(".parquet")]

    def read(self, part):
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        rules = []
        if self.low is not None:
            rules.append(pc.field("t_end") >= self.low)
        if self.high is not None:
            rules.append(pc.field("t_start") <= self.high)
        rule = rules[0] & rules[1] if len(rules) == 2 else rules[0] if rules else None
        names = [c.split()[0] for c in SCHEMA.split(", ")]
        yield from pq.read_table(part.path, columns=names, filters=rule).to_batches()


class PageHeaders(DataSource):
    """format("conform_pages").load(path): the headers of a store in a file system that workers can open."""

    @classmethod
    def name(cls) -> str:
        return "conform_pages"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


def register(spark: SparkSession) -> None:
    ensure(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(PageHeaders)

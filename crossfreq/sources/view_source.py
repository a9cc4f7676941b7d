"""A data source for stored support views: ``spark.read.format("frequency").option("path", ...)``.

Equality and comparison filters on ``len`` are pushed into the reader, which skips the other lengths' folders.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


class Part(InputPartition):
    def __init__(self, path: str):
        self.path = path


class FrequencyReader(DataSourceReader):
    def __init__(self, path: str, columns: list[str]):
        self.path, self.columns, self.tests = path, columns, []

    def pushFilters(self, filters):
        known = {EqualTo: "__eq__", GreaterThan: "__gt__", GreaterThanOrEqual: "__ge__", LessThan: "__lt__", LessThanOrEqual: "__le__"}
        for f in filters:
            if type(f) in known and f.attribute == ("len",):
                self.tests.append((known[type(f)], f.value))
            else:
                yield f

    def partitions(self):
        import os

        found = []
        for name in sorted(os.listdir(self.path)):
            if name.startswith("len=") and all(getattr(int(name[4:]), op)(v) is True for op, v in self.tests):
                folder = os.path.join(self.path, name)
                found += [Part(os.path.join(folder, f)) for f in sorted(os.listdir(folder)) if f.endswith(".parquet")]
        return found or [Part("")]

    def read(self, partition):
        if not partition.path:
            return
        import pyarrow.parquet as pq

        length = int(partition.path.split("len=")[1].split("/")[0])
        names = [c for c in self.columns if c != "len"]
        for batch in pq.ParquetFile(partition.path).iter_batches(columns=names):
            for row in batch.to_pylist():
                yield tuple(length if c == "len" else row[c] for c in self.columns)


class FrequencySource(DataSource):
    """Options: ``path`` (a view written by ``write_view``), ``datasets`` (comma-separated columns)."""

    @classmethod
    def name(cls) -> str:
        return "frequency"

    def _columns(self) -> list[str]:
        return ["itemset", "len", *[d for d in self.options.get("datasets", "").split(",") if d]]

    def schema(self) -> str:
        return "itemset string, len int" + "".join(f", `{d}` long" for d in self._columns()[2:])

    def reader(self, schema) -> FrequencyReader:
        return FrequencyReader(self.options["path"], self._columns())

"""spark.read.format("patternlog"): a store as lines of text, for SQL.

Partitions are the store's files. A pushed text filter leaves out the templates in which the text has no alignment with
constants and structures, and is checked again by Spark. The path must be mounted by driver and executors alike; the
engine's own queries use Spark's Parquet reader, which needs no mount. Pushing filters takes option("pushdown", True)
and the session setting spark.sql.python.filterPushdown.enabled.
"""

from __future__ import annotations

import glob
import sys
from collections.abc import Iterator

from pyspark import cloudpickle
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, StringContains

from .plans.keyword import alignments
from .sources.store import Catalog


class File(InputPartition):
    def __init__(self, path: str, template_id: int) -> None:
        self.path, self.template_id = path, template_id


class PatternLogReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.path = options["path"].removeprefix("file:")
        with open(glob.glob(f"{self.path}/catalog/part-*")[0]) as f:
            self.catalog = Catalog.from_json(f.read())
        self.keywords: list[str] = []

    def partitions(self) -> list[InputPartition]:
        can = {-1} | {t.template_id for t in self.catalog.templates if all(alignments(k, self.catalog, t.template_id) for k in self.keywords)}
        return [File(p, t) for t in sorted(can) for p in sorted(glob.glob(f"{self.path}/units/template_id={t}/*.parquet"))]

    def read(self, partition: File) -> Iterator[tuple]:
        import pyarrow.parquet as pq

        template = next((t for t in self.catalog.templates if t.template_id == partition.template_id), None)
        for batch in pq.ParquetFile(partition.path).iter_batches():
            cols = batch.to_pydict()
            for i, (block, row) in enumerate(zip(cols["block_id"], cols["row_id"])):
                yield block, row, cols["line"][i] if template is None else "".join(x if k == "lit" else self._value(cols, i, template.template_id, x) for k, x in template.elements())

    def _value(self, cols: dict, i: int, template_id: int, var: str) -> str:
        for rank, nau in enumerate(self.catalog.sketches[template_id, var]):
            if cols[self.catalog.column(var, rank, 0)][i] is not None:
                parts = []
                for slot, before in enumerate(["", *nau]):
                    x = cols[self.catalog.column(var, rank, slot)][i]
                    kind, width = self.catalog.encodings.get((var, rank, slot), ("str", None))
                    parts += [before, str(x).zfill(width) if kind == "int_fixed" else str(x)]
                return "".join(parts)
        return ""


class PushingReader(PatternLogReader):
    def pushFilters(self, filters: list) -> Iterator:
        for f in filters:
            if isinstance(f, StringContains) and f.attribute == ("line",):
                self.keywords.append(f.value)
            yield f  # Spark tests every row again


class PatternLogSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "patternlog"

    def schema(self) -> str:
        return "block_id long, row_id long, line string"

    def reader(self, schema) -> DataSourceReader:
        return (PushingReader if str(self.options.get("pushdown")).lower() == "true" else PatternLogReader)(self.options)


def register(spark: SparkSession) -> None:
    cloudpickle.register_pickle_by_value(sys.modules[__package__])
    spark.dataSource.register(PatternLogSource)

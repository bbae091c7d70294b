"""A Python Data Source over a layout: pushed filters choose the blocks, Spark keeps them above the scan.

Register with ``spark.dataSource.register(BlockSource)``, set spark.sql.python.filterPushdown.enabled, and load with
the option ``path`` (and ``version``, the current one by default).  The catalog is read from the layout's own tables,
not passed along.  Files are opened through Arrow's file systems, chosen by the path's scheme (local, HDFS, S3, GCS);
another scheme is an error here, and ``plans.scan``, which reads through Spark, serves it.  ORs are not pushed to
Python sources; ``plans.scan`` covers them too.  Times come back as the files hold them.
"""

from __future__ import annotations

import pandas as pd
import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql import datasource as D

from ..functions import predicates as P
from ..operators import layout as L
from ..operators.layout import Layout
from ..plans import skipping


def _opened(path: str):
    """The file system of a path, and the path within it."""
    return fs.FileSystem.from_uri(path.replace("file:///", "/").replace("file:/", "/") if path.startswith("file:") else path)


def _frame(path: str) -> pd.DataFrame:
    """A catalog table, with the batch of its folder where it has one."""
    system, at = _opened(path)
    return ds.dataset(at, filesystem=system, partitioning="hive", format="parquet").to_table().to_pandas()


class _Part(D.InputPartition):
    def __init__(self, folders: list[str]):
        self.folders = folders


class _Reader(D.DataSourceReader):
    def __init__(self, layout: Layout):
        self.layout, self.q = layout, []

    def pushFilters(self, filters):
        ops = {D.EqualTo: "=", D.GreaterThan: ">", D.GreaterThanOrEqual: ">=", D.LessThan: "<", D.LessThanOrEqual: "<="}
        for f in filters:
            col = f.attribute[0] if getattr(f, "attribute", None) else None
            family = self.layout.zones.get(col)
            if type(f) in ops and family:
                self.q.append((P.compare(col, ops[type(f)], f.value, family),))
            elif isinstance(f, D.In) and family:
                self.q.append((P.one_of(col, f.value, family),))
            yield f  # Spark filters the rows again

    def kept(self) -> pd.DataFrame:
        return self.layout.blocks[skipping.plan(self.layout, P.canonical(self.q))]

    def partitions(self):
        kept = self.kept()
        folders = L.folders(self.layout, kept)  # a file shared with other blocks is read whole: Spark filters the rows again
        return [_Part(folders[i : i + L.BLOCKS_A_TASK]) for i in range(0, len(folders), L.BLOCKS_A_TASK)] or [_Part([])]

    def read(self, partition):
        names = self.layout.schema.names
        for folder in partition.folders:
            system, at = _opened(folder)
            yield from ds.dataset(at, filesystem=system, format="parquet").to_batches(columns=names)


class BlockSource(D.DataSource):
    @classmethod
    def name(cls):
        return "blocks"

    def _layout(self) -> Layout:
        path, version = self.options["path"], self.options.get("version")
        return L.assemble(path, _frame(f"{path}/layouts"), None if version is None else int(version), _frame)

    def schema(self):
        return self._layout().schema

    def reader(self, schema):
        return _Reader(self._layout())

"""A Python data source ``drift_layout``: reads a stored layout and prunes by pushed filters.

Spark keeps the partitions of a loaded frame once a query has pushed filters
into it, so a frame must serve one query: ``read`` loads anew each time.
"""

from __future__ import annotations

import numpy as np
import pyarrow.dataset as ds
import pyarrow.fs as fs
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual

from ..geometry import Box
from . import store


def read(spark, path: str, columns: str, where: str | None = None):
    """Rows of a stored layout through the data source; ``columns`` is a schema as text."""
    spark.dataSource.register(LayoutSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    loaded = spark.read.format("drift_layout").option("path", path).option("layout", store.to_json(store.load(spark, path))).option("schema", columns).load()
    return loaded if where is None else loaded.where(where)


class LayoutSource(DataSource):
    """Options: ``path`` (a folder every executor sees) and ``layout`` (its JSON, from ``store.to_json``)."""

    @classmethod
    def name(cls):
        return "drift_layout"

    def schema(self):
        return self.options["schema"]

    def reader(self, schema):
        return LayoutReader(self.options["path"], store.from_json(self.options["layout"]), schema)


class LayoutReader(DataSourceReader):
    def __init__(self, path, layout, schema):
        self.path, self.layout, self.columns = path, layout, [f.name for f in schema.fields]
        self.box = Box.everything(len(layout.dims))

    def pushFilters(self, filters):
        """Comparisons of a dimension narrow the box; Spark applies all filters again."""
        for f in filters:
            name = f.attribute[0] if getattr(f, "attribute", None) else None
            if name in self.layout.dims and not isinstance(getattr(f, "value", None), (str, bytes)):
                d = self.layout.dims.index(name)
                value = getattr(f, "value", None)
                if isinstance(f, In) and all(isinstance(v, (int, float)) for v in value):
                    self._narrow(d, min(value), np.nextafter(float(max(value)), np.inf))
                elif isinstance(value, (int, float)):
                    above = float(np.nextafter(float(value), np.inf))
                    if isinstance(f, EqualTo):
                        self._narrow(d, value, above)
                    elif isinstance(f, GreaterThanOrEqual):
                        self._narrow(d, value, np.inf)
                    elif isinstance(f, GreaterThan):
                        self._narrow(d, above, np.inf)
                    elif isinstance(f, LessThanOrEqual):
                        self._narrow(d, -np.inf, above)
                    elif isinstance(f, LessThan):
                        self._narrow(d, -np.inf, value)
            yield f

    def _narrow(self, d, lo, hi):
        self.box.lo[d], self.box.hi[d] = max(self.box.lo[d], lo), min(self.box.hi[d], hi)

    def partitions(self):
        ids = [] if self.box.empty else self.layout.touched(self.box)
        bounded = np.isfinite(self.box.lo) | np.isfinite(self.box.hi)
        from ..operators.rows import null_parts

        system, root = self._system()
        batches = [b.path for b in system.get_file_info(fs.FileSelector(f"{root}/batches", allow_not_found=True))]
        roots = [f"{at}/data" for at in (root, *sorted(batches))]  # the first write and what was appended
        return [InputPartition([f"{at}/part_id={i}" for at in roots]) for i in [*ids, *null_parts(self.layout.dims, bounded.tolist())]]

    def _system(self):
        return fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)

    def read(self, partition):
        system, _ = self._system()
        for folder in partition.value:
            if system.get_file_info(folder).type != fs.FileType.NotFound:
                yield from ds.dataset(folder, filesystem=system, format="parquet").to_batches(columns=self.columns)

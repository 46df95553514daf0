"""A grid of cost points as a Python data source."""

from __future__ import annotations

import sys

from pyspark import cloudpickle
from pyspark.sql.datasource import DataSource, DataSourceReader

cloudpickle.register_pickle_by_value(sys.modules[__name__])


class CostGrid(DataSource):
    """Options ``pages`` and ``processors``: comma-separated numbers; rows are their combinations and the pages for each processor."""

    @classmethod
    def name(cls) -> str:
        return "cost_grid"

    def schema(self) -> str:
        return "n int, p int, share int"

    def reader(self, schema):
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.pages = [int(x) for x in options.get("pages", "64").split(",")]
        self.processors = [int(x) for x in options.get("processors", "4").split(",")]

    def read(self, partition):
        for n in self.pages:
            for p in self.processors:
                yield n, p, n // p

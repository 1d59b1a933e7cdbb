"""A Python data source of generated grids: ``spark.read.format("cloakgrid").option("side", 512).load()``.

Rows (gx, gy, mass) of every cell; ``density``: uniform, or checker (cells of odd gx + gy unreachable). Comparisons of gx with
constants are pushed into the partitioning, so that only the columns asked for are made. With ``order`` = hilbert (side a power
of two) rows are (h, gx, gy, mass) along the curve, and it is comparisons of h that are pushed.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


class GridPartition(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class GridReader(DataSourceReader):
    def __init__(self, options: dict):
        self.side = int(options.get("side", 64))
        self.density = options.get("density", "uniform")
        self.parts = int(options.get("parts", 8))
        self.curve = options.get("order") == "hilbert"
        if self.curve and self.side & (self.side - 1):
            raise ValueError(f"side {self.side} is no power of two")
        self.first, self.last = 0, (self.side * self.side if self.curve else self.side) - 1

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:  # noqa: N802
        for f in filters:
            if getattr(f, "attribute", None) == ("h" if self.curve else "gx",) and isinstance(f, EqualTo | GreaterThan | GreaterThanOrEqual | LessThan | LessThanOrEqual):
                if isinstance(f, EqualTo | GreaterThanOrEqual):
                    self.first = max(self.first, f.value)
                if isinstance(f, EqualTo | LessThanOrEqual):
                    self.last = min(self.last, f.value)
                if isinstance(f, GreaterThan):
                    self.first = max(self.first, f.value + 1)
                if isinstance(f, LessThan):
                    self.last = min(self.last, f.value - 1)
            else:
                yield f

    def partitions(self) -> list[GridPartition]:
        n = self.last - self.first + 1
        if n <= 0:
            return []
        step = -(-n // self.parts)
        return [GridPartition(a, min(a + step - 1, self.last)) for a in range(self.first, self.last + 1, step)]

    def _cell(self, h: int) -> tuple[int, int]:
        """The cell at a curve position: quarter by quarter, from the smallest square up."""
        x = y = 0
        size = 1
        while size < self.side:
            right = (h >> 1) & 1
            up = (h ^ right) & 1
            if not up:
                if right:
                    x, y = size - 1 - x, size - 1 - y
                x, y = y, x
            x, y, h, size = x + size * right, y + size * up, h >> 2, size * 2
        return x, y

    def read(self, partition: GridPartition) -> Iterator[tuple]:
        mass = lambda x, y: 1 if self.density == "uniform" or (x + y) % 2 == 0 else 0
        if self.curve:
            for h in range(partition.first, partition.last + 1):
                x, y = self._cell(h)
                yield h, x, y, mass(x, y)
            return
        for x in range(partition.first, partition.last + 1):
            for y in range(self.side):
                yield x, y, mass(x, y)


class GridSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "cloakgrid"

    def schema(self) -> str:
        return ("h bigint, " if self.options.get("order") == "hilbert" else "") + "gx bigint, gy bigint, mass bigint"

    def reader(self, schema) -> GridReader:
        return GridReader(self.options)


def register(spark) -> None:
    from semcloak.runtime import ship

    ship(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(GridSource)

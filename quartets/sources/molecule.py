"""A Python data source of atoms by molecular formula: spark.read.format("molecule").option("formula", "C10H22")."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, first: int, end: int):
        self.first, self.end = first, end


class MoleculeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "molecule"

    def schema(self) -> str:
        return "atom long, kind string"

    def reader(self, schema):
        return MoleculeReader(self.options)


class MoleculeReader(DataSourceReader):
    """Atoms in the order of the formula, in ranges of at most ``step`` atoms."""

    def __init__(self, options):
        import re

        found = re.findall("([A-Z][a-z]?)([0-9]*)", options["formula"])
        self.counts = [(kind, int(n or 1)) for kind, n in found]
        self.step = int(options.get("step", 100_000))

    def partitions(self):
        total = sum(n for _, n in self.counts)
        return [_Range(k, min(k + self.step, total)) for k in range(0, total, self.step)] or [_Range(0, 0)]

    def read(self, partition):
        first = 0
        for kind, n in self.counts:
            for atom in range(max(first, partition.first), min(first + n, partition.end)):
                yield atom, kind
            first += n

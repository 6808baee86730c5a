"""A data source of generated query groups: spark.read.format('box_queries').option('groups', 100)..."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: The multipliers and offsets of the low-discrepancy sequence, and its modulus.
MULTIPLIERS, CORNERS, SHIFTS, TURN, MODULUS = (12664745, 9560333), (5000011, 3000017), (7, 11), 104729, 16777216
SIDE = 1e4


def box_points(group: int, n: int, area: float) -> list[tuple[float, ...]]:
    s = area**0.5
    fr = lambda v: (v % MODULUS) / MODULUS
    corner = [fr(group * m + c) for m, c in zip(MULTIPLIERS, CORNERS, strict=True)]
    return [tuple(SIDE * (b * (1 - s) + s * fr((i + group * TURN) * m + a)) for b, m, a in zip(corner, MULTIPLIERS, SHIFTS, strict=True)) for i in range(n)]


class BoxQueries(DataSource):
    @classmethod
    def name(cls) -> str:
        return "box_queries"

    def schema(self) -> str:
        return "group_id long, q_id long, c0 double, c1 double"

    def reader(self, schema):
        return BoxReader(self.options)


class BoxReader(DataSourceReader):
    def __init__(self, options):
        self.groups, self.n, self.area = int(options.get("groups", 100)), int(options.get("n", 64)), float(options.get("area", 0.08))

    def partitions(self):
        return [InputPartition(g) for g in range(self.groups)]

    def read(self, partition):
        for i, p in enumerate(box_points(partition.value, self.n, self.area)):
            yield (partition.value, partition.value * 1_000_000 + i, *p)

"""Results and what they cost."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "group_id long, rk int, point_id long, td double"


@dataclass
class CostReport:
    method: str
    cells_read: int = 0
    cells_total: int = 0
    pages_read: int = 0
    points_evaluated: int = 0
    distances: int = 0
    waves: int = 0
    pairs: int = 0
    state_peak: int = 0
    depth: int = 0
    seconds: float = 0.0
    status: str = "complete"
    trace: list = field(default_factory=list)

    def to_df(self, spark: SparkSession) -> DataFrame:
        row = {k: v for k, v in asdict(self).items() if k != "trace"}
        return spark.createDataFrame([tuple(row.values())], ", ".join(f"{k} {'string' if isinstance(v, str) else 'double' if isinstance(v, float) else 'long'}" for k, v in row.items()))


class Unanswered(RuntimeError):
    """A method was stopped by a guard before its answer was certain."""


@dataclass
class GroupResult:
    found: DataFrame
    cost: CostReport

    @property
    def df(self) -> DataFrame:
        """The answer; an error if there is none. found holds the best so far also then."""
        if self.cost.status != "complete":
            raise Unanswered(f"{self.cost.method} was {self.cost.status} after {self.cost.waves} rounds")
        return self.found

    def write(self, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
        self.df.write.format(fmt).mode(mode).save(path)


class Best:
    """The k best of each group: (total rounded, id). k * groups rows, on the driver."""

    def __init__(self, k: int, most: float | None = None):
        self.k, self.most, self.rows = k, most, {}

    def add(self, group: int, point: int, total: float) -> None:
        have = self.rows.setdefault(group, {})
        have[point] = total

    def trim(self) -> None:
        for g, have in self.rows.items():
            top = sorted((t, p) for p, t in have.items() if self.most is None or t <= self.most)[: self.k]
            self.rows[g] = {p: t for t, p in top}

    def bar(self, group: int) -> float:
        """k-th total; infinity (or the most allowed) while there are fewer."""
        have = self.rows.get(group, {})
        bar = max(have.values()) if len(have) >= self.k else float("inf")
        return bar if self.most is None else min(bar, self.most)

    def frame(self, spark: SparkSession) -> DataFrame:
        out = []
        for g, have in sorted(self.rows.items()):
            out += [(g, i + 1, p, t) for i, (t, p) in enumerate(sorted((t, p) for p, t in have.items()))]
        return spark.createDataFrame(out, SCHEMA)

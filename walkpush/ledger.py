"""What a run has cost: a row for each round of each phase."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

_SCHEMA = "query string, phase string, round int, r_max double, r_sum double, nnz long, shares long"


@dataclass
class Ledger:
    """Rounds in order: (query, phase, round, r_max, r_sum, nnz, shares)."""

    rows: list[tuple] = field(default_factory=list)

    def note(self, query: str, phase: str, number: int, r_max: float = 0.0, r_sum: float = 0.0, nnz: int = 0, shares: int = 0) -> None:
        self.rows.append((query, phase, number, float(r_max), float(r_sum), int(nnz), int(shares)))

    def rounds(self, phase: str | None = None, query: str | None = None) -> int:
        return sum(1 for r in self.rows if phase in (None, r[1]) and query in (None, r[0]))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, _SCHEMA)


def amortised_rounds(index_rounds: int, query_rounds: list[int], gamma: int = 1) -> float:
    """Rounds a query: the index once, and each batch of gamma queries its own rounds."""
    return (index_rounds + sum(query_rounds)) / (len(query_rounds) * gamma)

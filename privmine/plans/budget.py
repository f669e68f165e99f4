"""The ledger of a run: every private release, with what it cost. Budgets of releases add up."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class BudgetLedger:
    total: float
    entries: list[tuple] = field(default_factory=list)

    def spend(self, stage: str, eps: float, sensitivity: float = 1, size: int = 0, cap: int | None = None) -> float:
        """Books ``eps`` and returns the rate of the noise."""
        if self.spent + eps > self.total * (1 + 1e-9):
            raise ValueError(f"{stage} would spend {self.spent + eps:g} of {self.total:g}")
        self.entries.append((stage, size, float(eps), int(sensitivity), float(eps) / sensitivity, cap))
        return float(eps) / sensitivity

    @property
    def spent(self) -> float:
        return sum(e[2] for e in self.entries)

    def assert_within(self, eps: float) -> None:
        if self.spent > eps * (1 + 1e-9):
            raise ValueError(f"spent {self.spent:g} of {eps:g}")

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.entries, "stage string, size int, eps double, sensitivity long, rate double, cap int")

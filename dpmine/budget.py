"""Privacy accounting: sequential composition adds, parallel composition over disjoint scopes takes the largest."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Entries of one group and different scopes see disjoint parts of the data.
SCHEMA = "name string, grp string, scope string, eps double"


@dataclass
class Ledger:
    eps: float
    rows: list[tuple[str, str, str, float]] = field(default_factory=list)

    def total(self) -> float:
        groups: dict[str, dict[str, float]] = {}
        for _, g, scope, e in self.rows:
            groups.setdefault(g, {}).setdefault(scope, 0.0)
            groups[g][scope] += e
        return sum(max(s.values()) for s in groups.values())

    def spend(self, name: str, eps: float, group: str = "", scope: str = "") -> float:
        self.rows.append((name, group or name, scope, eps))
        if self.total() > self.eps * (1 + 1e-9):
            self.rows.pop()
            raise ValueError(f"{name}: {eps} would exceed the budget of {self.eps}")
        return eps

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, SCHEMA)


def composed(ledger: DataFrame) -> DataFrame:
    """(eps) spent in all, of ledger rows."""
    scoped = ledger.groupBy("grp", "scope").agg(F.sum("eps").alias("e"))
    return scoped.groupBy("grp").agg(F.max("e").alias("e")).agg(F.sum("e").alias("eps"))


def sensitivity(kind: str, n: int = 1) -> int:
    """Adding or removing one record changes a support, an order statistic of supports, or a vector of disjoint counts by 1; the vector of n overlapping supports by n."""
    if kind in ("support", "order statistic", "disjoint counts"):
        return 1
    if kind == "supports":
        return n
    raise ValueError(kind)

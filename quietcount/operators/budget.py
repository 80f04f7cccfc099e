"""The ledger of what was spent on each database, and the keys of releases."""

from __future__ import annotations

import datetime as dt
import hashlib
import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "number long, dataset string, unit string, method string, eps double, eps_group double, delta1 long, delta_source string, domain_source string, private boolean, released_at timestamp"
DELTA_SOURCES = ("declared", "enforced", "observed")


class BudgetError(ValueError):
    pass


@dataclass
class Ledger:
    """What was spent on databases, of which each (dataset, unit of privacy) may spend `total`.

    With a session and a path, entries are read back from there and written as they are made, before a release runs;
    an entry whose number another session has taken meanwhile is an error.  Without, the ledger lasts as long as the
    object does.
    """

    total: float
    spark: SparkSession | None = None
    path: str | None = None
    entries: list[tuple] = field(default_factory=list)

    def __post_init__(self):
        if not self.total > 0:
            raise BudgetError("a budget is positive")
        if self.path:
            place = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
            if place.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(place):
                kept = self.spark.read.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(self.path)
                self.entries = sorted(tuple(r) for r in kept.collect())  # a row for each release ever made

    def spent(self, dataset: str, unit: str) -> float:
        return sum(e[4] for e in self.entries if e[1:3] == (dataset, unit))

    def record(self, dataset: str, unit: str, method: str, eps: float, eps_group: float, delta1: int, delta_source: str = "declared", domain_source: str = "public", private: bool = True) -> int:
        """Spend, note the release and give its number; an observed sensitivity or domain makes it not private."""
        if not dataset or not unit:
            raise BudgetError("a release names its dataset and its unit of privacy")
        if delta_source not in DELTA_SOURCES or domain_source not in ("public", "observed"):
            raise BudgetError("the sensitivity is declared, enforced or observed, the domain public or observed")
        if not eps > 0:
            raise BudgetError("spending is positive")
        spent = self.spent(dataset, unit)
        if spent + eps > self.total * (1 + 1e-12):
            raise BudgetError(f"{eps} is more than is left of {self.total} after {spent}")
        number = len(self.entries)
        private = private and delta_source != "observed" and domain_source != "observed"
        entry = (number, dataset, unit, method, float(eps), float(eps_group), int(delta1), delta_source, domain_source, private, dt.datetime.now(dt.timezone.utc))
        if self.path:
            self.spark.createDataFrame([entry], SCHEMA).coalesce(1).write.mode("errorifexists").parquet(f"{self.path}/entry-{number}")
        self.entries.append(entry)
        return number

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.entries, SCHEMA)


def release_key(secret: str, *parts) -> str:
    """The key of one release's draws: no two releases share noise, and none can be drawn without the secret."""
    if len(secret) < 16:
        raise ValueError("a secret has 16 characters or more")
    return hashlib.sha256(json.dumps([secret, *map(str, parts)]).encode()).hexdigest()


def shares(eps: float, split: float = 0.5) -> tuple[float, float]:
    """Budget of the grouping, and of the release."""
    if not 0 < split < 1:
        raise BudgetError("the share of the grouping lies between 0 and 1")
    return split * eps, eps - split * eps

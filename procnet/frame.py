"""A fluent surface: ``frame(df, "price", "id").limits(625).sort().ledger()``."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame

from .functions.keys import Ids, Keys
from .operators.four_stage import sort_four_stage, stages
from .plans import ledger, planner
from .plans.limits import Limits


@dataclass(frozen=True)
class Frame:
    df: DataFrame
    keys: Keys
    id: Ids
    limit: Limits | None = None

    def limits(self, s: int, b: int = 1) -> Frame:
        return replace(self, limit=Limits(s, b))

    def sort(self, **how) -> DataFrame:
        if self.limit and not how:
            return planner.sort(self.df, self.keys, self.id, self.limit)
        return sort_four_stage(self.df, self.keys, self.id, self.limit, **how)

    def ledger(self, **how) -> DataFrame:
        return ledger.of_four_stage(stages(self.df, self.keys, self.id, **how))


def frame(df: DataFrame, keys: Keys, id: Ids) -> Frame:  # noqa: A002
    return Frame(df, keys, id)

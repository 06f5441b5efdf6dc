"""Jobs that run the same plan, with the same samplers, over windows that move on."""

from __future__ import annotations

import datetime
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame

from .engine import Engine
from .plans import ir


class RecurringJob:
    """``plan_fn(engine, first_day, last_day)`` builds the plan of one window of ``days``."""

    def __init__(self, engine: Engine, plan_fn: Callable[[Engine, datetime.date, datetime.date], ir.Rel], days: int = 1):
        self.engine, self.plan_fn, self.days = engine, plan_fn, days

    def plan(self, day: datetime.date) -> ir.Rel:
        return self.plan_fn(self.engine, day - datetime.timedelta(days=self.days - 1), day)

    def run(self, day: datetime.date, exact: bool = False) -> DataFrame:
        return (self.engine.exact if exact else self.engine.run)(self.plan(day))

    def runs(self, first: datetime.date, times: int, every: int = 1) -> Iterator[tuple[datetime.date, DataFrame]]:
        for i in range(times):
            day = first + datetime.timedelta(days=i * every)
            yield day, self.run(day)

"""Closed-open periods of instants."""

from __future__ import annotations

from dataclasses import dataclass
from datetime import datetime

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Ends of the time line.
BOT, EOT = datetime(1, 1, 1), datetime(9999, 12, 31)


def instant(value: datetime | str) -> Column:
    return F.lit(str(value)).cast("timestamp_ntz")


@dataclass(frozen=True)
class Period:
    """[begin, end); an empty or reversed period is refused."""

    begin: datetime
    end: datetime

    def __post_init__(self):
        for side in ("begin", "end"):
            v = getattr(self, side)
            object.__setattr__(self, side, datetime.fromisoformat(v) if isinstance(v, str) else v)
        if not self.begin < self.end:
            raise ValueError(f"a period must begin before it ends: {self.begin} .. {self.end}")


@dataclass(frozen=True)
class TimeDim:
    """Which columns hold a dimension of time: valid time, or transaction time on other columns."""

    name: str = "vt"

    @property
    def columns(self) -> tuple[str, str]:
        return f"{self.name}_begin", f"{self.name}_end"

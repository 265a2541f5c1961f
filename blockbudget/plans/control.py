"""The feedback controller: the next percentage from the last two (percentage, time) points."""

from __future__ import annotations

import math
import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def next_percent(target: float, t0: float, p0: float, t1: float, p1: float, p_min: float = 0.0, p_max: float = 100.0) -> tuple[float, str]:
    """(percentage, branch). Equal percentages give no line: then a step of one towards the target, or none at the ends."""

    def bounded(p: float) -> float:
        return min(p_max, max(p_min, p))

    delta = p1 - p0
    if delta == 0:
        step = (t1 > target and p1 < 100) - (t1 < target and p1 > 0)
        return bounded(p1 + step), {1: "nudge_up", -1: "nudge_down", 0: "hold"}[step]
    slope = (t1 - t0) / delta
    if slope >= 0:
        return bounded(p1 + 1), "wrong_slope"
    return bounded(p1 + (target - t1) / slope), "solve"


def next_percent_columns(target: Column, t0: Column, p0: Column, t1: Column, p1: Column, p_max: float = 100.0) -> tuple[Column, Column]:
    """The same as two expressions, so that a table of cases is decided inside codegen."""
    delta = p1 - p0
    slope = F.try_divide(t1 - t0, delta)
    branch = (
        F.when((delta == 0) & (t1 > target) & (p1 < 100), "nudge_up")
        .when((delta == 0) & (t1 < target) & (p1 > 0), "nudge_down")
        .when(delta == 0, "hold")
        .when(slope >= 0, "wrong_slope")
        .otherwise("solve")
    )
    raw = F.when(branch.isin("nudge_up", "wrong_slope"), p1 + 1).when(branch == "nudge_down", p1 - 1).when(branch == "hold", p1).otherwise(p1 + F.try_divide(target - t1, slope))
    return F.greatest(F.lit(0.0), F.least(F.lit(float(p_max)), raw)), branch


@dataclass
class Controller:
    """Holds the two last points; begins as if all reduced took no time, and with nothing reduced."""

    target: float
    p_min: float = 0.0
    p_max: float = 100.0
    step: float = 0.0
    before: tuple[float, float] = (100.0, 0.0)
    now: float = 0.0
    branch: str = "seed"

    def observe(self, seconds: float) -> float:
        p, self.branch = next_percent(self.target, self.before[1], self.before[0], seconds, self.now, self.p_min, self.p_max)
        if self.step:  # percentages on a grid
            p = math.floor(p / self.step + 0.5) * self.step
        self.before, self.now = (self.now, seconds), p
        return p


@dataclass
class FixedPercent:
    """No control: the same percentage for every frame."""

    now: float
    branch: str = "fixed"

    def observe(self, seconds: float) -> float:
        return self.now


@dataclass(frozen=True)
class CostModel:
    """Modelled seconds of a frame, in whole microseconds so that sums are exact: fixed + the slowest rank's work."""

    fixed: int = 1_000_000
    per_cell: int = 10_000
    per_tri: int = 40_000
    per_point: int = 100

    def block_cost(self, cells: Column, tris: Column, points: Column) -> Column:
        return (cells * self.per_cell + tris * self.per_tri + points * self.per_point).cast("long")


@dataclass
class StepClock:
    """Wall time of named steps; ``measure`` picks the rendering alone or the whole pipeline."""

    steps: list[tuple[int, str, float]] = field(default_factory=list)

    @contextmanager
    def time(self, frame: int, step: str):
        began = time.perf_counter()
        yield
        self.steps.append((frame, step, time.perf_counter() - began))

    def add(self, frame: int, step: str, seconds: float) -> None:
        """A time that was taken elsewhere, within another step."""
        self.steps.append((frame, step, seconds))

    def seconds(self, frame: int, measure: str = "pipeline") -> float:
        """The rendering alone, or all steps; the slowest rank's rendering lies within another step."""
        return sum(s for f, name, s in self.steps if f == frame and (name == "render") == (measure == "render"))


def drain(df: DataFrame) -> None:
    """Runs a plan and throws its rows away; what timings are taken of."""
    df.write.format("noop").mode("overwrite").save()

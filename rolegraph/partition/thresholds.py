"""The falling thresholds: alpha fixed; beta falls by steps and starts anew whenever gamma decays.

beta is held as an integer number of steps and gamma as a level, so no rounding piles up.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rolegraph.graph.combine import TOLERANCE


@dataclass(frozen=True)
class ThresholdSchedule:
    """beta_floor: 'zero' runs beta down to its last positive step, 'epsilon' starts anew on reaching epsilon."""

    alpha: float = -0.05
    beta_step: float = 0.025
    gamma_decay: float = 0.9
    epsilon: float = 0.025
    beta_floor: str = "zero"
    fixed: tuple[float, float] | None = None  # one (beta, gamma), visited until nothing changes

    @property
    def beta_steps(self) -> range:
        top = round(1 / self.beta_step)
        low = 0 if self.beta_floor == "zero" else round(self.epsilon / self.beta_step)
        return range(top, low, -1)

    @property
    def gammas(self) -> list[float]:
        out, g = [], 1.0
        while g >= self.epsilon:
            out.append(g)
            g *= self.gamma_decay
        return out

    def steps(self) -> Iterator[tuple[int, int, int, float, float]]:
        """(step, gamma level, beta steps, beta, gamma) in order."""
        if self.fixed:
            for n in range(len(self.gammas) * len(self.beta_steps)):
                yield n, 0, 0, self.fixed[0], self.fixed[1]
            return
        n = 0
        for level, gamma in enumerate(self.gammas):
            for b in self.beta_steps:
                yield n, level, b, b * self.beta_step, gamma
                n += 1


def schedule_df(spark: SparkSession, schedule: ThresholdSchedule | None = None) -> DataFrame:
    schedule = schedule or ThresholdSchedule()
    rows = [(n, level, b, beta, gamma) for n, level, b, beta, gamma in schedule.steps()]  # a fixed number of rows
    return spark.createDataFrame(rows, "step int, gamma_level int, beta_steps int, beta double, gamma double")


def steps_open(schedule: ThresholdSchedule, wide: DataFrame) -> DataFrame:
    """The schedule with `pairs`: how many cluster pairs (scores lex, pos, frame) pass every test of a step.

    A pair passes from one gamma level on and up to one number of beta steps, so pairs are counted by these two and
    the steps meet the counts.
    """
    gammas = F.array(*[F.lit(g) for g in schedule.gammas])
    betas = F.array(*[F.lit(b * schedule.beta_step) for b in range(1, max(schedule.beta_steps) + 1)])
    level = F.size(F.filter(gammas, lambda g: F.col("lex") <= g + TOLERANCE))
    top = F.size(F.filter(betas, lambda b: F.col("pos") >= b - TOLERANCE))
    cells = wide.where((F.col("frame") >= schedule.alpha - TOLERANCE) & (F.col("lex") > 0)).groupBy(level.alias("__level"), top.alias("__top")).agg(F.count("*").alias("__n"))
    steps = schedule_df(wide.sparkSession, schedule)
    met = steps.join(F.broadcast(cells), (F.col("gamma_level") >= F.col("__level")) & (F.col("beta_steps") <= F.col("__top")), "left")
    return met.groupBy(*steps.columns).agg(F.coalesce(F.sum("__n"), F.lit(0).cast("long")).alias("pairs"))

"""Table functions over models, for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..functions import forecast
from .training import model_of


class WalkStates:
    """Rows of the states that follow a state until the horizon is covered, each with the ticks it takes up to there and its slope.

    Takes a model row as a struct, the state, the ticks already spent in it and the horizon in ticks. A null argument, a state that
    the model lacks or a horizon below one give no rows."""

    def eval(self, model, state: int, elapsed: float, horizon: int):
        if model is None or state is None or elapsed is None or horizon is None:
            return
        m = model_of(model)
        if not 0 <= state < m.k:
            return
        start = 0
        for step, (ticks, slope, at) in enumerate(forecast.pieces(m, state, float(elapsed), int(horizon))):
            yield step, at, start, ticks, slope
            start += ticks


def register(spark: SparkSession, name: str = "walk_states") -> None:
    """Makes walk_states(model, state, elapsed, horizon) known to SQL of this session, for use after LATERAL; model is `struct(*)` of a
    row of the model table, made in a subquery."""
    spark.udtf.register(name, F.udtf(WalkStates, returnType="step int, state int, start int, ticks int, slope double"))

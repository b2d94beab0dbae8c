"""Choice between bounded reading and merging, and facts about plans."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Up to which fraction merging is the faster in memory, for long and for short lists.
CROSSOVER_LONG, CROSSOVER_SHORT, LONG_LIST = 0.35, 0.90, 100_000


def choose_method(fraction: float, mean_len: float, in_memory: bool = True, crossover: float | None = None) -> str:
    """"smj" or "nra". On disk only a bounded read stops early; in memory merging wins until the
    part of the lists it must read outgrows where bounded reading stops: at ``crossover``, fitted on
    measured times, or at the published fraction for lists of that length."""
    if not in_memory:
        return "nra"
    if crossover is not None:
        return "smj" if fraction < crossover else "nra"
    return "smj" if fraction <= (CROSSOVER_LONG if mean_len >= LONG_LIST else CROSSOVER_SHORT) else "nra"


def fit_crossover(times: DataFrame) -> float | None:
    """Least fraction at which NRA is the faster, from (fraction, smj_s, nra_s); None if it never is."""
    row = times.where(F.col("nra_s") < F.col("smj_s")).agg(F.min("fraction").alias("f")).first()
    return row["f"]


def plan_text(frame: DataFrame) -> str:
    """The executed plan as Spark prints it."""
    return frame._jdf.queryExecution().executedPlan().toString()

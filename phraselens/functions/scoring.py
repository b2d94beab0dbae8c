"""Scores of a phrase for a query, from its conditional probabilities P(feature | phrase)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def and_log_score(probs: Column) -> Column:
    """Sum of logarithms over an array of probabilities."""
    return F.aggregate(probs, F.lit(0.0), lambda a, p: a + F.log(p))


def and_score(probs: Column) -> Column:
    """Product of the probabilities: the estimate of P(all features | phrase)."""
    return F.aggregate(probs, F.lit(1.0), lambda a, p: a * p)


def symmetric_sums(probs: Column) -> Column:
    """Array e_0..e_r of elementary symmetric sums, by multiplying out the polynomial of (1 + P x)."""
    start = F.array(F.lit(1.0))
    return F.aggregate(
        probs, start,
        lambda e, p: F.zip_with(F.concat(e, F.array(F.lit(0.0))), F.concat(F.array(F.lit(0.0)), e), lambda x, y: x + p * y),
    )


def or_score(probs: Column, order: int | str = 1) -> Column:
    """Estimate of P(any feature | phrase): inclusion-exclusion cut after ``order`` terms.

    Order 1 is the plain sum; "full" is the closed form of all terms, one minus the product of
    what each feature leaves out.
    """
    if order == "full":
        return F.lit(1.0) - F.aggregate(probs, F.lit(1.0), lambda a, p: a * (F.lit(1.0) - p))
    if order == 1:
        return F.aggregate(probs, F.lit(0.0), lambda a, p: a + p)
    sums = F.slice(symmetric_sums(probs), 2, int(order))
    signed = F.transform(sums, lambda e, i: F.when(i % 2 == 0, e).otherwise(-e))
    return F.aggregate(signed, F.lit(0.0), lambda a, e: a + e)


def shown(score: Column) -> Column:
    """Six decimals, and no negative zero."""
    return F.round(score, 6) + F.lit(0.0)


def ranked(score: Column) -> Column:
    """What results are ordered by: ten decimals, so that sums in another order rank alike."""
    return F.round(score, 10)

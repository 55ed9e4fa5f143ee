"""Evidence put together: the product of string and urn evidence, and the coordination score."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from namefold.functions.urn import log_odds


def combine_posterior(p_string: Column, p_urn: Column, prior: Column) -> Column:
    """Bayes product of two posteriors under one prior."""
    yes = p_string * p_urn * (1 - prior)
    no = (1 - p_string) * (1 - p_urn) * prior
    return yes / (yes + no)


def joint_log_ratio(p_string: Column, p_urn: Column, prior: Column, mode: str = "literal", string_prior: float = 0.5) -> Column:
    """Log ratio of the combined evidence.

    ``literal`` puts the combined posterior over the prior, which enters twice; ``bayes_factor`` adds the two models' own
    log ratios. Their thresholds can't be compared.
    """
    if mode == "bayes_factor":
        return log_odds(p_string) - log_odds(F.lit(string_prior)) + log_odds(p_urn) - log_odds(prior)
    return log_odds(p_string) + log_odds(p_urn) - 2 * log_odds(prior)


def coordination_score(both: Column, first: Column, second: Column) -> Column:
    """Squared joint hits over the product of single hits; null where a single count is 0."""
    return F.when((first > 0) & (second > 0), both.cast("double") * both / (first.cast("double") * second))

"""Choosing anew from what was asked."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.costs import Sizes
from ..operators.order import GrainOrder
from .select_greedy import Selection, greedy_space


@dataclass(frozen=True)
class Proposal:
    add: list[str]
    drop: list[str]
    selection: Selection


def observed_weights(log: DataFrame, half_life_days: float = 7.0) -> DataFrame:
    """(grain, weight) from an access log (at timestamp, grain): older accesses count less; weights sum to 1."""
    newest = log.agg(F.max("at").alias("newest"))
    age = (F.unix_timestamp(F.col("newest").cast("timestamp")) - F.unix_timestamp(F.col("at").cast("timestamp"))) / 86400.0
    aged = log.crossJoin(F.broadcast(newest)).select("grain", F.pow(F.lit(0.5), age / half_life_days).alias("w"))  # newest: one row
    summed = aged.groupBy("grain").agg(F.sum("w").alias("w"))
    total = summed.agg(F.sum("w").alias("total"))
    return summed.crossJoin(F.broadcast(total)).select("grain", (F.col("w") / F.col("total")).alias("weight"))


class Reselector:
    """Proposes a stored set for the frequencies in a log."""

    def __init__(self, order: GrainOrder, sizes: Sizes, budget: float, half_life_days: float = 7.0) -> None:
        self.order, self.sizes, self.budget, self.half_life = order, sizes, budget, half_life_days

    def propose(self, log: DataFrame, stored: list[str]) -> Proposal:
        weights = {r["grain"]: r["weight"] for r in observed_weights(log, self.half_life).collect()}  # a row a grain
        known = {g: w for g, w in weights.items() if g in self.order.tuples}
        best = greedy_space(self.order, self.sizes, self.budget, weights=known)
        old = set(stored) - {self.order.base}
        return Proposal(sorted(set(best.picks) - old), sorted(old - set(best.picks)), best)

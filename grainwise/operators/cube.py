"""Cubes: a fact, its dimensions and measures; the cubes of the experiments."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import Measure, count, total
from ..sources import facts
from .order import Dimension, GrainOrder


@dataclass(frozen=True)
class CubeSpec:
    """``fact``: (spark, sf_dir) -> rows with a column for each level and what the measures read."""

    name: str
    fact: Callable[[SparkSession, str], DataFrame]
    dimensions: tuple[Dimension, ...]
    measures: tuple[Measure, ...]

    @cached_property
    def order(self) -> GrainOrder:
        return GrainOrder.product(self.dimensions)

    @property
    def levels(self) -> list[str]:
        return [x for d in self.dimensions for x in d.levels]

    def rows(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        df = self.fact(spark, sf_dir)
        missing = [x for x in self.levels if x not in df.columns]
        if missing:
            raise ValueError(f"the fact of {self.name} lacks {missing}")
        return df


def with_levels(df: DataFrame, *dimensions: Dimension) -> DataFrame:
    """Level columns from the expressions that the dimensions carry."""
    return df.withColumns({k: (F.col(c) if isinstance(c, str) else c()) for d in dimensions for k, c in d.source.items() if not (isinstance(c, str) and c == k)})


SALES = (total("sales", "sum_sales"), count())
FLAT = CubeSpec("sales_flat", facts.flat_rows, (Dimension.flat("p"), Dimension.flat("s"), Dimension.flat("c")), SALES)
HIER = CubeSpec(
    "sales_hier",
    facts.hier_rows,
    (Dimension.chain("customer", "c", "n"), Dimension("part", ("p", "s", "t"), (("p", "s"), ("p", "t")), {x: x for x in "pst"})),
    SALES,
)
FIVE = CubeSpec("sales_five", facts.five_rows, tuple(Dimension.flat(x) for x in "zbnmo"), SALES)
DAYS = Dimension.calendar("time", "at")
TIME = CubeSpec("sales_time", lambda s, d: with_levels(facts.time_rows(s, d), DAYS), (DAYS, Dimension.flat("type")), SALES)
GEO = CubeSpec(
    "sales_geo",
    facts.geo_rows,
    (
        Dimension.chain("customer", "c", "cn", "cr"),
        Dimension.chain("supplier", "s", "sn", "sr"),
        Dimension("part", ("p", "size", "type", "brand"), (("p", "size"), ("p", "type"), ("p", "brand"))),
    ),
    SALES,
)
HOURS = Dimension.calendar("time", "at", hours=True)
ACTIVITY = CubeSpec(
    "activity",
    lambda s, d: with_levels(facts.event_rows(s, d), HOURS),
    (Dimension.flat("user"), Dimension.flat("type"), HOURS),
    (total("value", "sum_value"), count()),
)
CORPUS = CubeSpec(
    "corpus",
    facts.document_rows,
    tuple(Dimension.flat(x) for x in ("lang", "source", "band", "quality", "toxic")),
    (count("docs"), Measure("chars", {"chars": (lambda: F.sum("n_chars"), F.sum)}, lambda: F.col("chars"))),
)
CHAT = CubeSpec(
    "chat",
    facts.chat_rows,
    (Dimension.flat("role"), Dimension.flat("turn"), Dimension.flat("conv")),
    (count("messages"), Measure("chars", {"chars": (lambda: F.sum("n_chars"), F.sum)}, lambda: F.col("chars"))),
)
CUBES = {c.name: c for c in (FLAT, HIER, FIVE, TIME, GEO, ACTIVITY, CORPUS, CHAT)}

"""Answers from the cheapest stored grain that has what a query needs."""

from __future__ import annotations

import operator
from collections.abc import Callable, Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import Measure, NotDerivable
from ..operators.compute import grain_from_fact, roll_up, show_values
from ..operators.navigate import dice
from ..operators.order import NONE, GrainOrder
from .store import Store, Stored


@dataclass(frozen=True)
class Query:
    """``where``: level -> value, list of values or (low, high); ``having``: (measure, operator, number), all of which must hold."""

    group_by: tuple[str, ...] = ()
    measures: tuple[str, ...] = ()
    where: Mapping[str, object] = field(default_factory=dict)
    having: tuple[tuple[str, str, object], ...] = ()
    order_by: tuple[tuple[str, bool], ...] = ()  # (column, descending)
    limit: int | None = None

    @property
    def needs(self) -> set[str]:
        """Levels that a source must have or determine: those grouped by and those only filtered on."""
        return {*self.group_by, *self.where}


def has_levels(order: GrainOrder, grain: str, needs: set[str]) -> bool:
    known: set[str] = set()
    for d, level in zip(order.dimensions, order.tuples[grain], strict=True):
        if level != NONE:
            known |= d.down[level]
    return needs <= known


def candidates(order: GrainOrder, stored: Mapping[str, Stored], query: Query) -> list[Stored]:
    """Stored grains that can answer, cheapest first: fewest rows, then bytes, then name."""
    fit = [s for s in stored.values() if has_levels(order, s.grain, query.needs)]
    return sorted(fit, key=lambda s: (s.rows, s.bytes, s.grain))


class Router:
    """Rewrites queries on a cube to its stored grains; what they can't answer goes to the raw rows."""

    def __init__(self, store: Store, fact: Callable[[], DataFrame] | None = None, more: tuple[Measure, ...] = ()) -> None:
        self.store, self.fact = store, fact
        self.stored = store.grains()
        self.measures = {m.name: m for m in (*store.spec.measures, *more)}
        self.kept = {m.name for m in store.spec.measures}

    def choose(self, query: Query) -> Stored | None:
        picked = [self.measures[m] for m in self._names(query)]
        if any(not m.derivable or m.name not in self.kept for m in picked):
            return None
        fit = candidates(self.store.spec.order, self.stored, query)
        return fit[0] if fit else None

    def _names(self, query: Query) -> tuple[str, ...]:
        named = query.measures or tuple(m.name for m in self.store.spec.measures)
        unknown = [m for m in named if m not in self.measures]
        if unknown:
            raise KeyError(f"no measure {unknown}")
        return named

    def answer(self, query: Query, source: str | None = None) -> DataFrame:
        """``source`` forces a stored grain, for comparison."""
        order, names = self.store.spec.order, self._names(query)
        picked = [self.measures[m] for m in names]
        best = self.stored[source] if source else self.choose(query)
        if best is None:
            if self.fact is None:
                raise NotDerivable(f"no stored grain answers {query}, and there are no raw rows")
            df = grain_from_fact(dice(self.fact(), query.where), query.group_by, picked)
        else:
            if not has_levels(order, best.grain, query.needs):
                raise NotDerivable(f"{best.grain} lacks some of {sorted(query.needs)}")
            rows = dice(self.store.segments(best), query.where)
            own = set(order.levels(best.grain))
            df = rows if own <= set(query.group_by) and len(best.paths) == 1 else roll_up(rows, query.group_by, picked)
        df = show_values(df, query.group_by, picked)
        tests = {">": operator.gt, ">=": operator.ge, "<": operator.lt, "<=": operator.le, "=": operator.eq}
        for name, op, number in query.having:
            df = df.where(tests[op](F.col(name), F.lit(number)))
        if query.order_by:
            df = df.orderBy(*[F.desc(c) if down else F.asc(c) for c, down in query.order_by])
        return df.limit(query.limit) if query.limit is not None else df

    def explain(self, query: Query) -> DataFrame:
        """(grain, rows, bytes, fits, chosen) of every stored grain."""
        best = self.choose(query)
        rows = [
            (s.grain, s.rows, s.bytes, has_levels(self.store.spec.order, s.grain, query.needs), bool(best) and s.grain == best.grain) for s in self.stored.values()
        ]
        return self.store.spark.createDataFrame(rows, "grain string, rows bigint, bytes bigint, fits boolean, chosen boolean")

    def answer_many(self, queries: list[Query]) -> list[DataFrame]:
        """Queries without filters that share a source are answered by one pass over it, with grouping sets.

        The pass is persisted, as the results are separate jobs; it goes with
        the session, or with ``catalog.clearCache``. Each result keeps its own
        rows by the grain they belong to.
        """
        from ..operators.compute import grouped_by_sets

        out: dict[int, DataFrame] = {}
        by: dict[str, list[int]] = {}
        for i, q in enumerate(queries):
            best = self.choose(q)
            if best is None or q.where or q.having or q.order_by or q.limit is not None:
                out[i] = self.answer(q)
            else:
                by.setdefault(best.grain, []).append(i)
        for grain, own in by.items():
            levels = list(dict.fromkeys(x for i in own for x in queries[i].group_by))
            if len(own) == 1 or not levels:
                out |= {i: self.answer(queries[i]) for i in own}
                continue
            names = list(dict.fromkeys(m for i in own for m in self._names(queries[i])))
            picked = [self.measures[m] for m in names]
            sets = [list(s) for s in dict.fromkeys(tuple(x for x in levels if x in queries[i].group_by) for i in own)]
            shared = grouped_by_sets(self.store.segments(self.stored[grain]), sets, levels, [c for m in picked for c in m.merge()]).persist()
            for i in own:
                name = ",".join(x for x in levels if x in queries[i].group_by) or NONE
                out[i] = show_values(shared.where(F.col("grain") == name), queries[i].group_by, [self.measures[m] for m in self._names(queries[i])])
        return [out[i] for i in range(len(queries))]


def register_views(spark: SparkSession, store: Store) -> list[str]:
    """A temporary view for each stored grain, and one for the manifest."""
    names = []
    for g in store.grains():
        name = f"{store.spec.name}_{g.replace(',', '_')}"
        store.read(g).createOrReplaceTempView(name)
        names.append(name)
    store.manifest().createOrReplaceTempView(f"{store.spec.name}_manifest")
    return [*names, f"{store.spec.name}_manifest"]

"""Aggregates that can be finished from partial results, and the refusal of others."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Partial results of each aggregate.
NEEDS = {
    "count_star": (), "count": ("cnt",), "sum": ("sum",), "min": ("min",), "max": ("max",), "avg": ("sum", "cnt"),
    "range": ("min", "max"), "var_pop": ("sum", "sq", "cnt"), "stddev_pop": ("sum", "sq", "cnt"), "wavg": ("wsum", "wcnt"), "approx_distinct": ("hll",),
}
REFUSED = {
    "count_distinct": "distinct values of two partitions may overlap; approx_distinct keeps a mergeable sketch",
    "median": "a median does not follow from the medians of partitions",
    "percentile": "a percentile does not follow from the percentiles of partitions",
    "mode": "a mode does not follow from the modes of partitions",
}
EXACT = "decimal(38,2)"


@dataclass(frozen=True)
class Measure:
    """`kind` of the fact's `column`, named `alias`; `weight` is the second column of a weighted average."""

    kind: str
    column: str | None
    alias: str
    weight: str | None = None

    def __post_init__(self) -> None:
        if self.kind in REFUSED:
            raise ValueError(f"{self.kind} cannot be finished from partial results: {REFUSED[self.kind]}")
        if self.kind not in NEEDS:
            raise ValueError(f"unknown aggregate {self.kind}")

    @property
    def inputs(self) -> tuple[str, ...]:
        return tuple(c for c in (self.column, self.weight) if c)

    @property
    def partials(self) -> dict[str, str]:
        """Name of each partial column and its kind."""
        key = "_".join(self.inputs)
        return {f"{p}_{key}": p for p in NEEDS[self.kind]}

    def start(self) -> dict[str, Column]:
        """Partials over fact rows, whose columns are named m_<column>."""
        m = F.col(f"m_{self.column}") if self.column else None
        made = {
            "sum": lambda: F.sum(m), "cnt": lambda: F.count(m), "min": lambda: F.min(m), "max": lambda: F.max(m),
            "sq": lambda: F.sum(m.cast("double") * m.cast("double")), "wsum": lambda: F.sum(m.cast("double") * F.col(f"m_{self.weight}").cast("double")),
            "wcnt": lambda: F.sum(F.when(m.isNotNull(), F.col(f"m_{self.weight}").cast("double"))), "hll": lambda: F.hll_sketch_agg(m),
        }
        return {name: made[p]() for name, p in self.partials.items()}

    def merge(self, only: Column | None = None) -> dict[str, Column]:
        """The same partials from those of parts, or of those parts that `only` holds for."""
        rule = {"min": F.min, "max": F.max, "hll": F.hll_union_agg}
        return {name: rule.get(p, F.sum)(F.col(name) if only is None else F.when(only, F.col(name))) for name, p in self.partials.items()}

    def finish(self) -> Column:
        key = "_".join(self.inputs)
        of = lambda p: F.col(f"{p}_{key}")
        if self.kind == "count_star":
            out = F.coalesce("n_rows", F.lit(0))
        elif self.kind == "count":
            out = F.coalesce(of("cnt"), F.lit(0))
        elif self.kind in ("sum", "min", "max"):
            out = of(NEEDS[self.kind][0])
        elif self.kind == "avg":
            out = F.try_divide(of("sum").cast("double"), of("cnt"))
        elif self.kind == "range":
            out = of("max") - of("min")
        elif self.kind == "wavg":
            out = F.try_divide(of("wsum"), of("wcnt"))
        elif self.kind == "approx_distinct":
            out = F.hll_sketch_estimate(of("hll"))
        else:
            mean = F.try_divide(of("sum").cast("double"), of("cnt"))
            out = F.greatest(F.lit(0.0), F.try_divide(of("sq"), of("cnt")) - mean * mean)
            out = F.sqrt(out) if self.kind == "stddev_pop" else out
        return out.alias(self.alias)


def starts(measures: tuple[Measure, ...]) -> list[Column]:
    return [c.alias(n) for n, c in {n: c for m in measures for n, c in m.start().items()}.items()]


def merges(measures: tuple[Measure, ...], only: Column | None = None, prefix: str = "") -> list[Column]:
    return [c.alias(prefix + n) for n, c in {n: c for m in measures for n, c in m.merge(only).items()}.items()]


def names(measures: tuple[Measure, ...]) -> list[str]:
    return list(dict.fromkeys(n for m in measures for n in m.partials))

"""Scoring of entities and packages as column builders.

An entity's score for a term aggregates the impacts of the documents that mention it; its terms are combined; a package combines its entities. Impacts are whole
numbers, so sums are exact in any order and bounds need no tolerance.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def zero() -> Column:
    return F.lit(0).cast("long")


@dataclass(frozen=True)
class ScoreAgg:
    """Aggregate over documents. It must be distributive over appending and must not fall when documents are added."""

    name: str

    def __post_init__(self):
        if self.name not in ("sum", "max", "wsum", "count"):
            raise ValueError(f"{self.name} is not monotone under added documents, or unknown")

    def agg(self, impact: Column, weight: Column) -> Column:
        return {"sum": lambda: F.sum(impact), "max": lambda: F.max(impact), "wsum": lambda: F.sum(weight * impact), "count": lambda: F.count(impact)}[self.name]()

    def merge(self, value: Column) -> Column:
        """Aggregate of aggregates."""
        return F.max(value) if self.name == "max" else F.sum(value)

    def append(self, a: Column, b: Column) -> Column:
        return F.greatest(a, b) if self.name == "max" else a + b

    def repeat(self, x: Column, n: Column, weight: Column) -> Column:
        """Aggregate of ``n`` documents of impact ``x``, in closed form."""
        some = (n > 0) & (x > 0)
        if self.name == "max":
            return F.when(some, x).otherwise(zero())
        if self.name == "count":
            return F.when(some, n).otherwise(zero())
        return F.when(some, (weight * x if self.name == "wsum" else x) * n).otherwise(zero())


@dataclass(frozen=True)
class Combine:
    """Combination of an entity's terms; monotone. Absent terms count as 0."""

    name: str

    def __post_init__(self):
        if self.name not in ("min", "sum", "max", "wsum", "product"):
            raise ValueError(f"unknown combination {self.name}")

    def agg(self, value: Column, pos: Column, n_terms: Column) -> Column:
        """Over one row for each present term; the first of ``n_terms`` stands for their number."""
        if self.name == "min":
            return F.when(F.count(value) == F.max(n_terms), F.min(value)).otherwise(zero())
        if self.name == "sum":
            return F.sum(value)
        if self.name == "max":
            return F.max(value)
        if self.name == "wsum":
            return F.sum(value * (pos + 1))
        return F.when(F.count(value) == F.max(n_terms), F.aggregate(F.collect_list(value), F.lit(1).cast("long"), lambda a, x: a * x)).otherwise(zero())


@dataclass(frozen=True)
class PackageScore:
    """Score of a package from its entities; monotone."""

    name: str

    def __post_init__(self):
        if self.name not in ("sum", "guarded", "min", "max", "wsum"):
            raise ValueError(f"unknown package score {self.name}")

    def of(self, parts: list[Column]) -> Column:
        total = reduce(lambda a, b: a + b, parts)
        if self.name == "sum":
            return total
        if self.name == "guarded":
            return F.when(reduce(lambda a, b: a & b, [p > 0 for p in parts]), total).otherwise(zero())
        if self.name == "wsum":
            return reduce(lambda a, b: a + b, [p * (i + 1) for i, p in enumerate(parts)])
        if len(parts) == 1:
            return parts[0]
        return F.least(*parts) if self.name == "min" else F.greatest(*parts)

    def value(self, parts: list[int]) -> int:
        if self.name == "guarded":
            return sum(parts) if all(p > 0 for p in parts) else 0
        if self.name == "wsum":
            return sum(p * (i + 1) for i, p in enumerate(parts))
        return {"sum": sum, "min": min, "max": max}[self.name](parts)


@dataclass(frozen=True)
class Scoring:
    agg: ScoreAgg = ScoreAgg("sum")
    combine: Combine = Combine("min")
    package: PackageScore = PackageScore("sum")
    match: str = "any"

    def __post_init__(self):
        if self.match not in ("any", "all"):
            raise ValueError("match is 'any' or 'all'")

    @staticmethod
    def of(agg: str = "sum", combine: str = "min", package: str = "sum", match: str = "any") -> Scoring:
        return Scoring(ScoreAgg(agg), Combine(combine), PackageScore(package), match)


def check_score_agg(fn, samples: list[list[float]]) -> list[str]:
    """What a Python aggregate breaks on the samples: 'append', 'subset' or nothing."""
    broken = set()
    for xs in samples:
        for cut in range(1, len(xs)):
            if abs(fn([fn(xs[:cut]), fn(xs[cut:])]) - fn(xs)) > 1e-9:
                broken.add("append")
            if fn(xs[:cut]) > fn(xs) + 1e-9:
                broken.add("subset")
    return sorted(broken)

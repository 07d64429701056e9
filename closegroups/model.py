"""Queries, postings and results."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_TERMS = 63  # bits of a mask


@dataclass(frozen=True)
class GroupQuery:
    """m distinct keywords, a metric, and how many of the best groups are wanted."""

    terms: tuple
    metric: str = "l2"
    k: int = 1

    def __post_init__(self):
        object.__setattr__(self, "terms", tuple(dict.fromkeys(self.terms)))  # repeated keywords count once
        if not 1 <= len(self.terms) <= MAX_TERMS:
            raise ValueError(f"1 to {MAX_TERMS} distinct keywords, not {len(self.terms)}")
        if self.k < 1:
            raise ValueError("k must be positive")

    @property
    def m(self) -> int:
        return len(self.terms)

    def with_terms(self, terms: Sequence) -> GroupQuery:
        return replace(self, terms=tuple(terms))


def to_postings(objects: DataFrame, terms: str = "terms") -> DataFrame:
    """Splits objects with several keywords into one tuple a keyword at the same place; null or empty lists give none."""
    return objects.withColumn("term", F.explode(F.array_distinct(F.col(terms)))).drop(terms)


def vocabulary(postings: DataFrame) -> DataFrame:
    """(term, df): in how many objects each keyword occurs."""
    return postings.groupBy("term").agg(F.count_distinct("obj_id").alias("df"))


def result_columns(m: int) -> list[str]:
    return ["d", *(f"id{i + 1}" for i in range(m))]

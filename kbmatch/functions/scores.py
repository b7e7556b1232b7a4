"""Scores of matches as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def idf(df: Column, n_docs: Column) -> Column:
    """1 + ln(n / df)."""
    return F.lit(1.0) + F.log(n_docs / df)


def ridf(df: Column, cf: Column, n_docs: Column) -> Column:
    """Observed idf less the idf of a Poisson scatter of the same frequency."""
    return F.log2(n_docs / df) + F.log2(F.lit(1.0) - F.exp(-cf / n_docs))


def fuzz_exact(n: Column, kept: Column) -> Column:
    """1 / (1 + terms left out)."""
    return F.lit(1.0) / (F.lit(1.0) + n - kept)


def moves(positions: Column) -> Column:
    """D2 of positions in query order, terms that share a position sharing its rank."""
    distinct = F.array_sort(F.array_distinct(positions))
    ranked = F.when(F.size(distinct) < F.size(positions), distinct).otherwise(positions)  # stacked parts count once
    low = F.array_min(positions)
    return F.aggregate(F.transform(ranked, lambda p, i: F.abs(p - (low + i))), F.lit(0), lambda a, x: (a + x).cast("int"))


def fuzz_proximity(d1: Column, d2: Column, laplace: bool = False) -> Column:
    """1 / (D1 + D2), 1 where both are 0; with `laplace`, 1 / (1 + D1 + D2)."""
    total = d1 + d2
    return F.lit(1.0) / (total + 1) if laplace else F.lit(1.0) / F.greatest(F.lit(1), total)


def eq1(coverage: Column, fuzz: Column, tf_idf2: Column) -> Column:
    """Coverage x fuzz factor x sum of tf idf squared."""
    return coverage * fuzz * tf_idf2


def eq3(coverage: Column, fuzz: Column, sum_idf: Column, sum_idf2: Column, length: Column, average: Column) -> Column:
    """Coverage x fuzz factor x normed sum of idf x length ratio."""
    return coverage * fuzz * sum_idf / F.sqrt(sum_idf2) * average / length

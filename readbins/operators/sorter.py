"""Explicit regular sampling: equally spaced picks of each sorted task become the splitters."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def regular_samples(df: DataFrame, column: str, rho: int) -> DataFrame:
    """Up to ``rho`` equally spaced values of every task, after a local sort."""

    def pick(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = [b[column].to_numpy() for b in batches]
        if not held or not sum(map(len, held)):
            return
        values = np.sort(np.concatenate(held))
        at = (np.arange(rho) * len(values)) // rho
        yield pd.DataFrame({column: values[np.unique(at)]})

    return df.select(F.col(column).cast("long").alias(column)).mapInPandas(pick, f"{column} long")


def regular_splitters(df: DataFrame, column: str, rho: int) -> list[int]:
    """``rho - 1`` splitters.  The driver sees at most ``rho`` values of each task: samples, not data."""
    picks = sorted(r[0] for r in regular_samples(df, column, rho).collect())
    return [picks[(i * len(picks)) // rho] for i in range(1, rho)] if picks else []


def assign_range(column: str, splitters: list[int]) -> F.Column:
    """The range a value belongs to: how many splitters are not above it."""
    if not splitters:
        return F.lit(0)
    return F.aggregate(F.array(*[F.lit(int(s)).cast("long") for s in splitters]), F.lit(0), lambda acc, s: acc + F.when(s <= F.col(column), 1).otherwise(0))

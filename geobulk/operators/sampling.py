"""Samples of a point table, from which the partitioning function is learnt."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the deterministic sample: a prime modulus and a multiplier.
MODULUS, FACTOR = 2147483647, 1103515245


def hash_condition(oid: Column, rate: float) -> Column:
    """True for a share ``rate`` of the ids, the same rows in every run and every engine."""
    return ((oid % MODULUS) * FACTOR) % MODULUS < math.floor(rate * MODULUS)


def sample_hash(df: DataFrame, rate: float = 0.03, oid: str = "oid") -> DataFrame:
    return df if rate >= 1 else df.where(hash_condition(F.col(oid), rate))


def sample_rate(df: DataFrame, rate: float = 0.03, seed: int = 7) -> DataFrame:
    """Each row on its own with probability ``rate``."""
    return df.sample(False, rate, seed)


def sample_systematic(df: DataFrame, k: int, oid: str = "oid") -> DataFrame:
    """Every row whose id is a multiple of k."""
    return df.where(F.col(oid) % k == 0)


def sample_per_split(df: DataFrame, size: int, splits: int, seed: int = 7) -> DataFrame:
    """``size // splits`` rows of every input partition, by a reservoir; fewer where a partition has fewer."""
    quota, schema = max(1, size // splits), df.schema

    def reservoir(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        rng, kept, keys = np.random.default_rng((seed, TaskContext.get().partitionId())), None, None
        for part in parts:  # the rows with the largest random keys so far
            new = rng.random(len(part))
            kept = part if kept is None else pd.concat([kept, part], ignore_index=True)
            keys = new if keys is None else np.concatenate([keys, new])
            if len(kept) > quota:
                top = np.sort(np.argpartition(-keys, quota)[:quota])
                kept, keys = kept.iloc[top].reset_index(drop=True), keys[top]
        if kept is not None:
            yield kept

    return df.mapInPandas(reservoir, schema)


def size_for_error(partitions: int, error: float) -> int:
    """Sample size after which stdev over mean of partition sizes is about ``error``: it does not depend on the data's size."""
    return math.ceil((partitions - 1) / error**2)


def sample_for_error(df: DataFrame, partitions: int, error: float, rows: int, seed: int = 7) -> DataFrame:
    """A rate sample of the size that ``size_for_error`` asks for; ``rows`` is the table's count."""
    return df.sample(False, min(1.0, size_for_error(partitions, error) / max(1, rows)), seed)


def sample_strata(df: DataFrame, key: str, rates: dict, seed: int | None = None) -> DataFrame:
    """A rate of its own for every value of ``key``, others not at all: by the digest of ``oid``, or at random with a seed."""
    if seed is not None:
        return df.sampleBy(key, rates, seed)
    picked = F.lit(False)
    for value, rate in rates.items():
        picked |= (F.col(key) == F.lit(value)) & hash_condition(F.col("oid"), rate)
    return df.where(picked)

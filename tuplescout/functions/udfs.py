"""Functions for SQL: cosine and nDCG on Arrow batches, larger patterns as a table function, searches as views."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def cosine(a: pa.Array, b: pa.Array) -> pa.Array:
    """Cosine of two columns of equally long vectors; null where either is null or zero."""
    out = []
    for x, y in zip(a.to_pylist(), b.to_pylist()):
        if x is None or y is None:
            out.append(None)
            continue
        x, y = np.array(x, float), np.array(y, float)
        norm = np.sqrt((x @ x) * (y @ y))
        out.append(float(x @ y / norm) if norm else None)
    return pa.array(out, pa.float64())


def ndcg(rank: pd.Series, gain: pd.Series) -> float:
    """nDCG of one ranking's rows against the best order of their own gains."""
    discount = 1 / np.log2(rank.to_numpy() + 1)
    ideal = np.sort(gain.to_numpy())[::-1] @ np.sort(discount)[::-1]
    return float(gain.to_numpy() @ discount / ideal) if ideal else 0.0


class PatternSupers:
    """All masks of m bits that hold a mask, with their sizes."""

    def eval(self, mask: int, m: int) -> Iterator[tuple[int, int]]:
        free = [1 << i for i in range(m) if not mask >> i & 1]
        for k in range(1 << len(free)):
            grown = mask | sum(b for i, b in enumerate(free) if k >> i & 1)
            yield grown, grown.bit_count()


def register(spark: SparkSession) -> None:
    spark.udf.register("cosine", F.arrow_udf(cosine, "double"))
    spark.udf.register("ndcg", F.pandas_udf(ndcg, "double"))
    spark.udtf.register("pattern_supers", F.udtf(PatternSupers, returnType="mask bigint, size int"))


def register_search(name: str, workspace, k: int = 20, **options):
    """Runs a workspace's search and shows its ranking as a temporary view; returns the ranking."""
    ranking = workspace.search(k, **options)
    ranking.to_df().createOrReplaceTempView(name)
    return ranking

"""Cosine as a column expression, and nearest neighbours within a group in blocks."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def cosine(a: str, b: str) -> Column:
    def dot(x, y):
        return f"aggregate(zip_with({x}, {y}, (p, q) -> cast(p as double) * q), 0D, (s, v) -> s + v)"

    return F.expr(f"{dot(a, b)} / sqrt({dot(a, a)} * {dot(b, b)})")


def nearest_within(rows: DataFrame, k: int, block: int) -> DataFrame:
    """(vec_id, other) of the k nearest by cosine in the same label; ties go to the lower id.

    A label is dealt to ordered pairs of blocks of about `block` vectors, each compared by one task; a vector's best k
    of each block are then merged, k rows a block.
    """
    sizes = rows.groupBy("label").agg(F.ceil(F.count("*") / F.lit(block)).alias("blocks"))
    placed = rows.join(sizes, "label").withColumn("own", F.pmod(F.xxhash64("vec_id"), F.col("blocks")))
    every = F.explode(F.expr("sequence(0L, blocks - 1)"))
    asks = placed.select("label", F.col("own").alias("a"), every.alias("b"), "vec_id", "embedding", F.lit(True).alias("asks"))
    gives = placed.select("label", every.alias("a"), F.col("own").alias("b"), "vec_id", "embedding", F.lit(False).alias("asks"))

    def compare(pdf: pd.DataFrame) -> pd.DataFrame:
        ask, give = pdf[pdf.asks], pdf[~pdf.asks].sort_values("vec_id")
        if ask.empty or give.empty:
            return pd.DataFrame({"vec_id": [], "other": [], "near": []}).astype({"vec_id": "int64", "other": "int64"})
        x, y = (np.stack(p.embedding.to_numpy()).astype(float) for p in (ask, give))
        close = (x / np.linalg.norm(x, axis=1, keepdims=True)) @ (y / np.linalg.norm(y, axis=1, keepdims=True)).T
        close[ask.vec_id.to_numpy()[:, None] == give.vec_id.to_numpy()[None]] = -2
        best = np.argsort(-close, axis=1, kind="stable")[:, :k]
        i = np.repeat(np.arange(len(ask)), best.shape[1])
        out = pd.DataFrame({"vec_id": ask.vec_id.to_numpy()[i], "other": give.vec_id.to_numpy()[best.ravel()], "near": close[i, best.ravel()]})
        return out[out.near > -2]

    found = asks.unionByName(gives).groupBy("label", "a", "b").applyInPandas(compare, "vec_id long, other long, near double")
    w = W.partitionBy("vec_id").orderBy(F.desc("near"), "other")
    return found.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).select("vec_id", "other")

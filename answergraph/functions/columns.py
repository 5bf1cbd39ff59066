"""Vectorised functions: regular paths over arrays of features, and sums in the logarithm."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from ..plans.pathregex import compile_path


def path_matches(features: str | Column, expression: str) -> Column:
    """Whether an array of features is a word of the expression; equal arrays of a batch are looked at once."""
    nfa = compile_path(expression)

    @F.pandas_udf(T.BooleanType())
    def run(batch: pd.Series) -> pd.Series:
        words = batch.map(lambda x: None if x is None else tuple(x))
        known = {w: nfa.matches(list(w)) for w in set(words) if w is not None}
        return words.map(lambda w: None if w is None else known[w])

    return run(features)


@F.pandas_udf(T.DoubleType())
def log_sum_exp(x: pd.Series) -> float:
    """log(sum(exp(x))) without overflow: how counts are added that are kept as logarithms."""
    top = x.max()
    return float(top + np.log(np.exp(x - top).sum())) if len(x) else float("-inf")


@udtf(returnType=T.StructType().add("pre", T.IntegerType()).add("last_pre", T.IntegerType()).add("ord", T.IntegerType()).add("line", T.StringType()))
class DocumentNodes:
    """A text as a tree: the document, then its lines."""

    def eval(self, text: str):
        if text is not None:
            lines = text.split("\n")
            yield 0, len(lines), 0, None
            for k, line in enumerate(lines):
                yield k + 1, k + 1, k, line

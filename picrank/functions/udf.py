"""Functions for SQL: deduction and reduction of one set, the step-by-step estimate, element spans of a page."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel

SET = T.ArrayType(T.StructType([T.StructField("a", T.IntegerType()), T.StructField("kind", T.StringType()), T.StructField("b", T.IntegerType())]))


def estimate_steps(alpha: float = 0.1):
    """Vectorised: the estimated size of an essential satisfied set, one step per uncertain relationship."""

    @F.pandas_udf("double")
    def steps(n_pic: pd.Series, n_qry: pd.Series, n_rest: pd.Series, m_all: pd.Series, m_ess: pd.Series) -> pd.Series:
        size = (n_pic + n_qry).astype("float64")
        room = 1 - n_pic / m_ess
        for step in range(int(n_rest.max()) if len(n_rest) else 0):
            grown = (room - alpha * size / m_all).clip(lower=0)
            size = size + grown.where((step < n_rest) & (n_pic != m_ess), 0.0)
        return size

    return steps


class TagSpans:
    """Table function: the elements of a page."""

    def eval(self, html: str):
        from picrank.sources.pictures import tag_spans

        for tag, css, first, last, depth in tag_spans(html):
            yield tag, css, first, last, depth


tag_intervals = F.udtf(TagSpans, returnType="tag string, css string, first int, last int, depth int")


def register(spark: SparkSession) -> None:
    """entailed_of(set), essential_of(set), estimate_of(n_pic, n_qry, n_rest, m_all, m_ess), tag_intervals(html)."""
    for name, f in (("entailed_of", kernel.entailed), ("essential_of", kernel.essential)):

        def one(s, f=f):
            return None if s is None else [tuple(r) for r in sorted(f(kernel.canonical((r[0], r[1], r[2]) for r in s)))]

        spark.udf.register(name, F.udf(one, SET))
    spark.udf.register("estimate_of", estimate_steps())
    spark.udtf.register("tag_intervals", tag_intervals)

"""Functions for SQL users: the native ones registered by name, and the few that need Python."""

import re

import pandas as pd

from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, StringType, StructField, StructType

from .templating import CHAIN


@pandas_udf(StringType())
def template_exact(text: pd.Series) -> pd.Series:
    """Template of a statement by Arrow batches; equals the native column, for use inside Python pipelines."""
    steps = [(re.compile(p), n) for p, n in CHAIN]

    def one(s):
        if s is None:
            return None
        s = s.lower()
        for pattern, new in steps:
            s = pattern.sub(new, s)
        return s

    return text.map(one)


@pandas_udf(DoubleType())
def log_mse_udaf(actual: pd.Series, predicted: pd.Series) -> float:
    """Grouped aggregate: ln of the mean squared error."""
    import numpy as np

    return float(np.log(max(float(((actual - predicted) ** 2).mean()), 1e-12)))


@udtf(returnType=StructType([StructField("pos", IntegerType()), StructField("token", StringType())]))
class Tokens:
    """Table function: the words and signs of a statement."""

    def eval(self, text: str):
        for i, m in enumerate(re.finditer(r"'(?:[^']|'')*'|\w+|[^\s\w]", text or "")):
            yield i, m[0]


def register(spark: SparkSession) -> None:
    """Makes ``template_exact`` and ``tokens`` available to SQL."""
    spark.udf.register("template_exact", template_exact)
    spark.udtf.register("tokens", Tokens)



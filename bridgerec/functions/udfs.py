"""Arrow functions: references for tests, a grouped error measure, a table function that explains a path."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F, types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.DoubleType())
def np_cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of two equally long arrays; null for a zero one."""
    out = []
    for x, y in zip(a, b, strict=True):
        n = np.linalg.norm(x) * np.linalg.norm(y)
        out.append(float(np.dot(x, y) / n) if n else None)
    return pd.Series(out, dtype="float64")


@pandas_udf(T.DoubleType())
def mae(pred: pd.Series, truth: pd.Series) -> float:
    return float((pred - truth).abs().mean())


@udtf(returnType=T.StructType().add("hop", T.IntegerType()).add("item", T.StringType()).add("next", T.StringType()))
class PathTrail:
    """The hops of a trail like a>b>c."""

    def eval(self, trail: str):
        at = (trail or "").split(">")
        for k, (x, y) in enumerate(zip(at, at[1:])):
            yield k + 1, x, y


def dense_user_similarity(r: DataFrame, asked: str) -> DataFrame:
    """Similarities of one user by a dense matrix per bucket of users: a reference on small data."""
    means = r.groupBy("item").agg(F.avg("stars").alias("m"))
    y = r.join(means, "item").select("user", "item", (F.col("stars") - F.col("m")).alias("y"))
    one = {x["item"]: x["y"] for x in y.where(F.col("user") == asked).collect()}
    norm = float(np.sqrt(sum(v * v for v in one.values())))

    def each(pdf: pd.DataFrame) -> pd.DataFrame:
        n = float(np.sqrt((pdf["y"] ** 2).sum())) * norm
        dot = float(sum(v * one.get(i, 0.0) for i, v in zip(pdf["item"], pdf["y"])))
        return pd.DataFrame({"v": [pdf["user"].iloc[0]], "sim": [dot / n if n else 0.0]})

    return y.where(F.col("user") != asked).groupBy("user").applyInPandas(each, "v string, sim double")

"""Arrow functions where SQL has none: incomplete beta, cut-offs, chosen-rank estimator, template matcher."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StringType, StructField, StructType

from . import stats


@pandas_udf(DoubleType())
def beta_reg(d: pd.Series, a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series(stats.beta_reg(d.to_numpy(), a.to_numpy(), b.to_numpy()))


@pandas_udf(DoubleType())
def prune_pvalue(k: pd.Series, sigma: pd.Series, x: pd.Series) -> pd.Series:
    return pd.Series(stats.prune_pvalue(k.to_numpy(), sigma.to_numpy(), x.to_numpy()))


@pandas_udf(DoubleType())
def accept_pvalue(k: pd.Series, sigma: pd.Series, x: pd.Series) -> pd.Series:
    return pd.Series(stats.accept_pvalue(k.to_numpy(), sigma.to_numpy(), x.to_numpy()))


@pandas_udf(StructType([StructField("prune", LongType()), StructField("accept", LongType())]))
def cutoffs(sigma: pd.Series, theta: pd.Series, x: pd.Series) -> pd.DataFrame:
    found = [stats.cutoffs(int(s), t, r) for s, t, r in zip(sigma, theta, x, strict=True)]
    return pd.DataFrame({"prune": [c.prune for c in found], "accept": [c.accept for c in found]}, dtype="int64")


@pandas_udf(DoubleType())
def accuracy_prob(k: pd.Series, d: pd.Series, eps: pd.Series) -> pd.Series:
    return pd.Series(stats.accuracy_prob(k.to_numpy(), d.to_numpy(), eps.to_numpy()))


@pandas_udf(DoubleType())
def kmv_estimate_agg(u: pd.Series, r: pd.Series) -> float:
    """(r - 1) / U_r over the r-th smallest hash; all hits where there are fewer."""
    v = np.sort(u.to_numpy())
    k = min(len(v), int(r.iloc[0])) if len(v) else 0
    return float(stats.kmv_estimate(k, v[k - 1] if k else 1.0))


@udtf(returnType=StructType([StructField("start", IntegerType()), StructField("bindings", ArrayType(StringType()))]))
class MatchTemplate:
    """Rows (start, bindings) of each occurrence of a template in an array of symbols; a slow path for lateral SQL use."""

    def eval(self, syms: list, template: str):
        from patterncube.template import PatternTemplate

        t = PatternTemplate.of(template)
        for i in range(len(syms or []) - len(t) + 1):
            part = syms[i : i + len(t)]
            if t.admits(part):
                yield i + 1, [str(part[t.first(v)]) for v in t.distinct]


def register(spark: SparkSession) -> None:
    """Names for SQL: beta_reg, prune_pvalue, accept_pvalue, accuracy_prob, kmv_estimate_agg, match_template."""
    for name, f in (("beta_reg", beta_reg), ("prune_pvalue", prune_pvalue), ("accept_pvalue", accept_pvalue), ("accuracy_prob", accuracy_prob), ("kmv_estimate_agg", kmv_estimate_agg)):
        spark.udf.register(name, f)
    spark.udtf.register("match_template", MatchTemplate)

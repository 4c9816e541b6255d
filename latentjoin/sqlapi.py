"""The SQL surface: views of a model, and functions for predictions, systems and recommendations."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from latentjoin.operators.als import LatentModel, fit_als
from latentjoin.operators.factors import to_arrays


def register(spark: SparkSession, model: LatentModel, name: str = "model") -> None:
    """Views ``<name>_users`` and ``<name>_items`` (id, factors), and the functions below."""
    to_arrays(model.user_factors, model.rank).createOrReplaceTempView(f"{name}_users")
    to_arrays(model.item_factors, model.rank).createOrReplaceTempView(f"{name}_items")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION latent_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)")
    spark.udf.register("predict_arrow", predict_udf)
    spark.udtf.register("postings", Postings)


@F.pandas_udf(T.DoubleType())
def predict_udf(u: pd.Series, m: pd.Series) -> pd.Series:
    """Dot products of two columns of vectors, a batch at a time."""
    return pd.Series(np.einsum("ij,ij->i", np.stack(u), np.stack(m)) if len(u) else np.zeros(0))


def gram_agg(rank: int):
    """A grouped aggregate of (factors, rating): the lower triangle of the Gram matrix, then the right side."""

    @F.pandas_udf(T.ArrayType(T.DoubleType()))
    def packed(factors: pd.Series, rating: pd.Series) -> list:
        x = np.stack(factors)
        g = x.T @ x
        return [*g[np.tril_indices(rank)].tolist(), *(x.T @ rating.to_numpy()).tolist()]

    return packed


class _Postings:
    """(cols, vals) of a packed row as rows (col, val)."""

    def eval(self, cols: list, vals: list):
        yield from zip(cols, vals, strict=True)


Postings = F.udtf(_Postings, returnType="col int, val double")


def recommend_for(spark: SparkSession, user, n: int, name: str = "model") -> DataFrame:
    """The n best items of one user, through the registered views."""
    return spark.sql(
        f"SELECT i.id AS item, latent_dot(u.factors, i.factors) AS score FROM {name}_users u CROSS JOIN {name}_items i WHERE u.id = :user ORDER BY round(score, 6) DESC, item LIMIT :n",
        args={"user": user, "n": n},
    )


def sql_fit(spark: SparkSession, query: str, name: str = "model", **params) -> LatentModel:
    """Fit on the rows (user, item, rating) of a SQL query and register the model."""
    model = fit_als(spark.sql(query), **params)
    register(spark, model, name)
    return model

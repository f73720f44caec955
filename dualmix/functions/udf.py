"""User-defined functions where expressions fall short, and table functions for SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dualmix.operators.mixtures import Model, item_vectors, query_vectors
from dualmix.operators.topk import Index, best_of

#: Entries that a table function's index may hold; it travels with the function.
INDEX_LIMIT = 20_000_000


@F.pandas_udf(T.DoubleType())
def dot_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series(np.einsum("ij,ij->i", np.stack(a), np.stack(b)) if len(a) else [], dtype=float)


@F.pandas_udf(T.DoubleType())
def entropy_agg(c: pd.Series) -> float:
    p = c[c > 0] / c.sum()
    return float(-(p * np.log(p)).sum())


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def vec_sum_agg(v: pd.Series) -> list[float]:
    return np.sum(np.stack(v), 0).tolist()


def register(spark: SparkSession, model: Model, name: str = "recommend") -> None:
    """Views of a model's tables, and a table function ``recommend(qvec, k)`` that searches the items that can be among the k best.

    The function carries the model's item vectors, so they must be few; larger models go through ``topk``.
    """
    model.users.createOrReplaceTempView("user_params")
    model.items.createOrReplaceTempView("item_params")
    model.context.createOrReplaceTempView("context_params")
    rows = item_vectors(model)
    size = rows.count() * (model.params.spec.k1 + model.params.spec.k2)
    if model.kind != "ctm" or size > INDEX_LIMIT:
        raise ValueError("a table function serves topic-context models of a bounded size; use topk")
    got = rows.toArrow()
    vectors = got["ivec"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(got.num_rows, -1)
    ids = got["v"].to_numpy()

    @F.udtf(returnType="rank int, v long, score double")
    class Recommend:
        def __init__(self):
            self.index = Index(ids, vectors)

        def eval(self, qvec: list, k: int):
            yield from best_of(self.index, np.array(qvec, float), k)

    spark.udtf.register(name, Recommend)


def query_view(model: Model, queries, name: str = "queries") -> None:
    """A view of query vectors, dealt to all cores: a table function's calls stay in the partition of their row."""
    vectors = query_vectors(model, queries)
    vectors.repartition(4 * int(vectors.sparkSession.sparkContext.defaultParallelism), "qid").createOrReplaceTempView(name)

"""Functions for SQL users: similarity kernels and table functions, registered under fixed names."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..session import ship
from . import similarity


@udtf(returnType="gram string, place int")
class Kgrams:
    """kgrams(text, k): the runs of k characters with their first places."""

    def eval(self, text: str, k: int):
        seen = set()
        for i in range(max(0, len(text or "") - k + 1)):
            g = text[i : i + k].lower()
            if g not in seen:
                seen.add(g)
                yield g, i


@udtf(returnType="src long, dst long")
class CandidatePairs:
    """candidate_pairs(ids): the pairs of a block's ids, each once; for blocks of a bounded size."""

    def eval(self, ids: list):
        ids = sorted(set(ids or []))
        for i, a in enumerate(ids):
            for b in ids[i + 1 :]:
                yield a, b


def register(spark: SparkSession) -> None:
    """jaro_winkler(a, b), monge_elkan_jw(a, b), pair_count(n), kgrams and candidate_pairs for SQL."""
    ship(spark)
    spark.udf.register("jaro_winkler", similarity.jaro_winkler())

    @pandas_udf("double")
    def monge_elkan_jw(a, b):
        import pandas as pd

        def one(x, y):
            x, y = (x or "").split(), (y or "").split()
            if not x or not y:
                return 0.0
            return sum(max(similarity.jaro_winkler_value(p, q) for q in y) for p in x) / len(x)

        return pd.Series([one(x, y) for x, y in zip(a, b)])

    spark.udf.register("monge_elkan_jw", monge_elkan_jw)

    @pandas_udf("long")
    def pair_count(n):
        return n * (n - 1) // 2

    spark.udf.register("pair_count", pair_count)
    spark.udtf.register("kgrams", Kgrams)
    spark.udtf.register("candidate_pairs", CandidatePairs)

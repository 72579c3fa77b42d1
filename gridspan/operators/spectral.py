"""Uses of eigenpairs: bipartite search, clusters, anomalies, commute times."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .eigen import EigenResult


def bipartite_split(entries: DataFrame, result: EigenResult, k: int = 0) -> DataFrame:
    """nonzeros, those whose ends have opposite signs in vector k, and their share: 1 where value 2 is met."""
    sign = result.vectors.select("i", F.signum(F.get("u", F.lit(k))).alias("s"))
    met = entries.select("i", "j").join(sign, "i").join(sign.select(F.col("i").alias("j"), F.col("s").alias("t")), "j").where("s <> 0 and t <> 0")
    return met.agg(F.count(F.lit(1)).alias("nnz"), F.count_if(F.expr("s <> t")).alias("across")).select("nnz", "across", (F.col("across") / F.nullif("nnz", F.lit(0))).alias("share"))


def spectral_clusters(result: EigenResult, clusters: int, seed: int = 1) -> DataFrame:
    """i, cluster: k-means over rows of the vectors, scaled to unit length."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    size = F.sqrt(F.aggregate("u", F.lit(0.0), lambda a, x: a + x * x))
    rows = result.vectors.select("i", array_to_vector(F.transform("u", lambda x: x / F.greatest(size, F.lit(1e-12)))).alias("features"))
    return KMeans(k=clusters, seed=seed).fit(rows).transform(rows).select("i", F.col("prediction").alias("cluster"))


def spectral_anomaly(result: EigenResult) -> DataFrame:
    """i, score: row norm of the vectors; a vertex that carries much of few of them stands out."""
    return result.vectors.select("i", F.sqrt(F.aggregate("u", F.lit(0.0), lambda a, x: a + x * x)).alias("score"))


def commute_time(result: EigenResult, degrees: DataFrame, pairs: DataFrame, total_degree: float) -> DataFrame:
    """i, j, time: from the pairs of the normalised Laplacian that are given (0 left out); exact with all of them."""
    terms = [(k, float(v)) for k, v in enumerate(result.values.tolist()) if v > 1e-9]
    a = result.vectors.join(degrees, "i").select("i", F.transform("u", lambda x: x / F.sqrt(F.col("nnz"))).alias("a"))
    met = pairs.join(a, "i").join(a.select(F.col("i").alias("j"), F.col("a").alias("b")), "j")
    total = sum((F.lit(1 / v) * F.pow(F.get("a", F.lit(k)) - F.get("b", F.lit(k)), 2) for k, v in terms), F.lit(0.0))
    return met.select("i", "j", (F.lit(total_degree) * total).alias("time"))

"""Buckets by clustering presence vectors, for contrast: nothing in it holds the sizes of buckets."""

from __future__ import annotations

from pyspark.ml.clustering import KMeans
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structpack.functions.presence import WORD
from structpack.nodes import SchemaNodes


def kmeans(counts: DataFrame, nodes: SchemaNodes, k: int, seed: int = 42) -> DataFrame:
    """(w0.., n, bucket): each distinct vector's cluster, vectors weighing as much as they have rows."""
    bits = [F.shiftright(F.col(f"w{i // WORD}"), i % WORD).bitwiseAND(F.lit(1)).cast("double") for i in range(len(nodes.optional))]
    points = counts.withColumn("features", array_to_vector(F.array(*bits))).withColumn("weight", F.col("n").cast("double"))
    model = KMeans(k=k, seed=seed, weightCol="weight", predictionCol="bucket", maxIter=10).fit(points)
    return model.transform(points).drop("features", "weight")

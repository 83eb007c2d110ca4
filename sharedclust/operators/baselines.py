"""Spark's own k-means, as a library baseline."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame


def spark_mllib(points: DataFrame, attributes, centroids: np.ndarray, iterations: int) -> np.ndarray:
    """Centroids of the library's Lloyd iterations from given ones. It needs an RDD of vectors."""
    from pyspark.mllib.clustering import KMeans, KMeansModel
    from pyspark.mllib.linalg import Vectors

    vectors = points.select(*attributes).rdd.map(lambda r: Vectors.dense([float(v) for v in r])).cache()
    start = KMeansModel([Vectors.dense(list(map(float, c))) for c in centroids])
    model = KMeans.train(vectors, len(centroids), maxIterations=iterations, initialModel=start, epsilon=0.0)
    vectors.unpersist()
    return np.array([c for c in model.clusterCenters])


def spark_ml(points: DataFrame, attributes, k: int, iterations: int = 20, seed: int = 0) -> np.ndarray:
    """Centroids of the library with its own oversampling seeds."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    rows = VectorAssembler(inputCols=list(attributes), outputCol="v").transform(points).select("v")
    return np.array(KMeans(featuresCol="v", k=k, maxIter=iterations, seed=seed).fit(rows).clusterCenters())

"""Graphlet features of many small graphs, their kernel, and classification."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.functions.local import binom3
from bicount.operators import exact
from bicount.operators.graph import BipartiteGraph, prepare
from bicount.operators.sampling import METHODS, median_of_means

FEATURES = ["f_butterfly", "f_path3", "f_star_l", "f_star_r"]


def graphlet_features(g: BipartiteGraph, mode: str = "exact", t: int = 500, c: int = 1, seed: int = 42) -> DataFrame:
    """One row per graph key; ``approx`` estimates every count from t draws a run of pairs and of edges.

    A star of either side is found from a uniform edge at its centre: m / d x C(d, 3).
    """
    if mode == "exact":
        return exact.graphlets(g)
    g = prepare(g)
    key = list(g.by)
    bf = median_of_means(METHODS["degree_pair"](g, t, c, seed), g.by).withColumnRenamed("estimate", "f_butterfly")
    edges = METHODS["edge_three_paths"](g, t, c, seed + 1)
    star = lambda d: F.avg(binom3(d) / F.col(d) * F.col("m"))
    runs = edges.groupBy(*key, "rep").agg(F.avg("est").alias("f_path3"), star("d_u").alias("f_star_l"), star("d_r").alias("f_star_r"))
    rest = runs.groupBy(*key).agg(*[F.median(x).alias(x) for x in FEATURES[1:]])
    out = rest.join(bf, key, "left") if key else rest.crossJoin(bf)  # one row each
    return out.select(*key, *[F.coalesce(x, F.lit(0.0)).cast("double").alias(x) for x in FEATURES])


def normalised(features: DataFrame) -> DataFrame:
    """Log frequencies scaled to unit length."""
    logs = [F.log1p(F.col(c)).alias(c) for c in FEATURES]
    rest = [c for c in features.columns if c not in FEATURES]
    df = features.select(*rest, *logs)
    norm = F.sqrt(sum((F.col(c) * F.col(c) for c in FEATURES[1:]), F.col(FEATURES[0]) * F.col(FEATURES[0])))
    return df.withColumn("_n", norm).select(*rest, *[F.when(F.col("_n") > 0, F.col(c) / F.col("_n")).otherwise(0.0).alias(c) for c in FEATURES])


def graphlet_kernel(features: DataFrame, key: str, kind: str = "cosine", gamma: float = 1.0) -> DataFrame:
    """(a, b, k) of every unordered pair of graphs; the number of graphs is small. ``kind``: cosine, linear or rbf."""
    n = features if kind == "linear" else normalised(features)
    a, b = n.select(F.col(key).alias("a"), *[F.col(c).alias(f"a_{c}") for c in FEATURES]), n.select(F.col(key).alias("b"), *[F.col(c).alias(f"b_{c}") for c in FEATURES])
    pairs = a.join(b, F.col("a") <= F.col("b"))
    dot = sum((F.col(f"a_{c}") * F.col(f"b_{c}") for c in FEATURES[1:]), F.col(f"a_{FEATURES[0]}") * F.col(f"b_{FEATURES[0]}"))
    far = sum(((F.col(f"a_{c}") - F.col(f"b_{c}")) ** 2 for c in FEATURES[1:]), (F.col(f"a_{FEATURES[0]}") - F.col(f"b_{FEATURES[0]}")) ** 2)
    return pairs.select("a", "b", (F.exp(-gamma * far) if kind == "rbf" else dot).alias("k"))


def classify(features: DataFrame, label: str, seed: int = 42) -> DataFrame:
    """(classifier, f1) of a margin classifier and of boosted or bagged trees on held-out graphs."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import GBTClassifier, LinearSVC, OneVsRest, RandomForestClassifier
    from pyspark.ml.evaluation import MulticlassClassificationEvaluator
    from pyspark.ml.feature import StandardScaler, StringIndexer, VectorAssembler

    df = normalised(features).withColumn("_fold", F.pmod(F.xxhash64(*[c for c in features.columns if c not in FEATURES]), F.lit(4)))
    pre = [StringIndexer(inputCol=label, outputCol="y"), VectorAssembler(inputCols=FEATURES, outputCol="raw"), StandardScaler(inputCol="raw", outputCol="x", withMean=True)]
    two = df.select(label).distinct().count() <= 2
    models = {"margin": OneVsRest(classifier=LinearSVC(maxIter=30, featuresCol="x"), labelCol="y", featuresCol="x"), "trees": GBTClassifier(labelCol="y", featuresCol="x", maxIter=10, seed=seed) if two else RandomForestClassifier(labelCol="y", featuresCol="x", seed=seed)}
    out = []
    for name, model in models.items():
        fitted = Pipeline(stages=[*pre, model]).fit(df.where("_fold <> 0"))
        score = MulticlassClassificationEvaluator(labelCol="y", metricName="f1").evaluate(fitted.transform(df.where("_fold = 0")))
        out.append((name, float(score)))
    return features.sparkSession.createDataFrame(out, "classifier string, f1 double")

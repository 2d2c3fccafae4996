"""Downstream models and the loss they have on held-out folds."""

from __future__ import annotations

from pyspark.ml.classification import GBTClassifier, LogisticRegression, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.regression import GBTRegressor, GeneralizedLinearRegression, LinearRegression, RandomForestRegressor
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SEED = 42


def fold(key: Column, n: int) -> Column:
    """A fold number from a hash of the row's key: the same in every run and for every method."""
    return F.pmod(F.xxhash64(F.lit(SEED), key), F.lit(n))


def fit_downstream(kind: str, task: str, target: str):
    """A Spark estimator by name: forest, extra (forest on random subsets, for extra trees), boost, linear, gamma, logistic."""
    args = {"labelCol": target, "featuresCol": "__x"}
    if task == "regression":
        return {
            "forest": lambda: RandomForestRegressor(numTrees=20, maxDepth=8, seed=SEED, **args),
            "extra": lambda: RandomForestRegressor(numTrees=40, maxDepth=8, featureSubsetStrategy="sqrt", subsamplingRate=0.7, seed=SEED, **args),
            "boost": lambda: GBTRegressor(maxIter=20, maxDepth=4, seed=SEED, **args),
            "linear": lambda: LinearRegression(regParam=1e-6, solver="normal", **args),
            "gamma": lambda: GeneralizedLinearRegression(family="gamma", link="log", maxIter=25, regParam=1e-3, **args),
        }[kind]()
    return {
        "forest": lambda: RandomForestClassifier(numTrees=20, maxDepth=8, seed=SEED, **args),
        "extra": lambda: RandomForestClassifier(numTrees=40, maxDepth=8, featureSubsetStrategy="sqrt", subsamplingRate=0.7, seed=SEED, **args),
        "boost": lambda: GBTClassifier(maxIter=20, maxDepth=4, seed=SEED, **args),
        "logistic": lambda: LogisticRegression(regParam=1e-3, **args),
        "linear": lambda: LogisticRegression(regParam=1e-3, **args),
    }[kind]()


def predictions(df: DataFrame, key: str, target: str, cols: list[str], task: str, kind: str = "forest", folds: int = 5) -> DataFrame:
    """(fold, label, prediction) on held-out folds; missing features are 0. Without columns: the training mean or mode."""
    d = df.withColumn("__fold", fold(F.col(key), folds)).withColumn(target, F.col(target).cast("double")).fillna(0.0, subset=cols or None)
    out = None
    for i in range(folds):
        train, test = d.where(F.col("__fold") != i), d.where(F.col("__fold") == i)
        if cols:
            v = VectorAssembler(inputCols=cols, outputCol="__x", handleInvalid="keep")
            model = fit_downstream(kind, task, target).fit(v.transform(train))
            p = model.transform(v.transform(test))
        else:
            agg = F.avg(target) if task == "regression" else F.mode(target)
            p = test.withColumn("prediction", F.lit(train.agg(agg.alias("a")).first()["a"]))
        p = p.select(F.lit(i).alias("fold"), F.col(target).alias("label"), "prediction")
        out = p if out is None else out.unionByName(p)
    return out


def cv_loss(df: DataFrame, spec, cols: list[str], kind: str = "forest", folds: int = 3) -> float:
    """RMSE, or 1 - weighted F1, over held-out folds."""
    from lakegram import evaluate

    p = predictions(df, spec.key, spec.target, cols, spec.task, kind, folds)
    if spec.task == "regression":
        return evaluate.rmse(p).first()["rmse"]
    return 1 - evaluate.f1(p).first()["f1"]

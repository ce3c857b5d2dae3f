"""Predictors to compare with, all on one concatenated vector of the flattened features."""

from __future__ import annotations

from pyspark.ml.classification import DecisionTreeClassifier, LogisticRegression, MultilayerPerceptronClassifier
from pyspark.ml.feature import Interaction, VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offmeter.model import Config
from offmeter.operators.sgd import calibrated, fit_multi

KINDS = ("lr", "sgd", "dt", "mlp", "sensor", "majority")


def concatenated(units: DataFrame, config: Config) -> DataFrame:
    """Adds vector: feature k of slot h at k * slots + h, null features as 0; built by the JVM's transformers."""
    own = units.where("slot is not null")
    names = {f: f"value{k}__" for k, f in enumerate(config.features)}
    at = [f"at{h}__" for h in range(config.slots)]
    own = own.withColumns({c: (F.col("slot") == h).cast("double") for h, c in enumerate(at)} | {v: F.coalesce(F.col(f).cast("double"), F.lit(0.0)) for f, v in names.items()})
    own = VectorAssembler(inputCols=at, outputCol="at__").transform(own).drop(*at)
    for v in names.values():
        own = Interaction(inputCols=[v, "at__"], outputCol=f"{v}flat").transform(own)
    own = VectorAssembler(inputCols=[f"{v}flat" for v in names.values()], outputCol="vector").transform(own)
    return own.drop("at__", *names.values(), *[f"{v}flat" for v in names.values()])


def balanced(labelled: DataFrame, seed: int = 13) -> DataFrame:
    """All occupied rows and as many vacant ones in expectation."""
    c = labelled.agg(F.count_if(F.col("label") == 1).alias("o"), F.count_if(F.col("label") == 0).alias("v")).first()
    return labelled.sampleBy("label", {1: 1.0, 0: min(1.0, c["o"] / max(1, c["v"]))}, seed)


def baseline(kind: str, train: DataFrame, test: DataFrame, config: Config, balance: bool = True, hidden: int = 16) -> DataFrame:
    """test with likelihood and detected by lr, sgd, dt, mlp, sensor (the seat bit) or majority (the commoner label)."""
    if kind == "sensor":
        return test.withColumn("likelihood", F.col("occupied_share")).withColumn("detected", F.col("likelihood") >= config.label_min)
    if kind == "majority":
        rate = train.agg(F.avg("label").alias("p")).first()["p"] or 0.0
        return test.withColumn("likelihood", F.lit(float(rate))).withColumn("detected", F.lit(rate >= 0.5))
    own = balanced(train, config.seed) if balance else train
    if kind == "sgd":
        w, b = fit_multi(own, config.sgd, config.features, config.slots)
        score = F.lit(float(b))
        for k, f in enumerate(config.features):
            score = score + F.element_at(F.lit(w[k].tolist()), F.col("slot").cast("int") + 1) * F.coalesce(F.col(f), F.lit(0.0))
        return test.withColumn("likelihood", calibrated(score, config.sgd.loss, config.sgd.calibrate)).withColumn("detected", F.col("likelihood") >= config.lam)
    size = len(config.features) * config.slots
    makers = {
        "lr": lambda: LogisticRegression(featuresCol="vector", labelCol="label", regParam=1e-4, maxIter=30),
        "dt": lambda: DecisionTreeClassifier(featuresCol="vector", labelCol="label", maxDepth=6, seed=config.seed),
        "mlp": lambda: MultilayerPerceptronClassifier(featuresCol="vector", labelCol="label", layers=[size, hidden, 2], maxIter=30, seed=config.seed),
    }
    if kind not in makers:
        raise ValueError(f"kind must be one of {KINDS}")
    model = makers[kind]().fit(concatenated(own, config).select("vector", F.col("label").cast("double").alias("label")))
    scored = model.transform(concatenated(test, config).withColumn("label", F.col("label").cast("double")))
    return scored.withColumn("likelihood", F.element_at(vector_to_array("probability"), 2)).withColumn("detected", F.col("likelihood") >= config.lam).drop("vector", "probability", "rawPrediction", "prediction")

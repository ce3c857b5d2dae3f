"""One linear model for each flattened feature.  Only a row's own slot is non-zero, so its score is w[slot] * f + b."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offmeter.functions.geo import logistic
from offmeter.model import SgdConfig
from offmeter.sources.tables import cut

MODEL = "round int, feature string, slot int, weight double, bias double"


def to_long(rows: DataFrame, features: tuple[str, ...], keep: tuple[str, ...]) -> DataFrame:
    """keep..., slot, feature, f: one row for each feature that isn't null."""
    pairs = F.explode(F.array(*[F.struct(F.lit(n).alias("feature"), F.col(n).cast("double").alias("f")) for n in features])).alias("p")
    return rows.select(*keep, F.col("slot").cast("int").alias("slot"), pairs).select(*keep, "slot", "p.*").where("f is not null and slot is not null")


def derivative(loss: str, z: np.ndarray | float, y: np.ndarray | float):
    """d loss / d z for labels 0 and 1."""
    s = 2 * y - 1
    if loss == "log":
        return 1 / (1 + np.exp(-np.clip(z, -35, 35))) - y
    if loss == "hinge":
        return np.where(s * z < 1, -s, 0.0)
    if loss == "modified_huber":
        return np.where(s * z >= 1, 0.0, np.where(s * z >= -1, -2 * s * (1 - s * z), -4.0 * s))
    raise ValueError("loss must be log, hinge or modified_huber")


def sgd(f: np.ndarray, slot: np.ndarray, y: np.ndarray, config: SgdConfig, slots: int) -> tuple[np.ndarray, float]:
    """Mini-batch descent with a falling rate.  A row's step is divided by 1 + f squared, so that no value, however large, throws the weights."""
    w, b, n, t = np.zeros(slots), 0.0, len(f), 0
    rng = np.random.default_rng(config.seed)
    for _ in range(config.epochs):
        order = rng.permutation(n)
        for at in range(0, n, config.batch):
            k = order[at : at + config.batch]
            rate = config.rate / (1 + config.rate * 0.01 * t)
            h, x = slot[k], f[k]
            g = derivative(config.loss, w[h] * x + b, y[k]) / (1 + x * x)
            w -= rate * np.bincount(h, weights=g * x, minlength=slots) + rate * config.l2 * w
            b -= rate * float(g.sum())
            t += 1
    return w, b


def fit_grouped(long: DataFrame, config: SgdConfig, slots: int) -> DataFrame:
    """A model for each (round, feature) of rows (round, feature, slot, f, label); a group is one pair of piles and one task."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["label", "slot", "f"])
        w, b = sgd(pdf["f"].to_numpy(), pdf["slot"].to_numpy(), pdf["label"].to_numpy(np.float64), config, slots)
        return pd.DataFrame({"round": np.int32(pdf["round"].iloc[0]), "feature": pdf["feature"].iloc[0], "slot": np.arange(slots, dtype=np.int32), "weight": w, "bias": b})

    return long.select("round", "feature", "slot", "f", "label").groupBy("round", "feature").applyInPandas(solve, MODEL)


def slope(loss: str, z: Column, y: Column) -> Column:
    """d loss / d z for labels 0 and 1, as an expression."""
    s = 2 * y - 1
    if loss == "log":
        return logistic(z) - y
    if loss == "hinge":
        return F.when(s * z < 1, -s).otherwise(0.0)
    if loss == "modified_huber":
        return F.when(s * z >= 1, F.lit(0.0)).when(s * z >= -1, -2 * s * (1 - s * z)).otherwise(-4.0 * s)
    raise ValueError("loss must be log, hinge or modified_huber")


def gradient(long: DataFrame, weights: DataFrame | None = None, by: tuple[str, ...] = ("feature",), loss: str = "log", damped: bool = False) -> DataFrame:
    """Gradient sums of each (by, slot) and the bias part: one aggregate of few rows.  damped divides a row's part by 1 + f squared."""
    if weights is None:
        scored = long.withColumn("z", F.lit(0.0))
    else:
        scored = long.join(F.broadcast(weights.select(*by, "slot", "weight", "bias")), [*by, "slot"], "left").withColumn("z", F.coalesce(F.col("weight") * F.col("f") + F.col("bias"), F.lit(0.0)))
    error = slope(loss, F.col("z"), F.col("label").cast("double"))
    if damped:
        error = error / (1 + F.col("f") * F.col("f"))
    curve = 1 / (1 + F.col("f") * F.col("f")) if damped else F.lit(1.0)
    return scored.groupBy(*by, "slot").agg(F.count("*").alias("n"), F.sum(error * F.col("f")).alias("g_weight"), F.sum(error).alias("g_bias"), F.sum(curve * F.col("f") * F.col("f")).alias("h_weight"), F.sum(curve).alias("h_bias"))


def one_step(long: DataFrame, rate: float = 1.0) -> DataFrame:
    """Weights after one full-batch step from zero: feature, slot, weight."""
    g = gradient(long)
    total = g.groupBy("feature").agg(F.sum("n").alias("all"))
    return g.join(F.broadcast(total), "feature").select("feature", "slot", (F.lit(-rate) * F.col("g_weight") / F.col("all")).alias("weight"))


def fit_aggregate(long: DataFrame, config: SgdConfig, slots: int, steps: int = 25, fraction: float | None = None) -> DataFrame:
    """Models of all rounds and features at once, for rows of any number: a step is one aggregate of rounds x features x slots rows.

    Each weight moves against its gradient over its curvature (of the quadratic that bounds the log loss), the bias likewise.
    With `fraction` a step looks at a random share of the rows (mini-batches).
    """
    spark, by = long.sparkSession, ("round", "feature")
    if "round" not in long.columns:
        long = long.withColumn("round", F.lit(0))
    long = cut(long.select("round", "feature", "slot", "f", "label"))
    w: dict[tuple, tuple[np.ndarray, float]] = {(r["round"], r["feature"]): (np.zeros(slots), 0.0) for r in long.select(*by).distinct().collect()}
    bound = {"log": 0.25, "hinge": 1.0, "modified_huber": 2.0}[config.loss]
    schema = "round int, feature string, slot int, weight double, bias double"
    table = lambda: spark.createDataFrame([(*k, h, float(x[h]), float(b)) for k, (x, b) in sorted(w.items()) for h in range(slots)], schema)
    for step in range(steps if w else 0):
        rows = long if fraction is None else long.sample(fraction, config.seed + step)
        sums: dict[tuple, list] = {}
        for r in gradient(rows, table() if step else None, by, config.loss, True).collect():  # rounds x features x slots rows
            sums.setdefault((r["round"], r["feature"]), []).append(r)
        for key, found in sums.items():
            x, b = w[key]
            x = x.copy()
            for r in found:
                x[r["slot"]] -= (r["g_weight"] + config.l2 * r["n"] * x[r["slot"]]) / (2 * bound * r["h_weight"] + config.l2 * r["n"] + 1e-9)
            w[key] = x, b - sum(r["g_bias"] for r in found) / (2 * bound * sum(r["h_bias"] for r in found) + 1e-9)
    return table() if w else spark.createDataFrame([], schema)


def fit(long: DataFrame, config: SgdConfig, slots: int) -> DataFrame:
    """By the engine of the settings; 'auto' counts the rows of the largest (round, feature) first."""
    engine = config.engine
    if engine == "auto":
        most = long.groupBy("round", "feature").count().agg(F.max("count")).first()[0] or 0
        engine = "grouped" if most <= config.group_rows else "aggregate"
    if engine not in ("grouped", "aggregate"):
        raise ValueError("engine must be auto, grouped or aggregate")
    return fit_grouped(long, config, slots) if engine == "grouped" else fit_aggregate(long, config, slots)


def fit_multi(rows: DataFrame, config: SgdConfig, features: tuple[str, ...], slots: int, steps: int = 25) -> tuple[np.ndarray, float]:
    """One linear model over all flattened features (weights by feature and slot): each step is one aggregate by slot."""
    rows = cut(rows.where("slot is not null").select(F.col("slot").cast("int").alias("slot"), F.col("label").cast("double").alias("label"), *[F.coalesce(F.col(f).cast("double"), F.lit(0.0)).alias(f"f{k}") for k, f in enumerate(features)]))
    names, bound = [f"f{k}" for k in range(len(features))], {"log": 0.25, "hinge": 1.0, "modified_huber": 2.0}[config.loss]
    w, b = np.zeros((len(features), slots)), 0.0
    size = 1 + sum((F.col(n) * F.col(n) for n in names[1:]), F.col(names[0]) * F.col(names[0]))
    for _ in range(steps):
        z = F.lit(float(b))
        for k, n in enumerate(names):
            z = z + F.element_at(F.lit(w[k].tolist()), F.col("slot") + 1) * F.col(n)
        error = slope(config.loss, z, F.col("label")) / size
        sums = [x for n in names for x in (F.sum(error * F.col(n)).alias(f"g_{n}"), F.sum(F.col(n) * F.col(n) / size).alias(f"h_{n}"))]
        found = rows.groupBy("slot").agg(F.sum(error).alias("g"), F.sum(1 / size).alias("h"), F.count("*").alias("c"), *sums).collect()  # a row a slot
        for r in found:
            for k, n in enumerate(names):
                w[k, r["slot"]] -= (r[f"g_{n}"] + config.l2 * r["c"] * w[k, r["slot"]]) / (bound * (len(names) + 1) * r[f"h_{n}"] + config.l2 * r["c"] + 1e-9)
        if found:
            b -= sum(r["g"] for r in found) / (bound * (len(names) + 1) * sum(r["h"] for r in found) + 1e-9)
    return w, b


def calibrated(z: Column, loss: str = "log", kind: str = "sigmoid", low: float = -1.0, high: float = 1.0) -> Column:
    """P(occupied) of a score: the logistic for log loss, else the logistic or a clipped straight line."""
    if loss == "log" or kind == "sigmoid":
        return logistic(z)
    if kind != "minmax":
        raise ValueError("calibrate must be sigmoid or minmax")
    return F.greatest(F.lit(0.0), F.least(F.lit(1.0), (z - low) / (high - low)))

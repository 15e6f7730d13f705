"""Step 4b: models trained on weak labels, applied to every candidate."""

from __future__ import annotations

from pyspark.ml.classification import GBTClassifier, LogisticRegression, MultilayerPerceptronClassifier, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weavealign.operators.features import FEATURES, anova_f


class Discriminative:
    """lr, rf (the default), gbt or nn over the feature columns; weight: none, confidence or balanced (nn takes none)."""

    def __init__(self, model: str = "rf", features: list[str] = FEATURES, weight: str = "none", seed: int = 1, hidden: tuple[int, ...] = (256, 256, 256), iters: int = 50):
        self.kind, self.features, self.weight, self.seed, self.hidden, self.iters = model, features, weight, seed, hidden, iters

    def _vectors(self, rows: DataFrame) -> DataFrame:
        return VectorAssembler(inputCols=self.features, outputCol="__x", handleInvalid="keep").transform(rows.fillna(1.0, self.features))

    def fit(self, train: DataFrame, y: str = "y_train") -> Discriminative:
        two = {"ml_attr": {"type": "nominal", "name": "__y", "vals": ["0", "1"]}}  # there are two classes, even where a part has rows of one
        rows = self._vectors(train.withColumn("__y", F.col(y).cast("double").alias("__y", metadata=two)))
        extra = {}
        if self.weight == "confidence":
            rows = rows.withColumn("__w", F.greatest("p_train", 1 - F.col("p_train")))
        elif self.weight == "balanced":
            n = {r[0]: r[1] for r in rows.groupBy("__y").count().collect()}
            rows = rows.withColumn("__w", F.when(F.col("__y") == 1, sum(n.values()) / 2 / max(1, n.get(1.0, 0))).otherwise(sum(n.values()) / 2 / max(1, n.get(0.0, 0))))
        if self.weight != "none" and self.kind != "nn":
            extra = {"weightCol": "__w"}
        common = {"featuresCol": "__x", "labelCol": "__y", "probabilityCol": "__p", "rawPredictionCol": "__r", "predictionCol": "__c"}
        made = {
            "lr": lambda: LogisticRegression(maxIter=self.iters, regParam=1e-3, **common, **extra),
            "rf": lambda: RandomForestClassifier(numTrees=50, maxDepth=8, seed=self.seed, **common, **extra),
            "gbt": lambda: GBTClassifier(maxIter=20, maxDepth=4, seed=self.seed, featuresCol="__x", labelCol="__y", predictionCol="__c", **extra),
            "nn": lambda: MultilayerPerceptronClassifier(layers=[len(self.features), *self.hidden, 2], seed=self.seed, maxIter=self.iters, **common),
        }[self.kind]()
        if self.kind == "nn":  # computing, not reading: a small table would keep one core busy
            rows = rows.repartition(rows.sparkSession.sparkContext.defaultParallelism)
        self.model = made.fit(rows)
        return self

    def predict(self, rows: DataFrame) -> DataFrame:
        """rows with p_dm."""
        p = "probability" if self.kind == "gbt" else "__p"
        out = self.model.transform(self._vectors(rows))
        return out.withColumn("p_dm", vector_to_array(p)[1]).select(*rows.columns, "p_dm")


def bagged(train: DataFrame, rows: DataFrame, n: int, share: float = 0.8, model: str = "rf", y: str = "y_train") -> DataFrame:
    """rows with p_dm, the mean over n models, each trained on its own hash sample of the labelled pairs."""
    from weavealign.functions.text import hash31

    out, names = rows, []
    for k in range(n):
        part = train.where(hash31(F.concat_ws("|", F.lit(k), "src_id", "tgt_id")) % 1000 < int(1000 * share))
        out = Discriminative(model, seed=k).fit(part, y).predict(out).withColumnRenamed("p_dm", f"__p{k}")
        names.append(f"__p{k}")
    total = sum((F.col(c) for c in names), F.lit(0.0))
    return out.withColumn("p_dm", total / n).drop(*names)


def gaussian_bayes(train: DataFrame, rows: DataFrame, features: list[str], y: str = "y_train", least: float = 1e-3) -> DataFrame:
    """Gaussian naive Bayes in plain aggregates: one pass over train, one projection over rows; no iteration, no seed."""
    aggs = [F.count_if(F.col(y) == c).cast("double").alias(f"n{c}") for c in (0, 1)]
    for c in (0, 1):
        for f in features:
            v = F.when(F.col(y) == c, F.col(f))
            aggs += [F.avg(v).alias(f"m{c}_{f}"), (F.avg(v * v) - F.avg(v) * F.avg(v)).alias(f"v{c}_{f}")]
    wide = rows.crossJoin(F.broadcast(train.agg(*aggs)))  # one row of parameters
    logp = []
    for c in (0, 1):
        s = F.log((F.col(f"n{c}") + 1) / (F.col("n0") + F.col("n1") + 2))
        for f in features:
            var = F.greatest(F.coalesce(f"v{c}_{f}", F.lit(1.0)), F.lit(least))
            d = F.col(f) - F.coalesce(f"m{c}_{f}", F.lit(0.0))
            s = s - F.log(var) / 2 - d * d / (2 * var)
        logp.append(s)
    return wide.withColumn("p_dm", 1 / (1 + F.exp(F.least(F.lit(700.0), logp[0] - logp[1])))).select(*rows.columns, "p_dm")


def elimination_order(train: DataFrame, y: str = "y_train", features: list[str] = FEATURES) -> list[str]:
    """Features from the first to drop to the last to stay, by F value."""
    f = {r["feature"]: r["f_value"] or 0.0 for r in anova_f(train, y, features).collect()}
    return sorted(features, key=lambda c: (f.get(c, 0.0), c))


def recursive_elimination(train: DataFrame, valid: DataFrame, y: str = "y_train", least: int = 3, model: str = "lr") -> list[str]:
    """Drop the weakest feature, refit, keep the subset that does best on held-out weak labels."""
    order, best, at = elimination_order(train, y), None, -1.0
    for k in range(0, len(order) - least + 1, 2):
        keep = sorted(order[k:])
        p = Discriminative(model, keep).fit(train, y).predict(valid)
        hit = p.agg(F.avg(((F.col("p_dm") >= 0.5).cast("int") == F.col(y)).cast("double"))).first()[0] or 0.0
        if hit >= at:
            best, at = keep, hit
    return best

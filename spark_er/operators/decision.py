"""From similarity values to matches: a weighted threshold, or a learned classifier."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import DecisionTreeClassifier, GBTClassifier, LinearSVC, LogisticRegression, NaiveBayes, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.plans.registry import component


def _sum(cols: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a + b, cols)


@component("classifier", "threshold")
@dataclass(frozen=True)
class ThresholdClassifier:
    """Weighted mean of similarities above a threshold.

    ``missing``: a missing similarity counts 0 ('zero') or leaves the mean ('renormalise'). ``bounded`` tests, from
    the first metric on, whether the rest can still reach the threshold, so list cheap metrics first.
    """

    weights: dict[str, float]
    threshold: float
    inclusive: bool = False
    missing: str = "zero"

    def combined(self) -> Column:
        if self.missing not in ("zero", "renormalise"):
            raise ValueError(f"missing is {self.missing!r}")
        sims = {n: F.col(f"sim_{n}") for n in self.weights}
        top = _sum([F.coalesce(s, F.lit(0.0)) * self.weights[n] for n, s in sims.items()])
        if self.missing == "zero":
            return top / sum(self.weights.values())
        return F.try_divide(top, _sum([F.when(s.isNotNull(), F.lit(float(self.weights[n]))).otherwise(0.0) for n, s in sims.items()]))

    def passes(self, value: Column) -> Column:
        return value >= self.threshold if self.inclusive else value > self.threshold

    def apply(self, pairs: DataFrame, *, bounded: bool = False) -> DataFrame:
        """Matching pairs with their ``score``."""
        if bounded and self.missing == "zero":
            total, done, left = sum(self.weights.values()), F.lit(0.0), sum(self.weights.values())
            for n, w in self.weights.items():
                done, left = done + F.coalesce(F.col(f"sim_{n}"), F.lit(0.0)) * w, left - w
                pairs = pairs.where(self.passes((done + left) / total + 1e-12))
        return pairs.withColumn("score", self.combined()).where(self.passes(F.col("score")))


LEARNERS = {"tree": DecisionTreeClassifier, "svm": LinearSVC, "logistic": LogisticRegression, "forest": RandomForestClassifier, "boosted": GBTClassifier, "bayes": NaiveBayes}
# these see a value only by its bin, one of 32
BINNED = {"tree", "forest", "boosted"}
# our option -> the learner's
OPTIONS = {"max_depth": "maxDepth", "min_leaf": "minInstancesPerNode", "reg": "regParam", "max_iter": "maxIter", "trees": "numTrees", "seed": "seed"}


def _vector(pairs: DataFrame, names: Sequence[str]) -> DataFrame:
    return pairs.withColumns({f"sim_{n}": F.coalesce(F.col(f"sim_{n}"), F.lit(0.0)).cast("double") for n in names})


def dealt_weights(rows: DataFrame, parts: int = 16) -> DataFrame:
    """Heavy rows as up to ``parts`` rows of equal weight: a forest's trees draw rows, and a draw shall not take all of many pairs or none."""
    n = F.least(F.lit(float(parts)), F.greatest(F.lit(1.0), F.ceil("weight").cast("double")))
    return rows.withColumn("weight", F.explode(F.array_repeat(F.col("weight") / n, n.cast("int"))))


@component("classifier", "learned")
@dataclass
class LearnedClassifier:
    """A classifier trained on labelled pairs; similarity values are its features.

    Spark ships the model with the task closures. The SVM is linear.
    """

    features: Sequence[str]
    learner: str = "tree"
    params: dict = field(default_factory=dict)
    model: PipelineModel | None = None

    def fit(self, training: DataFrame) -> LearnedClassifier:
        """``training`` has sim_<name> columns and label (0.0 or 1.0), and may have weight: the pairs that a row stands for."""
        if self.learner not in LEARNERS:
            raise ValueError(f"no learner {self.learner!r}; there are {sorted(LEARNERS)}")
        made = LEARNERS[self.learner](featuresCol="features", labelCol="label")
        for k, v in self.params.items():
            name = OPTIONS.get(k, k)
            if not made.hasParam(name):
                raise ValueError(f"{self.learner} has no option {k!r}")
            made.set(made.getParam(name), v)
        if "weight" in training.columns:
            if self.learner == "forest":
                training = dealt_weights(training)
            made.set(made.getParam("weightCol"), "weight")
        stages = [VectorAssembler(inputCols=[f"sim_{n}" for n in self.features], outputCol="features"), made]
        self.model = Pipeline(stages=stages).fit(_vector(training, self.features))
        return self

    def predict(self, pairs: DataFrame) -> DataFrame:
        if self.model is None:
            raise ValueError("the classifier is not trained")
        return self.model.transform(_vector(pairs, self.features)).drop("features", "rawPrediction", "probability")

    def apply(self, pairs: DataFrame) -> DataFrame:
        """Pairs that the model takes for matches."""
        return self.predict(pairs).where("prediction = 1.0")

    def save(self, path: str) -> None:
        self.model.write().overwrite().save(path)

    @classmethod
    def load(cls, features: Sequence[str], learner: str, path: str) -> LearnedClassifier:
        return cls(features, learner, model=PipelineModel.load(path))

    def report(self) -> list[tuple[str, float]]:
        """Features with the weight that the model gives them, strongest first."""
        made = self.model.stages[-1]
        if hasattr(made, "featureImportances"):
            values = made.featureImportances.toArray()
        elif hasattr(made, "coefficients"):
            values = made.coefficients.toArray()
        else:
            theta = made.theta.toArray()
            values = theta[1] - theta[0]
        return sorted(zip(self.features, map(float, values)), key=lambda x: (-abs(x[1]), x[0]))


def sample_training_pairs(candidates: DataFrame, reference: DataFrame, *, per_mille: int = 1000) -> DataFrame:
    """``left_id, right_id, label``: candidates labelled by the reference; a share of them, chosen by a hash of their ids."""
    ref = reference.select("left_id", "right_id").withColumn("label", F.lit(1.0))
    chosen = candidates.where(F.pmod(F.xxhash64("left_id", "right_id"), F.lit(1000)) < per_mille)
    return chosen.join(ref, ["left_id", "right_id"], "left").fillna(0.0, ["label"])


def entity_fold(eid: Column, folds: int) -> Column:
    return F.pmod(F.xxhash64(eid), F.lit(folds))


def split_by_entity(pairs: DataFrame, folds: int, fold: int) -> tuple[DataFrame, DataFrame]:
    """Pairs of entities outside the fold, to train on, and pairs inside it, to measure on.

    An entity is on one side only, so nothing of what is measured was seen in training; pairs across are left out. Two
    sources whose true partners have equal ids keep these together.
    """
    left, right = (entity_fold(F.col(c), folds) == fold for c in ("left_id", "right_id"))
    return pairs.where(~left & ~right), pairs.where(left & right)


def fold_sizes(eid: Column, folds: int) -> Column:
    """An aggregate: how many entities each fold has."""
    return F.array(*(F.count_if(entity_fold(eid, folds) == f) for f in range(folds)))


def weighted_split(classes: DataFrame, fold: int) -> tuple[DataFrame, DataFrame]:
    """``split_by_entity`` of counted pairs: rows with label and weight, the number of pairs that a row stands for.

    ``classes`` has similarities and, of the fold, ``classes.weight_columns``: all pairs and the true ones, whose partners are in
    one fold, of the entities outside it and of those inside.
    """
    out = []
    for part in ("rest", "in"):
        true = F.col(f"{part}_true_{fold}")
        made = F.array(*(F.struct(F.lit(label).alias("label"), weight.cast("double").alias("weight")) for label, weight in ((0.0, F.col(f"{part}_all_{fold}") - true), (1.0, true))))
        rows = classes.select(*(c for c in classes.columns if c.startswith("sim_")), F.inline(made))
        out.append(rows.where("weight > 0"))
    return tuple(out)


def weighted_quality(held: DataFrame) -> DataFrame:
    """``match_quality`` of rows with label, weight and prediction."""
    from spark_er.operators.quality import measures

    total = lambda c: F.coalesce(F.sum(F.when(F.expr(c), F.col("weight"))), F.lit(0.0)).cast("long")
    counts = held.agg(total("prediction = 1 and label = 1").alias("tp"), total("prediction = 1 and label = 0").alias("fp"), total("prediction = 0 and label = 1").alias("fn"))
    return counts.select("tp", "fp", "fn", *measures())


def cross_validate(classes: DataFrame, features: Sequence[str], learner: str, params: dict | None = None, *, folds: int = 4) -> DataFrame:
    """``fold`` and the quality of a learner on the fold's pairs, trained on pairs of the other folds' entities.

    ``classes`` is what ``weighted_split`` takes, and a written table.
    """
    out = None
    for fold in range(folds):
        training, held = weighted_split(classes, fold)
        made = LearnedClassifier(features, learner, dict(params or {})).fit(training)
        row = weighted_quality(made.predict(held)).select(F.lit(fold).alias("fold"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def tune_threshold(scored: DataFrame, grid: Sequence[float]) -> DataFrame:
    """``threshold, tp, fp, fn, f_measure`` for each value of the grid, from pairs with score and label: one pass.

    Pairs are counted by the number of values below their score, so no pair is repeated for each value.
    """
    values = sorted(float(g) for g in grid)
    below = _sum([(F.col("score") > g).cast("int") for g in values])
    each = scored.groupBy(below.alias("below"), (F.col("label") == 1.0).alias("true")).agg(F.count("*").alias("n"))
    points = F.posexplode(F.array(*map(F.lit, values))).alias("at", "threshold")
    hit, true = F.col("below") > F.col("at"), F.col("true")
    total = lambda c: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0))
    counts = each.select("*", points).groupBy("threshold").agg(total(hit & true).alias("tp"), total(hit & ~true).alias("fp"), total(~hit & true).alias("fn"))
    return counts.withColumn("f_measure", F.try_divide(2.0 * F.col("tp"), 2.0 * F.col("tp") + F.col("fp") + F.col("fn")))

"""Models as expressions, and fitting with Spark's own library."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import ModelSpec, number


def linear_sql(weights, bias: float) -> str:
    return " + ".join([number(bias), *(f"{number(w)} * {f}" for f, w in weights)])


def tree_sql(node) -> str:
    """Nested CASE of (feature, threshold, left, right); left where feature <= threshold."""
    if not isinstance(node, (tuple, list)):
        return number(node)
    feature, threshold, left, right = node
    return f"(CASE WHEN {feature} <= {number(threshold)} THEN {tree_sql(left)} ELSE {tree_sql(right)} END)"


def prediction_sql(model: ModelSpec) -> str:
    if model.kind == "tree":
        return " + ".join([number(model.bias), *(f"{number(w)} * {tree_sql(t)}" for w, t in model.trees)]) if model.trees else number(model.bias)
    z = linear_sql(model.weights, model.bias)
    return f"(1E0 / (1E0 + exp(-({z}))))" if model.kind == "logistic" else f"({z})"


def fixed_weights(features: list[str], kind: str = "linear", bias: float = 0.5) -> ModelSpec:
    """Weights by a rule of the feature's place, so that no fitted number enters a compared result."""
    return ModelSpec(kind, tuple((f, ((i * 37) % 19 - 9) / 10) for i, f in enumerate(features)), bias)


def _assembled(df: DataFrame, features: list[str], label: str) -> DataFrame:
    from pyspark.ml.feature import VectorAssembler

    rows = df.select(*(F.col(f).cast("double").alias(f) for f in features), F.expr(label).cast("double").alias("_label"))
    return VectorAssembler(inputCols=features, outputCol="_x").transform(rows)


def fit_linear(df: DataFrame, features: list[str], label: str, kind: str = "linear", ridge: float = 1e-3) -> ModelSpec:
    from pyspark.ml.classification import LinearSVC, LogisticRegression
    from pyspark.ml.regression import LinearRegression

    maker = {"linear": LinearRegression, "logistic": LogisticRegression, "svm": LinearSVC}[kind]
    model = maker(featuresCol="_x", labelCol="_label", regParam=ridge, maxIter=50).fit(_assembled(df, features, label))
    return ModelSpec("linear" if kind == "svm" else kind, tuple(zip(features, (float(c) for c in model.coefficients), strict=True)), float(model.intercept))


def _tree_of(node, features: list[str]):
    if node.numDescendants() == 0:
        return float(node.prediction())
    split = node.split()
    return (features[split.featureIndex()], float(split.threshold()), _tree_of(node.leftChild(), features), _tree_of(node.rightChild(), features))


def fit_trees(df: DataFrame, features: list[str], label: str, kind: str = "tree", depth: int = 3, trees: int = 5) -> ModelSpec:
    """A regression tree, forest or boosted trees; ensembles are weighted sums of nested CASEs."""
    from pyspark.ml.regression import DecisionTreeRegressor, GBTRegressor, RandomForestRegressor

    data = _assembled(df, features, label)
    common = {"featuresCol": "_x", "labelCol": "_label", "maxDepth": depth, "seed": 7}
    if kind == "tree":
        fitted = [(1.0, DecisionTreeRegressor(**common).fit(data))]
    elif kind == "forest":
        model = RandomForestRegressor(numTrees=trees, **common).fit(data)
        fitted = [(1.0 / trees, t) for t in model.trees]
    else:
        model = GBTRegressor(maxIter=trees, **common).fit(data)
        fitted = list(zip((float(w) for w in model.treeWeights), model.trees, strict=True))
    return ModelSpec("tree", (), 0.0, tuple((w, _tree_of(t._call_java("rootNode"), features)) for w, t in fitted))

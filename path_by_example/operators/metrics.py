"""How an answer compares with the true one. Answers are frames (rank, v, confidence).

With ``keys`` the frames hold many queries, told apart by those columns, and a measure comes back for each
query that both sides have something to say about; without, one row. ``k`` is a number or one of the keys.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

Keys = Sequence[str]


def _count(k: int | str) -> Column:
    return F.col(k).cast("double") if isinstance(k, str) else F.lit(float(k))


def _beside(left: DataFrame, right: DataFrame, keys: Keys) -> DataFrame:
    """Rows of ``left`` with the one row of ``right`` for their query."""
    return left.join(right, list(keys), "left") if keys else left.crossJoin(F.broadcast(right))


def _shared(truth: DataFrame, answer: DataFrame, keys: Keys) -> DataFrame:
    """(keys, v, x, y): nodes of both with their ranks among those nodes."""
    both = truth.select(*keys, "v", F.col("rank").alias("a")).join(answer.select(*keys, "v", F.col("rank").alias("b")), [*keys, "v"])
    place = lambda c: F.row_number().over(Window.partitionBy(*keys).orderBy(c)).cast("double")  # noqa: E731  a query has k rows
    return both.select(*keys, "v", place("a").alias("x"), place("b").alias("y"))


def accuracy(truth: DataFrame, answer: DataFrame, k: int | str, keys: Keys = ()) -> DataFrame:
    return truth.join(answer.select(*keys, "v"), [*keys, "v"], "left_semi").groupBy(*keys).agg((F.count(F.lit(1)) / _count(k)).alias("value"))


def tie_aware_accuracy(truth: DataFrame, answer: DataFrame, confidences: DataFrame, k: int | str, keys: Keys = ()) -> DataFrame:
    """Returned nodes as confident as the k-th true one count as right."""
    last = truth.groupBy(*keys).agg(F.min("confidence").alias("least"), F.count(F.lit(1)).alias("n"))
    true = answer.select(*keys, "v").join(confidences.select(*keys, "v", F.col("confidence").alias("c")), [*keys, "v"])
    return _beside(true, last, keys).groupBy(*keys).agg((F.count_if(F.col("c") >= F.col("least") - 1e-12) / _count(k)).alias("value"))


def spearman(truth: DataFrame, answer: DataFrame, keys: Keys = ()) -> DataFrame:
    sums = _shared(truth, answer, keys).groupBy(*keys).agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum((F.col("x") - F.col("y")) * (F.col("x") - F.col("y"))).alias("d"))
    return sums.select(*keys, F.when(F.col("n") >= 2, 1 - 6 * F.col("d") / (F.col("n") * (F.col("n") * F.col("n") - 1))).alias("value"))


def kendall(truth: DataFrame, answer: DataFrame, keys: Keys = ()) -> DataFrame:
    """Over the pairs of shared nodes of a query, at most k of them."""
    both = _shared(truth, answer, keys)
    other = both.select(*[F.col(c).alias(f"_{c}") for c in keys], F.col("x").alias("x2"), F.col("y").alias("y2"))
    met = F.col("x") < F.col("x2")
    for c in keys:
        met &= F.col(c) == F.col(f"_{c}")
    pairs = both.join(other if keys else F.broadcast(other), met)
    return pairs.groupBy(*keys).agg(F.try_divide(F.sum(F.signum((F.col("x2") - F.col("x")) * (F.col("y2") - F.col("y")))), F.count(F.lit(1)).cast("double")).alias("value"))


def ndcg(truth: DataFrame, answer: DataFrame, confidences: DataFrame, keys: Keys = ()) -> DataFrame:
    """Gains are true confidences, discounted by the logarithm of the rank."""
    gain = F.col("c") / F.log2(F.col("rank") + 1.0)
    got = answer.select(*keys, "v", "rank").join(confidences.select(*keys, "v", F.col("confidence").alias("c")), [*keys, "v"]).groupBy(*keys).agg(F.coalesce(F.sum(gain), F.lit(0.0)).alias("got"))
    best = truth.select(*keys, "rank", F.col("confidence").alias("c")).groupBy(*keys).agg(F.sum(gain).alias("best"))
    return _beside(best, got, keys).select(*keys, F.try_divide(F.coalesce("got", F.lit(0.0)), "best").alias("value"))


def confidence_similarity(truth: DataFrame, answer: DataFrame, confidences: DataFrame, k: int | str, keys: Keys = ()) -> DataFrame:
    """One less the mean difference of true confidences at equal ranks; missing ranks count as 0."""
    mine = answer.select(*keys, "v", "rank").join(confidences.select(*keys, "v", F.col("confidence").alias("b")), [*keys, "v"], "left").select(*keys, "rank", "b")
    both = truth.select(*keys, "rank", F.col("confidence").alias("a")).join(mine, [*keys, "rank"], "full")
    gap = F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0)))
    return both.groupBy(*keys).agg((1 - F.coalesce(F.sum(gap), F.lit(0.0)) / _count(k)).alias("value"))


def precision_recall(truth: DataFrame, answer: DataFrame) -> DataFrame:
    """(precision, recall) of node sets (v); null where a side is empty."""
    sizes = truth.agg(F.count(F.lit(1)).alias("t")).crossJoin(answer.agg(F.count(F.lit(1)).alias("a")))
    hit = truth.join(answer.select("v"), "v", "left_semi").agg(F.count(F.lit(1)).alias("h"))
    return hit.crossJoin(sizes).select(F.try_divide("h", "a").alias("precision"), F.try_divide("h", "t").alias("recall"))


def all_metrics(truth: DataFrame, answer: DataFrame, confidences: DataFrame, k: int | str, keys: Keys = ()) -> DataFrame:
    """(keys, metric, value)."""
    parts = {
        "accuracy": accuracy(truth, answer, k, keys), "tie_aware_accuracy": tie_aware_accuracy(truth, answer, confidences, k, keys), "spearman": spearman(truth, answer, keys),
        "kendall": kendall(truth, answer, keys), "ndcg": ndcg(truth, answer, confidences, keys), "confidence_similarity": confidence_similarity(truth, answer, confidences, k, keys),
    }
    out = None
    for name, one in parts.items():
        row = one.select(*keys, F.lit(name).alias("metric"), F.col("value").cast("double").alias("value"))
        out = row if out is None else out.unionByName(row)
    return out

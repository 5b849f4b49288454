"""One classifier for each object class, from images that name the classes they are samples for."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pixelmill.operators import kmeans
from pixelmill.session import bounded

MODEL = "model_id int, weights array<double>, bias double, n_pos long, n_neg long"


def training_samples(df: DataFrame, key: str, feature: str, positive: str, models: str, weight: str | None = None) -> DataFrame:
    """(model_id, image_id, feature, polarity, weight): a sample for each model that the image lists, 1 for its positive one and -1 for the others."""
    row = df.select(F.col(key).alias("image_id"), F.col(feature).alias("feature"), F.col(positive).alias("p"), (F.col(weight).cast("double") if weight else F.lit(1.0)).alias("weight"), F.explode(models).alias("model_id"))
    return row.select("model_id", "image_id", "feature", F.when(F.col("model_id") == F.col("p"), 1).otherwise(-1).alias("polarity"), "weight")


def sampled_negatives(samples: DataFrame, keep: int, of: int) -> DataFrame:
    """All positives and a share of the negatives, by a hash of the image, for classes whose negatives would swamp a task."""
    return samples.where((F.col("polarity") == 1) | (F.pmod(F.col("image_id") * 31 + F.col("model_id") * 17, F.lit(of)) < keep))


def centroid_gap(samples: DataFrame) -> DataFrame:
    """(model_id, dim, w, midpoint): the gap between the mean of the positives and that of the negatives. Sums only, so Spark combines them in each task."""
    each = samples.select("model_id", "polarity", "weight", F.posexplode("feature").alias("dim", "v"))
    mean = lambda p: F.sum(F.when(F.col("polarity") == p, F.col("v") * F.col("weight"))) / F.sum(F.when(F.col("polarity") == p, F.col("weight")))
    m = each.groupBy("model_id", "dim").agg(mean(1).alias("pos"), mean(-1).alias("neg"))
    return m.select("model_id", "dim", (F.col("pos") - F.col("neg")).alias("w"), ((F.col("pos") + F.col("neg")) / 2).alias("midpoint"))


def centroid_models(samples: DataFrame) -> DataFrame:
    """centroid_gap as (model_id, weights, bias): the bias puts the decision halfway."""
    m = centroid_gap(samples).where("w is not null")
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("dim", "w"))), lambda x: x["w"])
    return m.groupBy("model_id").agg(ordered.alias("weights"), (-F.sum(F.col("w") * F.col("midpoint"))).alias("bias"))


def train(samples: DataFrame, learner: str = "hinge_sgd", epochs: int = 1, rate: float = 1e-3, ridge: float = 1.0) -> DataFrame:
    """Models trained one for each key, by a Python learner that sees a model's samples batch by batch.

    hinge_sgd: a linear SVM by steps of 1 / (rate t), samples in the order of a hash; more epochs keep the samples.
    ridge: adds up X'X and X'y, so a model's state is of the square of its dimensions, and solves at the end.
    """
    order = F.md5(F.col("image_id").cast("string"))

    def fit(key, pdf):
        import numpy as np
        import pandas as pd

        pdf = pdf.sort_values(["h", "image_id"], kind="stable")
        x, y, s = np.stack(pdf["feature"].map(lambda f: np.asarray(f, float))), pdf["polarity"].to_numpy(float), pdf["weight"].to_numpy(float)
        x1 = np.hstack([x, np.ones((len(x), 1))])
        if learner == "ridge":
            w = np.linalg.solve((x1 * s[:, None]).T @ x1 + ridge * np.eye(x1.shape[1]), x1.T @ (s * y))
        elif learner == "hinge_sgd":
            w, t = np.zeros(x1.shape[1]), 0
            for _ in range(epochs):
                for row, label, weight in zip(x1, y, s, strict=True):
                    t += 1
                    late = label * (w @ row) < 1
                    w *= 1 - 1 / t
                    if late:
                        w += weight * label / (rate * t) * row
        else:
            raise ValueError(f"unknown learner {learner!r}")
        return pd.DataFrame({"model_id": [key[0]], "weights": [w[:-1]], "bias": [w[-1]], "n_pos": [int((y > 0).sum())], "n_neg": [int((y < 0).sum())]})

    return samples.withColumn("h", order).groupBy("model_id").applyInPandas(fit, MODEL)


def mllib_svc(samples: DataFrame, model_id: int, iterations: int = 20):
    """The library's distributed linear SVM for one class, for classes with more samples than a task holds."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector

    one = samples.where(F.col("model_id") == model_id)
    data = one.select(array_to_vector(F.transform("feature", lambda x: x.cast("double"))).alias("features"), ((F.col("polarity") + 1) / 2).alias("label"), "weight")
    return LinearSVC(maxIter=iterations, weightCol="weight").fit(data)


def score(images: DataFrame, models: DataFrame, key: str, feature: str, digits: int = 6, most_models: int = 10_000) -> DataFrame:
    """(image_id, model_id, score) of every image under every model; models are few, and counted first."""
    dot = F.aggregate(F.zip_with(F.col(feature), F.col("weights"), lambda a, b: a * b), F.lit(0.0), lambda x, y: x + y)
    return images.select(F.col(key).alias("image_id"), feature).join(bounded(models.select("model_id", "weights", "bias"), most_models, "models")).select("image_id", "model_id", F.round(dot + F.col("bias"), digits).alias("score"))


def top1(scores: DataFrame) -> DataFrame:
    """(image_id, predicted): the best model, of equals the smaller id."""
    return scores.groupBy("image_id").agg(F.max(F.struct("score", (-F.col("model_id")).alias("m"))).alias("b")).select("image_id", (-F.col("b.m")).alias("predicted"))


def confusion(predictions: DataFrame, truth: DataFrame, key: str, label: str) -> DataFrame:
    return predictions.join(truth.select(F.col(key).alias("image_id"), F.col(label).alias("actual")), "image_id").groupBy("actual", "predicted").agg(F.count(F.lit(1)).alias("n"))


def measures(confused: DataFrame) -> DataFrame:
    """(model_id, precision, recall) from a confusion table, and the share of all that is right."""
    hit = F.sum(F.when(F.col("actual") == F.col("predicted"), F.col("n")).otherwise(0))
    p = confused.groupBy(F.col("predicted").alias("model_id")).agg((hit / F.sum("n")).alias("precision"))
    r = confused.groupBy(F.col("actual").alias("model_id")).agg((hit / F.sum("n")).alias("recall"))
    return p.join(r, "model_id", "full")


def knn(points: DataFrame, queries: DataFrame, k: int, key: str, vector: str, max_query_rows: int = 100_000) -> DataFrame:
    """(query_id, rank, id, distance): nearest points by squared distance, ties to the smaller id. Queries are a bounded set, counted first.

    A task keeps the k best of each query over all its rows, so the shuffle carries k rows for each query and task.
    """
    rows = queries.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).limit(max_query_rows + 1).collect()
    if len(rows) > max_query_rows:
        raise ValueError(f"more than {max_query_rows} queries")
    each = points.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"))

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        asked, q = np.array([r["id"] for r in rows], np.int64), np.array([r["v"] for r in rows], float)
        best, ids = np.full((len(q), k), np.inf), np.full((len(q), k), np.iinfo(np.int64).max)
        for b in batches:
            if not b.num_rows or not len(q):
                continue
            x, own = kmeans._rows(b.column(1)), b.column(0).to_numpy()
            d = (q * q).sum(1)[:, None] - 2 * (q @ x.T) + (x * x).sum(1)
            d[asked[:, None] == own] = np.inf
            d, i = np.hstack([best, d]), np.hstack([ids, np.broadcast_to(own, d.shape)])
            order = np.lexsort((i, d), axis=1)[:, :k]
            best, ids = np.take_along_axis(d, order, 1), np.take_along_axis(i, order, 1)
        at, rank = np.nonzero(np.isfinite(best))
        yield pa.RecordBatch.from_arrays([pa.array(asked[at]), pa.array(ids[at, rank]), pa.array(best[at, rank].round().astype(np.int64))], names=["query_id", "id", "distance"])

    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("distance", "id"))
    found = each.mapInArrow(run, "query_id long, id long, distance long")
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "id", "distance")

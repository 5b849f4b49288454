"""Bags of features: local features, a codebook, and for each image a histogram over the codebook."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pixelmill.operators import kmeans
from pixelmill.session import bounded, written

#: Clusters that are joined with every image when zeros are asked for.
MAX_FILLED = 100_000


def local_features(frames: DataFrame, width: int = 8, select: str = "all", n: int | None = None, layout: str = "exploded") -> DataFrame:
    """Each row of pixels is a feature. select: all; random (a hash of image and number keeps about half, or the first n by it); detector (the n rows of most gradient energy).

    exploded: (image_id, feature_no, feature). packed: (image_id, features), ordered by number.
    """
    each = frames.select(F.col("frame_no").alias("image_id"), F.explode(F.sequence(F.lit(0), (F.size("pixels") / width).cast("int") - 1)).alias("feature_no"), "pixels")
    each = each.select("image_id", "feature_no", F.slice("pixels", F.col("feature_no") * width + 1, F.lit(width)).alias("feature"))
    if select == "random":
        chosen = (F.col("image_id") * 31 + F.col("feature_no") * 17) % 10
        if n is None:
            each = each.where(chosen < 5)
        else:
            each = each.withColumn("__r", F.row_number().over(Window.partitionBy("image_id").orderBy(chosen, "feature_no"))).where(F.col("__r") <= n).drop("__r")
    elif select == "detector":
        each = each.withColumn("__e", energy()).withColumn("__r", F.row_number().over(Window.partitionBy("image_id").orderBy(F.desc("__e"), "feature_no"))).where(F.col("__r") <= (n or 4)).drop("__e", "__r")
    return each if layout == "exploded" else pack(each)


def energy(feature: str = "feature"):
    """Sum of squared steps along a feature."""
    f = F.col(feature)
    return F.aggregate(F.zip_with(F.slice(f, 1, F.size(f) - 1), F.slice(f, 2, F.size(f) - 1), lambda a, b: (b - a) * (b - a)), F.lit(0).cast("long"), lambda x, y: x + y)


def pack(features: DataFrame) -> DataFrame:
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("feature_no", "feature"))), lambda x: x["feature"])
    return features.groupBy("image_id").agg(ordered.alias("features"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("image_id", F.posexplode("features").alias("feature_no", "feature"))


def histograms(features: DataFrame, codebook: DataFrame, strategy: str = "exploded") -> DataFrame:
    """(image_id, cluster_id, n), without zeros.

    packed: an image's features are in one row, so its histogram is made where the row is, without a shuffle.
    exploded: features of an image may be anywhere; ids are counted, and Spark combines them before the shuffle.
    """
    if strategy == "exploded":
        near = _nearest_rows(features, codebook)
        return near.groupBy("image_id", "cluster_id").agg(F.count(F.lit(1)).alias("n"))
    if strategy != "packed":
        raise ValueError(f"unknown strategy {strategy!r}")
    ids, c = kmeans._matrix(codebook)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for b in batches:
            image, cluster, n = [], [], []
            for i, fs in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if fs:
                    counts = np.bincount(kmeans.nearest(np.array(fs, float), c)[0], minlength=len(c))
                    has = np.flatnonzero(counts)
                    image += [i] * len(has)
                    cluster += ids[has].tolist()
                    n += counts[has].tolist()
            yield pa.RecordBatch.from_arrays([pa.array(image, pa.int64()), pa.array(cluster, pa.int32()), pa.array(n, pa.int64())], names=["image_id", "cluster_id", "n"])

    return features.select("image_id", "features").mapInArrow(run, "image_id long, cluster_id int, n long")


def _nearest_rows(features: DataFrame, codebook: DataFrame) -> DataFrame:
    """(image_id, cluster_id) for each feature."""
    ids, c = kmeans._matrix(codebook)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids[kmeans.nearest(kmeans._rows(b.column(1)), c)[0]])], names=["image_id", "cluster_id"])

    return features.select("image_id", F.transform("feature", lambda x: x.cast("double")).alias("p")).mapInArrow(run, "image_id long, cluster_id int")


def fill_zero(histogram: DataFrame, images: DataFrame, codebook: DataFrame) -> DataFrame:
    """Every image with every cluster, zeros included; images without features have zeros only. The codebook is small and bounded."""
    every = images.select("image_id").distinct().join(bounded(codebook.select("cluster_id"), MAX_FILLED, "clusters"))
    return every.join(histogram, ["image_id", "cluster_id"], "left").select("image_id", "cluster_id", F.coalesce("n", F.lit(0).cast("long")).alias("n"))


def normalised(histogram: DataFrame) -> DataFrame:
    """Shares of an image's features."""
    return histogram.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy("image_id")))


def tf_idf(histogram: DataFrame, images: int) -> DataFrame:
    """n times the log of images over images that have the cluster."""
    seen = histogram.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("df"))
    return histogram.join(seen, "cluster_id").select("image_id", "cluster_id", (F.col("n") * F.log(F.lit(float(images)) / F.col("df"))).alias("w"))


#: Images in a row of packed weights, queries that travel to every task, and scores that a task holds at once.
BLOCK_IMAGES, MAX_QUERIES, MAX_SCORES = 2048, 500_000, 4_000_000


def similar(weights: DataFrame, queries: DataFrame, k: int = 5) -> DataFrame:
    """(image_id, rank, other_id, cosine): the k nearest images of each query image, over the clusters that they share.

    Packed blocks of queries meet packed blocks of images in a task, which keeps k for each query: no pair is dealt out.
    """
    norm = weights.groupBy("image_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    unit = weights.join(norm, "image_id").where("norm > 0").select("image_id", "cluster_id", (F.col("w") / F.col("norm")).alias("w"))
    unit = written(unit)
    q = unit.join(queries.select("image_id").distinct(), "image_id", "left_semi")
    side = _packed(q).select(*(F.col(c).alias(f"q_{c}") for c in ("image_id", "cluster_id", "w")))
    side = F.broadcast(side) if q.agg(F.count_distinct("image_id")).first()[0] <= MAX_QUERIES else side

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        flat = lambda b, i, row: b.column(i)[row].values.to_numpy()
        for b in batches:
            for row in range(b.num_rows):
                image, cluster, w, q_image, q_cluster, q_w = (flat(b, i, row) for i in range(6))
                columns = np.unique(q_cluster)
                at = np.minimum(np.searchsorted(columns, cluster), len(columns) - 1)
                both = columns[at] == cluster
                images, place = np.unique(image[both], return_inverse=True)
                if not len(images):
                    continue
                other, has = np.zeros((len(images), len(columns))), np.zeros((len(images), len(columns)), np.float32)
                other[place, at[both]], has[place, at[both]] = w[both], 1
                asked, q_place = np.unique(q_image, return_inverse=True)
                q_at, each, out = np.searchsorted(columns, q_cluster), max(1, MAX_SCORES // max(len(images), len(columns))), []
                for lo in range(0, len(asked), each):
                    some = asked[lo : lo + each]
                    mine = (q_place >= lo) & (q_place < lo + each)
                    x, shares = np.zeros((len(some), len(columns))), np.zeros((len(some), len(columns)), np.float32)
                    x[q_place[mine] - lo, q_at[mine]], shares[q_place[mine] - lo, q_at[mine]] = q_w[mine], 1
                    # Rounded before they are compared, so that equals go by image; images are in order of their numbers.
                    score = np.floor((x @ other.T) * 1e6 + 0.5)
                    score[(shares @ has.T == 0) | (some[:, None] == images[None])] = -np.inf
                    for _ in range(min(k, len(images))):
                        best = score.argmax(1)
                        value = score[np.arange(len(some)), best]
                        good = value > -np.inf
                        out.append((some[good], images[best[good]], value[good] / 1e6))
                        score[np.arange(len(some)), best] = -np.inf
                columns = [np.concatenate(c) for c in zip(*out, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["image_id", "other_id", "cosine"])

    near = _packed(unit).join(side).mapInArrow(run, "image_id long, other_id long, cosine double")
    rank = F.row_number().over(Window.partitionBy("image_id").orderBy(F.desc("cosine"), "other_id"))
    return near.withColumn("rank", rank).where(F.col("rank") <= k).select("image_id", "rank", "other_id", "cosine")


def _packed(weights: DataFrame) -> DataFrame:
    """Weights of about BLOCK_IMAGES images in a row, as three arrays; where the images are few, a row for each of several tasks."""
    images = weights.agg(F.count_distinct("image_id")).first()[0]
    blocks = max(int(weights.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-images // BLOCK_IMAGES))
    row = F.collect_list(F.struct(F.col("image_id").cast("long").alias("image_id"), "cluster_id", F.col("w").cast("double").alias("w")))
    each = weights.withColumn("block", F.pmod(F.xxhash64("image_id"), F.lit(blocks))).repartition(blocks, "block").groupBy("block").agg(row.alias("r"))
    return each.select(*(F.col(f"r.{c}").alias(c) for c in ("image_id", "cluster_id", "w")))


def choose_strategy(features_per_image: float, clusters: int, dims: int, work: float = 5e7, batch_rows: int = 10_000) -> str:
    """packed while an image's work is small and its features fit a batch, else exploded."""
    return "packed" if features_per_image * clusters * dims <= work and features_per_image <= batch_rows else "exploded"


def pipeline(frames: DataFrame, k: int, width: int = 8, select: str = "all", n: int | None = None, iterations: int = 3) -> DataFrame:
    """Features, codebook and histograms in three stages."""
    features = kmeans.cached(local_features(frames, width, select, n))
    points = features.select((F.col("image_id") * 1000 + F.col("feature_no")).alias("point_id"), F.col("feature").alias("point"))
    codebook, _ = kmeans.fit(points, kmeans.first_centres(points, k), iterations)
    return histograms(features, codebook)

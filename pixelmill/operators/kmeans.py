"""k-means over arrays of numbers: assignment, one step with several ways to combine, and the loop of a driver.

Production steps run in Arrow batches: distances as one matrix product for a batch, sums in task-local arrays, one
row for each cluster and task to the shuffle. The SQL forms are for comparison. Distances are squared Euclidean, and
ties go to the smaller cluster id. Centres that don't fit a task are taken shard by shard.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pixelmill.session import bounded, written

PARTIAL = "cluster_id int, n long, sums array<double>, sse double"
#: Bytes of centres that a task may hold.
MAX_CENTRE_BYTES = 256 << 20
#: Centres that are joined with every point in SQL.
MAX_SQL_CENTRES = 4096


def first_centres(points: DataFrame, k: int, key: str = "point_id", point: str = "point") -> DataFrame:
    """The k points of smallest id, numbered by their order: the same in every run."""
    rows = points.select(F.col(key).alias("id"), _doubles(point).alias("center")).orderBy("id").limit(k).collect()
    return points.sparkSession.createDataFrame([(i, r["center"]) for i, r in enumerate(rows)], "cluster_id int, center array<double>")


def hashed_centres(points: DataFrame, k: int, seed: int = 0, key: str = "point_id", point: str = "point") -> DataFrame:
    """k points picked by a hash of their id."""
    picked = points.select(F.col(key).alias("id"), _doubles(point).alias("center"), F.xxhash64(F.lit(seed), F.col(key)).alias("h")).orderBy("h", "id").limit(k).collect()
    return points.sparkSession.createDataFrame([(i, r["center"]) for i, r in enumerate(picked)], "cluster_id int, center array<double>")


def _matrix(centres: DataFrame, most_bytes: int | None = None):
    """Ids and matrix of the centres, on the driver: K x D numbers. No more rows are asked for than the limit allows for the first centre's length."""
    import numpy as np

    most_bytes = MAX_CENTRE_BYTES if most_bytes is None else most_bytes
    first = centres.select(F.size("center").alias("d")).first()
    most = most_bytes // (8 * max(1, first["d"])) if first else 0
    rows = centres.select("cluster_id", "center").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most_bytes} bytes of centres; use step_sharded")
    rows.sort(key=lambda r: r["cluster_id"])
    return np.array([r["cluster_id"] for r in rows], np.int32), np.array([r["center"] for r in rows], float)


def nearest(x, c, metric: str = "sqeuclidean"):
    """Index and distance of the nearest row of c for each row of x. Exact for integers below 2^26: products are sums of whole numbers."""
    import numpy as np

    if metric == "sqeuclidean":
        d = (x * x).sum(1)[:, None] - 2 * (x @ c.T) + (c * c).sum(1)
    elif metric == "cosine":
        d = 1 - (x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)) @ (c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300)).T
    elif metric == "l1":
        d = np.abs(x[:, None, :] - c).sum(2)
    else:
        raise ValueError(f"unknown metric {metric!r}")
    at = d.argmin(1)
    return at, d[np.arange(len(x)), at]


def _rows(column):
    """A list column as a matrix over its flat buffer: no Python object for a number."""
    import numpy as np

    n = len(column)
    if not n:
        return np.zeros((0, 0))
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(float, copy=False)
    offsets = column.offsets.to_numpy()
    if column.null_count or np.ptp(np.diff(offsets)):
        raise ValueError("points of different lengths")
    return flat.reshape(n, -1)


def _doubles(point: str):
    """The point as doubles; nothing to do where it holds doubles already."""
    return F.col(point).cast("array<double>")


def assign(points: DataFrame, centres: DataFrame, key: str = "point_id", point: str = "point", metric: str = "sqeuclidean") -> DataFrame:
    """(point_id, cluster_id, distance) without any shuffle."""
    ids, c = _matrix(centres)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                at, d = nearest(_rows(b.column(1)), c, metric)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids[at]), pa.array(d)], names=["point_id", "cluster_id", "distance"])

    return points.select(F.col(key).cast("long").alias("point_id"), _doubles(point).alias("p")).mapInArrow(run, "point_id long, cluster_id int, distance double")


def assign_sql(points: DataFrame, centres: DataFrame, key: str = "point_id", point: str = "point") -> DataFrame:
    """The same by joining every point with every centre, whose number is bounded by MAX_SQL_CENTRES."""
    d = F.aggregate(F.zip_with(F.col(point), F.col("center"), lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda x, y: x + y)
    best = F.min(F.struct(d.alias("distance"), F.col("cluster_id").alias("cluster_id")))
    return points.join(bounded(centres, MAX_SQL_CENTRES, "centres")).groupBy(F.col(key).cast("long").alias("point_id")).agg(best.alias("b")).select("point_id", "b.cluster_id", "b.distance")


def partials(points: DataFrame, centres: DataFrame, point: str = "point", flush: str = "task") -> DataFrame:
    """Sums for each cluster: one row for each cluster and task (or batch), whatever the number of points."""
    ids, c = _matrix(centres)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        def empty():
            return np.zeros((len(c), c.shape[1])), np.zeros(len(c), np.int64), np.zeros(len(c))

        def out(sums, n, sse):
            has = np.flatnonzero(n)
            return pa.RecordBatch.from_arrays([pa.array(ids[has]), pa.array(n[has]), pa.array(list(sums[has]), pa.list_(pa.float64())), pa.array(sse[has])], names=["cluster_id", "n", "sums", "sse"])

        sums, n, sse = empty()
        for b in batches:
            if b.num_rows:
                x = _rows(b.column(0))
                at, d = nearest(x, c)
                order = np.argsort(at, kind="stable")
                starts = np.flatnonzero(np.diff(at[order], prepend=-1))
                sums[at[order][starts]] += np.add.reduceat(x[order], starts)
                n += np.bincount(at, minlength=len(c))
                sse += np.bincount(at, weights=d, minlength=len(c))
                if flush == "batch":
                    yield out(sums, n, sse)
                    sums, n, sse = empty()
        if n.any():
            yield out(sums, n, sse)

    return points.select(_doubles(point).alias("p")).mapInArrow(run, PARTIAL)


def merge(parts: DataFrame, reducers: int | None = None) -> DataFrame:
    """(cluster_id, n, center, sse) from partial sums."""
    if reducers:
        parts = parts.repartition(reducers, "cluster_id")
    each = parts.select("cluster_id", "n", "sse", F.posexplode("sums").alias("dim", "s"))
    sums = each.groupBy("cluster_id", "dim").agg(F.sum("s").alias("s"), F.sum("n").alias("n"), F.sum("sse").alias("sse"))
    return sums.groupBy("cluster_id").agg(F.max("n").alias("n"), F.transform(F.array_sort(F.collect_list(F.struct("dim", (F.col("s") / F.col("n")).alias("v")))), lambda x: x["v"]).alias("center"), F.max("sse").alias("sse"))


def step(points: DataFrame, centres: DataFrame, combine: str = "in_task", empty: str = "keep", reducers: int | None = None, key: str = "point_id", point: str = "point") -> DataFrame:
    """(cluster_id, n, center, sse) after one step.

    in_task: sums kept over a task. partial: points are assigned row by row and Spark combines before the shuffle.
    none: whole points are shuffled by cluster, the baseline. An empty cluster keeps its centre, or goes.
    """
    if combine == "in_task":
        new = merge(partials(points, centres, point), reducers)
    else:
        near = assign(points, centres, key, point)
        joined = near.join(points.select(F.col(key).cast("long").alias("point_id"), F.col(point).alias("p")), "point_id") if combine == "joined" else _assigned(points, centres, point)
        if combine == "none":
            n = reducers or int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
            new = _sum_points(joined.repartition(n, "cluster_id"))
        elif combine in ("partial", "joined"):
            new = _sum_points(joined)
        else:
            raise ValueError(f"unknown way to combine: {combine!r}")
    if empty == "drop":
        return new
    old = centres.select("cluster_id", F.col("center").alias("before"))
    return old.join(new, "cluster_id", "left").select("cluster_id", F.coalesce("n", F.lit(0).cast("long")).alias("n"), F.coalesce("center", "before").alias("center"), F.coalesce("sse", F.lit(0.0)).alias("sse"))


def _assigned(points: DataFrame, centres: DataFrame, point: str) -> DataFrame:
    """(cluster_id, distance, p): points with their nearest cluster, in one pass."""
    ids, c = _matrix(centres)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                at, d = nearest(_rows(b.column(0)), c)
                yield pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(d), b.column(0)], names=["cluster_id", "distance", "p"])

    return points.select(_doubles(point).alias("p")).mapInArrow(run, "cluster_id int, distance double, p array<double>")


def _sum_points(near: DataFrame) -> DataFrame:
    """(cluster_id, n, center, sse): vectors added up in the JVM, before the shuffle where there is one to come."""
    from pyspark.ml.functions import array_to_vector, vector_to_array
    from pyspark.ml.stat import Summarizer

    each = near.select("cluster_id", "distance", array_to_vector("p").alias("v"))
    sums = each.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"), Summarizer.mean(F.col("v")).alias("c"), F.sum("distance").alias("sse"))
    return sums.select("cluster_id", "n", vector_to_array("c").alias("center"), "sse")


def assign_pruned(points: DataFrame, centres: DataFrame, groups: int | None = None, key: str = "point_id", point: str = "point") -> DataFrame:
    """(point_id, cluster_id, distance, compared): exact assignment that skips centres by the triangle inequality.

    Centres are put into groups around anchors. A group can't hold the nearest centre of a point when its anchor is
    farther away than the best distance so far and the group's radius together. compared: centres that were looked at.
    """
    import numpy as np

    ids, c = _matrix(centres)
    k = len(c)
    some = max(1, min(k, groups or round(k**0.5)))
    anchors = c[np.linspace(0, k - 1, some).astype(int)] if k else c
    home = nearest(c, anchors)[0] if k else np.zeros(0, int)
    anchors = np.stack([c[home == g].mean(0) if (home == g).any() else anchors[g] for g in range(len(anchors))]) if k else anchors
    radius = np.array([np.sqrt(((c[home == g] - anchors[g]) ** 2).sum(1).max()) if (home == g).any() else -np.inf for g in range(len(anchors))])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            if not b.num_rows:
                continue
            x = _rows(b.column(1))
            far = np.sqrt(np.maximum((x * x).sum(1)[:, None] - 2 * (x @ anchors.T) + (anchors * anchors).sum(1), 0)) - radius
            best, at, compared = np.full(len(x), np.inf), np.full(len(x), k), np.zeros(len(x), np.int64)
            for rank in range(len(anchors)):  # groups by nearness, each point its own order
                group = np.argpartition(far, rank, axis=1)[:, rank] if rank < len(anchors) - 1 else far.argmax(1)
                bound = far[np.arange(len(x)), group]
                open_ = np.flatnonzero(bound <= np.sqrt(best) * (1 + 1e-9) + 1e-6)
                if not len(open_):
                    break
                for g in np.unique(group[open_]):
                    rows, own = open_[group[open_] == g], np.flatnonzero(home == g)
                    if len(own):
                        n, d = nearest(x[rows], c[own])
                        better = (d < best[rows]) | ((d == best[rows]) & (own[n] < at[rows]))
                        best[rows], at[rows] = np.where(better, d, best[rows]), np.where(better, own[n], at[rows])
                        compared[rows] += len(own)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids[at]), pa.array(best), pa.array(compared)], names=["point_id", "cluster_id", "distance", "compared"])

    return points.select(F.col(key).cast("long").alias("point_id"), _doubles(point).alias("p")).mapInArrow(run, "point_id long, cluster_id int, distance double, compared long")


def assign_sharded(points: DataFrame, centres: DataFrame, shard_rows: int, key: str = "point_id", point: str = "point") -> DataFrame:
    """(point_id, cluster_id, distance) with centres too many for a task: the best of each shard, then the best of all.

    Shards go by a hash of the cluster's id, whatever ids there are. Only ids and distances are shuffled, one row for each
    point and shard. Where all centres are more than MAX_CENTRE_BYTES, the driver holds one shard at a time and its rows
    are written.
    """
    n, first = centres.count(), centres.select(F.size("center").alias("d")).first()
    shards, near = -(-n // shard_rows), None
    one_at_a_time = first is not None and 8 * n * first["d"] > MAX_CENTRE_BYTES
    for i in range(shards):
        shard = centres.where(F.pmod(F.xxhash64("cluster_id"), F.lit(shards)) == i)
        if shard.isEmpty():
            continue
        one = assign(points, shard, key, point)
        one = written(one) if one_at_a_time else one
        near = one if near is None else near.unionByName(one)
    if near is None:
        raise ValueError("there are no centres")
    return near.groupBy("point_id").agg(F.min(F.struct("distance", "cluster_id")).alias("b")).select("point_id", "b.cluster_id", "b.distance")


def step_sharded(points: DataFrame, centres: DataFrame, shard_rows: int, key: str = "point_id", point: str = "point") -> DataFrame:
    near = assign_sharded(points, centres, shard_rows, key, point)
    joined = near.join(points.select(F.col(key).cast("long").alias("point_id"), _doubles(point).alias("p")), "point_id")
    new = _sum_points(joined)
    return centres.select("cluster_id", F.col("center").alias("before")).join(new, "cluster_id", "left").select("cluster_id", F.coalesce("n", F.lit(0).cast("long")).alias("n"), F.coalesce("center", "before").alias("center"), F.coalesce("sse", F.lit(0.0)).alias("sse"))


def fit(points: DataFrame, centres: DataFrame, max_iter: int = 20, tol: float = 0.0, stop: str = "shift", combine: str = "in_task", empty: str = "keep") -> tuple[DataFrame, list[dict]]:
    """Centres after the last step, and a log of the steps. The centres come to the driver each time: K x D numbers.

    stop: shift (no centre moves by more than tol) or inertia (it falls by no more than tol).
    """
    spark, log = points.sparkSession, []
    while len(log) < max_iter:
        ids, c = _matrix(centres)
        old = dict(zip(ids.tolist(), c.tolist(), strict=True))
        rows = step(points, centres, combine, empty).collect()  # as many as there are centres, which _matrix has bounded
        shift = max((sum((a - b) ** 2 for a, b in zip(r["center"], old[r["cluster_id"]], strict=True)) for r in rows), default=0.0)
        log.append({"iter": len(log) + 1, "inertia": sum(r["sse"] for r in rows), "max_shift": shift, "clusters": len(rows)})
        centres = spark.createDataFrame([(r["cluster_id"], r["center"], r["n"]) for r in rows], "cluster_id int, center array<double>, n long")
        if shift <= tol * tol if stop == "shift" else len(log) > 1 and log[-2]["inertia"] - log[-1]["inertia"] <= tol:
            break
    return centres, log


def inertia(points: DataFrame, centres: DataFrame, key: str = "point_id", point: str = "point") -> DataFrame:
    return assign(points, centres, key, point).agg(F.sum("distance").alias("inertia"), F.count(F.lit(1)).alias("n"))


def centre_rows(centres: DataFrame) -> DataFrame:
    """(cluster_id, dim, val): centres in long form."""
    return centres.select("cluster_id", F.posexplode("center").alias("dim", "val"))


def segment(frames: DataFrame, centres: DataFrame, width: int) -> DataFrame:
    """Pixels by cluster, each pixel a point of row, column and value: (video_id, frame_no, pos, cluster_id)."""
    px = frames.select("video_id", "frame_no", F.posexplode("pixels").alias("pos", "v"))
    key = F.struct("video_id", "frame_no", "pos")
    ids, c = _matrix(centres)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                at, _ = nearest(_rows(b.column(1)), c)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids[at])], names=["k", "cluster_id"])

    rows = px.select(key.alias("k"), F.array(F.floor(F.col("pos") / width).cast("double"), (F.col("pos") % width).cast("double"), F.col("v").cast("double")).alias("p"))
    return rows.mapInArrow(run, rows.select("k").schema.add("cluster_id", "integer")).select("k.*", "cluster_id")


def library_cost(points: DataFrame, centres: DataFrame, point: str = "point", max_iter: int = 20) -> float:
    """Cost of the library's own k-means on the same points, to compare with."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    data = points.select(array_to_vector(_doubles(point)).alias("features"))
    return KMeans(k=centres.count(), maxIter=max_iter, seed=1).fit(data).summary.trainingCost


def cached(points: DataFrame) -> DataFrame:
    """Points that a loop reads many times, as a table that lost executors can't take away."""
    return written(points)

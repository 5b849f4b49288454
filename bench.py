"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one line of JSON.

background subtraction by strategy and size, splits, formats, and the methods that the reference doesn't time.
"""

from __future__ import annotations

import json
import os
import sys
import time
import uuid

from pyspark.sql import functions as F

from pixelmill import cost, registry
from pixelmill.operators import background as bg
from pixelmill.operators import kmeans
from pixelmill.session import local_session
from pixelmill.sources import formats, tables

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = (
    "bg_window bg_agg_join bg_tiled bg_frame_stats bg_weeks kmeans_step_none kmeans_step_partial kmeans_step_imc kmeans_sharded minmax_window minmax_broadcast "
    "wordcount bof_packed bof_exploded train_centroid_gap nms_emit nms_separable window_scores h_closure_hops reg_shift_ssd agg_pricing_summary join_orders_lineitem"
).split()


def timed(spark, names) -> dict:
    out = {}
    for n in names:
        began = time.perf_counter()
        registry.queries()[n](spark, SF).write.format("noop").mode("overwrite").save()
        out[n] = round(time.perf_counter() - began, 3)
    return out


def random_points(spark, n: int, dims: int, folder: str):
    """n points of ``dims`` single-precision numbers, the same in every run, as a table."""
    import numpy as np
    import pyarrow as pa

    def make(batches):
        for b in batches:
            ids = b.column(0).to_numpy()
            values = np.vstack([np.random.default_rng(int(i)).random(dims, np.float32) for i in ids]) if len(ids) else np.zeros((0, dims), np.float32)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(np.arange(len(ids) + 1, dtype=np.int32) * dims, values.ravel())], names=["point_id", "point"])

    path = f"{folder}/points-{n}-{dims}"
    spark.range(n).mapInArrow(make, "point_id long, point array<float>").write.mode("overwrite").option("parquet.block.size", 1 << 20).parquet(path)
    return spark.read.parquet(path)


def noisy_frames(spark, n: int, height: int, width: int, folder: str):
    """A still scene with noise and, in each frame, a bright square that moves: video_id, frame_no, pixels."""
    import numpy as np
    import pyarrow as pa

    def make(batches):
        ys, xs = np.indices((height, width))
        scene = 60 + (7 * ys + 3 * xs) % 90
        for b in batches:
            for i in b.column(0).to_pylist():  # a frame a batch bounds the memory of a task
                px = scene + np.random.default_rng(i).integers(-4, 5, scene.shape)
                at = (13 * i) % (height - 16), (29 * i) % (width - 16)
                px[at[0] : at[0] + 16, at[1] : at[1] + 16] = 250
                yield pa.RecordBatch.from_arrays([pa.array([0], pa.int64()), pa.array([i], pa.int64()), pa.array([px.ravel().astype(np.int16)], pa.list_(pa.int16()))], names=["video_id", "frame_no", "pixels"])

    path = f"{folder}/frames-{n}-{height}x{width}"
    spark.range(0, n, 1, 16).mapInArrow(make, "video_id long, frame_no long, pixels array<smallint>").write.mode("overwrite").parquet(path)
    return spark.read.parquet(path)


def kmeans_rows(spark, folder: str, sizes, dims: int = 1000, k: int = 100) -> list[dict]:
    """One step with fixed points and centres by size, way to combine and number of reducers."""
    rows = []
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    for i, n in enumerate([min(sizes), *sizes]):  # the first round compiles
        points = random_points(spark, n, dims, folder)
        centres = kmeans.first_centres(points, k)
        for combine, reducers in (("none", 10), ("none", 100), ("partial", 10), ("in_task", 10)):
            spark.conf.set("spark.sql.shuffle.partitions", reducers)
            figures = cost.measure(kmeans.step(points, centres, combine, reducers=reducers))
            gain = cost.combine_gain(n, k, max(1, figures["map_tasks"]))
            if i:
                rows.append({"workload": "kmeans", "points": n, "combine": combine, "reducers": reducers, "expected_gain": round(gain, 2), "task_bytes": cost.accumulator_bytes(k, dims, combine)} | figures)
    spark.conf.set("spark.sql.shuffle.partitions", 8)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "true")
    return rows


def background_rows(spark, folder: str, frames: int, height: int, width: int, block: int) -> list[dict]:
    rows = []
    video = noisy_frames(spark, frames, height, width, folder)
    for tile in (4096, 16384, 65536):
        m = cost.measure(bg.tile_mask(video, block, tile))
        rows.append({"workload": "background", "strategy": f"tiled {tile}", "frames": frames} | m | cost.throughput(frames, height, width, m["job_s"]))
    few = video.where(F.col("frame_no") < frames // 10)
    px = tables.pixel_rows(few.withColumn("pixels", F.col("pixels").cast("array<bigint>")))
    for s in ("window", "agg_join", "two_jobs"):
        m = cost.measure(bg.block_mask(px, block, strategy=s))
        rows.append({"workload": "background", "strategy": s, "frames": frames // 10} | m | cost.throughput(frames // 10, height, width, m["job_s"]))
    for part in (4, 2, 1):  # growth with the number of frames
        m = cost.measure(bg.tile_mask(video.where(F.col("frame_no") < frames // part), block, 16384))
        rows.append({"workload": "background growth", "frames": frames // part} | m)
    return rows


def split_rows(spark, folder: str, n: int, dims: int = 1000) -> list[dict]:
    """Map tasks by size of the splits, and with them what combining leaves for the shuffle."""
    rows, points = [], random_points(spark, n, dims, folder)
    centres = kmeans.first_centres(points, 100)
    for split in ("1m", "4m", "16m", "64m"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", split)
        spark.conf.set("spark.sql.files.openCostInBytes", "64k")  # or small files are put together whatever the size of a split
        fresh = spark.read.parquet(f"{folder}/points-{n}-{dims}")
        parts = kmeans.partials(fresh, centres).withColumn("task", F.spark_partition_id())
        got = parts.agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("task").alias("tasks")).first()
        rows.append({"workload": "splits", "split": split, "map_tasks": got["tasks"], "rows_to_shuffle": got["rows"], "points": n})
    spark.conf.set("spark.sql.files.maxPartitionBytes", "128m")
    return rows


def format_rows(spark, folder: str) -> list[dict]:
    """Bytes and seconds to read back of the same frames in each format."""
    records = formats.frames_to_records(tables.gray_frames(spark, SF))
    rows = []
    for name, write, read in (("lines", formats.write_lines, formats.read_lines), ("pairs", formats.write_pairs, formats.read_pairs), ("parquet", lambda r, p: formats.write_frames(r, p, 4, "key"), lambda s, p: s.read.parquet(p))):
        path = f"{folder}/format-{name}"
        write(records, path)
        took = cost.measure(tables.pixel_rows(formats.records_to_frames(read(spark, path))))
        rows.append({"workload": "formats", "format": name, "bytes": formats.stored_bytes(spark, path), "read_s": took["job_s"]})
    return rows


def method_rows(spark) -> list[dict]:
    """Methods that the reference describes and doesn't time."""
    rows = []
    for n in "wordcount_none wordcount wordcount_in_task minmax_window minmax_flagged minmax_broadcast two_phase_two_jobs two_phase_buffer train_centroid_gap nms_emit nms_separable bof_packed bof_exploded h_closure_hops reg_shift_ssd reg_shift_phase".split():
        with cost.JobMeter(spark, n) as m:
            registry.queries()[n](spark, SF).write.format("noop").mode("overwrite").save()
        rows.append({"workload": "methods", "name": n} | m.figures)
    return rows


def report(spark):
    """Rows of all sweeps, as they come. $BENCH_FOLDER: where points and frames are written, else the shared folder."""
    from pixelmill.session import shared_folder

    folder = f"{os.environ.get('BENCH_FOLDER') or shared_folder(spark)}/report-{uuid.uuid4().hex}"
    sizes = [int(x) for x in os.environ.get("BENCH_POINTS", "10000,40000,160000").split(",")]
    rows = kmeans_rows(spark, folder, sizes)
    yield from rows
    for combine, reducers in (("none", 10), ("none", 100), ("partial", 10), ("in_task", 10)):
        own = [r for r in rows if r["combine"] == combine and r["reducers"] == reducers]
        yield {"workload": "kmeans growth", "combine": combine, "reducers": reducers, "power": round(cost.growth([r["points"] for r in own], [r["job_s"] for r in own]), 3), "shuffle_power": round(cost.growth([r["points"] for r in own], [max(1, r["shuffle_bytes"]) for r in own]), 3)}
    yield from split_rows(spark, folder, sizes[1])
    yield from background_rows(spark, folder, 240, 576, 720, 60)
    yield from format_rows(spark, folder)
    yield from method_rows(spark)


def main() -> None:
    spark = local_session(CPUS)
    spark.sparkContext.setLogLevel("ERROR")
    if sys.argv[1:] == ["report"]:
        for r in report(spark):
            print(json.dumps(r), flush=True)
        return
    timed(spark, HEADLINE[:1])  # compile
    queries = timed(spark, HEADLINE)
    print(json.dumps({"metric": "headline_total", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": SF.rstrip("/").rpartition("sf")[2]}))


if __name__ == "__main__":
    main()

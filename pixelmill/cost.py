"""What a method costs: time of job and tasks, rows and bytes shuffled, jobs, and rates; with the closed forms to expect."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession

STAGE_FIELDS = "shuffleReadRecords executorRunTime numTasks shuffleWriteRecords shuffleWriteBytes diskBytesSpilled shuffleFetchWaitTime shuffleWriteTime jvmGcTime peakExecutionMemory".split()


class JobMeter:
    """Times an action and reads the stages it ran.

    Stages that read no shuffle are map side, the others reduce side.
    """

    def __init__(self, spark: SparkSession, name: str = ""):
        self.spark, self.name, self.group = spark, name, f"meter-{uuid.uuid4().hex[:8]}"
        self.figures: dict = {}

    def __enter__(self) -> "JobMeter":
        self.spark.sparkContext.setJobGroup(self.group, self.name)
        self.began = time.perf_counter()
        return self

    def __exit__(self, *_) -> None:
        self.figures["job_s"] = round(time.perf_counter() - self.began, 4)
        sc = self.spark.sparkContext
        jobs = list(sc.statusTracker().getJobIdsForGroup(self.group))
        sc.setLocalProperty("spark.jobGroup.id", None)
        self.figures["jobs"] = len(jobs)
        self.figures |= self._stages(jobs)

    def _stages(self, jobs: list[int]) -> dict:
        """Figures of the stages that ran, from the context's status store, which the UI reads too."""
        store, rows = self.spark.sparkContext._jsc.sc().statusStore(), []
        seen = set()
        for j in jobs:
            ids = store.job(j).stageIds()
            for i in range(ids.size()):
                stage = ids.apply(i)
                if stage in seen:
                    continue
                seen.add(stage)
                try:
                    s = store.lastStageAttempt(stage)
                except Exception:  # a stage that was skipped has no attempt
                    continue
                if str(s.status()) == "COMPLETE":
                    rows.append({f: getattr(s, f)() for f in STAGE_FIELDS})
        maps, reduces = [r for r in rows if not r["shuffleReadRecords"]], [r for r in rows if r["shuffleReadRecords"]]
        total = lambda f, rs=rows: sum(r[f] for r in rs)
        mean = lambda rs: round(total("executorRunTime", rs) / 1000 / max(1, total("numTasks", rs)), 4)
        slots = self.spark.sparkContext.defaultParallelism
        return {
            "map_tasks": total("numTasks", maps), "reduce_tasks": total("numTasks", reduces), "map_mean_s": mean(maps), "reduce_mean_s": mean(reduces),
            "task_s": round(total("executorRunTime") / 1000, 3),
            # What the job takes beyond its tasks' work spread evenly over all cores: scheduling, waiting, uneven tasks.
            "remainder_s": round(max(0.0, self.figures["job_s"] - total("executorRunTime") / 1000 / slots), 3),
            "fetch_wait_s": round(total("shuffleFetchWaitTime") / 1000, 3), "shuffle_write_s": round(total("shuffleWriteTime") / 1e9, 3), "gc_s": round(total("jvmGcTime") / 1000, 3),
            "peak_memory": max((r["peakExecutionMemory"] for r in rows), default=0),
            "shuffle_records": total("shuffleWriteRecords"), "shuffle_bytes": total("shuffleWriteBytes"), "spill_bytes": total("diskBytesSpilled"),
        }


def measure(df: DataFrame, name: str = "") -> dict:
    """Figures of computing df once, without keeping it."""
    with JobMeter(df.sparkSession, name) as m:
        df.write.format("noop").mode("overwrite").save()
    return {"name": name} | m.figures


def combine_gain(points: int, clusters: int, tasks: int) -> float:
    """Rows without combining over rows with it, at most: N / (K M)."""
    return points / (clusters * tasks)


def throughput(frames: int, height: int, width: int, seconds: float) -> dict:
    return {"frames_per_s": frames / seconds, "pixels_per_s": frames * height * width / seconds}


def closing_rounds(longest: int) -> int:
    """Rounds that add pairs where the longest shortest path has so many links."""
    return max(0, (longest - 1).bit_length())


def growth(sizes: list[float], seconds: list[float]) -> float:
    """The power by which seconds grow with the size, fitted to all points: 1 is in proportion."""
    import numpy as np

    return float(np.polyfit(np.log(sizes), np.log(seconds), 1)[0])


def accumulator_bytes(clusters: int, dims: int, mode: str) -> int:
    """Bytes that a task holds for centres and, where it combines by itself, for sums and counts: up to twice the centres."""
    centres = 8 * clusters * dims
    return centres + (8 * clusters * dims + 16 * clusters if mode == "in_task" else 0)

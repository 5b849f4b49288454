"""Image descriptors: functions of one image, without a shuffle unless the long form asks for one."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def map_images(frames: DataFrame, fn, schema) -> DataFrame:
    """fn(pandas rows) -> pandas rows over batches of images: independent images need no exchange."""

    def run(batches: Iterator) -> Iterator:
        for pdf in batches:
            yield fn(pdf)

    return frames.mapInPandas(run, schema)


def gradients(pixels: DataFrame, width: int) -> DataFrame:
    """Central differences gx, gy for pixels (video_id, frame_no, pos, v); the border repeats."""
    y, x = F.floor(F.col("pos") / width).cast("int"), (F.col("pos") % width).cast("int")
    rows = pixels.withColumns({"y": y, "x": x})
    along_x, along_y = Window.partitionBy("video_id", "frame_no", "y").orderBy("x"), Window.partitionBy("video_id", "frame_no", "x").orderBy("y")
    diff = lambda w: F.coalesce(F.lead("v").over(w), "v") - F.coalesce(F.lag("v").over(w), "v")
    return rows.withColumns({"gx": diff(along_x), "gy": diff(along_y)})


def hog_cells(pixels: DataFrame, width: int, cell: int = 4, bins: int = 9) -> DataFrame:
    """(frame_no, cell_y, cell_x, bin, weight): gradient magnitudes by unsigned orientation, for each cell. Angles are rounded before binning, so that engines agree."""
    g = gradients(pixels, width).where("gx <> 0 or gy <> 0")
    angle = F.atan2(F.col("gy").cast("double"), F.col("gx").cast("double")) / F.lit(3.141592653589793)
    turn = F.round(F.when(angle < 0, angle + 1).otherwise(angle), 9)
    number = F.floor(turn * bins).cast("int") % bins
    magnitude = F.sqrt((F.col("gx") * F.col("gx") + F.col("gy") * F.col("gy")).cast("double"))
    group = g.groupBy("video_id", "frame_no", F.floor(F.col("y") / cell).cast("int").alias("cell_y"), F.floor(F.col("x") / cell).cast("int").alias("cell_x"), number.alias("bin"))
    return group.agg(F.round(F.sum(magnitude), 6).alias("weight"))


def descriptor(pixels, height: int, width: int, cell: int = 4, bins: int = 9, norm: bool = True):
    """The gradient histogram of one image: magnitudes by cell and unsigned orientation, as one vector."""
    import numpy as np

    x = np.asarray(pixels, float).reshape(height, width)
    e = np.pad(x, 1, mode="edge")
    gx, gy = e[1:-1, 2:] - e[1:-1, :-2], e[2:, 1:-1] - e[:-2, 1:-1]
    turn = np.arctan2(gy, gx) / np.pi
    turn = np.round(np.where(turn < 0, turn + 1, turn), 9)
    number = np.floor(turn * bins).astype(int) % bins
    ys, xs = np.indices(x.shape)
    across = -(-width // cell)
    at = ((ys // cell) * across + xs // cell) * bins + number
    f = np.bincount(at.ravel(), weights=np.hypot(gx, gy).ravel(), minlength=-(-height // cell) * across * bins)
    return f / max(np.linalg.norm(f), 1e-12) if norm else f


def hog(frames: DataFrame, cell: int = 4, bins: int = 9, norm: bool = True) -> DataFrame:
    """(video_id, frame_no, feature): the whole descriptor in numpy, batch by batch."""

    def run(pdf):
        out = [descriptor(p, h, w, cell, bins, norm) for h, w, p in zip(pdf["height"], pdf["width"], pdf["pixels"], strict=True)]
        return pdf[["video_id", "frame_no"]].assign(feature=out)

    return map_images(frames.select("video_id", "frame_no", "height", "width", "pixels"), run, "video_id long, frame_no long, feature array<double>")

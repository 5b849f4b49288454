"""Background subtraction with one Gaussian for each pixel, over blocks of frames.

A pixel is foreground when it lies more than z standard deviations from the mean of its block. With integer pixels
and z = p / q that is q^2 (c v - s)^2 > p^2 (c ss - s^2) for count c, sum s and sum of squares ss: no division and no
cancellation, so every plan and engine gives the same mask. A block of up to z^2 + 1 frames can't have foreground.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pixelmill.plans import keyed, two_phase
from pixelmill.session import written

Z = (5, 2)
KEYS = ["video_id", "block", "pos"]
STATS = {"c": F.count, "s": F.sum, "ss": F.sum}


def in_blocks(pixels: DataFrame, block: int | None) -> DataFrame:
    """pixels (video_id, frame_no, pos, v) with the number of the block; None: the whole video is one."""
    number = F.lit(0).cast("long") if block is None else F.floor(F.col("frame_no") / block).cast("long")
    return pixels.withColumn("block", number)


def _wide(c: Column) -> Column:
    return c.cast("decimal(38,0)")


def is_foreground(v: Column, c: Column, s: Column, ss: Column, z: tuple[int, int] = Z, wide: bool = False) -> Column:
    """wide: for blocks of millions of frames, where products don't fit 64 bits."""
    p, q = z
    if wide:
        v, c, s, ss = map(_wide, (v, c, s, ss))
    d = c * v - s
    return d * d * (q * q) > (c * ss - s * s) * (p * p)


def moments(pixels: DataFrame, keys: list[str] = KEYS) -> DataFrame:
    """Count, sum and sum of squares for each pixel of each block: what a combiner can add up."""
    v = F.col("v")
    return pixels.groupBy(*keys).agg(F.count(v).alias("c"), F.sum(v).alias("s"), F.sum(v * v).alias("ss"))


def float_moments(pixels: DataFrame, keys: list[str] = KEYS) -> DataFrame:
    """Count, mean and population variance for pixels that aren't integers; Spark merges (n, mean, M2), which doesn't cancel."""
    return pixels.groupBy(*keys).agg(F.count("v").alias("c"), F.avg("v").alias("mean"), F.var_pop("v").alias("variance"))


def block_mask(pixels: DataFrame, block: int | None, z: tuple[int, int] = Z, strategy: str = "window", keys: list[str] = KEYS, partitions: int | None = None) -> DataFrame:
    """(video_id, frame_no, pos, v, block, fg). Nulls are no observations and get a null mask."""
    rows = in_blocks(pixels, block)
    v = F.col("v")
    if strategy in ("window", "agg_join", "two_jobs"):
        stats = {"c": F.count(v), "s": F.sum(v), "ss": F.sum(v * v)}
        return two_phase.scan(rows, keys, stats, {"fg": is_foreground(v, F.col("c"), F.col("s"), F.col("ss"), z)}, strategy)
    p, q = z
    schema = rows.schema.add("fg", "boolean")

    def mark(stats, pdf):
        c, s, ss = stats
        d = c * pdf["v"] - s
        return pdf.assign(fg=q * q * d * d > p * p * (c * ss - s * s))

    if strategy == "flagged_sort":

        def fold(state, pdf):
            got = len(pdf), int(pdf["v"].sum()), int((pdf["v"] ** 2).sum())
            return got if state is None else tuple(a + b for a, b in zip(state, got, strict=True))

        return two_phase.stream(rows.where(v.isNotNull()), keys, fold, lambda s: s, mark, schema, partitions)
    if strategy == "buffer":
        return two_phase.buffered(rows.where(v.isNotNull()), keys, lambda pdf: mark((len(pdf), int(pdf["v"].sum()), int((pdf["v"] ** 2).sum())), pdf), schema)
    raise ValueError(f"unknown strategy {strategy!r}")


def tile_mask(frames: DataFrame, block: int, tile: int, z: tuple[int, int] = Z, pixels: str = "pixels") -> DataFrame:
    """(video_id, frame_no, tile, first, fg): the production form over arrays of pixels.

    Frames are cut into tiles of so many pixels, so a group is a tile of a block and its size doesn't depend on the
    frame's. One exchange of the pixels, numpy inside, masks as arrays of booleans; ``first`` is the tile's first position.
    """
    size = F.size(pixels)
    cut = frames.select("video_id", "frame_no", F.floor(F.col("frame_no") / block).alias("block"), F.explode(F.transform(F.sequence(F.lit(0), F.floor((size - 1) / tile).cast("int")), lambda t: F.struct(t.alias("tile"), F.slice(pixels, t * tile + 1, F.lit(tile)).alias("px")))).alias("t"))
    cut = cut.select("video_id", "frame_no", "block", "t.tile", "t.px")
    p, q = z

    def run(rows):
        import numpy as np
        import pyarrow as pa

        px = rows.column("px").combine_chunks()
        # The flat buffer of the group's arrays, reshaped: no Python object for a pixel.
        x = px.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(len(px), -1)
        c, s, ss = len(x), x.sum(0), (x * x).sum(0)
        d = c * x - s
        fg = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array((q * q * d * d > p * p * (c * ss - s * s)).ravel()))
        first = pa.array(rows.column("tile").to_numpy() * tile, pa.int32())
        return pa.table([rows.column("video_id"), rows.column("frame_no"), rows.column("tile"), first, fg], names=["video_id", "frame_no", "tile", "first", "fg"])

    return cut.groupBy("video_id", "block", "tile").applyInArrow(run, "video_id long, frame_no long, tile int, first int, fg array<boolean>")


def tile_pixels(masks: DataFrame) -> DataFrame:
    """A row for each pixel of tile masks: video_id, frame_no, pos, fg."""
    return masks.select("video_id", "frame_no", "first", F.posexplode("fg").alias("i", "fg")).select("video_id", "frame_no", (F.col("first") + F.col("i")).alias("pos"), "fg")


def assemble(masks: DataFrame) -> DataFrame:
    """Whole masks from tiles: positions of the foreground for each frame."""
    set_at = F.flatten(F.array_sort(F.collect_list(F.expr("transform(filter(sequence(0, size(fg) - 1), i -> fg[i]), i -> first + i)"))))
    return masks.groupBy("video_id", "frame_no").agg(set_at.alias("foreground"))


def overlap_mask(pixels: DataFrame, block: int, hop: int, z: tuple[int, int] = Z, vote: str = "centre") -> DataFrame:
    """(video_id, frame_no, pos, fg) with blocks that start every ``hop`` frames.

    centre: the block decides whose middle is nearest, of equals the earlier; any, majority: of all that hold the frame.
    """
    j = F.floor(F.col("frame_no") / hop).cast("long")
    first = F.greatest(F.lit(0).cast("long"), F.floor((F.col("frame_no") - block) / hop).cast("long") + 1)
    rows = pixels.withColumn("block", F.explode(F.sequence(first, j)))
    marked = two_phase.scan(rows, KEYS, {"c": F.count("v"), "s": F.sum("v"), "ss": F.sum(F.col("v") * F.col("v"))}, {"fg": is_foreground(F.col("v"), F.col("c"), F.col("s"), F.col("ss"), z)})
    group = marked.groupBy("video_id", "frame_no", "pos")
    if vote == "centre":
        off = F.abs(2 * F.col("frame_no") - (2 * hop * F.col("block") + block - 1))
        return group.agg(F.min_by("fg", F.struct(off, "block")).alias("fg"))
    return group.agg((F.max("fg") if vote == "any" else F.count_if("fg") * 2 > F.count("fg")).alias("fg"))


def moving_mask(pixels: DataFrame, before: int, after: int, z: tuple[int, int] = Z) -> DataFrame:
    """Each frame against the frames around it: blocks that move by one frame."""
    over = Window.partitionBy("video_id", "pos").orderBy("frame_no").rowsBetween(-before, after)
    v = F.col("v")
    return pixels.withColumns({"c": F.count(v).over(over), "s": F.sum(v).over(over), "ss": F.sum(v * v).over(over)}).select("video_id", "frame_no", "pos", is_foreground(v, F.col("c"), F.col("s"), F.col("ss"), z).alias("fg"))


def online_mask(pixels: DataFrame, alpha: float, z: float = 2.5, start_variance: float = 100.0) -> DataFrame:
    """The frame-serial baseline: test against the model, then move mean and variance towards the frame by alpha.

    Pixels are independent, so a forward scan over each pixel's frames in order carries mean and variance and nothing else.
    """

    def fold(state, pdf):
        mean, var = state or (None, start_variance)
        fg = []
        for v in pdf["v"].astype(float):
            mean = v if mean is None else mean
            d = v - mean
            fg.append(d * d > z * z * var)
            mean, var = mean * (1 - alpha) + v * alpha, var * (1 - alpha) + d * d * alpha
        return (mean, var), pdf[["video_id", "pos", "frame_no"]].assign(fg=fg)

    schema = pixels.select("video_id", "pos", "frame_no").schema.add("fg", "boolean")
    partitions = int(pixels.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return keyed.ordered_scan(pixels.where("v is not null"), ["video_id", "pos"], ["frame_no"], fold, schema, partitions)


def frame_stats(mask: DataFrame, width: int | None = None) -> DataFrame:
    """Foreground pixels, pixels, and with the width of a frame the box around the foreground, for each frame."""
    fg, pos = F.col("fg"), F.col("pos")
    box = [] if width is None else [f(F.when(fg, e)).cast("long").alias(f"{n}_{a}") for a, e in (("y", F.floor(pos / width)), ("x", pos % width)) for n, f in (("min", F.min), ("max", F.max))]
    return mask.groupBy("video_id", "frame_no").agg(F.count_if(fg).alias("n_fg"), F.count(fg).alias("n_px"), *box)


def choose_strategy(models: int, model_bytes: int = 24, broadcast_bytes: int = 256 << 20, aligned: bool = False) -> str:
    """local: files hold whole blocks; agg_join: the models fit a broadcast; else window over tiles."""
    return "local" if aligned else "agg_join" if models * model_bytes < broadcast_bytes else "window"


def stored_model(pixels: DataFrame, block: int) -> DataFrame:
    """The block models as a table of their own, for later frames or audits."""
    return written(moments(in_blocks(pixels, block)))

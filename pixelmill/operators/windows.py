"""Sliding windows over rasters: enumeration, tiles with a halo, scores, threshold, and non-maximum suppression.

A window is known by its top left corner in the raster's own coordinates, whichever tile it was scored in. Rasters of
many images take the names of the columns that tell images apart (``by``): every key, window and join then holds them too.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pixelmill.operators.homography import apply_point


def grid(spark, height: int, width: int, h: int, w: int, step: int = 1) -> DataFrame:
    """(y, x) of every window of h x w in a raster: as many as pixels where the step is 1."""
    ys, xs = spark.range(0, height - h + 1, step).withColumnRenamed("id", "y"), F.sequence(F.lit(0).cast("long"), F.lit(width - w).cast("long"), F.lit(step).cast("long"))
    return ys.select("y", F.explode(xs).alias("x")) if width >= w else ys.where("false").withColumn("x", F.lit(0).cast("long"))


def image_grid(images: DataFrame, h: int, w: int, step: int = 1, by: tuple[str, ...] = ("image_id",)) -> DataFrame:
    """(by, y, x) of every window of h x w in each image of (by, height, width); an image smaller than a window has none."""
    at = lambda size, n: F.explode(F.expr(f"if({size} >= {n}, sequence(0L, cast({size} - {n} as bigint), cast({step} as bigint)), cast(array() as array<bigint>))"))
    return images.select(*by, "width", at("height", h).alias("y")).select(*by, "y", at("width", w).alias("x"))


def tiles(raster: DataFrame, per_tile: int, h: int, w: int, by: tuple[str, ...] = ()) -> DataFrame:
    """(tile_y, tile_x, y, x, v): each pixel with every tile that needs it. A tile owns per_tile x per_tile windows and reaches h - 1 and w - 1 pixels past them.

    With per_tile equal to the window's size and disjoint windows nothing is stored twice; more windows a tile store less and allow fewer tasks.
    """
    reach = lambda c, size: F.sequence(F.greatest(F.lit(0).cast("long"), F.floor((F.col(c) - (size - 1)) / per_tile)), F.floor(F.col(c) / per_tile))
    return raster.withColumn("tile_y", F.explode(reach("y", h))).withColumn("tile_x", F.explode(reach("x", w))).select(*by, "tile_y", "tile_x", "y", "x", "v")


def disjoint_tiles(raster: DataFrame, h: int, w: int, by: tuple[str, ...] = ()) -> DataFrame:
    """(tile_y, tile_x, off_y, off_x, n, total): windows that share no pixel, each with its offset."""
    ty, tx = F.floor(F.col("y") / h), F.floor(F.col("x") / w)
    return raster.groupBy(*by, ty.alias("tile_y"), tx.alias("tile_x")).agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("total")).select(*by, "tile_y", "tile_x", (F.col("tile_y") * h).alias("off_y"), (F.col("tile_x") * w).alias("off_x"), "n", "total")


def redundancy(raster: DataFrame, sizes: list[int], h: int, w: int) -> DataFrame:
    """(per_tile, tiles, stored, source): pixels stored against pixels there are, for tiles of several sizes."""
    out = None
    for p in sizes:
        one = tiles(raster, p, h, w).agg(F.count_distinct("tile_y", "tile_x").alias("tiles"), F.count(F.lit(1)).alias("stored")).select(F.lit(p).alias("per_tile"), "tiles", "stored")
        out = one if out is None else out.unionByName(one)
    return out.join(F.broadcast(raster.agg(F.count(F.lit(1)).alias("source"))))


def box_scores(raster: DataFrame, h: int, w: int, by: tuple[str, ...] = ()) -> DataFrame:
    """(y, x, confidence): the sum in each window that has its first pixel's row and column from 0; absent pixels count nothing.

    Rows first and columns next: h + w terms for a window instead of h w.
    """
    along_x, along_y = Window.partitionBy(*by, "y").orderBy("x").rangeBetween(0, w - 1), Window.partitionBy(*by, "x").orderBy("y").rangeBetween(0, h - 1)
    rows = _filled(raster, by)
    part = rows.withColumn("r", F.sum("v").over(along_x))
    return part.withColumn("confidence", F.sum("r").over(along_y)).select(*by, "y", "x", "confidence")


def box_scores_tiled(raster: DataFrame, h: int, w: int, per_tile: int, by: tuple[str, ...] = ()) -> DataFrame:
    """The same inside tiles with a halo: each tile scores the windows it owns."""
    cells = tiles(_filled(raster, by), per_tile, h, w, by)
    own = lambda c, t, size: F.sequence(F.greatest(F.col(t) * per_tile, F.col(c) - (size - 1)), F.least((F.col(t) + 1) * per_tile - 1, F.col(c)))
    each = cells.withColumn("oy", F.explode(own("y", "tile_y", h))).withColumn("ox", F.explode(own("x", "tile_x", w)))
    return each.groupBy(*by, F.col("oy").alias("y"), F.col("ox").alias("x")).agg(F.sum("v").alias("confidence"))


def box_scores_table(raster: DataFrame, h: int, w: int, by: tuple[str, ...] = ()) -> DataFrame:
    """The same from a summed-area table: four look-ups for a window of any size."""
    rows = _filled(raster, by)
    up_x, up_y = Window.partitionBy(*by, "y").orderBy("x"), Window.partitionBy(*by, "x").orderBy("y")
    table = rows.withColumn("r", F.sum("v").over(up_x.rowsBetween(Window.unboundedPreceding, 0))).withColumn("sat", F.sum("r").over(up_y.rowsBetween(Window.unboundedPreceding, 0)))
    before = lambda w_: F.coalesce(F.lag("d").over(w_), F.lit(0))
    down = table.withColumn("d", F.last("sat").over(up_y.rangeBetween(0, h - 1)) - F.coalesce(F.lag("sat").over(up_y), F.lit(0)))
    return down.withColumn("confidence", F.last("d").over(up_x.rangeBetween(0, w - 1)) - before(up_x)).select(*by, "y", "x", "confidence")


def _filled(raster: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Every cell of a raster's extent, absent ones as zeros. Without ``by`` the extent is one row, which is broadcast."""
    ys, xs = raster.select(*by, "y").distinct(), raster.groupBy(*by).agg(F.min("x").alias("a"), F.max("x").alias("b"))
    every = (ys.join(xs, [*by]) if by else ys.join(F.broadcast(xs))).select(*by, "y", F.explode(F.sequence("a", "b")).alias("x"))
    return every.join(raster.select(*by, "y", "x", "v"), [*by, "y", "x"], "left").select(*by, "y", "x", F.coalesce("v", F.lit(0).cast("long")).alias("v"))


def over_threshold(scores: DataFrame, thresh: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Windows above the threshold, each once even if two tiles scored it."""
    if thresh < 0:
        raise ValueError("confidences under zero can't win a maximum that starts at zero")
    return scores.where(F.col("confidence") > thresh).groupBy(*by, "y", "x").agg(F.max("confidence").alias("confidence"))


def suppress(scores: DataFrame, size: int, thresh: int, ties: str = "strict", strategy: str = "emit", by: tuple[str, ...] = ()) -> DataFrame:
    """(y, x, confidence) of the windows that beat the kept windows within (size - 1) / 2 rows and columns.

    ties: strict (a window has to be greater than all), keep (equals stay), first (of equals the first by y, x).
    emit: each kept window goes to its size^2 neighbourhood, and maxima are combined before the shuffle.
    separable: maxima along rows, then along columns: 2 size terms. join: kept windows meet by grid cells.
    """
    if size % 2 == 0 or size < 1:
        raise ValueError("the neighbourhood's length has to be odd")
    r, kept = size // 2, over_threshold(scores, thresh, by)
    if strategy == "emit":
        return _suppress_emit(kept, r, ties, by)
    if strategy == "join":
        return _suppress_join(kept, kept, r, ties, by)
    if strategy == "separable":
        if ties != "keep":
            # Few windows equal the maximum around them; only these have to be held against their equals.
            return _suppress_join(_suppress_separable(kept, r, by), kept, r, ties, by)
        return _suppress_separable(kept, r, by)
    raise ValueError(f"unknown strategy {strategy!r}")


def _order(ties: str) -> list[Column]:
    return [-F.col("sy"), -F.col("sx")] if ties == "first" else []


def _suppress_emit(kept: DataFrame, r: int, ties: str, by: tuple[str, ...]) -> DataFrame:
    offsets = F.sequence(F.lit(-r), F.lit(r))
    sent = kept.select(*by, F.col("y").alias("sy"), F.col("x").alias("sx"), "confidence", F.explode(offsets).alias("dy")).select("*", F.explode(offsets).alias("dx"))
    own = (F.col("dy") == 0) & (F.col("dx") == 0)
    rank = F.struct("confidence", *(c.alias(f"o{i}") for i, c in enumerate(_order(ties))))
    got = sent.groupBy(*by, (F.col("sy") + F.col("dy")).alias("y"), (F.col("sx") + F.col("dx")).alias("x")).agg(F.max(F.when(own, rank)).alias("mine"), F.max(F.when(~own, rank)).alias("other"))
    beats = F.col("mine") > F.col("other") if ties != "keep" else F.col("mine") >= F.col("other")
    return got.where(F.col("mine").isNotNull() & (F.col("other").isNull() | beats)).select(*by, "y", "x", F.col("mine.confidence").alias("confidence"))


def _suppress_join(windows: DataFrame, kept: DataFrame, r: int, ties: str, by: tuple[str, ...]) -> DataFrame:
    """A window goes when a rival of the kept ones in its own or a neighbouring grid cell is as near and better. Cells are as wide as the neighbourhood's radius."""
    side = max(1, r)
    cell = lambda c: F.floor(F.col(c) / side)
    near = F.sequence(F.lit(-1), F.lit(1))
    a = windows.select(*by, "y", "x", "confidence", cell("y").alias("cy"), cell("x").alias("cx"))
    b = kept.select(*(F.col(c).alias(f"__{c}") for c in by), F.col("y").alias("by"), F.col("x").alias("bx"), F.col("confidence").alias("bc"), F.explode(near).alias("ny")).select("*", F.explode(near).alias("nx")).select(*(f"__{c}" for c in by), "by", "bx", "bc", (F.floor(F.col("by") / side) + F.col("ny")).alias("cy"), (F.floor(F.col("bx") / side) + F.col("nx")).alias("cx"))
    better = {"strict": F.col("bc") >= F.col("confidence"), "keep": F.col("bc") > F.col("confidence")}.get(ties)
    if better is None:
        better = (F.col("bc") > F.col("confidence")) | ((F.col("bc") == F.col("confidence")) & (F.struct("by", "bx") < F.struct("y", "x")))
    rival = (F.abs(F.col("by") - F.col("y")) <= r) & (F.abs(F.col("bx") - F.col("x")) <= r) & ~((F.col("by") == F.col("y")) & (F.col("bx") == F.col("x")))
    for c in by:
        rival &= F.col(f"a.{c}") == F.col(f"b.__{c}")
    return a.alias("a").join(b.alias("b"), (F.col("a.cy") == F.col("b.cy")) & (F.col("a.cx") == F.col("b.cx")) & rival & better, "left_anti").select(*by, "y", "x", "confidence")


def _suppress_separable(kept: DataFrame, r: int, by: tuple[str, ...]) -> DataFrame:
    """Equal winners: the maximum along the row, spread over the rows in reach, against the window's own confidence."""
    spread = kept.select(*by, F.col("y").alias("sy"), "x", "confidence", F.explode(F.sequence(F.lit(-r), F.lit(r))).alias("dy")).groupBy(*by, (F.col("sy") + F.col("dy")).alias("y"), "x").agg(F.max("confidence").alias("col_max"))
    rows = spread.withColumn("best", F.max("col_max").over(Window.partitionBy(*by, "y").orderBy("x").rangeBetween(-r, r)))
    return kept.join(rows.select(*by, "y", "x", "best"), [*by, "y", "x"]).where("confidence >= best").select(*by, "y", "x", "confidence")


def choose_suppression(kept_share: float, size: int) -> str:
    return "emit" if kept_share * size * size < 50 and size <= 15 else "separable" if kept_share > 0.1 else "join"


def quads(windows: DataFrame, h: int, w: int, matrix: list[float]) -> DataFrame:
    """(y, x, corner, qy, qx): the four corners of each window after a projective map."""
    corners = F.array(*(F.struct(F.lit(i).alias("corner"), (F.col("x") + dx).cast("double").alias("cx"), (F.col("y") + dy).cast("double").alias("cy")) for i, (dy, dx) in enumerate(((0, 0), (0, w), (h, w), (h, 0)))))
    each = windows.select("y", "x", F.inline(corners))
    px, py = apply_point([F.lit(float(m)) for m in matrix], F.col("cx"), F.col("cy"))
    return each.select("y", "x", "corner", F.round(py, 6).alias("qy"), F.round(px, 6).alias("qx"))


def pyramid(raster: DataFrame, scales: list[int], by: tuple[str, ...] = ()) -> DataFrame:
    """(scale, y, x, v): sums over scale x scale boxes, for each scale."""
    each = raster.withColumn("scale", F.explode(F.array(*map(F.lit, scales))))
    return each.groupBy(*by, "scale", F.floor(F.col("y") / F.col("scale")).alias("y"), F.floor(F.col("x") / F.col("scale")).alias("x")).agg(F.sum("v").alias("v"))


def text_windows(docs: DataFrame, size: int, step: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, start, n_chars): windows of so many words."""
    words = F.filter(F.split(F.lower(text), "[^a-z]+"), lambda x: x != "")
    each = docs.select(key, words.alias("w")).where(F.size("w") >= size)
    at = F.explode(F.sequence(F.lit(0), F.size("w") - size, F.lit(step))).alias("start")
    return each.select(key, "w", at).select(key, "start", F.length(F.array_join(F.slice("w", F.col("start") + 1, F.lit(size)), "")).alias("n_chars"))

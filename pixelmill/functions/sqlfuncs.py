"""Functions for Spark SQL: px_quantize(array), px_hog(array, height, width), h_compose(a, b), h_inverse(h), h_apply(h, x, y), sliding_windows(height, width, h, w, step), block_mask(TABLE, p, q), and the table functions of the methods."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from pixelmill.operators.features import descriptor
from pixelmill.operators.homography import AdjacencyMerge
from pixelmill.operators.normalize import MinMaxScale


@udtf(returnType="y bigint, x bigint")
class SlidingWindows:
    def eval(self, height: int, width: int, h: int, w: int, step: int):
        for y in range(0, height - h + 1, step):
            for x in range(0, width - w + 1, step):
                yield y, x


@udtf(returnType="video_id bigint, frame_no bigint, pos int, v bigint, fg boolean")
class BlockMask:
    """The mask of a block for PARTITION BY (video_id, block, pos): a pixel is foreground when it lies more than p / q standard deviations from its block's mean. Holds the values of one pixel of one block."""

    def __init__(self):
        self.rows, self.z = [], (5, 2)

    def eval(self, row, p: int, q: int):
        self.rows.append((row["video_id"], row["frame_no"], row["pos"], row["v"]))
        self.z = p, q

    def terminate(self):
        values = [r[3] for r in self.rows if r[3] is not None]
        c, s, ss = len(values), sum(values), sum(v * v for v in values)
        p, q = self.z
        for row in self.rows:
            yield *row, None if row[3] is None else (q * (c * row[3] - s)) ** 2 > p * p * (c * ss - s * s)


def px_hog():
    """The gradient histogram of an image, for batches of rows."""

    def describe(pixels: pd.Series, height: pd.Series, width: pd.Series) -> pd.Series:
        return pd.Series([None if p is None else descriptor(p, h, w) for p, h, w in zip(pixels, height, width, strict=True)])

    return F.pandas_udf(describe, "array<double>")


#: Scalar functions as SQL bodies, so that they stay in the JVM.
BODIES = {
    "px_quantize": ("a ARRAY<DOUBLE>", "ARRAY<BIGINT>", "transform(a, x -> CAST(floor((x + 1) * 127.5) AS BIGINT))"),
    "h_compose": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "array(" + ", ".join(f"a[{3 * i}] * b[{j}] + a[{3 * i + 1}] * b[{3 + j}] + a[{3 * i + 2}] * b[{6 + j}]" for i in range(3) for j in range(3)) + ")"),
    "h_inverse": ("m ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "array(" + ", ".join(f"m[{a}] * m[{b}] - m[{c}] * m[{d}]" for a, b, c, d in ((4, 8, 5, 7), (2, 7, 1, 8), (1, 5, 2, 4), (5, 6, 3, 8), (0, 8, 2, 6), (2, 3, 0, 5), (3, 7, 4, 6), (1, 6, 0, 7), (0, 4, 1, 3))) + ")"),
    "h_apply": ("m ARRAY<DOUBLE>, x DOUBLE, y DOUBLE", "STRUCT<x: DOUBLE, y: DOUBLE>", "named_struct('x', try_divide(m[0] * x + m[1] * y + m[2], m[6] * x + m[7] * y + m[8]), 'y', try_divide(m[3] * x + m[4] * y + m[5], m[6] * x + m[7] * y + m[8]))"),
}


def register(spark: SparkSession) -> None:
    for name, (args, out, body) in BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {out} RETURN {body}")
    spark.udf.register("px_hog", px_hog())
    spark.udtf.register("block_mask", BlockMask)
    spark.udtf.register("sliding_windows", SlidingWindows)
    spark.udtf.register("minmax_scale", MinMaxScale)
    spark.udtf.register("adjacency_merge", AdjacencyMerge)

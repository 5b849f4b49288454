"""Registration of frames to a reference, warping, stable views and mosaics."""

from __future__ import annotations

import functools
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pixelmill.operators import homography as hg


#: Pixels of reference frames that travel to every task; more are joined by clip.
MAX_REFERENCE_PIXELS = 50_000_000


def best_shift(ref, x):
    """(dy, dx, residual) of the cyclic shift of ref that is nearest to x by squared difference: ties to the smallest dy + dx, then dy, dx.

    All shifts at once: the squared difference is what both images hold less twice their correlation, which two
    transforms give. Products of whole numbers are whole, so rounding makes the scores exact.
    """
    import numpy as np

    corr = np.fft.irfft2(np.fft.rfft2(x) * np.conj(np.fft.rfft2(ref)), s=ref.shape)
    whole = np.rint(corr)
    if np.abs(corr - whole).max() > 0.25:  # values too large for exact transforms
        whole = np.array([[int((np.roll(ref, (dy, dx), (0, 1)) * x).sum()) for dx in range(ref.shape[1])] for dy in range(ref.shape[0])])
    d = int((ref * ref).sum()) + int((x * x).sum()) - 2 * whole.astype(np.int64)
    dy, dx = np.nonzero(d == d.min())
    first = np.lexsort((dx, dy, dy + dx))[0]
    return int(dy[first]), int(dx[first]), int(d.min())


def phase_shift(ref, x):
    """(dy, dx) by phase correlation."""
    import numpy as np

    cross = np.fft.fft2(x - x.mean()) * np.conj(np.fft.fft2(ref - ref.mean()))
    peak = np.fft.ifft2(cross / np.maximum(np.abs(cross), 1e-12)).real
    return tuple(int(i) for i in np.unravel_index(peak.argmax(), peak.shape))


def to_reference(frames: DataFrame, frame_no: int, width: int, kind: str = "ssd", limit: float | None = None, on_failure: str = "null") -> DataFrame:
    """(video_id, frame_no, dy, dx, residual, ok, pixels): every frame in the coordinates of its clip's reference, the frame of that number.

    Map only while the references of all clips are small enough to travel (MAX_REFERENCE_PIXELS); more are joined by clip.
    A frame whose residual for a pixel is above the limit isn't registered: it is marked, with null pixels, or dropped.
    So are the frames of a clip without that number. Two references in a clip are an error.
    """
    refs = frames.where(F.col("frame_no") == frame_no).select(F.col("video_id").alias("__clip"), F.col("pixels").alias("__ref"))
    size = refs.groupBy("__clip").agg(F.count(F.lit(1)).alias("n"), F.sum(F.size("__ref")).alias("px")).agg(F.max("n").alias("most"), F.coalesce(F.sum("px"), F.lit(0)).alias("px")).first()
    if not size["most"] or size["most"] > 1:
        raise ValueError(f"there are {size['most'] or 0} frames with the reference's number in a clip")
    side = F.broadcast(refs) if size["px"] <= MAX_REFERENCE_PIXELS else refs

    def one(p, r):
        import numpy as np

        if r is None:
            return None, None, None, False, None
        ref = np.asarray(r, np.int64).reshape(-1, width)
        x = np.asarray(p, np.int64).reshape(ref.shape)
        dy, dx = best_shift(ref, x)[:2] if kind == "ssd" else phase_shift(ref, x)
        back = np.roll(x, (-dy, -dx), (0, 1))
        residual = int(((back - ref) ** 2).sum())
        ok = limit is None or residual <= limit * ref.size
        return dy, dx, residual, ok, back.ravel() if ok else None

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.bool_(), pa.list_(pa.int64()))
        for b in batches:
            pixels, of = b.column(2).values.to_numpy(), b.column(2).offsets.to_numpy()
            refs, at, absent = b.column(3).values.to_numpy(), b.column(3).offsets.to_numpy(), b.column(3).is_null().to_pylist()
            out = [one(pixels[of[i] : of[i + 1]], None if absent[i] else refs[at[i] : at[i + 1]]) for i in range(b.num_rows)]
            rows = pa.RecordBatch.from_arrays([b.column(0), b.column(1), *(pa.array([o[i] for o in out], t) for i, t in enumerate(kinds))], names=["video_id", "frame_no", "dy", "dx", "residual", "ok", "pixels"])
            yield rows.filter(rows.column(5)) if on_failure == "drop" else rows

    rows = frames.select(F.col("video_id").cast("long").alias("video_id"), F.col("frame_no").cast("long").alias("frame_no"), F.col("pixels").cast("array<bigint>").alias("pixels"))
    joined = rows.join(side, F.col("video_id") == F.col("__clip"), "left").select("video_id", "frame_no", "pixels", F.col("__ref").cast("array<bigint>").alias("ref"))
    return joined.mapInArrow(run, "video_id long, frame_no long, dy int, dx int, residual long, ok boolean, pixels array<bigint>")


def estimate_homography(src, dst):
    """Direct linear transform with normalised points, from 4 correspondences or more: 3 x 3, last entry 1."""
    import numpy as np

    def normal(p):
        m = p.mean(0)
        s = np.sqrt(2) / max(np.linalg.norm(p - m, axis=1).mean(), 1e-12)
        return np.array([[s, 0, -s * m[0]], [0, s, -s * m[1]], [0, 0, 1]])

    src, dst = np.asarray(src, float), np.asarray(dst, float)
    a, b = normal(src), normal(dst)
    p, q = src @ a[:2, :2].T + a[:2, 2], dst @ b[:2, :2].T + b[:2, 2]
    rows = []
    for (x, y), (u, v) in zip(p, q, strict=True):
        rows += [[-x, -y, -1, 0, 0, 0, u * x, u * y, u], [0, 0, 0, -x, -y, -1, v * x, v * y, v]]
    h = np.linalg.inv(b) @ np.linalg.svd(np.array(rows))[2][-1].reshape(3, 3) @ a
    return h / h[2, 2]


@functools.lru_cache(maxsize=256)
def _samples(n: int, rounds: int, seed: int):
    """The places of four among n correspondences for each round: they depend on nothing else, so pairs of frames share them."""
    import numpy as np

    rng = np.random.default_rng(seed)
    return np.array([rng.choice(n, 4, replace=False) for _ in range(rounds)])


def _estimate_fours(src, dst):
    """estimate_homography for many sets of four at once (rounds, 4, 2)."""
    import numpy as np

    def normal(p):
        m = p.mean(1)
        s = np.sqrt(2) / np.maximum(np.linalg.norm(p - m[:, None], axis=2).mean(1), 1e-12)
        out = np.zeros((len(p), 3, 3))
        out[:, 0, 0] = out[:, 1, 1] = s
        out[:, 0, 2], out[:, 1, 2], out[:, 2, 2] = -s * m[:, 0], -s * m[:, 1], 1
        return out

    a, b = normal(src), normal(dst)
    p, q = (x @ t[:, :2, :2].transpose(0, 2, 1) + t[:, None, :2, 2] for x, t in ((src, a), (dst, b)))
    x, y, u, v = p[..., 0], p[..., 1], q[..., 0], q[..., 1]
    one, zero = np.ones_like(x), np.zeros_like(x)
    odd = np.stack([-x, -y, -one, zero, zero, zero, u * x, u * y, u], -1)
    even = np.stack([zero, zero, zero, -x, -y, -one, v * x, v * y, v], -1)
    rows = np.stack([odd, even], 2).reshape(len(src), 8, 9)
    rows[~np.isfinite(rows).all((1, 2))] = 0  # no map agrees with a point that isn't finite, nor may it fail the others
    h = np.linalg.inv(b) @ np.linalg.svd(rows)[2][:, -1].reshape(-1, 3, 3) @ a
    with np.errstate(all="ignore"):
        return h / h[:, 2:, 2:]


def robust_homography(src, dst, rounds: int = 200, limit: float = 1.0, seed: int = 0):
    """The transform that most correspondences agree with, and which they are; samples come from a seeded order, so runs agree. All samples are solved at once."""
    import numpy as np

    src, dst = np.asarray(src, float), np.asarray(dst, float)
    if len(src) < 4:
        raise ValueError("four correspondences are needed")
    pick = _samples(len(src), rounds, seed)
    h = _estimate_fours(src[pick], dst[pick])
    with np.errstate(all="ignore"):
        mapped = np.hstack([src, np.ones((len(src), 1))]) @ h.transpose(0, 2, 1)
        inside = np.linalg.norm(mapped[..., :2] / mapped[..., 2:] - dst, axis=2) < limit
    best = inside[inside.sum(1).argmax()]  # the first of those with most
    if best.sum() < 4:
        raise ValueError("no four correspondences agree")
    return estimate_homography(src[best], dst[best]), best


def pair_homographies(matches: DataFrame, rounds: int = 200, limit: float = 1.0, keys: tuple[str, str] = ("src", "dst")) -> DataFrame:
    """(src, dst, h00..h22, n, inliers, ok): the plane-to-plane map of each pair of frames, from its point correspondences (keys, xs, ys, xd, yd).

    The map that most of them agree with, refitted to those; a pair without four that agree isn't registered: ok is false
    and its map null. A group holds the matches of one pair, which a detector bounds.
    """

    def fit(key, pdf):
        import pandas as pd

        pdf = pdf.sort_values(["xs", "ys", "xd", "yd"], kind="stable")
        try:
            h, inside = robust_homography(pdf[["xs", "ys"]].to_numpy(), pdf[["xd", "yd"]].to_numpy(), rounds, limit)
            row = [*key, *h.ravel().tolist(), len(pdf), int(inside.sum()), True]
        except ValueError:
            row = [*key, *[None] * 9, len(pdf), 0, False]
        return pd.DataFrame([row], columns=[*keys, *hg.H, "n", "inliers", "ok"])

    kinds = ", ".join(f"{k} long" for k in keys)
    rows = matches.select(*(F.col(k).cast("long").alias(k) for k in keys), *(F.col(c).cast("double").alias(c) for c in ("xs", "ys", "xd", "yd")))
    # Few bytes and much work: dealt by number, else Spark makes one task of small partitions.
    tasks = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(tasks, *keys).groupBy(*keys).applyInPandas(fit, f"{kinds}, {', '.join(f'{h} double' for h in hg.H)}, n long, inliers long, ok boolean")


def warp_nearest(pixels: DataFrame, width: int, height: int, matrix: list[float]) -> DataFrame:
    """(video_id, frame_no, pos, v): the image after a map, by looking up the nearest source pixel of each target pixel; null outside."""
    y, x = F.floor(F.col("pos") / width).cast("double"), (F.col("pos") % width).cast("double")
    back = hg.inverse([F.lit(float(m)) for m in matrix])
    sx, sy = hg.apply_point(back, x, y)
    at = pixels.select("video_id", "frame_no", "pos", F.floor(sx + 0.5).cast("long").alias("sx"), F.floor(sy + 0.5).cast("long").alias("sy"))
    inside = F.col("sx").between(0, width - 1) & F.col("sy").between(0, height - 1)
    at = at.withColumn("source", F.when(inside, F.col("sy") * width + F.col("sx")))
    side = pixels.select("video_id", "frame_no", F.col("pos").alias("source"), "v")
    return at.join(side, ["video_id", "frame_no", "source"], "left").select("video_id", "frame_no", "pos", "v")


def warp(image, matrix, interp: str = "nearest"):
    """The same for one image in numpy; bilinear on request. nan outside."""
    import numpy as np

    h, w = image.shape
    ys, xs = np.indices(image.shape)
    p = np.linalg.inv(np.asarray(matrix, float).reshape(3, 3)) @ np.stack([xs.ravel(), ys.ravel(), np.ones(xs.size)])
    sx, sy = p[0] / p[2], p[1] / p[2]
    out = np.full(image.size, np.nan)
    if interp == "nearest":
        ix, iy = np.floor(sx + 0.5).astype(int), np.floor(sy + 0.5).astype(int)
        ok = (ix >= 0) & (ix < w) & (iy >= 0) & (iy < h)
        out[ok] = image[iy[ok], ix[ok]]
    else:
        ix, iy = np.floor(sx).astype(int), np.floor(sy).astype(int)
        ok = (ix >= 0) & (ix < w - 1) & (iy >= 0) & (iy < h - 1)
        fx, fy = sx[ok] - ix[ok], sy[ok] - iy[ok]
        g = lambda a, b: image[iy[ok] + a, ix[ok] + b]
        out[ok] = g(0, 0) * (1 - fx) * (1 - fy) + g(0, 1) * fx * (1 - fy) + g(1, 0) * (1 - fx) * fy + g(1, 1) * fx * fy
    return out.reshape(h, w)


def mosaic(pixels: DataFrame, links: DataFrame, width: int, blend: str = "mean") -> DataFrame:
    """(dst, cy, cx, n, v): pixels of frames on the canvas of the frame they are linked to. pixels: vertex, pos, v; links: src, dst, h... blend: mean, or last by vertex."""
    p = pixels.join(links.select(F.col("src").alias("vertex"), "dst", *hg.H), "vertex")
    x, y = hg.apply_point(hg.entries(), (F.col("pos") % width).cast("double"), F.floor(F.col("pos") / width).cast("double"))
    at = p.select("dst", "vertex", F.floor(y + 0.5).cast("long").alias("cy"), F.floor(x + 0.5).cast("long").alias("cx"), "v")
    value = F.round(F.sum("v") / F.count(F.lit(1)), 6) if blend == "mean" else F.max_by("v", F.struct("vertex", "v")).cast("double")
    return at.groupBy("dst", "cy", "cx").agg(F.count(F.lit(1)).alias("n"), value.alias("v"))

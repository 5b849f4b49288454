"""Exact top-k by inner product over an impact-ordered index, score at a time.

Vectors are dealt into blocks. In a block each dimension has two posting lists, of positive and of negative
components, sorted by size and cut into segments of falling quantised impact. A query takes the segments in the
order of the most that they can add, over all dimensions, and adds what is positive to its accumulators. What a
vector can still gain is bounded by the heads of the segments to come; vectors whose accumulator and bound don't
reach the k-th exact score so far are out for certain. The scan stops only when few enough stay possible, or no
segment is left, and all that stay possible are scored exactly.

A block's index is made once. Queries come to it in a stream, each with the best score that k vectors of another block
are known to reach, so a task holds one block and a batch of queries. Each block gives up to k rows for a query, and a
window keeps the best k of all.

Defined results: vectors that are null, or hold a null or a component that isn't finite, take no part; shorter
vectors, empty ones too, count as if zeros followed; a row with a null id is a candidate, last among ties, and no query; repeated
rows are candidates for each other; an empty table gives an empty result; columns that aren't named are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pixelmill.llm.common import cut_lineage, row_id, table

K, SCALE, EVERY = 5, 256, 50
#: Rows of a block of vectors: the bound of one task's memory.
BLOCK_ROWS = 8192
#: Quantised impacts of a posting list.
LEVELS = 8
#: Segments between two looks at the bound; vectors that may stay possible when the scan stops.
LOOK, FEW = 64, 128


def integer_vectors(df: DataFrame, vector: str, key: str, scale: int = SCALE) -> DataFrame:
    """(key, v): floor of each component times scale, for the vectors that take part."""
    v = F.transform(F.col(vector), lambda x: F.floor(x.cast("double") * scale).cast("long"))
    finite = F.forall(F.col(vector), lambda x: x.isNotNull() & (F.abs(x.cast("double")) < float("inf")))
    return df.where(F.col(vector).isNotNull() & F.coalesce(finite, F.lit(False))).select(F.col(key).alias("key"), v.alias("v"))


class ImpactIndex:
    """Posting segments of one block of integer vectors."""

    def __init__(self, x, ties):
        import numpy as np

        self.x, self.ties = x, ties
        self.parts: dict[tuple[int, int], list] = {}
        for d in range(x.shape[1]):
            for sign in (1, -1):
                at = np.flatnonzero(sign * x[:, d] > 0)
                if len(at):
                    size = np.abs(x[at, d])
                    order = np.argsort(-size, kind="stable")
                    at, size = at[order], size[order]
                    step = max(1, -(-int(size[0]) // LEVELS))
                    cuts = np.flatnonzero(np.diff(-(-size // step))) + 1
                    self.parts[d, sign] = [(int(s[0]), a, s) for a, s in zip(np.split(at, cuts), np.split(size, cuts), strict=True)]

    def search(self, q, own: int, k: int, least: int | None = None):
        """(row, score) of the best k rows but ``own``, ties to the smaller of ``ties``; rows below ``least``, a score that k others are known to reach, may be left out."""
        import numpy as np

        lists = [(abs(int(w)), self.parts[d, 1 if w > 0 else -1]) for d, w in enumerate(q) if w and (d, 1 if w > 0 else -1) in self.parts]
        order = sorted(((w * seg[0], i, j) for i, (w, segs) in enumerate(lists) for j, seg in enumerate(segs)), reverse=True)
        ahead = [w * segs[0][0] for w, segs in lists]
        gain, left = np.zeros(len(self.x), np.int64), sum(ahead)
        alive = np.ones(len(self.x), bool)
        if own >= 0:
            alive[own] = False
        looked = False
        for n, (_, i, j) in enumerate(order, 1):
            w, segs = lists[i]
            gain[segs[j][1]] += w * segs[j][2]
            following = w * segs[j + 1][0] if j + 1 < len(segs) else 0
            left += following - ahead[i]
            ahead[i] = following
            if n % LOOK == 0:
                if not looked or n == 4 * LOOK:
                    looked, top = True, np.flatnonzero(alive)
                    if len(top) < k:
                        break
                    top = top[np.argpartition(-gain[top], min(len(top), 4 * k) - 1)[: 4 * k]]
                    score = np.sort(self.x[top] @ q)
                    least = int(score[-k]) if least is None else max(least, int(score[-k]))
                if np.count_nonzero(alive & (gain + left >= least)) <= FEW:
                    break
        possible = np.flatnonzero(alive if least is None else alive & (gain + left >= least))
        score = self.x[possible] @ q
        best = np.lexsort((self.ties[possible], -score))[:k]
        return possible[best], score[best]


def top_k(vectors: DataFrame, is_query, k: int = K, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows of ``vectors`` (key, v) where is_query holds, against all rows but the query's own.

    Each block is one group of rows, its vectors first and then the queries: the index is made once, and queries stream
    through it. Every query first asks the block of its own, and takes the score of its k-th best there to the others.
    """
    numbered = cut_lineage(vectors.withColumn("row", row_id()))
    sizes = numbered.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("v")).alias("dims")).first()
    blocks, dims = max(1, -(-sizes["n"] // block_rows)), sizes["dims"] or 1
    parts = int(vectors.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    numbered = numbered.withColumn("home", F.pmod(F.xxhash64("row"), F.lit(blocks)))
    none = F.lit(None).cast("long")
    data = numbered.select(F.col("home").alias("b"), F.lit(0).alias("asks"), "key", "row", "v", none.alias("least"))
    queries = numbered.where(is_query)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        def widen(column):
            out, of, flat = np.zeros((len(column), dims), np.int64), column.offsets.to_numpy(), column.values.to_numpy()
            for i in range(len(column)):
                out[i, : of[i + 1] - of[i]] = flat[of[i] : of[i + 1]]
            return out

        block, index, held, places, ids, numbers = None, None, [], {}, [], None
        for batch in batches:
            b, asks, row = (batch.column(i).to_numpy() for i in (0, 1, 3))
            key, least = batch.column(2).to_pylist(), batch.column(5).to_pylist()
            out = []
            cuts = [0, *(np.flatnonzero((b[1:] != b[:-1]) | (asks[1:] != asks[:-1])) + 1).tolist(), len(b)] if len(b) else [0]
            for start, end in zip(cuts, cuts[1:], strict=False):
                if b[start] != block:
                    block, index, held = b[start], None, []
                x = widen(batch.column(4).slice(start, end - start))
                if not asks[start]:
                    held.append((x, key[start:end], row[start:end]))
                    continue
                if index is None:
                    x0, ids, numbers = np.vstack([h[0] for h in held]) if held else x[:0], [i for h in held for i in h[1]], np.concatenate([h[2] for h in held]) if held else row[:0]
                    ties = np.empty(len(x0), np.int64)
                    ties[np.lexsort((numbers, [i or 0 for i in ids], [i is None for i in ids]))] = np.arange(len(x0))
                    index, places, held = ImpactIndex(x0, ties), {r: i for i, r in enumerate(numbers.tolist())}, []
                for j, q in enumerate(x, start):
                    at, score = index.search(q, places.get(int(row[j]), -1), k, least[j])
                    out += [(key[j], int(row[j]), ids[i], int(numbers[i]), int(s)) for i, s in zip(at, score, strict=True)]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], pa.int64()) for i in range(5)], names=["query_id", "query_row", "vec_id", "vec_row", "score"])

    def ask(asked: DataFrame) -> DataFrame:
        """asked: b, key, row, v, least."""
        rows = data.unionByName(asked.withColumn("asks", F.lit(1)))
        dealt = rows.repartition(max(parts, 2 * blocks) if blocks > 1 else 1, F.xxhash64("b")).sortWithinPartitions("b", "asks")
        return dealt.mapInArrow(run, "query_id long, query_row long, vec_id long, vec_row long, score long")

    best = Window.partitionBy("query_row").orderBy(F.desc("score"), F.asc_nulls_last("vec_id"), "vec_row")
    found = cut_lineage(ask(queries.select(F.col("home").alias("b"), "key", "row", "v", none.alias("least"))))
    if blocks > 1:
        known = found.groupBy("query_row").agg(F.min("score").alias("low"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= k).select(F.col("query_row").alias("row"), "low")
        others = queries.join(known, "row", "left").withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))).where("b <> home")
        found = found.unionByName(ask(others.select("b", "key", "row", "v", F.col("low").alias("least"))))
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op8_impact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = integer_vectors(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), "embedding", "vec_id")
    return top_k(vectors, F.col("key") % EVERY == 0)

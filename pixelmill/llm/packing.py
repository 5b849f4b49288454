"""Best-fit packing of tokenised documents into sequences, with certified partitions.

Documents are tokenised once; longer ones are cut into full sequences and a rest. The rests are dealt into
partitions of bounded size, and each is packed best fit decreasing. Dual feasible functions bound from below the
bins that the partition's lengths need; a partition whose count equals its bound is certified and settled. Where
there is a gap, the loosest bins are packed anew within the partition, over ever more of them. The partitions that keep
one hand the documents of their loosest bins to an exchange: these are pooled, packed anew, and taken when
that saves a bin. The pools are fewer each round, until one is left or all are certified.

Defined results: null and empty texts are one end token; repeated rows are packed one by one; an empty table
gives an empty result; columns that aren't named are not read.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.llm.common import cut_lineage, numbered_rows, row_id, slices, table, text_of, worker_store

CAPACITY, END_ID = 4096, 1
#: A partition holds about so many bins, and so many items at most on average: bounds of one task's memory.
PART_BINS, PART_ITEMS = 4096, 200_000
#: A partition that isn't certified gives so many of its loosest bins to the exchange.
LOOSE_BINS = 64
#: Tokens of a generation that a worker keeps (about 200 bytes each, in two generations), and the longest that is worth it.
CACHE_TOKENS, CACHE_CHARS = 600_000, 64
STOPS = frozenset(".,")


class _Encoder(dict):
    """Token between white space to its ids as bytes: the tokenizer's words never reach over white space, so a text's ids are those of its tokens.

    A token of letters alone is one word, for which the merge model is asked without the tokenizer's text stages; so are
    the letters before a full stop or comma. Tokens are kept in two generations: what the old one holds moves on when it
    is met again, so that a worker's memory is bounded and frequent tokens stay.
    """

    def __init__(self, path: str, cache_tokens: int = CACHE_TOKENS):
        import os

        super().__init__()
        self.cache_tokens = cache_tokens
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.old: dict[str, bytes] = {}
        # Letters reach the model as the characters that stand for their bytes.
        free = iter(range(256, 512))
        plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
        self.of_byte = [chr(i) if i in plain else chr(next(free)) for i in range(256)]
        # Where white space might mean something else to the tokenizer, and a letter whose lower case is two.
        self.odd = re.compile("[\x00-\x08\x0e-\x1f\x7f-\x9fİ]")

    def whole(self, text: str) -> bytes:
        import array

        return array.array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def word(self, letters: str) -> bytes:
        import array

        spelled = letters if letters.isascii() else "".join(map(self.of_byte.__getitem__, letters.encode()))
        return array.array("I", [t.id for t in self.model.tokenize(spelled)]).tobytes()

    def __missing__(self, token: str) -> bytes:
        ids = self.old.get(token)
        if ids is None:
            if token.isalpha():
                ids = self.word(token)
            elif token[-1] in STOPS and token[:-1].isalpha():
                ids = self[token[:-1]] + self[token[-1]]
            else:
                ids = self.whole(token)
        if len(token) <= CACHE_CHARS:
            if len(self) >= self.cache_tokens:
                self.old = dict(self)
                self.clear()
            self[token] = ids
        return ids

    def encode(self, text: str) -> bytes:
        import unicodedata

        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        if "<|" in text or self.odd.search(text):  # special tokens may hold anything
            return self.whole(text)
        return b"".join(map(self.__getitem__, text.lower().split()))


def encoder(path: str, cache_tokens: int = CACHE_TOKENS) -> _Encoder:
    store = worker_store()
    if ("words", path, cache_tokens) not in store:
        store["words", path, cache_tokens] = _Encoder(path, cache_tokens)
    return store["words", path, cache_tokens]


def default_tokenizer() -> str:
    from pixelmill import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def token_pieces(df: DataFrame, path: str, text: str = "text", key: str = "doc_id", capacity: int = CAPACITY, with_ids: bool = False, cache_tokens: int = CACHE_TOKENS) -> DataFrame:
    """key, piece, start, length, ids_crc32 (and ids) for each piece of each document."""
    rows = df.select(F.col(key).alias("key"), text_of(text).alias("__text"))
    schema = rows.select("key").schema.add("piece", "integer").add("start", "long").add("length", "long").add("ids_crc32", "long")
    schema = schema.add("ids", "binary") if with_ids else schema

    def run(batches: Iterator) -> Iterator:
        import zlib

        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow, encode, end = to_arrow_schema(schema), encoder(path, cache_tokens).encode, END_ID.to_bytes(4, "little")
        step = 4 * capacity
        for batch in slices(batches):
            out: list[tuple] = []
            for k, t in zip(batch.column(0).to_pylist(), (x.as_py() for x in batch.column(1)), strict=True):
                ids = encode(t) + end
                for piece, i in enumerate(range(0, len(ids), step)):
                    part = ids[i : i + step]
                    out.append((k, piece, i // 4, len(part) // 4, zlib.crc32(part), *([part] if with_ids else [])))
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in out], arrow.field(c).type) for c in range(len(arrow))], schema=arrow)

    return rows.mapInArrow(run, schema)


def best_fit_decreasing(lengths, capacity: int):
    """(bin, offset) of each length. Each goes to the fullest bin that still takes it."""
    import bisect

    import numpy as np

    order = np.argsort(-np.asarray(lengths), kind="stable")
    bins, offsets = np.zeros(len(order), np.int64), np.zeros(len(order), np.int64)
    room: list[int] = []  # distinct amounts of room, ascending
    having: dict[int, list[int]] = {}
    n = 0
    for i in order:
        size = int(lengths[i])
        at = bisect.bisect_left(room, size)
        if at == len(room):
            b, left, n = n, capacity, n + 1
        else:
            left = room[at]
            b = having[left].pop()
            if not having[left]:
                del having[left], room[at]
        bins[i], offsets[i] = b, capacity - left
        left -= size
        if left:
            if left not in having:
                having[left] = []
                bisect.insort(room, left)
            having[left].append(b)
    return bins, offsets, n


def lower_bound(lengths, capacity: int) -> int:
    """Bins that any packing needs, by two families of dual feasible functions.

    One, for each threshold a up to half: lengths over capacity - a count whole, those under a nothing, the rest as they are.
    The other, for each k: x counts floor((k + 1) x) / k, or x where (k + 1) x is whole.
    """
    import numpy as np

    count = np.bincount(np.asarray(lengths, np.int64), minlength=capacity + 1).astype(np.int64)
    x = np.arange(capacity + 1)
    mass, number = np.concatenate([[0], np.cumsum(count * x)]), np.concatenate([[0], np.cumsum(count)])
    a = np.arange(0, capacity // 2 + 1)
    middle = mass[capacity - a + 1] - mass[a]
    best = int((-(-(middle + capacity * (number[-1] - number[capacity - a + 1])) // capacity)).max())
    for k in range(1, 21):
        scaled = (k + 1) * x
        value = np.where(scaled % capacity == 0, x * k, capacity * (scaled // capacity))  # in units of capacity x k
        best = max(best, int(-(-int((value * count).sum()) // (capacity * k))))
    return best


def close_gap(lengths, bins, offsets, n: int, bound: int, capacity: int):
    """(bin, offset, bins) after documents of the loosest bins are packed anew, best fit decreasing, over ever more bins while there is a gap to the bound."""
    import numpy as np

    some = LOOSE_BINS
    while n > bound:
        fill = np.bincount(bins, weights=lengths, minlength=n)
        loose = np.argsort(fill, kind="stable")[:some]
        rows = np.flatnonzero(np.isin(bins, loose))
        own, at, m = best_fit_decreasing(lengths[rows], capacity)
        if m < len(loose):
            stay = np.setdiff1d(np.arange(n), loose)
            number = np.empty(n, np.int64)
            number[stay] = np.arange(len(stay))
            bins = np.where(np.isin(bins, loose), 0, number[bins])
            bins[rows], offsets[rows], n = len(stay) + own, at, len(stay) + m
        elif some >= n:
            break
        else:
            some *= 2
    return bins, offsets, n


def _pack(pdf, capacity: int, part: int, merge: bool):
    """Pack one partition; columns bin (0 is the loosest), offset, part, part_bins, part_bound. merge: keep the bins there are unless fewer do."""
    import numpy as np
    import pandas as pd

    lengths = pdf["length"].to_numpy()
    bins, offsets, n = best_fit_decreasing(lengths, capacity)
    if merge:
        old, _ = pd.factorize(pd.MultiIndex.from_frame(pdf[["part", "bin"]]))
        if old.max() + 1 <= n:
            bins, offsets, n = old, pdf["offset"].to_numpy().copy(), int(old.max()) + 1
    bound = lower_bound(lengths, capacity)
    bins, offsets, n = close_gap(lengths, bins, offsets, n, bound, capacity)
    fill = np.bincount(bins, weights=lengths, minlength=n)
    rank = np.empty(n, np.int64)
    rank[np.argsort(fill, kind="stable")] = np.arange(n)
    return pdf.assign(bin=rank[bins], offset=offsets, part=np.int64(part), part_bins=np.int64(n), part_bound=np.int64(bound))


def _packer(capacity: int, merge: bool):
    return lambda key, pdf: _pack(pdf, capacity, int(key[0]), merge)


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` (with a column length, from 1 to capacity) and, for each row, sequence_id, offset, bins_certified.

    pieces has to be a checkpoint or a table, as its rows are numbered.
    """
    columns = pieces.columns
    numbered = pieces.withColumn("item", row_id())
    full = numbered.where(F.col("length") == capacity).select(*columns, (-F.col("item") - 1).alias("sequence_id"), F.lit(0).cast("long").alias("offset"), F.lit(True).alias("bins_certified"))
    rest = numbered.where(F.col("length") < capacity)
    total = rest.agg(F.coalesce(F.sum("length"), F.lit(0)).alias("tokens"), F.count(F.lit(1)).alias("items")).first()
    parts = max(1, math.ceil(total["tokens"] / (capacity * PART_BINS)), math.ceil(total["items"] / PART_ITEMS))
    state = rest.withColumns({"part": F.pmod(F.xxhash64("item"), F.lit(parts)), "bin": F.lit(0).cast("long"), "offset": F.lit(0).cast("long"), "part_bins": F.lit(0).cast("long"), "part_bound": F.lit(0).cast("long"), "group": F.pmod(F.xxhash64("item"), F.lit(parts))})
    schema = state.schema
    settled, rounds = [], 0
    while True:
        first = rounds == 0
        packed = cut_lineage(state.groupBy("group").applyInPandas(_packer(capacity, not first), schema))
        loose = (F.col("part_bins") > F.col("part_bound")) & (F.col("bin") < LOOSE_BINS)
        number = F.lit(rounds << 58) + F.shiftleft(F.col("part"), 24) + F.col("bin")
        done = packed.select(*columns, number.alias("sequence_id"), "offset", (F.col("part_bins") == F.col("part_bound")).alias("bins_certified"), loose.alias("loose"))
        pooled = packed.where(loose).agg(F.count_distinct("part").alias("parts"), F.count_distinct("part", "bin").alias("bins"), F.count(F.lit(1)).alias("items")).first()
        if pooled["parts"] <= 1 or (not first and parts == 1):
            settled.append(done.drop("loose"))
            break
        settled.append(done.where("not loose").drop("loose"))
        rounds, parts = rounds + 1, min(parts - 1, max(1, math.ceil(pooled["bins"] / PART_BINS), math.ceil(pooled["items"] / PART_ITEMS)))
        # A partition's loose bins stay together, so that a pool's bins before and after can be compared.
        state = packed.where(loose).withColumn("group", F.pmod(F.xxhash64("part", F.lit(rounds)), F.lit(parts)))
    out = full
    for s in settled:
        out = out.unionByName(s)
    return out


def pack_documents(df: DataFrame, path: str | None = None, text: str = "text", key: str = "doc_id", capacity: int = CAPACITY, with_ids: bool = False, cache_tokens: int = CACHE_TOKENS) -> DataFrame:
    """A row for each piece: key, piece, start, length, ids_crc32 (and ids, little-endian), sequence_id, offset, bins_certified."""
    pieces = numbered_rows(token_pieces(df, path or default_tokenizer(), text, key, capacity, with_ids, cache_tokens))
    return pack(pieces, capacity).withColumnRenamed("key", key)


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents", "doc_id", "text"))

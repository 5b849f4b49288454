"""Quality rules by repetition coverage.

For several n-gram lengths, rolling hashes over a text's words tell which n-grams recur in it, and the rule
measures the share of the text's word characters that stand inside a recurring n-gram (coverage, so overlaps
count once). For the short lengths only the most frequent n-gram is measured, as prose repeats short phrases.
Duplicated lines are measured in characters too.

Defined results: null and empty texts have no words and fail; repeated rows are judged one by one; columns
that aren't named are not read; ``keep_good`` keeps all columns of the rows that stay.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.llm.common import slices, table, text_of

#: Fixed values of the base rule; the last one in hundredths of the words.
BASE_WINDOW, BASE_LEAST_WORDS, BASE_MOST_REPEATED = 5, 10, 20
SYMBOLS = b"#*$%&|<>"
#: Largest share of word characters inside the most frequent n-gram, by n.
TOP_SHARE = {1: 0.2, 2: 0.2, 3: 0.18, 4: 0.16}
#: Largest share of word characters inside n-grams that recur, by n.
COVER_SHARE = {5: 0.3, 6: 0.28, 8: 0.26, 10: 0.24}
#: Largest shares of lines, and of characters in lines, that repeat an earlier line.
LINE_SHARE, LINE_CHARS_SHARE = 0.4, 0.4
#: Largest number of symbols for a word.
SYMBOL_SHARE = 0.1
#: Words below which shares say little, so only the base rule is asked.
LEAST_WORDS = 50

FIELDS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, dup_line_chars long, top_share double, cover_share double"
KEPT = [f.split()[0] for f in FIELDS.split(", ")].index("kept")
_MULT = 0x9E3779B97F4A7C15


def _grams(ids, n: int):
    """Rolling hash of each n words; the polynomial's base is odd, so equal windows and only they agree but for a chance of 2^-64."""
    import numpy as np

    h = ids[: len(ids) - n + 1].copy()
    for i in range(1, n):
        h = h * np.uint64(_MULT) + ids[i : len(ids) - n + 1 + i]
    return h


def _recurring(h, n: int, total: int):
    """Mask of the words inside windows that occur twice or more."""
    import numpy as np

    order = np.argsort(h, kind="stable")
    s = h[order]
    twice = np.zeros(len(h), bool)
    equal = s[1:] == s[:-1]
    twice[1:] |= equal
    twice[:-1] |= equal
    starts = np.zeros(total + 1, np.int32)
    at = order[twice]
    starts[at] += 1  # windows start at distinct words
    np.subtract.at(starts, at + n, 1)
    return np.cumsum(starts[:-1]) > 0


def measure(text: str) -> tuple:
    """One row of FIELDS for a text."""
    import numpy as np

    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    n = len(words)
    word_chars = len(text) - sum(text.count(c) for c in "\x20\x09\x0a\x0b\x0c\x0d")
    symbols = len(raw) - len(raw.translate(None, SYMBOLS))
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    dup_lines = dup_chars = 0
    if len(set(lines)) < len(lines):
        seen: set[bytes] = set()
        for x in lines:
            if x in seen:
                dup_lines, dup_chars = dup_lines + 1, dup_chars + len(x)
            seen.add(x)
    repeated, top, cover = 0, 0.0, 0.0
    verdict = True
    if n >= BASE_WINDOW:
        first: dict[bytes, int] = {}
        ids = np.fromiter((first.setdefault(w, len(first)) for w in words), np.uint64, n)
        ids = (ids + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
        ids ^= ids >> np.uint64(32)
        again = _recurring(_grams(ids, BASE_WINDOW), BASE_WINDOW, n)
        repeated = int(again.sum())
        if n >= LEAST_WORDS:
            sizes = np.fromiter(map(len, words), np.int64, n)
            whole = max(1, int(sizes.sum()))
            for k, most in COVER_SHARE.items():
                if k > BASE_WINDOW and not repeated:
                    break  # a longer window that recurs holds a shorter one
                share = float(sizes[again if k == BASE_WINDOW else _recurring(_grams(ids, k), k, n)].sum()) / whole
                cover = max(cover, share)
                verdict &= share <= most
            for k, most in TOP_SHARE.items():
                h = _grams(ids, k)
                _, at, times = np.unique(h, return_index=True, return_counts=True)
                best = int(np.lexsort((at, -times))[0])  # of equally frequent ones the one that starts first
                if times[best] > 1:
                    share = float(sizes[at[best] : at[best] + k].sum() * times[best]) / whole
                    top = max(top, share)
                    verdict &= share <= most
    base_failed = n < BASE_LEAST_WORDS or 100 * repeated > BASE_MOST_REPEATED * n
    if lines and n >= LEAST_WORDS:
        verdict &= dup_lines <= LINE_SHARE * len(lines) and dup_chars <= LINE_CHARS_SHARE * sum(map(len, lines))
    verdict &= symbols <= SYMBOL_SHARE * n
    return n, word_chars, symbols, dup_lines, repeated, base_failed, not base_failed and bool(verdict), dup_chars, top, cover


def judge(df: DataFrame, keep: list[Column], text: str = "text") -> DataFrame:
    """The kept columns and FIELDS for each row."""
    rows = df.select(*keep, text_of(text).alias("__text"))
    schema = rows.drop("__text").schema
    for f in FIELDS.split(", "):
        schema = schema.add(*f.split())

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(schema)
        kept = len(schema) - len(FIELDS.split(", "))
        for batch in slices(batches):
            measured = [measure(x.as_py()) for x in batch.column(kept)]
            columns = [pa.array(c, arrow.field(kept + i).type) for i, c in enumerate(zip(*measured, strict=True))] if measured else [pa.array([], arrow.field(kept + i).type) for i in range(len(arrow) - kept)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:kept], *columns], schema=arrow)

    return rows.mapInArrow(run, schema)


def keep_good(df: DataFrame, text: str = "text") -> DataFrame:
    """The rows whose text is kept, with all columns as they were."""
    at = df.columns.index(text)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in slices(batches):
            yield batch.filter(pa.array([measure(x.as_py() or "")[KEPT] for x in batch.column(at)], pa.bool_()))

    return df.mapInArrow(run, df.schema)


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge(table(spark, sf_dir, "documents", "doc_id", "text"), [F.col("doc_id")])
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.round("top_share", 9).alias("top_share"), F.round("cover_share", 9).alias("cover_share"))

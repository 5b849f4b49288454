"""SentencePiece encoding and decoding with an Aho-Corasick automaton over the pieces.

One pass over a run of characters follows the automaton and its output links: the pieces that end at a position compete
to be the last one of the path up to there, so no second look at the text is needed. What they compete by is what the
model was made for. A unigram model has log-probabilities: the best sum wins (Viterbi). A merge model has the order of its
merges for scores, and the ids of its own library are those that merging gives: at each position exactly one piece can
follow the path that leads to its start without a merge across the boundary, which ``apart`` tells from the two pieces
alone. A character that no piece covers falls back to its bytes.

No piece holds a space mark after another character or a line break, so texts are cut before space marks and
around line breaks, and equal runs are encoded once per worker. Decoding gives back the text, byte by byte.

Defined results: null and empty texts have no ids; a literal space mark (U+2581) is spelled in bytes, so that it
isn't taken for a space; repeated rows are encoded one by one; columns that aren't named are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pixelmill.llm.common import slices, table, text_of, worker_store

MARK = "▁"
CACHE_RUNS = 1_000_000
#: How far the penalty of a character in bytes lies below the lowest score of a piece.
PENALTY = 10.0
#: At this score or below stand merges that come after all others.
LAST_MERGE = -1e8
#: Longest run that is worth keeping.
CACHE_CHARS = 64


class Pieces(dict):
    """Run of characters to its ids as little-endian bytes."""

    def __init__(self, path: str):
        import ahocorasick
        from sentencepiece import SentencePieceProcessor

        super().__init__()
        model = SentencePieceProcessor(model_file=path)
        self.pieces = [model.id_to_piece(i) for i in range(model.get_piece_size())]
        self.byte_ids: dict[int, int] = {}
        self.automaton = ahocorasick.Automaton()
        lowest = 0.0
        self.text: list[bytes] = []
        self.number: dict[str, int] = {}
        self.score: dict[str, float] = {}
        self.parts_of: dict[int, tuple[int, int] | None] = {}
        self.is_apart: dict[int, bool] = {}
        #: Whether merging makes a piece; None: not asked yet.
        self.made: list[bool | None] = [None] * len(self.pieces)
        for i, piece in enumerate(self.pieces):
            if model.is_byte(i):
                self.byte_ids[int(piece[3:-1], 16)] = i
                self.text.append(bytes([int(piece[3:-1], 16)]))
            elif model.is_control(i) or model.is_unknown(i) or model.is_unused(i):
                self.text.append(b"")
            else:
                if re.search(f"[^{MARK}]{MARK}|\n", piece):
                    raise ValueError(f"the piece {piece!r} crosses a place where runs are cut")
                score = model.get_score(i)
                lowest = min(lowest, score)
                self.number[piece], self.score[piece] = i, score
                self.automaton.add_word(piece, (i, score, len(piece)))
                self.text.append(piece.replace(MARK, " ").encode())
        if len(self.byte_ids) != 256:
            raise ValueError("the model has no pieces for single bytes")
        self.automaton.make_automaton()
        self.fallback = lowest - PENALTY
        ranks = [x for x in self.score.values() if x > LAST_MERGE]
        #: Whole numbers of which none is twice are the order of merges, log-probabilities are not; merges that come last share one score.
        self.merges = len(set(ranks)) == len(ranks) and all(x == int(x) for x in ranks)
        self.runs = re.compile(f"{MARK}+[^{MARK}\n]*|[^{MARK}\n]+|\n")
        self.is_byte = frozenset(self.byte_ids.values())

    def bytes_of(self, text: str) -> list[int]:
        return [self.byte_ids[b] for b in text.encode("utf-8", "surrogatepass")]

    def merged(self, run: str) -> list[str]:
        """What merging makes of a run, by trying it: of neighbours the pair whose piece has the best score, the leftmost of equals."""
        parts = list(run)
        while True:
            best = max(((self.score.get(x + y, -float("inf")), -i) for i, (x, y) in enumerate(zip(parts, parts[1:], strict=False))), default=(-float("inf"), 0))
            if best[0] == -float("inf"):
                return parts
            i = -best[1]
            parts[i : i + 2] = [parts[i] + parts[i + 1]]

    def halves(self, i: int) -> tuple[int, int] | None:
        """The two pieces that the last merge to piece i puts together; None for a character, and (-1, -1) for a piece that merging never makes."""
        if i not in self.parts_of:
            piece = self.pieces[i]
            found: tuple[int, int] | None = None
            if len(piece) > 1:
                score = self.score.pop(piece)  # all merges but the last one
                parts = self.merged(piece)
                self.score[piece] = score
                found = (self.number[parts[0]], self.number[parts[1]]) if len(parts) == 2 and all(p in self.number for p in parts) else (-1, -1)
            self.parts_of[i] = found
        return self.parts_of[i]

    def is_made(self, i: int) -> bool:
        """Whether merging the characters of piece i gives the piece."""
        self.made[i] = out = self.halves(i) != (-1, -1)
        return out

    def apart(self, a: int, b: int) -> bool:
        """Whether piece b can follow piece a, that is, whether merging their characters gives the two again.

        Looked at backwards in time: the pieces at the boundary, when each was made and when it went into the next one.
        A merge across the boundary that would have come before either was taken in makes the pair impossible; of equal
        merges the one more to the left comes first.
        """
        x, y, x_gone, y_gone = a, b, -float("inf"), -float("inf")
        out = True
        while True:
            across = self.score.get(self.pieces[x] + self.pieces[y])
            if across is not None and across > x_gone and across >= y_gone:
                out = False
                break
            one, other = self.halves(x), self.halves(y)
            if one is None and other is None:
                break
            made_x, made_y = self.score[self.pieces[x]], self.score[self.pieces[y]]
            if other is None or (one is not None and made_x < made_y):
                x, x_gone = one[1], made_x
            else:
                y, y_gone = other[0], made_y
        if len(self.is_apart) >= CACHE_RUNS:
            self.is_apart.clear()
        self.is_apart[a << 32 | b] = out
        return out

    def by_merges(self, run: str) -> list[int]:
        """Ids that the model's merges give, from one pass: ``last`` has the last piece of each beginning of the run, -1 for a character without a piece."""
        whole = self.number.get(run)
        if whole is not None and (self.is_made(whole) if self.made[whole] is None else self.made[whole]):
            return [whole]
        last = [-1] * (len(run) + 1)
        known, made = self.is_apart, self.made
        for at, (i, _, size) in self.automaton.iter(run):
            end = at + 1
            if last[end] >= 0 or (made[i] is False) or (made[i] is None and not self.is_made(i)):
                continue
            before = last[end - size] if end > size else -1
            if before >= 0:
                fits = known.get(before << 32 | i)
                if fits is None:
                    fits = self.apart(before, i)
                if not fits:
                    continue
            last[end] = i
        out: list[int] = []
        end = len(run)
        while end:
            i = last[end]
            start = end - (len(self.pieces[i]) if i >= 0 else 1)
            out += [i] if i >= 0 else self.bytes_of(run[start:end])[::-1]
            end = start
        return out[::-1]

    def viterbi(self, run: str) -> list[int]:
        """Ids of the best path; among equal scores the one whose last piece is longest."""
        best, back = [0.0], [(0, -1)]
        at = 0

        def reach(end: int) -> None:
            for p in range(at + 1, end + 1):  # by its last character in bytes, until a piece does better
                best.append(best[p - 1] + self.fallback)
                back.append((p - 1, -1))

        for last, (i, score, size) in self.automaton.iter(run):
            end = last + 1
            if end > at:
                reach(end)
                at = end
            total = best[end - size] + score
            if total > best[end]:
                best[end], back[end] = total, (end - size, i)
        reach(len(run))
        out: list[int] = []
        end = len(run)
        while end:
            start, i = back[end]
            out += [i] if i >= 0 else self.bytes_of(run[start:end])[::-1]
            end = start
        return out[::-1]

    def __missing__(self, run: str) -> bytes:
        import array

        ids = array.array("i", self.by_merges(run) if self.merges else self.viterbi(run)).tobytes()
        if len(run) <= CACHE_CHARS:
            if len(self) >= CACHE_RUNS:
                self.clear()
            self[run] = ids
        return ids

    def encode(self, text: str) -> bytes:
        """Ids, each as four bytes."""
        if not text:
            return b""
        if MARK in text:
            import array

            mark = array.array("i", self.bytes_of(MARK)).tobytes()
            head, *rest = text.split(MARK)
            return mark.join([self._marked(MARK + head.replace(" ", MARK)), *(self._marked(r.replace(" ", MARK)) for r in rest)])
        return self._marked(MARK + text.replace(" ", MARK))

    def _marked(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, self.runs.findall(text)))

    def decode(self, ids: bytes) -> str:
        import array

        whole = b"".join(map(self.text.__getitem__, array.array("i", ids)))
        return whole[1:].decode("utf-8", "surrogatepass")  # without the space mark that every text starts with


def pieces(path: str) -> Pieces:
    store = worker_store()
    if ("pieces", path) not in store:
        store["pieces", path] = Pieces(path)
    return store["pieces", path]


def default_model() -> str:
    from pixelmill import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def encode(df: DataFrame, path: str, keep: list[Column], text: str = "text") -> DataFrame:
    """The kept columns and ids (array of int) for each row."""
    rows = df.select(*keep, text_of(text).alias("__text"))
    schema = rows.drop("__text").schema.add("ids", T.ArrayType(T.IntegerType()))

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        model = pieces(path)
        for batch in slices(batches):
            ids = [np.frombuffer(model.encode(t.as_py()), "<i4") for t in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(ids, pa.list_(pa.int32()))], names=schema.names)

    return rows.mapInArrow(run, schema)


def decode(df: DataFrame, path: str, keep: list[Column], ids: str = "ids") -> DataFrame:
    """The kept columns and text for each row; null ids give a null text."""
    rows = df.select(*keep, F.col(ids).cast("array<int>").alias("__ids"))
    schema = rows.drop("__ids").schema.add("text", "string")

    def run(batches: Iterator) -> Iterator:
        import array

        import pyarrow as pa

        model = pieces(path)
        for batch in slices(batches):
            texts = [None if x is None else model.decode(array.array("i", x).tobytes()) for x in batch.column(batch.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(texts, pa.string())], names=schema.names)

    return rows.mapInArrow(run, schema)


def digest(df: DataFrame, path: str, keep: list[Column], text: str = "text") -> DataFrame:
    """The kept columns, n_ids, n_byte_ids, ids_crc32 and round_trip (whether decoding gives back the text), without the ids."""
    rows = df.select(*keep, text_of(text).alias("__text"))
    schema = rows.drop("__text").schema.add("n_ids", "long").add("n_byte_ids", "long").add("ids_crc32", "long").add("round_trip", "boolean")

    def run(batches: Iterator) -> Iterator:
        import zlib

        import numpy as np
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        model, arrow = pieces(path), to_arrow_schema(schema)
        is_byte = np.zeros(len(model.pieces), bool)
        is_byte[list(model.is_byte)] = True
        for batch in slices(batches):
            out = []
            for t in (x.as_py() for x in batch.column(batch.num_columns - 1)):
                ids = model.encode(t)
                out.append((len(ids) // 4, int(is_byte[np.frombuffer(ids, "<i4")].sum()), zlib.crc32(ids), model.decode(ids) == t))
            kept = batch.num_columns - 1
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *(pa.array([r[c] for r in out], arrow.field(kept + c).type) for c in range(4))], schema=arrow)

    return rows.mapInArrow(run, schema)


def op7_sentencepiece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(table(spark, sf_dir, "documents", "doc_id", "text"), default_model(), [F.col("doc_id")])

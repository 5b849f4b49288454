"""Near-duplicates: all links at a Jaccard similarity of distinct word shingles, and one document of each group.

Candidates come from two searches. SimHash fingerprints of the shingle sets with covering hashing (``simhash``) give
stars of close copies first, so that families of copies are one group before anything is compared pair by pair. Then a
prefix-filter join finds every pair that may be similar enough, whatever the edits: a text's prefix is its first
n - ceil(similarity * n) + 1 shingles in one order for all texts, rare ones first, and two texts that are similar enough
have the first of their common shingles in both prefixes. At that shingle their sizes and what is left behind it bound
what they can share (``may_share``); other buckets of the pair may drop it without harm.

A pair that meets is held against parity bitmaps: a set's bitmap has a bit for each residue of its hashes, flipped by each
hash. Bits in which two bitmaps differ are at most the shingles that stand in one set only, so the test never drops a
link. What passes is decided by shingle sets, which are read again from the texts: nothing is dropped or linked on an
estimate. Pairs that links hold together already are passed over, so groups are those of all links.

No bucket lists its pairs. A member with few partners in a bucket names them. Members with more are dense: they go to
their bucket once more, with their sets, where all pairs of dense members are decided in place, and only links that join
two groups come out, fewer than members. So rows grow with members, whatever a family looks like.

Defined results: null and empty texts are equal texts; repeated rows are one document; of rows with null keys one stays
where no row of the group has a key; an empty table gives an empty result; all columns of the rows that stay are kept,
whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pixelmill.llm.common import cut_lineage, discard, own_exchange, row_id, slices, text_of
from pixelmill.llm.simhash import components, covering_masks, majority, shingle_hashes, table_keys

#: Words in a shingle, least similarity.
NEAR_WORDS, NEAR_SIMILARITY = 5, 0.8
#: Common shingles come last in the order of prefixes. They are those that stand in COMMON_TIMES or more of every
#: COMMON_EVERY-th distinct text, COMMON_MOST at most; any order finds the same links, this one finds fewer other pairs.
COMMON_EVERY, COMMON_TIMES, COMMON_MOST = 16, 4, 1 << 16
#: Radius of the covering search for close copies, in bits of a fingerprint.
CLOSE_RADIUS = 2
#: Bits of the filter that tells which texts are read again; what it lets through in vain goes in an exact join.
FILTER_BITS = 1 << 23
#: Bits of the narrowest bitmap, members in a block of a bucket, and shingles in a block of its dense members; a task holds two blocks.
LEAST_BITS, BLOCK, DENSE_BLOCK = 512, 4096, 1 << 20
#: Partners that a member of a bucket may have and still name them one by one.
PARTNERS = 2
#: For rounding.
EPSILON = 1e-9


def shingle_set(text: str, size: int):
    """Distinct shingle hashes in order; texts of fewer words are one shingle, so that no set is empty."""
    import numpy as np

    return np.unique(shingle_hashes(text.encode("utf-8", "surrogatepass").lower().split() or [b""], size).view(np.int64))


def least_shared(size, similarity: float):
    """How many of its shingles a text has to share with one that is similar enough."""
    import numpy as np

    return np.ceil(similarity * size - EPSILON).astype(np.int64)


def parity_bits(hashes, width: int = 0) -> bytes:
    """The parity bitmap of a set: ``width`` bits, or the power of two that holds its size, LEAST_BITS at least."""
    import numpy as np

    width = width or max(LEAST_BITS, 1 << (len(hashes) - 1).bit_length())
    flips = np.bincount(hashes.view(np.uint64) & np.uint64(width - 1), minlength=width) & 1
    return np.packbits(flips.astype(np.uint8), bitorder="little").tobytes()


def parity_gap(a: bytes, b: bytes) -> int:
    """Bits in which two bitmaps differ, the wider one folded to the other's width; shingles in one set only are as many or more."""
    if len(a) < len(b):
        a, b = b, a
    x, y, width = int.from_bytes(a, "little"), int.from_bytes(b, "little"), len(a) * 8
    while width > len(b) * 8:
        width //= 2
        x = (x >> width) ^ (x & ((1 << width) - 1))
    return (x ^ y).bit_count()


def _made(df: DataFrame, text: str, keep: list[Column], fields: list[tuple[str, T.DataType]], made) -> DataFrame:
    """The kept columns, and what ``made`` makes of each text, named as in ``fields``."""
    rows = df.select(*keep, text_of(text).alias("__text"))
    schema = rows.drop("__text").schema
    for name, kind in fields:
        schema = schema.add(name, kind)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(schema)
        first = len(arrow) - len(fields)
        for batch in slices(batches):
            rows = [made(x.as_py()) for x in batch.column(first)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:first], *(pa.array([r[i] for r in rows], arrow.field(first + i).type) for i in range(len(fields)))], schema=arrow)

    return rows.mapInArrow(run, schema)


def common_shingles(df: DataFrame, text: str, h: Column, shingle: int = NEAR_WORDS):
    """(shingles, counts) of the common ones in every COMMON_EVERY-th distinct text, as arrays ordered by shingle."""
    import numpy as np

    some = df.select(h.alias("h"), text_of(text).alias("text")).where(F.pmod(F.xxhash64("h"), F.lit(COMMON_EVERY)) == 0).dropDuplicates(["h"])
    sets = _made(some, "text", [], [("k", T.ArrayType(T.LongType()))], lambda t: (shingle_set(t, shingle),))
    counts = sets.select(F.explode("k").alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= COMMON_TIMES)
    rows = counts.orderBy(F.desc("n"), "k").limit(COMMON_MOST).toArrow()
    k, n = rows["k"].to_numpy(), rows["n"].to_numpy()
    order = np.argsort(k)
    return k[order], n[order]


def near_features(df: DataFrame, text: str, keep: list[Column], common, similarity: float = NEAR_SIMILARITY, shingle: int = NEAR_WORDS) -> DataFrame:
    """The kept columns, n (distinct shingles), fp (their SimHash fingerprint), bits (their parity bitmap) and prefix (the first of them, rare ones before ``common`` ones)."""
    known, times = common

    def made(text: str) -> tuple:
        import numpy as np

        own = shingle_set(text, shingle)
        count = np.zeros(len(own), np.int64)
        if len(known):
            at = np.minimum(np.searchsorted(known, own), len(known) - 1)
            count = np.where(known[at] == own, times[at], 0)
        size = len(own) - int(least_shared(np.float64(len(own)), similarity)) + 1
        return len(own), majority(own.view(np.uint64)), parity_bits(own), own[np.lexsort((own, count))[:size]]

    return _made(df, text, keep, [("n", T.IntegerType()), ("fp", T.LongType()), ("bits", T.BinaryType()), ("prefix", T.ArrayType(T.LongType()))], made)


def need(n1: Column, n2: Column, similarity: float) -> Column:
    """Shingles that two sets of these sizes have in common where they are similar enough."""
    return F.ceil(F.lit(similarity / (1 + similarity)) * (n1 + n2) - EPSILON)


def may_share(n1: Column, p1: Column, n2: Column, p2: Column, similarity: float) -> Column:
    """Whether sets of these sizes whose first common shingle is at these places of their orders can be similar enough."""
    return (F.least(n1, n2) >= F.lit(similarity) * F.greatest(n1, n2) - EPSILON) & (1 + F.least(n1 - p1 - 1, n2 - p2 - 1) >= need(n1, n2, similarity))


def near_members(texts: DataFrame, similarity: float = NEAR_SIMILARITY) -> DataFrame:
    """(k, id, n, pos, share) for each shingle k by which a pair of ``texts`` (id, n, prefix) may have met: the texts, its place in their order, and how many such shingles the text has.

    The shorter of two texts that are similar enough has their first common shingle early in its order, so a bucket
    without such a member holds no pair.
    """
    rows = texts.select("id", "n", F.posexplode("prefix").alias("pos", "k"))
    early = F.col("pos") <= F.col("n") - F.ceil(F.lit(2 * similarity / (1 + similarity)) * F.col("n") - EPSILON)
    met = rows.groupBy("k").agg(F.count(F.lit(1)).alias("all"), F.max(early).alias("early")).where("all > 1 and early").select("k")
    rows = rows.join(own_exchange(met, "k"), "k", "left_semi")
    return rows.withColumn("share", F.count(F.lit(1)).over(Window.partitionBy("id")))


def within_bound(pairs: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """(a, b, gap) for the pairs of ids whose bitmaps (texts: id, n, bits) allow the similarity. gap: bits in which they differ for each shingle of both."""
    one, other = (texts.select(F.col("id").alias(x), F.col("n").alias(f"n{x}"), F.col("bits").alias(f"s{x}")) for x in "ab")
    sides = pairs.join(one, "a").join(other, "b").select("a", "b", "na", "nb", "sa", "sb")

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in slices(batches):
            both = batch.column(2).to_numpy().astype(np.int64) + batch.column(3).to_numpy()
            gap = np.fromiter(map(parity_gap, batch.column(4).to_pylist(), batch.column(5).to_pylist()), np.int64, len(both))
            # both - gap is twice what the sets can share at most.
            near = both - gap >= 2 * np.ceil(similarity / (1 + similarity) * both - EPSILON)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(near)), batch.column(1).filter(pa.array(near)), pa.array(gap[near] / both[near])], names=["a", "b", "gap"])

    return sides.mapInArrow(run, "a long, b long, gap double")


def read_sets(df: DataFrame, text: str, h: Column, key: Column, named: DataFrame, shingle: int) -> DataFrame:
    """(id, shingles) of the texts in ``named`` (id, h, key). A bitmap of FILTER_BITS tells which texts of df may be meant; it is all that the driver gets, and its size is fixed."""
    import numpy as np

    mark = lambda h, key: F.xxhash64(h, key)
    bit = F.pmod(mark(F.col("h"), F.col("key")), F.lit(FILTER_BITS))
    words = named.select(bit.alias("bit")).groupBy(F.expr("bit div 64").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(bit % 64 as int))")).alias("bits")).toArrow()
    wanted = np.zeros(FILTER_BITS // 64, np.int64)
    wanted[words["word"].to_numpy()] = words["bits"].to_numpy()
    wanted = wanted.view(np.uint8).tobytes()
    rows = df.select(h.alias("__h"), key.alias("__key"), mark(h, key).alias("__mark"), text_of(text).alias("__text"))
    schema = rows.select("__h", "__key").schema.add("shingles", T.ArrayType(T.LongType()))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow, bits, seen = to_arrow_schema(schema), np.frombuffer(wanted, np.uint8), set()
        for batch in slices(batches):
            at = batch.column(2).to_numpy().view(np.int64) % FILTER_BITS
            asked = np.flatnonzero(bits[at >> 3] >> (at & 7).astype(np.uint8) & 1)
            new = []
            for i in asked.tolist():  # of repeated rows one is enough
                name = (batch.column(0)[i].as_py(), batch.column(1)[i].as_py())
                if name not in seen:
                    seen.add(name)
                    new.append(i)
            part = batch.take(pa.array(new, pa.int64()))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([shingle_set(x.as_py(), shingle) for x in part.column(3)], arrow.field(2).type)], schema=arrow)

    return rows.mapInArrow(run, schema).join(named, (F.col("__h") == F.col("h")) & F.col("__key").eqNullSafe(F.col("key"))).select("id", "shingles").dropDuplicates(["id"])


def confirmed(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) of ids whose shingles (id, shingles) have a Jaccard similarity of ``similarity`` or more."""
    sides = pairs.select("a", "b").join(sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb")), "b").join(sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa")), "a")
    both = sides.select("a", "b", F.size(F.array_intersect("sa", "sb")).alias("both"), (F.size("sa") + F.size("sb")).alias("all"))
    return both.where(F.col("both") >= similarity * (F.col("all") - F.col("both")) - EPSILON).select("a", "b")


def close_pairs(texts: DataFrame) -> DataFrame:
    """(a, b) of ids whose fingerprints (texts: id, fp) meet under a mask of the covering search, as a star in each bucket: as many rows as texts and masks at most, whatever the buckets hold."""
    masks = covering_masks(CLOSE_RADIUS)
    keys = texts.select("id", F.explode(table_keys(F.col("fp"), masks)).alias("k"))
    leads = keys.groupBy("k").agg(F.min("id").alias("a"), F.max("id").alias("last")).where("a < last").select("k", "a")
    return keys.join(own_exchange(leads, "k"), "k").where("id <> a").select("a", F.col("id").alias("b")).distinct()


def leader_pairs(members: DataFrame, similarity: float) -> DataFrame:
    """(a, b): each member of a bucket k that isn't one group already, with three of its members: those that share most and least of their prefixes, from which copies tend to come, and one that is the same in all buckets of a family."""
    one = F.struct("share", "id", "n", "pos", "root")
    leads = members.groupBy("k").agg(F.max(one).alias("x"), F.min(one).alias("y"), F.min(F.struct(F.xxhash64("id").alias("order"), "id", "n", "pos", "root")).alias("z"), F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 < r1")
    same = lambda c: F.struct(*(F.col(f"{c}.{f}") for f in ("id", "n", "pos", "root")))
    met = members.join(own_exchange(leads.select("k", F.array(same("x"), same("y"), same("z")).alias("leads")), "k"), "k").select("id", "n", "pos", "root", F.explode("leads").alias("x"))
    met = met.where((F.col("root") != F.col("x.root")) & may_share(F.col("n"), F.col("pos"), F.col("x.n"), F.col("x.pos"), similarity))
    return met.select(F.least("id", "x.id").alias("a"), F.greatest("id", "x.id").alias("b")).distinct()


def in_units(members: DataFrame, blocks: Column, held: DataFrame) -> DataFrame:
    """(k, lo, hi, n, pos, id, root, own and the columns of ``held``, which has an id) for the members of buckets that aren't one group already.

    A bucket is dealt into blocks by id, ``blocks`` of them by an aggregate over the bucket, and each two of them are one unit
    of work, so a task holds two blocks at most. A unit comes whole and in the order of n.
    """
    several = members.groupBy("k").agg(F.min("root").alias("r0"), F.max("root").alias("r1"), F.ceil(blocks).alias("blocks")).where("r0 < r1").select("k", "blocks")
    rows = members.join(own_exchange(several, "k"), "k").withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("other")
    more = [c for c in held.columns if c != "id"]
    rows = rows.join(held, "id").select("k", "n", "pos", "id", "root", "own", *more, other)
    rows = rows.select("k", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), "n", "pos", "id", "root", "own", *more)
    # Dealt by an expression that no join below deals by: Spark would leave this exchange out for that one, and split a unit with it.
    parts = int(members.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(parts, F.xxhash64("k", "lo", "hi")).sortWithinPartitions("k", "lo", "hi", "n")


def folded(bits, words: int):
    """Rows of bitmaps, folded to a width of so many words."""
    while bits.shape[1] > words:
        half = bits.shape[1] // 2
        bits = bits[:, :half] ^ bits[:, half:]
    return bits


def meetings(batches: Iterator, similarity: float) -> Iterator:
    """(unit, x, near, y, j) over rows of ``in_units`` with bits first: the places ``near`` of x whose members are in other groups than the one at place j of y, and which sizes, places and bitmaps allow. x and y are arrays of n, pos, id, root, own and, where rows have them, shingles."""
    import numpy as np

    unit, held = None, {}  # by the width of bitmaps, which grows with n
    for batch in batches:
        k, lo, hi = (batch.column(i).to_numpy() for i in range(3))
        columns = [batch.column(i).to_numpy() for i in range(3, 8)]
        bits = batch.column(8).to_pylist()
        if batch.num_columns > 9:
            flat, ends = batch.column(9).values.to_numpy(), batch.column(9).offsets.to_numpy()
            sets = np.empty(len(k), object)
            for i in range(len(k)):
                sets[i] = flat[ends[i] : ends[i + 1]]
            columns.append(sets)
        width = np.fromiter(map(len, bits), np.int64, len(k)) // 8
        new = (k[1:] != k[:-1]) | (lo[1:] != lo[:-1]) | (hi[1:] != hi[:-1]) | (width[1:] != width[:-1])
        cuts = [0, *(np.flatnonzero(new) + 1).tolist(), len(k)] if len(k) else [0]
        for start, end in zip(cuts, cuts[1:], strict=False):
            if (k[start], lo[start], hi[start]) != unit:
                unit, held = (k[start], lo[start], hi[start]), {}
            y, own = [c[start:end] for c in columns], np.frombuffer(b"".join(bits[start:end]), np.uint64).reshape(end - start, -1)
            smallest, words, before = least_shared(y[0].astype(float), similarity), int(width[start]), 0
            for w, (x, known) in list(held.items()):
                large = np.searchsorted(x[0], smallest[0])
                held[w] = [c[large:] for c in x], known[large:]
                if large == len(known):
                    del held[w]
            if words in held:
                x, known = held[words]
                before = len(known)
                held[words] = [np.concatenate(c) for c in zip(x, y, strict=True)], np.concatenate([known, own])
            else:
                held[words] = y, own
            for w, (x, known) in held.items():
                sizes, places, _, roots, owns = x[:5]
                least, other = np.searchsorted(sizes, smallest), folded(own, w)
                for j in range(end - start):
                    a = slice(least[j], before + j if w == words else len(sizes))
                    both = sizes[a].astype(np.int64) + y[0][j]
                    share = np.ceil(similarity / (1 + similarity) * both - EPSILON)
                    near = (roots[a] != y[3][j]) & (np.minimum(sizes[a] - places[a], y[0][j] - y[1][j]) >= share)
                    if unit[1] != unit[2]:  # pairs within a block have a unit of their own
                        near &= owns[a] != y[4][j]
                    near = np.flatnonzero(near)
                    if len(near):
                        gap = np.bitwise_count(known[a][near] ^ other[j]).sum(axis=1, dtype=np.int64)
                        near = near[both[near] - gap >= 2 * share[near]] + a.start
                    if len(near):
                        yield unit, x, near, y, j


def bucket_pairs(members: DataFrame, texts: DataFrame, similarity: float, block: int = BLOCK, partners: float = float("inf")) -> DataFrame:
    """(k, a, b) for members of a bucket that are in different groups and that sizes, places and bitmaps (texts: id, bits) allow.

    A member with so many ``partners`` in a unit of the bucket or fewer names each: (null, a, b). One with more names itself as
    dense: (k, a, null). So two that no row names as a pair are both dense in one bucket.
    """
    dealt = in_units(members, F.count(F.lit(1)) / block, texts.select("id", "bits"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        def rows(unit, met: dict) -> pa.RecordBatch:
            few = {x for x, others in met.items() if len(others) <= partners}
            pairs = [(min(x, o), max(x, o)) for x in few for o in met[x] if x < o or o not in few]
            dense = [x for x in met if x not in few]
            columns = [None] * len(pairs) + [unit[0]] * len(dense), [a for a, _ in pairs] + dense, [b for _, b in pairs] + [None] * len(dense)
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["k", "a", "b"])

        unit, met = None, {}
        for at, x, near, y, j in meetings(batches, similarity):
            if at != unit:
                if met:
                    yield rows(unit, met)
                unit, met = at, {}
            one = int(y[2][j])
            own = met.setdefault(one, [])
            for other in x[2][near].tolist():
                theirs = met.setdefault(other, [])
                if len(own) <= partners:
                    own.append(other)
                if len(theirs) <= partners:
                    theirs.append(one)
        if met:
            yield rows(unit, met)

    return dealt.mapInArrow(run, "k long, a long, b long").distinct()


def dense_links(members: DataFrame, texts: DataFrame, sets: DataFrame, similarity: float, block: int = DENSE_BLOCK) -> DataFrame:
    """(a, b): links between members of a bucket, decided by their shingles (sets: id, shingles), that join all groups of the bucket which any links join; fewer than members of a unit."""
    dealt = in_units(members, F.sum("n") / block, texts.select("id", "bits").join(sets, "id"))

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        unit, up = None, {}

        def top(root: int) -> int:
            while up.get(root, root) != root:
                root = up[root] = up.get(up[root], up[root])
            return root

        for at, x, near, y, j in meetings(batches, similarity):
            if at != unit:
                unit, up = at, {}
            found = []
            for i in near.tolist():
                a, b = top(int(x[3][i])), top(int(y[3][j]))
                if a != b:
                    one, other = x[5][i], y[5][j]
                    both = len(np.intersect1d(one, other, assume_unique=True))
                    if both >= similarity * (len(one) + len(other) - both) - EPSILON:
                        up[max(a, b)] = min(a, b)
                        found.append(int(x[2][i]))
            if found:
                own = int(y[2][j])
                yield pa.RecordBatch.from_arrays([pa.array([min(i, own) for i in found]), pa.array([max(i, own) for i in found])], names=["a", "b"])

    return dealt.mapInArrow(run, "a long, b long").distinct()


def reached(edges: DataFrame) -> DataFrame:
    """(id, root): the smallest id within two links of each linked id. All of a star have one root; it tells what need not be compared, no more."""
    both = edges.select(F.col("a").alias("id"), F.col("b").alias("to")).unionByName(edges.select(F.col("b").alias("id"), F.col("a").alias("to")))
    one = cut_lineage(both.groupBy("id").agg(F.least(F.col("id"), F.min("to")).alias("root")), few=True)
    two = both.join(one.select(F.col("id").alias("to"), "root"), "to").groupBy("id").agg(F.min("root").alias("root"))
    out = cut_lineage(two, few=True)
    discard(one)
    return out


class _Links:
    """Links found so far."""

    def __init__(self, texts: DataFrame, sets_of, similarity: float):
        self.texts, self.sets_of, self.similarity = texts, sets_of, similarity
        self.edges = texts.sparkSession.createDataFrame([], "a long, b long")

    def decide(self, pairs: DataFrame) -> None:
        """Decide the pairs: for each id its closest one first, as that settles most of a family, and then what is still apart."""
        near = cut_lineage(within_bound(pairs, self.texts, self.similarity), few=True)
        ends = near.select(F.col("a").alias("id"), "a", "b", "gap").unionByName(near.select(F.col("b").alias("id"), "a", "b", "gap"))
        sets = cut_lineage(self.sets_of(ends.select("id").distinct()))
        closest = ends.groupBy("id").agg(F.min(F.struct("gap", "a", "b")).alias("x")).select("x.a", "x.b").distinct()
        found = cut_lineage(confirmed(closest, sets, self.similarity), few=True)
        roots = reached(self.edges.unionByName(found))
        rest = near.select("a", "b").join(closest, ["a", "b"], "left_anti")
        for x in "ab":
            rest = rest.join(roots.select(F.col("id").alias(x), F.col("root").alias(f"r{x}")), x, "left")
        rest = rest.where(F.coalesce("ra", "a") != F.coalesce("rb", "b")).select("a", "b")
        self.edges = self.edges.unionByName(found).unionByName(cut_lineage(confirmed(rest, sets, self.similarity), few=True))
        for done in (near, sets, roots):
            discard(done)

    def decide_dense(self, members: DataFrame, dense: DataFrame) -> None:
        """Decide the pairs of dense members (k, id) of a bucket."""
        sets = cut_lineage(self.sets_of(dense.select("id").distinct()))
        rows = self.rooted(members.join(dense, ["k", "id"], "left_semi"))
        self.edges = self.edges.unionByName(cut_lineage(dense_links(rows, self.texts, sets, self.similarity), few=True))
        discard(sets)

    def rooted(self, members: DataFrame) -> DataFrame:
        """The members and the root of their group, by all links however long the way: parts of a family that links hold together are not compared."""
        roots = components(self.edges, "a", "b").select(F.col("node").alias("id"), "root")
        return members.join(roots, "id", "left").withColumn("root", F.coalesce("root", "id"))


def near_groups(texts: DataFrame, sets_of, similarity: float = NEAR_SIMILARITY) -> DataFrame:
    """(node, root) over texts (id, n, fp, bits, prefix): ids that are linked, and the smallest that each reaches over all links.

    sets_of: gives (id, shingles) for a frame of ids.
    """
    links = _Links(texts, sets_of, similarity)
    members = cut_lineage(near_members(texts, similarity))
    apart = members.withColumn("root", F.col("id"))
    links.decide(close_pairs(texts).unionByName(leader_pairs(apart, similarity)).distinct())
    met = cut_lineage(bucket_pairs(links.rooted(members), texts, similarity, partners=PARTNERS), few=True)
    links.decide(met.where("b is not null").select("a", "b").distinct())
    dense = met.where("b is null").select("k", F.col("a").alias("id"))
    if not dense.isEmpty():
        links.decide_dense(members, dense)
    for done in (members, met):
        discard(done)
    return components(links.edges, "a", "b")


def drop_near_duplicates(df: DataFrame, text: str = "text", key: str = "doc_id", similarity: float = NEAR_SIMILARITY, shingle: int = NEAR_WORDS) -> DataFrame:
    """The rows of df, with their columns, of which one of each group of equal or near texts stays: the one with the smallest key (a null key comes last)."""
    columns = df.columns
    h, at = F.unhex(F.md5(text_of(text).cast("binary"))), F.col(key)
    # Rows with one key and one text are one document.
    order = F.struct(at.isNull().alias("none"), at.alias("key"))
    features = near_features(df, text, [h.alias("h"), order.alias("first")], common_shingles(df, text, h, shingle), similarity, shingle)
    texts = features.groupBy("h").agg(F.min("first").alias("first"), *(F.first(c).alias(c) for c in ("n", "fp", "bits", "prefix")))
    # Written once, so that the numbers stay.
    texts = cut_lineage(texts.withColumn("id", row_id()))
    names = texts.select("id", "h", F.col("first.key").alias("key"))
    roots = near_groups(texts, lambda ids: read_sets(df, text, h, at, cut_lineage(names.join(ids, "id"), few=True), shingle), similarity)
    grouped = texts.select("id", "h", "first").join(roots, texts.id == roots.node).select("root", "h", "first")
    stays = grouped.groupBy("root").agg(F.min(F.struct("first", "h")).alias("s")).select(F.col("s.h").alias("h"))
    gone = grouped.select("h").join(stays, "h", "left_anti")
    kept = texts.join(gone, "h", "left_anti").select("h", F.col("first.key").alias("key"))
    copies = df.select(h.alias("h"), at.alias("key")).groupBy("h", "key").agg(F.count(F.lit(1)).alias("n"))
    kept = kept.alias("k").join(copies.alias("c"), (F.col("k.h") == F.col("c.h")) & F.col("k.key").eqNullSafe(F.col("c.key"))).select(F.col("k.h").alias("__h"), F.col("k.key").alias("__key"), F.col("n").alias("__n"))
    rows = df.select(F.struct(*columns).alias("__row"), h.alias("__hh"), at.alias("__kk")).join(kept, (F.col("__hh") == F.col("__h")) & F.col("__kk").eqNullSafe(F.col("__key")))
    single = rows.where("__n = 1").select("__row")
    repeated = rows.where("__n > 1").groupBy("__h", "__key").agg(F.first("__row").alias("__row")).select("__row")
    return single.unionByName(repeated).select("__row.*")

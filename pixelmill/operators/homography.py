"""Plane-to-plane maps between frames as rows of a graph: algebra of 3 x 3 matrices, and composition along links.

A link (src, dst, h00..h22, hops) says x_dst ~ H x_src. Matrices are equal up to scale. Rows replace adjacency lists,
so a task never holds the links of a frame, let alone the whole matrix of pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pixelmill.plans.keyed import route
from pixelmill.session import written

H = [f"h{i}{j}" for i in range(3) for j in range(3)]
IDENTITY = [1.0, 0.0, 0.0, 0.0, 1.0, 0.0, 0.0, 0.0, 1.0]


def compose(a: list[Column], b: list[Column]) -> list[Column]:
    """Entries of A B: first B, then A."""
    return [a[3 * i] * b[j] + a[3 * i + 1] * b[3 + j] + a[3 * i + 2] * b[6 + j] for i in range(3) for j in range(3)]


def inverse(m: list[Column]) -> list[Column]:
    """Entries of the adjugate, which is the inverse up to scale."""
    a, b, c, d, e, f, g, h, i = m
    return [e * i - f * h, c * h - b * i, b * f - c * e, f * g - d * i, a * i - c * g, c * d - a * f, d * h - e * g, b * g - a * h, a * e - b * d]


def normalise(m: list[Column], how: str = "h33") -> list[Column]:
    """h33: the last entry is 1 (null where it is 0). frobenius: unit norm, and the first entry that isn't 0 is positive."""
    if how == "h33":
        return [F.when(m[8] != 0, x / m[8]) for x in m]
    norm = F.sqrt(sum((x * x for x in m[1:]), m[0] * m[0]))
    sign = F.coalesce(*(F.when(x != 0, F.signum(x)) for x in m))
    return [F.when(norm > 0, sign * x / norm) for x in m]


def apply_point(m: list[Column], x: Column, y: Column) -> tuple[Column, Column]:
    """(x, y) of the mapped point; null at infinity."""
    w = m[6] * x + m[7] * y + m[8]
    return F.when(w != 0, (m[0] * x + m[1] * y + m[2]) / w), F.when(w != 0, (m[3] * x + m[4] * y + m[5]) / w)


def entries(prefix: str = "") -> list[Column]:
    return [F.col(f"{prefix}{h}") for h in H]


def aliased(m: list[Column], names: list[str] = H) -> list[Column]:
    return [c.alias(n) for c, n in zip(m, names, strict=True)]


def seed(links: DataFrame, symmetrise: bool = True, self_links: bool = True) -> DataFrame:
    """Given links, their inverses where no link of that direction is given, and identities: (src, dst, hops, h..)."""
    given = links.select("src", "dst", F.lit(1).alias("hops"), *H).where("src <> dst").dropDuplicates(["src", "dst"])
    out = given
    if symmetrise:
        back = given.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "hops", *aliased(normalise(inverse(entries()))))
        out = given.unionByName(back.join(given.select("src", "dst"), ["src", "dst"], "left_anti"))
    if self_links:
        vertices = links.select(F.explode(F.array("src", "dst")).alias("src")).distinct()
        out = out.unionByName(vertices.select("src", F.col("src").alias("dst"), F.lit(0).alias("hops"), *aliased([F.lit(x) for x in IDENTITY])))
    return out


def close(links: DataFrame, max_rounds: int | None = None, symmetrise: bool = True, frontier: str = "sharp", matrices: bool = True) -> tuple[DataFrame, list[dict]]:
    """A link for every pair that links reach, by the fewest compositions, and a ledger of the rounds.

    A round composes links a-b with links b-c where a-c is missing, and of the candidates for a pair takes the one of
    fewest hops, then of the smallest middle. After round r all pairs up to 2^r hops apart are there. ``sharp``: only
    middles at exactly 2^(r-1) hops are needed for that; ``all``: whatever the last round added. Candidates carry ids and
    hops alone, and matrices are multiplied for the winners; without ``matrices`` pairs and hops are all that is asked for.
    What a round adds is a table of its own, and what is known is the union of these.
    """
    known = seed(links, symmetrise)
    known = written(known if matrices else known.select("src", "dst", "hops"))
    delta, ledger, r = known.where("hops = 1"), [], 0
    while max_rounds is None or r < max_rounds:
        r += 1
        first = delta.where(F.col("hops") == 2 ** (r - 1)) if frontier == "sharp" else delta
        left = first.select(F.col("src").alias("src"), F.col("dst").alias("mid"), F.col("hops").alias("h1"))
        right = known.where("hops > 0").select(F.col("src").alias("mid"), F.col("dst").alias("dst"), F.col("hops").alias("h2"))
        candidates = left.join(right, "mid").where("src <> dst").join(known.select("src", "dst"), ["src", "dst"], "left_anti")
        best = candidates.groupBy("src", "dst").agg(F.min(F.struct((F.col("h1") + F.col("h2")).alias("hops"), "mid")).alias("b"), F.count(F.lit(1)).alias("n"))
        best = written(best.select("src", "dst", "b.hops", "b.mid", "n"))
        got = best.agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum("n"), F.lit(0)).alias("candidates")).first()
        ledger.append({"round": r, "new_pairs": got["pairs"], "candidates": got["candidates"]})
        if not got["pairs"]:
            break
        delta = best.select("src", "dst", "hops")
        if matrices:
            a = known.select(F.col("src").alias("src"), F.col("dst").alias("mid"), *aliased(entries(), [f"a{h}" for h in H]))
            b = known.select(F.col("src").alias("mid"), F.col("dst").alias("dst"), *aliased(entries(), [f"b{h}" for h in H]))
            product = normalise(compose(entries("b"), entries("a")))
            delta = written(best.join(a, ["src", "mid"]).join(b, ["mid", "dst"]).select("src", "dst", "hops", *aliased(product)))
        known = known.unionByName(delta)
    return known, ledger


def components(links: DataFrame) -> DataFrame:
    """(vertex, component): the smallest vertex that each reaches. Labels spread along links and then jump to their label's label."""
    both = written(links.select(F.col("src").alias("u"), F.col("dst").alias("v")).unionByName(links.select(F.col("dst").alias("u"), F.col("src").alias("v"))).distinct())
    label = written(both.groupBy("u").agg(F.least("u", F.min("v")).alias("l")))
    while True:
        near = both.join(label.select(F.col("u").alias("v"), F.col("l").alias("nl")), "v").groupBy("u").agg(F.min("nl").alias("nl"))
        moved = label.join(near, "u", "left").select("u", F.least("l", "nl").alias("l"))
        jumped = moved.alias("a").join(moved.select(F.col("u").alias("w"), F.col("l").alias("ll")), F.col("a.l") == F.col("w")).select("a.u", F.least("a.l", "ll").alias("l"), F.col("a.l").alias("before"))
        new = written(jumped.select("u", "l"))
        if new.join(label.select("u", F.col("l").alias("old")), "u").where("l <> old").isEmpty():
            return new.select(F.col("u").alias("vertex"), F.col("l").alias("component"))
        label = new


#: A task walks components of up to so many links, makes about so many pairs, and holds so many marks at once; and it
#: keeps the pairs of a component of up to so many vertices as bits. Larger components go by joins.
MAX_TASK_LINKS, TASK_PAIRS, TASK_MARKS, MAX_BIT_VERTICES = 500_000, 32_000_000, 64_000_000, 16_384


def to_target(links: DataFrame, targets: DataFrame, symmetrise: bool = True, matrices: bool = True) -> DataFrame:
    """(src, dst, hops, h..) from every vertex that reaches a target, by the fewest hops, of these by the smallest next vertex: one row a vertex and target.

    targets: column vertex. What a mosaic or a stable view needs, at far less than all pairs. A task gets the links of a
    component and some of its targets and walks back from them, so no pair is ever dealt out or written on the way. A
    component that is too large for a task goes by joins, a round for each hop.
    """
    return _walked(links, targets, symmetrise, matrices, _to_target_joined)


def all_pairs(links: DataFrame, symmetrise: bool = True, matrices: bool = True) -> DataFrame:
    """(src, dst, hops, h..) for every pair that links reach, and every vertex with itself: the pairs and hops of ``close``, from walks; of equally short ways the one by the smallest next vertex. Components too large for a task go by ``close``."""
    vertices = links.select(F.explode(F.array("src", "dst")).alias("vertex")).distinct()
    return _walked(links, vertices, symmetrise, matrices, lambda edges, _: close(edges, symmetrise=False)[0])


def _sized(links: DataFrame, symmetrise: bool) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Links both ways, (vertex, component), and (component, links, vertices)."""
    edges = written(seed(links, symmetrise, self_links=False))
    parts = written(components(edges))
    within = edges.join(parts, F.col("src") == F.col("vertex")).groupBy("component").agg(F.count(F.lit(1)).alias("links"))
    return edges, parts, written(within.join(parts.groupBy("component").agg(F.count(F.lit(1)).alias("vertices")), "component"))


def _walked(links: DataFrame, targets: DataFrame, symmetrise: bool, matrices: bool, joined) -> DataFrame:
    edges, parts, sizes = _sized(links, symmetrise)
    named = H if matrices else []
    aims = written(targets.select("vertex").distinct().join(parts, "vertex", "left"))
    here = aims.where("component is not null").groupBy("component").agg(F.count(F.lit(1)).alias("aims")).join(sizes, "component")
    here = written(here.withColumn("slices", F.least("aims", F.ceil(F.col("aims") * F.col("vertices") / TASK_PAIRS))))
    small, slot = here.where(F.col("links") <= MAX_TASK_LINKS), F.pmod(F.xxhash64("vertex"), "slices")
    none = [F.lit(None).cast("double").alias(h) for h in named]
    starts = aims.join(small, "component").select("component", slot.alias("slice"), F.lit(0).alias("kind"), F.col("vertex").alias("src"), F.col("vertex").alias("dst"), *none)
    ways = edges.join(parts, F.col("src") == F.col("vertex")).join(small, "component").select("component", F.explode(F.sequence(F.lit(0).cast("long"), F.col("slices") - 1)).alias("slice"), F.lit(1).alias("kind"), "src", "dst", *named)
    kinds = links.schema["src"].dataType.simpleString()
    schema = f"src {kinds}, dst {kinds}, hops int" + "".join(f", {h} double" for h in named)
    tasks = int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    out = route(starts.unionByName(ways), ["component", "slice"], tasks, "kind").mapInArrow(_by_group(lambda g: _walk(g, matrices)), schema)
    one = [F.col("vertex").alias("src"), F.col("vertex").alias("dst"), F.lit(0).alias("hops"), *aliased([F.lit(x) for x in IDENTITY])]
    out = out.unionByName(aims.where("component is null").select(*one).select("src", "dst", "hops", *named))
    large = here.where(F.col("links") > MAX_TASK_LINKS)
    if not large.isEmpty():
        kept = parts.join(large, "component", "left_semi")
        rest = joined(written(edges.join(kept, F.col("src") == F.col("vertex"), "left_semi")), aims.join(large, "component", "left_semi").select("vertex"))
        out = out.unionByName(rest.select("src", "dst", "hops", *named))
    return out


def _by_group(fn):
    """Batches ordered by their first two columns, as tables of one pair of values each, through fn."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        key, held = None, []
        for b in batches:
            if not b.num_rows:
                continue
            a, c = b.column(0).to_numpy(), b.column(1).to_numpy()
            cuts = [0, *(np.flatnonzero((a[1:] != a[:-1]) | (c[1:] != c[:-1])) + 1).tolist(), b.num_rows]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if held and key != (a[lo], c[lo]):
                    yield from fn(pa.Table.from_batches(held))
                    held = []
                key = a[lo], c[lo]
                held.append(b.slice(lo, hi - lo))
        if held:
            yield from fn(pa.Table.from_batches(held))

    return run


def _links_of(group):
    """Vertices in order, ends of links as places among these ordered by the far end, and what orders the links so."""
    import numpy as np

    src, dst = group.column("src").to_numpy(), group.column("dst").to_numpy()
    vertices = np.unique(np.concatenate([src, dst]))
    s, d = np.searchsorted(vertices, src), np.searchsorted(vertices, dst)
    order = np.lexsort((s, d))
    return vertices, s[order], d[order], order


def _walk(group, matrices: bool, rows: int = 1 << 17) -> Iterator:
    """Record batches of (src, dst, hops, h..) for a component's links (kind 1) and some of its vertices as targets (kind 0).

    All targets go back by a hop at a time. What is reached lies in the order of its vertices, so that the first way to
    the next vertex is by the smallest.
    """
    import numpy as np
    import pyarrow as pa

    kind = group.column("kind").to_numpy()
    aims, links = group.column("src").to_numpy()[kind == 0], group.filter(pa.array(kind == 1))
    vertices, src, dst, order = _links_of(links)
    n, start = len(vertices), np.searchsorted(dst, np.arange(len(vertices) + 1))
    maps = np.stack([links.column(h).to_numpy()[order] for h in H], 1) if matrices else None
    names, out, held = ["src", "dst", "hops", *(H if matrices else [])], [], 0

    def flush():
        columns = [np.concatenate(c) for c in zip(*out, strict=True)]
        arrays = [pa.array(vertices[columns[0]]), pa.array(vertices[columns[1]]), pa.array(columns[2], pa.int32())]
        arrays += [pa.array(x, mask=np.isnan(x)) for x in columns[3].T] if matrices else []
        return pa.RecordBatch.from_arrays(arrays, names=names)

    each = max(1, TASK_MARKS // n)
    for lo in range(0, len(aims), each):
        goal = np.searchsorted(vertices, np.sort(aims[lo : lo + each]))
        t, v, m, hops = np.arange(len(goal)), goal, np.tile(IDENTITY, (len(goal), 1)) if matrices else None, 0
        seen = np.zeros(len(goal) * n, bool)
        seen[t * n + v] = True
        while len(v):
            out.append((v, goal[t], np.full(len(v), hops), *([m] if matrices else [])))
            held += len(v)
            if held >= rows:
                yield flush()
                out, held = [], 0
            degree = start[v + 1] - start[v]
            ends = np.cumsum(degree)
            # So many ways at once; a vertex with more has its own turn.
            cuts = np.unique([0, *np.searchsorted(ends, np.arange(2_000_000, ends[-1], 2_000_000)).tolist(), len(v)])
            found = []
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                of = np.repeat(np.arange(a, b), degree[a:b])
                way = np.arange(len(of)) - np.repeat(ends[a:b] - degree[a:b] - ends[a] + degree[a], degree[a:b]) + start[v[of]]
                key = t[of] * n + src[way]
                fresh = np.flatnonzero(~seen[key])
                key, first = np.unique(key[fresh], return_index=True)
                seen[key] = True
                first = fresh[first]
                found.append((key, *([_products(m[of[first]], maps[way[first]])] if matrices else [])))
            key = np.concatenate([f[0] for f in found])
            by = np.argsort(key % n, kind="stable")
            t, v, hops = key[by] // n, key[by] % n, hops + 1
            m = np.concatenate([f[1] for f in found])[by] if matrices else None
    if out:
        yield flush()


def _products(b, a):
    """Rows of B A with the last entry 1, nan where it is 0: as compose and normalise do it."""
    import numpy as np

    p = np.stack([b[:, 3 * i] * a[:, j] + b[:, 3 * i + 1] * a[:, 3 + j] + b[:, 3 * i + 2] * a[:, 6 + j] for i in range(3) for j in range(3)], 1)
    with np.errstate(all="ignore"):
        return np.where(p[:, 8:] != 0, p / p[:, 8:], np.nan)


def _to_target_joined(edges: DataFrame, targets: DataFrame) -> DataFrame:
    known = written(targets.select(F.col("vertex").alias("src"), F.col("vertex").alias("dst"), F.lit(0).alias("hops"), *aliased([F.lit(x) for x in IDENTITY])))
    delta = known
    while True:
        a = edges.select(F.col("src").alias("src"), F.col("dst").alias("mid"), *aliased(entries(), [f"a{h}" for h in H]))
        b = delta.select(F.col("src").alias("mid"), F.col("dst").alias("dst"), "hops", *aliased(entries(), [f"b{h}" for h in H]))
        product = normalise(compose(entries("b"), entries("a")))
        found = a.join(b, "mid").join(known.select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", "mid", (F.col("hops") + 1).alias("hops"), F.struct(*aliased(product)).alias("m"))
        new = found.groupBy("src", "dst").agg(F.min("hops").alias("hops"), F.min_by("m", "mid").alias("m")).select("src", "dst", "hops", "m.*")
        delta = written(new)
        if delta.isEmpty():
            return known
        known = known.unionByName(delta)  # each hop's rows are a table of their own


def ledger(links: DataFrame, symmetrise: bool = True, frontier: str = "sharp") -> list[dict]:
    """The ledger of ``close`` without its pairs: the same rounds, with the pairs of a component as bits in a task. Components of too many vertices go by ``close``."""
    edges, parts, sizes = _sized(links, symmetrise)
    fits = F.col("vertices") <= MAX_BIT_VERTICES
    rows = edges.join(parts, F.col("src") == F.col("vertex")).join(sizes.where(fits & (F.col("links") <= MAX_TASK_LINKS)), "component").select("component", F.lit(0).alias("slice"), "src", "dst")
    tasks = int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    done = route(rows, ["component", "slice"], tasks).mapInArrow(_by_group(lambda g: _rounds(g, frontier)), "round long, new_pairs long, candidates long")
    total = {r["round"]: [r["p"], r["c"]] for r in done.groupBy("round").agg(F.sum("new_pairs").alias("p"), F.sum("candidates").alias("c")).collect()}
    large = parts.join(sizes.where(~fits | (F.col("links") > MAX_TASK_LINKS)), "component", "left_semi")
    if not large.isEmpty():
        rest = written(edges.join(large, F.col("src") == F.col("vertex"), "left_semi"))
        for x in close(rest, symmetrise=False, frontier=frontier, matrices=False)[1]:
            p, c = total.get(x["round"], (0, 0))
            total[x["round"]] = [p + x["new_pairs"], c + x["candidates"]]
    return [{"round": r, "new_pairs": p, "candidates": c} for r, (p, c) in sorted(total.items())] or [{"round": 1, "new_pairs": 0, "candidates": 0}]


def _rounds(group, frontier: str) -> Iterator:
    """(round, new_pairs, candidates) of one component. Rows of bits: what a vertex reaches, and of that what the frontier holds."""
    import numpy as np
    import pyarrow as pa

    vertices, src, dst, _ = _links_of(group)
    n = len(vertices)
    known = np.zeros((n, (n + 63) // 64), np.uint64)
    np.bitwise_or.at(known.view(np.uint8), (src, dst >> 3), np.left_shift(1, dst & 7).astype(np.uint8))
    front, r = known.copy(), 0
    own = np.zeros_like(known[0])
    while True:
        r += 1
        new, less, candidates = np.zeros_like(known), np.zeros_like(known), 0
        for v in range(n):
            mids = np.flatnonzero(np.unpackbits(front[v].view(np.uint8), bitorder="little"))
            if not len(mids):
                continue
            own[:] = known[v]
            own.view(np.uint8)[v >> 3] |= 1 << (v & 7)
            for lo in range(0, len(mids), 1024):
                some = mids[lo : lo + 1024]
                reach = known[some] & ~own
                candidates += int(np.bitwise_count(reach).sum())
                new[v] |= np.bitwise_or.reduce(reach, 0)
                if frontier == "sharp":  # by a way of less than 2^(r-1) after the middle: not at 2^r hops itself
                    less[v] |= np.bitwise_or.reduce(reach & ~front[some], 0)
        pairs = int(np.bitwise_count(new).sum())
        yield pa.RecordBatch.from_pydict({"round": [r], "new_pairs": [pairs], "candidates": [candidates]})
        if not pairs:
            return
        known |= new
        front = new & ~less


def link_errors(links: DataFrame, closed: DataFrame, each: float = 1.0) -> DataFrame:
    """(src, dst, error): errors of links add up along a composition; with equal errors that is their number."""
    return closed.select("src", "dst", (F.col("hops") * F.lit(each)).alias("error"))


def temporal_graph(frames: DataFrame, k: int) -> DataFrame:
    """(video_id, a, b): pairs of frames of a clip up to k apart, by an equi-join on the numbers in reach."""
    reach = frames.select("video_id", F.col("frame_no").alias("a"), F.explode(F.sequence(F.col("frame_no") + 1, F.col("frame_no") + k)).alias("b"))
    return reach.join(frames.select("video_id", F.col("frame_no").alias("b")), ["video_id", "b"]).select("video_id", "a", "b")


def random_graph(frames: DataFrame, keep: int, of: int) -> DataFrame:
    """(video_id, a, b): about keep in ``of`` pairs of a clip, by a rule over both numbers.

    Which b a frame takes depends on b modulo ``of`` alone, so each frame lists its partners: as many rows as the result,
    not all pairs.
    """
    last = frames.groupBy("video_id").agg(F.max("frame_no").alias("last"))
    rule = lambda a, r: F.pmod(a * 7919 + r * 104729, F.lit(of)) < keep
    residues = F.filter(F.sequence(F.lit(0).cast("long"), F.lit(of - 1).cast("long")), lambda r: rule(F.col("a"), r))
    each = frames.select("video_id", F.col("frame_no").alias("a")).join(last, "video_id").select("video_id", "a", "last", F.explode(residues).alias("r"))
    first = F.col("a") + 1 + F.pmod(F.col("r") - F.col("a") - 1, F.lit(of))
    reach = each.withColumn("first", first).where("first <= last").select("video_id", "a", F.explode(F.sequence("first", "last", F.lit(of).cast("long"))).alias("b"))
    return reach.join(frames.select("video_id", F.col("frame_no").alias("b")), ["video_id", "b"]).select("video_id", "a", "b")


def dense_graph(frames: DataFrame) -> DataFrame:
    """(video_id, a, b): all pairs of a clip; the output itself is of the square of a clip's length."""
    a, b = frames.select("video_id", F.col("frame_no").alias("a")), frames.select("video_id", F.col("frame_no").alias("b"))
    return a.join(b, "video_id").where("a < b")


def adjacency_round(lists: DataFrame) -> DataFrame:
    """One round over adjacency lists: (vertex, flag, dst, hops) rows ordered so that a vertex's own list, flag 0, comes first. Returns (src, dst, hops) that are new.

    A table function sees the lists of a vertex in order and holds two: its own, and the one that comes by.
    """
    spark = lists.sparkSession
    spark.udtf.register("adjacency_merge", AdjacencyMerge)
    return spark.sql("SELECT src, dst, hops FROM adjacency_merge(TABLE({t}) PARTITION BY vertex ORDER BY (flag, sender, dst))", t=lists)


class _AdjacencyMerge:
    def __init__(self):
        self.own, self.new, self.vertex = {}, {}, None

    def eval(self, row):
        self.vertex = row["vertex"]
        if row["flag"] == 0:
            self.own[row["dst"]] = row["hops"]
        elif row["dst"] not in self.own:
            through = self.own[row["sender"]] + row["hops"]
            self.new[row["dst"]] = min(through, self.new.get(row["dst"], through))

    def terminate(self):
        for dst, hops in self.new.items():
            yield self.vertex, dst, hops


AdjacencyMerge = F.udtf(_AdjacencyMerge, returnType="src bigint, dst bigint, hops int")


def adjacency_lists(links: DataFrame) -> DataFrame:
    """Lists as they are sent in the first round: each vertex's own, and to each neighbour the list of that vertex."""
    own = links.select(F.col("src").alias("vertex"), F.lit(0).alias("flag"), F.col("src").alias("sender"), "dst", "hops")
    sent = links.where("src <> dst").select(F.col("src").alias("sender"), F.col("dst").alias("vertex"))
    lists = links.select(F.col("src").alias("sender"), F.col("dst").alias("dst"), "hops")
    return own.unionByName(sent.join(lists, "sender").select("vertex", F.lit(1).alias("flag"), "sender", "dst", "hops"))


def pose_links(poses: DataFrame, pairs: DataFrame) -> DataFrame:
    """Links between frames whose poses are known: H_ab = P_b inverse(P_a). poses: vertex, h..; pairs: a, b."""
    a = poses.select(F.col("vertex").alias("a"), *aliased(entries(), [f"a{h}" for h in H]))
    b = poses.select(F.col("vertex").alias("b"), *aliased(entries(), [f"b{h}" for h in H]))
    return pairs.select("a", "b").join(a, "a").join(b, "b").select(F.col("a").alias("src"), F.col("b").alias("dst"), *aliased(normalise(compose(entries("b"), inverse(entries("a"))))))


def ranked(frames: DataFrame, clip: str, frame: str) -> DataFrame:
    return frames.withColumn("rank", F.row_number().over(Window.partitionBy(clip).orderBy(frame)) - 1)

"""Main text of web pages: markup says what is an article, a suffix array over a host's pages says what is boilerplate.

A page is read into blocks. Elements that markup names as menus, headers, footers, sidebars, notices, adverts,
forms, scripts, styles or reader comments are boilerplate; blocks inside an article (or else the main element)
are text. What is in neither is decided by repetition: the token streams of the pages of a host, boilerplate
included, are concatenated, a suffix array with common-prefix lengths finds runs of RUN_TOKENS tokens or more
that stand on several pages, and a block that such runs cover goes, while unique runs stay. Article text is never
judged by repetition, as copies of an article are text on every page that holds one.

A host with more than CHUNK_PAGES pages is split into chunks of pages, each with a suffix array of its own, so
that no host has to fit one task. Runs that stand in several chunks are found by their hashes and count as repeated
in each, so that repetition is judged over the whole host, as it is without chunks.

Defined results: null and empty pages have an empty text; a null URL counts as one host; repeated rows are read
one by one (as pages of one host they also count as pages that repeat each other, but only among undecided
blocks); tags that never close end with their parent; columns that aren't named are not read.
"""

from __future__ import annotations

import html as _html
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.llm.common import slices, table, text_of, worker_store
from pixelmill.llm.url_filter import host_and_path

#: Tokens of a run that counts as repeated where it stands on two distinct pages.
RUN_TOKENS = 6
#: Share of an undecided block's tokens inside repeated runs from which the block is boilerplate.
COVERED = 0.8
CHUNK_PAGES = 2000
#: The run hashes of a large host are compared in this many parts for each of its chunks.
HASH_PARTS = 4
#: Bits of a run's hash: among ten million distinct runs of a host a fifth of a false match is expected. Pages whose runs
#: are packed at once, and tokens whose hashes a worker keeps.
RUN_BITS, PACKED_PAGES, HASHED_TOKENS = 48, 4096, 1_000_000

#: Elements whose whole content is boilerplate, whatever their attributes.
BOILERPLATE_TAGS = frozenset("nav header footer aside form script style noscript template button select option datalist textarea iframe object canvas svg dialog menu head title audio video map applet".split())
#: Their content isn't markup.
RAW_TAGS = "script|style|textarea|title|noscript|iframe|template|svg"
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK_TAGS = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead title tr ul".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Words of a class or id that name boilerplate.
BOILERPLATE_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising adbox adsense banner sponsor sponsored promo promotion cookie cookies consent gdpr notice notices nav navbar navigation menu menus breadcrumb breadcrumbs "
    "sidebar sidenav topbar header footer masthead comment comments commentlist disqus reply replies respond share sharing social newsletter subscribe subscription signup login related recommended popup modal overlay toolbar "
    "pagination pager copyright skip alert disclaimer paywall outbrain taboola".split()
)
BOILERPLATE_ROLES = frozenset("navigation banner contentinfo complementary search form alert alertdialog dialog menu menubar note".split())
#: Words of a class or id that name the text's container where there is no article or main element.
CONTENT_WORDS = frozenset("article content main post entry story body-text".split())
COMMENT_WORDS = frozenset("comment comments reply replies respond disqus".split())

_TOKEN = re.compile(
    rf"<!--.*?(?:-->|\Z)|<({RAW_TAGS})\b(?:\"[^\"]*\"|'[^']*'|[^>\"'])*+>.*?(?:</\1\s*>|\Z)|<[!?][^>]*+(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*+)>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)(?:>|\Z)", re.S | re.I
)
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""")
_NAME_PARTS = re.compile(r"[^\s_-]+")
#: Roles of a block.
BOILERPLATE, UNDECIDED, CONTENT = 0, 1, 2


def _attributes(raw: str) -> dict[str, str]:
    return {m[1].lower(): _html.unescape((m[2] or "").strip("\"'")) for m in _ATTRIBUTE.finditer(raw)} if raw and not raw.isspace() else {}


def _names(attributes: dict[str, str]) -> set[str]:
    named = f"{attributes.get('class', '')} {attributes.get('id', '')}"
    return {x.lower() for x in _NAME_PARTS.findall(named)} | {x.lower() for x in named.split()}


def _is_boilerplate(tag: str, a: dict[str, str]) -> bool:
    if tag in BOILERPLATE_TAGS:
        return True
    if not a or tag in ("html", "body"):
        return False
    names = _names(a) if "class" in a or "id" in a else set()
    if tag in ("article", "main"):
        return bool(names & COMMENT_WORDS)
    hidden = "hidden" in a or a.get("aria-hidden", "").lower() == "true" or "display:none" in a.get("style", "").replace(" ", "").lower()
    return hidden or a.get("role", "").lower() in BOILERPLATE_ROLES or bool(names & BOILERPLATE_WORDS)


def read_blocks(page: str) -> list[tuple[int, str]]:
    """(role, text) of each block with a text, in page order: white space is one space, character references are decoded."""
    found: list[tuple[int, int, str]] = []  # boilerplate, containers the block stands in, text
    stack: list[tuple[str, int, int]] = []  # tag, boilerplate depth, containers: 1 article, 2 main, 4 named content
    parts: list[str] = []
    drop = inside = 0

    def flush() -> None:
        text = " ".join(_html.unescape("".join(parts)).split()) if parts else ""
        if text:
            found.append((drop, inside, text))
        parts.clear()

    at = 0
    for m in _TOKEN.finditer(page):
        if m.start() > at:
            parts.append(page[at : m.start()])
        at = m.end()
        tag = m[3] or m[6]
        if not tag:
            if m[1] and m[1].lower() not in ("script", "style"):
                flush()
            continue
        tag, closing, raw = tag.lower(), m[2] or m[5], m[4] or m[7] or ""
        block = tag in BLOCK_TAGS
        if tag == "br":
            parts.append(" ")
            continue
        if closing:
            if any(x[0] == tag for x in reversed(stack)):
                if block:
                    flush()
                while True:
                    top = stack.pop()
                    if top[0] in BLOCK_TAGS:
                        flush()
                    if top[0] == tag:
                        break
                drop, inside = (stack[-1][1], stack[-1][2]) if stack else (0, 0)
            elif tag == "p":
                flush()
            continue
        if block:
            flush()
            # An open paragraph, list item or cell ends where the next block, item or cell starts.
            ends = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th")}.get(tag, ())
            scope = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] in BLOCK_TAGS and stack[i][0] != "p" and stack[i][0] not in ends), -1)
            cut = next((i for i in range(scope + 1, len(stack)) if stack[i][0] == "p" or stack[i][0] in ends), None)
            if cut is not None:
                del stack[cut:]
                drop, inside = (stack[-1][1], stack[-1][2]) if stack else (0, 0)
        if tag in VOID_TAGS or raw.endswith("/") and tag not in BLOCK_TAGS:
            continue
        a = _attributes(raw)
        if drop or _is_boilerplate(tag, a):
            # The title of an article may stand in its header.
            drop = 0 if drop == -1 and tag in HEADINGS else drop or (-1 if tag == "header" and inside & 1 else 1)
        if tag == "article":
            inside |= 1
        elif tag == "main" or a.get("role", "").lower() == "main":
            inside |= 2
        elif block and tag not in ("html", "body") and a and _names(a) & CONTENT_WORDS:
            inside |= 4
        stack.append((tag, drop, inside))
    if at < len(page):
        parts.append(page[at:])
    flush()
    wanted = next((bit for bit in (1, 2, 4) if any(not d and i & bit for d, i, _ in found)), 0)
    return [(BOILERPLATE if d or (wanted and not i & wanted) else CONTENT if wanted else UNDECIDED, t) for d, i, t in found]


def suffix_array(tokens, depth: int):
    """Order of the suffixes by their first ``depth`` tokens, and whether each agrees with the one before on all of these.

    tokens: non-negative numbers. Prefix doubling: each round sorts by twice as many tokens; equal suffixes come in any order.
    """
    import numpy as np

    n = len(tokens)
    rank, width = tokens.astype(np.int64), 1
    order = np.argsort(rank)
    while width < depth:
        step = min(width, depth - width)
        second = np.zeros(n, np.int64)
        if step < n:
            second[: n - step] = rank[step:] + 1
        # With overlap when depth is no power of two: the last step compares exactly ``depth`` tokens.
        key = rank * (rank.max() + 2) + second
        order = np.argsort(key)
        new = np.empty(n, np.int64)
        new[order] = np.concatenate([[0], np.cumsum(np.diff(key[order]) != 0)])
        rank, width = new, width + step
    same = np.zeros(n, bool)
    same[1:] = rank[order[1:]] == rank[order[:-1]]
    return order, same


def repeated_tokens(pages: list[list[str]], run: int = RUN_TOKENS):
    """For each page, given as its tokens, a mask of those inside a run of ``run`` tokens or more that stands on two distinct pages or more."""
    import numpy as np

    codes: dict[str, int] = {}
    stream: list[int] = []
    for p, tokens in enumerate(pages):
        stream += [codes.setdefault(t, len(codes)) for t in tokens]
        stream.append(-1 - p)  # pages end in marks of their own, so that no run crosses them
    if not stream:
        return []
    text, ends = np.array(stream, np.int64), np.cumsum([len(t) + 1 for t in pages])
    page = np.repeat(np.arange(len(pages)), [len(t) + 1 for t in pages])
    order, same = suffix_array(text - text.min(), run)
    first = np.flatnonzero(~same)
    owner = page[order]
    wide = np.minimum.reduceat(owner, first) < np.maximum.reduceat(owner, first)
    starts = order[np.repeat(wide, np.diff(first, append=len(order)))]
    edge = np.zeros(len(text) + run + 1, np.int64)
    edge[starts] += 1
    edge[starts + run] -= 1
    covered = np.cumsum(edge)[: len(text)] > 0
    return [covered[e - len(t) - 1 : e - 1] for e, t in zip(ends, pages, strict=True)]


class _TokenHashes(dict):
    """64-bit hash of each token, kept by a worker."""

    def __missing__(self, token: str) -> int:
        import xxhash

        if len(self) >= HASHED_TOKENS:
            self.clear()
        self[token] = out = xxhash.xxh64_intdigest(token.encode("utf-8", "surrogatepass"))
        return out


def run_hashes(tokens: list[str], run: int = RUN_TOKENS):
    """A hash of RUN_BITS for each run of ``run`` tokens, by its start."""
    import numpy as np

    n = len(tokens) - run + 1
    if n < 1:
        return np.zeros(0, np.uint64)
    known = worker_store().setdefault("token hashes", _TokenHashes())
    one = np.fromiter(map(known.__getitem__, tokens), np.uint64, len(tokens))
    out = np.zeros(n, np.uint64)
    for i in range(run):
        out = out * np.uint64(0x9E3779B97F4A7C15) + one[i : i + n]
    return out >> np.uint64(64 - RUN_BITS)


def squeeze(numbers) -> bytes:
    """Ascending numbers as the bytes of their steps, plane by plane, compressed."""
    import numpy as np
    import zstandard

    steps = np.diff(numbers, prepend=np.uint64(0)).astype("<u8")
    return zstandard.compress(np.ascontiguousarray(steps.view(np.uint8).reshape(-1, 8).T).tobytes(), 1)


def unsqueeze(raw: bytes):
    import numpy as np
    import zstandard

    planes = np.frombuffer(zstandard.decompress(raw), np.uint8).reshape(8, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view("<u8").ravel(), dtype=np.uint64)


def squeeze_blocks(texts: list[str]) -> bytes:
    """Blocks as one compressed text; white space in a block is one space, so a line break parts them."""
    import zstandard

    return zstandard.compress("\n".join(texts).encode("utf-8", "surrogatepass"), 3)


def unsqueeze_blocks(raw: bytes, n: int) -> list[str]:
    import zstandard

    return zstandard.decompress(raw).decode("utf-8", "surrogatepass").split("\n") if n else []


def decide(pages: list[list[tuple[int, str]]], elsewhere=None) -> list[tuple[str, int, int]]:
    """For each page of one chunk of a host, given as its blocks: text, tokens in repeated runs, undecided blocks that went.

    elsewhere: hashes of runs that other chunks of the host have too, in order.
    """
    import numpy as np

    split = [[t.split() for _, t in blocks] for blocks in pages]
    streams = [[w for words in page for w in words] for page in split]
    masks = repeated_tokens(streams)
    if elsewhere is not None and len(elsewhere):
        own = [run_hashes(tokens) for tokens in streams]
        met = np.isin(np.concatenate(own), elsewhere)
        for mask, end, n in zip(masks, np.cumsum([len(x) for x in own]), map(len, own), strict=True):
            starts = np.flatnonzero(met[end - n : end])
            for i in range(RUN_TOKENS):
                mask[starts + i] = True
    out = []
    for blocks, words, mask in zip(pages, split, masks, strict=True):
        at = gone = 0
        kept = []
        for (role, text), own in zip(blocks, words, strict=True):
            covered = mask[at : at + len(own)].sum()
            at += len(own)
            if role == CONTENT or (role == UNDECIDED and covered < COVERED * len(own)):
                kept.append(text)
            elif role == UNDECIDED:
                gone += 1
        out.append((" ".join(kept), int(mask.sum()), gone))
    return out


def extract_text(df: DataFrame, html: str = "html", url: str = "url", key: str = "page_id", chunk_pages: int = CHUNK_PAGES) -> DataFrame:
    """One row for each row of df: key, url, text, n_chars, n_repeated (tokens in repeated runs), n_dropped (undecided blocks that went)."""
    rows = df.select(F.col(key).alias("key"), F.col(url).alias("url"), host_and_path(text_of(url))[0].alias("host"), text_of(html).alias("html"))
    schema = rows.drop("html").schema.add("roles", "binary").add("texts", "binary").add("chunk", "long")

    def read(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(schema)
        for batch in slices(batches):
            pages = [x.as_py() for x in batch.column(3)]
            blocks = [read_blocks(p) for p in pages]
            chunk = [_deal(p, k) for p, k in zip(pages, batch.column(0).to_pylist(), strict=True)]
            columns = [[bytes(r for r, _ in b) for b in blocks], [squeeze_blocks([t for _, t in b]) for b in blocks], chunk]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], *(pa.array(c, arrow.field(3 + i).type) for i, c in enumerate(columns))], schema=arrow)

    # Only hosts of more than one chunk are listed, so that their number is bounded by that of the chunks.
    large = rows.groupBy("host").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > chunk_pages).select(F.col("host").alias("large_host"), F.ceil(F.col("n") / chunk_pages).alias("chunks"))
    large = F.broadcast(large)

    shared = runs_of_several_chunks(rows.join(large, F.col("host") == F.col("large_host")).select("key", "host", "html", "chunks"))
    result = rows.select("key", "url").schema.add("text", "string").add("n_chars", "long").add("n_repeated", "long").add("n_dropped", "long")

    def judge(pdf, runs):
        import numpy as np
        import pandas as pd

        elsewhere = np.unique(np.concatenate([np.zeros(0, np.uint64), *map(unsqueeze, runs["runs"])]))
        found = decide([list(zip(r, unsqueeze_blocks(t, len(r)), strict=True)) for r, t in zip(pdf["roles"], pdf["texts"], strict=True)], elsewhere)
        return pd.DataFrame({"key": pdf["key"], "url": pdf["url"], "text": [f[0] for f in found], "n_chars": [len(f[0]) for f in found], "n_repeated": [f[1] for f in found], "n_dropped": [f[2] for f in found]})

    pages = rows.mapInArrow(read, schema).join(large, F.col("host") == F.col("large_host"), "left").withColumn("chunk", F.pmod("chunk", F.coalesce("chunks", F.lit(1)))).drop("large_host", "chunks").groupBy("host", "chunk")
    return pages.cogroup(shared.groupBy("host", "chunk")).applyInPandas(judge, result).withColumnRenamed("key", key).withColumnRenamed("url", url)


def _deal(page: str, key) -> int:
    """A number by which a page of a large host goes to a chunk."""
    import zlib

    return zlib.crc32(page.encode("utf-8", "surrogatepass")) ^ zlib.crc32(str(key).encode())


def runs_of_several_chunks(rows: DataFrame) -> DataFrame:
    """(host, chunk, runs) over pages (key, host, html, chunks): squeezed hashes of a chunk's runs that stand in other chunks of the host too."""

    def pack(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in slices(batches, PACKED_PAGES):
            held: dict[tuple, list] = {}
            for key, host, page, chunks in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                tokens = [w for _, t in read_blocks(page) for w in t.split()]
                held.setdefault((host, _deal(page, key) % chunks, chunks), []).append(run_hashes(tokens))
            out = []
            for (host, chunk, chunks), found in held.items():
                runs = np.unique(np.concatenate(found))
                parts = np.uint64(HASH_PARTS * chunks)
                # Parts are ranges of the hash, so that steps within a part are small.
                part = runs // (np.uint64((1 << RUN_BITS) - 1) // parts + np.uint64(1))
                cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), len(part)] if len(part) else [0]
                out += [(host, int(part[a]), chunk, squeeze(runs[a:b])) for a, b in zip(cuts, cuts[1:], strict=False)]
            columns = list(zip(*out, strict=True)) if out else [[], [], [], []]
            kinds = (pa.string(), pa.int64(), pa.int64(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["host", "part", "chunk", "runs"])

    def compare(pdf):
        import numpy as np
        import pandas as pd

        own = {c: np.unique(np.concatenate([unsqueeze(r) for r in x])) for c, x in pdf.groupby("chunk")["runs"]}
        runs, times = np.unique(np.concatenate(list(own.values())), return_counts=True)
        several = runs[times > 1]
        return pd.DataFrame({"host": pdf["host"].iloc[0], "chunk": list(own), "runs": [squeeze(np.intersect1d(x, several, assume_unique=True)) for x in own.values()]})

    packed = rows.mapInArrow(pack, "host string, part long, chunk long, runs binary")
    return packed.groupBy("host", "part").applyInPandas(compare, "host string, chunk long, runs binary")


def op10_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages", "page_id", "url", "html"))

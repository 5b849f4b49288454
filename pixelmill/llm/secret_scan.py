"""Secret scan in DataFrame functions only: three fixed patterns, and a pair of character Markov models.

The patterns are matched leftmost and without overlap. Besides, every token of KEY_CHARS characters or more
is scored by two first-order character models, one of random strings and one of ordinary identifiers; it is
a secret when the mean log-likelihood ratio of the transitions reaches a threshold over the whole token or over
any stretch of KEY_CHARS characters or more, as a key may stand behind the words of a path. Both models are counted
from labelled samples by ``train``; the alphabet bounds their size, so they travel as one literal.

Defined results: a null text counts as empty; a text without a secret has no spans and the digest of the
empty string; repeated rows are judged one by one; columns that aren't named are not read. ``redact`` keeps
every column and replaces each secret.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pixelmill.llm.common import row_id, table, text_of

#: Kind, pattern, group whose length counts, least length, in the order in which kinds are listed.
KINDS = (
    ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]{16,}", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),
)
#: A cheap test that a text has to pass before its kind's pattern is tried; None: none.
HINTS = {"access": "AKIA"}

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
KEY_CHARS = 20
KEY_PATTERN = rf"[A-Za-z0-9+/_=-]{{{KEY_CHARS},}}"
#: Mean log-likelihood ratio, in nats a transition, from which a stretch of a token counts as random.
MIN_RATIO = 0.75
REDACTED = "[SECRET]"

#: Words from which the samples of ordinary identifiers are put together.
IDENTIFIER_WORDS = (
    "account action address application array attribute background base before binary block branch browser buffer build button cache "
    "callback channel character class client cluster column command common compare component config connection container content context "
    "control controller count create current data database default delete description document element error event example export factory "
    "field file filter format function generate global group handler header height hidden history host image import index information input "
    "instance integer interface internal item iterator language layer layout length level library license limit line list listener loader "
    "local location manager mapping matrix member memory message method model module monitor network number object operation option order "
    "output package page parameter parent parser password path pattern point position prefix private process profile project property "
    "protocol provider public query queue random range record region register remote render report request resource response result return "
    "runtime sample schedule schema scope script search section select sequence server service session setting shape shared signal simple "
    "source start state status storage stream string structure style subject summary support system table target task template test text "
    "thread time token tracker transaction transform type unique update user util validate value variable vector version view virtual "
    "width window worker wrapper the and for with that this from have which their there would about other after because through between "
    "und der die das nicht mit werden einer auch nach les des est que dans pour une sur par los las del una con para como pero"
).split()


def labelled_samples(spark: SparkSession, size: int = 4000) -> DataFrame:
    """(text, secret): random strings in three alphabets, and identifiers, words, paths (in small letters, capitals and with initials) and rulers, all made from hashes of a number."""
    ids = spark.range(size)
    pick = lambda i: F.element_at(F.split(F.lit(" ".join(IDENTIFIER_WORDS)), " "), (F.pmod(F.xxhash64("id", F.lit(i)), F.lit(len(IDENTIFIER_WORDS))) + 1).cast("int"))
    digest = F.unhex(F.sha2(F.col("id").cast("string"), 256))
    capital = lambda i: F.initcap(pick(i))
    secret = F.array(F.regexp_replace(F.base64(digest), "[^A-Za-z0-9+/=_-]", ""), F.upper(F.regexp_replace(F.base64(digest), "[^A-Za-z0-9]", "")), F.sha2(F.col("id").cast("string"), 224))
    plain = F.array(
        F.concat_ws("_", *map(pick, range(4))), F.concat(pick(4), *map(capital, range(5, 8))), F.upper(F.concat_ws("_", *map(pick, range(8, 11)))), F.concat_ws("/", *map(pick, range(11, 15))),
        F.concat_ws("-", *map(pick, range(15, 18)), F.pmod("id", F.lit(97)).cast("string")), F.concat(*map(pick, range(18, 22))), F.upper(F.concat(*map(pick, range(22, 25)))),
        *(F.upper(F.concat_ws(x, *map(pick, range(i, i + 4)))) for x, i in (("/", 25), ("-", 29))), *(F.concat_ws(x, *map(capital, range(i, i + 4))) for x, i in (("/", 33), ("-", 37), ("_", 41))),
        F.concat_ws("-", F.lit("2024"), F.lpad((F.pmod("id", F.lit(12)) + 1).cast("string"), 2, "0"), F.lit("01")),
        F.repeat(F.element_at(F.array(*map(F.lit, "-=_+/")), (F.pmod("id", F.lit(5)) + 1).cast("int")), 24),
    )
    rows = lambda texts, is_secret: ids.select(F.explode(texts).alias("text"), F.lit(is_secret).alias("secret"))
    return rows(secret, True).unionByName(rows(plain, False))


def train(samples: DataFrame, text: str = "text", secret: str = "secret", smoothing: float = 0.5) -> list[float]:
    """Log-likelihood ratio of each transition, row by row over ALPHABET, from labelled samples.

    Nulls and characters outside the alphabet count nothing. What comes to the driver is two tables of the alphabet's square at most.
    """
    pairs = samples.select(F.col(secret).alias("s"), F.explode(F.transform(F.sequence(F.lit(1), F.greatest(F.length(text) - 1, F.lit(1))), lambda i: F.substring(F.col(text), i, F.lit(2)))).alias("pair"))
    counts = {(r["s"], r["pair"]): r["n"] for r in pairs.where(F.col("pair").rlike(f"^[{ALPHABET}]{{2}}$") & F.col("s").isNotNull()).groupBy("s", "pair").agg(F.count(F.lit(1)).alias("n")).collect()}
    size = len(ALPHABET)
    out = []
    for a in ALPHABET:
        total = {s: sum(counts.get((s, a + b), 0) for b in ALPHABET) + smoothing * size for s in (True, False)}
        for b in ALPHABET:
            random, ordinary = ((counts.get((s, a + b), 0) + smoothing) / total[s] for s in (True, False))
            out.append(round(math.log(random / ordinary), 6))
    return out


def default_model(spark: SparkSession) -> list[float]:
    return train(labelled_samples(spark))


def has_random_stretch(token: Column, model: list[float]) -> Column:
    """Whether some stretch of KEY_CHARS characters or more, the whole token included, has a mean log-likelihood ratio of MIN_RATIO or more.

    With MIN_RATIO taken off each ratio, that is a sum of zero or more: the sum so far, less the least sum at KEY_CHARS characters before or earlier.
    """
    ratios = F.split(F.lit(",".join(map(str, model))), ",").cast("array<double>")
    code = lambda i: F.instr(F.lit(ALPHABET), F.substring(token, i, F.lit(1))) - 1
    far = F.lit(float("inf"))
    # The last sums, oldest first; of places before the token there are none.
    start = F.struct(F.array(*[far] * (KEY_CHARS - 2), F.lit(0.0)).alias("last"), far.alias("least"), F.lit(False).alias("found"))

    def step(acc: Column, i: Column) -> Column:
        now = F.element_at(acc["last"], -1) + ratios[code(i) * len(ALPHABET) + code(i + 1)] - F.lit(MIN_RATIO)
        least = F.least(acc["least"], acc["last"][0])
        return F.struct(F.concat(F.slice(acc["last"], 2, KEY_CHARS - 2), F.array(now)).alias("last"), least.alias("least"), (acc["found"] | (now - least >= -1e-9)).alias("found"))

    return F.aggregate(F.sequence(F.lit(1), F.length(token) - 1), start, step, lambda acc: acc["found"])


def _matches(text: Column, pattern: str, group: int = 0) -> Column:
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(group))


def found(text: Column, kind: int, model: list[float]) -> Column:
    """Array of (kind, i, gap, size, ok) for each match of a kind; null where there is none. The gap is what stands between this match and the one before."""
    if kind < len(KINDS):
        name, pattern, group, least = KINDS[kind]
        tried = F.when(F.contains(text, F.lit(HINTS[name])), text) if name in HINTS else text
    else:
        name, pattern, group, least, tried = "markov", KEY_PATTERN, 0, KEY_CHARS, text
    whole = _matches(tried, pattern)
    gaps = F.transform(F.split(text, pattern, -1), lambda x: F.length(x))
    judged = F.transform(_matches(text, pattern, group), (lambda x: F.length(x) >= least) if name != "markov" else lambda x: has_random_stretch(x, model))
    rows = F.transform(F.arrays_zip(whole.alias("m"), judged.alias("ok"), gaps.alias("gap")), lambda x, i: F.struct(F.lit(kind).alias("kind"), i.alias("i"), x["gap"].alias("gap"), F.length(x["m"]).alias("size"), x["ok"].alias("ok")))
    return F.when(F.size(whole) > 0, F.filter(rows, lambda x: x["size"].isNotNull()))


def secret_spans(df: DataFrame, model: list[float], text: str = "text", key: str = "doc_id") -> DataFrame:
    """(rid, key, kind_no, start, end) for each secret; a row of nulls for a row of df without matches."""
    kinds = range(len(KINDS) + 1)
    rows = df.select(row_id().alias("rid"), F.col(key).alias("key"), text_of(text).alias("text"))
    none = F.expr("cast(array() as array<struct<kind:int,i:int,gap:int,size:int,ok:boolean>>)")
    rows = rows.select("rid", "key", F.concat(*(F.coalesce(found(F.col("text"), k, model), none) for k in kinds)).alias("found"))
    each = rows.select("rid", "key", F.explode_outer("found").alias("f")).select("rid", "key", "f.*")
    so_far = F.sum(F.col("gap") + F.col("size")).over(Window.partitionBy("rid", "kind").orderBy("i"))
    return each.withColumn("end", so_far).withColumn("start", F.col("end") - F.col("size"))


def scan_secrets(df: DataFrame, model: list[float] | None = None, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One row for each row of df: key, a count for each kind, base_sha256, spans, n_markov."""
    model = model or default_model(df.sparkSession)
    names = [k[0] for k in KINDS] + ["markov"]
    spans = secret_spans(df, model, text, key)
    span = F.struct("start", F.col("kind").alias("k"), "end")
    listed = lambda col: F.array_join(F.transform(F.array_sort(col), lambda x: F.concat_ws(":", F.element_at(F.array(*map(F.lit, names)), x["k"] + 1), x["start"].cast("string"), x["end"].cast("string"))), ",")
    counts = [F.count_if(F.col("ok") & (F.col("kind") == i)).alias(f"n_{n}") for i, n in enumerate(names)]
    out = spans.groupBy("rid", "key").agg(*counts, F.collect_list(F.when(F.col("ok") & (F.col("kind") < len(KINDS)), span)).alias("base"), F.collect_list(F.when(F.col("ok"), span)).alias("all"))
    return out.select(F.col("key").alias(key), *(f"n_{n}" for n in names[:-1]), F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("all")).alias("spans"), "n_markov")


def redact(df: DataFrame, model: list[float] | None = None, text: str = "text", mark: str = REDACTED) -> DataFrame:
    """df with every secret in the text replaced by the mark, kind by kind; no row goes, and texts without a secret stay as they are (null too)."""
    model = model or default_model(df.sparkSession)
    out = df
    for kind in range(len(KINDS) + 1):
        pattern = KINDS[kind][1] if kind < len(KINDS) else KEY_PATTERN
        t = F.col(text)
        hits = found(t, kind, model)
        parts, whole = F.split(t, pattern, -1), _matches(t, pattern)
        rebuilt = F.concat(F.array_join(F.zip_with(hits, F.arrays_zip(F.slice(parts, 1, F.size(whole)).alias("p"), whole.alias("m")), lambda h, x: F.concat(x["p"], F.when(h["ok"], F.lit(mark)).otherwise(x["m"]))), ""), F.element_at(parts, -1))
        out = out.withColumn(text, F.when(F.size(hits) > 0, rebuilt).otherwise(t))
    return out


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_secrets(table(spark, sf_dir, "documents", "doc_id", "text"))

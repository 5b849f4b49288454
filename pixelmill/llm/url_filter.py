"""URL filter by expressions: each URL becomes all its host suffixes with all its path prefixes of the lengths that rules have.

Expressions meet rules in an equi-join on a short prefix of their SHA-256, and the full digest confirms the hit.
The longest rule wins; among equal lengths the longer host, then block.

Defined results: a null URL, or one without ``://``, has an empty host and path and no rule; repeated rows are
judged one by one; an empty table gives an empty result; columns that aren't named are not read. Where no rule
fits, the method's own rules decide in the same way, by labels of the host, and else the verdict is allow.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.llm.common import LOWER, UPPER, row_id, table, text_of

#: Host, path, verdict of the query's rules.
RULES = (("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"))
#: Words of which pairs, in either order and with or without a hyphen, name hosts that sell, track or cheat. A word
#: alone names nothing: prose and shops use them all.
OWN_PAIRS = (
    ("ad ads advert adserver banner popup track tracker tracking click clicks affiliate", "track tracker tracking server serve click clicks network media counter pixel popup banner exchange sync"),
    ("casino casinos poker slots slot bet bets betting bingo jackpot roulette gambling lotto", "win wins online free bonus vip club live play royal lucky gold spin zone best"),
    ("pill pills pharma pharmacy meds viagra cialis drug drugs steroids", "cheap buy online discount order free shop rx store canada generic"),
    ("adult xxx porn sex nude cam cams escort", "x xxx video videos cam cams chat live girls tube dating free site club movies"),
    ("spam malware phish phishing botnet crack cracked keygen warez", "farm download downloads kit free zone site host serial full"),
    ("free cheap fast easy quick", "bets casino slots loans pills meds porn followers backlinks cash money prizes iphone"),
)
#: Ends a rule for a host label, whatever stands before and after it.
ANY = ".*"
#: Hexadecimal digits of the digest on which rules and expressions are joined.
SHORT = 8
#: Rules up to this number travel to every executor; more are joined by a shuffle.
BROADCAST_RULES = 100_000


def own_rules(pairs=OWN_PAIRS) -> list[tuple[str, str, str]]:
    """(label, "", block) for the host labels that the pairs of words make, in either order. They hold for a label at any place of a host."""
    names = {f"{x}{sep}{y}" for a, b in pairs for one in a.split() for other in b.split() if one != other for x, y in ((one, other), (other, one)) for sep in ("-", "")}
    return [(f"{name}{ANY}", "", "block") for name in sorted(names)]


def rule_table(spark: SparkSession, rules, own=()) -> DataFrame:
    """r_rule, r_verdict, r_own, r_length, r_host_length, r_path_length, r_digest, r_short. Rules are given as (host, path, verdict); a host that ends in ANY is a label."""
    rows = [(h + p, v, o, len(h) + len(p), len(h), len(p)) for o, some in ((False, rules), (True, own)) for h, p, v in some]
    df = spark.createDataFrame(rows, "r_rule string, r_verdict string, r_own boolean, r_length int, r_host_length int, r_path_length int")
    return df.withColumn("r_digest", F.sha2("r_rule", 256)).withColumn("r_short", F.substring("r_digest", 1, SHORT))


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host with A-Z lower-cased, and path; both empty where there is no ``://``."""
    pattern = r"^(?s:.*?)://([^/?#]*)([^?#]*)"
    return F.translate(F.regexp_extract(url, pattern, 1), UPPER, LOWER), F.regexp_extract(url, pattern, 2)


def expressions(host: Column, path: Column, path_lengths: list[int]) -> Column:
    """Every suffix of the host that starts at a label, with every prefix of the path of a length that some rule has; and every label by itself."""
    labels = F.split(host, r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    prefixes = F.filter(F.array(*(F.when(F.length(path) >= n, F.substring(path, 1, n)) for n in path_lengths)), lambda x: x.isNotNull())
    by_label = F.transform(F.filter(F.array_distinct(labels), lambda x: x != ""), lambda x: F.concat(x, F.lit(ANY)))
    return F.concat(F.flatten(F.transform(suffixes, lambda s: F.transform(prefixes, lambda p: F.concat(s, p)))), by_label)


def filter_urls(df: DataFrame, rules: DataFrame, path_lengths: list[int], n_rules: int, url: str = "url", key: str = "page_id", default: str = "allow") -> DataFrame:
    """One row for each row of df: key, host, path, rule, verdict, own_rule."""
    host, path = host_and_path(text_of(url))
    rows = df.select(row_id().alias("rid"), F.col(key).alias("key"), host.alias("host"), path.alias("path"))
    each = rows.select("*", F.explode_outer(expressions(F.col("host"), F.col("path"), path_lengths)).alias("expression")).withColumn("digest", F.sha2("expression", 256))
    side = F.broadcast(rules) if n_rules <= BROADCAST_RULES else rules
    # The short prefix selects, the digest confirms.
    hit = each.join(side, (F.substring("digest", 1, SHORT) == F.col("r_short")) & (F.col("digest") == F.col("r_digest")), "left")
    best = F.max(F.when(F.col("r_rule").isNotNull(), F.struct((~F.col("r_own")).alias("given"), "r_length", "r_host_length", F.col("r_verdict").alias("v"), F.col("r_rule").alias("r"))))
    out = hit.groupBy("rid", "key", "host", "path").agg(best.alias("best"))
    given = F.coalesce(F.col("best.given"), F.lit(False))
    return out.select(F.col("key").alias(key), "host", "path", F.when(given, F.col("best.r")).alias("rule"), F.coalesce("best.v", F.lit(default)).alias("verdict"), F.when(~given, F.col("best.r")).alias("own_rule"))


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    lengths, own = sorted({len(p) for _, p, _ in RULES}), own_rules()
    return filter_urls(table(spark, sf_dir, "pages", "page_id", "url"), rule_table(spark, RULES, own), lengths, len(RULES) + len(own))

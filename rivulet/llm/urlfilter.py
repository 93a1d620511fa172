"""URL verdicts: host and path rules, and a blocked Bloom filter before an exact join with a list of canonical URLs.

The longest rule that fits a URL's host (itself or a domain above) and the beginning of its path decides. Where no rule fits, the list does: a URL is blocked
if the list holds its canonical form or a prefix of it (each domain suffix of the host down to two labels, with the whole
path and query, the path alone, its directories, and the root). The filter has blocks of 512 bits: a hash chooses the block, eight
others one bit in each of its eight words. It passes all listed forms and few others; what it passes is joined with the list by equality,
so no false positive stays. The filter's size is fixed, MOST_BLOCKS blocks of 64 bytes at most, whatever the list's: a longer list only
passes more to the join.

Defined cases: null URLs and URLs without "://" have an empty host and path and fit no rule; ports and user names belong to
the host as it is written in the verdict's columns and are dropped in the canonical form; an empty list blocks nothing; repeated rows are judged alike; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Keys per block that the size aims at, most blocks (4 MB of filter).
KEYS_PER_BLOCK, MOST_BLOCKS = 32, 1 << 16
#: host, path, verdict of the rules.
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def host_of(url: Column) -> Column:
    """A-Z lower-cased text between the first :// and the next / ? or #."""
    rest = F.substring_index(F.substring_index(F.substring_index(_rest(url), "/", 1), "?", 1), "#", 1)
    return F.coalesce(F.translate(rest, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def _rest(url: Column) -> Column:
    """What follows the first ://; null if there is none."""
    return F.when(F.instr(url, "://") > 0, F.substr(url, F.instr(url, "://") + 3))


def path_of(url: Column) -> Column:
    """Text from the host's end up to ? or # or the end."""
    whole = F.substring_index(F.substring_index(_rest(url), "?", 1), "#", 1)
    return F.coalesce(F.when(F.instr(whole, "/") > 0, F.substr(whole, F.instr(whole, "/"))), F.lit(""))


def rule_columns(host: Column, path: Column, rules: list[tuple[str, str, str]] = RULES) -> tuple[Column, Column]:
    """The longest rule that fits, written as host and path, and its verdict; null where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for own, prefix, says in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):
        fits = ((host == own) | F.endswith(host, F.lit("." + own))) & F.startswith(path, F.lit(prefix))
        rule, verdict = F.when(fits, own + prefix).otherwise(rule), F.when(fits, says).otherwise(verdict)
    return rule, verdict


def canonical(url: Column) -> Column:
    """Host without user, port, leading www. and trailing dots, path (/ if empty) and query; no scheme, no fragment; null for what has no host."""
    host = F.regexp_replace(F.regexp_replace(F.regexp_replace(host_of(url), r"^.*@", ""), r":\d*$", ""), r"\.+$", "")
    host = F.regexp_replace(host, r"^www\.", "")
    path = F.when(path_of(url) == "", "/").otherwise(path_of(url))
    bare = F.substring_index(url, "#", 1)
    query = F.when(F.instr(bare, "?") > 0, F.substr(bare, F.instr(bare, "?"))).otherwise("")
    return F.when(host != "", F.concat(host, path, query))


def with_forms(rows: DataFrame) -> DataFrame:
    """rows (column url) with form: a row for the canonical form and each of its prefixes, repeats removed; none for what has no host."""
    # One step after another, so that no step's expression is written into the next one's lambdas.
    own = rows.columns
    parts = rows.withColumn("__whole", canonical(F.col("url"))).filter("__whole is not null")
    parts = parts.withColumn("__host", F.substring_index("__whole", "/", 1)).withColumn("__tail", F.substr("__whole", F.length("__host") + 1))
    parts = parts.withColumn("__path", F.substring_index("__tail", "?", 1)).withColumn("__labels", F.split("__host", r"\.")).withColumn("__steps", F.split("__path", "/"))
    hosts = F.transform(F.sequence(F.lit(1), F.greatest(F.size("__labels") - 1, F.lit(1))), lambda i: F.array_join(F.slice("__labels", i, F.size("__labels")), "."))
    folders = F.transform(F.sequence(F.lit(1), F.greatest(F.size("__steps") - 1, F.lit(1))), lambda i: F.concat(F.array_join(F.slice("__steps", F.lit(1), i), "/"), F.lit("/")))
    each = parts.select(*own, F.explode(hosts).alias("__host"), F.array_distinct(F.concat(F.array("__tail", "__path"), folders)).alias("__tails"))
    return each.select(*own, "__host", F.explode("__tails").alias("__tail")).select(*own, F.concat("__host", "__tail").alias("form"))


def _block(form: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(form, F.lit("block")), F.lit(blocks)).cast("int")


def _bit(form: Column, word: int) -> Column:
    """One of 64 bits of a word."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), F.shiftrightunsigned(F.xxhash64(form, F.lit(f"word{word}")), 58).cast("int"))


def bloom(listed: DataFrame, keys: int) -> tuple[DataFrame, int]:
    """The filter of listed (form) as rows of __block, __w0..__w7, and its number of blocks."""
    blocks = min(MOST_BLOCKS, max(1, -(-keys // KEYS_PER_BLOCK)))
    words = [F.bit_or(_bit(F.col("form"), i)).alias(f"__w{i}") for i in range(8)]
    return listed.groupBy(_block(F.col("form"), blocks).alias("__block")).agg(*words), blocks


def flagged(rows: DataFrame, form: Column, filtered: DataFrame, blocks: int, flag: str) -> DataFrame:
    """rows with flag: whether the filter passes the form."""
    within = F.col("__block").isNotNull()
    for i in range(8):
        within = within & (F.col(f"__w{i}").bitwiseAND(_bit(form, i)) != 0)
    # At most MOST_BLOCKS rows of 68 bytes.
    found = rows.join(F.broadcast(filtered), _block(form, blocks) == F.col("__block"), "left")
    return found.select(*rows.columns, F.coalesce(within, F.lit(False)).alias(flag))


def passed(rows: DataFrame, form: Column, filtered: DataFrame, blocks: int) -> DataFrame:
    """The rows whose form the filter passes."""
    return flagged(rows, form, filtered, blocks, "__passed").filter("__passed").select(*rows.columns)


def listed_forms(urls: DataFrame) -> DataFrame:
    """form of every listed URL (column url)."""
    return urls.select(canonical(F.col("url")).alias("form")).filter("form is not null").distinct()


def hits(pages: DataFrame, urls: DataFrame) -> DataFrame:
    """page_id, form of all listed forms of the pages' URLs: those the filter passes and the exact join keeps."""
    listed = listed_forms(urls)
    filtered, blocks = bloom(listed, listed.count())
    probes = with_forms(pages.select("page_id", "url"))
    likely = passed(probes, F.col("form"), filtered, blocks)
    return likely.join(listed, "form").select("page_id", "url", "form")


def judged(pages: DataFrame, urls: DataFrame, rules: list[tuple[str, str, str]] = RULES) -> DataFrame:
    """page_id, host, path, rule, verdict of every row of pages (page_id, url); urls: the blocked list (url)."""
    pages = pages.select("page_id", "url")
    rule, verdict = rule_columns(F.col("host"), F.col("path"), rules)
    ruled = pages.select("page_id", "url", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    ruled = ruled.select("page_id", "url", "host", "path", rule.alias("rule"), verdict.alias("said"))
    # The list is asked by URL and only where no rule has decided; a URL that many rows share is asked once.
    # So many partitions whatever their bytes, as each URL has many forms.
    spread = max(2, int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    asked = ruled.filter("said is null and url is not null").select(F.lit(0).alias("page_id"), "url").repartition(spread, "url").distinct()
    found = hits(asked, urls).select("url").distinct().withColumn("hit", F.lit(True))
    return ruled.join(found, "url", "left").select("page_id", "host", "path", "rule", F.coalesce("said", F.when(F.col("hit"), "block").otherwise("allow")).alias("verdict"))

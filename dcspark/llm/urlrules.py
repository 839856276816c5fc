"""URL verdicts from a rule list, and beyond it from token combinations mined with FP-growth.

Tokens of a URL are the labels of its host with their place, the words of labels with hyphens, path
segments, the file ending and query keys.  Combinations that occur with a bad label in at least
`MIN_SUPPORT` of the labelled URLs and `MIN_COUNT` of them, that are bad in `MIN_CONFIDENCE` of
their own occurrences, with a share of good ones at most `MAX_GOOD` of that at large, block a URL.  Labels belong to
URLs: `seed_labels` marks those whose host has a word of a short public list, and mining finds what
else such URLs have in common.  Matching is by an inverted index: each rule stands under its rarest
token, a URL's tokens are joined to it, and a rule fires when the URL has all its tokens.  DataFrame
operations and the JVM's FP-growth only.

Defined cases: a URL that is null or has no `://` has empty host and path and no tokens, so it is
allowed unless a rule of an empty host is given; repeated rows and repeated page_ids are judged
row by row; empty tables give empty results and, without labels, no mined rules; of several rules
that fire, the first by text is named; extra columns are not read, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import A_Z, a_z, drop, written

#: (verdict, rule): fixed values.
RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]
#: Words of a host that mark its URLs as bad for mining: fixed values.
SEEDS = ["adult", "bets", "betting", "casino", "escort", "loans", "lottery", "pills", "poker", "porn", "spam", "viagra", "xxx"]
#: A rule needs this share of the labelled URLs, and this many of them.
MIN_SUPPORT, MIN_COUNT, MIN_CONFIDENCE, MAX_GOOD = 0.002, 3, 0.6, 0.5
BAD = "label=bad"
#: So many rules may be broadcast, some 200 bytes each; beyond, they are joined by exchange.
MAX_BROADCAST_RULES = 50_000
#: Parts that the pages of one token list are split into where verdicts are joined to them.
SALTS = 32


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), A_Z, a_z)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def listed(host: Column, path: Column, rules: list[tuple[str, str]]) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict; the list is a small constant, so one CASE."""
    rule = verdict = F.lit(None).cast("string")
    for kind, text in sorted(rules, key=lambda r: len(r[1])):
        name, _, start = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + start)
        rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, kind).otherwise(verdict)
    return rule, verdict


def tokens_of(host: Column, path: Column, url: Column) -> Column:
    """Distinct tokens: host labels counted from the right, the words of labels with hyphens, path
    segments (a run of digits is #), the last segment's ending, and query keys."""
    labels = F.array_remove(F.reverse(F.split(host, r"\.")), "")
    words = F.flatten(F.transform(F.filter(labels, lambda x: x.contains("-")), lambda x: F.array_remove(F.split(x, "-"), "")))
    segments = F.array_remove(F.split(F.regexp_replace(path, r"[0-9]+", "#"), "/"), "")
    ending = F.regexp_extract(path, r"\.([A-Za-z]{1,5})$", 1)
    query = F.array_remove(F.split(F.regexp_extract(url, r"(?s)^[^?#]*\?([^#]*)", 1), "&"), "")
    return F.array_distinct(
        F.concat(
            F.transform(labels, lambda x, i: F.concat(F.lit("h"), i.cast("string"), F.lit("="), x)),
            F.transform(words, lambda x: F.concat(F.lit("w="), x)),
            F.transform(segments, lambda x: F.concat(F.lit("p="), x)),
            F.when(ending != "", F.array(F.concat(F.lit("e="), ending))).otherwise(F.array().cast("array<string>")),
            F.transform(query, lambda x: F.concat(F.lit("q="), F.substring_index(x, "=", 1))),
        )
    )


def prepared(pages: DataFrame) -> DataFrame:
    base = pages.select("page_id", F.col("url").alias("u_url"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    return base.withColumn("u_tokens", F.when(F.col("host") == "", F.array().cast("array<string>")).otherwise(tokens_of(F.col("host"), F.col("path"), F.col("u_url"))))


def seed_labels(pages: DataFrame, seeds: list[str] | None = None) -> DataFrame:
    """(page_id, bad) of every page whose URL has a host: bad if a word of it, between dots and
    hyphens, is a seed."""
    words = F.split(host_of(F.col("url")), r"[.-]")
    return pages.select("page_id", host_of(F.col("url")).alias("u_host"), F.arrays_overlap(words, F.array(*map(F.lit, SEEDS if seeds is None else seeds))).alias("bad")).filter("u_host <> ''").drop("u_host")


def mine_rules(baskets: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, max_good: float = MAX_GOOD) -> DataFrame:
    """(tokens, rarest, confidence, support) of rules that end in the bad label, from baskets (items).

    Of two rules that fire alike, the longer adds nothing: a rule is pruned if one of its proper
    subsets is a rule as well.  Hence tokens that are rules by themselves, and those of every
    basket, need no longer combinations; they leave the baskets before FP-growth sees them, and
    what is too rare for any rule does so too."""
    from pyspark.ml.fpm import FPGrowth

    n, bad = baskets.agg(F.count("*"), F.coalesce(F.sum(F.array_contains("items", BAD).cast("long")), F.lit(0))).first()
    spark, schema = baskets.sparkSession, "tokens array<string>, rarest string, confidence double, support double"
    need = max(-(-int(min_support * n * 10**9) // 10**9), min(MIN_COUNT, n))
    if not bad or bad < need:
        return spark.createDataFrame([], schema)
    floor = max(min_confidence, 1 - max_good * (1 - bad / n))
    one = baskets.select(F.explode("items").alias("u_token"), F.array_contains("items", BAD).alias("u_bad")).filter(F.col("u_token") != BAD)
    counts = written(one.groupBy("u_token").agg(F.count("*").alias("u_n"), F.sum(F.col("u_bad").cast("long")).alias("u_nb")).filter(F.col("u_nb") >= need), "url-tokens")
    sure = F.col("u_nb") >= floor * F.col("u_n")
    single = counts.filter(sure).select(F.array("u_token").alias("tokens"), F.col("u_token").alias("rarest"), (F.col("u_nb") / F.col("u_n")).alias("confidence"), (F.col("u_nb") / F.lit(n)).alias("support"))
    open_ = counts.filter(~sure & (F.col("u_n") < n)).select("u_token", "u_n")
    # What is left of a basket, equal ones apart: numbered, since baskets have no other name.
    rows = baskets.withColumn("u_at", F.monotonically_increasing_id())
    less = rows.select("u_at", F.explode("items").alias("u_token")).join(open_.withColumn("u_open", F.lit(True)), "u_token", "left").filter(F.col("u_open") | (F.col("u_token") == BAD))
    rest = written(less.groupBy("u_at").agg(F.collect_set("u_token").alias("items")).select("items"), "url-baskets")
    m = rest.count()
    if m == 0 or open_.isEmpty():
        return single
    # Baskets that lost every token count neither way; support and confidence stay those of the kept.
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, (need - 0.5) / m), minConfidence=min(1.0, floor)).fit(rest)
    found = (
        model.associationRules.filter(F.col("consequent")[0] == BAD)
        .select(F.array_sort("antecedent").alias("tokens"), "confidence", (F.col("support") * m / F.lit(n)).alias("support"))
        .withColumn("u_key", F.array_join("tokens", " "))
    )
    found = written(found, "url-rules")
    other = found.select(F.col("tokens").alias("u_small"), F.explode("tokens").alias("u_token"))
    mine = found.select("u_key", F.col("tokens").alias("u_large"), F.explode("tokens").alias("u_token"))
    covered = (
        mine.join(other, "u_token").filter((F.size("u_small") < F.size("u_large")) & (F.size(F.array_except("u_small", "u_large")) == 0)).select("u_key").distinct()
    )
    least = found.select("u_key", F.explode("tokens").alias("u_token")).join(open_, "u_token").groupBy("u_key").agg(F.min_by("u_token", F.struct("u_n", "u_token")).alias("rarest"))
    return found.join(covered, "u_key", "left_anti").join(least, "u_key").select("tokens", "rarest", "confidence", "support").unionByName(single)


def judge(pages: DataFrame, labels: DataFrame, rules: list[tuple[str, str]] | None = None) -> DataFrame:
    """One row per page: host, path, the listed rule that fits, and the verdict.

    `labels` (page_id, bad boolean) marks some pages; a page with both marks counts as bad."""
    rules = RULES if rules is None else rules
    ready = prepared(pages)
    marks = labels.filter(F.col("bad").isNotNull() & F.col("page_id").isNotNull()).groupBy("page_id").agg(F.max("bad").alias("bad"))
    baskets = (
        ready.filter(F.size("u_tokens") > 0)
        .join(marks, "page_id")
        .select(F.when(F.col("bad"), F.concat("u_tokens", F.array(F.lit(BAD)))).otherwise(F.col("u_tokens")).alias("items"))
    )
    baskets = written(baskets, "url-labelled")
    mined = written(mine_rules(baskets).select(F.array_join("tokens", " ").alias("mined_rule"), "tokens", F.col("rarest").alias("u_token")), "url-mined")
    drop(baskets)
    few = mined.count() <= MAX_BROADCAST_RULES
    # Distinct token lists stand for their pages: hot hosts and repeated URLs are matched once.
    lists = ready.select("u_tokens").distinct()
    fired = (
        lists.select("u_tokens", F.explode("u_tokens").alias("u_token"))
        .join(F.broadcast(mined) if few else mined, "u_token")
        .filter(F.size(F.array_except("tokens", "u_tokens")) == 0)
        .groupBy("u_tokens")
        .agg(F.min("mined_rule").alias("mined_rule"))
    )
    # A hot list's pages are dealt over SALTS tasks; every part finds its copy of the list's rule.
    salted = ready.withColumn("u_salt", (F.monotonically_increasing_id() % SALTS).cast("int"))
    fired = fired.withColumn("u_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    rule, verdict = listed(F.col("host"), F.col("path"), rules)
    return salted.join(fired, ["u_tokens", "u_salt"], "left").select(
        "page_id", "host", "path", rule.alias("rule"),
        F.coalesce(verdict, F.when(F.col("mined_rule").isNotNull(), "block").otherwise("allow")).alias("verdict"),
        "mined_rule",
    )

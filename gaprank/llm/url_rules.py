"""URL filtering: list rules first, then association rules that FP-growth mines from labelled URLs.

A URL is a set of tokens (labels of its host, path segments, query keys). Rules `tokens => block` and
`tokens => allow` are pruned by confidence and support and by shorter rules that say the same; what is left
is matched by an inverted index from a rule's rarest token.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import sent, stored

#: (host, path start, verdict), fixed by the query's contract.
LIST = (("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block"))
MIN_SUPPORT, MIN_CONFIDENCE = 0.01, 0.9
BLOCK, ALLOW = "verdict=block", "verdict=allow"


def after_scheme(url: Column) -> Column:
    at = F.instr(url, "://")
    return F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))


def host_of(url: Column) -> Column:
    host = F.regexp_extract(after_scheme(url), r"^[^/?#]*", 0)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(after_scheme(url), r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def listed(host: Column, path: Column, rules=LIST) -> tuple[Column, Column]:
    """Name and verdict of the longest fitting rule: a rule fits its host, all subdomains, and paths that start so."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):  # later, that is longer, rules override
        fits = ((host == h) | F.endswith(host, F.lit("." + h))) & F.startswith(path, F.lit(p))
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def url_tokens(url: Column) -> Column:
    """Distinct tokens: h=label of the host, d=its last label, p<i>=path segment, q=key; digits become 0."""
    host, path = host_of(url), path_of(url)
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    own_labels = F.transform(F.slice(labels, 1, F.greatest(F.size(labels) - 1, F.lit(0))), lambda x: F.concat(F.lit("h="), x))
    end = F.transform(F.slice(F.reverse(labels), 1, 1), lambda x: F.concat(F.lit("d="), x))
    parts = F.transform(F.filter(F.split(path, "/"), lambda x: x != ""), lambda x: F.regexp_replace(F.lower(x), r"[0-9]+", "0"))
    places = F.transform(parts, lambda x, i: F.concat(F.lit("p"), i.cast("string"), F.lit("="), x))
    query = F.regexp_extract(F.coalesce(url, F.lit("")), r"\?([^#]*)", 1)
    keys = F.transform(F.filter(F.split(query, "&"), lambda x: x != ""), lambda x: F.concat(F.lit("q="), F.regexp_extract(x, r"^[^=]*", 0)))
    return F.array_distinct(F.concat(own_labels, end, places, keys))


def mine(labelled: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """antecedent (sorted tokens), verdict, confidence, support: mined from columns tokens and verdict.

    A rule is dropped if a rule with fewer of its tokens and the same verdict is at least as confident. An empty table,
    or one without a rule that passes, gives no rule.
    """
    baskets = labelled.filter(F.col("verdict").isin("block", "allow") & (F.size("tokens") > 0)).select(F.concat("tokens", F.array(F.concat(F.lit("verdict="), "verdict"))).alias("items"))
    baskets = stored(baskets, "baskets")
    empty = baskets.select(F.col("items").alias("antecedent"), F.lit("").alias("verdict"), F.lit(0.0).alias("confidence"), F.lit(0.0).alias("support")).limit(0)
    if baskets.isEmpty():
        return empty
    parts = labelled.sparkSession.sparkContext.defaultParallelism
    model = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence, numPartitions=parts).fit(baskets)
    rules = model.associationRules.filter((F.size("consequent") == 1) & F.col("consequent")[0].isin(BLOCK, ALLOW))
    rules = rules.select(F.array_sort("antecedent").alias("antecedent"), F.substring_index(F.col("consequent")[0], "=", -1).alias("verdict"), "confidence", "support")
    rules = stored(rules.filter(~F.exists("antecedent", lambda x: x.isin(BLOCK, ALLOW))), "rules")
    # shorter rules are looked up by each token of the longer one
    short = rules.select(F.explode("antecedent").alias("token"), F.col("antecedent").alias("a"), F.col("verdict").alias("v"), F.col("confidence").alias("c")).filter(F.col("token") == F.element_at("a", 1))
    long = rules.select("antecedent", "verdict", "confidence", F.explode("antecedent").alias("token"))
    weaker = long.join(short, "token").filter((F.col("v") == F.col("verdict")) & (F.size("a") < F.size("antecedent")) & (F.col("c") >= F.col("confidence")) & (F.size(F.array_except("a", "antecedent")) == 0))
    return rules.join(weaker.select("antecedent", "verdict").distinct(), ["antecedent", "verdict"], "left_anti")


def matched(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """key, verdict, confidence of the best rule (most confident, then longest, then block) for columns key, tokens."""
    rules = stored(rules, "pruned")
    seen = rules.select(F.explode("antecedent").alias("token")).groupBy("token").count()
    posts = rules.select("antecedent", "verdict", "confidence", F.explode("antecedent").alias("token")).join(seen, "token")
    index = posts.groupBy("antecedent", "verdict", "confidence").agg(F.min(F.struct("count", "token"))["token"].alias("token"))
    index = sent(stored(index, "index"))
    met = urls.select("key", "tokens", F.explode("tokens").alias("token")).join(index, "token").filter(F.size(F.array_except("antecedent", "tokens")) == 0)
    best = F.max(F.struct("confidence", F.size("antecedent").alias("n"), "verdict"))
    return met.groupBy("key").agg(best.alias("b")).select("key", "b.verdict", "b.confidence")


def judge(df: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=LIST, labelled: DataFrame | None = None, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """One row per row of df: id, host, path, rule, verdict, mined (verdict of the association rules, else null).

    labelled has columns url and verdict (block or allow); without it the URLs that a list rule fits are the labelled
    ones, with the rule's verdict. A URL that neither a list rule nor an association rule fits is allowed, null and
    malformed ones included. Rows that repeat a URL get its verdict; other columns are not read.
    """
    name, verdict = listed(F.col("host"), F.col("path"), rules)
    own = df.select(F.col(id_col).alias("id"), F.col(url_col).alias("url")).withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url")))
    own = own.withColumn("rule", name).withColumn("said", verdict)
    known = own.filter("said IS NOT NULL").select("url", F.col("said").alias("verdict")) if labelled is None else labelled.select("url", "verdict")
    found = mine(known.distinct().select(url_tokens(F.col("url")).alias("tokens"), "verdict"), min_support, min_confidence)
    open_urls = own.filter("said IS NULL AND url IS NOT NULL").select(F.col("url").alias("key")).distinct().withColumn("tokens", url_tokens(F.col("key")))
    mined = matched(open_urls, found).select("key", F.col("verdict").alias("mined"))
    out = own.join(mined, own.url == mined.key, "left")
    return out.select(F.col("id").alias(id_col), "host", "path", "rule", F.coalesce("said", "mined", F.lit("allow")).alias("verdict"), "mined")

"""URL filters: listed rules, and association rules mined from labelled URLs.

A listed rule has a host and the start of a path; it fits its host and all subdomains, and the longest that fits decides.
For the other URLs, Spark's FP-growth mines which combinations of URL tokens go with the label `block`. Rules below a
confidence or support, of more tokens than a bound, or that a rule of fewer of the same tokens makes needless, are pruned. The rules left are
matched by an inverted index from token to rules: a URL collects the rules of its tokens and is blocked when it
has all tokens of one. All is in DataFrame expressions; the index is a literal up to literal_rules rules, and with more of
them a table, joined on the token of each rule that the fewest rules have.

Tokens: labels of the host but the last two, the last two as one, words of labels with hyphens, the path's segments (digits
as one token), its file ending, and the names of query parameters.

Cases: a null URL, or one without ://, has an empty host and path, fits no rule and is allowed by default; a null page_id
stays null; rows that repeat a page_id are judged each; without labels of both kinds nothing is mined and all others are allowed; an
empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import materialize
from .text import let

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Listed:
    verdict: str
    host: str
    path: str


#: Fixed values of the contract.
LISTED = (Listed("allow", "org", "/"), Listed("block", "example.org", "/es/"), Listed("block", "example.org", "/en/1"), Listed("allow", "com", "/fr/"), Listed("block", "com", "/de/"))


def after_scheme(url: Column) -> Column:
    at = F.locate("://", url)
    return F.when(at > 0, F.substring(url, at + 3, F.char_length(url))).otherwise("")


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(after_scheme(url), "^([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(after_scheme(url), "^[^/?#]*+([^?#]*)", 1), F.lit(""))


def listed_rule(host: Column, path: Column, rules: Sequence[Listed]) -> Column:
    """A struct (rule, verdict) of the longest rule that fits, else null."""
    out = None
    for r in sorted(rules, key=lambda r: -len(r.host + r.path)):
        fits = ((host == r.host) | F.endswith(host, F.lit("." + r.host))) & F.startswith(path, F.lit(r.path))
        value = F.struct(F.lit(r.host + r.path).alias("rule"), F.lit(r.verdict).alias("verdict"))
        out = F.when(fits, value) if out is None else out.when(fits, value)
    return F.lit(None).cast("struct<rule:string,verdict:string>") if out is None else out


def tokens(url: Column, host: Column, path: Column) -> Column:
    """The distinct tokens of a URL."""
    labels = F.split(host, r"\.")
    few = F.greatest(F.size(labels) - 2, F.lit(0))
    sub = F.slice(labels, F.lit(1), few)
    words = F.flatten(F.transform(F.filter(sub, lambda x: F.contains(x, F.lit("-"))), lambda x: F.transform(F.split(x, "-"), lambda w: F.concat(F.lit("word:"), w))))
    segment = lambda s: F.concat(F.lit("path:"), F.when(F.rlike(s, F.lit("^[0-9]+$")), F.lit("#")).otherwise(s))
    segments = F.transform(F.filter(F.split(path, "/"), lambda s: s != ""), lambda s: segment(F.regexp_replace(s, r"\.[A-Za-z0-9]{1,5}$", "")))
    ending = F.regexp_extract(path, r"\.([A-Za-z0-9]{1,5})$", 1)
    query = F.filter(F.split(F.regexp_extract(url, r"\?([^#]*)", 1), "&"), lambda p: p != "")
    return F.array_distinct(F.concat(
        F.transform(sub, lambda x: F.concat(F.lit("host:"), x)),
        F.array(F.concat(F.lit("site:"), F.array_join(F.slice(labels, few + 1, F.size(labels)), "."))),
        words, segments,
        F.when(ending != "", F.array(F.concat(F.lit("ending:"), ending))).otherwise(F.array().cast("array<string>")),
        F.transform(query, lambda p: F.concat(F.lit("query:"), F.substring_index(p, "=", 1))),
    ))


def mined_rules(labelled: DataFrame, support: float = 0.002, confidence: float = 0.9, most_tokens: int = 3) -> DataFrame | None:
    """wanted (sorted tokens), confidence: all smallest sets of tokens that go with `block`. labelled: items (array of string), blocked (boolean)."""
    marked = labelled.filter("items is not null and blocked is not null")
    baskets = marked.select(F.concat("items", F.array(F.when(F.col("blocked"), F.lit("label:block")).otherwise(F.lit("label:allow")))).alias("items"))
    kinds = marked.agg(F.count_if("blocked").alias("block"), F.count_if(~F.col("blocked")).alias("allow")).first()
    if not kinds["block"] or not kinds["allow"]:
        return None
    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=confidence).fit(baskets)
    found = (
        model.associationRules.filter((F.col("consequent") == F.array(F.lit("label:block"))) & (F.size("antecedent") <= most_tokens))
        .filter(~F.exists("antecedent", lambda x: F.startswith(x, F.lit("label:"))))
        .select(F.array_sort("antecedent").alias("wanted"), "confidence")
    )
    return materialize(smallest(materialize(found, "found-rules")), "rules")


def smallest(rules: DataFrame) -> DataFrame:
    """Rules that no rule of fewer of the same tokens makes needless."""
    none = F.array(F.array().cast("array<string>"))
    subsets = F.aggregate("wanted", none, lambda acc, x: F.concat(acc, F.transform(acc, lambda s: F.concat(s, F.array(x)))))
    within = rules.select("wanted", F.explode(subsets).alias("part")).filter(F.size("part") < F.size("wanted"))
    needless = within.join(rules.select(F.col("wanted").alias("part")), "part", "left_semi").select("wanted").distinct()
    return rules.join(needless, "wanted", "left_anti")


def matches_mined(items: Column, rules: Sequence[Sequence[str]]) -> Column:
    """Whether the tokens hold all of a rule's, by an inverted index from token to rules."""
    if not rules:
        return F.lit(False)
    index: dict[str, list[int]] = {}
    for i, wanted in enumerate(rules):
        for token in wanted:
            index.setdefault(token, []).append(i)
    postings = F.create_map(*[x for token, ids in sorted(index.items()) for x in (F.lit(token), F.array(*[F.lit(i) for i in ids]))])
    sizes = F.array(*[F.lit(len(wanted)) for wanted in rules])
    hits = F.flatten(F.filter(F.transform(items, lambda t: F.try_element_at(postings, t)), lambda x: x.isNotNull()))
    return F.coalesce(let(hits, lambda h: F.exists(F.array_distinct(h), lambda r: F.size(F.filter(h, lambda x: x == r)) >= F.get(sizes, r))), F.lit(False))


def joined_mined(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """urls (with items) and hit, whether the tokens hold all of a rule's. A rule lies with its token that the fewest rules have."""
    each = rules.select("wanted", F.explode("wanted").alias("token"))
    held = each.groupBy("token").agg(F.count("*").alias("n"))
    placed = each.join(held, "token").groupBy("wanted").agg(F.min_by("token", F.struct("n", "token")).alias("token"))
    asked = urls.filter("listed is null").select("items").distinct()
    met = asked.select("items", F.explode("items").alias("token")).join(placed, "token").filter(F.size(F.array_except("wanted", "items")) == 0)
    return urls.join(met.select("items", F.lit(True).alias("hit")).distinct(), "items", "left").withColumn("hit", F.coalesce("hit", F.lit(False)))


def judged(pages: DataFrame, listed: Sequence[Listed] = LISTED, labels: DataFrame | None = None, literal_rules: int = 500, **mining) -> DataFrame:
    """page_id, host, path, rule, verdict, mined (whether a mined rule decided) for each row of pages.

    labels: url and blocked, what rules are mined from. Without it the URLs of pages that a listed rule decides are the labelled ones.
    """
    url = F.coalesce(F.col("url"), F.lit(""))
    parts = pages.select("page_id", url.alias("url"), host_of(url).alias("host"), path_of(url).alias("path"))
    decided = parts.withColumn("listed", listed_rule(F.col("host"), F.col("path"), listed))
    if labels is None:
        taught = decided.filter("listed is not null").select(tokens(F.col("url"), F.col("host"), F.col("path")).alias("items"), (F.col("listed.verdict") == "block").alias("blocked"))
    else:
        taught = labels.filter("url is not null").select(tokens(F.col("url"), host_of(F.col("url")), path_of(F.col("url"))).alias("items"), "blocked")
    rules = mined_rules(taught, **mining)
    first = [r["wanted"] for r in rules.orderBy("wanted").limit(literal_rules + 1).collect()] if rules is not None else []
    items = tokens(F.col("url"), F.col("host"), F.col("path"))
    if len(first) > literal_rules:
        decided = joined_mined(decided.withColumn("items", items), rules)
        hit = F.col("hit")
    else:
        hit = matches_mined(items, first)
    mined = F.col("listed").isNull() & hit
    verdict = F.coalesce(F.col("listed.verdict"), F.when(mined, F.lit("block")).otherwise("allow"))
    return decided.select("page_id", "host", "path", F.col("listed.rule").alias("rule"), verdict.alias("verdict"), mined.alias("mined"))


def op9_url_filters(spark, sf_dir: str) -> DataFrame:
    return judged(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"))

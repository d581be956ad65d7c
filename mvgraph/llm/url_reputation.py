"""URL filter: allow and block rules first, then empirical-Bayes reputation of the host."""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.llm.skew import lookup

#: Common suffixes of two labels, under which the registered domain has three.
TWO_LABEL_SUFFIXES = ("ac.uk", "co.uk", "gov.uk", "org.uk", "co.jp", "ne.jp", "or.jp", "com.au", "net.au", "org.au", "com.br", "com.cn", "co.in", "co.kr", "co.nz", "co.za", "com.mx", "com.tr")
#: Rules are compiled into the plan, so their number is bounded.
MAX_RULES = 1000


def host_of(url: Column) -> Column:
    """What follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z in lower case; empty without ``://`` or url."""
    host = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(host, string.ascii_uppercase, string.ascii_lowercase)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def suffix_of(host: Column, suffixes=TWO_LABEL_SUFFIXES) -> Column:
    two = F.substring_index(host, ".", -2)
    return F.when(two.isin(*suffixes), two).otherwise(F.substring_index(host, ".", -1))


def domain_of(host: Column, suffixes=TWO_LABEL_SUFFIXES) -> Column:
    """Suffix and one label more."""
    return F.when(F.substring_index(host, ".", -2).isin(*suffixes), F.substring_index(host, ".", -3)).otherwise(F.substring_index(host, ".", -2))


def rule_for(host: Column, path: Column, rules: list[tuple[str, str]]) -> tuple[Column, Column]:
    """(rule, its verdict) of the longest rule that fits; null if none. Rules: (verdict, ``host/path``)."""
    if len(rules) > MAX_RULES:
        raise ValueError(f"at most {MAX_RULES} rules")
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, text in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        own, slash, rest = text.partition("/")
        fits = ((host == own) | F.endswith(host, F.lit("." + own))) & F.startswith(path, F.lit(slash + rest))
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(what)).otherwise(verdict)
    return rule, verdict


def prior_strength(n: float, k: float, n2: float, m: float, ss: float, most: float) -> float:
    """Pages that a level's prior weighs, by moments: spread of the children's rates beyond binomial noise.

    n, k: outcomes and bad ones in all; n2: sum of squared counts; m: children with outcomes; ss: squared distance of
    their rates from their priors, weighted by counts. ``most`` is the upper bound, used where no spread is left.
    """
    if not n or n * n <= n2:
        return most
    noise = k / n * (1 - k / n)
    between = (ss - m * noise) / (n - n2 / n)
    return min(max(noise / between - 1, 1.0), most) if between > 0 else most


def _level(rows: DataFrame, most: float) -> DataFrame:
    """rows (labelled, bad, prior) with the posterior ``alpha``, ``beta``: own outcomes on top of a beta prior around the mean of the level above."""
    n, rate = F.col("labelled"), F.try_divide(F.col("bad"), F.col("labelled"))
    sums = rows.where(n > 0).agg(F.sum(n), F.sum("bad"), F.sum(n * n), F.count(n), F.sum(n * F.pow(rate - F.col("prior"), 2))).first()
    s = prior_strength(*(float(x or 0) for x in sums), most)
    return rows.withColumn("alpha", F.col("bad") + s * F.col("prior")).withColumn("beta", n - F.col("bad") + s * (1 - F.col("prior")))


def host_reputation(hosts: DataFrame, strength: float = 200.0, base_rate: float = 0.1) -> DataFrame:
    """hosts (host, labelled, bad, pages) with the posterior ``alpha``, ``beta`` of the rate of bad pages, and the ``overall`` rate.

    Three levels of shrinkage: suffix towards the overall rate, registered domain towards its suffix, host towards its
    domain. A host without outcomes has its domain's mean. ``base_rate`` weighs as one page in the overall rate.
    """
    named = cut_lineage(hosts.select("*", suffix_of(F.col("host")).alias("suffix"), domain_of(F.col("host")).alias("domain")))
    rate = named.agg(((F.coalesce(F.sum("bad"), F.lit(0)) + base_rate) / (F.coalesce(F.sum("labelled"), F.lit(0)) + 1)).alias("r")).first()["r"]
    counts = [F.sum("labelled").alias("labelled"), F.sum("bad").alias("bad"), F.sum("pages").alias("pages"), F.count(F.lit(1)).alias("below")]
    mean = (F.col("alpha") / (F.col("alpha") + F.col("beta"))).alias("prior")
    suffixes = cut_lineage(_level(named.groupBy("suffix").agg(*counts).withColumn("prior", F.lit(rate)), strength).select("suffix", mean))
    domains = cut_lineage(named.groupBy("suffix", "domain").agg(*counts))
    weights = domains.groupBy("suffix").agg(F.count(F.lit(1)).alias("w"))
    domains = lookup(domains, cut_lineage(suffixes.join(weights, "suffix")), ["suffix"], "w")
    domains = cut_lineage(_level(domains, strength).select("suffix", "domain", "below", mean))
    own = cut_lineage(lookup(named, domains, ["suffix", "domain"], "below"))
    return _level(own, strength).select("host", "labelled", "bad", "pages", "alpha", "beta", F.lit(rate).alias("overall"))


def judge_urls(pages: DataFrame, outcomes: DataFrame, rules: list[tuple[str, str]], z: float = 1.645, lift: float = 1.5, strength: float = 200.0, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict, reputation, bound) of every page.

    ``outcomes`` (id, bad 0/1) labels some pages. Without a rule a page is blocked if the lower bound of its host's
    rate of bad pages (posterior mean less ``z`` deviations) is more than ``lift`` times the overall rate, or than half
    the way from it to one if that is less: what is blocked is worse than the rest beyond doubt.
    Null url: empty host, which has a reputation of its own. A null id stays and meets no outcome; an id with several
    outcomes counts as bad if one is; repeated pages count each; a null outcome is none. Other columns are ignored. An
    empty table gives an empty result.
    """
    judged = outcomes.where(F.col("bad").isNotNull()).groupBy(F.col("id").alias("__p")).agg(F.max(F.col("bad").cast("long")).alias("__bad"))
    base = pages.select(F.col(id_col).alias("id"), host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    seen = base.join(judged, F.col("id") == F.col("__p"), "left").groupBy("host").agg(
        F.count("__bad").alias("labelled"), F.coalesce(F.sum("__bad"), F.lit(0)).alias("bad"), F.count(F.lit(1)).alias("pages"))
    known = host_reputation(seen, strength)
    a, b = F.col("alpha"), F.col("beta")
    mean = a / (a + b)
    facts = cut_lineage(known.select("host", "pages", mean.alias("reputation"), (mean - z * F.sqrt(a * b / (F.pow(a + b, 2) * (a + b + 1)))).alias("bound"), F.least(lift * F.col("overall"), (1 + F.col("overall")) / 2).alias("limit")))
    rule, verdict = rule_for(F.col("host"), F.col("path"), rules)
    out = lookup(base, facts, ["host"], "pages")
    by_host = F.when(F.col("bound") > F.col("limit"), F.lit("block")).otherwise(F.lit("allow"))
    return out.select("id", "host", "path", rule.alias("rule"), F.coalesce(verdict, by_host).alias("verdict"), "reputation", "bound")

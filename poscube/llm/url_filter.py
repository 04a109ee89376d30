"""URL filter: explicit host and path rules, then an empirical-Bayes reputation of the host.

Labelled outcomes of pages (1 good, 0 bad) are counted per host. Beta priors run from
the whole table to the suffix, from the suffix to the registered domain and from the
domain to the host; their strength is fitted by the moments of the beta-binomial. A host is blocked
when the upper bound of the posterior of its rate of good pages lies below `threshold`:
hosts with few outcomes or none stay near their domain's rate and are judged by it.

Defined cases: a null url, or one without "://", has empty host and path and is judged by
the reputation of the empty host; pages without outcome only receive verdicts; null outcomes
are ignored; repeated outcomes of a page all count; repeated pages are judged alike; an empty table gives no rows; without any outcome
every page is allowed. Further columns of the pages are dropped.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, lower_ascii

#: Rules as (verdict, host, path).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: Suffixes of two labels under which names are registered.
TWO_LABEL_SUFFIXES = ("co.uk", "org.uk", "ac.uk", "com.au", "co.jp", "com.br", "co.nz", "co.in")
THRESHOLD, Z = 0.5, 1.645


def host_of(url: Column) -> Column:
    return lower_ascii(F.coalesce(F.regexp_extract(url, "://([^/?#]*)", 1), F.lit("")))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "://[^/?#]*([^?#]*)", 1), F.lit(""))


def domain_of(host: Column, suffixes: Sequence[str] = TWO_LABEL_SUFFIXES) -> Column:
    """The registered domain: the suffix and one label; addresses and single labels stay whole."""
    two, three = F.substring_index(host, ".", -2), F.substring_index(host, ".", -3)
    longer = two.isin(list(suffixes)) & (three != two) & ~three.startswith(".")
    usual = (two != host) | host.contains(".")
    return F.when(host.rlike(r"^[0-9.:\[\]]*$"), host).when(longer, three).when(usual & ~two.startswith(".") & ~two.endswith("."), two).otherwise(host)


def suffix_of(domain: Column) -> Column:
    return F.when(domain.rlike(r"^[0-9.:\[\]]*$"), F.lit("")).otherwise(F.regexp_replace(domain, r"^[^.]*\.?", ""))


def matching_rule(host: Column, path: Column, rules: Sequence[tuple[str, str, str]] = RULES) -> tuple[Column, Column]:
    """The longest fitting rule as text, and its verdict; null if none fits."""
    rule = verdict = None
    for kind, rule_host, rule_path in sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2])):
        fits = ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(rule_path)
        name = F.lit(rule_host + rule_path)
        rule = F.when(fits, name) if rule is None else rule.when(fits, name)
        verdict = F.when(fits, F.lit(kind)) if verdict is None else verdict.when(fits, F.lit(kind))
    empty = F.lit(None).cast("string")
    return (empty, empty) if rule is None else (rule, verdict)


def _strength(groups: DataFrame) -> float:
    """Strength of the beta prior over the groups (n outcomes, k good), by moments, within 1 and 10,000."""
    m = groups.filter("n > 0").agg(
        F.sum("k").alias("k"), F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("nn"), F.count(F.lit(1)).alias("g"),
        F.sum(F.col("k") * F.col("k") / F.col("n")).alias("kk"),
    ).first()
    if not m["n"] or m["g"] < 2:
        return 1.0
    p, n = m["k"] / m["n"], float(m["n"])
    within = p * (1 - p)
    between = m["kk"] - n * p * p  # sum of n (k/n - p)^2
    denominator = (n - m["nn"] / n) * within
    rho = (between - (m["g"] - 1) * within) / (denominator - (m["g"] - 1) * within) if within > 0 and denominator > (m["g"] - 1) * within else 0.0
    return float(min(max((1 - rho) / rho if rho > 0 else 10_000.0, 1.0), 10_000.0))


def host_reputation(pages: DataFrame, outcomes: DataFrame, threshold: float = THRESHOLD, z: float = Z) -> DataFrame:
    """One row per host: domain, suffix, n_outcomes, n_good, mean, upper, blocked.

    pages has page_id and host, outcomes has page_id and good (0 or 1).
    """
    seen = outcomes.filter(F.col("page_id").isNotNull() & F.col("good").isNotNull()).groupBy("page_id").agg(F.count(F.lit(1)).alias("n"), F.sum("good").cast("long").alias("k"))
    hosts = pages.select("page_id", "host").join(seen, "page_id", "left").groupBy("host").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("k"), F.lit(0)).alias("k"))
    hosts = cut(hosts.withColumn("domain", domain_of(F.col("host"))).withColumn("suffix", suffix_of(F.col("domain"))))
    domains = cut(hosts.groupBy("suffix", "domain").agg(F.sum("n").alias("n"), F.sum("k").alias("k")))
    suffixes = cut(domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("k").alias("k")))
    whole = suffixes.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("k"), F.lit(0)).alias("k")).first()
    s_suffix, s_domain, s_host = (_strength(x) for x in (suffixes, domains, hosts))
    base = (whole["k"] + 1.0) / (whole["n"] + 2.0)
    by_suffix = suffixes.select("suffix", ((F.col("k") + s_suffix * base) / (F.col("n") + s_suffix)).alias("suffix_rate"))
    by_domain = domains.join(by_suffix, "suffix").select("domain", ((F.col("k") + s_domain * F.col("suffix_rate")) / (F.col("n") + s_domain)).alias("domain_rate"))
    a = F.col("k") + s_host * F.col("domain_rate")
    size = F.col("n") + F.lit(s_host)
    mean = a / size
    upper = mean + z * F.sqrt(mean * (1 - mean) / (size + 1))
    return hosts.join(by_domain, "domain").select(
        "host", "domain", "suffix", F.col("n").alias("n_outcomes"), F.col("k").alias("n_good"), mean.alias("mean"), upper.alias("upper"), (upper < threshold).alias("blocked")
    )


def judge_urls(pages: DataFrame, outcomes: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, threshold: float = THRESHOLD, z: float = Z) -> DataFrame:
    """page_id, host, path, rule, verdict, and the posterior mean and upper bound of the host's rate.

    The reputation table grows with the hosts, so it is joined by a shuffle; it is checkpointed first, which leaves both
    sides of the join open to splitting when one host holds a third of all pages.
    """
    parts = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    reputation = cut(host_reputation(parts, outcomes, threshold, z).select("host", "mean", "upper", "blocked"))
    rule, verdict = matching_rule(F.col("host"), F.col("path"), rules)
    method = F.when(F.col("blocked"), F.lit("block")).otherwise(F.lit("allow"))
    return parts.join(reputation, "host", "left").select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, method).alias("verdict"), "mean", "upper")

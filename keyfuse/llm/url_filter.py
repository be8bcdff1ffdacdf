"""URL filter: host reputation by empirical Bayes, with rules that go first.

Labelled page outcomes are counted per host. Each host's share of good pages is
shrunk towards its registered domain's, that towards its suffix's, and that
towards the whole table's: at each level the parent's posterior mean is the
prior mean of a beta distribution, and a moment estimate over all groups of the
level gives the prior's strength. The lower posterior bound decides.

Everything but the page scan works on one row per host, domain or suffix.
Counts are partial sums, so a host with a third of all pages is no burden; the
verdicts are a written table, so their join to pages can be split by adaptive
execution.

Defined results: a null url, or one without ``://``, has empty host and path,
fits no rule and takes the reputation of the empty host. Labels with null
outcomes are not counted; of several labels of a page each counts, and a page
that is there twice counts its labels twice. Of two rules of one length the
one whose text is greater decides. An empty table gives no rows; only the id
and the url are read, so other columns may have any name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize

#: Suffixes of more than one label under which names are registered. Fixed values, from the public list of such suffixes.
DEEP_SUFFIXES = ("ac.uk", "co.in", "co.jp", "co.kr", "co.nz", "co.uk", "co.za", "com.ar", "com.au", "com.br", "com.cn", "com.mx", "com.tr", "com.tw", "gov.uk", "net.au", "or.jp", "org.au", "org.uk")
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
LEVELS = ("host", "domain", "suffix")
MAX_RULES = 10_000  # rules are part of the plan; a longer list belongs in a table of its own


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end; A-Z lower-cased; empty if there is none."""
    return F.translate(F.coalesce(F.regexp_extract(url, "^(?s:.*?)://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    """What follows the host up to ``?``, ``#`` or the end."""
    return F.coalesce(F.regexp_extract(url, "^(?s:.*?)://[^/?#]*([^?#]*)", 1), F.lit(""))


def domain_parts(host: Column) -> tuple[Column, Column]:
    """Registered domain and suffix of a host: two labels and one, or one more each under a deep suffix."""
    two, three = F.substring_index(host, ".", -2), F.substring_index(host, ".", -3)
    deep = two.isin(*DEEP_SUFFIXES)
    return F.when(deep, three).otherwise(two), F.when(deep, two).otherwise(F.substring_index(host, ".", -1))


def rule_for(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """The longest fitting rule as struct (rule, verdict), or null. Rules are (verdict, host, path prefix).

    A rule is looked up under each suffix of the host that starts at a label, so
    the cost is the host's labels, not the number of rules.
    """
    if len(rules) > MAX_RULES:
        raise ValueError(f"more than {MAX_RULES} rules")
    if not rules:
        return F.lit(None).cast("struct<size:int,rule:string,verdict:string>")
    by_host: dict[str, list] = {}
    for verdict, rule_host, prefix in rules:
        by_host.setdefault(rule_host, []).append(F.struct(F.lit(len(rule_host + prefix)).alias("size"), F.lit(rule_host + prefix).alias("rule"), F.lit(verdict).alias("verdict"), F.lit(prefix).alias("prefix")))
    table = F.create_map(*[x for h, found in by_host.items() for x in (F.lit(h), F.array(*found))])
    labels = F.split(host, "\\.")
    above = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda k: F.array_join(F.slice(labels, k, F.size(labels)), "."))
    found = F.flatten(F.filter(F.transform(above, lambda h: F.try_element_at(table, h)), lambda x: x.isNotNull()))
    best = F.array_max(F.filter(found, lambda r: F.startswith(path, r["prefix"])))
    return F.when(best.isNotNull(), F.struct(best["size"].alias("size"), best["rule"].alias("rule"), best["verdict"].alias("verdict")))


def _shrunk(groups: DataFrame, key: str, label: str, most: float = 1000.0) -> DataFrame:
    """Groups ``(key, n, k, prior)`` -> plus the posterior's ``mean`` and its two counts.

    Under a beta-binomial with correlation rho, n * (share - prior)**2 is
    prior * (1 - prior) * (1 + (n - 1) * rho) on average; summed over the groups
    that gives rho, and the prior's strength is 1 / rho - 1.
    """
    spread = F.col("prior") * (1 - F.col("prior"))
    square = F.pow(F.col("k") - F.col("n") * F.col("prior"), 2) / F.col("n")
    fit = groups.filter("n > 0").agg(F.sum(square).alias("s"), F.sum(spread).alias("v"), F.sum(spread * (F.col("n") - 1)).alias("w"))
    rho = F.least(F.lit(0.5), F.greatest(F.lit(1 / (1 + most)), F.coalesce((F.col("s") - F.col("v")) / F.nullif(F.col("w"), F.lit(0.0)), F.lit(0.5))))
    fit = materialize(fit.select((1 / F.round(rho, 9) - 1).alias("strength")), f"prior-{label}")
    a, b = F.col("k") + F.col("strength") * F.col("prior"), F.col("n") - F.col("k") + F.col("strength") * (1 - F.col("prior"))
    return groups.crossJoin(F.broadcast(fit)).withColumns({"a": a, "b": b}).withColumn("mean", F.round(F.col("a") / (F.col("a") + F.col("b")), 9))


def reputation(pages: DataFrame, outcomes: DataFrame, z: float = 1.645) -> DataFrame:
    """Pages ``(page, host)`` and outcomes ``(page, good)`` -> per host ``host, n, k, mean, bound``."""
    counted = pages.join(outcomes, "page").groupBy("host").agg(F.count("good").alias("n"), F.coalesce(F.sum("good"), F.lit(0)).alias("k"))  # labelled pages only
    seen = pages.select("host").distinct().join(counted, "host", "left").fillna(0, ["n", "k"])
    domain, suffix = domain_parts(F.col("host"))
    hosts = materialize(seen.select("host", domain.alias("domain"), suffix.alias("suffix"), "n", "k"), "hosts")
    domains = materialize(hosts.groupBy("domain").agg(F.first("suffix").alias("suffix"), F.sum("n").alias("n"), F.sum("k").alias("k")), "domains")
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    whole = suffixes.agg(F.round((F.coalesce(F.sum("k"), F.lit(0)) + 1) / (F.coalesce(F.sum("n"), F.lit(0)) + 2), 9).alias("prior"))
    shrunk = materialize(_shrunk(suffixes.crossJoin(F.broadcast(whole)), "suffix", "suffix").select("suffix", F.col("mean").alias("prior")), "suffix-means")
    shrunk = materialize(_shrunk(domains.join(shrunk, "suffix"), "domain", "domain").select("domain", F.col("mean").alias("prior")), "domain-means")
    last = _shrunk(hosts.join(shrunk, "domain"), "host", "host")
    total = F.col("a") + F.col("b")
    bound = F.col("mean") - z * F.sqrt(F.col("a") * F.col("b") / (total * total * (total + 1)))
    return materialize(last.select("host", "n", "k", "mean", F.round(bound, 6).alias("bound")), "reputation")


def judge(
    pages: DataFrame, outcomes: DataFrame, rules: list[tuple[str, str, str]] = (), threshold: float = 0.6, z: float = 1.645, id_col: str = "page_id", url_col: str = "url",
) -> DataFrame:
    """Every page's ``host, path, rule, verdict, n_labelled, reputation, bound``: the rule's verdict, else by posterior bound."""
    split = pages.select(F.col(id_col).alias("page"), host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    hosts = reputation(split.select("page", "host"), outcomes, z)
    ruled = split.join(hosts, "host").withColumn("_r", rule_for(F.col("host"), F.col("path"), list(rules)))
    return ruled.select(
        F.col("page").alias(id_col), "host", "path", F.col("_r.rule").alias("rule"),
        F.coalesce(F.col("_r.verdict"), F.when(F.col("bound") >= threshold, "allow").otherwise("block")).alias("verdict"),
        F.col("n").alias("n_labelled"), F.round("mean", 6).alias("reputation"), "bound",
    )

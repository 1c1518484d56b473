"""URL filtering by rules first and by empirical-Bayes host reputation otherwise.

The outcome of labelled pages is shrunk level by level: a suffix towards the whole web, a
registered domain towards its suffix, a host towards its registered domain. Each level has a
beta-binomial prior whose strength comes from the spread of the rates at that level (method of
moments). A host is blocked when even the lower bound of its posterior rate of bad pages
exceeds a limit, so that few labels never block anything. A host without labels has the prior
that its registered domain gives its hosts; without labels there, that of its suffix, and at last
that of the web.

Everything is built from DataFrame expressions. The pages are only grouped to the names of their
hosts, which partial aggregation does: counts are pre-aggregated by host, hosts are judged once,
and the verdicts are joined back, which adaptive execution splits where a host holds a large part
of the pages.

Defined results: a null url, or one without ``://``, has an empty host and path and gets no rule
and the verdict ``allow`` unless the empty host has a bad reputation. Without any label the verdict of
the method is ``allow``. Repeated rows stay.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import ascii_lower, table

#: (action, host and path prefix).
RULES = (
    ("block", "com/en/"),
    ("allow", "example.com/en/7"),
    ("allow", "net/de/"),
    ("block", "example.net/de/8"),
    ("block", "org/es/"),
)


@dataclass(frozen=True)
class Reputation:
    """limit: rate of bad pages above which a host is blocked. z: standard deviations of the
    posterior between its mean and the bound. least and most: strength of a prior, in pages."""

    limit: float = 0.35
    z: float = 1.64
    least: float = 2.0
    most: float = 200.0


def host_and_path(url: Column) -> tuple[Column, Column]:
    text, pattern = F.coalesce(url, F.lit("")), r"(?s)://([^/?#]*)([^?#]*)"
    return ascii_lower(F.regexp_extract(text, pattern, 1)), F.regexp_extract(text, pattern, 2)


def registered_domain(host: Column, double_suffixes: tuple[str, ...] = ()) -> Column:
    """The last two labels of a host, or three below one of ``double_suffixes``."""
    last = F.substring_index(host, ".", -2)
    return F.when(last.isin(*double_suffixes), F.substring_index(host, ".", -3)).otherwise(last) if double_suffixes else last


def fitting_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits, and its action. Rules are part of the plan: a short list."""
    if len(rules) > 1000:
        raise ValueError("more than 1000 rules belong in a table that is joined on host suffixes")
    name = action = None
    for act, rule in sorted(rules, key=lambda x: -len(x[1])):
        rule_host, slash, rest = rule.partition("/")
        fits = ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(slash + rest)
        name = F.when(fits, rule) if name is None else name.when(fits, rule)
        action = F.when(fits, act) if action is None else action.when(fits, act)
    if name is None:
        return F.lit(None).cast("string"), F.lit(None).cast("string")
    return name, action


def _prior(children: DataFrame, parent: DataFrame, parent_key: str, r: Reputation) -> DataFrame:
    """Prior of the children (parent_key, n, bad) of each parent: parent_key, m its mean, s its strength."""
    spread = children.join(parent.select(parent_key, F.col("rate").alias("prior")), parent_key)
    # Method of moments over the children of one parent: the spread of their rates beyond what
    # binomial noise explains gives the strength of the prior.
    return (
        spread.groupBy(parent_key)
        .agg(
            F.sum("n").alias("all_n"),
            F.sum(F.col("n") * F.pow(F.col("bad") / F.col("n") - F.col("prior"), 2)).alias("ss"),
            F.count("*").alias("k"),
            F.max("prior").alias("m"),
        )
        .select(
            parent_key,
            "m",
            (F.col("m") * (1 - F.col("m"))).alias("v"),
            F.greatest(F.col("ss") / F.col("all_n") - F.col("m") * (1 - F.col("m")) * F.col("k") / F.col("all_n"), F.lit(0.0)).alias("between"),
        )
        .select(
            parent_key,
            "m",
            F.when(F.col("between") <= 1e-12, F.lit(r.most))
            .otherwise(F.least(F.greatest(F.col("v") / F.greatest(F.col("between"), F.lit(1e-12)) - 1, F.lit(r.least)), F.lit(r.most)))
            .alias("s"),
        )
    )


def _shrunk(children: DataFrame, prior: DataFrame, parent_key: str) -> DataFrame:
    """Posterior of each child (parent_key, n, bad): with rate, weight."""
    return children.join(prior, parent_key).select(
        *children.columns, ((F.col("bad") + F.col("m") * F.col("s")) / (F.col("n") + F.col("s"))).alias("rate"), (F.col("n") + F.col("s")).alias("weight")
    )


def host_reputation(pages: DataFrame, outcomes: DataFrame, r: Reputation = Reputation(), double_suffixes: tuple[str, ...] = ()) -> DataFrame:
    """pages (page_id, host), outcomes (page_id, bad 0/1) -> host, basis, rate, bound of every host.

    ``basis`` is the lowest level with labels: host, domain, suffix or web; null without any label.
    """
    levels = lambda hosts: hosts.withColumn("domain", registered_domain(F.col("host"), double_suffixes)).withColumn("suffix", F.substring_index("domain", ".", -1))
    counts = levels(pages.join(outcomes, "page_id").groupBy("host").agg(F.count("*").alias("n"), F.sum("bad").cast("long").alias("bad")))
    domains = counts.groupBy("suffix", "domain").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad")).withColumn("web", F.lit("*"))
    web = suffixes.groupBy("web").agg(((F.sum("bad") + F.lit(0.5)) / (F.sum("n") + F.lit(1.0))).alias("rate"))
    of_suffixes = _prior(suffixes, web, "web", r)
    of_domains = _prior(domains, _shrunk(suffixes, of_suffixes, "web"), "suffix", r)
    of_hosts = _prior(counts, _shrunk(domains, of_domains, "suffix"), "domain", r)
    found = levels(pages.select("host").distinct()).withColumn("web", F.lit("*"))
    found = found.join(_shrunk(counts, of_hosts, "domain").select("host", F.struct(F.lit("host").alias("basis"), "rate", "weight").alias("of_host")), "host", "left")
    for key, prior in (("domain", of_hosts), ("suffix", of_domains), ("web", of_suffixes)):
        found = found.join(prior.select(key, F.struct(F.lit(key).alias("basis"), F.col("m").alias("rate"), F.col("s").alias("weight")).alias(f"of_{key}")), key, "left")
    found = found.select("host", F.coalesce("of_host", "of_domain", "of_suffix", "of_web").alias("x")).select("host", "x.*")
    deviation = F.sqrt(F.col("rate") * (1 - F.col("rate")) / (F.col("weight") + 1))
    return found.select("host", "basis", "rate", (F.col("rate") - r.z * deviation).alias("bound"))


def judge(pages: DataFrame, outcomes: DataFrame, rules=RULES, r: Reputation = Reputation(), double_suffixes: tuple[str, ...] = ()) -> DataFrame:
    """pages (page_id, url), outcomes (page_id, bad) -> page_id, host, path, rule, verdict, basis, bad_rate, bad_bound."""
    host, path = host_and_path(F.col("url"))
    split = pages.select("page_id", host.alias("host"), path.alias("path"))
    known = host_reputation(split, outcomes.select("page_id", F.col("bad").cast("int").alias("bad")).where("page_id is not null and bad is not null"), r, double_suffixes)
    rule, action = fitting_rule(F.col("host"), F.col("path"), rules)
    by_method = F.when(F.col("bound") > r.limit, "block").otherwise("allow")
    return split.join(known, "host", "left").select(
        "page_id", "host", "path", rule.alias("rule"), F.coalesce(action, by_method).alias("verdict"),
        "basis", F.round("rate", 6).alias("bad_rate"), F.round("bound", 6).alias("bad_bound"),
    )


def op7_url_reputation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page; a page's outcome is bad where the label of its id is toxic or of low quality.

    ``bad_rate`` and ``bad_bound`` are those of hosts with labels, as in the SQL; others have null,
    though the verdict heeds what their domain, suffix or the web tells.
    """
    bad = F.when((F.col("toxic") == 1) | (F.col("quality") == 0), 1).otherwise(0)
    outcomes = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("page_id"), bad.alias("bad"))
    own = lambda name: F.when(F.col("basis") == "host", F.col(name)).alias(name)
    judged = judge(table(spark, sf_dir, "pages").select("page_id", "url"), outcomes)
    return judged.select("page_id", "host", "path", "rule", "verdict", own("bad_rate"), own("bad_bound"))


def oracle() -> str:
    def level(child: str, key: str, parent: str, parent_key: str) -> str:
        return f"""s_{key} AS (SELECT {parent_key}, max(m) m,
            greatest(sum(n * pow(bad / n::DOUBLE - m, 2)) / sum(n) - max(m) * (1 - max(m)) * count(*) / sum(n), 0.0) between_
          FROM {child} JOIN (SELECT {parent_key}, rate m FROM {parent}) USING ({parent_key}) GROUP BY {parent_key}),
        r_{key} AS (SELECT c.*, (bad + m * s) / (n + s) rate, n + s weight FROM {child} c JOIN (
            SELECT {parent_key}, m, CASE WHEN between_ <= 1e-12 THEN 200.0::DOUBLE
              ELSE least(greatest(m * (1 - m) / greatest(between_, 1e-12) - 1, 2.0::DOUBLE), 200.0::DOUBLE) END s FROM s_{key}) USING ({parent_key}))"""

    rule = " ".join(
        f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '/{p}') THEN '{{{i}}}'"
        for i, (h, _, p) in enumerate(r.partition("/") for _, r in sorted(RULES, key=lambda x: -len(x[1])))
    )
    ordered = sorted(RULES, key=lambda x: -len(x[1]))
    names, actions = (rule.format(*[x[k] for x in ordered]) for k in (1, 0))
    return f"""
    WITH split AS (SELECT page_id,
        translate(regexp_extract(coalesce(url, ''), '(?s)://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') host,
        regexp_extract(coalesce(url, ''), '(?s)://([^/?#]*)([^?#]*)', 2) path FROM pages),
      counts AS (SELECT host, array_to_string(string_split(host, '.')[-2:], '.') AS domain_, string_split(host, '.')[-1] AS suffix_,
          count(*) n, sum(CASE WHEN toxic = 1 OR quality = 0 THEN 1 ELSE 0 END)::BIGINT bad
        FROM split JOIN labels ON page_id = doc_id GROUP BY ALL),
      domains AS (SELECT suffix_, domain_, sum(n)::BIGINT n, sum(bad)::BIGINT bad FROM counts GROUP BY ALL),
      suffixes AS (SELECT suffix_, '*' web, sum(n)::BIGINT n, sum(bad)::BIGINT bad FROM domains GROUP BY ALL),
      webs AS (SELECT web, (sum(bad) + 0.5::DOUBLE) / (sum(n) + 1.0::DOUBLE) rate FROM suffixes GROUP BY ALL),
      {level("suffixes", "suffix_", "webs", "web")}, {level("domains", "domain_", "r_suffix_", "suffix_")}, {level("counts", "host", "r_domain_", "domain_")},
      known AS (SELECT host, rate, rate - 1.64 * sqrt(rate * (1 - rate) / (weight + 1)) bound FROM r_host)
    SELECT page_id, host, path, CASE {names} END AS "rule",
      coalesce(CASE {actions} END, CASE WHEN bound > 0.35 THEN 'block' ELSE 'allow' END) AS verdict,
      round(rate, 6) AS bad_rate, round(bound, 6) AS bad_bound
    FROM split LEFT JOIN known USING (host)"""

"""URL verdicts: rules first, else the reputation of the host.

Reputation comes from pages with known outcomes (bad or not).  Counts of hosts,
registered domains and suffixes are shrunk one into the next: a level's posterior
mean is the prior mean of the level below, with as much weight as a beta-binomial
prior fitted to that level gives it.  A host without outcomes has the prior that its
registered domain, else its suffix, else all pages give it.  A host is blocked when
the lower bound of its posterior bad rate exceeds a limit.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from focusmatch.runtime import materialise

#: Standard deviations below the posterior mean, and the bad rate beyond which a host is blocked.
BOUND, LIMIT = 1.645, 0.3
#: Limits of a prior's weight, in pages.
LIGHTEST, HEAVIEST = 1.0, 1000.0
LEVELS = ("suffix", "domain", "host")

ASCII_UPPER, ASCII_LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """What follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; else empty."""
    return F.when(url.contains("://"), F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), ASCII_UPPER, ASCII_LOWER)).otherwise("")


def path_of(url: Column) -> Column:
    """What follows the host up to ``?``, ``#`` or the end; else empty."""
    return F.when(url.contains("://"), F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1)).otherwise("")


# fixed values: public suffixes of two labels under which anyone may register
TWO_LABELS = (
    "ac.uk", "co.uk", "gov.uk", "org.uk", "com.au", "net.au", "org.au", "co.nz", "org.nz", "co.jp", "ne.jp", "or.jp", "co.kr", "or.kr", "com.br", "org.br",
    "com.cn", "net.cn", "org.cn", "com.tw", "com.hk", "com.sg", "co.in", "co.id", "co.za", "com.mx", "com.ar", "com.tr", "co.il", "github.io", "blogspot.com",
)
_ADDRESS = r"^[0-9]{1,3}([.][0-9]{1,3}){3}$"


def _bare(host: Column) -> Column:
    return F.regexp_replace(host, ":[0-9]*$", "")


def suffix_of(host: Column) -> Column:
    """Last label, or last two where they are one of ``TWO_LABELS``; empty for an address of numbers.  Ports do not count."""
    bare = _bare(host)
    two = F.substring_index(bare, ".", -2)
    return F.when(bare.rlike(_ADDRESS), "").when(two.isin(*TWO_LABELS), two).otherwise(F.substring_index(bare, ".", -1))


def domain_of(host: Column) -> Column:
    """The suffix and the label before it; an address of numbers is its own domain."""
    bare = _bare(host)
    two = F.substring_index(bare, ".", -2)
    return F.when(bare.rlike(_ADDRESS), bare).when(two.isin(*TWO_LABELS), F.substring_index(bare, ".", -3)).otherwise(two)


def rule_for(host: Column, path: Column, rules: dict[str, str]) -> tuple[Column, Column]:
    """Longest fitting rule and its verdict (nulls where none fits).

    ``rules``: host and path start -> verdict.  A rule fits its host and all its
    subdomains.  Rules are a bounded configuration, so they are one expression.
    """
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text in sorted(rules, key=lambda r: (len(r), r)):  # later and longer ones win
        name, _, start = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + start)
        rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, rules[text]).otherwise(verdict)
    return rule, verdict


def _figures(n: Column, bad: Column, mean: Column, weight: Column) -> tuple[Column, Column]:
    a, total = weight * mean + bad, weight + n
    rate = a / total
    return rate, rate - BOUND * F.sqrt(rate * (1 - rate) / (total + 1))


def prior_weight(children: DataFrame, mean: Column) -> DataFrame:
    """Weight of the beta-binomial prior of all (n, bad) rows around ``mean``, by moments, as one row.

    With s the spread of rates around their prior means beyond what counting gives,
    the weight is mean variance over s, less one, kept within limits.
    """
    rates = children.where("n > 0").select("n", (F.col("bad") / F.col("n")).alias("p"), mean.alias("m"))
    sums = rates.agg(
        F.sum(F.col("n") * (F.col("p") - F.col("m")) ** 2).alias("between"), F.sum(F.col("m") * (1 - F.col("m"))).alias("counting"), F.sum("n").alias("pages"),
        F.sum(F.col("n") * F.col("m") * (1 - F.col("m"))).alias("spread"), F.count("*").alias("k"),
    )
    extra = F.col("between") - F.col("counting")
    # between = counting + (pages - k) * variance of rates; variance = m(1 - m) / (weight + 1)
    weight = (F.col("spread") / F.col("pages")) * (F.col("pages") - F.col("k")) / extra - 1
    return sums.select(F.when((extra > 0) & (F.col("pages") > F.col("k")), F.greatest(F.lit(LIGHTEST), F.least(F.lit(HEAVIEST), weight))).otherwise(HEAVIEST).alias("weight"))


def posteriors(outcomes: DataFrame) -> dict[str, DataFrame]:
    """Tables ``all``, ``suffix``, ``domain`` and ``host``: the cells of a level with ``n``, ``bad``, posterior ``rate`` and its lower bound ``low``.

    Each has the level's prior weight in ``weight`` (``all`` has the mean alone, null
    without outcomes).  ``outcomes``: ``host`` and ``bad`` (0 or 1), one row a page, repeats
    counting each; null outcomes and hosts are left out.  Every level is counted with
    partial sums, so a host with a third of all pages costs no more than another.
    """
    known = outcomes.where("host is not null and bad is not null").groupBy("host").agg(F.count("*").alias("n"), F.sum("bad").alias("bad"))
    hosts = materialise(known.select("host", domain_of(F.col("host")).alias("domain"), suffix_of(F.col("host")).alias("suffix"), "n", "bad"), "hosts")
    out = {"all": hosts.agg((F.sum("bad") / F.sum("n")).alias("rate"))}
    for k, name in enumerate(LEVELS):
        keys, above = LEVELS[: k + 1], out[LEVELS[k - 1] if k else "all"]
        cells = hosts.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
        means = above.select(*keys[:-1], F.col("rate").alias("mean"))
        cells = materialise(cells.join(means, list(keys[:-1])) if k else cells.crossJoin(F.broadcast(means)), name)  # one row
        rate, low = _figures(F.col("n"), F.col("bad"), F.col("mean"), F.col("weight"))
        out[name] = materialise(cells.crossJoin(F.broadcast(prior_weight(cells, F.col("mean")))).select(*keys, "n", "bad", rate.alias("rate"), low.alias("low"), "weight"), name)  # one row
    return out


def reputations(outcomes: DataFrame) -> DataFrame:
    """``host, n, bad, rate, low``: posterior bad rate of every host with an outcome and its lower bound; no outcomes: no rows."""
    return posteriors(outcomes)["host"].select("host", "n", "bad", "rate", "low")


def unseen(hosts: DataFrame, levels: dict[str, DataFrame]) -> DataFrame:
    """``host, rate, low`` of hosts without outcomes: the prior that the levels above give them.

    The mean is the posterior mean of the nearest level with outcomes.  Going down
    from it, each level adds the spread of its prior, so that the variance is
    mean * (1 - mean) * (1 - product of weight / (weight + 1) over the levels passed).
    Without any outcomes rate and bound are null.
    """
    rows = hosts.select("host", domain_of(F.col("host")).alias("domain"), suffix_of(F.col("host")).alias("suffix"))
    for name in ("domain", "suffix"):
        keys = list(LEVELS[: LEVELS.index(name) + 1])
        rows = rows.join(levels[name].select(*keys, F.col("rate").alias(f"{name}_rate")), keys, "left")
    rows = rows.crossJoin(F.broadcast(levels["all"].select(F.col("rate").alias("all_rate"))))  # one row
    for name in LEVELS:
        rows = rows.crossJoin(F.broadcast(levels[name].agg(F.first(F.col("weight") / (F.col("weight") + 1)).alias(f"{name}_keeps"))))  # one row
    at_host, at_domain, at_suffix = F.col("host_keeps"), F.col("host_keeps") * F.col("domain_keeps"), F.col("host_keeps") * F.col("domain_keeps") * F.col("suffix_keeps")
    keeps = F.when(F.col("domain_rate").isNotNull(), at_host).when(F.col("suffix_rate").isNotNull(), at_domain).otherwise(at_suffix)
    rate = F.coalesce("domain_rate", "suffix_rate", "all_rate")
    return rows.select("host", rate.alias("rate"), (rate - BOUND * F.sqrt(rate * (1 - rate) * (1 - keeps))).alias("low"))


def judge(pages: DataFrame, outcomes: DataFrame, rules: dict[str, str], url_col: str = "url", limit: float = LIMIT) -> DataFrame:
    """Add ``host, path, rule, verdict`` to every page; columns of these names are replaced, all others stay.

    A host without outcomes is judged by its prior (see :func:`unseen`); without any
    outcomes it is allowed.  A null url, or one without ``://``, has an empty host and
    path; the empty host has its reputation like any other.  Repeated pages are
    judged each, and no pages give no rows.  Hosts that a page names are looked up
    once each; of these only the blocked ones meet the pages again.
    """
    url = F.col(url_col)
    kept = [c for c in pages.columns if c not in ("host", "path", "rule", "verdict")]
    parts = pages.select(F.struct(*kept).alias("row"), F.coalesce(host_of(url), F.lit("")).alias("host"), F.coalesce(path_of(url), F.lit("")).alias("path"))
    levels = posteriors(outcomes)
    named = materialise(parts.select("host").distinct(), "named")
    bad = levels["host"].where(F.col("low") > limit).select("host")
    new = unseen(named.join(levels["host"].select("host"), "host", "left_anti"), levels).where(F.col("low") > limit).select("host")
    blocked = materialise(named.join(bad, "host", "left_semi").unionByName(new).withColumn("found", F.lit("block")), "blocked")
    rule, fixed = rule_for(F.col("host"), F.col("path"), rules)
    found = parts.join(blocked, "host", "left")
    return found.select(*[F.col("row").getField(c).alias(c) for c in kept], "host", "path", rule.alias("rule"), F.coalesce(fixed, "found", F.lit("allow")).alias("verdict"))

"""Host reputation by empirical Bayes, and address rules, with DataFrame functions alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, bounded

#: (host, path, verdict)
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
#: A host is allowed if its good share is at least CUT by the lower posterior bound, the BELOW quantile.
CUT, BELOW = 0.6, 0.05
#: Public suffixes of two labels under which names are registered.
SUFFIXES = (
    "ac.jp", "ac.nz", "ac.uk", "co.id", "co.il", "co.in", "co.jp", "co.ke", "co.kr", "co.nz", "co.th", "co.uk", "co.za",
    "com.ar", "com.au", "com.br", "com.cn", "com.co", "com.eg", "com.hk", "com.mx", "com.my", "com.ng", "com.pe", "com.ph", "com.pk", "com.pl", "com.sg", "com.tr", "com.tw", "com.ua", "com.vn",
    "edu.au", "edu.cn", "edu.hk", "edu.tw", "go.jp", "gob.mx", "gov.au", "gov.br", "gov.cn", "gov.in", "gov.uk", "me.uk", "ne.jp", "net.au", "net.br", "net.cn", "net.nz", "nhs.uk",
    "or.jp", "or.kr", "org.au", "org.br", "org.cn", "org.nz", "org.uk", "org.za", "sch.uk",
)
#: Grid of the posterior's log-odds in its own deviations: step, first and last point.
GRID, FIRST, LAST = 0.2, -200, 60
#: Limits of the priors' weight in outcomes, and the prior share where nothing is labelled.
LEAST_WEIGHT, MOST_WEIGHT, UNKNOWN = 1.0, 1000.0, 0.5


def host_of(url: str) -> Column:
    """Between the first :// and the next /, ? or #, A-Z in lower case; empty without ://."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(F.regexp_extract(_after(url), "^[^/?#]*", 0), upper, upper.lower())


def path_of(url: str) -> Column:
    """From the end of the host to the next ? or #."""
    return F.regexp_extract(_after(url), "^[^/?#]*([^?#]*)", 1)


def _after(url: str) -> Column:
    at = F.instr(url, "://")
    return F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))


def suffixes(host: Column) -> Column:
    """The host and every domain above it."""
    labels = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))


def matched_rule(host: Column, path: Column, rules: tuple = RULES) -> Column:
    """struct(size, rule, verdict) of the longest rule that fits, or null."""
    if not rules:
        return F.lit(None).cast("struct<size:int,rule:string,verdict:string>")
    by_host: dict[str, list] = {}
    for h, p, verdict in rules:
        by_host.setdefault(h, []).append(F.struct(F.lit(len(h + p)).alias("size"), F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"), F.lit(p).alias("path")))
    table = F.create_map(*[x for h, found in by_host.items() for x in (F.lit(h), F.array(*found))])
    named = F.filter(suffixes(host), lambda s: F.map_contains_key(table, s))
    hits = F.filter(F.flatten(F.transform(named, lambda s: F.element_at(table, s))), lambda r: F.startswith(path, r["path"]))
    return F.array_max(F.transform(hits, lambda r: F.struct(r["size"].alias("size"), r["rule"].alias("rule"), r["verdict"].alias("verdict"))))


def _prior_weight(level: DataFrame) -> float:
    """How many outcomes the level above is worth, from how far shares spread beyond chance (moments)."""
    n, good = F.col("n"), F.col("good")
    total, mean_good, groups, squares = level.agg(F.sum(n), F.sum(good), F.count(F.lit(1)), F.sum(n * n)).first()
    if not total or groups < 2:
        return MOST_WEIGHT
    mean = mean_good / total
    spread = level.agg(F.sum(n * (good / n - mean) * (good / n - mean))).first()[0]
    free = total - squares / total - (groups - 1)
    if mean in (0.0, 1.0) or free <= 0:
        return MOST_WEIGHT
    rho = (spread / (mean * (1 - mean)) - (groups - 1)) / free
    return min(MOST_WEIGHT, max(LEAST_WEIGHT, 1 / rho - 1)) if rho > 0 else MOST_WEIGHT


def domain_and_suffix(host: Column, suffixes: tuple = SUFFIXES) -> tuple[Column, Column]:
    """The registered domain, one label below the public suffix: the last label, or the last two if they are
    listed.  An address of digits is a domain of its own."""
    labels = F.split(host, r"\.")
    last = lambda n: F.array_join(F.slice(labels, F.greatest(F.lit(1), F.size(labels) - (n - 1)), n), ".")
    listed, digits = last(2).isin(*suffixes), host.rlike(r"^[0-9.]+(:[0-9]+)?$")
    domain = F.when(digits, host).when(listed, last(3)).otherwise(last(2))
    return domain, F.when(digits, F.lit("0-9")).when(listed, last(2)).otherwise(last(1))


def lower_bound(a: Column, b: Column, below: float = BELOW) -> Column:
    """The quantile of a Beta(a, b): its density over the log-odds, summed on a grid around the mode and
    interpolated inside the cell that reaches the quantile."""
    none, all_ = a <= 0, b <= 0
    a, b = F.greatest(a, F.lit(1e-9)), F.greatest(b, F.lit(1e-9))
    mode, spread = F.log(a / b), F.sqrt(1 / a + 1 / b) * GRID
    peak = a * F.log(a / (a + b)) + b * F.log(b / (a + b))
    at = lambda k: mode + k * spread
    mass = F.transform(F.sequence(F.lit(FIRST), F.lit(LAST)), lambda k: F.exp(-a * F.log1p(F.exp(-at(k))) - b * F.log1p(F.exp(at(k))) - peak))
    total = F.aggregate(mass, F.lit(0.0), lambda s, x: s + x)

    def add(s: Column, x: Column) -> Column:
        done = s["sum"] >= below * s["total"]
        return F.when(done, s).otherwise(F.struct((s["sum"] + x).alias("sum"), (s["k"] + 1).alias("k"), ((below * s["total"] - s["sum"]) / F.greatest(x, F.lit(1e-300))).alias("part"), s["total"].alias("total")))

    start = F.struct(F.lit(0.0).alias("sum"), F.lit(-1).alias("k"), F.lit(0.0).alias("part"), total.alias("total"))
    cell = F.aggregate(mass, start, add)
    odds = at(F.lit(FIRST) + cell["k"] + cell["part"] - 0.5)
    return F.when(none, F.lit(0.0)).when(all_, F.lit(1.0)).otherwise(1 / (1 + F.exp(-odds)))


def host_reputation(outcomes: DataFrame, public: tuple = SUFFIXES) -> DataFrame:
    """host, n, good, mean, bound from labelled outcomes (host, good 0 or 1, null: not labelled).

    Shares shrink from level to level: all hosts, public suffix, registered domain (see
    domain_and_suffix), host.  Each level's share is the prior mean of the one below, with a
    weight found by moments; the host's Beta posterior gives the mean and, as its lower
    quantile, the bound.  Every host gets a row, also without any label.
    """
    scratch = Scratch(outcomes.sparkSession)
    hosts = outcomes.groupBy("host").agg(F.count("good").alias("n"), F.coalesce(F.sum("good"), F.lit(0)).cast("long").alias("good"))
    domain, suffix = domain_and_suffix(F.col("host"), public)
    hosts = hosts.withColumns({"domain": domain, "suffix": suffix})
    hosts = scratch.save(hosts, "hosts")
    domains = scratch.save(hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("good").alias("good")), "domains")
    suffix = scratch.save(domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("good").alias("good")), "suffix")
    n, good = suffix.agg(F.sum("n"), F.sum("good")).first()
    mean = good / n if n else UNKNOWN
    w0, w1, w2 = (_prior_weight(x.where("n > 0")) for x in (suffix, domains, hosts))
    top = suffix.select("suffix", ((F.col("good") + w0 * mean) / (F.col("n") + w0)).alias("suffix_mean"))
    mid = domains.join(top, "suffix").select("domain", "suffix", ((F.col("good") + w1 * F.col("suffix_mean")) / (F.col("n") + w1)).alias("domain_mean"))
    low = hosts.join(mid, ["domain", "suffix"])
    a, b = F.col("good") + w2 * F.col("domain_mean"), F.col("n") - F.col("good") + w2 * (1 - F.col("domain_mean"))
    out = low.withColumns({"a": a, "b": b}).withColumn("mean", F.col("a") / (F.col("a") + F.col("b")))
    known = scratch.save(out.select("a", "b").distinct(), "posteriors")  # hosts of equal outcomes share one
    bounds = scratch.save(known.select("a", "b", lower_bound(F.col("a"), F.col("b")).alias("bound")), "bounds")
    out = out.join(bounded(bounds, 32), ["a", "b"])
    return scratch.save(out.select("host", "n", "good", "mean", "bound"), "reputation")


def judge_urls(pages: DataFrame, outcomes: DataFrame, rules: tuple = RULES, cut: float = CUT) -> DataFrame:
    """page_id, host, path, rule, verdict and reputation bound of every page.

    outcomes: (page_id, good 0 or 1), what is known of some pages.  An address
    without :// has an empty host and path and is judged like any host.  Null and repeated
    rows get a row each; an id labelled more than once counts with its mean, rounded down.
    """
    scratch = Scratch(pages.sparkSession)
    rows = scratch.save(pages.select("page_id", F.coalesce(host_of("url"), F.lit("")).alias("host"), F.coalesce(path_of("url"), F.lit("")).alias("path")), "addresses")
    known = outcomes.where("good is not null").groupBy("page_id").agg(F.floor(F.avg("good")).cast("int").alias("good"))
    found = host_reputation(rows.join(known, "page_id", "left").select("host", "good"))
    hit = matched_rule(F.col("host"), F.col("path"), rules)
    judged = rows.join(bounded(found.select("host", "bound"), 96), "host").withColumn("hit", hit)
    verdict = F.coalesce("hit.verdict", F.when(F.col("bound") >= cut, F.lit("allow")).otherwise(F.lit("block")))
    return judged.select("page_id", "host", "path", F.col("hit.rule").alias("rule"), verdict.alias("verdict"), F.round("bound", 6).alias("bound"))

"""URL filter by empirical-Bayes host reputation.

Pages have an outcome, bad or not.  A host's share of bad pages is shrunk towards that of its registered domain, which is
shrunk towards that of its public suffix, which is shrunk towards that of all pages: at each level a beta prior with the
parent's posterior mean, and a strength fitted to the data by moments over the level's groups.  A url without a rule is
blocked if even a lower bound of its host's posterior (mean less ``z`` standard deviations) exceeds ``limit``; without
one, the share of all pages that are bad, so that hosts go that are credibly worse than the corpus.

Outcomes are an argument, or learned: documents labelled by quality (at most ``sample`` of them, a documented bound) give
each bucket of word endings a log ratio of bad to good text, and a page is bad if the sum over the words that its html
shows is above 0.  Nothing of the url goes into an outcome.

The registered domain is the last label before the public suffix and the suffix; the suffix is the last label, or the
last two of SUFFIXES.  User names and ports are not part of it; an address in numbers is a domain of its own, all of them
under one suffix.  Rules (verdict, host, path) come first: a rule fits its host and all subdomains if the url's path starts
with its own; the longest wins.

Defined results: null urls and urls without :// have an empty host and path, as one host of their own; null html shows no
word and is not bad; documents without text or labels teach nothing (without any, no page is bad); repeated rows each
count; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWER, SPACE, UPPER, materialize

#: The rules, as verdict, host and path.
RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
#: Public suffixes of two labels.
SUFFIXES = (
    "ac.jp", "ac.uk", "co.id", "co.il", "co.in", "co.jp", "co.ke", "co.kr", "co.nz", "co.th", "co.uk", "co.za", "com.ar", "com.au", "com.br", "com.cn", "com.co", "com.hk", "com.mx",
    "com.my", "com.ng", "com.pl", "com.sg", "com.tr", "com.tw", "com.ua", "com.vn", "edu.au", "edu.cn", "gov.au", "gov.br", "gov.in", "gov.uk", "ne.jp", "net.au", "net.nz", "or.jp",
    "or.kr", "org.au", "org.br", "org.nz", "org.uk",
)
#: html's names of characters, in the order in which they are read.
NAMED = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"))
ENDING, BUCKETS = 3, 8192


def host_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring({0}, instr({0}, '://') + 3)".format("url")))
    return F.translate(F.coalesce(F.regexp_extract(rest, "^[^/?#]*", 0), F.lit("")), UPPER, LOWER)


def path_of() -> Column:
    rest = F.expr("CASE WHEN instr(url, '://') > 0 THEN substring(url, instr(url, '://') + 3) END")
    return F.coalesce(F.regexp_extract(rest, "(?s)^[^/?#]*([^?#]*)", 1), F.lit(""))


def visible(html: Column) -> Column:
    """What a page shows: no scripts, styles, comments or tags, characters by their names."""
    text = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->", " ")
    text = F.regexp_replace(text, r"(?s)<[^>]*>", " ")
    for name, char in NAMED:
        text = F.replace(text, F.lit(name), F.lit(char))
    return text


def _endings(text: Column) -> Column:
    """Buckets of the last characters of each word."""
    bucket = lambda w: F.pmod(F.conv(F.substring(F.md5(F.substring(w, -ENDING, ENDING).cast("binary")), 1, 4), 16, 10).cast("int"), F.lit(BUCKETS))
    return F.transform(F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE), ""), bucket)


def ending_weights(docs: DataFrame, labels: DataFrame, sample: int = 20_000) -> DataFrame:
    """One row: ``weights``, an array of log ratios of bad to good text by bucket, each count raised by one."""
    known = labels.where("doc_id IS NOT NULL AND quality IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("of")).agg(F.min("quality").alias("quality"))
    known = known.orderBy(F.md5(F.col("of").cast("string").cast("binary")), "of").limit(sample)
    # at most `sample` rows: a proven bound for this broadcast
    rows = docs.select(F.col("doc_id").cast("long").alias("of"), F.col("text").cast("string").alias("text")).join(F.broadcast(known), "of")
    seen = rows.select("quality", F.explode(_endings(F.col("text"))).alias("bucket")).groupBy("bucket").agg(F.sum((F.col("quality") == 0).cast("long")).alias("bad"), F.sum((F.col("quality") != 0).cast("long")).alias("good"))
    every = docs.sparkSession.range(BUCKETS).select(F.col("id").cast("int").alias("bucket")).join(seen, "bucket", "left").fillna(0)
    total = every.groupBy().agg(F.sum("bad").alias("n_bad"), F.sum("good").alias("n_good"), F.array_sort(F.collect_list(F.struct("bucket", "bad", "good"))).alias("all"))  # BUCKETS rows
    weight = lambda x: F.log((x["bad"] + 1) / (F.col("n_bad") + BUCKETS)) - F.log((x["good"] + 1) / (F.col("n_good") + BUCKETS))
    both = (F.col("n_bad") > 0) & (F.col("n_good") > 0)
    return total.select(F.when(both, F.transform("all", weight)).otherwise(F.transform("all", lambda x: F.lit(0.0))).alias("weights"))


def is_bad(text: Column, weights: Column) -> Column:
    return (F.aggregate(_endings(text), F.lit(0.0), lambda s, b: s + F.get(weights, b)) > 0).cast("int")


def parsed(pages: DataFrame, outcome: Column | None, docs: DataFrame | None, labels: DataFrame | None, sample: int) -> DataFrame:
    """page_id, host, path, bad of each page, written once: the html is read no second time."""
    if outcome is None:
        if docs is None or labels is None:
            raise ValueError("an outcome, or labelled documents to learn it from")
        own = pages.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"), F.lit(0).alias("k"))
        weights = ending_weights(docs, labels, sample).withColumn("k", F.lit(0))
        own = own.join(F.broadcast(weights), "k").withColumn("bad", is_bad(visible(F.col("html")), F.col("weights")))  # one row of BUCKETS doubles
    else:
        own = pages.select("page_id", F.col("url").cast("string").alias("url"), outcome.alias("bad"))
    return materialize(own.select("page_id", host_of(F.col("url")).alias("host"), path_of().alias("path"), F.col("bad").cast("int").alias("bad")), "pages")


def rule_for(rules: tuple = RULES) -> Column:
    """The longest rule that fits, as a struct of verdict and rule."""
    out = F.lit(None).cast("struct<verdict: string, rule: string>")
    for verdict, host, path in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((F.col("host") == host) | F.col("host").endswith(f".{host}")) & F.col("path").startswith(path)
        out = F.when(fits, F.struct(F.lit(verdict).alias("verdict"), F.lit(host + path).alias("rule"))).otherwise(out)
    return out


def with_domain(hosts: DataFrame) -> DataFrame:
    """Adds domain and suffix of a host."""
    name = F.regexp_replace(F.regexp_extract("host", "([^@]*)$", 1), r":[0-9]*$", "")
    labels = F.split("__name", r"\.")
    last = lambda n: F.array_join(F.slice(labels, -n, n), ".")
    number = F.col("__name").rlike(r"^[0-9]+(\.[0-9]+){3}$") | F.col("__name").startswith("[")
    two = (F.size(labels) > 2) & last(2).isin(*SUFFIXES) if SUFFIXES else F.lit(False)
    hosts = hosts.withColumn("__name", name).withColumn("__parts", F.when(two, 3).when(F.size(labels) > 1, 2).otherwise(1))
    domain = F.when(number, F.col("__name")).when(F.col("__parts") == 3, last(3)).when(F.col("__parts") == 2, last(2)).otherwise(F.col("__name"))
    suffix = F.when(number, "[0-9]").when(F.col("__parts") == 3, last(2)).otherwise(F.element_at(labels, -1))
    return hosts.withColumns({"domain": domain, "suffix": suffix}).drop("__name", "__parts")


def _level(groups: DataFrame) -> DataFrame:
    """Posterior mean of each group: groups has n, bad and mean0 (the parent's posterior mean)."""
    p = F.col("bad") / F.col("n")
    fit = groups.agg(F.sum(F.col("n") * (p - F.col("mean0")) ** 2).alias("between"), F.sum(F.col("mean0") * (1 - F.col("mean0"))).alias("within"), F.sum(F.col("n") * F.col("mean0") * (1 - F.col("mean0"))).alias("spread"))
    # moments: E n (p - m)^2 = m (1 - m) (1 + (n - 1) r), r = 1 / (1 + strength)
    r = F.greatest(F.lit(0.001), F.least(F.lit(0.5), (F.col("between") - F.col("within")) / F.greatest(F.col("spread") - F.col("within"), F.lit(1e-9))))
    strength = fit.select((1 / r - 1).alias("strength"), F.lit(1).alias("one"))
    return groups.withColumn("one", F.lit(1)).join(F.broadcast(strength), "one").drop("one").withColumn("mean", (F.col("bad") + F.col("strength") * F.col("mean0")) / (F.col("n") + F.col("strength")))


def reputation(outcomes: DataFrame, z: float = 1.645) -> DataFrame:
    """host, n, bad, mean, lower, upper of the posterior of each host, and overall, the share of all pages; outcomes has host
    and bad.  Pages are counted once into a table of hosts; the levels are sums over that."""
    hosts = materialize(with_domain(outcomes.groupBy("host").agg(F.count("*").alias("n"), F.sum(F.coalesce("bad", F.lit(0))).alias("bad"))), "hosts")
    domains = hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    root = hosts.agg(((F.sum("bad") + 0.5) / (F.sum("n") + 1.0)).alias("mean0")).withColumn("one", F.lit(1))
    s = materialize(_level(suffixes.withColumn("one", F.lit(1)).join(F.broadcast(root), "one").drop("one")).select("suffix", F.col("mean").alias("mean0")), "suffixes")
    d = materialize(_level(domains.join(s, "suffix")).select("domain", F.col("mean").alias("mean0")), "domains")
    h = _level(hosts.join(d, "domain"))
    weight = F.col("n") + F.col("strength")
    sd = F.sqrt(F.col("mean") * (1 - F.col("mean")) / (weight + 1))
    bounds = h.select("host", "n", "bad", "mean", F.greatest(F.lit(0.0), F.col("mean") - z * sd).alias("lower"), F.least(F.lit(1.0), F.col("mean") + z * sd).alias("upper"))
    return bounds.withColumn("one", F.lit(1)).join(F.broadcast(root.withColumnRenamed("mean0", "overall")), "one").drop("one")


def url_verdicts(pages: DataFrame, docs: DataFrame | None = None, labels: DataFrame | None = None, outcome: Column | None = None, limit: float | None = None, z: float = 1.645, rules: tuple = RULES, sample: int = 20_000) -> DataFrame:
    """page_id, host, path, rule, verdict."""
    own = parsed(pages, outcome, docs, labels, sample)
    worse = materialize(reputation(own.select("host", "bad"), z).where(F.col("lower") > (F.col("overall") if limit is None else F.lit(limit))).select(F.col("host").alias("of")), "worse")
    few = worse.limit(100_001).count() <= 100_000
    judged = own.join(F.broadcast(worse) if few else worse, F.col("host") == F.col("of"), "left").withColumn("fit", rule_for(rules))
    verdict = F.coalesce(F.col("fit.verdict"), F.when(F.col("of").isNotNull(), "block").otherwise("allow"))
    return judged.select("page_id", "host", "path", F.col("fit.rule").alias("rule"), verdict.alias("verdict"))

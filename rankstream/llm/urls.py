"""URL filter by host reputation, shrunk through beta-binomial priors.

Each labelled page has a good or bad outcome. The share of bad pages of a host
is shrunk towards its registered domain's, that towards its suffix's, and that
towards the share over all labelled pages. Suffixes under which anyone registers
may have two labels (``SUFFIXES``). At each level the prior's weight is
estimated from the data by the method of moments (the spread of the children's
shares beyond binomial noise). A host is blocked when the lower bound of its
posterior (mean less ``Z`` standard deviations) exceeds ``LIMIT``: when a page of
it is more likely bad than not, with that confidence. Rules given by hand come
first: the longest one that fits decides.

Counts are summed by host before any join and written once, so a hot host is one
row of the reputation table, which reaches the pages of hot hosts by broadcast.
Nulls: a null url, or one without ``://``, has an empty host and path, and is
judged by the reputation of the empty host. Null outcomes are left out. Repeated
pages count each. An empty table gives an empty result. Without any outcome every
host has the flat prior's posterior and is allowed. Columns other than page_id and
url are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankstream.plans.stage import cut

#: (verdict, host, path).
RULES = [("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/")]
LIMIT = 0.5
Z = 1.645
#: Bounds of a prior's weight in pages.
LEAST_WEIGHT, MOST_WEIGHT = 1.0, 1000.0
#: A host with 1 / HOT of all pages gets its reputation by broadcast; there are at most HOT of them.
HOT = 1024
# Public suffixes of two labels, of the common country registries.
SUFFIXES = [
    "co.uk", "org.uk", "me.uk", "ltd.uk", "plc.uk", "net.uk", "sch.uk", "ac.uk", "gov.uk", "nhs.uk", "com.au", "net.au", "org.au", "edu.au", "gov.au", "id.au", "co.nz", "net.nz", "org.nz", "ac.nz", "govt.nz",
    "co.jp", "or.jp", "ne.jp", "ac.jp", "ad.jp", "ed.jp", "go.jp", "gr.jp", "lg.jp", "com.br", "net.br", "org.br", "gov.br", "edu.br", "com.cn", "net.cn", "org.cn", "gov.cn", "edu.cn", "ac.cn", "com.mx", "org.mx", "gob.mx", "edu.mx",
    "com.ar", "org.ar", "gob.ar", "com.tr", "org.tr", "gov.tr", "edu.tr", "com.tw", "org.tw", "edu.tw", "com.hk", "org.hk", "edu.hk", "com.sg", "org.sg", "edu.sg", "co.in", "net.in", "org.in", "ac.in", "gov.in", "co.kr", "or.kr", "ac.kr", "go.kr",
    "co.za", "org.za", "ac.za", "gov.za", "co.il", "org.il", "ac.il", "com.ua", "org.ua", "com.pl", "org.pl", "com.my", "com.ph", "com.vn", "com.eg", "com.sa", "com.pk", "com.ng", "co.ke", "co.id", "or.id", "ac.id", "co.th", "in.th", "ac.th", "com.co", "com.pe", "com.ve", "com.gr", "com.pt",
]
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, "://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "://[^/?#]*([^?#]*)", 1), F.lit(""))


def suffix(name: Column) -> Column:
    """The public suffix: the last two labels if they are listed, else the last one."""
    two = F.substring_index(name, ".", -2)
    return F.when(two.isin(SUFFIXES), two).otherwise(F.substring_index(name, ".", -1))


def registered_domain(name: Column) -> Column:
    """The public suffix and the label before it; a bare suffix is its own."""
    return F.when(F.substring_index(name, ".", -2).isin(SUFFIXES), F.substring_index(name, ".", -3)).otherwise(F.substring_index(name, ".", -2))


def fitting_rule(name: Column, where: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else nulls. Rules are a short list set by hand."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for says, on, start in sorted(rules, key=lambda r: len(r[1]) + len(r[2])):
        fits = ((name == on) | F.endswith(name, F.lit("." + on))) & F.startswith(where, F.lit(start))
        rule, verdict = F.when(fits, F.lit(on + start)).otherwise(rule), F.when(fits, F.lit(says)).otherwise(verdict)
    return rule, verdict


def _weight(children: DataFrame, parent: str) -> Column:
    """Aggregate: the prior's weight by moments, from columns bad, n and the parent's mean."""
    n, m = F.col("n"), F.col(parent)
    noise = F.sum(F.when(n > 0, m * (1 - m)).otherwise(0.0))
    spread = F.sum(F.when(n > 0, n * F.pow(F.col("bad") / n - m, 2)).otherwise(0.0))
    pages = F.sum(n) - F.count(F.when(n > 0, 1))
    between = (spread - noise) / pages
    scale = F.sum(n * m * (1 - m)) / F.sum(n)
    raw = F.when((pages > 0) & (between > 0), scale / between - 1).otherwise(MOST_WEIGHT)
    return F.least(F.greatest(F.coalesce(raw, F.lit(MOST_WEIGHT)), F.lit(LEAST_WEIGHT)), F.lit(MOST_WEIGHT))


def reputations(outcomes: DataFrame) -> DataFrame:
    """(host, pages, n, bad, post_mean, lower) from rows (host, bad), ``bad`` 0, 1 or null.

    The driver gets four numbers: the overall share and three prior weights.
    """
    hosts = outcomes.groupBy("host").agg(F.count("*").alias("pages"), F.count("bad").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad"))
    hosts = cut(hosts, "hosts")
    hosts = hosts.withColumn("domain", registered_domain(F.col("host"))).withColumn("suffix", suffix(F.col("host")))
    domains = hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    total = suffixes.agg(F.sum("n").alias("n"), F.sum("bad").alias("bad")).first()
    overall = (float(total["bad"] or 0) + 0.5) / (float(total["n"] or 0) + 1.0)
    level, mean = suffixes.withColumn("up", F.lit(overall)), "up"
    for below, key, name in ((None, None, "suffix_mean"), (domains, "suffix", "domain_mean"), (hosts, "domain", "post_mean")):
        if below is not None:
            level = below.join(level.select(key, F.col(mean).alias("up")), key)
        weight = float(level.agg(_weight(level, "up").alias("w")).first()["w"])
        level = level.withColumn(name, (F.col("bad") + weight * F.col("up")) / (F.col("n") + weight))
        mean = name
    size = F.col("n") + weight
    sd = F.sqrt(F.col("post_mean") * (1 - F.col("post_mean")) / (size + 1))
    return level.select("host", "pages", "n", "bad", "post_mean", F.greatest(F.col("post_mean") - Z * sd, F.lit(0.0)).alias("lower"))


def outcomes(pages: DataFrame, documents_by_url: DataFrame, *more: str) -> DataFrame:
    """(host, bad, more columns) of each page; the number in a url's path is its document's id, and (doc_id, bad) its outcome."""
    number = F.try_to_number(F.nullif(F.regexp_extract("path", "/([0-9]{1,18})", 1), F.lit("")), F.lit("9" * 18)).cast("long")
    parsed = pages.select(host(F.col("url")).alias("host"), path(F.col("url")).alias("path"), *more).select("host", number.alias("doc_id"), *more)
    return parsed.join(documents_by_url.select("doc_id", "bad"), "doc_id", "left").select("host", "bad", *more)


def label_outcomes(labels: DataFrame) -> DataFrame:
    """(doc_id, bad): a document is bad if it is toxic or of low quality."""
    bad = F.when((F.col("toxic") == 1) | (F.col("quality") == 0), 1).when(F.col("toxic").isNotNull() | F.col("quality").isNotNull(), 0)
    return labels.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(bad).alias("bad"))


def held_out_loss(pages: DataFrame, documents_by_url: DataFrame, folds: int = 5, held: int = 2) -> DataFrame:
    """(n, flat, shrunk): mean log loss, in bits, of held-out pages by the overall share and by their hosts' posteriors learned from the others."""
    seen = cut(outcomes(pages, documents_by_url, "page_id").where("bad is not null").withColumn("out", F.pmod(F.crc32(F.col("page_id").cast("string").cast("binary")), F.lit(folds)) == held), "seen")
    learned = seen.where("not out")
    flat = F.broadcast(learned.agg(((F.sum("bad") + 0.5) / (F.count("*") + 1)).alias("flat")))
    rows = seen.where("out").join(reputations(learned.select("host", "bad")).select("host", "post_mean"), "host", "left").join(flat)
    loss = lambda p: -F.log2(F.when(F.col("bad") == 1, p).otherwise(1 - p))
    return rows.agg(F.count("*").alias("n"), F.avg(loss(F.col("flat"))).alias("flat"), F.avg(loss(F.coalesce("post_mean", "flat"))).alias("shrunk"))


def judge(pages: DataFrame, reputation: DataFrame, rules=RULES, limit: float = LIMIT) -> DataFrame:
    """(page_id, host, path, rule, verdict, lower) of every page."""
    parsed = pages.select("page_id", host(F.col("url")).alias("host"), path(F.col("url")).alias("path"))
    rule, says = fitting_rule(F.col("host"), F.col("path"), rules)
    reputation = cut(reputation.select("host", "lower", "pages"), "reputation")
    total = reputation.agg(F.sum("pages").alias("n")).first()["n"] or 0
    hot = F.broadcast(reputation.where(F.col("pages") * HOT > total).drop("pages"))
    cold = reputation.where(F.col("pages") * HOT <= total).drop("pages")
    known = parsed.join(hot, "host").unionByName(parsed.join(hot, "host", "left_anti").join(cold, "host", "left"))
    own = F.when(F.col("lower") > limit, "block").otherwise("allow")
    return known.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(says, own).alias("verdict"), F.col("lower"))

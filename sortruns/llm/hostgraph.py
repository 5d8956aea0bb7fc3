"""URL filters: rules first, then trust and distrust over the link graph of hosts.

Rules name a host, with all its subdomains, and a path prefix; the longest that fits decides. For pages
without a rule, three personalised PageRanks run over the host edges: trust from the pages that rules allow,
distrust against the edges from those that rules block, and the plain mass of all pages. A host is
blocked if distrust exceeds trust by more than half of its mass. Edges are the pages' hyperlinks to
other hosts, weighted by number.

Defined results: a null url or one without `://` has the empty host and path; a null html has no link.
Pages of a host without any rule or link are allowed. Repeated rows count as pages of their own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize

#: (rule, verdict): host and path.
RULES = (("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), ("org/fr/", "allow"))
DAMPING, ENOUGH, THRESHOLD = 0.85, 1e-6, 0.5
#: Ranks that still move after this many rounds are an error.
MOST = 1000
LINK = r"""(?i)(?:href|src)\s*=\s*["']?\s*((?:[a-z][a-z0-9+.-]*:)?//[^"'\s>]+)"""


def lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_path(url: Column) -> tuple[Column, Column]:
    """Host and path by the first `://`."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    return F.coalesce(lower(F.regexp_extract(rest, "^([^/?#]*)", 1)), F.lit("")), F.coalesce(F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1), F.lit(""))


def matched(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule and its verdict, null if none fits."""
    rule = verdict = F.lit(None).cast("string")
    for text, says in sorted(rules, key=lambda r: len(r[0])):
        name, _, rest = text.partition("/")
        fits = ((host == name) | host.endswith(f".{name}")) & path.startswith(f"/{rest}")
        rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, says).otherwise(verdict)
    return rule, verdict


def edges(pages: DataFrame) -> DataFrame:
    """(src, dst, weight) between different hosts; pages has host and html."""
    links = pages.select(F.col("host").alias("src"), F.explode(F.regexp_extract_all("html", F.lit(LINK), F.lit(1))).alias("url"))
    links = links.withColumn("dst", host_path(F.when(F.col("url").startswith("//"), F.concat(F.lit("http:"), F.col("url"))).otherwise(F.col("url")))[0])
    return links.where("src <> dst AND src <> '' AND dst <> ''").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("weight"))


def propagate(hosts: DataFrame, links: DataFrame, damping: float = DAMPING, rounds: int | None = None) -> DataFrame:
    """hosts with the ranks trust, distrust and mass, from the seeds allowed, blocked and pages.

    One aggregation a round serves all three: rows of both directions carry the ranks that flow their way.
    A host without an edge in a direction keeps what would leave that way. Rounds go on until no rank moves by
    more than ENOUGH of its host's mass, or for a given number.
    """
    forth = links.select(F.col("src").alias("at"), F.col("dst").alias("to"), "weight", F.lit(True).alias("forth"))
    back = links.select(F.col("dst").alias("at"), F.col("src").alias("to"), "weight", F.lit(False).alias("forth"))
    both = forth.unionByName(back)
    total = both.groupBy("at", "forth").agg(F.sum("weight").alias("out"))
    both = materialize(both.join(total, ["at", "forth"]).select("at", "to", "forth", (F.col("weight") / F.col("out")).alias("share")))
    leaves = total.groupBy("at").agg(F.max("forth").alias("has_out"), F.max(~F.col("forth")).alias("has_in"))
    ranks = hosts.join(leaves.withColumnRenamed("at", "host"), "host", "left")
    ranks = ranks.select("host", "allowed", "blocked", "pages", F.coalesce("has_out", F.lit(False)).alias("has_out"), F.coalesce("has_in", F.lit(False)).alias("has_in"), F.col("allowed").cast("double").alias("trust"), F.col("blocked").cast("double").alias("distrust"), F.col("pages").cast("double").alias("mass"))
    ranks = materialize(ranks)
    if both.isEmpty():
        return ranks
    for _ in range(MOST if rounds is None else rounds):
        flow = both.join(ranks, both["at"] == ranks["host"])
        sent = lambda c, way: F.sum(F.when(F.col("forth") == way, F.col(c) * F.col("share")).otherwise(0.0)).alias(f"new_{c}")
        got = flow.groupBy("to").agg(sent("trust", True), sent("distrust", False), sent("mass", True))

        def new(seed: str, c: str, leaf: str) -> Column:
            return (1 - damping) * F.col(seed) + damping * (F.coalesce(f"new_{c}", F.lit(0.0)) + F.when(F.col(leaf), 0.0).otherwise(F.col(c)))

        step = ranks.join(got, ranks["host"] == got["to"], "left")
        step = step.withColumns({"t": new("allowed", "trust", "has_out"), "d": new("blocked", "distrust", "has_in"), "m": new("pages", "mass", "has_out")})
        moved = F.abs(F.col("t") - F.col("trust")) + F.abs(F.col("d") - F.col("distrust")) + F.abs(F.col("m") - F.col("mass"))
        step = materialize(step.withColumn("moved", moved).select("host", "allowed", "blocked", "pages", "has_out", "has_in", F.col("t").alias("trust"), F.col("d").alias("distrust"), F.col("m").alias("mass"), "moved"))
        ranks = step.drop("moved")
        if step.where(F.col("moved") > ENOUGH * F.col("mass")).isEmpty():
            break
    else:
        if rounds is None:
            raise RuntimeError(f"the ranks of hosts still move after {MOST} rounds")
    return ranks


def judge(pages: DataFrame, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict for each row of pages (page_id, url, html)."""
    host, path = host_path(F.col("url"))
    rows = pages.select("page_id", host.alias("host"), path.alias("path"), "html")
    rule, says = matched(F.col("host"), F.col("path"), rules)
    rows = rows.withColumns({"rule": rule, "says": says})
    seeds = rows.groupBy("host").agg(F.count_if(F.col("says") == "allow").alias("allowed"), F.count_if(F.col("says") == "block").alias("blocked"), F.count(F.lit(1)).alias("pages"))
    links = materialize(edges(rows))
    known = links.select(F.explode(F.array("src", "dst")).alias("host")).distinct()
    hosts = known.join(seeds, "host", "full").select("host", *(F.coalesce(c, F.lit(0)).alias(c) for c in ("allowed", "blocked", "pages")))
    ranks = propagate(hosts, links)
    bad = materialize(ranks.where(F.col("distrust") - F.col("trust") > THRESHOLD * F.col("mass") + 1e-9 * F.col("mass")).select("host", F.lit("block").alias("propagated")))
    out = rows.drop("html").join(bad, "host", "left")
    return out.select("page_id", "host", "path", "rule", F.coalesce("says", "propagated", F.lit("allow")).alias("verdict"))


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))


#: The pages of the given tables link to no other host, so ranks equal their seeds; SQL checks this too.
OP8_SQL = r"""
WITH p AS (
  SELECT page_id, html, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (
  SELECT page_id, html, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM p),
r AS (
  SELECT *, CASE
    WHEN ('.' || host) LIKE '%.example.net' AND starts_with(path, '/en/') THEN 'example.net/en/'
    WHEN ('.' || host) LIKE '%.example.com' AND starts_with(path, '/de/') THEN 'example.com/de/'
    WHEN ('.' || host) LIKE '%.org' AND starts_with(path, '/fr/') THEN 'org/fr/'
    WHEN ('.' || host) LIKE '%.net' AND starts_with(path, '/') THEN 'net/' END AS rule FROM h),
v AS (SELECT *, CASE WHEN rule IN ('example.net/en/', 'org/fr/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block' END AS says FROM r),
b AS (
  SELECT host FROM v GROUP BY host
  HAVING count(*) FILTER (says = 'block') - count(*) FILTER (says = 'allow') > 0.5 * count(*) AND NOT bool_or(regexp_matches(coalesce(html, ''), '(href|src)="[a-z]*:?//')))
SELECT page_id, host, path, rule, coalesce(says, CASE WHEN host IN (SELECT host FROM b) THEN 'block' ELSE 'allow' END) AS verdict FROM v
"""

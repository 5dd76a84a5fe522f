"""URL rules by a sort-merge range join over reversed-host keys (DataFrame functions only).

A rule names a host and a path prefix; it fits that host and its subdomains.
The canonical key of (host, path) is the host's labels in reverse order, a
separator, and the path, so the URLs of one host that a rule fits form one
interval of keys.  A URL is looked up once per suffix of its host (`a.b.net`:
`net`, `net.b`, `net.b.a`), which turns "host and subdomains" into plain
intervals.  Rule intervals nest or are disjoint: sweeping rules and lookups in
key order, the rules open at a lookup are the last rule that began, and the
rules around it; those that have ended no longer prefix the key.

The sweep runs in key ranges cut at sampled keys; the rules still open at a
range's start are put there as carried-in rows.  A range with more than its
share of lookups is dealt over several sweeps, each with that range's rules.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import written

#: sorts below every character of hosts and paths, so that a host's own paths come before its subdomains
SEP = "\u0001"
RULES = "block net/, allow example.net/en/, block example.com/de/, allow org/fr/"


def rules_frame(spark: SparkSession, text: str = RULES) -> DataFrame:
    """Rules (rule, host, path, verdict) from a comma-separated list of `verdict host/path`."""
    rows = []
    for item in filter(None, (x.strip() for x in text.split(","))):
        verdict, rule = item.split(None, 1)
        host, slash, path = rule.partition("/")
        rows.append((rule, host.lower(), slash + path, verdict))
    return spark.createDataFrame(rows, "rule string, host string, path string, verdict string")


def host_of(url: Column) -> Column:
    """After the first :// up to / ? # or the end, A-Z lower-cased; empty if null or without ://."""
    host = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    """After the host up to ? # or the end."""
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def reversed_host(host: Column) -> Column:
    return F.array_join(F.reverse(F.split(host, r"\.")), ".")


def key_of(host: Column, path: Column) -> Column:
    return F.concat(reversed_host(host), F.lit(SEP), path)


def nested_rules(rules: DataFrame) -> DataFrame:
    """Each distinct rule key with the rules around it, longest first: array `open` of (key, rule, verdict).

    Two rules with one key: the smaller (rule, verdict) stays.  A rule's outer
    rules are found by joining its own prefixes with the keys, so work grows
    with the length of the rules.
    """
    keyed = rules.where(F.col("host").isNotNull() & F.col("path").isNotNull()).select(key_of(F.col("host"), F.col("path")).alias("key"), F.struct("rule", "verdict").alias("says"))
    keyed = keyed.groupBy("key").agg(F.min("says").alias("says")).select("key", "says.rule", "says.verdict")
    lengths = F.sequence(F.instr("key", SEP), F.char_length("key"))
    prefixes = keyed.select("key", F.explode(F.transform(lengths, lambda n: F.substring(F.col("key"), F.lit(1), n))).alias("outer"))
    entry = F.struct(F.char_length("outer").alias("length"), F.col("outer").alias("key"), F.col("rule"), F.col("verdict"))
    return prefixes.join(keyed.withColumnRenamed("key", "outer"), "outer").groupBy("key").agg(F.sort_array(F.collect_list(entry), asc=False).alias("open"))


def _bounds(keys: DataFrame, ranges: int, per_range: int) -> DataFrame:
    """One row: array `los` of fewer than `ranges` boundary keys, quantiles of a sample of about ranges * per_range keys."""
    n = keys.agg(F.count(F.lit(1)).alias("n"))
    draw = F.pmod(F.xxhash64("key", F.lit(29)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    sample = keys.join(F.broadcast(n)).where(draw * F.col("n") < ranges * per_range).select("key").distinct()
    cut = sample.select("key", F.ntile(ranges).over(Window.orderBy("key")).alias("t")).groupBy("t").agg(F.min("key").alias("lo"))
    return cut.agg(F.array_sort(F.collect_list("lo")).alias("los"))


def _range(key: Column, los: Column) -> Column:
    """Number of boundaries at or below the key."""
    mid = lambda s: ((s.lo + s.hi) / 2).cast("int")
    return F.aggregate(
        F.sequence(F.lit(1), F.lit(16)),
        F.struct(F.lit(0).alias("lo"), F.size(los).alias("hi")),
        lambda s, _: F.when(s.lo >= s.hi, s)
        .when(F.get(los, mid(s)) <= key, F.struct((mid(s) + 1).alias("lo"), s.hi.alias("hi")))
        .otherwise(F.struct(s.lo.alias("lo"), mid(s).alias("hi"))),
        lambda s: s.lo,
    )


def judge(pages: DataFrame, rules: DataFrame, default: str = "allow", ranges: int | None = None, per_range: int = 32) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages.

    The longest fitting rule decides (by characters of host and path; then the longer host);
    without one, rule is null and verdict the default.  Null or odd urls have
    empty host and path and fit no rule with a host.  Repeated rows stay
    repeated; an empty table, or no rules, is fine; other columns are left out.
    ranges: parts that the keys are swept in, by default one for each 500 000
    lookups, 128 to 16 384.
    """
    # Equal (page_id, url) rows have one answer: counted here, before any shuffle of text, and dealt out again at the end.
    urls = pages.groupBy("page_id", "url").agg(F.count(F.lit(1)).alias("copies"))
    urls = urls.select("page_id", "copies", F.xxhash64("url").alias("u"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    labels = F.split(reversed_host(F.col("host")), r"\.")
    suffix = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda n: F.array_join(F.slice(labels, 1, n), "."))
    probes = urls.select("page_id", "copies", "u", "host", "path", F.explode(suffix).alias("at")).withColumn("key", F.concat("at", F.lit(SEP), "path")).drop("at")
    probes = written(probes, "url-probes")
    ranges = ranges or min(16_384, max(128, probes.count() // 500_000))
    opens = nested_rules(rules)
    los = F.broadcast(_bounds(probes, ranges, per_range))
    found = probes.join(los).withColumn("range", _range(F.col("key"), F.col("los"))).drop("los")
    # ranges are a fixed number of rows; a range with over twice its share of lookups gets several sweeps
    load = found.groupBy("range").agg(F.count(F.lit(1)).alias("n"))
    sweeps = load.select("range", F.greatest(F.lit(1), F.ceil(F.col("n") * ranges / F.sum("n").over(Window.partitionBy()) / 2)).cast("int").alias("sweeps"))
    found = found.join(F.broadcast(sweeps), "range").withColumn("sweep", F.pmod(F.xxhash64("page_id", "u", "key"), F.col("sweeps")).cast("int")).drop("sweeps")
    # a rule begins in one range and is carried into the ranges its interval reaches
    last = F.size(F.filter(F.col("los"), lambda lo: (lo <= F.col("key")) | lo.startswith(F.col("key"))))
    starts = opens.join(los).withColumn("from", _range(F.col("key"), F.col("los")))
    starts = starts.withColumn("range", F.explode(F.sequence("from", last))).withColumn("key", F.when(F.col("range") > F.col("from"), F.get("los", F.col("range") - 1)).otherwise(F.col("key")))
    # of several rules carried to one boundary the innermost holds the others
    starts = starts.groupBy("range", "key").agg(F.max(F.struct(F.col("open")[0]["length"].alias("length"), F.col("open"))).alias("x")).select("range", "key", F.col("x.open").alias("open"))
    starts = starts.join(F.broadcast(sweeps), "range").withColumn("sweep", F.explode(F.sequence(F.lit(0), F.col("sweeps") - 1))).drop("sweeps")
    swept = found.withColumn("open", F.lit(None).cast(opens.schema["open"].dataType)).withColumn("kind", F.lit(1)).unionByName(starts.withColumn("kind", F.lit(0)), allowMissingColumns=True)
    order = Window.partitionBy("range", "sweep").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    stack = F.last("open", ignorenulls=True).over(order)
    live = F.get(F.filter(stack, lambda r: F.col("key").startswith(r["key"])), F.lit(0))
    hits = swept.withColumn("hit", live).where(F.col("kind") == 1)
    rank = F.when(F.col("hit").isNotNull(), F.struct(F.col("hit.length").alias("n"), F.instr("hit.key", SEP).alias("host"), F.col("hit.rule").alias("rule"), F.col("hit.verdict").alias("verdict")))
    best = hits.groupBy("page_id", "u", "host", "path").agg(F.max(rank).alias("best"), F.max("copies").alias("copies"))
    return best.select(
        "page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"),
        F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))).alias("copy"),
    ).drop("copy")


#: the four rules of the contract, written out: at most one of them fits beside `net/`
SQL = r"""
WITH h AS (
  SELECT page_id,
         CASE WHEN contains(url, '://') THEN translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
         CASE WHEN contains(url, '://') THEN regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM pages
), r AS (
  SELECT *, CASE
    WHEN ends_with('.' || host, '.example.net') AND starts_with(path, '/en/') THEN 'example.net/en/'
    WHEN ends_with('.' || host, '.example.com') AND starts_with(path, '/de/') THEN 'example.com/de/'
    WHEN ends_with('.' || host, '.org') AND starts_with(path, '/fr/') THEN 'org/fr/'
    WHEN ends_with('.' || host, '.net') AND starts_with(path, '/') THEN 'net/' END AS rule
  FROM h
)
SELECT page_id, host, path, rule,
       CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block' ELSE 'allow' END AS verdict
FROM r
"""

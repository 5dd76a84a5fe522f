"""Scalar, array, map, struct and JSON functions on the given tables, each with a SQL twin."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..catalogue import Catalogue, Tables
from ..sort.records import key_prefix, md5_key

C = Catalogue()


@C.add("fn_string", "SELECT p_partkey, substr(p_name, 1, 3) AS head, p_brand || '/' || p_type AS both, upper(p_name) AS up, lower(p_type) AS low, trim('  ' || p_brand || ' ') AS trimmed, lpad(CAST(p_size AS VARCHAR), 4, '0') AS padded, length(p_name) AS n, replace(p_name, 'a', 'A') AS swapped, reverse(p_brand) AS back, instr(p_name, 'e') AS at FROM part")
def _(spark, d):
    return Tables(spark, d).part.select(
        "p_partkey", F.substring("p_name", 1, 3).alias("head"), F.concat_ws("/", "p_brand", "p_type").alias("both"), F.upper("p_name").alias("up"), F.lower("p_type").alias("low"),
        F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))).alias("trimmed"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"), F.length("p_name").alias("n"),
        F.replace("p_name", F.lit("a"), F.lit("A")).alias("swapped"), F.reverse("p_brand").alias("back"), F.instr("p_name", "e").alias("at"),
    )


@C.add("fn_regex", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS masked, string_split(url, '/')[3] AS third FROM pages")
def _(spark, d):
    return Tables(spark, d).pages.select("page_id", F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("masked"), F.split("url", "/")[2].alias("third"))


@C.add("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(day(o_orderdate) AS INTEGER) AS dd, CAST(date_diff('day', TIMESTAMP '1992-01-01', o_orderdate) AS INTEGER) AS since, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first, strftime(last_day(o_orderdate), '%Y-%m-%d') AS last, CAST(epoch(o_orderdate) AS BIGINT) AS secs FROM orders")
def _(spark, d):
    o = F.col("o_orderdate")
    return Tables(spark, d).orders.select(
        "o_orderkey", F.year(o).alias("y"), F.month(o).alias("m"), F.dayofmonth(o).alias("dd"), F.datediff(o, F.lit("1992-01-01").cast("date")).alias("since"),
        F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("first"), F.date_format(F.last_day(o), "yyyy-MM-dd").alias("last"), F.unix_seconds(o.cast("timestamp")).alias("secs"),
    )


@C.add("fn_interval", "SELECT event_id, epoch_us(ts + INTERVAL 90 MINUTE) - epoch_us(ts - INTERVAL 2 DAY) AS span, strftime(ts + INTERVAL 1 MONTH, '%Y-%m') AS later FROM events")
def _(spark, d):
    ts = F.col("ts").cast("timestamp")
    span = F.unix_micros(ts + F.expr("INTERVAL 90 MINUTE")) - F.unix_micros(ts - F.expr("INTERVAL 2 DAY"))
    return Tables(spark, d).events.select("event_id", span.alias("span"), F.date_format(F.col("ts") + F.expr("INTERVAL 1 MONTH"), "yyyy-MM").alias("later"))


@C.add("fn_math", "SELECT o_orderkey, o_orderkey % 7 AS m, o_orderkey // 7 AS q, abs(o_orderkey - 5000) AS a, round(o_totalprice / 7, 2) AS r, CAST(ceil(o_totalprice) AS BIGINT) AS c, CAST(floor(o_totalprice) AS BIGINT) AS f, round(pow(o_orderkey, 0.5), 6) AS p, round(sqrt(o_totalprice), 6) AS s, round(log2(o_totalprice), 6) AS l, greatest(o_orderkey, o_custkey) AS g, least(o_orderkey, o_custkey) AS k FROM orders")
def _(spark, d):
    return Tables(spark, d).orders.select(
        "o_orderkey", (F.col("o_orderkey") % 7).alias("m"), F.expr("o_orderkey div 7").alias("q"), F.abs(F.col("o_orderkey") - 5000).alias("a"), F.round(F.col("o_totalprice") / 7, 2).alias("r"),
        F.ceil("o_totalprice").alias("c"), F.floor("o_totalprice").alias("f"), F.round(F.pow("o_orderkey", F.lit(0.5)), 6).alias("p"), F.round(F.sqrt("o_totalprice"), 6).alias("s"),
        F.round(F.log2("o_totalprice"), 6).alias("l"), F.greatest("o_orderkey", "o_custkey").alias("g"), F.least("o_orderkey", "o_custkey").alias("k"),
    )


@C.add("fn_decimal", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS VARCHAR) AS total, CAST(CAST(max(CAST(l_extendedprice AS DECIMAL(18, 2))) * 2 AS DECIMAL(20, 2)) AS VARCHAR) AS twice FROM lineitem GROUP BY 1")
def _(spark, d):
    price = F.col("l_extendedprice").cast("decimal(18,2)")
    return Tables(spark, d).lineitem.groupBy("l_returnflag").agg(F.sum(price).cast("string").alias("total"), (F.max(price) * 2).cast("decimal(20,2)").cast("string").alias("twice"))


@C.add("fn_cond", "SELECT event_id, coalesce(nullif(user_id % 4, 0), -1) AS k, CASE WHEN value > 50 THEN 'big' ELSE 'small' END AS size, CASE event_type WHEN 'click' THEN 1 WHEN 'view' THEN 2 ELSE 0 END AS code FROM events")
def _(spark, d):
    t = F.col("event_type")
    k = F.coalesce(F.nullif(F.col("user_id") % 4, F.lit(0).cast("long")), F.lit(-1).cast("long"))
    return Tables(spark, d).events.select("event_id", k.alias("k"), F.expr("if(value > 50, 'big', 'small')").alias("size"), F.when(t == "click", 1).when(t == "view", 2).otherwise(0).alias("code"))


LISTS = "lists AS (SELECT l_orderkey AS k, list_sort(list(l_suppkey)) AS a, list_sort(list(l_partkey % 100)) AS b FROM lineitem GROUP BY 1)"


def lists(spark, d):
    """Supplier keys and part keys modulo 100 of each order, as sorted arrays."""
    return Tables(spark, d).lineitem.groupBy(F.col("l_orderkey").alias("k")).agg(F.array_sort(F.collect_list("l_suppkey")).alias("a"), F.array_sort(F.collect_list(F.col("l_partkey") % 100)).alias("b"))


def text(c):
    return F.array_join(F.transform(c, lambda x: x.cast("string")), ",")


@C.add("fn_array", f"WITH {LISTS} SELECT k, len(a) AS n, a[1] AS first, array_to_string(list_sort(list_distinct(a)), ',') AS uniq, array_to_string(list_sort(list_distinct(list_concat(a, b))), ',') AS u, array_to_string(list_sort(list_intersect(a, b)), ',') AS i, array_to_string(a[1:2], ',') AS head, coalesce(list_position(a, a[1]), 0) AS at FROM lists")
def _(spark, d):
    return lists(spark, d).select(
        "k", F.size("a").cast("long").alias("n"), F.element_at("a", 1).alias("first"), text(F.array_sort(F.array_distinct("a"))).alias("uniq"), text(F.array_sort(F.array_union("a", "b"))).alias("u"),
        text(F.array_sort(F.array_intersect("a", "b"))).alias("i"), text(F.slice("a", 1, 2)).alias("head"), F.array_position("a", F.element_at("a", 1)).cast("int").alias("at"),
    )


@C.add("fn_higher_order", f"WITH {LISTS} SELECT k, array_to_string(list_transform(a, lambda x: x * 2), ',') AS twice, array_to_string(list_filter(a, lambda x: x % 2 = 0), ',') AS even, len(list_filter(a, lambda x: x > 90)) > 0 AS some, len(list_filter(a, lambda x: x <= 0)) = 0 AS every, CAST(list_sum(a) AS BIGINT) AS total FROM lists")
def _(spark, d):
    return lists(spark, d).select(
        "k", text(F.transform("a", lambda x: x * 2)).alias("twice"), text(F.filter("a", lambda x: x % 2 == 0)).alias("even"), F.exists("a", lambda x: x > 90).alias("some"),
        F.forall("a", lambda x: x > 0).alias("every"), F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"),
    )


@C.add("fn_zip", f"WITH {LISTS} SELECT k, array_to_string(list_transform(list_zip(a, b), lambda z: z[1] + z[2]), ',') AS sums, array_to_string(range(1, len(a) + 1), ',') AS nums FROM lists")
def _(spark, d):
    return lists(spark, d).select("k", text(F.zip_with("a", "b", lambda x, y: x + y)).alias("sums"), text(F.sequence(F.lit(1), F.size("a"))).alias("nums"))


@C.add("fn_explode", f"WITH {LISTS} SELECT k, unnest(a) AS x FROM lists")
def _(spark, d):
    return lists(spark, d).select("k", F.explode("a").alias("x"))


@C.add("fn_posexplode", f"WITH {LISTS} SELECT k, CAST(unnest(range(len(a))) AS INTEGER) AS at, unnest(a) AS x FROM lists")
def _(spark, d):
    return lists(spark, d).select("k", F.posexplode("a").alias("at", "x"))


@C.add("fn_inline", f"WITH {LISTS} SELECT k, unnest(a) AS x, unnest(b) AS y FROM lists")
def _(spark, d):
    return lists(spark, d).select("k", F.inline(F.arrays_zip("a", "b"))).select("k", F.col("a").alias("x"), F.col("b").alias("y"))


@C.add("fn_explode_outer", f"WITH {LISTS}, e AS (SELECT k, list_filter(a, lambda x: x % 7 = 0) AS c FROM lists) SELECT k, unnest(CASE WHEN len(c) = 0 THEN [NULL] ELSE c END) AS x FROM e")
def _(spark, d):
    return lists(spark, d).select("k", F.explode_outer(F.filter("a", lambda x: x % 7 == 0)).alias("x"))


@C.add("fn_map", "SELECT o_custkey, string_agg(o_orderstatus || '=' || n, ',' ORDER BY o_orderstatus) AS shown, max(CASE WHEN o_orderstatus = 'F' THEN n END) AS f FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1")
def _(spark, d):
    n = Tables(spark, d).orders.groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    shown = F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at("m", k).cast("string"))), ",")
    return m.select("o_custkey", shown.alias("shown"), F.try_element_at("m", F.lit("F")).alias("f"))


@C.add("fn_struct", "SELECT o_custkey, min(o_orderkey) FILTER (WHERE rn = 1) AS best FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey) AS rn FROM orders) GROUP BY 1")
def _(spark, d):
    # structs compare field by field
    return Tables(spark, d).orders.groupBy("o_custkey").agg(F.min(F.struct("o_orderpriority", "o_orderkey")).alias("s")).select("o_custkey", F.col("s.o_orderkey").alias("best"))


@C.add("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def _(spark, d):
    one, two = F.get_json_object("props", "$.k").cast("int"), F.from_json("props", "k int")["k"]
    return Tables(spark, d).events.select("event_id", F.when(one.eqNullSafe(two), two).alias("k"))


@C.add("fn_to_json", """SELECT event_id, '{"user_id":' || user_id || ',"event_type":"' || event_type || '"}' AS j FROM events""")
def _(spark, d):
    return Tables(spark, d).events.select("event_id", F.to_json(F.struct("user_id", "event_type")).alias("j"))


@C.add("fn_hash_portable", "SELECT CAST(('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8)) AS BIGINT) % 16 AS bucket, count(*) AS n, min(substr(sha256(CAST(o_orderkey AS VARCHAR)), 1, 8)) AS least FROM orders GROUP BY 1")
def _(spark, d):
    ident = F.col("o_orderkey").cast("string")
    bucket = F.conv(F.substring(F.md5(ident), 1, 8), 16, 10).cast("long") % 16
    return Tables(spark, d).orders.groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n"), F.min(F.substring(F.sha2(ident, 256), 1, 8)).alias("least"))


@C.add("fn_key_prefix", "SELECT o_orderkey, CAST(('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8)) AS BIGINT) AS prefix, true AS same_order FROM orders")
def _(spark, d):
    o = Tables(spark, d).orders.select("o_orderkey", md5_key(F.col("o_orderkey")).alias("key"))
    w = Window.partitionBy(F.substring("key", 1, 2)).orderBy("key")
    before = F.coalesce(F.lag(key_prefix(F.col("key"))).over(w), F.lit(0).cast("long"))
    return o.select("o_orderkey", key_prefix(F.col("key")).alias("prefix"), (before <= key_prefix(F.col("key"))).alias("same_order"))


@C.add("fn_vector_dot", "SELECT vec_id, round(list_inner_product(list_transform(embedding, lambda x: CAST(x AS DOUBLE)), list_transform(embedding, lambda x: CAST(x AS DOUBLE))), 4) AS norm2 FROM embeddings")
def _(spark, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    dot = F.aggregate(F.zip_with(e, e, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return Tables(spark, d).embeddings.select("vec_id", F.round(dot, 4).alias("norm2"))


@C.add("fn_text_tokens", "SELECT lang, CAST(sum(len(list_filter(string_split_regex(text, '[ \\n]+'), lambda w: w <> ''))) AS BIGINT) AS words FROM documents GROUP BY 1")
def _(spark, d):
    return Tables(spark, d).documents.groupBy("lang").agg(F.sum(F.size(F.filter(F.split("text", "[ \\n]+"), lambda w: w != ""))).alias("words"))


@C.add("fn_conversation", "SELECT conv_id, count(*) FILTER (WHERE role = 'user') AS asked, arg_max(role, turn) AS last_role FROM conversations GROUP BY 1")
def _(spark, d):
    return Tables(spark, d).conversations.groupBy("conv_id").agg(F.count_if(F.col("role") == "user").alias("asked"), F.max_by("role", "turn").alias("last_role"))


@C.add("fn_label_join", "SELECT lang, count(*) AS n, CAST(sum(quality) AS BIGINT) AS good, CAST(sum(toxic) AS BIGINT) AS toxic FROM labels JOIN documents USING (doc_id) GROUP BY 1")
def _(spark, d):
    t = Tables(spark, d)
    return t.labels.join(t.documents.select("doc_id", "lang"), "doc_id").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"))

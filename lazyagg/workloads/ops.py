"""The relational operators around the methods: each a query with its SQL beside it."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.hashing import k32
from ..sources.tables import table, views
from .words import tokens

QUERIES, ORACLES = {}, {}


def op(sql: str):
    def keep(f):
        QUERIES[f.__name__], ORACLES[f.__name__] = f, sql
        return f

    return keep


def t(spark, sf, name):
    return table(spark, sf, name)


def _cents():
    return F.round(F.col("l_extendedprice") * 100).cast("bigint")


C = "round(l_extendedprice * 100)::BIGINT"


@op("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_returnflag = 'N'")
def scan_project(spark, sf):
    return t(spark, sf, "lineitem").where((F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz")) & (F.col("l_returnflag") == "N")).select("l_orderkey", "l_quantity")


@op("SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity > 30 THEN 'large' WHEN l_quantity BETWEEN 10 AND 30 THEN 'mid' ELSE 'small' END AS size FROM lineitem WHERE l_linestatus IN ('O', 'F') AND l_discount BETWEEN 0.02 AND 0.07 AND l_returnflag NOT LIKE 'X%'")
def filter_project(spark, sf):
    size = F.when(F.col("l_quantity") > 30, "large").when(F.col("l_quantity").between(10, 30), "mid").otherwise("small").alias("size")
    return t(spark, sf, "lineitem").where(F.col("l_linestatus").isin("O", "F") & F.col("l_discount").between(0.02, 0.07) & ~F.col("l_returnflag").like("X%")).select("l_orderkey", "l_linenumber", size)


JOIN = "SELECT n_name, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"


def _join(spark, sf, hint):
    o, c, n = t(spark, sf, "orders"), t(spark, sf, "customer"), t(spark, sf, "nation")
    c = c.hint(hint) if hint else c
    j = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name").agg(F.count(F.lit(1)).alias("orders"))


@op(JOIN)
def join_star(spark, sf):
    return _join(spark, sf, None)


@op(JOIN)
def join_smj(spark, sf):
    return _join(spark, sf, "merge")


@op(JOIN)
def join_shuffled_hash(spark, sf):
    return _join(spark, sf, "shuffle_hash")


@op("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def docs_unlabelled(spark, sf):
    return t(spark, sf, "documents").select("doc_id").join(t(spark, sf, "labels").select("doc_id"), "doc_id", "left_anti")


@op("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def docs_with_labels(spark, sf):
    return t(spark, sf, "documents").select("doc_id").join(t(spark, sf, "labels").select("doc_id"), "doc_id", "left_semi")


@op("SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def join_left(spark, sf):
    return t(spark, sf, "documents").select("doc_id").join(t(spark, sf, "labels").select("doc_id", "quality"), "doc_id", "left")


@op("SELECT coalesce(a.k, b.k) AS k, a.n AS docs, b.n AS turns FROM (SELECT doc_id % 97 AS k, count(*) AS n FROM documents GROUP BY 1) a FULL JOIN (SELECT conv_id % 131 AS k, count(*) AS n FROM conversations GROUP BY 1) b ON a.k = b.k")
def join_full(spark, sf):
    a = t(spark, sf, "documents").groupBy((F.col("doc_id") % 97).alias("k")).agg(F.count(F.lit(1)).alias("docs"))
    b = t(spark, sf, "conversations").groupBy((F.col("conv_id") % 131).alias("k")).agg(F.count(F.lit(1)).alias("turns"))
    return a.join(b, "k", "full").select("k", "docs", "turns")


@op("SELECT r.range_id, count(*) AS words FROM (SELECT DISTINCT word, ('0x' || substr(md5(word), 1, 8))::BIGINT AS h FROM (SELECT unnest(string_split_regex(lower(text), '[^\\p{L}\\p{N}]+')) AS word FROM documents) WHERE word <> '') JOIN (SELECT i AS range_id, i * 268435456 AS lo, (i + 1) * 268435456 AS hi FROM range(16) q(i)) r ON h >= lo AND h < hi GROUP BY 1")
def hash_range_join(spark, sf):
    """A range join through the slice that both sides can compute, so it is an equi-join with the bounds checked after."""
    words = tokens(t(spark, sf, "documents")).distinct().withColumn("h", k32(F.col("word"))).withColumn("slot", F.shiftright("h", 28))
    catalog = spark.range(16).select(F.col("id").alias("range_id"), (F.col("id") * 268435456).alias("lo"), ((F.col("id") + 1) * 268435456).alias("hi"))
    cat = catalog.withColumn("slot", F.shiftright("lo", 28))
    return words.join(F.broadcast(cat), "slot").where("h >= lo and h < hi").groupBy("range_id").agg(F.count(F.lit(1)).alias("words"))


@op("SELECT p.event_id, max(e.event_id) AS before FROM events p LEFT JOIN events e ON p.user_id = e.user_id AND e.event_type <> 'purchase' AND e.event_id < p.event_id WHERE p.event_type = 'purchase' GROUP BY 1")
def asof_event(spark, sf):
    """The last other event before each purchase of a user: one window, one shuffle, no join."""
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = t(spark, sf, "events").select("event_id", "user_id", "event_type")
    last = F.last(F.when(F.col("event_type") != "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("before", last).where("event_type = 'purchase'").select("event_id", "before")


@op("SELECT a.event_id, count(b.event_id) AS near FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY 1")
def interval_events(spark, sf):
    """Events of the same user within the next hour: a range frame over milliseconds instead of a join."""
    ms = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(1, 3_600_000_000)
    return t(spark, sf, "events").select("event_id", "user_id", ms.alias("us")).select("event_id", F.count(F.lit(1)).over(w).alias("near"))


@op(f"SELECT l_suppkey, count(*) AS n, sum({C})::BIGINT AS cents FROM lineitem GROUP BY 1")
def agg_partial_final(spark, sf):
    return t(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.sum(_cents()).alias("cents"))


@op("SELECT l_returnflag, count(DISTINCT l_suppkey) AS supps, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def agg_distinct(spark, sf):
    return t(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("supps"), F.countDistinct("l_partkey").alias("parts"))


@op("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus)::BIGINT AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, sf):
    return t(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("bigint").alias("g"))


@op("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark, sf):
    return t(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def agg_grouping_sets(spark, sf):
    return t(spark, sf, "documents").groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def agg_pivot(spark, sf):
    p = t(spark, sf, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return p.select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@op("SELECT user_id, bool_or(event_type = 'purchase') AS bought, bit_xor(event_id) AS mix, arg_max(event_type, event_id) AS last_type FROM events GROUP BY 1")
def agg_mixed(spark, sf):
    return t(spark, sf, "events").groupBy("user_id").agg(F.bool_or(F.col("event_type") == "purchase").alias("bought"), F.bit_xor("event_id").alias("mix"), F.max_by("event_type", "event_id").alias("last_type"))


@op("SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def win_rank(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    r = lambda f: f.over(w).cast("bigint")
    return t(spark, sf, "customer").select("c_custkey", r(F.rank()).alias("r"), r(F.dense_rank()).alias("d"), r(F.ntile(4)).alias("q"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c"))


@op("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS nth, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS prev, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS next FROM orders")
def win_running(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return t(spark, sf, "orders").select("o_orderkey", F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("nth"), F.lag("o_orderkey").over(w).alias("prev"), F.lead("o_orderkey").over(w).alias("next"))


@op("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n, first_value(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS first FROM events")
def win_range(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return t(spark, sf, "events").select("event_id", F.count(F.lit(1)).over(w.rangeBetween(-500, 0)).alias("n"), F.first("event_id").over(w).alias("first"))


@op("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
def sort_limit_offset(spark, sf):
    return t(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20).select("o_orderkey")


@op("SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def topk_per_group(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return t(spark, sf, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "c_custkey")


W = r"(SELECT word FROM (SELECT unnest(string_split_regex(lower(text), '[^\p{L}\p{N}]+')) AS word FROM %s) WHERE word <> '')"


def _two(spark, sf):
    return tokens(t(spark, sf, "documents")), tokens(t(spark, sf, "benchmark"))


@op(f"{W % 'documents'} INTERSECT {W % 'benchmark'}")
def set_intersect(spark, sf):
    a, b = _two(spark, sf)
    return a.intersect(b)


@op(f"{W % 'benchmark'} EXCEPT {W % 'documents'}")
def set_except(spark, sf):
    a, b = _two(spark, sf)
    return b.subtract(a)


@op(f"{W % 'benchmark'} INTERSECT ALL {W % 'conversations'}")
def set_intersect_all(spark, sf):
    return _two(spark, sf)[1].intersectAll(tokens(t(spark, sf, "conversations")))


@op(f"{W % 'benchmark'} EXCEPT ALL {W % 'conversations'}")
def set_except_all(spark, sf):
    return _two(spark, sf)[1].exceptAll(tokens(t(spark, sf, "conversations")))


@op("SELECT c_custkey AS k, c_name AS name FROM customer UNION ALL SELECT s_suppkey, s_name FROM supplier")
def set_union(spark, sf):
    a = t(spark, sf, "customer").select(F.col("c_custkey").alias("k"), F.col("c_name").alias("name"))
    return a.unionByName(t(spark, sf, "supplier").select(F.col("s_name").alias("name"), F.col("s_suppkey").alias("k")))


@op("SELECT p_partkey, upper(substr(p_name, 1, 8)) AS head, length(p_name) AS n, strlen(p_name) AS bytes, replace(p_brand, '#', '-') AS brand, levenshtein(p_brand, 'Brand#11') AS d, concat_ws('/', p_brand, p_type) AS path FROM part")
def string_functions(spark, sf):
    return t(spark, sf, "part").select(
        "p_partkey", F.upper(F.substring("p_name", 1, 8)).alias("head"), F.length("p_name").cast("bigint").alias("n"), F.octet_length("p_name").cast("bigint").alias("bytes"),
        F.regexp_replace("p_brand", "#", "-").alias("brand"), F.levenshtein("p_brand", F.lit("Brand#11")).cast("bigint").alias("d"), F.concat_ws("/", "p_brand", "p_type").alias("path"),
    )


@op("SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events GROUP BY 1")
def events_daily(spark, sf):
    return t(spark, sf, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count(F.lit(1)).alias("n"))


@op("SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*) AS n FROM orders GROUP BY ALL")
def orders_by_month(spark, sf):
    return t(spark, sf, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"))


@op("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2, len(list_filter(embedding, lambda x: x >= 0)) AS positive FROM embeddings")
def array_functions(spark, sf):
    e = F.col("embedding")
    return t(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("norm2"), F.size(F.filter(e, lambda x: x >= 0)).cast("bigint").alias("positive"))


@op("SELECT (props->>'k')::BIGINT AS k, to_json({'k': (props->>'k')::BIGINT, 'u': user_id})::VARCHAR AS j FROM events")
def json_functions(spark, sf):
    k = F.from_json("props", "k bigint")["k"]
    return t(spark, sf, "events").select(k.alias("k"), F.to_json(F.struct(k.alias("k"), F.col("user_id").alias("u"))).alias("j"))


@op("SELECT source, string_agg(lang || ':' || n, ',' ORDER BY lang) AS m FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY ALL) GROUP BY source")
def map_functions(spark, sf):
    """A map from language to count for each source, filtered and read back as text."""
    per = t(spark, sf, "documents").groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n"))
    m = per.groupBy("source").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("lang", "n")))).alias("m"))
    m = m.select("source", F.map_zip_with("m", "m", lambda k, a, b: F.greatest(a, b)).alias("m"))
    return m.select("source", F.array_join(F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit(":"), e["value"].cast("string"))), ",").alias("m"))


@op("SELECT o_custkey, count(*) AS n FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45) GROUP BY 1")
def sql_exists(spark, sf):
    views(spark, sf, "orders", "lineitem")
    return spark.sql("SELECT o_custkey, count(*) AS n FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45) GROUP BY o_custkey")


@op("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer d WHERE d.c_nationkey = c.c_nationkey) + 1e-6")
def sql_scalar(spark, sf):
    views(spark, sf, "customer")
    return spark.sql("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer d WHERE d.c_nationkey = c.c_nationkey) + 1e-6")


@op("WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 5) SELECT c_mktsegment, count(*) AS customers FROM big JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def sql_cte(spark, sf):
    views(spark, sf, "orders", "customer")
    return spark.sql("WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 5) SELECT c_mktsegment, count(*) AS customers FROM big JOIN customer ON o_custkey = c_custkey GROUP BY 1")


@op(r"SELECT gram, count(*) AS n FROM (SELECT unnest(list_transform(range(1, len(w)), lambda i: array_to_string(w[i:i + 1], ' '))) AS gram FROM (SELECT list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM benchmark)) GROUP BY gram")
def udtf_ngrams(spark, sf):
    from ..functions.tables import register

    register(spark)
    views(spark, sf, "benchmark")
    return spark.sql("SELECT gram, count(*) AS n FROM benchmark, LATERAL ngrams(text, 2) GROUP BY gram")


@op("SELECT 'gen' AS source, 500 AS keys, 10::BIGINT AS least, 10::BIGINT AS most")
def gen_native(spark, sf):
    from ..sources.generator import synthetic_native

    n = synthetic_native(spark, 500, 10).groupBy("key").agg(F.sum("n").alias("n"))
    return n.agg(F.lit("gen").alias("source"), F.count(F.lit(1)).cast("int").alias("keys"), F.min("n").alias("least"), F.max("n").alias("most"))


@op("SELECT * FROM (VALUES ('fixed', 300, 10::BIGINT, 10::BIGINT), ('uniform', 300, 10::BIGINT, 10::BIGINT), ('binomial', 300, 10::BIGINT, 10::BIGINT), ('zipf', 300, 10::BIGINT, 10::BIGINT)) t(dist, keys, least, most)")
def gen_source(spark, sf):
    from ..sources.generator import synthetic_states

    out = None
    for d in ("fixed", "uniform", "binomial", "zipf"):
        n = synthetic_states(spark, unique_keys=300, repeats=10, dist=d).groupBy("key").agg(F.sum("n").alias("n"))
        got = n.agg(F.lit(d).alias("dist"), F.count(F.lit(1)).cast("int").alias("keys"), F.min("n").alias("least"), F.max("n").alias("most"))
        out = got if out is None else out.union(got)
    return out

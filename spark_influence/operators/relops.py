"""Relational queries around the methods: joins, aggregates, windows, functions and Python extension points on the tables."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources import edge_list, graphs
from ..sources.storage import materialise, shared_dir, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def same(name: str, sql: str, tables: str, duck: str | None = None):
    """A query whose text both engines understand, or with DuckDB text of its own."""
    def run(spark: SparkSession, d: str) -> DataFrame:
        text = sql
        for t in tables.split():
            view = f"{t}_{abs(hash(d)) % 10**8}"
            table(spark, d, t).createOrReplaceTempView(view)
            text = text.replace("{" + t + "}", view)
        return spark.sql(text)

    twin = duck or sql
    for t in tables.split():
        twin = twin.replace("{" + t + "}", t)
    query(name, twin)(run)


# sources
@query("scan_pruned", "SELECT l_partkey, l_quantity FROM lineitem WHERE l_quantity >= 45")
def scan_pruned(spark, d):
    return table(spark, d, "lineitem").where("l_quantity >= 45").select("l_partkey", "l_quantity")


@query("links_of_pages", "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages")
def links_of_pages(spark, d):
    return graphs.links(table(spark, d, "pages"))


for _kind in ("csv", "json", "orc", "parquet"):
    @query(f"round_trip_{_kind}", "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice FROM orders")
    def round_trip(spark, d, kind=_kind):
        t = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice")
        return edge_list.round_trip(t, f"{shared_dir(spark)}/trip-{kind}-{abs(hash(d))}", kind)


@query("sample_ids", "SELECT range AS sid FROM range(100, 700)")
def sample_ids(spark, d):
    return spark.range(100, 700, 1, 8).withColumnRenamed("id", "sid")


@query("partitioned_sink", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'")
def partitioned_sink(spark, d):
    """Written by status and read back through one partition alone."""
    path = f"{shared_dir(spark)}/by-status-{abs(hash(d))}"
    table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus").write.mode("overwrite").partitionBy("o_orderstatus").parquet(path)
    return spark.read.parquet(path).where("o_orderstatus = 'F'")


@query("sorted_partitions", "SELECT o_custkey, min(o_orderkey) AS first_order, count(*) AS orders FROM orders GROUP BY o_custkey")
def sorted_partitions(spark, d):
    """Partitions sorted by customer and order, folded run by run; a run that goes on in the next batch is carried over."""
    orders = table(spark, d, "orders").select("o_custkey", "o_orderkey").where("o_custkey is not null")

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, held = ["o_custkey", "first_order", "orders"], None
        for b in batches:
            if not b.num_rows:
                continue
            who, key = b.column(0).to_numpy(), b.column(1).to_numpy()
            start = np.concatenate([[0], np.flatnonzero(who[1:] != who[:-1]) + 1])
            runs = [list(x) for x in zip(who[start].tolist(), key[start].tolist(), np.diff([*start, len(who)]).tolist())]
            if held is not None:
                if held[0] == runs[0][0]:
                    runs[0] = [held[0], held[1], held[2] + runs[0][2]]
                else:
                    runs.insert(0, held)
            held = runs.pop()
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in runs], pa.int64()) for i in range(3)], names)
        if held is not None:
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in held], names)

    return orders.repartition("o_custkey").sortWithinPartitions("o_custkey", "o_orderkey").mapInArrow(fold, "o_custkey long, first_order long, orders long")


# projection and filter
same("computed_columns", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net, CASE WHEN l_quantity > 25 THEN 'large' ELSE 'small' END AS class FROM {lineitem}", "lineitem")
same("predicates", "SELECT p_partkey, p_brand FROM {part} WHERE p_size IN (1, 5, 10) AND p_name LIKE '%a%' AND NOT (p_retailprice IS NULL) AND p_brand IS NOT DISTINCT FROM p_brand", "part")
# joins
same("join_broadcast", "SELECT /*+ BROADCAST(n) */ c_custkey, n_name FROM {customer} JOIN {nation} n ON c_nationkey = n_nationkey", "customer nation", "SELECT c_custkey, n_name FROM customer JOIN nation n ON c_nationkey = n_nationkey")
same("join_merge", "SELECT /*+ MERGE(o) */ l_orderkey, l_partkey, o_custkey FROM {lineitem} JOIN {orders} o ON l_orderkey = o_orderkey", "lineitem orders", "SELECT l_orderkey, l_partkey, o_custkey FROM lineitem JOIN orders o ON l_orderkey = o_orderkey")
same("join_shuffle_hash", "SELECT /*+ SHUFFLE_HASH(s) */ l_orderkey, s_name FROM {lineitem} JOIN {supplier} s ON l_suppkey = s_suppkey", "lineitem supplier", "SELECT l_orderkey, s_name FROM lineitem JOIN supplier s ON l_suppkey = s_suppkey")
same("join_anti", "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 300000)", "customer orders")
same("join_semi", "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 300000)", "customer orders")
same("join_full_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS ordered, b.n AS supplied FROM (SELECT c_nationkey AS k, count(*) AS n FROM {customer} WHERE c_acctbal > 5000 GROUP BY c_nationkey) a FULL OUTER JOIN (SELECT s_nationkey AS k, count(*) AS n FROM {supplier} GROUP BY s_nationkey) b ON a.k = b.k", "customer supplier")
same("join_left_right", "SELECT n_name, count(s_suppkey) AS suppliers FROM {supplier} RIGHT JOIN {nation} ON s_nationkey = n_nationkey GROUP BY n_name", "supplier nation")
same("join_theta", "SELECT a.r_name AS low, b.r_name AS high FROM {region} a JOIN {region} b ON a.r_regionkey < b.r_regionkey", "region")
same("join_cross", "SELECT r_name, n_name FROM {region} CROSS JOIN {nation}", "region nation")
same("join_self", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM {nation} a JOIN {nation} b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", "nation")


@query("join_as_of", "SELECT event_id, (SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'purchase' AND (b.ts < a.ts OR (b.ts = a.ts AND b.event_id < a.event_id)) AND b.ts = (SELECT max(c.ts) FROM events c WHERE c.user_id = a.user_id AND c.event_type = 'purchase' AND (c.ts < a.ts OR (c.ts = a.ts AND c.event_id < a.event_id)))) AS last_purchase FROM events a WHERE event_type = 'click'")
def join_as_of(spark, d):
    """The last purchase of the user before each click, by one sorted pass a user instead of a join."""
    e = table(spark, d, "events").select("event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.select("event_id", "event_type", last.alias("last_purchase")).where("event_type = 'click'").drop("event_type")


@query("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.event_type = 'purchase' AND b.event_type = 'click' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def join_interval(spark, d):
    """Clicks in the ten minutes after a purchase: an equi-join on time buckets, each click in its own and the one before."""
    e = table(spark, d, "events").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), "event_type")
    ten = 600_000_000
    a = e.where("event_type = 'purchase'").select(F.col("event_id").alias("a"), F.col("t").alias("ta"), F.floor(F.col("t") / ten).alias("bucket"))
    b = e.where("event_type = 'click'").select(F.col("event_id").alias("b"), F.col("t").alias("tb"), F.floor(F.col("t") / ten).alias("own"))
    b = b.select("b", "tb", F.explode(F.array("own", F.col("own") - 1)).alias("bucket"))
    return a.join(b, "bucket").where((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + ten)).select("a", "b")


@query("join_salted", "SELECT l_returnflag, count(*) AS n FROM lineitem JOIN (SELECT DISTINCT l_returnflag AS f FROM lineitem) ON l_returnflag = f GROUP BY 1")
def join_salted(spark, d):
    """A hub key spread over eight salts; the small side is copied once a salt."""
    items = table(spark, d, "lineitem").select("l_returnflag", F.pmod(F.xxhash64("l_orderkey", "l_partkey"), F.lit(8)).alias("salt"))
    keys = table(spark, d, "lineitem").select(F.col("l_returnflag").alias("f")).distinct().withColumn("salt2", F.explode(F.sequence(F.lit(0), F.lit(7))))
    return items.join(keys, (F.col("l_returnflag") == F.col("f")) & (F.col("salt") == F.col("salt2"))).groupBy("l_returnflag").agg(F.count("*").alias("n"))


same("lateral_explode", "SELECT conv_id, turn, w AS word FROM {conversations} LATERAL VIEW explode(split(text, ' ')) t AS w WHERE turn = 0", "conversations", "SELECT conv_id, turn, unnest(string_split(text, ' ')) AS word FROM conversations WHERE turn = 0")
# aggregation
same("agg_hash", "SELECT l_partkey, count(*) AS cnt, round(sum(l_quantity), 2) AS qty, min(l_discount) AS lo, max(l_discount) AS hi FROM {lineitem} GROUP BY l_partkey", "lineitem")
same("agg_having", "SELECT o_custkey, count(*) AS orders FROM {orders} GROUP BY o_custkey HAVING count(*) > 12", "orders")
same("agg_two_level", "SELECT orders, count(*) AS customers FROM (SELECT o_custkey, count(*) AS orders FROM {orders} GROUP BY o_custkey) t GROUP BY orders", "orders")
same("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM {lineitem} GROUP BY l_returnflag", "lineitem")
same("agg_filtered", "SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS sd FROM {events} GROUP BY event_type", "events")
same("agg_arg_max", "SELECT n, -neg AS part FROM (SELECT max(struct(cnt, neg)).cnt AS n, max(struct(cnt, neg)).neg AS neg FROM (SELECT count(*) AS cnt, -l_partkey AS neg FROM {lineitem} GROUP BY l_partkey) c) m", "lineitem", "SELECT count(*) AS n, l_partkey AS part FROM lineitem GROUP BY l_partkey ORDER BY n DESC, part LIMIT 1")
same("agg_rollup", "SELECT r_name, n_name, count(*) AS customers FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)", "customer nation region")
same("agg_cube", "SELECT r_name, c_mktsegment, count(*) AS customers FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, c_mktsegment)", "customer nation region")
same("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {orders} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", "orders")
same("agg_percentile", "SELECT event_type, round(percentile(value, 0.5), 6) AS median FROM {events} GROUP BY event_type", "events", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median FROM events GROUP BY event_type")
same("agg_bit_or", "SELECT l_orderkey, bit_or(shiftleft(1L, CAST(l_linenumber AS INT))) AS mask FROM {lineitem} GROUP BY l_orderkey", "lineitem", "SELECT l_orderkey, bit_or(CAST(1 AS BIGINT) << l_linenumber) AS mask FROM lineitem GROUP BY l_orderkey")
same("agg_sorted_list", "SELECT o_custkey, array_join(transform(array_sort(collect_list(o_orderkey)), x -> CAST(x AS STRING)), ',') AS orders FROM {orders} GROUP BY o_custkey", "orders", "SELECT o_custkey, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY o_orderkey) AS orders FROM orders GROUP BY o_custkey")


@query("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY 1")
def agg_pivot(spark, d):
    t = table(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().fillna(0)
    return t.select("o_orderpriority", F.col("F").alias("f"), F.col("O").alias("o"), F.col("P").alias("p"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return table(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("approx"), F.countDistinct("l_partkey").alias("exact"), F.percentile_approx("l_quantity", 0.5).alias("median"))


# windows
same("window_ranks", "SELECT n_nationkey, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_name) AS rn, rank() OVER (ORDER BY n_regionkey) AS rk, dense_rank() OVER (ORDER BY n_regionkey) AS dr, ntile(4) OVER (ORDER BY n_nationkey) AS nt, round(percent_rank() OVER (ORDER BY n_regionkey), 6) AS pr, round(cume_dist() OVER (ORDER BY n_regionkey), 6) AS cd FROM {nation}", "nation", "SELECT n_nationkey, CAST(row_number() OVER (PARTITION BY n_regionkey ORDER BY n_name) AS INTEGER) AS rn, CAST(rank() OVER (ORDER BY n_regionkey) AS INTEGER) AS rk, CAST(dense_rank() OVER (ORDER BY n_regionkey) AS INTEGER) AS dr, CAST(ntile(4) OVER (ORDER BY n_nationkey) AS INTEGER) AS nt, round(percent_rank() OVER (ORDER BY n_regionkey), 6) AS pr, round(cume_dist() OVER (ORDER BY n_regionkey), 6) AS cd FROM nation")
same("window_lag_lead", "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS before, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS after FROM {orders}", "orders")
same("window_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS spent FROM {orders}", "orders")
same("window_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS week FROM {events}", "events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS week FROM events")
same("window_values", "SELECT o_orderkey, first_value(o_orderkey) OVER w AS first, last_value(o_orderkey) OVER w AS last, nth_value(o_orderkey, 2) OVER w AS second FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", "orders")
same("window_share", "SELECT l_orderkey, l_partkey, round(l_quantity / sum(l_quantity) OVER (PARTITION BY l_orderkey), 6) AS share FROM {lineitem}", "lineitem")
# sort, limit, sets
same("top_k_global", "SELECT l_partkey, count(*) AS n FROM {lineitem} GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 15", "lineitem")
same("top_k_group", "SELECT * FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM {orders}) t WHERE r <= 2", "orders", "SELECT * FROM (SELECT o_custkey, o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS r FROM orders) t WHERE r <= 2")
same("page_offset", "SELECT c_custkey, c_name FROM {customer} ORDER BY c_custkey LIMIT 20 OFFSET 40", "customer")
same("set_union", "SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey FROM {supplier}", "customer supplier")
same("set_union_all", "SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey FROM {supplier}", "customer supplier")
same("set_intersect", "SELECT o_custkey AS k FROM {orders} WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM {orders} WHERE o_orderstatus = 'O'", "orders")
same("set_intersect_all", "SELECT o_custkey AS k FROM {orders} WHERE o_orderstatus = 'F' INTERSECT ALL SELECT o_custkey FROM {orders} WHERE o_orderstatus = 'O'", "orders")
same("set_except", "SELECT c_custkey AS k FROM {customer} EXCEPT SELECT o_custkey FROM {orders}", "customer orders")
same("set_except_all", "SELECT o_custkey AS k FROM {orders} EXCEPT ALL SELECT c_custkey FROM {customer}", "orders customer")
# functions
same("fn_string", "SELECT p_partkey, lower(p_name) AS low, substring(p_name, 1, 3) AS head, length(p_name) AS len, replace(p_brand, '#', '-') AS brand, concat_ws('/', p_brand, p_type) AS both, trim(p_type) AS kind, levenshtein(p_brand, p_type) AS dist FROM {part}", "part", "SELECT p_partkey, lower(p_name) AS low, substring(p_name, 1, 3) AS head, CAST(length(p_name) AS INTEGER) AS len, replace(p_brand, '#', '-') AS brand, concat_ws('/', p_brand, p_type) AS both, trim(p_type) AS kind, CAST(levenshtein(p_brand, p_type) AS INTEGER) AS dist FROM part")
same("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS mth, datediff(DATE'2000-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(add_months(CAST(o_orderdate AS DATE), 1) AS DATE) AS nxt FROM {orders}", "orders", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS mth, CAST(datediff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01') AS INTEGER) AS days, CAST(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH AS DATE) AS nxt FROM orders")
same("fn_math", "SELECT l_orderkey, l_partkey, l_orderkey div 7 AS q, pmod(l_orderkey, 7) AS r, round(ln(l_quantity), 6) AS ln, round(sqrt(l_quantity), 6) AS root, CAST(ceil(l_discount * 10) AS BIGINT) AS up, CAST(floor(l_tax * 10) AS BIGINT) AS down, l_orderkey ^ l_partkey AS x, shiftright(l_partkey, 2) AS s FROM {lineitem}", "lineitem", "SELECT l_orderkey, l_partkey, l_orderkey // 7 AS q, l_orderkey % 7 AS r, round(ln(l_quantity), 6) AS ln, round(sqrt(l_quantity), 6) AS root, CAST(ceil(l_discount * 10) AS BIGINT) AS up, CAST(floor(l_tax * 10) AS BIGINT) AS down, xor(l_orderkey, l_partkey) AS x, l_partkey >> 2 AS s FROM lineitem")
same("fn_array", "SELECT vec_id, CAST(size(embedding) AS BIGINT) AS n, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE)), 0D, (a, x) -> a + x), 4) AS total, CAST(size(filter(embedding, x -> x > 0)) AS BIGINT) AS positive, exists(embedding, x -> x > 0.5) AS big, forall(embedding, x -> x < 2) AS small FROM {embeddings}", "embeddings", "SELECT vec_id, len(embedding) AS n, round(list_sum(CAST(embedding AS DOUBLE[])), 4) AS total, len([x for x in embedding if x > 0]) AS positive, len([x for x in embedding if x > 0.5]) > 0 AS big, len([x for x in embedding if x >= 2]) = 0 AS small FROM embeddings")
same("fn_json", "SELECT event_id, get_json_object(props, '$.k') AS k FROM {events}", "events", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
same("fn_json_parts", "SELECT event_id, from_json(props, 'k BIGINT').k AS k, to_json(named_struct('id', event_id, 'k', from_json(props, 'k BIGINT').k)) AS again, schema_of_json('{\"k\": 1}') AS shape FROM {events}", "events", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, '{\"id\":' || event_id || ',\"k\":' || json_extract_string(props, '$.k') || '}' AS again, 'STRUCT<k: BIGINT>' AS shape FROM events")
same("fn_url", "SELECT page_id, try_parse_url(url, 'HOST') AS host, try_parse_url(url, 'PATH') AS path, try_parse_url(url, 'QUERY', 'utm_source') AS utm FROM {pages}", "pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path, nullif(regexp_extract(url, '[?&]utm_source=([^&#]*)', 1), '') AS utm FROM pages")
same("fn_width_bucket", "SELECT l_orderkey, l_linenumber, width_bucket(l_quantity, 0, 50, 10) AS bucket FROM {lineitem}", "lineitem", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 0 THEN 0 WHEN l_quantity >= 50 THEN 11 ELSE CAST(floor(l_quantity / 5) AS BIGINT) + 1 END AS bucket FROM lineitem")
same("fn_hash", "SELECT doc_id, md5(CAST(text AS BINARY)) AS m, sha2(text, 256) AS s FROM {documents}", "documents", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")


@query("fn_map_struct", "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS finished, count(DISTINCT o_orderstatus) AS kinds FROM orders GROUP BY o_custkey")
def fn_map_struct(spark, d):
    per = table(spark, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n"))
    m = per.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    return m.select("o_custkey", F.coalesce(F.element_at("m", F.lit("F")), F.lit(0)).alias("finished"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


# Python extension points
@query("udf_pandas", "SELECT l_orderkey, l_partkey, round(l_extendedprice * (1 + l_tax), 4) AS gross FROM lineitem")
def udf_pandas(spark, d):
    @F.pandas_udf("double")
    def gross(p: pd.Series, t: pd.Series) -> pd.Series:
        return p * (1 + t)

    return table(spark, d, "lineitem").select("l_orderkey", "l_partkey", F.round(gross("l_extendedprice", "l_tax"), 4).alias("gross"))


@query("udf_arrow", "SELECT p_partkey, length(p_name) - length(replace(p_name, 'a', '')) AS a FROM part")
def udf_arrow(spark, d):
    count = F.udf(lambda s: s.count("a"), "long", useArrow=True)
    return table(spark, d, "part").select("p_partkey", count("p_name").alias("a"))


@query("udf_grouped_agg", "SELECT l_returnflag, round(sum(l_quantity), 2) AS qty FROM lineitem GROUP BY l_returnflag")
def udf_grouped_agg(spark, d):
    """Groups are pre-summed by block, so that no Python call sees more than a block's rows."""
    @F.pandas_udf("double")
    def total(v: pd.Series) -> float:
        return float(v.sum())

    pre = table(spark, d, "lineitem").groupBy("l_returnflag", F.pmod(F.xxhash64("l_orderkey"), F.lit(64)).alias("b")).agg(F.sum("l_quantity").alias("q"))
    return pre.groupBy("l_returnflag").agg(F.round(total("q"), 2).alias("qty"))


@query("udtf_ring", "SELECT n_nationkey AS nation, i AS hop FROM nation, (SELECT unnest([0, 1, 2]) AS i) WHERE n_nationkey < 5")
def udtf_ring(spark, d):
    """A table function: some rows for each row."""
    @F.udtf(returnType="nation int, hop int")
    class Hops:
        def eval(self, nation: int):
            for i in range(3):
                yield nation, i

    spark.udtf.register("hops_of", Hops)
    table(spark, d, "nation").where("n_nationkey < 5").createOrReplaceTempView("few_nations")
    return spark.sql("SELECT h.nation, h.hop FROM few_nations, LATERAL hops_of(n_nationkey) h")


@query("map_in_arrow", "SELECT doc_id, length(text) AS n FROM documents")
def map_in_arrow(spark, d):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t) for t in b.column(1).to_pylist()], pa.int64())], ["doc_id", "n"])

    return table(spark, d, "documents").select("doc_id", "text").mapInArrow(run, "doc_id long, n long")


@query("cogroup", "SELECT k, coalesce(a, 0) - coalesce(b, 0) AS diff FROM (SELECT c_nationkey AS k, count(*) AS a FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey AS k, count(*) AS b FROM supplier GROUP BY 1) USING (k)")
def cogroup(spark, d):
    a = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("n"))
    b = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("n"))

    def diff(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"k": [key[0]], "diff": [int(left["n"].sum()) - int(right["n"].sum())]})

    return a.groupBy("k").cogroup(b.groupBy("k")).applyInPandas(diff, "k int, diff long")


@query("sql_views", "SELECT src, count(*) AS outs FROM (SELECT DISTINCT a.n_nationkey AS src, b.n_nationkey AS dst FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey) GROUP BY src")
def sql_views(spark, d):
    """Graphs as views for ad-hoc SQL."""
    graphs.region_clique(spark, d).createOrReplaceTempView("clique_edges")
    return spark.sql("SELECT CAST(src AS INT) AS src, count(*) AS outs FROM clique_edges GROUP BY src")


@query("materialised", "SELECT count(*) AS n FROM orders")
def materialised(spark, d):
    return materialise(table(spark, d, "orders").select("o_orderkey")).agg(F.count("*").alias("n"))

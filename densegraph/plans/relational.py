"""Surrounding operators: joins, aggregates, windows, sets, scalar functions and graph companions, on the same tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import companions
from ..operators.prepare import nodes
from ..registry import register
from ..sources import formats
from ..sources.graphs import WEB_LINKS_SQL, graph, graph_sql, table, web_links


def same_sql(name: str, sql: str, *tables: str) -> None:
    """Register SQL that both engines take as it stands; tables are bound as DataFrames, nothing is registered."""

    @register(name, sql)
    def run(spark: SparkSession, sf: str) -> DataFrame:
        text = sql
        for t in tables:
            text = text.replace(f" {t}", f" {{{t}}}")
        return spark.sql(text, **{t: table(spark, sf, t) for t in tables})


# sources and sinks


@register("r1_scan", "SELECT o_orderkey, o_custkey, o_totalprice FROM orders WHERE o_orderkey % 100 = 1")
def scan(spark, sf):
    return table(spark, sf, "orders").where("o_orderkey % 100 = 1").select("o_orderkey", "o_custkey", "o_totalprice")


for _format in ("csv", "json", "orc", "parquet"):

    @register(f"r2_edges_{_format}", graph_sql("user_key"))
    def round_trip(spark, sf, _format=_format):
        return formats.round_trip(graph(spark, sf, "user_key"), _format)


@register("r3_partitioned_layout", f"SELECT src, dst FROM ({graph_sql('order_part')}) g WHERE src BETWEEN 100 AND 2000")
def partitioned(spark, sf):
    return formats.read_range(formats.write_ranges(graph(spark, sf, "order_part"), 4096), spark, 100, 2000, 4096)


@register("r4_sealed_segments", f"SELECT src, dst FROM ({graph_sql('web')}) g WHERE src BETWEEN 10 AND 120")
def sealed(spark, sf):
    path = formats.seal(graph(spark, sf, "web"), "chunk", 64)
    return formats.open_sealed(spark, path, "chunk", 10, 120)


@register("r5_adjacency", f"SELECT src, array_to_string(list(dst ORDER BY dst), ' ') AS nbrs FROM ({graph_sql('user_key')}) g GROUP BY src")
def adjacency(spark, sf):
    adj = formats.adjacency(graph(spark, sf, "user_key"))
    return adj.select("src", F.array_join(F.transform("nbrs", lambda x: x.cast("string")), " ").alias("nbrs"))


@register("r5_adjacency_back", graph_sql("user_key"))
def adjacency_back(spark, sf):
    return formats.edge_list(formats.adjacency(graph(spark, sf, "user_key")))


# projection, filter


@register("r10_links", WEB_LINKS_SQL)
def links(spark, sf):
    return web_links(spark, sf)


@register("r11_url_parts", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS host, array_to_string(list_reverse(string_split(regexp_extract(url, '^[a-z]+://([^/]*)', 1), '.')), '.') AS reversed FROM pages")
def url_parts(spark, sf):
    host = F.regexp_extract("url", "^[a-z]+://([^/]*)", 1)
    return table(spark, sf, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), host.alias("host"), F.array_join(F.reverse(F.split(host, r"\.")), ".").alias("reversed"))


@register("r12_predicates", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_size NOT IN (7, 11) AND p_name LIKE '%a%' AND CASE WHEN p_retailprice > 1000 THEN p_size > 8 ELSE p_size < 15 END AND p_brand IS NOT NULL")
def predicates(spark, sf):
    size, price = F.col("p_size"), F.col("p_retailprice")
    return table(spark, sf, "part").where(size.between(5, 20) & ~size.isin(7, 11) & F.col("p_name").like("%a%") & F.when(price > 1000, size > 8).otherwise(size < 15) & ~F.col("p_brand").eqNullSafe(None)).select("p_partkey")


# joins


@register("r20_merge_join", "SELECT o_custkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey")
def merge_join(spark, sf):
    return table(spark, sf, "orders").hint("merge").join(table(spark, sf, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("lines"))


@register("r21_small_side", "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def small_side(spark, sf):
    """Nations are a fixed table of 25 rows, so the broadcast is bounded."""
    return table(spark, sf, "customer").join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("customers"))


@register("r22_full_outer", "SELECT coalesce(c_custkey, o_custkey) AS id, count(o_orderkey) AS orders FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def full_outer(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "full").groupBy(F.coalesce("c_custkey", "o_custkey").alias("id")).agg(F.count("o_orderkey").alias("orders"))


@register("r23_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def anti(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@register("r25_theta", "SELECT a.p_brand AS brand, count(*) AS pairs FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size > b.p_size AND a.p_retailprice < b.p_retailprice GROUP BY a.p_brand")
def theta(spark, sf):
    a, b = (table(spark, sf, "part").select(F.col("p_brand").alias("brand"), F.col("p_size").alias(f"s{i}"), F.col("p_retailprice").alias(f"p{i}")) for i in "ab")
    return a.join(b, "brand").where("sa > sb AND pa < pb").groupBy("brand").agg(F.count("*").alias("pairs"))


@register("r26_range", "SELECT o_orderkey, CAST(b.k AS BIGINT) AS band FROM orders JOIN (SELECT DISTINCT CAST(floor(o_totalprice / 50000) AS BIGINT) AS k FROM orders) b ON o_totalprice >= b.k * 50000 AND o_totalprice < (b.k + 1) * 50000")
def range_join(spark, sf):
    """A range join as an equi-join on the band's number."""
    band = F.floor(F.col("o_totalprice") / 50000)
    o = table(spark, sf, "orders").withColumn("band", band)
    return o.join(o.select("band").distinct(), "band").select("o_orderkey", "band")


@register("r27_interval", "SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.user_id")
def interval(spark, sf):
    """Pairs within an hour, by the hour and the next: no pair of far events is formed."""
    e = table(spark, sf, "events").select("user_id", "ts", F.unix_seconds(F.col("ts").cast("timestamp")).alias("s")).withColumn("h", F.floor(F.col("s") / 3600))
    a = e.select("user_id", F.col("ts").alias("ta"), F.explode(F.array(F.col("h"), F.col("h") + 1)).alias("h"))
    b = e.select("user_id", F.col("ts").alias("tb"), "h")
    return a.join(b, ["user_id", "h"]).where("tb > ta AND tb <= ta + INTERVAL 1 HOUR").groupBy("user_id").agg(F.count("*").alias("pairs"))


@register("r28_as_of", "SELECT p.event_id, max(e.ts) AS before FROM events p JOIN events e ON p.user_id = e.user_id AND e.event_type = 'view' AND e.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def as_of(spark, sf):
    """The last view at or before each purchase, by one window a user instead of a join."""
    e = table(spark, sf, "events")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("before", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return seen.where("event_type = 'purchase' AND before IS NOT NULL").select("event_id", "before")


@register("r30_top_targets", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) t WHERE k <= 3")
def top_targets(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf, "orders").withColumn("k", F.row_number().over(w)).where("k <= 3").select("o_custkey", "o_orderkey")


@register("r31_salted_join", f"SELECT s_nationkey AS nation, count(*) AS edges FROM ({graph_sql('cust_supp')}) g JOIN supplier ON dst = s_suppkey + 1000000000 GROUP BY s_nationkey")
def salted(spark, sf):
    """A hot target is spread over 16 salts; the other side has a row for each."""
    g = graph(spark, sf, "cust_supp").withColumn("salt", F.pmod(F.xxhash64("src"), F.lit(16)))
    s = table(spark, sf, "supplier").select((F.col("s_suppkey") + 1_000_000_000).alias("dst"), F.col("s_nationkey").alias("nation"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(15).cast("long"))).alias("salt"))
    return g.join(s, ["dst", "salt"]).groupBy("nation").agg(F.count("*").alias("edges"))


# aggregation

same_sql("r40_aggregates", "SELECT c_mktsegment, count(*) AS n, round(avg(c_acctbal), 4) AS mean, round(stddev_samp(c_acctbal), 4) AS sd, min(c_acctbal) AS lo, max(c_acctbal) AS hi, count_if(c_acctbal > 0) AS positive, bool_and(c_acctbal > -2000) AS all_above FROM customer GROUP BY c_mktsegment", "customer")
same_sql("r41_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM orders GROUP BY o_orderstatus", "orders")
same_sql("r43_quantiles", "SELECT c_nationkey, round(median(c_acctbal), 4) AS middle FROM customer GROUP BY c_nationkey", "customer")
same_sql("r44_rollup", "SELECT n_regionkey, n_nationkey, count(*) AS n, grouping(n_nationkey) AS g FROM nation GROUP BY ROLLUP (n_regionkey, n_nationkey)", "nation")
same_sql("r44_cube", "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_size)", "part")
same_sql("r44_sets", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())", "part")


@register("r46_best", "SELECT o_custkey, max_by(o_orderkey, o_totalprice) AS best, min_by(o_orderkey, o_totalprice) AS least FROM orders GROUP BY o_custkey HAVING count(*) > 5")
def best(spark, sf):
    """Of equal prices the least order counts, the first of a table that is in their order."""
    o, price, key = table(spark, sf, "orders"), F.col("o_totalprice"), F.col("o_orderkey")
    by = lambda k: F.when(price.isNotNull() & key.isNotNull(), F.struct(price.alias("price"), k.alias("key")))
    rows = o.groupBy("o_custkey").agg(F.max_by("o_orderkey", by(-key)).alias("best"), F.min_by("o_orderkey", by(key)).alias("least"), F.count("*").alias("n"))
    return rows.where("n > 5").select("o_custkey", "best", "least")


@register("r42_sketches")
def sketches(spark, sf):
    return table(spark, sf, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", 0.5, 10000).alias("median"))


@register("r45_pivot", "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views, count(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM events GROUP BY user_id")
def pivot(spark, sf):
    wide = table(spark, sf, "events").groupBy("user_id").pivot("event_type", ["view", "purchase"]).agg(F.count(F.lit(1)))
    return wide.select("user_id", F.coalesce("view", F.lit(0)).alias("views"), F.coalesce("purchase", F.lit(0)).alias("purchases"))


# windows, sorts, sets

same_sql("r50_ranks", "SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS q, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC)", "customer")
same_sql("r51_neighbours", "SELECT event_id, lag(event_id) OVER w AS a, lead(event_id) OVER w AS b, first_value(event_id) OVER w AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", "events")
same_sql("r52_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey), 2) AS running, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 4) AS seven FROM orders", "orders")
same_sql("r53_top", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 5", "part")
same_sql("r54_sets", "SELECT c_custkey AS id FROM customer EXCEPT SELECT o_custkey FROM orders", "customer", "orders")
same_sql("r54_intersect", "SELECT l_partkey AS id FROM lineitem WHERE l_quantity > 45 INTERSECT SELECT p_partkey FROM part WHERE p_size < 10", "lineitem", "part")


@register("r55_sample", "SELECT c_custkey FROM customer WHERE (c_custkey * 7919 + 13) % 10 = 0")
def sample(spark, sf):
    """A tenth of the nodes, the same in every run."""
    return table(spark, sf, "customer").where((F.col("c_custkey") * 7919 + 13) % 10 == 0).select("c_custkey")


# scalar functions

same_sql("r60_strings", "SELECT c_custkey, upper(c_name) AS u, length(c_name) AS n, substring(c_name, 1, 4) AS s, replace(c_name, 'o', '0') AS r, reverse(c_name) AS v, lpad(c_mktsegment, 12, '*') AS p, md5(c_name) AS m, concat_ws('-', c_mktsegment, c_name) AS c, translate(c_name, 'abc', 'xyz') AS t, levenshtein(c_name, c_mktsegment) AS l, repeat('x', 3) AS e, ascii(c_name) AS a FROM customer", "customer")
same_sql("r62_numbers", "SELECT l_orderkey, l_linenumber, floor(l_quantity / 3) AS f, ceil(l_tax * 10) AS c, round(sqrt(l_quantity), 6) AS s, round(ln(l_quantity + 1), 6) AS g, abs(l_discount - 0.05) < 0.021 AS n, greatest(l_quantity, 25) AS hi, bin(l_partkey) AS b, bit_count(l_partkey) AS k, round(exp(l_tax), 6) AS x FROM lineitem", "lineitem")
same_sql("r66_nulls", "SELECT p_partkey, coalesce(nullif(p_size, 10), -1) AS s, CASE WHEN p_size > 25 THEN 'large' ELSE 'small' END AS k, CAST(p_retailprice AS DECIMAL(18, 4)) AS money FROM part", "part")


@register("r61_dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS t, CAST(last_day(o_orderdate) AS DATE) AS l, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS d FROM orders")
def dates(spark, sf):
    c = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.year(c).alias("y"), F.quarter(c).alias("q"), F.month(c).alias("m"), F.date_trunc("month", c).cast("date").alias("t"), F.last_day(c).alias("l"), F.datediff(c.cast("date"), F.lit("1992-01-01").cast("date")).alias("d"))


@register("r63_arrays", "SELECT doc_id, CAST(len(w) AS INTEGER) AS n, CAST(len(list_distinct(w)) AS INTEGER) AS k, list_contains(w, 'the') AS the, array_to_string(list_sort(list_distinct(list_filter(w, lambda x: length(x) > 9)))[1:3], ' ') AS long FROM (SELECT doc_id, string_split(text, ' ') AS w FROM documents) d")
def arrays(spark, sf):
    d = table(spark, sf, "documents").select("doc_id", F.split("text", " ").alias("w"))
    return d.select("doc_id", F.size("w").alias("n"), F.size(F.array_distinct("w")).alias("k"), F.array_contains("w", "the").alias("the"), F.array_join(F.slice(F.sort_array(F.array_distinct(F.filter("w", lambda x: F.length(x) > 9))), 1, 3), " ").alias("long"))


@register("r64_maps", "SELECT user_id, sum(CASE WHEN event_type = 'view' THEN 1 ELSE 0 END) AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def maps(spark, sf):
    rows = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return rows.select("user_id", F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).alias("views"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@register("r65_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k long").k.alias("k"))


@register("r67_norms", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 5) AS norm FROM embeddings")
def norms(spark, sf):
    return table(spark, sf, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))), 5).alias("norm"))


# graph companions

_N = f"(SELECT src AS id FROM ({graph_sql('user_next')}) a UNION SELECT dst FROM ({graph_sql('user_next')}) b)"
_G = f"({graph_sql('user_next')}) g"


def _pagerank(steps: int) -> str:
    sql = f"WITH v AS MATERIALIZED (SELECT id, count(*) OVER () AS n FROM {_N} x), o AS MATERIALIZED (SELECT src, count(*) AS k FROM {_G} GROUP BY src), e AS MATERIALIZED (SELECT g.src, dst, k FROM {_G} JOIN o ON g.src = o.src), r0 AS (SELECT id, 1.0 / n AS r FROM v)"
    for k in range(1, steps + 1):
        sql += f", r{k} AS MATERIALIZED (SELECT v.id, 0.15 / v.n + 0.85 * coalesce(s, 0) AS r FROM v LEFT JOIN (SELECT e.dst, sum(r / k) AS s FROM e JOIN r{k - 1} p ON e.src = p.id GROUP BY e.dst) t ON v.id = t.dst)"
    return sql + f" SELECT id, round(r, 9) AS r FROM r{steps}"


@register("r70_pagerank", _pagerank(3))
def pagerank(spark, sf):
    return companions.pagerank(graph(spark, sf, "user_next"), 3).withColumn("r", F.round("r", 9))


@register("r70_pagerank_on_hubs", _pagerank(3))
def pagerank_hubs(spark, sf):
    from ..operators.hubs import reduce_graph

    return companions.pagerank_on_hubs(reduce_graph(graph(spark, sf, "user_next"), 6, 2), nodes(graph(spark, sf, "user_next")), 3).withColumn("r", F.round("r", 9))


@register("r71_hits_step", f"SELECT dst AS id, count(*) AS authority FROM {_G} GROUP BY dst")
def hits(spark, sf):
    g = graph(spark, sf, "user_next")
    return companions.hits_step(g, nodes(g).withColumn("hub", F.lit(1))).select("id", "authority")


@register("r72_components", "SELECT c_custkey AS id, min(c_custkey) OVER (PARTITION BY c_nationkey, c_mktsegment) AS component FROM customer WHERE (c_nationkey, c_mktsegment) IN (SELECT (c_nationkey, c_mktsegment) FROM customer GROUP BY c_nationkey, c_mktsegment HAVING count(*) > 1)")
def connected(spark, sf):
    from ..operators.prepare import components

    return components(graph(spark, sf, "cust_cliques"))


@register("r73_triangles", "SELECT CAST(sum(n * (n - 1) * (n - 2)) / 6 AS BIGINT) AS triangles FROM (SELECT CAST(count(*) AS BIGINT) AS n FROM customer GROUP BY c_nationkey, c_mktsegment) g")
def triangles(spark, sf):
    return companions.triangles(graph(spark, sf, "cust_cliques"))


@register("r73_reciprocity", f"WITH e AS (SELECT src, dst FROM {_G} WHERE src <> dst) SELECT count(*) AS edges, count(b.src) AS both FROM e a LEFT JOIN e b ON a.src = b.dst AND a.dst = b.src")
def reciprocity(spark, sf):
    return companions.reciprocity(graph(spark, sf, "user_next"))


@register("r75_shared_lines", f"WITH g AS MATERIALIZED ({graph_sql('doc_line')}) SELECT a.src AS a, b.src AS b, count(*) AS shared FROM g a JOIN g b ON a.dst = b.dst AND a.src < b.src GROUP BY a.src, b.src HAVING count(*) >= 5")
def shared_lines(spark, sf):
    return companions.common_targets(graph(spark, sf, "doc_line"), 5)


@register("r75_block_labels")
def block_labels(spark, sf):
    """Quality and toxicity of the documents in each block of shared lines."""
    from .graph_queries import _blocks

    _, blocks, _ = _blocks(spark, sf, "doc_line", sizes=(30, 6))
    rows = blocks.select("block", F.explode("S").alias("doc_id")).join(table(spark, sf, "labels"), "doc_id", "left")
    return rows.groupBy("block").agg(F.count("*").alias("documents"), F.avg("quality").alias("quality"), F.avg("toxic").alias("toxic"))


@register("r80_sql_views", f"SELECT src, count(*) AS n FROM ({graph_sql('web')}) g WHERE src IN (SELECT max(src) FROM ({graph_sql('web')}) h UNION SELECT min(src) FROM ({graph_sql('web')}) h) GROUP BY src")
def views(spark, sf):
    return spark.sql("SELECT src, count(*) AS n FROM {edges} WHERE src IN (SELECT max(src) FROM {edges} UNION SELECT min(src) FROM {edges}) GROUP BY src", edges=graph(spark, sf, "web"))


same_sql("r81_subqueries", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY o_custkey) SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer ) AND c_custkey IN (SELECT o_custkey FROM big WHERE t > 100000)", "orders", "customer")


@register("r105_table_function", "SELECT a.c_custkey AS src, b.c_custkey AS dst FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment")
def table_function(spark, sf):
    """Blocks expanded by a Python table function."""
    own = table(spark, sf, "customer").dropna(subset=["c_nationkey", "c_mktsegment"]).groupBy("c_nationkey", "c_mktsegment").agg(F.collect_list("c_custkey").alias("v"))
    return companions.expand_blocks(own.select(F.col("v").alias("S"), F.col("v").alias("C")))


@register("r100_code_lengths", "SELECT sum(2 * length(bin(o_orderkey + 1)) - 1) AS bits FROM orders")
def code_lengths(spark, sf):
    return table(spark, sf, "orders").select(companions.gamma_bits(F.col("o_orderkey") + 1).alias("b")).agg(F.sum("b").alias("bits"))




same_sql("r24_nested_loop", "SELECT r_name, n_name FROM region CROSS JOIN nation WHERE n_regionkey <= r_regionkey", "region", "nation")
same_sql("r47_string_extremes", "SELECT o_orderstatus, min(o_orderpriority) AS lo, max(o_orderpriority) AS hi FROM orders GROUP BY o_orderstatus", "orders")
same_sql("r22_snapshot_difference", "SELECT coalesce(a.k, b.k) AS k, a.k IS NULL AS added, b.k IS NULL AS gone FROM (SELECT p_partkey AS k FROM part WHERE p_size < 30) a FULL JOIN (SELECT p_partkey AS k FROM part WHERE p_size > 20) b ON a.k = b.k WHERE a.k IS NULL OR b.k IS NULL", "part")


@register("r29_two_hops", f"SELECT DISTINCT a.src, b.dst FROM ({graph_sql('web')}) a JOIN ({graph_sql('web')}) b ON a.dst = b.src WHERE a.src <> b.dst UNION SELECT DISTINCT a.src, b.dst FROM ({graph_sql('user_next')}) a JOIN ({graph_sql('user_next')}) b ON a.dst = b.src WHERE a.src <> b.dst")
def two_hops(spark, sf):
    return companions.two_hops(graph(spark, sf, "web")).union(companions.two_hops(graph(spark, sf, "user_next"))).distinct()


@register("r73_clustering", "SELECT c_custkey AS id, CAST(1 AS DOUBLE) AS coefficient FROM customer WHERE (c_nationkey, c_mktsegment) IN (SELECT (c_nationkey, c_mktsegment) FROM customer GROUP BY c_nationkey, c_mktsegment HAVING count(*) > 2)")
def clustering(spark, sf):
    return companions.clustering(graph(spark, sf, "cust_cliques"))


@register("r101_aggregate_function", "SELECT o_custkey, sum(2 * length(bin(o_orderkey + 1)) - 1) AS bits FROM orders GROUP BY o_custkey")
def aggregate_function(spark, sf):
    return table(spark, sf, "orders").groupBy("o_custkey").agg(companions.gamma_total(F.col("o_orderkey") + 1).alias("bits"))


@register("r103_cogrouped_lists", f"WITH g AS MATERIALIZED ({graph_sql('cust_supp')}) SELECT a.src, count(b.src) AS copied, count(*) - count(b.src) AS added FROM g a LEFT JOIN g b ON a.src = b.src + 1 AND a.dst = b.dst GROUP BY a.src")
def cogrouped(spark, sf):
    return companions.against_reference(graph(spark, sf, "cust_supp"))


@register("r106_sql_function", "SELECT c_nationkey, round(CAST(count(*) AS DOUBLE) * (count(*) - 1) / (count(*) * (count(*) - 1) / 2.0), 6) AS density FROM customer GROUP BY c_nationkey HAVING count(*) > 1")
def sql_function(spark, sf):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION block_density(l BIGINT, m BIGINT, r BIGINT) RETURNS DOUBLE RETURN 2.0D * ((l + m) * (m + r) - m) / ((l + m + r) * (l + m + r - 1))")
    sizes = table(spark, sf, "customer").groupBy("c_nationkey").agg(F.count("*").alias("n")).where("n > 1")
    return sizes.select("c_nationkey", F.round(F.expr("block_density(0, n, 0)"), 6).alias("density"))


@register("r107_arrow_function", "SELECT sum(CASE WHEN l_partkey < 128 THEN 1 WHEN l_partkey < 16384 THEN 2 WHEN l_partkey < 2097152 THEN 3 ELSE 4 END) AS bytes FROM lineitem")
def arrow_function(spark, sf):
    return table(spark, sf, "lineitem").select(companions.byte_code_bytes("l_partkey").alias("b")).agg(F.sum("b").alias("bytes"))

"""Directed graphs from the given tables: each builder as DataFrame code and as SQL text of the same edges.

All edges are (src, dst) of BIGINT, distinct. In bipartite graphs the targets are shifted by ``SHIFT``, so the two
kinds of nodes share no ids.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SHIFT = 1_000_000_000
#: The prime of all modular hashes: products of two smaller numbers fit in 64 bits in any engine.
P = 2**31 - 1


def constants(seed: int, j: int) -> tuple[int, int]:
    """Multiplier and addend of the j-th hash of a seed: powers of a generator of the field."""
    return pow(7, 1009 * seed + 37 * j + 5, P), pow(7, 2003 * seed + 53 * j + 11, P)


def modular(x: str, seed: int, j: int = 0) -> str:
    """SQL text of the j-th hash of a non-negative integer expression; it runs alike in Spark and elsewhere."""
    a, b = constants(seed, j)
    return f"((CAST({a} AS BIGINT) * (({x}) % {P}) + {b}) % {P})"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _views(spark: SparkSession, sf_dir: str, sql: str, names: tuple[str, ...]) -> DataFrame:
    """SQL over tables of ``sf_dir``, given as DataFrames: nothing is registered in the session."""
    return spark.sql(sql.format(**{n: "{" + n + "}" for n in names}), **{n: table(spark, sf_dir, n) for n in names})


#: Graphs that are plain SQL in both engines: name → (tables, SQL over {table}).
PLAIN: dict[str, tuple[tuple[str, ...], str]] = {
    "order_part": (("lineitem",), f"SELECT DISTINCT l_orderkey AS src, l_partkey + {SHIFT} AS dst FROM {{lineitem}}"),
    "cust_supp": (("orders", "lineitem"), f"SELECT DISTINCT o_custkey AS src, l_suppkey + {SHIFT} AS dst FROM {{orders}} JOIN {{lineitem}} ON o_orderkey = l_orderkey"),
    "cust_part": (("orders", "lineitem"), f"SELECT DISTINCT o_custkey AS src, l_partkey + {SHIFT} AS dst FROM {{orders}} JOIN {{lineitem}} ON o_orderkey = l_orderkey"),
    "part_supp": (("lineitem",), f"SELECT DISTINCT l_partkey AS src, l_suppkey + {SHIFT} AS dst FROM {{lineitem}}"),
    "cust_cliques": (("customer",), "SELECT a.c_custkey AS src, b.c_custkey AS dst FROM {customer} a JOIN {customer} b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment WHERE a.c_custkey <> b.c_custkey"),
    "co_buyers": (
        ("orders", "lineitem"),
        "WITH b AS (SELECT DISTINCT o_custkey AS c, l_partkey AS p, year(o_orderdate) * 4 + quarter(o_orderdate) AS q FROM {orders} JOIN {lineitem} ON o_orderkey = l_orderkey) "
        "SELECT DISTINCT a.c AS src, b.c AS dst FROM b a JOIN b b ON a.p = b.p AND a.q = b.q WHERE a.c <> b.c",
    ),
    "user_next": (("events",), "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM {events}) n WHERE dst IS NOT NULL"),
}


def part_cliques(spark: SparkSession, sf_dir: str, most: int = 30) -> DataFrame:
    """Parts of one brand and type, in groups of at most ``most``: all ordered pairs of a group."""
    return _views(spark, sf_dir, _part_cliques(most), ("part",))


def _part_cliques(most: int) -> str:
    return (
        f"WITH g AS (SELECT p_partkey AS v, p_brand AS b, p_type AS t, (row_number() OVER (PARTITION BY p_brand, p_type ORDER BY p_partkey) - 1) AS k FROM {{part}}), "
        f"h AS (SELECT v, b, t, CAST(floor(k / {float(most)}) AS BIGINT) AS k FROM g) "
        "SELECT x.v AS src, y.v AS dst FROM h x JOIN h y ON x.b = y.b AND x.t = y.t AND x.k = y.k WHERE x.v <> y.v"
    )


_HREF = 'href="([^"]*)"'


def web_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(url, target) of each distinct link of each page."""
    pages = table(spark, sf_dir, "pages").select("url", F.explode(F.regexp_extract_all("html", F.lit(_HREF), F.lit(1))).alias("target"))
    return pages.where("url IS NOT NULL").distinct()


WEB_LINKS_SQL = f"SELECT DISTINCT url, target FROM (SELECT url, unnest(regexp_extract_all(html, '{_HREF}', 1)) AS target FROM pages) p WHERE url IS NOT NULL"


def url_key(url):
    """Natural order of pages: host with its parts reversed, then path; a bare path is its own key."""
    host = F.regexp_extract(url, r"^[a-z]+://([^/]*)", 1)
    path = F.regexp_replace(url, r"^[a-z]+://[^/]*", "")
    return F.when(host != "", F.concat(F.array_join(F.reverse(F.split(host, r"\.")), "."), F.lit(" "), path)).otherwise(F.concat(F.lit("~ "), url))


URL_KEY_SQL = (
    "CASE WHEN regexp_extract({u}, '^[a-z]+://([^/]*)', 1) <> '' THEN array_to_string(list_reverse(string_split(regexp_extract({u}, '^[a-z]+://([^/]*)', 1), '.')), '.') "
    "|| ' ' || regexp_replace({u}, '^[a-z]+://[^/]*', '') ELSE '~ ' || {u} END"
)
WEB_NODES_SQL = (
    f"SELECT label, row_number() OVER (ORDER BY k, label) - 1 AS id FROM (SELECT label, {URL_KEY_SQL.format(u='label')} AS k "
    f"FROM (SELECT url AS label FROM pages WHERE url IS NOT NULL UNION SELECT target FROM ({WEB_LINKS_SQL}) l) n) m"
)
WEB_SQL = f"WITH n AS ({WEB_NODES_SQL}), l AS ({WEB_LINKS_SQL}) SELECT a.id AS src, b.id AS dst FROM l JOIN n a ON l.url = a.label JOIN n b ON l.target = b.label"


def _named(x: str) -> str:
    """SQL of a 48-bit id of a string, above all shifted ids; both engines have this digest."""
    return f"CAST(CONV(SUBSTRING(MD5({x}), 1, 12), 16, 10) AS BIGINT) + {SHIFT}"


def _named_sql(x: str) -> str:
    return f"CAST('0x' || substring(md5({x}), 1, 12) AS BIGINT) + {SHIFT}"


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document → each of its distinct lines."""
    rows = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("x")).where("x <> '' AND doc_id IS NOT NULL")
    return rows.selectExpr("doc_id AS src", f"{_named('x')} AS dst").distinct()


DOC_LINES_SQL = f"SELECT DISTINCT doc_id AS src, {_named_sql('x')} AS dst FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x FROM documents) d WHERE x <> '' AND doc_id IS NOT NULL"


def user_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User → each key of the user's events."""
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("src"), (F.get_json_object("props", "$.k").cast("long") + SHIFT).alias("dst")).dropna().distinct()


USER_KEYS_SQL = f"SELECT DISTINCT user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) + {SHIFT} AS dst FROM events WHERE user_id IS NOT NULL AND json_extract_string(props, '$.k') IS NOT NULL"


#: Vectors of a block, on average.
BLOCK = 4096


def vector_neighbours(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """Vector → its k most similar vectors of all, exactly; ties (cosines to 2^-40) go to the lesser id.

    Every block of vectors meets every block, so the work grows with the square of the table. A vector of length 0
    has no cosine and is left out.
    """
    return nearest(table(spark, sf_dir, "embeddings"), k)


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """(src, dst) of the k most similar vectors of each of (vec_id, embedding)."""
    v = vectors.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("x")).dropna()
    blocks = max(1, -(-v.count() // BLOCK))
    v = v.withColumn("own", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def units(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        """Ids, ascending, and their vectors scaled to length 1."""
        ids = t.column("id").to_numpy()
        x = t.column("x").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
        norm = np.sqrt((x * x).sum(1))
        order = np.argsort(ids, kind="stable")
        order = order[norm[order] > 0]
        return ids[order], x[order] / norm[order, None]

    def best(left: pa.Table, right: pa.Table) -> pa.Table:
        out = [[np.zeros(0, np.int64)] for _ in range(3)]
        if left.num_rows and right.num_rows:
            (a, x), (b, y) = units(left), units(right)
            n, bits = len(b), len(b).bit_length()
            most = min(n, k + 1)  # one may be the vector itself
            for at in range(0, len(a) if n else 0, 512):
                own = a[at : at + 512]
                score = np.rint((x[at : at + 512] @ y.T) * 2.0**40).astype(np.int64)
                top = np.partition((score << bits) | (n - 1 - np.arange(n)), n - most, axis=1)[:, n - most :]
                dst = b[n - 1 - (top & (1 << bits) - 1)]
                keep = dst != own[:, None]
                for o, c in zip(out, (np.broadcast_to(own[:, None], dst.shape), dst, top >> bits), strict=True):
                    o.append(c[keep])
        return pa.table({c: np.concatenate(o) for c, o in zip(("src", "dst", "score"), out, strict=True)})

    right = v.select(F.col("other").alias("p"), F.col("own").alias("q"), F.col("id").alias("id"), F.col("x").alias("x"))
    found = v.groupBy("own", "other").cogroup(right.groupBy("p", "q")).applyInArrow(best, "src long, dst long, score long")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("score"), "dst"))
    return found.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst")


def powerlaw_sql(levels: int, seed: int = 3) -> str:
    """SQL text over {lineitem}: one recursive-matrix edge for each row, its quadrants (45, 22, 22 and 11 of 100) by
    hashes of the row's key; loops left out."""
    digit = [f"({modular('x', seed, i)} % 100)" for i in range(levels)]
    bits = lambda low, mid: " + ".join(f"(CASE WHEN {d} >= {low} AND NOT ({d} >= {mid[0]} AND {d} < {mid[1]}) THEN {1 << i} ELSE 0 END)" for i, d in enumerate(digit))
    src = " + ".join(f"(CASE WHEN {d} >= 67 THEN {1 << i} ELSE 0 END)" for i, d in enumerate(digit))
    dst = bits(45, (67, 89))
    return f"SELECT DISTINCT CAST({src} AS BIGINT) AS src, CAST({dst} AS BIGINT) AS dst FROM (SELECT l_orderkey * 8 + l_linenumber AS x FROM {{lineitem}}) k WHERE ({src}) <> ({dst})"


def sized_cliques_sql(most: int, seed: int = 5) -> str:
    """SQL text over {orders}: (clique, node) of runs of 1 to ``most`` consecutive nodes, their sizes by hash.

    Nodes are cut into chunks of 64 times ``most``; runs are laid out in each chunk alone and cut at its end, so no
    sum runs over the whole table.
    """
    chunk = 64 * most
    size = f"(1 + {modular(f'c * 1000 + i', seed)} % {most})"
    return (
        f"WITH n AS (SELECT CAST(o_orderkey AS BIGINT) AS node, CAST(floor(o_orderkey / {float(chunk)}) AS BIGINT) AS c FROM {{orders}}), "
        f"k AS (SELECT c, i, {size} AS s FROM (SELECT DISTINCT c FROM n) d CROSS JOIN (SELECT CAST(o_orderkey AS BIGINT) AS i FROM {{orders}} WHERE o_orderkey < {min(1000, chunk)}) j), "
        "r AS (SELECT c, i, s, sum(s) OVER (PARTITION BY c ORDER BY i ROWS UNBOUNDED PRECEDING) AS e FROM k), "
        f"q AS (SELECT c, i, c * {chunk} + e - s AS lo, c * {chunk} + least(e, {chunk}) AS hi FROM r WHERE e - s < {chunk}) "
        "SELECT CAST(q.c * 1000 + q.i AS BIGINT) AS clique, n.node AS node FROM q JOIN n ON n.c = q.c AND n.node >= q.lo AND n.node < q.hi"
    )


def sized_cliques(spark: SparkSession, sf_dir: str, most: int) -> DataFrame:
    return _views(spark, sf_dir, sized_cliques_sql(most), ("orders",))


def powerlaw(spark: SparkSession, sf_dir: str, levels: int = 12) -> DataFrame:
    return _views(spark, sf_dir, powerlaw_sql(levels), ("lineitem",))


def clique_edges(truth: DataFrame) -> DataFrame:
    """All ordered pairs in each clique of (clique, node): what a planted clique graph is made of."""
    a, b = truth.select("clique", F.col("node").alias("src")), truth.select("clique", F.col("node").alias("dst"))
    return a.join(b, "clique").where("src <> dst").select("src", "dst")


def clique_edges_sql(truth: str) -> str:
    return f"SELECT a.node AS src, b.node AS dst FROM ({truth}) a JOIN ({truth}) b ON a.clique = b.clique WHERE a.node <> b.node"


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A named graph."""
    if name == "cust_cliques":
        # a small file is one partition, and a hash of few keys is slow to walk: groups are dealt out and merged
        parts = max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
        c = table(spark, sf_dir, "customer").select("c_custkey", *(keys := ("c_nationkey", "c_mktsegment"))).repartition(parts, *keys)
        pairs = c.withColumnRenamed("c_custkey", "src").join(c.withColumnRenamed("c_custkey", "dst").hint("merge"), list(keys))
        return pairs.where("src <> dst").select("src", "dst")
    if name in PLAIN:
        tables, sql = PLAIN[name]
        return _views(spark, sf_dir, sql, tables)
    if name == "web":
        from ..operators.prepare import natural_ids, relabel_strings

        links = web_links(spark, sf_dir)
        labels = table(spark, sf_dir, "pages").select(F.col("url").alias("label")).dropna().union(links.select("target")).distinct()
        return relabel_strings(links, natural_ids(labels, url_key(F.col("label"))), "url", "target")
    return {"doc_line": doc_lines, "user_key": user_keys, "vec_knn": vector_neighbours, "powerlaw": powerlaw, "part_cliques": part_cliques}[name](spark, sf_dir)


def clique_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(group, id): the groups whose pairs are the edges of ``cust_cliques``; a null key is in none."""
    keys = ("c_nationkey", "c_mktsegment")
    return table(spark, sf_dir, "customer").dropna(subset=list(keys)).select(F.struct(*keys).alias("group"), F.col("c_custkey").alias("id"))


def graph_sql(name: str) -> str:
    """SQL of a named graph over views with the tables' names."""
    if name in PLAIN:
        return PLAIN[name][1].format(**{t: t for t in PLAIN[name][0]})
    return {"web": WEB_SQL, "doc_line": DOC_LINES_SQL, "user_key": USER_KEYS_SQL, "powerlaw": powerlaw_sql(12).format(lineitem="lineitem"), "part_cliques": _part_cliques(30).format(part="part")}[name]


NAMES = [*PLAIN, "web", "doc_line", "user_key", "powerlaw", "part_cliques"]

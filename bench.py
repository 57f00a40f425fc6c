"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", "16")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "12g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from densegraph.functions import codecs
    from densegraph.operators import discover, hubs, prepare, store
    from densegraph.session import ship
    from densegraph.sources.graphs import graph
    from densegraph.storage import stored

    ship(spark)
    kept: dict = {}

    def edges(name):
        if name not in kept:
            kept[name] = stored(graph(spark, SF, name), name)
        return kept[name]

    def count(df):
        return df.agg(F.count("*")).first()[0]

    def reduce(name, rounds):
        kept["h", name] = hubs.reduce_graph(edges(name), 6, rounds)
        s = hubs.reduction_stats(edges(name), kept["h", name]).first()
        return {"e2": s["e2"], "e3": s["e3"], "gain": s["gain"], "hubs": s["hubs"]}

    def sizes(name):
        n, small = count(edges(name)), stored(prepare.relabel(kept["h", name].edges, prepare.order_by(kept["h", name].edges, "natural")), "order")
        seg = stored(codecs.encode(small, "chunk", group=8), "segments")
        return {"bits_per_edge_hub_chunk": round(codecs.size_bits(seg) / max(1, n), 4)}

    def neighbours(name):
        start = time.time()
        n = count(hubs.out_neighbors(kept["h", name], prepare.nodes(edges(name))))
        return {"us_per_neighbour": round((time.time() - start) * 1e6 / max(1, n), 3), "neighbours": n}

    def blocks(name):
        found, _ = store.extract_blocks(edges(name), sizes=(100, 30, 6))
        return {"blocks": count(found)}

    work = {
        "graph_cust_cliques": lambda: {"edges": count(edges("cust_cliques"))},
        "graph_order_part": lambda: {"edges": count(edges("order_part"))},
        "graph_web": lambda: {"edges": count(edges("web"))},
        "fingerprints_order_part": lambda: {"rows": count(discover.fingerprints(edges("order_part"), 2))},
        "reduce_cust_cliques": lambda: reduce("cust_cliques", 2),
        "reduce_web": lambda: reduce("web", 5),
        "sizes_web": lambda: sizes("web"),
        "neighbours_cust_cliques": lambda: neighbours("cust_cliques"),
        "expand_cust_cliques": lambda: {"edges": count(hubs.expand(kept["h", "cust_cliques"]))},
        "partitioned_cust_supp": lambda: {"hubs": count(hubs.reduce_partitioned(edges("cust_supp"), 10, 15, 5).hubs)},
        "blocks_web": lambda: blocks("web"),
    }
    seconds, facts = {}, {}
    for name, run in work.items():
        start = time.time()
        facts[name] = run()
        seconds[name] = round(time.time() - start, 3)
    print(json.dumps({"metric": "dense-block graph queries, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF.rstrip("/")), "facts": facts}))
    spark.stop()


if __name__ == "__main__":
    main()

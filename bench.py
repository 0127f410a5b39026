"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH", "")) if x)

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from frontier.operators import methods
    from frontier.operators.search import Options, placed, search, size_of
    from frontier.plans import measures
    from frontier.sources import generators as g
    from frontier.sources.tables import GRAPHS, load

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.sparkContext.setCheckpointDir("/tmp/checkpoints/bench")
    n = load(spark, SF_DIR, "part").count()
    scale = max(1, (n - 1).bit_length())
    graphs = {
        "order_part": GRAPHS["order_part"][0](spark, SF_DIR), "part_supp": GRAPHS["part_supp"][0](spark, SF_DIR), "uniform_d8": g.uniform(spark, n, 8),
        "uniform_d16": g.uniform(spark, n, 16), "uniform_d32": g.uniform(spark, n, 32), "rmat_d16": g.rmat(spark, scale, 16 << scale),
    }
    methods_of = {
        "plain": Options(method="plain"), "bitmap": Options(method="bitmap"), "bitmap_unchecked": Options(method="bitmap", check_first=False),
        "owner4": Options(method="owner", owners=4), "owner4_unbatched": Options(method="owner", owners=4, combine=False),
        "owner4_batched": Options(method="owner", owners=4, combine=False, batch=64),
    }
    seconds: dict[str, float] = {}
    detail: dict[str, dict] = {}

    def timed(key: str, own, options, root: int, m: int, size: int, degrees) -> dict:
        found = search(own, root, options, prepared=True, n=size)
        found.tree.write.format("noop").mode("overwrite").save()
        m_a = found.tree.join(degrees, "v").agg(F.sum("degree")).first()[0]
        seconds[key] = round(found.seconds, 3)
        sent = {name: sum(o.get(name, 0) for o in found.observed) for name in ("reads", "survivors", "claims", "tuples", "packets")}
        detail[key] = {"n": size, "m": m, "m_a": m_a, "coverage": round(m_a / m, 4), "levels": found.depth, "edges_per_s": round(m_a / found.seconds)} | sent
        return detail[key]

    warm = placed(g.uniform(spark, 64, 4))
    for method in ("bitmap", "owner4"):
        search(warm, 0, methods_of[method], prepared=True)
    for name, edges in graphs.items():
        own = placed(edges)
        size, m = size_of(own), own.count()
        degrees = own.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree")).checkpoint()
        root = methods.pick_roots(own, 1).first()[0]
        for method in methods_of if name == "order_part" else ("bitmap", "owner4") if name == "rmat_d16" else ("bitmap",):
            timed(f"bfs_{name}_{method}", own, methods_of[method], root, m, size, degrees)
        if name in ("order_part", "uniform_d16"):
            began = time.time()
            methods.bfs_sequential(own, root).tree.write.format("noop").mode("overwrite").save()
            seconds[f"bfs_{name}_sequential"] = round(time.time() - began, 3)
        if name == "uniform_d16":
            for threads in (1, 4):
                timed(f"bfs_{name}_{threads}_tasks", placed(edges, parts=threads), methods_of["bitmap"], root, m, size, degrees)
            for owners in (1, 8):
                timed(f"bfs_{name}_owner{owners}", own, Options(method="owner", owners=owners), root, m, size, degrees)
            for k in (1, 4):
                roots = methods.pick_roots(own, k).select(F.col("v").alias("graph_id"), "v")
                began = time.time()
                tree = methods.bfs_many(own, roots, shared_graph=True).tree
                wall = time.time() - began
                m_a = tree.join(degrees, "v").agg(F.sum("degree")).first()[0]
                seconds[f"many_{k}_roots"] = round(wall, 3)
                detail[f"many_{k}_roots"] = {"m_a": m_a, "edges_per_s": round(m_a / wall)}
    own = placed(graphs["order_part"])
    size = size_of(own)
    levels = measures.level_metrics(search(own, 0, Options(method="bitmap"), prepared=True, n=size).tree, own, size)
    total = levels.agg(*(F.sum(c).alias(c) for c in ("reads", "survivors", "claims", "remote_reads", "channel_rows", "channel_batches"))).first().asDict()
    chats = GRAPHS["conv_chain"][0](spark, SF_DIR)
    roots = chats.groupBy("graph_id").agg(F.min("src").alias("v"))
    for mode in ("lockstep", "isolated"):
        began = time.time()
        methods.bfs_many(chats, roots, mode=mode).tree.write.format("noop").mode("overwrite").save()
        seconds[f"many_conv_{mode}"] = round(time.time() - began, 3)
    for query in ("scan_lineitem_cols", "degree_stats", "win_next_event", "join_asof_events", "components_cust_order"):
        from frontier.plans import catalogue

        began = time.time()
        catalogue.queries()[query](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[query] = round(time.time() - began, 3)
    rate = lambda key: detail[key]["edges_per_s"]
    of = detail["bfs_order_part_bitmap"]
    shapes = {
        "check_cuts_claims": of["survivors"] < of["reads"],
        "combining_and_batching_cut_packets": max(detail[f"bfs_order_part_{x}"]["packets"] for x in ("owner4", "owner4_batched")) < detail["bfs_order_part_owner4_unbatched"]["packets"],
        "rate_grows_with_degree": rate("bfs_uniform_d8_bitmap") < rate("bfs_uniform_d16_bitmap") < rate("bfs_uniform_d32_bitmap"),
        "rmat_at_least_uniform": rate("bfs_rmat_d16_bitmap") >= rate("bfs_uniform_d16_bitmap"),
        "more_searches_more_edges_a_second": rate("many_4_roots") > rate("many_1_roots"),
        "coverage_within_2_percent": all(d["coverage"] >= 0.98 for d in detail.values() if "coverage" in d),
    }
    print(json.dumps({"metric": "bench_total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1], "detail": detail, "shapes": shapes, "order_part_counts": total}))
    spark.stop()


if __name__ == "__main__":
    main()

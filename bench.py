"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The graph ``web`` is compressed, ranked to a tolerance by each method, and ranked again as $BENCH_COPIES disjoint copies
(100 by default: 22 million links at sf0.1), where links and not the fixed cost of jobs make up a step.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    folder, cpus, copies = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_COPIES", "100"))
    shared = tempfile.mkdtemp(prefix="bench-")  # local mode: driver and executors are one process
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.checkpoint.dir", f"file://{shared}").config("spark.sql.warehouse.dir", f"{shared}/warehouse").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from relaygraph import catalog
    from relaygraph.compress.engine import compress, decompress
    from relaygraph.linalg.layout import prepare
    from relaygraph.linalg.spmv import multiply
    from relaygraph.rank.pagerank import pagerank
    from relaygraph.rank.salsa import salsa
    from relaygraph.sources.graphs import replicate

    took, facts = {}, {}

    def timed(name, f):
        began = time.time()
        out = f()
        took[name] = round(time.time() - began, 3)
        return out

    def keep(name, value):
        facts[name] = round(value, 4)

    g = timed("build_web", lambda: catalog.plain(spark, folder, "web"))
    c = timed("compress_web_8", lambda: compress(g, 8))
    keep("ratio_web", c.log[0]["edges_after"] / c.log[-1]["edges_after"])
    keep("seconds_a_phase", sum(x["seconds"] for x in c.log) / max(len(c.log) - 1, 1))
    keep("levels", c.levels_out)
    timed("decompress_web", lambda: decompress(c).count())
    methods = {"plain": g, "blackbox": c, "chain": c}
    steps = {}
    for m, h in methods.items():
        r = timed(f"pagerank_{m}_to_1e-3", lambda m=m, h=h: pagerank(h, tol=1e-3, method=m, max_iter=400))
        steps[m] = r.report.iterations
        facts |= {f"pagerank_{m}_iterations": steps[m], f"pagerank_{m}_converged": r.report.converged, f"pagerank_{m}_beta": round(r.beta, 4)}
    big = {"plain": timed("copies_plain", lambda: replicate(g, copies)), "relay": timed("copies_relay", lambda: replicate(c, copies))}
    timed("layout_plain", lambda: prepare(big["plain"], "out", "in"))
    timed("layout_relay", lambda: prepare(big["relay"], "out", "in"))
    facts["links_of_copies"], facts["relay_links_of_copies"] = (prepare(big[k], "out").edges for k in ("plain", "relay"))
    per = {}
    for m in methods:
        h = big["plain" if m == "plain" else "relay"]
        x = h.nodes.filter("id >= 0").select("id", (F.col("id") % 97).alias("x"))
        if m != "chain":
            timed(f"multiply_{m}", lambda h=h, x=x: multiply(h, x).agg(F.sum("x")).first())
        r = timed(f"pagerank_{m}_copies_3", lambda m=m, h=h: pagerank(h, tol=0.0, max_iter=3, method=m))
        per["pagerank", m] = r.report.sec_per_iter
        r = timed(f"salsa_{m}_copies_2", lambda m=m, h=h: salsa(h, tol=0.0, max_iter=2, method=m))
        per["salsa", m] = r.report.sec_per_iter
        for k in ("pagerank", "salsa"):
            keep(f"{k}_{m}_sec_per_iter", per[k, m])
            keep(f"{k}_{m}_million_links_per_sec", facts["links_of_copies"] / per[k, m] / 1e6)
    for m in ("blackbox", "chain"):
        keep(f"pagerank_{m}_speedup_total", per["pagerank", "plain"] * steps["plain"] / (per["pagerank", m] * steps[m]))
        for k in ("pagerank", "salsa"):
            keep(f"{k}_{m}_speedup_per_iter", per[k, "plain"] / per[k, m])
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "facts": facts, "sf": folder}))
    spark.stop()


if __name__ == "__main__":
    main()

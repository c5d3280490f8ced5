"""Headline queries on $BENCH_SF_DIR with $BENCH_CPUS threads; prints one JSON line.

The grids of the experiments: every query under every module (G1), averages over document sizes against the other
evaluators (G2), pointer and succinct form (G3), navigation cache on and off (G4), constants of falling frequency (G5). Times are medians of
three runs, or after 150 seconds single runs. Stores are made before, and what that takes is given; the built-in evaluator, which is given html, is compared with Minimum
both without and with its share of the shredding.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from treepaths import catalog, metrics
from treepaths.plans import interval, local
from treepaths.sources import store

QUERIES = ("w_a1", "w_a2", "w_a3", "w_a4", "w_a5", "w_a6", "w_a7", "w_b2", "w_b3", "w_b4", "w_q1", "w_q2", "w_q3", "w_q4", "w_q5", "w_q6")
PATH = "//nav//a"
#: Falling frequency of the answers.
SWEEP = {"returned": "//order[.//l_returnflag='R']/o_orderdate", "one quantity": "//order[.//l_quantity=42]/o_orderdate", "quantity and flag": "//order[.//l_quantity=42 and .//l_returnflag='R']/o_orderdate", "first line": "//lineitem[l_linenumber=1 and l_quantity=50]/parent::order/o_orderdate"}


def main() -> None:
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    os.environ["PYTHONPATH"] = os.pathsep.join([os.path.dirname(os.path.abspath(__file__)), os.environ.get("PYTHONPATH", "")])
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    queries, start = catalog.queries(), time.time()
    timed = lambda what: round(metrics.seconds(what, 3 if time.time() - start < 150 else 1), 3)  # noqa: E731  # fewer runs on a slow machine
    run = lambda key, at=d: lambda: metrics.drained(queries[key](spark, at))
    run("op_eq")()
    made = {}
    for name in ("star", "events", "corpus", "conv", "pages"):
        began = time.time()
        store.STORES[name](spark, d)
        made[name] = round(time.time() - began, 2)
    took: dict[str, float] = {}
    grid: dict[str, dict[str, float]] = {}
    for w in QUERIES:
        ways = ["td", "bu", "min", *(["minval"] if w[:3] == "w_q" and w != "w_q1" else [])]
        run(f"m_{w}_min")()  # plans of the query are compiled once
        grid[w] = {way: timed(run(f"m_{w}_{way}")) for way in ways}
        took |= {f"m_{w}_{way}": s for way, s in grid[w].items()}
    for key in ("m_w_a2p_local", "m_w_a2p_succinct", "m_w_a2p_binary_td", "m_w_a2p_binary_bu", "m_w_a2p_binary_min", "m_w_a2p_succinct_min", "b_w_a2p_builtin", "b_w_a2p_relational", "b_w_a2p_structural", "m_w_a2p_min", "m_w_b2_nocache", "m_w_b2_binary_bu"):
        took[key] = timed(run(key))
    sizes, folder = {}, os.path.dirname(d.rstrip("/"))
    for at in sorted({d, *(f"{folder}/{n}" for n in ("sf0.001", "sf0.01", "sf0.1") if os.path.isdir(f"{folder}/{n}"))}):
        nodes = store.pages(spark, at).nodes.count()
        sizes[os.path.basename(at)] = {"nodes": nodes} | {key: round(metrics.seconds(run(key, at), 1), 3) for key in ("m_w_a2p_min", "b_w_a2p_builtin", "b_w_a2p_relational", "b_w_a2p_structural")}
    sweep = {}
    star = store.star(spark, d)
    for name, query in SWEEP.items():
        answers = interval.evaluate(star, query).count()
        sweep[name] = {"answers": answers} | {way: round(metrics.seconds(lambda way=way, query=query: metrics.drained(interval.evaluate(star, query, way)), 1), 3) for way in ("top_down", "bottom_up", "by_value")}
    html = spark.read.parquet(f"{d}/pages.parquet")
    work = {way: local.costs(html, PATH, how).first().asDict() for way, how in (("td", "top_down"), ("bu", "bottom_up"), ("min", "minimum"))}
    cache = {on: local.costs(html, "//b/ancestor::p", "bottom_up", on).first()["moves_fired"] for on in (True, False)}
    memory = queries["c_bytes_per_node"](spark, d).first().asDict()
    charged = metrics.split_time(spark, d, PATH)
    with_shredding = charged["translate"] + charged["shred"] + charged["query"]
    out = {
        "metric": "path queries, total seconds", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": d.rsplit("sf", 1)[-1], "stores": made,
        "ratios": {w: {f"{x}/min": round(t / ways["min"], 2) for x, t in ways.items() if x != "min"} for w, ways in grid.items()},
        "average": {way: round(metrics.average({w: ways[way] for w, ways in grid.items()}), 3) for way in ("td", "bu", "min")},
        "builtin/min": round(took["b_w_a2p_builtin"] / took["m_w_a2p_min"], 2), "builtin/min with shredding": round(took["b_w_a2p_builtin"] / with_shredding, 2), "builtin/local": round(took["b_w_a2p_builtin"] / took["m_w_a2p_local"], 2),
        "sizes": sizes, "fit of min": metrics.fit([s["nodes"] for s in sizes.values()], [s["m_w_a2p_min"] for s in sizes.values()]) if len(sizes) > 1 else None,
        "sweep": sweep, "moves": work, "moves td/min, bu/min": [round(work[x]["moves_fired"] / work["min"]["moves_fired"], 2) for x in ("td", "bu")], "moves without/with cache": round(cache[False] / cache[True], 2),
        "bytes": memory, "succinct/pointer": round(memory["succinct_bytes"] / memory["pointer_bytes"], 3), "split": {k: round(v, 3) for k, v in charged.items()},
    }
    print(json.dumps(out))


if __name__ == "__main__":
    main()

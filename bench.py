"""Headline queries, timed: prints one JSON line.

BENCH_SF_DIR names the folder of tables (default /root/testdata/sf0.1), BENCH_CPUS the cores of local mode.
Rank, distance, keyword search, components and spanning forest run beside the methods they are compared with, all
under the same settings, without broadcasts, and writing their state once an iteration. Memory budgets of the methods
that hold subgraphs are the share of the reported larger graph that a reducer's 2,048 MB held there, a twelfth
of its edges. "ratios" holds baseline seconds over ours, "sweeps" seconds by size and by machines (shuffle partitions),
with scale and speed-up curves, "measures" what the measured runs sent and held.
"""

from __future__ import annotations

import json
import math
import os
import sys
import time
from pathlib import Path

ROOT = str(Path(__file__).resolve().parent)
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"


def main() -> None:
    from pyspark.sql import SparkSession

    from roundgraph.algorithms.components import components
    from roundgraph.algorithms.distance import bfs
    from roundgraph.algorithms.forest import spanning_forest
    from roundgraph.algorithms.keyword import keyword_search
    from roundgraph.algorithms.rank import pagerank
    from roundgraph.baselines.components import hash_greater_to_min, hash_to_min
    from roundgraph.baselines.forests import msf_multi_round, msf_one_round
    from roundgraph.baselines.generic import bfs_generic, keyword_search_generic, pagerank_generic
    from roundgraph.costs.classes import machine_sweep, scale_curve, speedup_curve
    from roundgraph.operators.subgraph import sample_subgraph
    from roundgraph.plans.rounds import BudgetExceeded, Meter, RoundRunner
    from roundgraph.queries.graphs import WORDS, weighted
    from roundgraph.sources.derive import GRAPHS
    from roundgraph.tables import GraphTables

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.autoBroadcastJoinThreshold", "-1")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    measures: dict[str, dict] = {}

    def run_of(method, measure=False) -> tuple[float, Meter]:
        meter, began = Meter(measure=measure), time.time()
        try:
            method(meter).write.format("noop").mode("overwrite").save()
            return round(time.time() - began, 3), meter
        except BudgetExceeded:
            return float("inf"), meter

    def timed(name, method, measure=False) -> None:
        seconds[name], _ = run_of(method)
        print(name, seconds[name], file=sys.stderr, flush=True)
        if measure:
            _, m = run_of(method, True)
            costs = {k: int(m.most(k)) for k in ("task_rows", "task_bytes", "held_bytes")}
            measures[name] = {"iterations": m.iterations, "exchanges": m.rounds, "sent_rows": m.sent_rows, "sent_bytes": int(m.total("sent_bytes")), "step_rows": m.peak_rows, **costs, "cpu_seconds": round(m.total("cpu_seconds"), 2), "group_rows": m.max_group_rows}

    def stored(g):
        """The derived graph written once, so that methods are compared and not derivations."""
        run = RoundRunner(spark)
        return GraphTables(run.write(g.nodes, "nodes", keep=True)[0], run.write(g.edges, "edges", keep=True)[0], g.directed)

    graphs = {name: stored(GRAPHS[name](spark, sf)) for name in ("next", "order", "chain", "trade", "kw", "session", "coorder")}
    graphs["order_w"] = stored(weighted("order")(spark, sf))
    run_of(lambda m: components(graphs["trade"], meter=m))
    run_of(lambda m: hash_to_min(graphs["trade"], meter=m))

    timed("pagerank_next_6", lambda m: pagerank(graphs["next"], 6, chain=1, meter=m), True)
    timed("pagerank_generic_6", lambda m: pagerank_generic(graphs["next"], 6, jobs=1, meter=m), True)
    timed("pagerank_generic_two_jobs_6", lambda m: pagerank_generic(graphs["next"], 6, meter=m))
    timed("pagerank_next_6_chained", lambda m: pagerank(graphs["next"], 6, meter=m))
    timed("pagerank_next_2", lambda m: pagerank(graphs["next"], 2, chain=1, meter=m))
    timed("pagerank_next_10", lambda m: pagerank(graphs["next"], 10, chain=1, meter=m))
    timed("bfs_order_6", lambda m: bfs(graphs["order"], 1, 6, meter=m), True)
    timed("bfs_generic_6", lambda m: bfs_generic(graphs["order"], 1, 6, jobs=1, meter=m), True)
    timed("bfs_generic_two_jobs_6", lambda m: bfs_generic(graphs["order"], 1, 6, meter=m))
    timed("kws_trade_3", lambda m: keyword_search(graphs["kw"], WORDS, 3, chain=1, meter=m))
    timed("kws_generic_3", lambda m: keyword_search_generic(graphs["kw"], WORDS, 3, jobs=1, meter=m))
    for name in ("trade", "order", "session", "chain"):
        timed(f"cc_{name}", lambda m, n=name: components(graphs[n], meter=m), name in ("order", "chain"))
        timed(f"cc_h2m_{name}", lambda m, n=name: hash_to_min(graphs[n], meter=m), name in ("order", "chain"))
    timed("cc_unpruned_order", lambda m: components(graphs["order"], prune_internal_edges=False, meter=m))
    held = graphs["order"].edges.count() // 12
    timed("cc_hg2m_order", lambda m: hash_greater_to_min(graphs["order"], memory_budget_rows=held, meter=m))
    timed("msf_order", lambda m: spanning_forest(graphs["order_w"], meter=m))
    timed("msf_unpruned_order", lambda m: spanning_forest(graphs["order_w"], prune_internal_edges=False, meter=m))
    timed("msf_coorder", lambda m: spanning_forest(graphs["coorder"], meter=m), True)
    held, n = graphs["coorder"].edges.count() // 12, graphs["coorder"].nodes.count()
    eps = math.log(held) / math.log(n) - 1
    timed("msf_one_round_coorder", lambda m: msf_one_round(graphs["coorder"], 8, memory_budget_rows=held, meter=m))
    timed("msf_multi_round_coorder", lambda m: msf_multi_round(graphs["coorder"], eps, memory_budget_rows=held, meter=m))

    methods = {
        "rank": ("next", lambda g, m: pagerank(g, 6, chain=1, meter=m)),
        "distance": ("order", lambda g, m: bfs(g, 1, 6, meter=m)),
        "components": ("order", lambda g, m: components(g, meter=m)),
        "components_trade": ("trade", lambda g, m: components(g, meter=m)),
        "components_chain": ("chain", lambda g, m: components(g, meter=m)),
        "hash_to_min": ("order", lambda g, m: hash_to_min(g, meter=m)),
        "forest": ("order_w", lambda g, m: spanning_forest(g, meter=m)),
    }
    sweeps: dict[str, dict] = {}
    for name, (graph, method) in methods.items():
        sizes = (20, 40, 60, 80, 100) if name == "components" else (20, 60, 100)
        by_size = {p: run_of(lambda m, g=stored(sample_subgraph(graphs[graph], p)): method(g, m))[0] for p in sizes}
        sweep = machine_sweep(lambda m: method(graphs[graph], m), spark, (4, 16) if name in ("components_trade", "components_chain", "hash_to_min") else (4, 10, 16))
        by_machines = {t: round(s, 3) for t, s, _ in sweep}
        curves = {"scale": {k: round(v, 3) for k, v in scale_curve(by_size).items()}, "speed_up": {k: round(v, 3) for k, v in speedup_curve(by_machines).items()}}
        sweeps[name] = {"size": by_size, "machines": by_machines, "communication": {t: int(m.most("task_rows")) for t, _, m in sweep}, **curves}
        print(name, by_size, by_machines, file=sys.stderr, flush=True)

    pairs = {"rank": ("pagerank_generic_6", "pagerank_next_6"), "distance": ("bfs_generic_6", "bfs_order_6"), "keywords": ("kws_generic_3", "kws_trade_3")}
    pairs |= {f"components_{n}": (f"cc_h2m_{n}", f"cc_{n}") for n in ("trade", "order", "session", "chain")}
    pairs |= {"components_greater_order": ("cc_hg2m_order", "cc_order"), "forest_one_round": ("msf_one_round_coorder", "msf_coorder"), "forest_multi_round": ("msf_multi_round_coorder", "msf_coorder")}
    ratios = {k: None if seconds[a] == float("inf") else round(seconds[a] / seconds[b], 3) for k, (a, b) in pairs.items()}
    shown = {k: None if v == float("inf") else v for k, v in seconds.items()}
    ours = ("pagerank_next_6", "bfs_order_6", "kws_trade_3", "cc_trade", "cc_order", "cc_session", "cc_chain", "msf_order", "msf_coorder")
    total = round(sum(shown[k] for k in ours), 3)
    print(json.dumps({"metric": "seconds of our methods together", "value": total, "unit": "sec", "queries": shown, "ratios": ratios, "sweeps": sweeps, "measures": measures, "sf": sf}))
    spark.stop()


if __name__ == "__main__":
    main()

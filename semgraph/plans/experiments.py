"""Timed experiments: python -m semgraph.plans.experiments [components|sweep] [sf_dir]. Prints JSON lines."""

from __future__ import annotations

import json
import statistics
import sys

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from semgraph.components import methods
from semgraph.model import SemanticGraph
from semgraph.operators import stconn
from semgraph.plans.metrics import predict_visited, timed_run
from semgraph.session import local_session, stage_table

RACE = {
    "overrun": lambda g: methods.label_overrun(g),
    "three_phase": lambda g: methods.label_three_phase(g),
    "three_phase_2_rounds": lambda g: methods.label_three_phase(g, cover_rounds=2),
    "star": lambda g: methods.connected_components(g, "star"),
}


def component_race(g: SemanticGraph, repeats: int = 3) -> dict[str, dict]:
    """Seconds (median), rounds and pairs of each method: one warm-up each, then repeats in turning order."""
    g = SemanticGraph(stage_table(g.vertices, "vertices"), stage_table(g.arcs, "arcs"))
    seconds: dict[str, list[float]] = {k: [] for k in RACE}
    out: dict[str, dict] = {}
    for turn in range(repeats + 1):
        for name in list(RACE) if turn % 2 else reversed(RACE):

            def run(name=name):
                found = RACE[name](g)
                found.labels.write.format("noop").mode("overwrite").save()
                return found

            found, took = timed_run(run)
            if turn:
                seconds[name].append(took)
            out[name] = {"rounds": found.rounds, "pairs": found.pairs_count}
    for name, own in seconds.items():
        out[name] |= {"median": round(statistics.median(own), 2), "seconds": [round(x, 2) for x in own]}
    return out


def st_sweep(spark: SparkSession, sizes: list[int], degree: int = 8, pairs: int = 20):
    """Visited vertices and seconds of two- and one-ended searches of uniform graphs of growing size, one degree."""
    from semgraph.plans.catalog import sweep_pairs
    from semgraph.sources.generate import uniform_random

    for n in sizes:
        g = uniform_random(spark, n, degree)
        g = SemanticGraph(g.vertices, stage_table(g.arcs, "arcs"))
        out = {"vertices": n, "predicted": predict_visited(n, degree)}
        for name, sided in (("two_sided", 2), ("one_sided", 1)):
            visited = F.avg(F.when(F.col("distance").isNotNull(), F.col("visited_s") + F.col("visited_t")))
            found, took = timed_run(lambda sided=sided: stconn.st_connect_many(g, sweep_pairs(spark, n, pairs), sided=sided).agg(F.count("distance"), F.avg("distance"), visited).first())
            out[name] = {"connected": found[0], "distance": found[1], "visited": found[2], "seconds": round(took, 2)}
        yield out


def main() -> None:
    from semgraph.sources.generate import powerlaw
    from semgraph.sources.views import typed_graph

    what, sf_dir = (sys.argv[1:] + ["components", "/root/testdata/sf0.1"][len(sys.argv) - 1 :])[:2]
    spark = local_session(8, **{"spark.ui.showConsoleProgress": "false"})
    spark.sparkContext.setLogLevel("ERROR")
    if what == "sweep":
        for row in st_sweep(spark, [1 << p for p in range(12, 19)]):
            print(json.dumps(row), flush=True)
        return
    for name, g in (("powerlaw_1024", powerlaw(spark)), ("order_part", typed_graph(spark, sf_dir))):
        print(json.dumps({"graph": name, "methods": component_race(g)}), flush=True)


if __name__ == "__main__":
    main()

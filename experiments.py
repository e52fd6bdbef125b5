"""Experiment workloads: reduction, latency with and without pruning, batch sizes, workers.

python experiments.py [sf_dir] [cores...]: one JSON line for each run.
"""

import json
import os
import sys
import tempfile

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main(sf: str, cores: list[str]) -> None:
    from pyspark.sql import SparkSession

    from duograph import catalogue as C
    from duograph.operators import metrics
    from duograph.operators.baseline import SequentialNeighbourhoodMatcher
    from duograph.operators.delta import DeltaMatcher
    from duograph.operators.prune import reduction
    from duograph.operators.simulate import bootstrap
    from duograph.plans.query import SHAPES
    from duograph.sources.plant import update_batch

    for n in cores:
        spark = SparkSession.builder.master(f"local[{n}]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
        spark.sparkContext.setLogLevel("ERROR")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="duograph-exp-"))
        for graph in ("succession", "handoff", "trade"):
            for shape, make in SHAPES.items():
                q = make(C.N)
                g, held = C.held_out(spark, sf, graph, q)
                row = reduction(g, bootstrap(g, q)).first()
                print(json.dumps({"run": "reduction", "graph": graph, "query": shape, "d": q.diameter, "workers": n, **row.asDict()}), flush=True)
                every = update_batch(g.edges, held).orderBy("seq")
                for size in (1, 10, 100, 1000):
                    u = every.limit(size).cache()
                    count = u.count()
                    for prune in ("dual", False):
                        m = DeltaMatcher(q, "anchored", prune)
                        _, out = metrics.step_metrics(m, m.initialise(g), u, count)
                        print(json.dumps({"run": "latency", "graph": graph, "query": shape, "workers": n, **out}), flush=True)
                    if shape == "clique5" and size <= 100:
                        _, ms = metrics.timed(lambda: SequentialNeighbourhoodMatcher(q).step(g, u))
                        print(json.dumps({"run": "sequential", "graph": graph, "query": shape, "batch_size": count, "latency_ms": ms}), flush=True)
                    u.unpersist()
        spark.stop()


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01", sys.argv[2:] or ["4"])

"""Headline queries, timed; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from tristream.operators import bucketmin, edges, estimate, triangles
from tristream.operators.baselines import bottomk, curves, others
from tristream.session import local_session
from tristream.sources import streams
from tristream.sources.tables import run_to_nowhere, settled

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
K = 16384


def main() -> None:
    spark = local_session(CPUS, max(8, CPUS))
    seconds: dict[str, float] = {}

    def timed(name: str, make) -> None:
        """Seconds to make and compute a result: some write a small table on the way."""
        began = time.perf_counter()
        run_to_nowhere(make())
        seconds[name] = round(time.perf_counter() - began, 3)

    run_to_nowhere(spark.range(1000).groupBy("id").count())
    built = {}
    for name in ("event", "part", "supp"):
        began = time.perf_counter()
        arrivals = settled(streams.BUILDERS[name](spark, SF_DIR))
        seconds[f"build_{name}"] = round(time.perf_counter() - began, 3)
        began = time.perf_counter()
        facts = settled(edges.edge_facts(arrivals))
        seconds[f"facts_{name}"] = round(time.perf_counter() - began, 3)
        built[name] = (arrivals, facts)
    for name, (arrivals, facts) in built.items():
        timed(f"bucket_sample_{name}", lambda: bucketmin.bucket_sample(arrivals, K, impl="xx64"))
        timed(f"bottom_k_sample_{name}", lambda: bottomk.bottom_k_sample(arrivals, K, impl="xx64"))
        timed(f"estimate_final_{name}", lambda: estimate.estimate_final(arrivals, K))
        timed(f"bottom_k_final_{name}", lambda: bottomk.bottom_k_final(arrivals, K, impl="xx64"))
        timed(f"fixed_p_hash_{name}", lambda: others.fixed_p_hash(facts, 0.05, impl="xx64"))
        timed(f"estimate_over_time_{name}", lambda: estimate.estimate_over_time(arrivals, K))
        timed(f"bottom_k_curve_{name}", lambda: bottomk.bottom_k_curve(edges.edge_facts(arrivals), K, impl="xx64"))
        timed(f"exact_triangles_{name}", lambda: triangles.count_triangles(facts))
    timed("estimate_directed_event", lambda: estimate.estimate_directed_final(built["event"][0], K))
    timed("edge_wedge_event", lambda: others.edge_wedge(built["event"][1], 0.1, 0.1, impl="xx64"))
    timed("edge_wedge_curve_event", lambda: curves.edge_wedge_curve(built["event"][1], 0.1, 0.1, impl="xx64"))
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()

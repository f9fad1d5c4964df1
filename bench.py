"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

`methods` has, for each way of profiling one trace: requests per second (in millions), the peak of the JVM's heap pools while it ran (MB),
and its speed against the ladder of exact counters.
"""

from __future__ import annotations

import json
import os
import time

from misscurve import registry
from misscurve.operators import baselines as B
from misscurve.operators import histogram as H
from misscurve.operators import sampling as P
from misscurve.plans.measures import log_sizes
from misscurve.session import local_session
from misscurve.sources import traces as TR

HEADLINE = ("trace_events", "rth_full", "rth_binned", "miss_curve", "miss_curve_orders", "samp_random", "samp_reservoir", "forward_curve", "footprint", "corun_rates", "depth_dominance", "ladder_exact")


def drained(df):
    df.write.format("noop").mode("overwrite").save()


def heap_pools(spark):
    beans = spark._jvm.java.lang.management.ManagementFactory.getMemoryPoolMXBeans()
    return [x for x in beans if x.getType().toString() == "Heap memory"]


def profiled(spark, trace, sizes, n):
    """Each method on the same stored trace, to its histogram or curve."""
    ways = {
        "full": lambda: H.bin_histogram(H.reuse_times(trace)),
        "random_0.01": lambda: P.sample_histogram(P.sample_random(trace, 0.01, n=n)),
        "reservoir_1024": lambda: P.sample_histogram(P.sample_reservoir(trace, 0.01, 1024)),
        "hashed_1024": lambda: B.spatial_curve(trace, sizes, size=1024),
        "ladder_exact": lambda: B.counter_ladder(trace, max(1, n // 60), sizes),
        "ladder_hll": lambda: B.counter_ladder(trace, max(1, n // 60), sizes, counter="hll", delta=0.02),
    }
    out = {}
    for name, way in ways.items():
        spark._jvm.System.gc()
        for pool in heap_pools(spark):
            pool.resetPeakUsage()
        began = time.time()
        drained(way())
        took = time.time() - began
        out[name] = {"mreq_per_s": round(n / took / 1e6, 4), "peak_heap_mb": round(sum(x.getPeakUsage().getUsed() for x in heap_pools(spark)) / 1e6)}
    for x in out.values():
        x["speed_up"] = round(x["mreq_per_s"] / max(out["ladder_exact"]["mreq_per_s"], 1e-9), 2)
    return out


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local_session(os.environ.get("BENCH_CPUS", "4"))
    queries, took = registry.queries(), {}
    queries["trace_events"](spark, sf).count()  # starts the session's code paths
    for name in HEADLINE:
        began = time.time()
        drained(queries[name](spark, sf))
        took[name] = round(time.time() - began, 3)
    trace = TR.lineitem(spark, sf).persist()
    n = trace.count()
    sizes = log_sizes(trace, 4).persist()
    sizes.count()
    methods = profiled(spark, trace, sizes, n)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf, "requests": n, "full_trace_mreq_per_s": methods["full"]["mreq_per_s"], "methods": methods}))


if __name__ == "__main__":
    main()

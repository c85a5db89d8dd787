"""Times the headline queries, and the phases of the full method; prints one JSON line."""

import json
import os
import time

from pyspark.sql import SparkSession

from edgeveil.functions.channel import Budget
from edgeveil.functions.noise import Noise
from edgeveil.operators import curator, vertex_side
from edgeveil.operators import estimators as est
from edgeveil.sources.graphs import dropped, load, released

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
NOISE, BUDGET = Noise(1, "xxhash64"), Budget()


def phases(g, took: dict, name: str) -> None:
    """The full method at p = q = 2 step by step."""
    start = time.time()

    def done(phase: str) -> None:
        nonlocal start
        took[f"phase_{phase}_{name}"] = round(time.time() - start, 2)
        start = time.time()

    degrees = released(est.noisy_degrees(g, BUDGET.parts[0], NOISE), "degrees")
    done("degrees")
    noisy = released(est.randomize(g, BUDGET.parts[1], NOISE, 2), "noisy")
    done("noisy_graph")
    sent = vertex_side.reports(g, noisy, 2, BUDGET, NOISE, (1, 2), (1,))
    done("reports")
    curator.tuple_estimates(sent, degrees, 2, BUDGET, "average", 2).agg({"f": "sum", "s2": "sum"}).collect()
    done("estimate")
    dropped(degrees, noisy, sent)


def main() -> None:
    spark = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.sql.shuffle.partitions", "16").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    took = {}

    def timed(name: str, run) -> None:
        start = time.time()
        run().collect()
        took[name] = round(time.time() - start, 2)

    for recipe in ("bulk", "hour"):
        g = load(spark, SF, recipe)
        timed(f"exact_22_{recipe}", lambda g=g: est.exact(g, 2, 2))
        for m in est.METHODS:
            timed(f"{m}_22_{recipe}", lambda g=g, m=m: est.estimates(g, 2, 2, BUDGET, NOISE, [m]))
        phases(g, took, recipe)
    timed("all_methods_2q_hour", lambda: est.estimates(load(spark, SF, "hour"), 2, range(2, 11), BUDGET, NOISE))
    timed("dual_23_ret", lambda: est.estimates(load(spark, SF, "ret"), 2, 3, BUDGET, NOISE, ["all_centre_dual"]))
    timed("dual_33_nation", lambda: est.estimates(load(spark, SF, "nation"), 3, 3, BUDGET, NOISE, ["all_centre_dual"]))
    timed("dual_33_hour_sampled", lambda: est.estimates(load(spark, SF, "hour"), 3, 3, BUDGET, NOISE, ["all_centre_dual"], tau=100_000))
    print(json.dumps({"metric": "total time of the counting queries", "value": round(sum(v for k, v in took.items() if not k.startswith("phase_")), 2), "unit": "sec", "queries": took, "sf": SF}))


if __name__ == "__main__":
    main()

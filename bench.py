"""Times headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import time

from prefroute import catalog
from prefroute.session import local_session

NAMES = [
    "p_trips_gap", "p_nearest_segment", "p_bridged_routes", "w10_chain", "b_transition_stops", "b_user_behavior_matrix", "t_hist_stops", "t_weighted_counts",
    "m_route_cost", "s_shortest_distance", "rec_none", "rec_pref", "op_asof_last_reading", "op_rollup_behaviors",
]


def main() -> None:
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = local_session(cpus, 16, "16g")
    queries = {n: catalog.QUERIES[n] for n in NAMES}
    try:
        from prefroute.llm.queries import QUERIES
    except ImportError:
        QUERIES = {}
    queries |= {n: f for n, f in QUERIES.items() if n.startswith("op")}
    spark.read.parquet(f"{d}/events.parquet").count()
    took = {}
    for name, f in queries.items():
        began = time.time()
        f(spark, d).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 2)
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": os.path.basename(d.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()

"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from silofd import workloads
from silofd.operators.groups import Group
from silofd.plans import discover
from silofd.session import local_session


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), int(os.environ.get("BENCH_CPUS", "4"))
    spark = local_session(cpus, 8)
    spark.sparkContext.setLogLevel("ERROR")
    workloads.QUERIES["union_fds_nation_plain"](spark, sf_dir).collect()  # warm-up
    # parties hold their rows before a run begins, so the split of the 625-row set is not timed; the other queries time it
    balance = workloads.balance_relation(spark)
    strong = Group.profile("modp3072")
    tasks = {
        # published: plain 0.5 s (union) and 0.4 s (congenial), secure 9.0 s and 3.5 s
        "balance_union_plain": lambda: discover.discover_union(balance).frame().collect(),
        "balance_congenial_plain": lambda: discover.discover_congenial(balance).frame().collect(),
        "balance_union_secure_toy256": lambda: discover.discover_union(balance, "secure").frame().collect(),
        "balance_union_secure_modp3072": lambda: discover.discover_union(balance, "secure", group=strong).frame().collect(),
        "balance_congenial_secure_modp3072": lambda: discover.discover_congenial(balance, "secure", group=strong).frame().collect(),
    }
    for name in ("customer", "part", "orders", "events"):
        tasks[f"union_fds_{name}_plain"] = lambda name=name: workloads.QUERIES[f"union_fds_{name}_plain"](spark, sf_dir).collect()
        tasks[f"congenial_fds_{name}"] = lambda name=name: workloads.QUERIES[f"congenial_fds_{name}"](spark, sf_dir).collect()
    for name in ("errors_all_sets_part", "overlap_linear_part_m4", "overlap_naive_part_m4", "guided_union_fds_customer", "stream_fd_state_events"):
        tasks[name] = lambda name=name: workloads.QUERIES[name](spark, sf_dir).collect()
    took = {}
    for name, task in tasks.items():
        began = time.perf_counter()
        task()
        took[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "total wall clock of headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()

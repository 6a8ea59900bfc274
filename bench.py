"""Headline queries, timed: one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the tables and the cores."""

from __future__ import annotations

import json
import os
import time

from bipartia.session import local_session

HEADLINE = (
    "count_cust_part_2_2", "count_user_hour_3_3", "count_user_prop_2_6", "count_page_link_4_4", "count_doc_token_2_2",
    "fixed_u_page_link_3_3", "fixed_v_page_link_3_3", "noreduce_page_link_3_3", "vwalk_page_link_2_2",
    "butterfly_user_prop", "butterfly_priority_user_hour", "maximal_expand_page_link_3_3",
    "prob_prune_count_cust_part_2_2", "prob_verify_count_cust_part_2_2", "gnn_bicliques",
)


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local_session(int(os.environ.get("BENCH_CPUS", "8")), "bench")
    from bipartia.plans.queries import queries

    known, took = queries(), {}
    known["participation_u"](spark, sf_dir).collect()  # starts workers and compiles
    for name in HEADLINE:
        began = time.time()
        known[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
    told = {"metric": "headline queries", "value": round(sum(took.values()), 3), "unit": "sec"}
    print(json.dumps(told | {"queries": took, "sf": sf_dir.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()

"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from kcds import queries as engine
from kcds.session import build_session

HEADLINE = ["clique3_count_part_co1", "clique3_count_events_300s", "clique4_count_supp_30", "clique_core3_hindex_page_href2", "cc_star_doc_exact", "densest2_doc_exact", "densest3_doc_exact", "densest3_doc_line2", "densest3_part_co2", "densest3_emb_30", "prune_report3_emb_30", "edges_page_href2"]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = build_session(cpus, max(8, int(cpus) if cpus.isdigit() else 8), "8g")
    spark.sparkContext.setLogLevel("ERROR")
    run = engine.queries()
    took: dict[str, float] = {}
    for name in sys.argv[1:] or HEADLINE:
        began = time.monotonic()
        run[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.monotonic() - began, 3)
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rstrip("/").rpartition("sf")[2]}))


if __name__ == "__main__":
    main()

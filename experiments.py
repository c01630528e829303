"""Runs the experiment workloads over the given tables and prints one JSON row for each measure.

    python experiments.py [sf_dir] [distance|labels|memory|build ...]
"""

import json
import sys

from pyspark.sql import SparkSession

from labelreach.plans import workloads as W
from labelreach.plans.hierarchy import Options
from labelreach.queries.base import LABELS, graph

#: Views of each experiment, and the part of the graph's bytes that the core may have.
VIEWS = {"distance": ("part_chain", "event_flow"), "labels": ("part_chain",), "memory": ("page_links", "part_chain"), "build": ("page_links", "doc_kin", "part_chain32")}


def main(sf_dir: str, chosen: list[str]) -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.driver.memory", "6g").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in chosen:
        for view in VIEWS[name]:
            g = graph(spark, sf_dir, view)
            part = Options(core_budget_bytes=12 * g.edges.count())
            run = {
                "distance": lambda g=g, v=view, o=part: W.run_distance(g, LABELS[v], o),
                "labels": lambda g=g, v=view, o=part: W.run_labels(g, LABELS[v], o),
                "memory": lambda g=g, v=view: W.run_memory(g, LABELS[v]),
                "build": lambda g=g: W.run_build(g, 7),
            }[name]
            for row in run():
                print(json.dumps({"experiment": name, "view": view} | row), flush=True)
    spark.stop()


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01", sys.argv[2:] or list(VIEWS))

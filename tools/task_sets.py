"""python tools/task_sets.py SF [markov]: run times over cumulative task sets of matched category pairs.

Matched pairs are dealt to four sets of nearly equal volume; sets 1, 1-2, 1-3 and all are
solved in turn, on graphs built before the clock starts: the whole of it by the wall clock, and
the least, mean and largest time of a task's kernel. With ``markov`` Markov clustering as well.
"""

import json
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

sys.path.insert(0, __file__.rsplit("/", 2)[0])
from taxalign import fixtures, workloads
from taxalign.baselines.markov import markov_mapping
from taxalign.graph import solve
from taxalign.graph.build import graph_stats
from taxalign.graph.components import components
from taxalign.mapping import CURATED, solved_mapping
from taxalign.measure.accuracy import deal
from taxalign.queries import queries
from taxalign.session import stage


def main(sf: str, with_markov: bool) -> None:
    folder = f"/root/testdata/{sf}"
    spark = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    sets = stage(deal(queries()["matched_volume"](spark, folder)), "sets")
    ents = fixtures.leaf_member(spark, folder, "curated").select(F.col("cat_id").alias("c1"), F.concat(F.lit(CURATED), "ent_id").alias("u"))
    edges = stage(workloads.graph(spark, folder), "graph")
    bags = stage(workloads.bags(spark, folder), "bags")

    def clocked(f) -> float:
        began = time.time()
        f()
        return round(time.time() - began, 1)

    def tasks(part, markov: bool) -> list[float]:
        t = solve.task_seconds(part, bags, workloads.TRIALS, markov=markov)
        r = t.agg(F.min("seconds").alias("a"), F.avg("seconds").alias("b"), F.max("seconds").alias("c"), F.count("*").alias("n")).first()
        return [round(x, 2) for x in (r.a, r.b, r.c)] + [r.n]

    for k in range(1, 5):
        own = sets.where(F.col("task_set") <= k)
        part = stage(edges.join(ents.join(own, "c1").select("u"), "u", "left_semi"), "part")
        stats = graph_stats(part, components(part)).first()
        out = {"sets": k, "pairs": own.agg(F.sum("pairs")).first()[0], "nodes": stats.nodes, "edges": stats.edges, "largest": stats.largest}
        out["monte_carlo_s"] = clocked(lambda: solved_mapping(stage(solve.monte_carlo_cut(part, bags, workloads.TRIALS), "s")).count())
        out["greedy_s"] = clocked(lambda: solved_mapping(stage(solve.greedy_cut(part, bags), "s")).count())
        out["task_min_mean_max_n"] = tasks(part, False)
        if with_markov:
            out["markov_s"] = clocked(lambda: markov_mapping(part).count())
            out["markov_task_min_mean_max_n"] = tasks(part, True)
        print(json.dumps(out), flush=True)


if __name__ == "__main__":
    main(sys.argv[1], len(sys.argv) > 2)

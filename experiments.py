"""The paper-size experiments: 5,000 rows a side, five seeds; prints one JSON line a table.

python experiments.py [w2 w3 w4 w5 w6 w7]
"""

from __future__ import annotations

import json
import sys
import time

from pyspark.sql import SparkSession

from rowbridge.operators.search import best_first_topk, counters_frame
from rowbridge.plans import baselines
from rowbridge.queries import studies
from rowbridge.queries.base import one_post

SIZE = 5000


def main(wanted: list[str], sf_dir: str) -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    tell = lambda name, df: print(json.dumps({name: [r.asDict() for r in df.collect()]}), flush=True)
    if "w2" in wanted:
        tell("w2", studies.by_group(studies.swept_curve(spark, sf_dir, studies.W2, size=SIZE)).orderBy("grp", "recall"))
    if "w3" in wanted:
        tell("w3", studies.by_group(studies.swept_curve(spark, sf_dir, studies.W3, size=SIZE)).orderBy("grp", "recall"))
    if "w4" in wanted:
        tell("w4", studies.known_curve(spark, sf_dir, size=SIZE).orderBy("grp", "recall"))
    if "w5" in wanted:
        tell("w5", studies.few_duplicates(spark, sf_dir, size=SIZE).orderBy("config", "threshold"))
    if "w6" in wanted:
        tell("w6", studies.false_pairs(spark, sf_dir, size=SIZE).orderBy("overlap", "threshold", "f"))
    if "w7" in wanted:
        post = one_post(spark, sf_dir, SIZE).persist()
        post.count()
        for name, run in (("best_first", lambda: best_first_topk(spark, post, 10)), ("index", lambda: (baselines.index_topk(post, 10), None)), ("index_maxdf", lambda: (baselines.index_topk(post, 10, 400), None))):
            began = time.time()
            top, state = run()
            top.collect()
            print(json.dumps({f"w7 {name}": round(time.time() - began, 2)}), flush=True)
            if state:
                tell("w7 counters", counters_frame(spark, state))


if __name__ == "__main__":
    main(sys.argv[1:] or ["w2", "w3", "w4", "w5", "w6", "w7"], "/root/testdata/sf0.01")

"""Tokens a second and speedup against cores (bench.py on 1, 2, 4 and 8 of them), and the marginal rate on many times the tokens.

python tools/scaling.py [cores ...]
python tools/scaling.py --copies 20 [cores]
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

HERE = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def cores(numbers: list[int]) -> None:
    base = None
    for n in numbers:
        out = subprocess.run([sys.executable, f"{HERE}/bench.py"], env={**os.environ, "BENCH_CPUS": str(n)}, capture_output=True, text=True, check=True).stdout
        got = json.loads(out.strip().splitlines()[-1])
        base = base or got["tokens_per_s"]
        print(json.dumps({"cores": n, "tokens_per_s": got["tokens_per_s"], "speedup": round(got["tokens_per_s"] / base, 2)}), flush=True)


def marginal(copies: int, n: int) -> None:
    """An iteration on the documents, and on so many copies of them (as further documents over the same words): what a token costs beyond fixed costs."""
    sys.path.insert(0, HERE)
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    spark = (
        SparkSession.builder.master(f"local[{n}]").config("spark.sql.shuffle.partitions", 4 * n).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.sparkContext.environment["PYTHONPATH"] = HERE
    from topicforge.operators import corpus_queries
    from topicforge.params import EngineOptions, LdaParams
    from topicforge.samplers import two_phase as tp
    from topicforge.sources import corpus as c

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    tokens = c.prepared(corpus_queries.tokens(spark, sf).select("doc", "pos", "term"))
    t, v = tokens.count(), tp.distinct_words(tokens)
    p, options, took = LdaParams(k=50), EngineOptions(strategy="kernel", slices=4 * n), {}
    for times in (1, copies):
        far = F.col("_c") * F.lit(1 << 40)
        many = tokens.withColumn("_c", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
        many = many.select((F.col("doc") + far).alias("doc"), "pos", "word", (F.col("wpos") * times + F.col("_c")).alias("wpos"))
        keep = tp.Versions(spark, k=p.k).keep
        state = keep(tp.bootstrap(keep(tp.init_state(many, p)), p, v, options))
        for it in (1, 2):  # the first warms up
            began = time.monotonic()
            state = tp.iterate(state, p, v, it, options, keep)
            took[times] = time.monotonic() - began
        print(json.dumps({"tokens": t * times, "seconds": round(took[times], 2), "tokens_per_s": round(t * times / took[times])}), flush=True)
    rate = t * (copies - 1) / (took[copies] - took[1])
    print(json.dumps({"marginal_tokens_per_s": round(rate), "per_core": round(rate / n), "cores": n}), flush=True)


if __name__ == "__main__":
    if "--copies" in sys.argv:
        at = sys.argv.index("--copies")
        marginal(int(sys.argv[at + 1]), int((sys.argv[at + 2 :] or ["8"])[0]))
    else:
        cores([int(x) for x in sys.argv[1:]] or [1, 2, 4, 8])

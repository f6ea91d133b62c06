"""Headline timings at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The value is the marginal time of an iteration of the delayed-count sampler with
50 topics on the documents (head and rare words left out), both phases made
durable; tokens_per_s is what it comes to.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join([HERE, spark.sparkContext.environment.get("PYTHONPATH", "")])
    from topicforge.measures import log_joint
    from topicforge.model import TopicModel
    from topicforge.operators import corpus_queries, model_queries
    from topicforge.params import EngineOptions, LdaParams
    from topicforge.plans.lineage import cut
    from topicforge.samplers import frozen
    from topicforge.samplers import two_phase as tp
    from topicforge.sources import corpus as c

    took: dict[str, float] = {}

    def timed(name, fn):
        began = time.monotonic()
        out = fn()
        took[name] = round(time.monotonic() - began, 3)
        return out

    def encoded():
        return c.prepared(corpus_queries.tokens(spark, sf).select("doc", "pos", "term"))

    tokens = timed("corpus_encode", encoded)
    t, v = tokens.count(), tp.distinct_words(tokens)
    p, options = LdaParams(k=50), EngineOptions(strategy="kernel", slices=int(cpus))
    keep = tp.Versions(spark, k=p.k).keep
    state = timed("initial_state", lambda: keep(tp.bootstrap(keep(tp.init_state(tokens, p)), p, v, options)))
    state = timed("first_iteration", lambda: tp.iterate(state, p, v, 1, options, keep))
    began = time.monotonic()
    for it in (2, 3, 4):
        state = tp.iterate(state, p, v, it, options, keep)
    per = (time.monotonic() - began) / 3
    took["iteration"] = round(per, 3)
    wide = p.but(m=4)
    # each run has versions of its own, of which the last two are kept
    four = cut(tp.bootstrap(state, wide, v, options))
    timed("iteration_m4", lambda: tp.iterate(four, wide, v, 5, options, tp.Versions(spark, k=p.k).keep))
    timed("iteration_k500", lambda: tp.iterate(state, p.but(k=500), v, 5, options, tp.Versions(spark, k=500).keep))
    ll = timed("log_joint", lambda: log_joint(state, p, v))
    timed("frozen_em_sweep_k20", lambda: cut(frozen.frozen_em_sweep(state.withColumn("z", state["z"] % 20), LdaParams(k=20), v, 1)).count())
    timed("top_words", lambda: TopicModel(state, p, v).top_words(10).collect())
    for name in ("vocab", "head_coverage", "slices_dynamic"):
        module = corpus_queries if name in corpus_queries.QUERIES else model_queries
        timed(name, lambda m=module, n=name: m.QUERIES[n](spark, sf).write.format("noop").mode("overwrite").save())
    print(
        json.dumps(
            {"metric": "sampler_iteration_k50", "value": round(per, 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/")), "tokens": t, "words": v,
             "tokens_per_s": round(t / per), "loglik": round(ll, 1), "cpus": int(cpus)}
        )
    )


if __name__ == "__main__":
    main()

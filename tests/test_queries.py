"""Every registered query that has SQL is held against DuckDB; plans and slicers are checked."""

import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from topicforge import registry
from topicforge.measures import against
from topicforge.operators import relational
from topicforge.plans import partition as pt
from topicforge.plans.ordering import numbered

Q, S = registry.queries(), registry.oracle_sql()
#: A cross-section for each run; TESTS_ALL=1 takes all.
SOME = """
tokenize_documents tokenize_pages basket_tokens vocab token_positions zipf_profile head_coverage one_iteration iteration_m4 iteration_vector_alpha iteration_scan_draws
iteration_raw_word_proposal iteration_join_strategy word_phase_salted frozen_em_sweep bucket_masses cycle_delayed_sweep loglik_curve log_joint log_joint_by_topic access_model
access_sets_mh fold_in map_rows_rank slices_greedy slices_static slices_dynamic imbalance_greedy grid_counts pipeline_makespan mh_transition_matrix versioned_sink bucketed_state
bow_source approx_percentiles approx_vocab hll_union count_min_terms sort_nulls_last embedding_knn interval_join rank_terms tumbling_events session_events stream_stream_join
""".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in relational.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def norm(v):
    if isinstance(v, float) and math.isnan(v):
        return "nan"
    if hasattr(v, "isoformat"):
        return str(v).replace("+00:00", "")
    return v


@pytest.mark.parametrize("name", sorted(S) if os.environ.get("TESTS_ALL") else SOME)
def test_query_equals_sql(spark, sf, duck, name):
    df = Q[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr)
    rel = duck.execute(S[name])
    names = [d[0] for d in rel.description]
    assert sorted(names) == cols
    want = sorted((tuple(norm(r[names.index(c)]) for c in cols) for r in rel.fetchall()), key=repr)
    assert got == want


def test_names_are_declared():
    assert set(S) <= set(Q) and len(Q) > 150


def test_flagship(spark, sf):
    assert registry.flagship(spark, sf).count() > 0


def test_greedy_is_better_balanced(spark):
    f = spark.createDataFrame([(i, 1000 // (i + 1) + 1) for i in range(400)], "word int, freq long")
    got = {name: fn(f, 8, 42, "word") for name, fn in pt.SLICERS.items()}
    index = {name: pt.imbalance(s, 8).first()["imbalance"] for name, s in got.items()}
    assert index["greedy"] <= min(index["static"], index["dynamic"])
    loads = [0] * 8
    want = {}
    for i in range(400):
        s = loads.index(min(loads))
        loads[s] += 1000 // (i + 1) + 1
        want[i] = s
    assert {r["word"]: r["slice"] for r in got["greedy"].collect()} == want
    # words of one frequency that take their slices in runs make the same loads
    runs = pt.slice_greedy(f, 8, one_by_one=0)
    assert sorted(r["load"] for r in runs.groupBy("slice").agg(F.sum("freq").alias("load")).collect()) == sorted(loads) and runs.count() == 400


def test_greedy_level_is_that_of_a_heap():
    import heapq

    import numpy as np

    rng = np.random.default_rng(3)
    for _ in range(40):
        start, weight, n = rng.integers(0, 60, 7), int(rng.integers(1, 9)), int(rng.integers(1, 200))
        heap = [(int(x), s) for s, x in enumerate(start)]
        heapq.heapify(heap)
        want = [0] * 7
        for _ in range(n):
            load, s = heapq.heappop(heap)
            want[s] += 1
            heapq.heappush(heap, (load + weight, s))
        assert pt._level(start, weight, n).tolist() == want


def test_greedy_cycles_place_every_word_as_a_heap_does(spark):
    import random

    rng = random.Random(4)
    for p, top in ((5, 1), (7, 3), (16, 90)):
        f = spark.createDataFrame([(i, rng.randint(1, top) ** 2) for i in range(300)] + [(300, 777), (301, 700)], "word int, freq long")
        want = {r["word"]: r["slice"] for r in pt.slice_greedy(f, p).collect()}
        assert {r["word"]: r["slice"] for r in pt.slice_greedy(f, p, one_by_one=0).collect()} == want


def test_global_numbers(spark):
    rows = [(i * 7919 % 1009, i % 5) for i in range(700)]
    got = numbered(spark.createDataFrame(rows, "key long, n long").repartition(5), [F.col("n").desc(), F.col("key")], ("n",)).orderBy("row").collect()
    upto = 0
    for place, (r, (key, n)) in enumerate(zip(got, sorted(rows, key=lambda x: (-x[1], x[0])), strict=True)):
        upto += n
        assert (r["row"], r["key"], r["n"], r["upto_n"]) == (place, key, n, upto)
    assert numbered(spark.createDataFrame([], "key long"), [F.col("key")]).count() == 0


def test_level_ratios(spark):
    curves = [("two_phase", 1, 1.0, -9.0), ("two_phase", 2, 2.0, -5.0), ("two_phase", 4, 4.0, -3.0), ("x", 1, 10.0, -6.0), ("x", 3, 30.0, -3.0), ("x", 5, 50.0, -1.0)]
    got = {(r["run"], r["iteration"]): (r["iterations_ratio"], r["seconds_ratio"]) for r in against(spark.createDataFrame(curves, "run string, iteration int, seconds double, loglik double"), "two_phase").collect()}
    assert got["x", 1] == (0.5, 5.0) and got["x", 3] == (0.75, 7.5) and got["x", 5] == (None, None) and got["two_phase", 4] == (None, None)


def test_stream_fold_in_is_the_draw_by_running_counts(spark, sf):
    """Every event once, topics from its user's counts so far: the draws made again one by one, from the labels themselves."""
    got = Q["stream_fold_in"](spark, sf).collect()
    events = spark.read.parquet(f"{sf}/events.parquet").count()
    assert len(got) == len({r["event_id"] for r in got}) == events and all(0 <= r["topic"] < 8 for r in got)
    import numpy as np
    import pandas as pd

    from topicforge.functions.draws import mix64_uniform
    from topicforge.params import LdaParams
    from topicforge.streaming.event_queries import folding

    class State:
        exists, value = False, None

        @property
        def get(self):
            return self.value

        def update(self, value):
            self.exists, self.value = True, value

    rng = np.random.default_rng(2)
    phi, state, p = rng.random((30, 4)), State(), LdaParams(k=4)
    frames = [pd.DataFrame({"event_id": range(a, a + 10), "phi": list(phi[a : a + 10])}) for a in (0, 10, 20)]
    drawn = [z for half in (frames[:1], frames[1:]) for f in folding(p)((5,), iter(half), state) for z in f["topic"]]
    counts, want = np.zeros(4), []
    for i in range(30):
        upto = np.cumsum((counts + 12.5) * phi[i])
        z = int(np.searchsorted(upto, mix64_uniform("gibbs", 42, 1, np.array([5]), np.array([i]), 0)[0] * upto[-1], side="right"))
        want.append(z)
        counts[z] += 1
    assert drawn == want and state.value[0] == counts.tolist()


def test_scan_is_pruned(spark, sf):
    plan = Q["scan_parquet_pruned"](spark, sf)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(lang)" in plan and "text" not in plan.split("ReadSchema")[1].split("\n")[0]


@pytest.mark.parametrize("name", "ratio_to_level join_range_levels loglik_delta mh_transition_matrix alias_draw_hist planted_corpus".split())
def test_queries_read_a_given_table(spark, sf, name):
    """The rows come from files that Spark reads: where a table has no rows, neither has the result."""
    import tempfile

    table = "documents" if name == "planted_corpus" else "lineitem"
    assert Q[name](spark, sf).count() > 0
    empty = tempfile.mkdtemp(prefix="empty-")
    spark.read.parquet(f"{sf}/{table}.parquet").limit(0).write.parquet(f"{empty}/{table}.parquet")
    assert Q[name](spark, empty).count() == 0


def test_alias_draws_and_planted_documents_follow_their_tables(spark, sf):
    drawn = Q["alias_draw_hist"](spark, sf).collect()
    rows = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    assert sum(r["drawn"] for r in drawn) == rows and abs(sum(r["expected"] for r in drawn) - rows) < 1e-6
    assert all(abs(r["drawn"] - r["expected"]) < 5 * r["expected"] ** 0.5 for r in drawn)
    planted = {r["doc"]: r["n"] for r in Q["planted_corpus"](spark, sf).groupBy("doc").agg(F.count(F.lit(1)).alias("n")).collect()}
    words = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", F.regexp_count(F.lower("text"), F.lit("[a-z]+")).alias("n")).filter("n > 0").collect()
    assert planted == {r["doc_id"]: r["n"] for r in words}


def test_workload_slices_starts_once(spark, sf, monkeypatch):
    """The start does not depend on the number of slices, and one pass counts what moves for all of them."""
    from topicforge.operators import workloads
    from topicforge.plans import partition as pt
    from topicforge.sources import corpus as c

    made, bootstrap = [], workloads.tp.bootstrap
    monkeypatch.setattr(workloads.tp, "bootstrap", lambda *a, **k: (made.append(1), bootstrap(*a, **k))[1])
    rows = {r["workers"]: r["moved"] for r in workloads.workload_slices(spark, sf).collect()}
    assert len(made) == 1 and sorted(rows) == [1, 2, 4, 8, 16]
    tok = c.baskets(spark, sf)
    for n in (1, 4, 16):
        one = pt.exchange_bytes(pt.grid_counts(pt.with_slices(tok, n)), 1).first()
        assert rows[n] == one["moved"] / one["tokens"]

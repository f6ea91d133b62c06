"""The hand fixture, parity of strategies, invariants, convergence, files."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from topicforge import measures as ms
from topicforge.model import TopicModel, averaged_counts, train
from topicforge.params import EngineOptions, LdaParams
from topicforge.plans.components import connected_components
from topicforge.plans.lineage import cut
from topicforge.samplers import blocks, frozen, sequential
from topicforge.samplers import two_phase as tp
from topicforge.sources import corpus as c

ROWS = [(1, 0, 0, 0), (1, 1, 1, 0), (1, 2, 0, 1), (1, 3, 2, 1), (2, 0, 1, 1), (2, 1, 3, 2), (2, 2, 1, 1), (3, 0, 4, 2), (3, 1, 0, 0), (3, 2, 4, 2)]
P3 = LdaParams(k=3, alpha=0.5, beta=0.1)
KERNEL = EngineOptions(strategy="kernel", trace_every=1)


@pytest.fixture(scope="module")
def hand(spark):
    df = spark.createDataFrame(ROWS, "doc long, pos int, word int, z int").withColumn("prop", F.array().cast("array<int>"))
    indexed = c.index_positions(df.select("doc", "pos", "word"))
    return cut(indexed.select("doc", "pos", "word", "wpos").join(df.select("doc", "pos", "z", "prop"), ["doc", "pos"]).select("doc", "pos", "word", "wpos", "z", "prop"))


@pytest.fixture(scope="module")
def planted(spark):
    tokens, _, phi = c.generate_corpus(spark, 120, 150, 5, 50, 0.1, 0.05)
    return cut(c.index_positions(tokens.select("doc", "pos", "word"))), phi


def labels(df):
    return {(r["doc"], r["pos"]): (r["word"], r["z"], tuple(r["prop"])) for r in df.collect()}


def test_hand_counts(hand):
    assert tp.totals_vector(hand, 3) == [3, 4, 3]
    got = {(r["word"], r["topic"]): r["cnt"] for r in tp.word_topic_counts(hand).collect()}
    assert got == {(0, 0): 2, (0, 1): 1, (1, 0): 1, (1, 1): 2, (2, 1): 1, (3, 2): 1, (4, 2): 2}


def test_hand_acceptance(hand):
    want = {("word", 1, 0, 1): 49 / 33, ("word", 1, 1, 0): 33 / 49, ("word", 0, 1, 0): 27 / 11, ("word", 0, 0, 2): 1 / 21}
    for (side, word, s, t), ratio in want.items():
        rows = hand.filter((F.col("word") == word) & (F.col("z") == s)).withColumn("prop", F.array(F.lit(t)))
        state = rows.unionByName(hand.join(rows.select("doc", "pos"), ["doc", "pos"], "left_anti").select(*rows.columns).withColumn("prop", F.array(F.col("z"))))
        got = ms.acceptance_ratios(state, P3, 5, side).join(rows.select("doc", "pos"), ["doc", "pos"]).first()["ratio"]
        assert got == pytest.approx(ratio, abs=1e-8)


def test_hand_likelihood(hand):
    assert ms.log_joint(hand, P3, 5) == pytest.approx(-30.735410531444188, abs=1e-9)
    topics = {r["topic"]: r["ll"] for r in ms.log_joint_by_topic(hand, P3, 5).collect()}
    assert topics[1] == pytest.approx(-8.693816727095555) and topics[0] == topics[2] == pytest.approx(-5.1384686656061405)


def test_hand_target(hand):
    rows = frozen.with_counts(hand, 3).filter("doc = 1 and word = 0").select(*[frozen._target(P3, 5, [3, 4, 3], F.lit(k)).alias(f"p{k}") for k in range(3)]).first()
    p = np.array(list(rows))
    assert (p / p.sum()).tolist() == pytest.approx([945 / 1339, 385 / 1339, 9 / 1339])


@pytest.mark.parametrize("change", [{}, {"m": 3}, {"start": "doc"}, {"alpha": tuple(0.3 * (i + 1) for i in range(6))}, {"ck_refresh": "iteration"}, {"schedule": "four_pass"}])
def test_strategies_agree(planted, change):
    tokens, _ = planted
    p = LdaParams(**{"k": 6, **change})
    v = tp.distinct_words(tokens)
    out = []
    for options in (EngineOptions(strategy="kernel"), EngineOptions(strategy="kernel", slices=1), EngineOptions(strategy="join"), EngineOptions(strategy="auto", heavy_rows=80)):
        state = cut(tp.bootstrap(tp.init_state(tokens, p), p, v, options))
        out.append(labels(tp.iterate(state, p, v, 1, options)))
    assert all(x == out[0] for x in out)
    assert len(out[0]) == tokens.count() and all(0 <= z < 6 for _, z, _ in out[0].values())


@pytest.mark.parametrize("slicer", ["greedy", "static", "dynamic"])
def test_slices_change_no_result(planted, slicer):
    tokens, _ = planted
    p = LdaParams(k=6, iterations=1)
    want = labels(train(tokens, p, EngineOptions(strategy="kernel")).state)
    options = EngineOptions(strategy="kernel", slices=3, slicer=slicer)
    assert labels(train(tokens, p, options).state) == want
    owners = tp.slice_owners(tokens, options)
    v = tp.distinct_words(tokens)
    state = tp.init_state(tokens, p)
    assert tp.visit(state, "word", p, [1] * 6, v, 1, False, True, 3, owners["word"]).rdd.getNumPartitions() == 3


@pytest.mark.parametrize("how", ["alias", "scan"])
def test_other_draws_keep_tokens(planted, how):
    tokens, _ = planted
    p = LdaParams(k=6, doc_draw=how, word_draw=how)
    v = tp.distinct_words(tokens)
    state = cut(tp.bootstrap(tp.init_state(tokens, p), p, v))
    assert sum(tp.totals_vector(tp.iterate(state, p, v, 1), 6)) == tokens.count()


def test_one_topic_and_more_topics_than_tokens(hand):
    for k in (1, 50):
        p = LdaParams(k=k)
        state = tp.iterate(cut(tp.bootstrap(tp.init_state(hand, p), p, 5)), p, 5, 1)
        assert sum(tp.totals_vector(state, k)) == 10


def test_convergence_recovery_and_files(spark, planted, tmp_path):
    tokens, phi = planted
    p = LdaParams(k=5, alpha=0.1, beta=0.05, m=4, iterations=10)
    model = train(tokens, p, EngineOptions(strategy="kernel", trace_every=1))
    curve = [t["loglik"] for t in model.trace]
    assert curve[-1] > curve[0]
    v = model.v
    exact = cut(tp.init_state(tokens, p))
    for it in range(1, 11):
        exact = cut(frozen.frozen_em_sweep(exact, p, v, it))
    gibbs = sequential.run_sampler(tp.init_state(tokens, p), "collapsed_gibbs", p, v, 10)
    assert curve[-1] > ms.log_joint(exact, p, v) * 1.03 and curve[-1] > ms.log_joint(gibbs, p, v) * 1.05
    learned, truth = np.zeros((5, 150)), np.zeros((5, 150))
    for r in tp.word_topic_counts(model.state).collect():
        learned[r["topic"], r["word"]] = r["cnt"]
    for r in phi.collect():
        truth[r["topic"], r["word"]] = r["p"]
    cos = (truth / np.linalg.norm(truth, axis=1, keepdims=True)) @ (learned / np.maximum(np.linalg.norm(learned, axis=1, keepdims=True), 1e-9)).T
    assert np.sort(cos.max(1))[1:].min() > 0.6
    model.save(str(tmp_path / "m"))
    again = TopicModel.load(spark, str(tmp_path / "m"))
    assert labels(again.state) == labels(model.state) and again.params == p
    longer = train(tokens, p.but(iterations=12), KERNEL)
    assert labels(again.resume(2, KERNEL).state) == labels(longer.state)
    theta = model.doc_topics(dense=True).groupBy("doc").agg(F.sum("prob").alias("s")).collect()
    assert all(abs(r["s"] - 1) < 1e-6 for r in theta)
    assert 1 < model.perplexity(tokens.filter("doc < 10"), 2) < 150
    assert ms.npmi(ms.coherence_pairs(model.state), 120).count() == 5


@pytest.mark.parametrize("name", sorted(sequential.SWEEPS))
def test_baselines_keep_tokens_and_improve(planted, name):
    tokens, _ = planted
    few = cut(tokens.filter("doc < 40"))
    p, v = LdaParams(k=5, alpha=0.1, beta=0.05), tp.distinct_words(few)
    start = cut(tp.init_state(few, p))
    for mode in ("exact", "partitioned"):
        after = cut(sequential.run_sampler(start, name, p, v, 3, mode, slices=3))
        assert after.count() == few.count()
        assert ms.log_joint(after, p, v) > ms.log_joint(start, p, v)


def test_masses_add_up(hand):
    for r in frozen.bucket_masses(hand, P3, 5).collect():
        assert r["smooth"] + r["in_doc"] + r["in_word"] == pytest.approx(r["dense"])
    for r in frozen.two_term_masses(hand, P3, 5).collect():
        assert r["exact"] + r["rest"] == pytest.approx(r["dense"])


def test_samples_average(hand):
    other = hand.withColumn("z", (F.col("z") + 1) % 3)
    assert averaged_counts([hand, other], "doc").agg(F.sum("cnt")).first()[0] == 10.0


def test_relabelling_keeps_likelihood(hand):
    moved = hand.withColumn("z", (F.col("z") + 1) % 3)
    assert ms.log_joint(moved, P3, 5) == pytest.approx(ms.log_joint(hand, P3, 5))


def test_components(spark):
    chain = [(i, i + 1) for i in range(0, 60)] + [(100, 101), (101, 102), (100, 102)] + [(200, 200 + i) for i in range(1, 30)]
    got = {r["node"]: r["root"] for r in connected_components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(1, 61)}, 101: 100, 102: 100, **{200 + i: 200 for i in range(1, 30)}}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_versions_count_topics_and_keep_two(spark, planted, tmp_path):
    tokens, _ = planted
    for k in (1, 6, 40):
        store = tp.Versions(spark, str(tmp_path / f"v{k}"), k)
        state = store.keep(tp.init_state(tokens, LdaParams(k=k)))
        assert tp.totals_vector(state, k) == tp.totals_vector(spark.read.schema(tp.STATE).parquet(f"{store.path}/version=000001"), k)
        for _ in range(3):
            store.keep(state)
            state = tp.Versions.latest(spark, store.path)[1]
        assert len(list((tmp_path / f"v{k}").glob("version=*"))) == 2 and state.count() == tokens.count()


def test_light_words_stay_whole_after_a_join_that_becomes_a_broadcast(spark, planted):
    tokens, _ = planted
    p = LdaParams(k=5, m=2)
    v = tp.distinct_words(tokens)
    conf = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "10m", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {x: spark.conf.get(x, None) for x in conf}
    try:
        for x, value in conf.items():
            spark.conf.set(x, value)
        state = cut(tp.bootstrap(tp.init_state(tokens.repartition(6), p), p, v).repartition(6, "doc"))
        ck = tp.totals_vector(state, 5)
        got = [tp.one_visit(state, "word", p, ck, v, 1, o).collect() for o in (EngineOptions(strategy="kernel"), EngineOptions(strategy="auto", heavy_rows=40))]
    finally:
        for x, value in before.items():
            spark.conf.unset(x) if value is None else spark.conf.set(x, value)
    assert sorted(map(str, got[0])) == sorted(map(str, got[1]))


def test_heavy_words_are_split_at_many_topics(planted):
    """Joins over 10,000 topics give the rows of the kernel, and so do words too heavy to cluster."""
    tokens, _ = planted
    few = cut(tokens.filter("doc < 20"))
    p, v = LdaParams(k=10_000, beta=0.001), tp.distinct_words(few)
    start = cut(tp.bootstrap(tp.init_state(few, p), p, v))
    want = labels(tp.iterate(start, p, v, 1, EngineOptions(strategy="kernel")))
    assert labels(tp.iterate(start, p, v, 1, EngineOptions(strategy="auto", heavy_rows=8))) == want
    assert labels(tp.iterate(start, p, v, 1, EngineOptions(strategy="join"))) == want


def test_draws_are_the_same_in_expressions_and_arrays(spark):
    df = spark.createDataFrame([(i * 977 - 40, i % 13) for i in range(500)] + [(2**62, 5), (-(2**62), 7)], "doc long, pos int")
    from topicforge.functions.draws import mix64_column, mix64_uniform

    rows = df.withColumn("u", mix64_column("posdoc", 42, 3, F.col("doc"), F.col("pos"), 2)).collect()
    got = mix64_uniform("posdoc", 42, 3, np.array([r["doc"] for r in rows]), np.array([r["pos"] for r in rows]), 2)
    assert got.tolist() == [r["u"] for r in rows] and 0.4 < got.mean() < 0.6


@pytest.mark.parametrize("rows", [1, 7, 50, 10_000])
def test_groups_over_many_batches_stay_whole(rows):
    import pyarrow as pa

    rng = np.random.default_rng(rows)
    keys = np.sort(rng.choice([1, 2, 3, 4, 5, 6], 400, p=[0.7, 0.1, 0.05, 0.05, 0.05, 0.05]))
    table = pa.table({"k": keys, "n": np.arange(400)})
    for size in (1, 3, 64, 400):
        parts = list(tp.whole_groups(iter([b for b in table.to_batches(max_chunksize=size)]), "k", rows))
        assert pa.concat_tables(parts).equals(table) or pa.concat_tables(parts).to_pydict() == table.to_pydict()
        ends = [(p["k"][0].as_py(), p["k"][len(p) - 1].as_py()) for p in parts]
        assert all(a[1] < b[0] for a, b in zip(ends, ends[1:]))
    assert list(tp.whole_groups(iter([]), "k")) == []


def test_samples_of_an_iteration_average_their_counts(planted):
    tokens, _ = planted
    few = cut(tokens.filter("doc < 40"))
    p = LdaParams(k=5, alpha=0.1, beta=0.05, iterations=6, n_samples=3)
    model = train(few, p, KERNEL)
    assert len(model.samples) == 3 and all(labels(s).keys() == labels(model.state).keys() for s in model.samples)
    assert model.trace[-1]["loglik"] > model.trace[0]["loglik"]
    # counts of all copies, with priors three times as large, are the averaged counts: the target of the next iteration
    total = averaged_counts(model.samples, "word").agg(F.sum("cnt")).first()[0]
    assert total == pytest.approx(few.count())
    again = train(few, p.but(iterations=4), KERNEL).resume(2, KERNEL)
    assert labels(again.state) == labels(model.state)


def test_fold_in_at_many_topics(planted):
    tokens, _ = planted
    few = cut(tokens.filter("doc < 20"))
    model = train(few, LdaParams(k=10_000, iterations=1), KERNEL)
    folded = model.fold_in(cut(tokens.filter("doc >= 100").withColumn("word", F.col("word"))), 2)
    known = tokens.filter("doc >= 100").join(few.select("word").distinct(), "word", "left_semi").count()
    assert folded.count() == known and folded.filter("z < 0 or z >= 10000").count() == 0


def test_lanes_draw_from_the_law_of_the_sequential_form():
    """The main baseline with documents side by side gets as far, on average, as the one that goes token by token."""
    rng = np.random.default_rng(1)
    k, v, n, length = 5, 150, 60, 50
    phi = rng.dirichlet([0.05] * v, k)
    doc, pos = np.repeat(np.arange(n), length), np.tile(np.arange(length), n)
    word = np.concatenate([[rng.choice(v, p=phi[z]) for z in rng.choice(k, length, p=rng.dirichlet([0.1] * k))] for _ in range(n)])
    p = LdaParams(k=k, alpha=0.1, beta=0.05)

    def gathered(name, seed, step):
        """Sum of squared counts: how far labels have gathered in documents and words."""
        corpus = sequential.Corpus(doc, pos, word, np.random.default_rng(seed).integers(0, k, len(doc)), p, v)
        draws = np.random.default_rng([seed, 7])
        for _ in range(8):
            sequential.SWEEPS[name][0](corpus, draws, sequential.visit_order(corpus, "doc"), m=2, **sequential.LADDER[step])
        cd, cw = np.zeros((n, k)), np.zeros(corpus.cw.shape)
        np.add.at(cd, (doc, corpus.z), 1)
        np.add.at(cw, (corpus.w, corpus.z), 1)
        assert (corpus.cd == cd).all() and (corpus.cw == cw).all() and (corpus.ck == cd.sum(0)).all()
        return (cd**2).sum() + (cw**2).sum()

    for step in ("a", "c", "d"):
        one, two = ([gathered(name, seed, step) for seed in range(4)] for name in ("cycle_mh", "cycle_lanes"))
        assert np.mean(two) == pytest.approx(np.mean(one), rel=0.15)


def test_lanes_touch_their_own_words_only():
    """A block neither copies nor clears the table of all words, and the counts it leaves are those of its labels."""

    class Table(np.ndarray):
        def copy(self, *_):
            raise AssertionError("the whole table was copied")

        def __setitem__(self, key, value):
            assert not isinstance(key, slice), "the whole table was written"
            super().__setitem__(key, value)

    rng = np.random.default_rng(1)
    doc, p = np.repeat(np.arange(90), 6), LdaParams(k=4)
    word = rng.integers(0, 40, len(doc))
    for options in sequential.LADDER.values():
        corpus = sequential.Corpus(doc, np.tile(np.arange(6), 90), word, rng.integers(0, 4, len(doc)), p, 40)
        corpus.cw = corpus.cw.view(Table)
        sequential.sweep_cycle_lanes(corpus, np.random.default_rng(5), sequential.visit_order(corpus, "doc"), **{**options, "word_delay": min(options["word_delay"], 7)})
        want = np.zeros_like(np.asarray(corpus.cw))
        np.add.at(want, (corpus.w, corpus.z), 1)
        assert (np.asarray(corpus.cw) == want).all() and (corpus.ck == want.sum(0)).all()


@pytest.mark.parametrize("name", ("collapsed_gibbs", "bucket_gibbs", "cycle_lanes"))
def test_exact_baselines_hold_a_slab_at_a_time(planted, name, monkeypatch):
    """One ordered group goes through a task in slabs, and its labels are those of one pass over the whole."""
    p = LdaParams(k=5)
    state = cut(tp.init_state(planted[0], p))
    v, rows = tp.distinct_words(state), state.toPandas().sort_values(["doc", "pos"])
    whole = sequential.Corpus(*(rows[x].to_numpy() for x in ("doc", "pos", "word")), rows["z"].to_numpy().astype(int), p, v)
    options = {"word_delay": 7} if name == "cycle_lanes" else {}
    sequential.SWEEPS[name][0](whole, np.random.default_rng([42, 7, 0, 0]), sequential.visit_order(whole, "doc"), **options)
    kept, deal = sequential.Corpus, tp.whole_groups

    def small(doc, *rest, **more):
        assert len(doc) <= 2000, "more than a slab is held"
        return kept(doc, *rest, **more)

    monkeypatch.setattr(sequential, "Corpus", small)
    monkeypatch.setattr(sequential, "whole_groups", lambda batches, key: deal((b.slice(a, 200) for b in batches for a in range(0, len(b), 200)), key, 300), raising=False)
    got = sequential.run_sampler(state, name, p, v, **options).toPandas().sort_values(["doc", "pos"])
    assert got["z"].tolist() == whole.z.tolist() and len(got) == 6000


@pytest.mark.parametrize("name", ("stale_alias", "cycle_mh", "tree_gibbs"))
def test_tabled_and_tree_baselines_hold_a_slab_at_a_time(planted, name, monkeypatch):
    """So do those that keep tables of words, and the tree sampler in slabs of whole words; tables and counts outlive a slab."""
    p = LdaParams(k=5)
    state = cut(tp.init_state(planted[0], p))
    by = sequential.SWEEPS[name][1]
    v, rows = tp.distinct_words(state), state.toPandas().sort_values(["doc", "pos"] if by == "doc" else ["word", "doc", "pos"])
    whole = sequential.Corpus(*(rows[x].to_numpy() for x in ("doc", "pos", "word")), rows["z"].to_numpy().astype(int), p, v)
    sequential.SWEEPS[name][0](whole, np.random.default_rng([42, 7, 0, 0]), sequential.visit_order(whole, by))
    kept, deal = sequential.Corpus, tp.whole_groups

    def small(doc, *rest, **more):
        assert len(doc) <= 2000, "more than a slab is held"
        return kept(doc, *rest, **more)

    monkeypatch.setattr(sequential, "Corpus", small)
    monkeypatch.setattr(sequential, "whole_groups", lambda batches, key: deal((b.slice(a, 200) for b in batches for a in range(0, len(b), 200)), key, 300), raising=False)
    got = sequential.run_sampler(state, name, p, v).toPandas().sort_values(["doc", "pos"] if by == "doc" else ["word", "doc", "pos"])
    assert got["z"].tolist() == whole.z.tolist() and len(got) == 6000


@pytest.mark.parametrize("name", ("collapsed_gibbs", "bucket_gibbs", "stale_alias", "tree_gibbs", "cycle_mh"))
def test_blocks_give_the_labels_of_token_by_token(name, monkeypatch):
    """A block of one token is the sequential form; larger ones end in the same labels, counts and counters, with few looks at a token."""
    rng = np.random.default_rng(3)
    doc, pos, k = np.repeat(np.arange(60), 20), np.tile(np.arange(20), 60), 6
    word, z = np.minimum(rng.pareto(0.8, len(doc)) * 3, 90).astype(int), rng.integers(0, k, len(doc))
    kernel, by = sequential.SWEEPS[name]
    out, looks, guess = {}, [], blocks.Block.guess
    monkeypatch.setattr(blocks.Block, "guess", lambda b, s: (looks.append(1), guess(b, s))[1])
    for size in (1, 17, 400):
        monkeypatch.setattr(blocks, "MOST", size)
        monkeypatch.setattr(blocks, "LEAST", size)
        c = sequential.Corpus(doc, pos, word, z, LdaParams(k=k), 91)
        looks.clear()
        kernel(c, np.random.default_rng(5), sequential.visit_order(c, by))
        out[size] = c.z.tolist(), c.cd.tolist(), c.cw.tolist(), c.ck.tolist(), c.reads, c.random
    assert out[1] == out[17] == out[400] and len(looks) < 300
    cd = np.zeros((60, k))
    np.add.at(cd, (doc, np.array(out[1][0])), 1)
    assert (cd == out[1][1]).all()


def test_slices_of_words_see_all_of_a_document(spark):
    """The tree sampler's slices start from the counts of whole documents, not of what lies in the slice."""
    p = LdaParams(k=2, alpha=0.001, beta=0.5)
    rows = [(d, i, i, d, d % 2, []) for d in range(40) for i in range(30)]
    state = cut(spark.createDataFrame(rows, tp.STATE))
    after = sequential.run_sampler(state, "tree_gibbs", p, 30, mode="partitioned", slices=30)
    assert after.filter("z <> doc % 2").count() == 0


def test_packed_slices_train_as_rows_do(planted, monkeypatch):
    """Packed slices of any number give the trace of the row form, topic totals and likelihood alike; nothing of a run stays in the folder."""
    from topicforge.samplers import packed

    tokens, _ = planted
    monkeypatch.setattr(packed, "CHUNK", 700)
    monkeypatch.setattr(packed, "HELD", 900)
    v = tp.distinct_words(tokens)
    spread = tokens.select("doc", (F.col("pos") * 3 + 1).alias("pos"), "word")
    runs = LdaParams(k=5, m=2, iterations=3), LdaParams(k=3000, beta=0.001, iterations=2)
    want = [[(t["iteration"], t["loglik"]) for t in train(tokens, p, EngineOptions(strategy="kernel", trace_every=2)).trace] for p in runs]
    for slices in (1, 3):
        grid = packed.Grid(spread, v, slices=slices)
        for p, trace in zip(runs, want, strict=True):
            assert [(t["iteration"], t["loglik"]) for t in grid.run(p, 2)] == [(it, pytest.approx(ll, rel=1e-12)) for it, ll in trace]
        grid.drop()
        with pytest.raises(Exception, match="PATH_NOT_FOUND"):
            spread.sparkSession.read.parquet(grid.path)
    assert not packed.serves(LdaParams(k=2, alpha=(0.1, 0.2))) and not packed.serves(LdaParams(k=2, rng="md5"))


@pytest.mark.parametrize("name, k, options", [
    ("collapsed_gibbs", 5, {}), ("tree_gibbs", 5, {}), ("tree_gibbs", 70, {}), ("cycle_lanes", 5, {"m": 2, "word_delay": 7}), ("frozen_em", 5, {}),
    *[("cycle_lanes", 5, x) for x in sequential.LADDER.values()],
])
def test_packed_baselines_are_those_of_rows(planted, monkeypatch, name, k, options):
    """Baselines on packed slices give the likelihoods of the row form, sweep by sweep."""
    from topicforge.samplers import packed
    from topicforge.samplers.packed_sweeps import Sweeps

    tokens, _ = planted
    if options.get("word_delay", 0) < sequential.STILL:  # else the slabs decide which numbers a token gets
        monkeypatch.setattr(tp, "SLAB_ROWS", 500)
    p, v = LdaParams(k=k), tp.distinct_words(tokens)
    state, grid = cut(tp.init_state(tokens, p)), packed.Grid(tokens.select("doc", (F.col("pos") * 2).alias("pos"), "word"), v, slices=3, words=True)
    run = Sweeps(grid, name, p, **options)
    for it in (1, 2):
        if name == "frozen_em":
            state = cut(frozen.frozen_em_sweep(state, p, v, it))
        else:
            state = sequential.run_sampler(state, name, p.but(seed=p.seed + it), v, 1, "partitioned", slices=3, **options)
        run.sweep(it, [p.seed + it, 8, 0], True)
        assert run.log_joint() == pytest.approx(ms.log_joint(state, p, v), rel=1e-12)
    run.drop()
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        grid.read(f"{run.path}/{run.number}")
    grid.drop()


def test_cache_misses_of_pieces_are_those_of_whole_slices(spark):
    """Pieces of a few hundred tokens (as a slice's share of a large corpus has many) give what a replay of all its tokens at once gives."""
    from topicforge.cache_sim import address_chunks, replay_cache
    from topicforge.samplers import packed, packed_cache

    rng = np.random.default_rng(5)
    rows = [(int(d) * 7 - 50, i, int(w)) for d in range(120) for i, w in enumerate(rng.integers(0, 300, 1 + d % 60) ** 2 // 300)]
    tok = spark.createDataFrame(rows, "doc long, pos int, word int")
    whole = cut(c.index_positions(tok))
    grid = packed.Grid(tok, len({w for *_, w in rows}), None, 8, words=True)
    for k in (32, 80):
        p = LdaParams(k=k, iterations=2)
        state = train(whole, p, EngineOptions(strategy="kernel", trace_every=100)).state
        seen = state.select("doc", "pos", "word", "z", F.element_at("prop", 1).alias("p"), F.pmod(F.xxhash64("doc"), F.lit(4)).alias("s")).toPandas().sort_values(["doc", "pos"])
        grid.settle(p)
        want = {}
        for name in ("cycle_mh", "tree_gibbs", "two_phase"):
            parts = [replay_cache(address_chunks(name, *(x[c].to_numpy("int64") for c in ("doc", "word", "z", "p")), k), 8 * 64) for _, x in seen.groupby("s")]
            want[name] = tuple(map(sum, zip(*parts, strict=True)))
        for tokens in (150, 1 << 20):
            assert packed_cache.missed(grid, p, 8, 4, tokens) == want
    grid.drop()


class _Counted:
    """Random numbers, and how often some were asked for."""

    def __init__(self, seed):
        self.rng, self.calls = np.random.default_rng(seed), 0

    def random(self, n):
        self.calls += 1
        return self.rng.random(n)


def _lanes_step_by_step(c, rng, m, doc_delay, counts):
    """One block of `sweep_cycle_lanes`: n-th tokens of all documents, one set of numbers after the other."""
    k, cw, ck = c.p.k, c.cw + c.beta, c.ck + c.bar
    h = cw if counts else cw / ck
    draws, flat = sequential._row_draws(h), np.cumsum(c.alpha) / c.alpha.sum()
    sizes = np.bincount(c.d)
    first, docs = np.cumsum(sizes) - sizes, np.argsort(-sizes, kind="stable")
    cd, z, live_cd = c.cd.copy(), c.z.copy(), c.cd
    for n in range(int(sizes.max())):
        d = docs[sizes[docs] > n]
        i, row, size, seen = first[d] + n, c.w[first[d] + n], sizes[d], cd if doc_delay else live_cd
        q = lambda x: seen[d, x] + c.alpha[x]  # noqa: B023, E731
        p = lambda x: q(x) * cw[row, x] / ck[x]  # noqa: B023, E731
        t0 = s = c.z[i]
        for _ in range(m):
            member = first[d] + (rng.random(len(d)) * size).astype(int)
            other = np.minimum(np.searchsorted(flat, rng.random(len(d)), side="right"), k - 1)
            y = np.where(rng.random(len(d)) * (size + c.p.alpha_sum) < size, (z if doc_delay else c.z)[member], other)
            s = np.where(rng.random(len(d)) * p(s) * q(y) < p(y) * q(s), y, s)
            y = np.clip(np.searchsorted(draws, row + rng.random(len(d)), side="right") - row * k, 0, k - 1)
            s = np.where(rng.random(len(d)) * p(s) * h[row, y] < p(y) * h[row, s], y, s)
        live_cd[d, t0] -= 1
        live_cd[d, s] += 1
        c.z[i] = s


@pytest.mark.parametrize("m", [1, 3])
@pytest.mark.parametrize("doc_delay,counts", [(False, False), (True, False), (True, True)])
@pytest.mark.parametrize("few,numbers", [(0, 1 << 18), (4, 100), (1 << 30, 1 << 18)])
def test_lanes_don_t_depend_on_how_tokens_are_put_together(monkeypatch, m, doc_delay, counts, few, numbers):
    monkeypatch.setattr(sequential, "FEW_LANES", few)
    monkeypatch.setattr(sequential, "LANE_NUMBERS", numbers)
    sizes, made = np.array([3, 1, 90, 7, 40, 40, 1, 12]), []
    for _ in range(2):
        rng = np.random.default_rng(4)
        n = int(sizes.sum())
        made.append(sequential.Corpus(np.repeat(np.arange(8), sizes), np.arange(n), rng.integers(0, 30, n), rng.integers(0, 5, n), LdaParams(k=5), 30))
    options = {"m": m, "word_delay": 1 << 60, "doc_delay": doc_delay, "word_proposal": "counts" if counts else "normalised"}
    sequential.sweep_cycle_lanes(made[0], np.random.default_rng(9), np.arange(n), **options)
    _lanes_step_by_step(made[1], np.random.default_rng(9), m, doc_delay, counts)
    assert (made[0].z == made[1].z).all() and (made[0].cd == made[1].cd).all()
    assert (made[0].cw == sequential.Corpus(made[0].doc, made[0].pos, made[0].words[made[0].w], made[0].z, LdaParams(k=5), 30).cw).all()


def test_lanes_of_a_long_document_take_no_array_step_a_token():
    rng = np.random.default_rng(6)
    c = sequential.Corpus(np.zeros(5000, int), np.arange(5000), rng.integers(0, 200, 5000), rng.integers(0, 5, 5000), LdaParams(k=5), 200)
    counted = _Counted(1)
    sequential.sweep_cycle_lanes(c, counted, np.arange(5000))
    assert counted.calls < 20


@pytest.mark.parametrize("side", ["word", "doc"])
def test_documents_are_hashed_once_for_all_proposals(monkeypatch, side):
    rng, n, p = np.random.default_rng(8), 600, LdaParams(k=6, m=4)
    doc, pos, word = np.repeat(np.arange(30), 20), np.tile(np.arange(20), 30), rng.integers(0, 50, n)
    by = np.lexsort((pos, doc, word)) if side == "word" else np.arange(n)
    z, prop = rng.integers(0, 6, n).astype(np.int32), rng.integers(0, 6, (n, 4)).astype(np.int32)
    ask = lambda: tp.visit_slab(side, (word if side == "word" else doc)[by], doc[by], pos[by], z, prop, p, np.bincount(z).astype(float), 50, 1, True, True)
    seeds, kinds = tp.mix64_seeds, []
    monkeypatch.setattr(tp, "mix64_seeds", lambda kind, *rest: kinds.append(kind) or seeds(kind, *rest))
    got = ask()
    assert len(kinds) == len(set(kinds)) == 4
    every = slice(None)
    monkeypatch.setattr(tp._Draws, "of", lambda self, kind, step, at=None: tp.uniform(p, kind, 1, doc[by][every if at is None else at], pos[by][every if at is None else at], step))
    assert all((a == b).all() for a, b in zip(got, ask(), strict=True))

"""Draws, tables and chains against exact values."""

import math

import numpy as np
import pytest

from topicforge.cache_sim import address_trace, simulate_cache
from topicforge.functions.draws import mix64_uniform
from topicforge.functions.tables import AliasTable, OpenTable, SumTree, count_capacity, draw_scan, mh_chain, mh_matrix, stationary
from topicforge.params import EngineOptions, LdaParams, to_map_priors
from topicforge.plans.partition import pipeline_makespan


def test_alias_table_reconstructs_weights():
    w = np.array([0.0, 3, 1, 7, 0.5])
    assert np.allclose(AliasTable(w).probabilities(), w / w.sum())


def test_tree_draw_equals_scan_and_follows_updates():
    w = np.array([2.0, 0, 5, 1, 4])
    tree = SumTree(w)
    u = np.linspace(0, 0.999, 200)
    assert [tree.draw(x) for x in u] == draw_scan(w, u).tolist()
    tree.update(1, 3.0)
    w[1] = 3.0
    assert [tree.draw(x) for x in u] == draw_scan(w, u).tolist()
    assert tree.total == w.sum()


def test_capacity_is_strictly_greater():
    assert [count_capacity(n, 3) for n in (4, 3)] == [4, 4]
    assert [count_capacity(n, 1000) for n in (4, 3)] == [16, 8]


def test_open_table_counts_like_a_dict():
    rng = np.random.default_rng(1)
    t, ref = OpenTable(50, 1000), {}
    for k in rng.integers(0, 60, 50).tolist():
        t.add(k)
        ref[k] = ref.get(k, 0) + 1
    assert t.items() == ref and t.get(999) == 0


CD, CW, CK, ALPHA, BETA, V = np.array([3.0, 1, 0, 2]), np.array([1.0, 4, 2, 0]), np.array([9.0, 7, 5, 6]), 0.5, 0.1, 10


def target():
    p = (CD + ALPHA) * (CW + BETA) / (CK + V * BETA)
    return p / p.sum()


@pytest.mark.parametrize("q", [CD + ALPHA, CW + BETA, (CW + BETA) / (CK + V * BETA)])
def test_chains_keep_the_target(q):
    p = target()
    t = mh_matrix(p, np.tile(q / q.sum(), (4, 1)))
    assert np.abs(stationary(t) - p).sum() / 2 < 1e-9
    assert np.allclose(p @ t, p)


def test_raw_word_proposal_misses_the_target():
    """Tested with the smoothed ratio, a proposal without smoothing has another law."""
    p, q = target(), CW / CW.sum()
    t = np.zeros((4, 4))
    for s in range(4):
        for y in range(4):
            if s != y:
                t[s, y] = q[y] * min(1.0, (CD[y] + ALPHA) / (CD[s] + ALPHA) * (CK[s] + V * BETA) / (CK[y] + V * BETA))
        t[s, s] = 1 - t[s].sum()
    assert np.abs(stationary(t) - p).sum() / 2 > 0.005


def test_generic_chain_visits_by_probability():
    p = target()
    rng = np.random.default_rng(3)
    seen, x = np.zeros(4), 0
    for _ in range(4000):
        x = mh_chain(x, lambda k: math.log(p[k]), lambda k: int(rng.integers(4)), lambda a, b: 0.0, 2, rng.random)
        seen[x] += 1
    assert np.abs(seen / seen.sum() - p).max() < 0.04


def test_mix64_is_uniform_and_keyed():
    doc, pos = np.repeat(np.arange(100), 100), np.tile(np.arange(100), 100)
    a, b = mix64_uniform("accdoc", 42, 1, doc, pos, 1), mix64_uniform("accdoc", 42, 2, doc, pos, 1)
    assert abs(a.mean() - 0.5) < 0.02 and abs(np.corrcoef(a, b)[0, 1]) < 0.05 and len(np.unique(a)) == len(a)


@pytest.mark.parametrize("bad", [{"k": 0}, {"k": 2, "m": 0}, {"k": 2, "beta": 0}, {"k": 2, "alpha": (1.0,)}, {"k": 2, "alpha": -1}, {"k": 2, "start": "x"}, {"k": 2, "proposals": ()}])
def test_bad_parameters(bad):
    with pytest.raises(ValueError):
        LdaParams(**bad)


def test_defaults_and_priors():
    p = LdaParams(k=4)
    assert p.alpha_vector == (12.5,) * 4 and p.beta == 0.01 and to_map_priors(p) == ((13.5,) * 4, 1.01)
    with pytest.raises(ValueError):
        EngineOptions(strategy="x")


def test_more_blocks_overlap_more():
    spans = [pipeline_makespan([[100.0 / b] * b], 10, 10) for b in (1, 2, 4, 8)]
    assert spans == sorted(spans, reverse=True) and spans[0] == 20.0


def test_cache_order_of_the_samplers():
    rng = np.random.default_rng(2)
    doc = np.repeat(np.arange(60), 60)
    word, z, prop = (rng.zipf(1.5, 3600) % 500), rng.integers(0, 64, 3600), rng.integers(0, 64, 3600)
    miss = {m: simulate_cache(address_trace(m, doc, word, z, prop, 64), 8 << 10) for m in ("two_phase", "cycle_mh", "tree_gibbs")}
    assert miss["two_phase"] < min(miss["cycle_mh"], miss["tree_gibbs"])


def test_vocabulary_has_no_cap_of_its_own(spark):
    from pyspark.sql import functions as F

    from topicforge.sources import corpus as c

    assert c.build_vocab(spark.range(1_000_050).select(F.col("id").cast("string").alias("term"))).count() == 1_000_050
    tokens = spark.range(3000, numPartitions=5).select(F.concat(F.lit("t"), (F.col("id") * F.col("id") % 701).cast("string")).alias("term"))
    whole = c.build_vocab(tokens).collect()
    assert sorted((r["word"], r["term"], r["freq"]) for r in whole) == sorted((r["word"], r["term"], r["freq"]) for r in c.build_vocab(tokens, 1, 10_000).collect())
    assert [r["word"] for r in sorted(whole, key=lambda r: (-r["freq"], r["term"]))] == list(range(len(whole)))


def test_cache_replay_in_pieces():
    """Addresses come in pieces of bounded size, and the misses are those of a plain replay of all of them."""
    from topicforge import cache_sim as cs

    rng = np.random.default_rng(6)
    n, k = 20_000, 64
    doc, word, z, prop = (rng.integers(0, top, n) for top in (300, 500, k, k))
    for method in ("cycle_mh", "tree_gibbs", "two_phase"):
        pieces = list(cs.address_chunks(method, doc, word, z, prop, k))
        assert len(pieces) > 1 and max(map(len, pieces)) <= cs.CHUNK * k
        held, missed = [], 0
        for a in (np.concatenate(pieces) // 64).tolist():
            missed += a not in held
            held = [*[x for x in held if x != a], a][-32:]
        assert cs.replay_cache(iter(pieces), 32 * 64) == (missed, sum(map(len, pieces)))


def test_cache_replay_of_joined_pieces():
    """Pieces replayed from empty caches and joined miss what one replay of the whole trace misses."""
    from topicforge import cache_sim as cs

    rng = np.random.default_rng(3)
    for room in (1, 4, 32):
        for span in (3, 40, 400):
            lines = np.repeat(rng.integers(0, span, 3000) ** 2 // span, rng.integers(1, 3, 3000))
            ends = np.append(np.sort(rng.integers(0, len(lines), 40)), len(lines))
            parts = np.split(lines, ends)
            assert cs.joined([cs.replay_lines(x, room) for x in parts], room) == cs.replay_cache([lines * 64], room * 64)
            sizes = rng.integers(1, 7, span)
            first = np.cumsum(sizes) - sizes
            whole = np.concatenate([first[g] + np.arange(sizes[g]) for g in lines])
            made = [cs.replay_groups(x, sizes[x], room, int(sizes[x].sum())) for x in parts]
            assert cs.joined(made, room) == cs.replay_cache([whole * 64], room * 64)

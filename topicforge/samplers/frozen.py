"""Samplers with frozen counts, in joins: the exact draw over all topics, and the delayed forms of the main baseline."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from topicforge.functions.draws import md5_uniform
from topicforge.params import LdaParams
from topicforge.samplers import two_phase as tp
from topicforge.samplers.two_phase import _count_arrays, totals_vector


def _target(params: LdaParams, v: int, ck: list[int], k: Column) -> Column:
    """(cd_k + alpha_k) (cw_k + beta) / (ck_k + v beta) of arrays cd, cw."""
    totals, alphas = F.array(*[F.lit(float(c)) for c in ck]), F.array(*[F.lit(a) for a in params.alpha_vector])
    return (F.get("cd", k) + F.get(alphas, k)) * (F.get("cw", k) + F.lit(params.beta)) / (F.get(totals, k) + F.lit(v * params.beta))


def with_counts(state: DataFrame, k: int) -> DataFrame:
    """Tokens with the frozen counts of their document and word as arrays cd, cw and sizes ld, lw."""
    cd = _count_arrays(state, "doc", k).select("doc", F.col("counts").alias("cd"), F.col("length").alias("ld"))
    cw = _count_arrays(state, "word", k).select("word", F.col("counts").alias("cw"), F.col("length").alias("lw"))
    return state.join(cd, "doc").join(cw, "word")


def conditional(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    """(doc, pos, topic, weight): the full conditional of every token, its own label left out of all counts."""
    ck = totals_vector(state, params.k)
    totals, alphas = F.array(*[F.lit(float(c)) for c in ck]), F.array(*[F.lit(a) for a in params.alpha_vector])
    grid = with_counts(state, params.k).withColumn("topic", F.explode(F.sequence(F.lit(0), F.lit(params.k - 1))))
    own = F.when(F.col("topic") == F.col("z"), 1.0).otherwise(0.0)
    weight = (
        (F.get("cd", F.col("topic")) - own + F.get(alphas, F.col("topic"))) * (F.get("cw", F.col("topic")) - own + F.lit(params.beta))
        / (F.get(totals, F.col("topic")) - own + F.lit(v * params.beta))
    )
    return grid.select("doc", "pos", "topic", weight.alias("weight"))


def frozen_em_sweep(state: DataFrame, params: LdaParams, v: int, it: int = 1) -> DataFrame:
    """Every token drawn afresh from the target with frozen counts: the first topic whose cumulative weight passes u times the total.

    Tokens of one (doc, word) share their weights: they are gathered first and bring
    their word's topics, as many as there are; a document's cells are weighed
    together, its own counts being in its labels.
    """
    k = params.k
    alpha, under = np.array(params.alpha_vector), np.array(totals_vector(state, k), float) + v * params.beta
    cells = state.groupBy("doc", "word").agg(F.collect_list(F.struct("pos", "wpos", "z")).alias("tokens"))
    rows = cells.join(tp.topic_lists(state), "word").repartition("doc").sortWithinPartitions("doc")
    step = max(1, tp.WEIGHED_CELLS // k)

    def draw(part: pa.Table) -> pa.Table:
        group = np.unique(part["doc"].to_numpy(), return_inverse=True)[1]
        tokens, topics, counts = (part[c].combine_chunks() for c in ("tokens", "topics", "counts"))
        cell = np.repeat(np.arange(len(part)), tokens.value_lengths().to_numpy())
        flat = tokens.flatten()
        pos, wpos, z = (flat.field(c).to_numpy() for c in ("pos", "wpos", "z"))
        doc, word = part["doc"].to_numpy()[cell], part["word"].to_numpy()[cell]
        u = tp.uniform(params, "gibbs", it, doc, pos, 0)
        new = np.empty(len(z), np.int32)
        for a in range(0, len(part), step):
            b = min(a + step, len(part))
            docs, at = np.unique(group[a:b], return_inverse=True)
            mine = np.isin(group[cell], docs)
            cd = np.zeros((len(docs), k))
            np.add.at(cd, (np.searchsorted(docs, group[cell[mine]]), z[mine]), 1)
            cw = tp.dense_rows(topics.slice(a, b - a), counts.slice(a, b - a), k)
            upto = np.cumsum((cd[at] + alpha) * (cw + params.beta) / under, 1)
            lo, hi = np.searchsorted(cell, [a, b])
            for c in range(lo, hi, step):
                d = min(c + step, hi)
                of = cell[c:d] - a
                new[c:d] = (upto[of, :-1] <= (u[c:d] * upto[of, -1])[:, None]).sum(1)
        return pa.table({"doc": doc, "pos": pos.astype(np.int32), "word": word.astype(np.int32), "wpos": wpos, "z": new})

    def run(batches):
        for part in tp.whole_groups(batches, "doc", step):
            yield from draw(part).to_batches()

    out = rows.select("doc", "word", "tokens", "topics", "counts").mapInArrow(run, "doc long, pos int, word int, wpos long, z int")
    return out.withColumn("prop", F.array().cast("array<int>"))


def frozen_em(state: DataFrame, params: LdaParams, v: int, sweeps: int, keep) -> DataFrame:
    for it in range(1, sweeps + 1):
        state = keep(frozen_em_sweep(state, params, v, it))
    return state


def bucket_masses(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    """(doc, word, smooth, in_doc, in_word, dense): the three masses of each distinct cell and the dense sum they add up to."""
    return _masses(state, params, v).select("doc", "word", *[F.col(c) for c in ("smooth", "in_doc", "in_word", "dense")])


def two_term_masses(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    """(doc, word, exact, rest, dense): the term over the document's topics and the term that a table or a tree serves."""
    return _masses(state, params, v).select("doc", "word", *[F.col(c) for c in ("exact", "rest", "dense")])


def _masses(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    ck = totals_vector(state, params.k)
    alphas = params.alpha_vector
    cells = with_counts(state.select("doc", "word", "z"), params.k).dropDuplicates(["doc", "word"])
    cd, cw = (lambda t: F.get("cd", F.lit(t))), (lambda t: F.get("cw", F.lit(t)))
    under = [float(c) + v * params.beta for c in ck]
    add = lambda f: sum((f(t) for t in range(params.k)), F.lit(0.0))
    return cells.select(
        "doc", "word",
        add(lambda t: F.lit(alphas[t] * params.beta / under[t])).alias("smooth"),
        add(lambda t: cd(t) * F.lit(params.beta) / F.lit(under[t])).alias("in_doc"),
        add(lambda t: cw(t) * (cd(t) + F.lit(alphas[t])) / F.lit(under[t])).alias("in_word"),
        add(lambda t: cd(t) * (cw(t) + F.lit(params.beta)) / F.lit(under[t])).alias("exact"),
        add(lambda t: F.lit(alphas[t]) * (cw(t) + F.lit(params.beta)) / F.lit(under[t])).alias("rest"),
        add(lambda t: (cd(t) + F.lit(alphas[t])) * (cw(t) + F.lit(params.beta)) / F.lit(under[t])).alias("dense"),
    )


def cycle_acceptance(state: DataFrame, params: LdaParams, v: int, simple: bool = False) -> DataFrame:
    """(doc, pos, doc_ratio, word_ratio): what a token's chain would accept for the next topic, own label left out of the target."""
    k = params.k
    ck = totals_vector(state, k)
    totals, alphas = F.array(*[F.lit(float(c)) for c in ck]), F.array(*[F.lit(a) for a in params.alpha_vector])
    s, t = F.col("z"), (F.col("z") + 1) % k
    bar = F.lit(v * params.beta)
    p_s = (F.get("cd", s) - 1 + F.get(alphas, s)) * (F.get("cw", s) - 1 + F.lit(params.beta)) / (F.get(totals, s) - 1 + bar)
    p_t = (F.get("cd", t) + F.get(alphas, t)) * (F.get("cw", t) + F.lit(params.beta)) / (F.get(totals, t) + bar)
    q = lambda x: F.get("cd", x) + F.get(alphas, x)
    h = lambda x: F.get("cw", x) + F.lit(params.beta) if simple else (F.get("cw", x) + F.lit(params.beta)) / (F.get(totals, x) + bar)
    out = with_counts(state, k)
    return out.select("doc", "pos", F.round(p_t * q(s) / (p_s * q(t)), 9).alias("doc_ratio"), F.round(p_t * h(s) / (p_s * h(t)), 9).alias("word_ratio"))


def cycle_delayed_sweep(state: DataFrame, params: LdaParams, v: int, it: int = 1, simple: bool = False) -> DataFrame:
    """The main baseline with all counts frozen for the sweep: a document and a word proposal a step, all in joins.

    The word's proposal is drawn from its frozen cumulative weights; `simple` leaves the totals out of it.
    """
    k = params.k
    ck = totals_vector(state, k)
    totals, alphas = F.array(*[F.lit(float(c)) for c in ck]), F.array(*[F.lit(a) for a in params.alpha_vector])
    bar = F.lit(v * params.beta)
    u = lambda kind, i: md5_uniform(kind, params.seed, it, F.col("doc"), F.col("pos"), i)
    p = lambda x: (F.get("cd", x) + F.get(alphas, x)) * (F.get("cw", x) + F.lit(params.beta)) / (F.get(totals, x) + bar)
    q = lambda x: F.get("cd", x) + F.get(alphas, x)
    h = lambda x: F.get("cw", x) + F.lit(params.beta) if simple else (F.get("cw", x) + F.lit(params.beta)) / (F.get(totals, x) + bar)
    out = with_counts(state, k).withColumn("h", F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda t: h(t)))
    upto = []
    for t in range(k):
        upto.append(F.get("h", F.lit(t)) if not t else upto[-1] + F.get("h", F.lit(t)))
        out = out.withColumn(f"upto{t}", upto[-1] if not t else F.col(f"upto{t - 1}") + F.get("h", F.lit(t)))
    members = state.select(F.col("doc").alias("_d"), F.col("pos").cast("long").alias("_p"), F.col("z").alias("_z"))
    for i in range(1, params.m + 1):
        out = out.withColumn("_at", F.floor(u("posdoc", i) * F.col("ld")).cast("long"))
        out = out.join(members, (F.col("doc") == F.col("_d")) & (F.col("_at") == F.col("_p"))).drop("_d", "_p", "_at")
        other = F.floor(u("unidoc", i) * F.lit(float(k))).cast("int")
        out = out.withColumn("y", F.when(u("mixdoc", i) < F.col("ld") / (F.col("ld") + F.lit(params.alpha_sum)), F.col("_z")).otherwise(other)).drop("_z")
        out = out.withColumn("z", F.when(u("accdoc", i) < p(F.col("y")) * q(F.col("z")) / (p(F.col("z")) * q(F.col("y"))), F.col("y")).otherwise(F.col("z")))
        bar_u = u("posword", i) * F.col(f"upto{k - 1}")
        pick = F.lit(0)
        for t in range(k - 1):
            pick = pick + F.when(F.col(f"upto{t}") <= bar_u, 1).otherwise(0)
        out = out.withColumn("y", pick)
        out = out.withColumn(
            "z", F.when(u("accword", i) < p(F.col("y")) * F.get("h", F.col("z")) / (p(F.col("z")) * F.get("h", F.col("y"))), F.col("y")).otherwise(F.col("z"))
        )
    return out.select("doc", "pos", "word", "wpos", "z", F.array().cast("array<int>").alias("prop"))

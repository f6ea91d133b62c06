"""What the samplers are judged by: likelihood, access costs, working sets, storage, acceptance, accuracy against ground truth."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from topicforge.params import LdaParams
from topicforge.samplers.two_phase import doc_topic_counts, topic_totals, word_topic_counts

# Cycles to reach each level of memory, and the bytes it holds.
LATENCY = (("l1", 5, 32 << 10), ("l2", 12, 256 << 10), ("l3", 30, 30 << 20), ("main", 180, 1 << 62))


@F.pandas_udf(DoubleType())
def ln_gamma(x: pd.Series) -> pd.Series:
    """Natural logarithm of the gamma function, for which there is no expression."""
    return x.map(math.lgamma)


def rising(counts: DataFrame, value: str, add: Column) -> DataFrame:
    """counts with `rise` = ln gamma(value + add) - ln gamma(add), evaluated on the distinct pairs only."""
    pairs = counts.select(F.col(value).alias("_v"), add.alias("_b")).distinct()
    table = pairs.select("_v", "_b", (ln_gamma(F.col("_v") + F.col("_b")) - ln_gamma(F.col("_b"))).alias("rise"))
    return counts.withColumn("_a", add).join(table, (F.col(value) == F.col("_v")) & (F.col("_a") == F.col("_b"))).drop("_v", "_a", "_b")


def _alpha_of(params: LdaParams, topic: str = "topic") -> Column:
    return F.get(F.array(*[F.lit(a) for a in params.alpha_vector]), F.col(topic))


def log_joint_by_doc(state: DataFrame, params: LdaParams) -> DataFrame:
    parts = rising(doc_topic_counts(state), "cnt", _alpha_of(params))
    per = parts.groupBy("doc").agg(F.sum("rise").alias("part"), F.sum("cnt").alias("length"))
    whole = rising(per, "length", F.lit(params.alpha_sum))
    return whole.select("doc", (F.col("part") - F.col("rise")).alias("ll"))


def log_joint_by_topic(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    parts = rising(word_topic_counts(state), "cnt", F.lit(params.beta))
    per = parts.groupBy("topic").agg(F.sum("rise").alias("part"), F.sum("cnt").alias("total"))
    whole = rising(per, "total", F.lit(v * params.beta))
    return whole.select("topic", (F.col("part") - F.col("rise")).alias("ll"))


def _histogram(counts: DataFrame, value: str, name: str, topic: Column | None = None) -> DataFrame:
    """(part, topic, value, n): how many counts have each value."""
    rows = counts.select(F.lit(name).alias("part"), (F.lit(-1) if topic is None else topic).cast("int").alias("topic"), F.col(value).alias("value"))
    return rows.groupBy("part", "topic", "value").agg(F.count(F.lit(1)).alias("n"))


def log_joint(state: DataFrame, params: LdaParams, v: int) -> float:
    """Log joint likelihood of tokens and labels, mixtures and topics integrated out; absent counts add nothing.

    Equal counts add the same, so only how many counts have each value goes to the
    driver: distinct values are at most the root of twice the tokens (times the
    topics where alpha differs among them).
    """
    docs, words = doc_topic_counts(state), word_topic_counts(state)
    alphas = params.alpha_vector
    add = {"doc_topic": params.beta, "doc": params.alpha_sum, "word_topic": params.beta, "topic": v * params.beta}
    parts = _histogram(docs, "cnt", "doc_topic", None if params.symmetric else F.col("topic"))
    for df, name in (
        (docs.groupBy("doc").agg(F.sum("cnt").alias("cnt")), "doc"), (words, "word_topic"), (words.groupBy("topic").agg(F.sum("cnt").alias("cnt")), "topic"),
    ):
        parts = parts.unionByName(_histogram(df, "cnt", name))
    terms = []
    for r in parts.collect():
        base = alphas[max(r["topic"], 0)] if r["part"] == "doc_topic" else add[r["part"]]
        sign = 1 if r["part"] in ("doc_topic", "word_topic") else -1
        terms.append(sign * r["n"] * (math.lgamma(r["value"] + base) - math.lgamma(base)))
    return math.fsum(terms)


def ratio_to_level(ours: DataFrame, theirs: DataFrame, levels: DataFrame, by: str = "iteration") -> DataFrame:
    """(level, ours, theirs, ratio): when each trace first reaches a level, and how many times ours the other needs."""

    def first(trace: DataFrame, name: str) -> DataFrame:
        reached = levels.join(F.broadcast(trace), F.col("loglik") >= F.col("level"))  # a trace has a row an iteration
        return reached.groupBy("level").agg(F.min(by).alias(name))

    both = first(ours, "ours").join(first(theirs, "theirs"), "level")
    return both.withColumn("ratio", F.round(F.col("theirs") / F.col("ours"), 6))


def against(curves: DataFrame, ours: str) -> DataFrame:
    """curves (run, iteration, seconds, loglik, ...) with, for every row of another run, what `ours` needs to reach its likelihood.

    iterations_ratio and seconds_ratio: how many times ours the other run needed; null if ours never got there.
    """
    own = curves.filter(F.col("run") == ours).select("iteration", "seconds", "loglik")
    named = own.select(F.col("iteration").alias("_i"), F.col("seconds").alias("_s"), F.col("loglik").alias("_l"))
    key = ["run", "iteration"]
    met = curves.filter(F.col("run") != ours).join(F.broadcast(named), F.col("_l") >= F.col("loglik"))  # a trace has a row an iteration
    first = met.groupBy(*key).agg(F.min("_i").alias("_i"), F.min("_s").alias("_s"))
    joined = curves.join(first, key, "left")
    return joined.select(*curves.columns, (F.col("iteration") / F.col("_i")).alias("iterations_ratio"), (F.col("seconds") / F.col("_s")).alias("seconds_ratio"))


def access_model(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    """(method, sequential, random, region, visit_order): accesses a token and the cells that random ones may touch, on this state."""
    k = params.k
    kd = doc_topic_counts(state).groupBy("doc").agg(F.count(F.lit(1)).alias("kd"))
    kw = word_topic_counts(state).groupBy("word").agg(F.count(F.lit(1)).alias("kw"))
    per = state.select("doc", "word").join(kd, "doc").join(kw, "word").agg(
        F.avg("kd").alias("kd"), F.avg("kw").alias("kw"), F.countDistinct("doc").alias("d")
    )
    rows = F.array(
        _access("collapsed_gibbs", F.lit(float(k)), None, None, "doc"),
        _access("bucket_gibbs", F.col("kd") + F.col("kw"), F.col("kd") + F.col("kw"), F.lit(k * v), "doc"),
        _access("stale_alias", F.col("kd"), F.col("kd"), F.lit(k * v), "doc"),
        _access("tree_gibbs", F.col("kd"), F.col("kd"), F.col("d") * k, "word"),
        _access("cycle_mh", None, F.lit(1.0), F.lit(k * v), "doc"),
        _access("two_phase", None, F.lit(1.0), F.lit(k), "doc and word"),
    )
    return per.select(F.inline(rows))


def _access(name: str, sequential, random, region, order: str) -> Column:
    n = lambda x: F.lit(None).cast("double") if x is None else F.round(x.cast("double"), 6)
    return F.struct(
        F.lit(name).alias("method"), n(sequential).alias("sequential"), n(random).alias("random"),
        (F.lit(None).cast("long") if region is None else region.cast("long")).alias("region"), F.lit(order).alias("visit_order"),
    )


def latency_estimate(model: DataFrame) -> DataFrame:
    """(method, level, cycles): cycles a token if its random accesses fall into the least level that holds the region, at 4 bytes a cell."""
    size = F.coalesce("region", F.lit(0)) * 4
    level, cycles = F.lit(LATENCY[-1][0]), F.lit(LATENCY[-1][1])
    for name, cost, holds in reversed(LATENCY[:-1]):
        level, cycles = F.when(size <= holds, F.lit(name)).otherwise(level), F.when(size <= holds, F.lit(cost)).otherwise(cycles)
    spent = F.coalesce("random", F.lit(0.0)) * cycles + F.coalesce("sequential", F.lit(0.0)) * LATENCY[0][1]
    return model.select("method", level.alias("level"), F.round(spent, 6).alias("cycles"))


def access_sets(state: DataFrame, method: str) -> DataFrame:
    """(doc, pos, n): how many topics' counts a token reads under bucket (both sides), tree (the document's) or mh (its label and proposals)."""
    in_doc = state.select("doc", F.col("z").alias("topic")).distinct()
    if method == "tree":
        return state.select("doc", "pos").join(in_doc, "doc").groupBy("doc", "pos").agg(F.countDistinct("topic").alias("n"))
    if method == "bucket":
        in_word = state.select("word", F.col("z").alias("topic")).distinct()
        a = state.select("doc", "pos").join(in_doc, "doc")
        b = state.select("doc", "pos", "word").join(in_word, "word").select("doc", "pos", "topic")
        return a.unionByName(b).groupBy("doc", "pos").agg(F.countDistinct("topic").alias("n"))
    if method == "mh":
        return state.select("doc", "pos", F.size(F.array_distinct(F.concat(F.array("z"), "prop"))).cast("long").alias("n"))
    raise ValueError("method must be bucket, tree or mh")


def working_set(state: DataFrame, order: str) -> DataFrame:
    """(key, doc_cells, word_cells): count cells that a visit of each document (or word) may touch in either matrix."""
    other = "word" if order == "doc" else "doc"
    own = state.groupBy(order).agg(F.countDistinct("z").alias("own"))
    cells = state.select(other, "z").distinct().groupBy(other).agg(F.count(F.lit(1)).alias("n"))
    touched = state.select(order, other).distinct().join(cells, other).groupBy(order).agg(F.sum("n").alias("far"))
    both = own.join(touched, order)
    a, b = ("own", "far") if order == "doc" else ("far", "own")
    return both.select(F.col(order).cast("long").alias("key"), F.col(a).alias("doc_cells"), F.col(b).alias("word_cells"))


def sparsity(state: DataFrame, k: int) -> DataFrame:
    """One row: mean topics of a document and of a word, and the share of words with more tokens than topics."""
    kd = doc_topic_counts(state).groupBy("doc").agg(F.count(F.lit(1)).alias("n")).agg(F.round(F.avg("n"), 6).alias("mean_kd"))
    per = word_topic_counts(state).groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.sum("cnt").alias("freq"))
    kw = per.agg(F.round(F.avg("n"), 6).alias("mean_kw"), F.round(F.avg((F.col("freq") > k).cast("int")), 6).alias("heavy_share"))
    return kd.crossJoin(kw)  # one row each


def state_bytes(state: DataFrame, params: LdaParams) -> DataFrame:
    """One row: bytes of labels and proposals, and of dense and of open-addressed counts of documents."""
    slots = hash_capacity(F.col("length"), params.k)
    per = state.groupBy("doc").agg(F.count(F.lit(1)).alias("length"))
    return per.agg(
        (F.sum("length") * 4 * (params.m + 1)).alias("token_bytes"), (F.count(F.lit(1)) * params.k * 4).alias("dense_bytes"), F.sum(slots * 8).alias("hash_bytes")
    )


def hash_capacity(length: Column, k: int) -> Column:
    """The least power of two over min(k, 2 length), in integer expressions."""
    most = F.least(F.lit(k).cast("long"), length * 2)
    digits = F.length(F.regexp_replace(F.bin(most), "^0+(?=.)", ""))
    return F.call_function("shiftleft", F.lit(1).cast("long"), digits)


def live_memory(state: DataFrame, params: LdaParams) -> DataFrame:
    """(side, rows, mean_bytes, max_bytes): bytes of the counts that are live during one document's or word's visit."""
    out = None
    for side in ("doc", "word"):
        per = state.groupBy(side).agg(F.count(F.lit(1)).alias("length"))
        size = hash_capacity(F.col("length"), params.k) * 8
        part = per.agg(F.count(F.lit(1)).alias("rows"), F.round(F.avg(size), 6).alias("mean_bytes"), F.max(size).alias("max_bytes"))
        part = part.select(F.lit(side).alias("side"), "rows", "mean_bytes", "max_bytes")
        out = part if out is None else out.unionByName(part)
    return out


def acceptance_ratios(state: DataFrame, params: LdaParams, v: int, side: str) -> DataFrame:
    """(doc, pos, ratio) of each token's first proposal, before the minimum with 1; side 'word' tests document proposals."""
    counts = (word_topic_counts if side == "word" else doc_topic_counts)(state)
    ck = topic_totals(state)
    named = lambda df, key, c: df.withColumnRenamed("topic", key).withColumnRenamed("cnt", c)
    out = state.withColumn("s", F.col("z")).withColumn("t", F.element_at("prop", 1))
    out = out.join(named(counts, "s", "cs"), [side, "s"], "left").join(named(counts, "t", "ct"), [side, "t"], "left")
    out = out.join(F.broadcast(named(ck, "s", "ks")), "s", "left").join(F.broadcast(named(ck, "t", "kt")), "t", "left")  # a row a topic
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    add = (lambda x: F.lit(params.beta)) if side == "word" else (lambda x: _alpha_of(params, x))
    bar = F.lit(v * params.beta)
    ratio = (zero("ct") + add("t")) / (zero("cs") + add("s")) * ((zero("ks") + bar) / (zero("kt") + bar))
    return out.select("doc", "pos", F.round(ratio, 9).alias("ratio"))


def acceptance_rates(before: DataFrame, after: DataFrame) -> DataFrame:
    """One row: tokens, share whose label changed, share whose first proposal differed from the label."""
    a = before.select("doc", "pos", F.col("z").alias("z0"), F.element_at("prop", 1).alias("p0"))
    both = a.join(after.select("doc", "pos", "z"), ["doc", "pos"])
    return both.agg(
        F.count(F.lit(1)).alias("tokens"), F.round(F.avg((F.col("z") != F.col("z0")).cast("int")), 9).alias("changed"),
        F.round(F.avg((F.col("p0") != F.col("z0")).cast("int")), 9).alias("proposed_other"),
    )


def map_objective(state: DataFrame, params: LdaParams, v: int) -> DataFrame:
    """One row: the completed objective at the posterior mode, sum of (count + prior) ln probability over documents and topics."""
    ld = state.groupBy("doc").agg(F.count(F.lit(1)).alias("ld"))
    alpha = _alpha_of(params)
    theta = doc_topic_counts(state).join(ld, "doc")
    docs = theta.agg(F.sum((F.col("cnt") + alpha) * F.log((F.col("cnt") + alpha) / (F.col("ld") + F.lit(params.alpha_sum)))).alias("j"))
    phi = word_topic_counts(state).join(F.broadcast(topic_totals(state).withColumnRenamed("cnt", "ck")), "topic")
    words = phi.agg(
        F.sum((F.col("cnt") + F.lit(params.beta)) * F.log((F.col("cnt") + F.lit(params.beta)) / (F.col("ck") + F.lit(v * params.beta)))).alias("j")
    )
    return docs.unionByName(words).agg(F.round(F.sum("j"), 3).alias("objective"))


def purity(state: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: share of documents whose dominant topic's most common label is their own; truth: (doc, label)."""
    top = doc_topic_counts(state).groupBy("doc").agg(F.max_by("topic", F.struct("cnt", -F.col("topic"))).alias("topic"))
    pairs = top.join(truth, "doc").groupBy("topic", "label").agg(F.count(F.lit(1)).alias("n"))
    best = pairs.groupBy("topic").agg(F.max("n").alias("best"), F.sum("n").alias("n"))
    return best.agg(F.sum("best").alias("agreeing"), F.sum("n").alias("docs"), F.round(F.sum("best") / F.sum("n"), 9).alias("purity"))


def coherence_pairs(state: DataFrame, top_n: int = 5) -> DataFrame:
    """(topic, a, b, docs_a, docs_b, docs_both): document counts of the pairs of each topic's most frequent words."""
    order = Window.partitionBy("topic").orderBy(F.col("cnt").desc(), "word")
    top = word_topic_counts(state).withColumn("rn", F.row_number().over(order)).filter(F.col("rn") <= top_n).select("topic", "word")
    pairs = top.select("topic", F.col("word").alias("a")).join(top.withColumnRenamed("word", "b"), "topic").filter("a < b")
    cells = state.select("doc", "word").distinct().join(F.broadcast(top.select("word").distinct()), "word")  # top_n words a topic
    single = cells.groupBy("word").agg(F.countDistinct("doc").alias("n"))
    a = cells.withColumnRenamed("word", "a").join(F.broadcast(pairs), "a")
    both = a.join(cells.withColumnRenamed("word", "b"), ["doc", "b"]).groupBy("topic", "a", "b").agg(F.count(F.lit(1)).alias("docs_both"))
    out = pairs.join(both, ["topic", "a", "b"], "left").join(single.select(F.col("word").alias("a"), F.col("n").alias("docs_a")), "a")
    out = out.join(single.select(F.col("word").alias("b"), F.col("n").alias("docs_b")), "b")
    return out.select("topic", "a", "b", "docs_a", "docs_b", F.coalesce("docs_both", F.lit(0)).alias("docs_both"))


def npmi(pairs: DataFrame, docs: int) -> DataFrame:
    """(topic, coherence): mean normalised pointwise mutual information of a topic's pairs, absent pairs at -1."""
    both = F.col("docs_both") / F.lit(float(docs))
    value = F.log(both / (F.col("docs_a") / docs * F.col("docs_b") / docs)) / -F.log(both)
    return pairs.groupBy("topic").agg(F.avg(F.when(F.col("docs_both") == 0, -1.0).when(F.col("docs_both") == docs, 1.0).otherwise(value)).alias("coherence"))


def word_topic_entropy(state: DataFrame) -> DataFrame:
    """(word, kw, entropy) of each word's topics."""
    counts = word_topic_counts(state)
    p = F.col("cnt") / F.sum("cnt").over(Window.partitionBy("word"))
    return counts.withColumn("p", p).groupBy("word").agg(F.count(F.lit(1)).alias("kw"), (-F.sum(F.col("p") * F.log("p"))).alias("entropy"))


def doc_topic_entropy(state: DataFrame) -> DataFrame:
    counts = doc_topic_counts(state)
    p = F.col("cnt") / F.sum("cnt").over(Window.partitionBy("doc"))
    return counts.withColumn("p", p).groupBy("doc").agg((-F.sum(F.col("p") * F.log("p"))).alias("entropy"))


def speedup(runs: DataFrame) -> DataFrame:
    """(workers, tokens_per_s, speedup) against the run of the fewest workers."""
    base = F.first("tokens_per_s").over(Window.partitionBy(F.lit(0)).orderBy("workers"))
    return runs.select("workers", "tokens_per_s", (F.col("tokens_per_s") / base).alias("speedup"))

"""Training, and what a trained state says: mixtures, topics, top words, fold-in, files."""

from __future__ import annotations

import json
import time
from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topicforge.measures import log_joint
from topicforge.params import EngineOptions, LdaParams
from topicforge.plans.lineage import cut
from topicforge.samplers import two_phase as tp


@dataclass
class TopicModel:
    state: DataFrame
    params: LdaParams
    v: int
    trace: list[dict] = field(default_factory=list)

    def doc_topics(self, dense: bool = False) -> DataFrame:
        """(doc, topic, prob) of topics present in a document, or of all."""
        alpha = F.get(F.array(*[F.lit(a) for a in self.params.alpha_vector]), F.col("topic"))
        counts = tp.doc_topic_counts(self.state)
        lengths = self.state.groupBy("doc").agg(F.count(F.lit(1)).alias("ld"))
        if dense:
            grid = lengths.select("doc", F.explode(F.sequence(F.lit(0), F.lit(self.params.k - 1))).alias("topic"))
            counts = grid.join(counts, ["doc", "topic"], "left").select("doc", "topic", F.coalesce("cnt", F.lit(0)).alias("cnt"))
        prob = (F.col("cnt") + alpha) / (F.col("ld") + F.lit(self.params.alpha_sum))
        return counts.join(lengths, "doc").select("doc", "topic", F.round(prob, 12).alias("prob"))

    def topic_words(self) -> DataFrame:
        """(topic, word, prob) of words present in a topic; any other has beta / (total + v beta)."""
        totals = tp.topic_totals(self.state).withColumnRenamed("cnt", "ck")
        prob = (F.col("cnt") + F.lit(self.params.beta)) / (F.col("ck") + F.lit(self.v * self.params.beta))
        return tp.word_topic_counts(self.state).join(F.broadcast(totals), "topic").select("topic", "word", F.round(prob, 12).alias("prob"))  # a row a topic

    def top_words(self, n: int = 10) -> DataFrame:
        return _top(tp.word_topic_counts(self.state), "topic", "word", n)

    def top_docs(self, n: int = 10) -> DataFrame:
        return _top(tp.doc_topic_counts(self.state), "topic", "doc", n)

    def dominant_topic(self) -> DataFrame:
        return tp.doc_topic_counts(self.state).groupBy("doc").agg(F.max_by("topic", F.struct("cnt", -F.col("topic"))).alias("topic"))

    def topic_sizes(self) -> DataFrame:
        return tp.topic_totals(self.state)

    def topic_similarity(self) -> DataFrame:
        """(a, b, cosine) of the topics' word counts, a < b."""
        counts = tp.word_topic_counts(self.state)
        norm = counts.groupBy("topic").agg(F.sqrt(F.sum(F.col("cnt") * F.col("cnt"))).alias("norm"))
        left, right = (counts.select("word", F.col("topic").alias(s), F.col("cnt").alias(f"n{s}")) for s in ("a", "b"))
        dots = left.join(right, "word").filter("a < b").groupBy("a", "b").agg(F.sum(F.col("na") * F.col("nb")).alias("dot"))
        named = lambda s: F.broadcast(norm.select(F.col("topic").alias(s), F.col("norm").alias(f"norm_{s}")))  # noqa: E731  a row a topic
        return dots.join(named("a"), "a").join(named("b"), "b").select("a", "b", F.round(F.col("dot") / (F.col("norm_a") * F.col("norm_b")), 9).alias("cosine"))

    def log_joint(self) -> float:
        return log_joint(self.state, self.params, self.v)

    def fold_in(self, tokens: DataFrame, sweeps: int = 1, seed_kind: str = "gibbs") -> DataFrame:
        return fold_in(tokens, self, sweeps, seed_kind)

    def perplexity(self, tokens: DataFrame, sweeps: int = 5) -> float:
        """exp of minus the mean log probability of new tokens under their folded-in mixtures."""
        folded = fold_in(tokens, self, sweeps)
        theta = _mixtures(folded, self.params)
        phi = self.topic_words()
        base = tp.topic_totals(self.state).select("topic", (F.lit(self.params.beta) / (F.col("cnt") + F.lit(self.v * self.params.beta))).alias("floor"))
        cells = tokens.groupBy("doc", "word").agg(F.count(F.lit(1)).alias("n")).join(theta, "doc")
        cells = cells.join(phi, ["topic", "word"], "left").join(F.broadcast(base), "topic", "left")
        p = cells.groupBy("doc", "word", "n").agg(F.sum(F.col("theta") * F.coalesce("prob", "floor")).alias("p"))
        r = p.agg(F.sum(F.col("n") * F.log("p")).alias("l"), F.sum("n").alias("n")).first()
        return float(2.718281828459045 ** (-r["l"] / r["n"]))

    def save(self, path: str) -> None:
        spark = self.state.sparkSession
        self.state.write.mode("overwrite").parquet(f"{path}/state")
        about = json.dumps({"params": asdict(self.params), "v": self.v, "trace": self.trace})
        spark.createDataFrame([(about,)], "about string").coalesce(1).write.mode("overwrite").text(f"{path}/about")

    @classmethod
    def load(cls, spark, path: str) -> "TopicModel":
        about = json.loads(spark.read.text(f"{path}/about").first()[0])
        about["params"]["proposals"] = tuple(about["params"]["proposals"])
        return cls(spark.read.schema(tp.STATE).parquet(f"{path}/state"), LdaParams(**about["params"]), about["v"], about["trace"])

    def resume(self, iterations: int, options: EngineOptions | None = None) -> "TopicModel":
        """Goes on from the last iteration; draws are counted on, so it equals a run that never stopped."""
        done = self.trace[-1]["iteration"] if self.trace else 0
        return _run(getattr(self, "copies", self.state), self.params, self.v, done + 1, done + iterations, options or EngineOptions(), self.trace)


def _top(counts: DataFrame, group: str, item: str, n: int) -> DataFrame:
    order = Window.partitionBy(group).orderBy(F.col("cnt").desc(), item)
    return counts.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= n).select(group, item, "cnt", "rank")


def _mixtures(state: DataFrame, params: LdaParams) -> DataFrame:
    grid = state.groupBy("doc").agg(F.count(F.lit(1)).alias("ld")).withColumn("topic", F.explode(F.sequence(F.lit(0), F.lit(params.k - 1))))
    alpha = F.get(F.array(*[F.lit(a) for a in params.alpha_vector]), F.col("topic"))
    counts = tp.doc_topic_counts(state)
    return grid.join(counts, ["doc", "topic"], "left").select(
        "doc", "topic", ((F.coalesce("cnt", F.lit(0)) + alpha) / (F.col("ld") + F.lit(params.alpha_sum))).alias("theta")
    )


def _copies(tokens: DataFrame, n: int) -> DataFrame:
    """Every token n times, with places of its own."""
    return tokens.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).select(
        "doc", (F.col("pos") * n + F.col("_s")).cast("int").alias("pos"), "word", (F.col("wpos") * n + F.col("_s")).alias("wpos")
    )


def _copy(state: DataFrame, n: int, s: int) -> DataFrame:
    """The s-th sample of the labels, in its own places."""
    own = state.filter(F.col("pos") % n == s)
    return own.withColumn("pos", F.floor(F.col("pos") / n).cast("int")).withColumn("wpos", F.floor(F.col("wpos") / n).cast("long"))


def _spread_over(params: LdaParams) -> LdaParams:
    """Parameters under which n copies of every token are n samples of one label.

    Counts over all copies are n times the averaged ones, so priors n times as large
    give the proposals, acceptances and targets of the averaged counts.
    """
    n = params.n_samples
    return params.but(alpha=tuple(n * a for a in params.alpha_vector), beta=n * params.beta, n_samples=1)


def train(tokens: DataFrame, params: LdaParams, options: EngineOptions | None = None) -> TopicModel:
    """Fits a model to tokens (doc, pos, word, wpos).  Every phase's state is written and read again, so lost executors cost no phase but the running one.

    With several samples an iteration, each draws from the counts averaged over all of the iteration before.
    """
    options = options or EngineOptions()
    v = tp.distinct_words(tokens)
    inner = params if params.n_samples == 1 else _spread_over(params)
    state = tp.init_state(tokens if params.n_samples == 1 else _copies(tokens, params.n_samples), inner)
    keep = tp.Versions(tokens.sparkSession, options.path, params.k).keep
    state = keep(tp.bootstrap(keep(state), inner, v, options))
    return _run(state, params, v, 1, params.iterations, options, [], keep)


def _run(state: DataFrame, params: LdaParams, v: int, first: int, last: int, options: EngineOptions, trace: list[dict], keep=None) -> TopicModel:
    keep = keep or tp.Versions(state.sparkSession, options.path, params.k).keep
    n = params.n_samples
    inner = params if n == 1 else _spread_over(params)
    trace, t = list(trace), state.count()
    owners = tp.slice_owners(state, options)
    for it in range(first, last + 1):
        began = time.monotonic()
        state = tp.iterate(state, inner, v, it, options, keep, owners)
        spent = time.monotonic() - began
        if it % options.trace_every == 0 or it in (first, last):
            seen = state if n == 1 else _copy(state, n, 0)
            trace.append({"iteration": it, "seconds": spent, "loglik": log_joint(seen, params, v), "tokens_per_s": t / spent})
    model = TopicModel(state if n == 1 else _copy(state, n, 0), params, v, trace)
    if n > 1:
        model.copies = state
        model.samples = [_copy(state, n, s) for s in range(n)]
    return model


def averaged_counts(models_states: list[DataFrame], side: str) -> DataFrame:
    """(side, topic, cnt): counts averaged over several samples of the labels."""
    out = None
    for s in models_states:
        out = s.select(side, "z") if out is None else out.unionByName(s.select(side, "z"))
    return out.groupBy(side, F.col("z").alias("topic")).agg((F.count(F.lit(1)) / len(models_states)).alias("cnt"))


def fold_in(tokens: DataFrame, model: TopicModel, sweeps: int = 1, seed_kind: str = "gibbs") -> DataFrame:
    """(doc, pos, word, z): labels of new documents with the topics held fixed: each sweep draws all tokens from (document count + alpha) phi.

    Words the model never saw go.  The first sweep starts from no counts.  Documents
    don't touch each other once topics are fixed, so all sweeps of a document happen
    in one visit; a token brings its word's topics, as many as there are.
    """
    p, k = model.params, model.params.k
    ck = np.array(tp.totals_vector(model.state, k), float)
    alpha, beta, bar = np.array(p.alpha_vector), p.beta, model.v * p.beta
    known = tokens.select("doc", "pos", "word").join(tp.topic_lists(model.state), "word").select("doc", "pos", "word", "topics", "counts")
    rows = max(1, tp.WEIGHED_CELLS // k)

    def fold(part: pa.Table) -> pa.Table:
        doc, pos = part["doc"].to_numpy(), part["pos"].to_numpy()
        group = np.unique(doc, return_inverse=True)[1]
        topics, counts = (part[c].combine_chunks() for c in ("topics", "counts"))
        z = None
        for it in range(1, sweeps + 1):
            u = tp.uniform(p, seed_kind, it, doc, pos, 0)
            new = np.empty(len(doc), np.int32)
            for a in range(0, len(doc), rows):
                own = slice(a, min(a + rows, len(doc)))
                at, docs = group[own], np.unique(group[own])
                cd = np.zeros((len(docs), k))
                if z is not None:
                    mine = np.isin(group, docs)
                    np.add.at(cd, (np.searchsorted(docs, group[mine]), z[mine]), 1)
                cw = tp.dense_rows(topics.slice(a, len(at)), counts.slice(a, len(at)), k)
                upto = np.cumsum((cd[np.searchsorted(docs, at)] + alpha) * ((cw + beta) / (ck + bar)), 1)
                new[own] = (upto[:, :-1] <= (u[own] * upto[:, -1])[:, None]).sum(1)
            z = new
        return pa.table({"doc": part["doc"], "pos": part["pos"], "word": part["word"], "z": pa.array(z)})

    def run(batches):
        for part in tp.whole_groups(batches, "doc", rows):
            yield from fold(part).to_batches()

    kinds = dict(known.dtypes)
    dealt = known.repartition("doc").sortWithinPartitions("doc", "pos")
    return cut(dealt.mapInArrow(run, ", ".join(f"{c} {kinds[c]}" for c in ("doc", "pos", "word")) + ", z int"))

"""The delayed-count sampler: two visits an iteration, one clustered by word and one by document.

Counts are frozen while a visit lasts.  The word visit tests the proposals that
were drawn from documents, recounts, and draws proposals from the word's labels;
the document visit mirrors it.  Hence a visit needs the counts of its own side and
the topic totals only, and nothing but labels and proposals is kept between visits.

State: doc long, pos int, word int, wpos long, z int, prop array<int>.
Two strategies give the same rows: 'kernel' clusters and sorts tokens and handles
many whole rows or columns in one array operation; 'join' stays in expressions and
joins, also for words whose tokens must not meet in one task.  The joins read counts
of (word, topic) as rows, so they hold no array of k topics.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from topicforge.functions.draws import TWO52, md5_uniform, mix64_column, mix64_of, mix64_seeds, mix64_uniform
from topicforge.functions.tables import AliasTable
from topicforge.params import EngineOptions, LdaParams
from topicforge.plans.lineage import cut, read_text, remove, shared_folder, write_text

STATE = "doc long, pos int, word int, wpos long, z int, prop array<int>"
#: Rows gathered before whole rows or columns of the matrix are handled together.
SLAB_ROWS = 200_000
DENSE_CELLS = 8_000_000
#: Cells a token up to which counts are dense: beyond, clearing them costs more than sorting keys.
DENSE_SHARE = 128
#: Cells of tokens x topics that samplers over all topics weigh together.
WEIGHED_CELLS = 4_000_000


# ---- counts as views ---------------------------------------------------------------


def doc_topic_counts(state: DataFrame) -> DataFrame:
    return state.groupBy("doc", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("cnt"))


def word_topic_counts(state: DataFrame) -> DataFrame:
    return state.groupBy("word", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("cnt"))


def topic_totals(state: DataFrame) -> DataFrame:
    return state.groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("cnt"))


def totals_vector(state: DataFrame, k: int) -> list[int]:
    """The only shared quantity: k numbers on the driver; a version that counted them while it was written brings them along."""
    out = [0] * k
    if (known := getattr(state, "_topic_totals", None)) is not None:
        for topic, n in known:
            out[topic] += n
        return out
    for r in topic_totals(state).collect():  # k rows
        out[r["topic"]] = r["cnt"]
    return out


def topic_lists(state: DataFrame, key: str = "word") -> DataFrame:
    """(key, topics, counts): the counts of a word or document as two lists of as many entries as it has topics."""
    counts = state.groupBy(key, F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("cnt"))
    held = counts.groupBy(key).agg(F.collect_list(F.struct("topic", F.col("cnt").cast("int").alias("cnt"))).alias("held"))
    return held.select(key, F.col("held.topic").alias("topics"), F.col("held.cnt").alias("counts"))


def dense_rows(topics: pa.ListArray, counts: pa.ListArray, k: int) -> np.ndarray:
    """Such lists as rows of k counts."""
    out = np.zeros((len(topics), k))
    out[np.repeat(np.arange(len(topics)), topics.value_lengths().to_numpy()), topics.flatten().to_numpy()] = counts.flatten().to_numpy()
    return out


# ---- draws in both forms -------------------------------------------------------------


def uniform(params: LdaParams, kind: str, it: int, doc: np.ndarray, pos: np.ndarray, step: int) -> np.ndarray:
    if params.rng == "mix64":
        return mix64_uniform(kind, params.seed, it, doc, pos, step)
    head = f"{kind}|{params.seed}|{it}|"
    texts = (f"{head}{d}|{p}|{step}".encode() for d, p in zip(doc.tolist(), pos.tolist(), strict=True))
    return np.array([int(hashlib.md5(t).hexdigest()[:13], 16) for t in texts], float) / TWO52


class _Draws:
    """`uniform` of a slab's tokens, or of some of them; what is the same for all proposals is hashed once."""

    def __init__(self, params: LdaParams, it: int, doc: np.ndarray, pos: np.ndarray):
        self.params, self.it, self.doc, self.pos = params, it, doc, pos
        self.seeds: dict[str, np.ndarray] = {}

    def of(self, kind: str, step: int, at: np.ndarray | None = None) -> np.ndarray:
        p, pos = self.params, self.pos if at is None else self.pos[at]
        if p.rng != "mix64" or p.m == 1:
            return uniform(p, kind, self.it, self.doc if at is None else self.doc[at], pos, step)
        if kind not in self.seeds:
            self.seeds[kind] = mix64_seeds(kind, p.seed, self.it, self.doc)
        seeds = self.seeds[kind]
        return mix64_of(seeds if at is None else seeds[at], pos, step)


def uniform_column(params: LdaParams, kind: str, it: int, step: int) -> Column:
    if params.rng == "md5":
        return md5_uniform(kind, params.seed, it, F.col("doc"), F.col("pos"), step)
    return mix64_column(kind, params.seed, it, F.col("doc"), F.col("pos"), step)


def init_state(tokens: DataFrame, params: LdaParams) -> DataFrame:
    """Every token with a topic of its own draw, and no proposals yet."""
    if params.rng == "md5":
        u = md5_uniform("init", params.seed, F.col("doc"), F.col("pos"))
    else:
        u = uniform_column(params, "init", 0, 0)
    z = F.floor(u * F.lit(float(params.k))).cast("int")
    none = F.array().cast("array<int>")
    return tokens.select("doc", F.col("pos").cast("int").alias("pos"), "word", F.col("wpos").cast("long").alias("wpos"), z.alias("z"), none.alias("prop"))


# ---- the kernel -----------------------------------------------------------------------


class _Counts:
    """Counts of (row, topic) of a slab: dense while that is small, else by sorted keys."""

    def __init__(self, group: np.ndarray, z: np.ndarray, groups: int, k: int):
        self.k = k
        code = group.astype(np.int64) * k + z
        self.dense = groups * k <= min(DENSE_CELLS, DENSE_SHARE * len(z))
        if self.dense:
            self.count = np.bincount(code, minlength=groups * k)
        else:
            self.code, self.count = np.unique(code, return_counts=True)

    def of(self, group: np.ndarray, topic: np.ndarray) -> np.ndarray:
        code = group.astype(np.int64) * self.k + topic
        if self.dense:
            return self.count[code]
        at = np.minimum(np.searchsorted(self.code, code), len(self.code) - 1)
        return np.where(self.code[at] == code, self.count[at], 0)


def visit_slab(
    side: str, key: np.ndarray, doc: np.ndarray, pos: np.ndarray, z: np.ndarray, prop: np.ndarray, params: LdaParams, ck: np.ndarray, v: int, it: int,
    accept: bool, draw: bool,
) -> tuple[np.ndarray, np.ndarray]:
    """(labels, proposals) after a visit of whole words or documents; rows are in order of key, then of member position."""
    n, k, m = len(key), params.k, params.m
    alpha, draws = np.array(params.alpha_vector), _Draws(params, it, doc, pos)
    opens = np.ones(n, bool)
    opens[1:] = key[1:] != key[:-1]
    start = np.flatnonzero(opens)
    group = np.cumsum(opens) - 1
    length = np.diff(np.append(start, n))[group]
    if accept and prop.shape[1]:
        counts = _Counts(group, z, len(start), k)
        bar = v * params.beta
        for i in range(m):
            at = np.flatnonzero(z != prop[:, i])  # a proposal of the own label changes nothing
            of, s, t = group[at], z[at], prop[at, i]
            cs, ct = counts.of(of, s), counts.of(of, t)
            if side == "word":
                own = (ct + params.beta) / (cs + params.beta)
            else:
                own = (ct + alpha[t]) / (cs + alpha[s])
            ratio = own * ((ck[s] + bar) / (ck[t] + bar))
            # a word visit tests what documents proposed, a document visit what words proposed; numbers are below 1, so only ratios below 1 need theirs
            accepted = ratio >= 1
            doubt = np.flatnonzero(~accepted)
            u = draws.of("accdoc" if side == "word" else "accword", i + 1, at[doubt])
            accepted[doubt] = u < ratio[doubt]
            z = z.copy()
            z[at[accepted]] = t[accepted]
    if draw:
        name = side
        method = params.word_draw if side == "word" else params.doc_draw
        smooth = (k * params.beta if params.smooth_word else 0.0) if side == "word" else params.alpha_sum
        members = z if method == "position" else z[np.lexsort((z, group))]
        prop = np.empty((n, m), np.int32)
        for i in range(m):
            mix = draws.of(f"mix{name}", i + 1)
            if method == "alias":
                at = uniform(params, f"pos{name}", it, doc, pos, i + 1)
                drawn = _alias_members(z, start, n, k, at, mix)
                mix = uniform(params, "pick", it, doc, pos, 2 * i + (side == "word"))
            own = mix < length / (length + smooth)
            rows, others = np.flatnonzero(own), np.flatnonzero(~own)  # either part needs its own number only
            if method == "alias":
                prop[rows, i] = drawn[rows]
            else:
                at = draws.of(f"pos{name}", i + 1, rows)
                prop[rows, i] = members[start[group[rows]] + np.minimum(np.floor(at * length[rows]).astype(np.int64), length[rows] - 1)]
            u = draws.of(f"uni{name}", i + 1, others)
            if side == "word" or params.symmetric:
                prop[others, i] = np.minimum(np.floor(u * k), k - 1)
            else:
                cumulative = np.cumsum(alpha)
                prop[others, i] = np.minimum(np.searchsorted(cumulative, u * cumulative[-1], side="right"), k - 1)
    return z, prop


def _alias_members(z: np.ndarray, start: np.ndarray, n: int, k: int, u1: np.ndarray, u2: np.ndarray) -> np.ndarray:
    """For each row a topic drawn from its row's or column's counts through an alias table."""
    out = np.empty(n, np.int32)
    for a, b in zip(start, np.append(start[1:], n), strict=True):
        topic, count = np.unique(z[a:b], return_counts=True)
        out[a:b] = topic[AliasTable(count).draw(u1[a:b], u2[a:b])]
    return out


def visit(state: DataFrame, side: str, params: LdaParams, ck: list[int], v: int, it: int, accept: bool = True, draw: bool = True, slices: int | None = None, owner: DataFrame | None = None) -> DataFrame:
    """A visit by kernel: tokens are dealt by word or document and sorted; a task holds one slab of whole groups.

    `owner` (key, slice) deals by balanced slices, one a task; else a hash of the key does.
    """
    key = side
    second = ["doc", "pos"] if side == "word" else ["pos"]
    if params.m < 1:
        raise ValueError("m must be at least 1")
    if owner is not None and slices:
        dealt = state.join(owner.select(key, "slice"), key).repartitionById(slices, "slice").select(*state.columns)  # Spark broadcasts the map if it is small
    else:
        # by a hash of the key and not by the key: an exchange that a join on the key has made before is then not taken for this one,
        # which Spark would read as it lies once the join turns out to be a broadcast
        by = F.xxhash64(key)
        dealt = state.repartition(slices, by) if slices else state.repartition(by)
    # proposals travel as columns of their own: an array a token costs more on the way to Python and back than the visit
    m = params.m
    brought = m if accept else 0
    flat = dealt.select("doc", "pos", "word", "wpos", "z", *[F.get("prop", F.lit(i)).alias(f"p{i}") for i in range(brought)])
    flat = flat.sortWithinPartitions(key, *second)
    totals = np.array(ck, float)
    names = ["doc", "pos", "word", "wpos", "z", *[f"p{i}" for i in range(m if draw else brought)]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush(part: pa.Table) -> pa.RecordBatch:
            column = {c: part[c].to_numpy() for c in part.column_names}
            prop = np.stack([column[f"p{i}"] for i in range(brought)], 1) if brought else np.empty((len(part), 0), np.int32)
            z, prop = visit_slab(side, column[key], column["doc"], column["pos"], column["z"].astype(np.int32), prop, params, totals, v, it, accept, draw)
            out = [part[c].combine_chunks() for c in ("doc", "pos", "word", "wpos")] + [pa.array(z), *[pa.array(prop[:, i].astype(np.int32)) for i in range(prop.shape[1])]]
            return pa.RecordBatch.from_arrays([x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x for x in out], names)

        for part in whole_groups(batches, key):
            yield flush(part)

    schema = "doc long, pos int, word int, wpos long, z int" + "".join(f", {c} int" for c in names[5:])
    done = flat.mapInArrow(run, schema)
    prop = F.array(*[F.col(c) for c in names[5:]]) if names[5:] else F.array().cast("array<int>")
    return done.select("doc", "pos", "word", "wpos", "z", prop.alias("prop"))


def whole_groups(batches: Iterator[pa.RecordBatch], key: str, rows: int = SLAB_ROWS) -> Iterator[pa.Table]:
    """Sorted batches, put together to tables of about `rows` rows or more that end where a group ends.

    Batches are put together once a table; of a group that goes on over many of them only the keys at the ends are looked at.
    """
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        if not len(batch):
            continue
        held.append(batch)
        size += len(batch)
        if size < rows:
            continue
        last = batch[key][len(batch) - 1].as_py()
        if held[0][key][0].as_py() == last:
            continue  # one group as yet
        if batch[key][0].as_py() != last:
            cut_at = int(np.searchsorted(batch[key].to_numpy(), last))
            rest = batch.slice(cut_at)
            held[-1] = batch.slice(0, cut_at)
            after = [rest]
        else:  # the last group began in an earlier batch
            at = len(held) - 1
            while held[at - 1][key][len(held[at - 1]) - 1].as_py() == last and held[at - 1][key][0].as_py() == last:
                at -= 1
            before = held[at - 1]
            cut_at = int(np.searchsorted(before[key].to_numpy(), last))
            after = [x for x in (before.slice(cut_at), *held[at:]) if len(x)]
            held = [*held[: at - 1], before.slice(0, cut_at)]
        whole = [x for x in held if len(x)]
        if whole:
            yield pa.Table.from_batches(whole)
        held, size = after, sum(map(len, after))
    if held:
        yield pa.Table.from_batches(held)


# ---- the same visit in joins ------------------------------------------------------------


def _count_arrays(state: DataFrame, key: str, k: int) -> DataFrame:
    """(key, length, counts): a dense array of k counts for each word or document."""
    per = state.groupBy(key, "z").agg(F.count(F.lit(1)).alias("n"))
    held = per.groupBy(key).agg(F.sum("n").alias("length"), F.map_from_entries(F.collect_list(F.struct("z", "n"))).alias("m"))
    dense = F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda t: F.coalesce(F.try_element_at("m", t), F.lit(0)))
    return held.select(key, "length", dense.alias("counts"))


def _with_count(rows: DataFrame, counts: DataFrame, key: str, topic: Column, name: str) -> DataFrame:
    """rows with the count of (key, topic), 0 if there is none."""
    of = counts.select(F.col(key).alias("_key"), F.col("z").alias("_topic"), F.col("n").alias("_n"))
    joined = rows.withColumn("_at", topic).join(of, (F.col(key) == F.col("_key")) & (F.col("_at") == F.col("_topic")), "left")
    return joined.withColumn(name, F.coalesce("_n", F.lit(0))).drop("_at", "_key", "_topic", "_n")


def visit_join(state: DataFrame, side: str, params: LdaParams, ck: list[int], v: int, it: int, accept: bool = True, draw: bool = True) -> DataFrame:
    """The visit in joins: tokens of one word need not meet, so a heavy word is dealt over all tasks by topic and by member number.

    Counts are rows of (key, topic): as many as there are, for any number of topics.
    """
    k = params.k
    key, member = (("word", "wpos") if side == "word" else ("doc", "pos"))
    bar = v * params.beta
    spark = state.sparkSession
    if accept:
        counts = cut(state.groupBy(key, "z").agg(F.count(F.lit(1)).alias("n")))
        # a row a topic: its total, and its alpha
        topics = F.broadcast(spark.createDataFrame([(t, float(ck[t]), params.alpha_vector[t]) for t in range(k)], "_t int, _ck double, _a double"))
        named = lambda s: topics.select(F.col("_t").alias(f"_t{s}"), F.col("_ck").alias(f"_ck{s}"), F.col("_a").alias(f"_a{s}"))
        joined = state
        for i in range(params.m):
            joined = _with_count(_with_count(joined, counts, key, F.col("z"), "_cs"), counts, key, F.element_at("prop", i + 1), "_ct")
            joined = joined.join(named("s"), F.col("z") == F.col("_ts")).join(named("t"), F.element_at("prop", i + 1) == F.col("_tt"))
            add = (F.lit(params.beta), F.lit(params.beta)) if side == "word" else (F.col("_at"), F.col("_as"))
            own = (F.col("_ct") + add[0]) / (F.col("_cs") + add[1])
            ratio = own * ((F.col("_cks") + F.lit(bar)) / (F.col("_ckt") + F.lit(bar)))
            u = uniform_column(params, "accdoc" if side == "word" else "accword", it, i + 1)
            joined = joined.withColumn("z", F.when(u < ratio, F.element_at("prop", i + 1)).otherwise(F.col("z"))).select("doc", "pos", "word", "wpos", "z", "prop")
        state = cut(joined)
    if draw:
        smooth = (k * params.beta if params.smooth_word else 0.0) if side == "word" else params.alpha_sum
        lengths = state.groupBy(key).agg(F.count(F.lit(1)).alias("length"))
        joined = state.join(lengths, key)
        members = state.select(F.col(key).alias("_key"), F.col(member).cast("long").alias("_member"), F.col("z").alias("_z"))
        picked = []
        for i in range(params.m):
            at = F.floor(uniform_column(params, f"pos{side}", it, i + 1) * F.col("length")).cast("long")
            joined = joined.withColumn("_at", at).join(members.withColumnRenamed("_z", f"_z{i}"), (F.col(key) == F.col("_key")) & (F.col("_at") == F.col("_member")))
            joined = joined.drop("_key", "_member", "_at")
            u = uniform_column(params, f"uni{side}", it, i + 1)
            if side == "word" or params.symmetric:
                other = F.floor(u * F.lit(float(k))).cast("int")
            else:
                other = _scan(u, np.cumsum(params.alpha_vector))
            mix = uniform_column(params, f"mix{side}", it, i + 1)
            picked.append(F.when(mix < F.col("length") / (F.col("length") + F.lit(smooth)), F.col(f"_z{i}")).otherwise(other).cast("int"))
        state = joined.withColumn("prop", F.array(*picked)).select("doc", "pos", "word", "wpos", "z", "prop")
    return state


def _scan(u: Column, cumulative: np.ndarray) -> Column:
    total = float(cumulative[-1])
    out = F.lit(0)
    for c in cumulative[:-1]:
        out = out + F.when(F.lit(float(c)) <= u * F.lit(total), 1).otherwise(0)
    return out


# ---- iterations -----------------------------------------------------------------------------


def distinct_words(tokens: DataFrame) -> int:
    return tokens.agg(F.countDistinct("word")).first()[0]


def heavy_words(vocab: DataFrame, k: int) -> DataFrame:
    """Words with more tokens than topics."""
    return vocab.filter(F.col("freq") > k)


def slice_owners(tokens: DataFrame, options: EngineOptions) -> dict[str, DataFrame]:
    """Balanced slices of words by the options' slicer, however many words there are; documents are light and many, so a hash deals them."""
    from topicforge.plans.partition import SLICERS

    if not options.slices:
        return {}
    freqs = cut(tokens.groupBy("word").agg(F.count(F.lit(1)).alias("freq")))
    return {"word": cut(SLICERS[options.slicer](freqs, options.slices, 42, "word"))}


def one_visit(state: DataFrame, side: str, params: LdaParams, ck: list[int], v: int, it: int, options: EngineOptions, accept: bool = True, draw: bool = True, owners: dict[str, DataFrame] | None = None) -> DataFrame:
    owner = (owners or {}).get(side)
    if options.strategy == "join":
        return visit_join(state, side, params, ck, v, it, accept, draw)
    if options.strategy == "kernel":
        return visit(state, side, params, ck, v, it, accept, draw, options.slices, owner)
    sizes = state.groupBy(side).agg(F.count(F.lit(1)).alias("freq")).filter(F.col("freq") > options.heavy_rows).select(side)
    heavy = cut(sizes)  # fewer than tokens / heavy_rows keys
    if heavy.isEmpty():
        return visit(state, side, params, ck, v, it, accept, draw, options.slices, owner)
    light = state.join(heavy, side, "left_anti").select(*state.columns)
    apart = state.join(heavy, side, "left_semi").select(*state.columns)
    return visit(light, side, params, ck, v, it, accept, draw, options.slices, owner).unionByName(visit_join(apart, side, params, ck, v, it, accept, draw))


def bootstrap(state: DataFrame, params: LdaParams, v: int, options: EngineOptions | None = None) -> DataFrame:
    """First proposals: drawn from the initial labels of the side that the first phase tests, or each token's own label."""
    if params.bootstrap == "self":
        return state.withColumn("prop", F.array_repeat("z", params.m))
    side = "doc" if params.start == "word" else "word"
    return one_visit(state, side, params, [0] * params.k, v, 0, options or EngineOptions(strategy="kernel"), accept=False, draw=True)


def word_phase(state: DataFrame, params: LdaParams, ck: list[int], v: int, it: int, options: EngineOptions | None = None) -> DataFrame:
    return one_visit(state, "word", params, ck, v, it, options or EngineOptions(strategy="kernel"), "doc" in params.proposals, "word" in params.proposals)


def document_phase(state: DataFrame, params: LdaParams, ck: list[int], v: int, it: int, options: EngineOptions | None = None) -> DataFrame:
    return one_visit(state, "doc", params, ck, v, it, options or EngineOptions(strategy="kernel"), "word" in params.proposals, "doc" in params.proposals)


def iterate(state: DataFrame, params: LdaParams, v: int, it: int, options: EngineOptions | None = None, keep=cut, owners: dict[str, DataFrame] | None = None) -> DataFrame:
    """One iteration: both phases, or with the unfolded schedule four passes.  `keep` makes each phase's result durable."""
    options = options or EngineOptions(strategy="kernel")
    order = ("word", "doc") if params.start == "word" else ("doc", "word")
    ck = totals_vector(state, params.k)
    for n, side in enumerate(order):
        tests, draws = ("doc" if side == "word" else "word") in params.proposals, side in params.proposals
        if n and params.ck_refresh == "phase":
            ck = totals_vector(state, params.k)
        if params.schedule == "four_pass":
            if tests:
                state = keep(one_visit(state, side, params, ck, v, it, options, True, False, owners))
            if draws:
                state = keep(one_visit(state, side, params, ck, v, it, options, False, True, owners))
        else:
            state = keep(one_visit(state, side, params, ck, v, it, options, tests, draws, owners))
    return state


class Versions:
    """Each phase's state as Parquet under a folder of its own; a version counts once its pointer is written.

    Two complete versions are kept, the last and the one it came from; older ones
    are removed, so a run of any length holds two states on disk.
    """

    KEEP = 2
    #: Up to so many topics are counted by an exact histogram as a version is written; more, by a job of their own.
    BINS = 1024

    def __init__(self, spark, path: str | None = None, k: int | None = None):
        """`k`: the number of topics, if their totals are to be counted on the way."""
        self.spark = spark
        self.k = k
        self.path = path or f"{shared_folder(spark)}/state-{uuid.uuid4().hex}"
        self.number = 0

    def _version(self, number: int) -> str:
        return f"{self.path}/version={number:06d}"

    def keep(self, state: DataFrame) -> DataFrame:
        self.number += 1
        where = self._version(self.number)
        seen = None
        if self.k is not None and self.k <= self.BINS:  # as many bins as topics: each topic keeps a bin of its own
            seen = Observation()
            state = state.observe(seen, F.histogram_numeric("z", F.lit(max(2, self.k))).alias("bins"))
        state.write.mode("overwrite").parquet(where)
        write_text(self.spark, f"{self.path}/pointer-{self.number % 2}", str(self.number))
        if self.number > self.KEEP:
            remove(self.spark, self._version(self.number - self.KEEP))
        kept = self.spark.read.schema(STATE).parquet(where)
        if seen is not None:
            kept._topic_totals = [(int(b["x"]), int(b["y"])) for b in seen.get["bins"] or []]
        return kept

    @classmethod
    def latest(cls, spark, path: str) -> tuple["Versions", DataFrame]:
        texts = [read_text(spark, f"{path}/pointer-{slot}") for slot in (0, 1)]
        found = max((int(t) for t in texts if t), default=0)
        if not found:
            raise ValueError(f"no complete version under {path}")
        out = cls(spark, path)
        out.number = found
        return out, spark.read.schema(STATE).parquet(out._version(found))

"""Queries on measures, the model surface, the matrix, slices, and the experiment workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from topicforge import measures as ms
from topicforge.functions.draws import md5_uniform_sql as u_sql
from topicforge.model import TopicModel, train
from topicforge.operators.corpus_queries import ST0, tokens
from topicforge.operators.sampler_queries import A, B, COUNTS, K, KERNEL, _LL, basic, labelled, started
from topicforge.params import EngineOptions, LdaParams
from topicforge.plans import matrix as mx
from topicforge.plans import partition as pt
from topicforge.plans.lineage import cut
from topicforge.samplers import sequential
from topicforge.samplers import two_phase as tp
from topicforge.samplers.two_phase_sql import BASKETS, Chain
from topicforge.sources import corpus as c

QUERIES: dict = {}
SQL: dict = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def on_labels(fn):
    """A query on the initial labels of order baskets: fn(state, params, number of words)."""

    def run(s, d):
        p = basic()
        state, v = labelled(s, d, p)
        return fn(state, p, v)

    return run


_SIZED = f"WITH {ST0}, size AS (SELECT count(DISTINCT word)::DOUBLE AS v FROM tok)"

# ---- likelihood and objectives ------------------------------------------------------

_BY_DOC = f"""SELECT doc, round(part - (lgamma({A * K}::DOUBLE + n) - lgamma({A * K}::DOUBLE)), 6) AS ll FROM (SELECT doc, sum(lgamma({A}::DOUBLE + c) - lgamma({A}::DOUBLE)) AS part, sum(c) AS n
FROM (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL) GROUP BY doc)"""
_BY_TOPIC = f"""SELECT z AS topic, round(part - (lgamma(v * {B}::DOUBLE + n) - lgamma(v * {B}::DOUBLE)), 3) AS ll FROM (SELECT z, sum(lgamma({B}::DOUBLE + c) - lgamma({B}::DOUBLE)) AS part, sum(c) AS n
FROM (SELECT word, z, count(*) AS c FROM st GROUP BY ALL) GROUP BY z), size"""
query("log_joint_by_doc", f"{_SIZED} {_BY_DOC}")(on_labels(lambda st, p, v: ms.log_joint_by_doc(st, p).withColumn("ll", F.round("ll", 6))))
query("log_joint_by_topic", f"{_SIZED} {_BY_TOPIC}")(on_labels(lambda st, p, v: ms.log_joint_by_topic(st, p, v).withColumn("ll", F.round("ll", 3))))
query("log_joint", f"{_SIZED} SELECT round({_LL.format(st='st', a=A, abar=A * K, b=B)}, 3) AS loglik")(
    on_labels(lambda st, p, v: st.sparkSession.createDataFrame([(round(ms.log_joint(st, p, v), 3),)], "loglik double"))
)
query(
    "map_objective",
    f"""{_SIZED} SELECT round(
    (SELECT sum((c + {A}::DOUBLE) * ln((c + {A}::DOUBLE) / (ld + {A * K}::DOUBLE))) FROM (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL) JOIN (SELECT doc, count(*) AS ld FROM st GROUP BY doc) USING (doc))
    + (SELECT sum((c + {B}::DOUBLE) * ln((c + {B}::DOUBLE) / (ck + v * {B}::DOUBLE))) FROM (SELECT word, z, count(*) AS c FROM st GROUP BY ALL) JOIN (SELECT z, count(*) AS ck FROM st GROUP BY z) USING (z), size), 3) AS objective""",
)(on_labels(ms.map_objective))

# two traces of order lines: what was shipped so far by month, of lines that came back and of lines that did not; and four levels of the first
_TRACE = "{n} AS (SELECT iteration, sum(q) OVER (ORDER BY iteration) AS loglik FROM (SELECT (year(l_shipdate) * 12 + month(l_shipdate))::INT AS iteration, sum(l_quantity) AS q FROM lineitem WHERE l_returnflag = '{f}' GROUP BY ALL))"
CURVES = f"""{_TRACE.format(n='ours', f='R')}, {_TRACE.format(n='theirs', f='N')}, levels AS (SELECT max(loglik) * x AS level FROM ours, (SELECT unnest([0.1::DOUBLE, 0.25, 0.5, 0.9]) AS x) GROUP BY x)"""


def _curves(s, d):
    month = F.year("l_shipdate") * 12 + F.month("l_shipdate")
    lines = c.table(s, d, "lineitem").groupBy("l_returnflag", month.alias("iteration")).agg(F.sum("l_quantity").alias("q"))
    lines = cut(lines.filter("l_returnflag IN ('R', 'N')"))  # two rows a month
    ours, theirs = (lines.filter(F.col("l_returnflag") == f).select("iteration", F.sum("q").over(_by("iteration")).alias("loglik")) for f in ("R", "N"))
    parts = F.array(*[F.lit(x) for x in (0.1, 0.25, 0.5, 0.9)])
    levels = ours.agg(F.max("loglik").alias("top")).select("top", F.explode(parts).alias("x")).select((F.col("top") * F.col("x")).alias("level"))
    return ours, theirs, levels.filter("level IS NOT NULL")


_RATIO = f"""WITH {CURVES}, a AS (SELECT level, min(iteration) AS ours FROM levels JOIN ours ON loglik >= level GROUP BY level), b AS (SELECT level, min(iteration) AS theirs FROM levels JOIN theirs ON loglik >= level GROUP BY level)
SELECT level, ours, theirs, round(theirs::DOUBLE / ours, 6) AS ratio FROM a JOIN b USING (level)"""
query("ratio_to_level", _RATIO)(lambda s, d: ms.ratio_to_level(*_curves(s, d)))
query("join_range_levels", f"WITH {CURVES} SELECT level, min(iteration) AS iteration FROM levels JOIN ours ON loglik >= level GROUP BY level")(
    lambda s, d: (lambda o, _t, lv: lv.join(o, F.col("loglik") >= F.col("level")).groupBy("level").agg(F.min("iteration").alias("iteration")))(*_curves(s, d))
)
query(
    "loglik_delta", f"WITH {CURVES} SELECT iteration, loglik, loglik - lag(loglik) OVER o AS change, lead(loglik) OVER o AS next FROM ours WINDOW o AS (ORDER BY iteration)"
)(lambda s, d: (lambda o, w: o.select("iteration", "loglik", (F.col("loglik") - F.lag("loglik").over(w)).alias("change"), F.lead("loglik").over(w).alias("next")))(_curves(s, d)[0], _by("iteration")))


def _by(column):
    from pyspark.sql import Window

    return Window.orderBy(column)


# ---- access costs ---------------------------------------------------------------------

_KD = "(SELECT doc, count(DISTINCT z) AS kd FROM st GROUP BY doc)"
_KW = "(SELECT word, count(DISTINCT z) AS kw FROM st GROUP BY word)"
_ACCESS = f"""m AS (SELECT avg(kd) AS kd, avg(kw) AS kw, count(DISTINCT st.doc) AS d FROM st JOIN {_KD} USING (doc) JOIN {_KW} USING (word)),
access AS (
SELECT 'collapsed_gibbs' AS method, {float(K)}::DOUBLE AS sequential, NULL::DOUBLE AS random, NULL::BIGINT AS region, 'doc' AS visit_order FROM m
UNION ALL SELECT 'bucket_gibbs', round(kd + kw, 6), round(kd + kw, 6), ({K} * v)::BIGINT, 'doc' FROM m, size UNION ALL SELECT 'stale_alias', round(kd, 6), round(kd, 6), ({K} * v)::BIGINT, 'doc' FROM m, size
UNION ALL SELECT 'tree_gibbs', round(kd, 6), round(kd, 6), (d * {K})::BIGINT, 'word' FROM m UNION ALL SELECT 'cycle_mh', NULL, 1.0, ({K} * v)::BIGINT, 'doc' FROM m, size
UNION ALL SELECT 'two_phase', NULL, 1.0, {K}, 'doc and word' FROM m)"""
query("access_model", f"{_SIZED}, {_ACCESS} SELECT * FROM access")(on_labels(ms.access_model))
query(
    "access_order_check", f"{_SIZED}, {_ACCESS} SELECT method, coalesce(random, 0) >= coalesce(sequential, 0) AS holds FROM access WHERE method <> 'collapsed_gibbs'"
)(on_labels(lambda st, p, v: ms.access_model(st, p, v).filter("method <> 'collapsed_gibbs'").select("method", (F.coalesce("random", F.lit(0.0)) >= F.coalesce("sequential", F.lit(0.0))).alias("holds"))))
_LEVEL = "CASE WHEN coalesce(region, 0) * 4 <= 32768 THEN {} WHEN coalesce(region, 0) * 4 <= 262144 THEN {} WHEN coalesce(region, 0) * 4 <= 31457280 THEN {} ELSE {} END"
query(
    "latency_estimate",
    f"{_SIZED}, {_ACCESS} SELECT method, {_LEVEL.format(*(repr(x) for x in ('l1', 'l2', 'l3', 'main')))} AS level, round(coalesce(random, 0) * {_LEVEL.format(5, 12, 30, 180)} + coalesce(sequential, 0) * 5, 6) AS cycles FROM access",
)(on_labels(lambda st, p, v: ms.latency_estimate(ms.access_model(st, p, v))))
query("access_sets_tree", f"WITH {ST0} SELECT doc, pos, kd AS n FROM st JOIN {_KD} USING (doc)")(on_labels(lambda st, p, v: ms.access_sets(st, "tree")))
query(
    "access_sets_bucket",
    f"""WITH {ST0}, x AS (SELECT s.doc, s.pos, o.z FROM st s JOIN (SELECT DISTINCT doc, z FROM st) o USING (doc) UNION SELECT s.doc, s.pos, o.z FROM st s JOIN (SELECT DISTINCT word, z FROM st) o USING (word))
    SELECT doc, pos, count(DISTINCT z) AS n FROM x GROUP BY ALL""",
)(on_labels(lambda st, p, v: ms.access_sets(st, "bucket")))
query("access_sets_mh", (lambda ch: ch.select("SELECT doc, pos, (1 + (p1 <> z)::INT + (p2 <> z AND p2 <> p1)::INT)::BIGINT AS n FROM {state}"))(Chain(basic(m=2)).bootstrap()))(
    lambda s, d: ms.access_sets(started(s, d, basic(m=2))[0], "mh")
)
for _o, _other in (("doc", "word"), ("word", "doc")):
    _a, _b = ("own", "far") if _o == "doc" else ("far", "own")
    query(
        f"working_set_{_o}_order",
        f"""WITH {ST0}, own AS (SELECT {_o}, count(DISTINCT z) AS own FROM st GROUP BY {_o}), cells AS (SELECT {_other}, count(DISTINCT z) AS n FROM st GROUP BY {_other}),
        far AS (SELECT {_o}, sum(n)::BIGINT AS far FROM (SELECT DISTINCT {_o}, {_other} FROM st) JOIN cells USING ({_other}) GROUP BY {_o})
        SELECT {_o}::BIGINT AS key, {_a} AS doc_cells, {_b} AS word_cells FROM own JOIN far USING ({_o})""",
    )(on_labels(lambda st, p, v, o=_o: ms.working_set(st, o)))
query(
    "sparsity",
    f"""WITH {ST0} SELECT (SELECT round(avg(kd), 6) FROM {_KD}) AS mean_kd, (SELECT round(avg(kw), 6) FROM {_KW}) AS mean_kw,
    (SELECT round(avg((n > {K})::INT), 6) FROM (SELECT count(*) AS n FROM st GROUP BY word)) AS heavy_share""",
)(on_labels(lambda st, p, v: ms.sparsity(st, K)))
query(
    "state_bytes",
    f"""WITH {BASKETS} SELECT (sum(n) * 8)::BIGINT AS token_bytes, (count(*) * {K} * 4)::BIGINT AS dense_bytes, sum((1::BIGINT << length(bin(least({K}, 2 * n)))) * 8)::BIGINT AS hash_bytes
    FROM (SELECT count(*) AS n FROM tok GROUP BY doc)""",
)(on_labels(lambda st, p, v: ms.state_bytes(st, p)))
query("region_bytes", f"{_SIZED} SELECT (count(DISTINCT doc) * {K} * 4)::BIGINT AS doc_matrix, (max(v) * {K} * 4)::BIGINT AS word_matrix, {K * 4}::BIGINT AS totals, count(DISTINCT (doc, z)) * 8 AS doc_cells, count(DISTINCT (word, z)) * 8 AS word_cells FROM st, size")(
    on_labels(
        lambda st, p, v: st.agg(
            (F.countDistinct("doc") * K * 4).alias("doc_matrix"), F.lit(v * K * 4).cast("long").alias("word_matrix"), F.lit(K * 4).cast("long").alias("totals"),
            (F.countDistinct("doc", "z") * 8).alias("doc_cells"), (F.countDistinct("word", "z") * 8).alias("word_cells"),
        )
    )
)
query("shared_state_bytes", f"WITH {ST0} SELECT (count(DISTINCT (word, z)) * 8 * 16)::BIGINT AS word_counts, {8 * K * 16}::BIGINT AS totals_only FROM st")(
    on_labels(lambda st, p, v: pt.shared_state_bytes(st, K, 16))
)
_ENTROPY = "round(-sum(c / n * ln(c / n)), 6) AS entropy FROM (SELECT {x}, c::DOUBLE AS c, sum(c) OVER (PARTITION BY {x})::DOUBLE AS n FROM (SELECT {x}, z, count(*) AS c FROM st GROUP BY ALL)) GROUP BY {x}"
query("word_topic_entropy", f"WITH {ST0} SELECT word, count(*) AS kw, " + _ENTROPY.format(x="word"))(on_labels(lambda st, p, v: ms.word_topic_entropy(st).withColumn("entropy", F.round("entropy", 6))))
query("doc_topic_entropy", f"WITH {ST0} SELECT doc, " + _ENTROPY.format(x="doc"))(on_labels(lambda st, p, v: ms.doc_topic_entropy(st).withColumn("entropy", F.round("entropy", 6))))


def _rates_sql() -> str:
    ch = Chain(basic()).bootstrap()
    before = ch.state
    ch.iteration(1)
    return ch.select(
        f"SELECT count(*) AS tokens, round(avg((a.z <> b.z)::INT), 9) AS changed, round(avg((b.p1 <> b.z)::INT), 9) AS proposed_other FROM {ch.state} a JOIN {before} b USING (doc, pos)"
    )


@query("acceptance_rates", _rates_sql())
def acceptance_rates(s, d):
    p = basic()
    before, v = started(s, d, p)
    return ms.acceptance_rates(before, tp.iterate(before, p, v, 1, KERNEL))


# ---- accuracy and the model surface ----------------------------------------------------

_THETA = f"SELECT doc, z AS topic, round((c + {A}::DOUBLE) / (ld + {A * K}::DOUBLE), 12) AS prob FROM (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL) JOIN (SELECT doc, count(*) AS ld FROM st GROUP BY doc) USING (doc)"
_PHI = f"SELECT z AS topic, word, round((c + {B}::DOUBLE) / (ck + v * {B}::DOUBLE), 12) AS prob FROM (SELECT word, z, count(*) AS c FROM st GROUP BY ALL) JOIN (SELECT z, count(*) AS ck FROM st GROUP BY z) USING (z), size"
model_of = lambda fn: on_labels(lambda st, p, v: fn(TopicModel(st, p, v)))
query("theta", f"{_SIZED} {_THETA}")(model_of(lambda m: m.doc_topics()))
query("phi", f"{_SIZED} {_PHI}")(model_of(lambda m: m.topic_words()))
_TOP = "SELECT topic, {x}, cnt, rank::INT AS rank FROM (SELECT z AS topic, {x}, count(*) AS cnt, row_number() OVER (PARTITION BY z ORDER BY count(*) DESC, {x}) AS rank FROM st GROUP BY z, {x}) WHERE rank <= 5"
query("top_words", f"WITH {ST0} " + _TOP.format(x="word"))(model_of(lambda m: m.top_words(5)))
query("top_docs", f"WITH {ST0} " + _TOP.format(x="doc"))(model_of(lambda m: m.top_docs(5)))
_DOMINANT = "SELECT doc, arg_max(z, struct_pack(c := c, t := -z)) AS topic FROM (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL) GROUP BY doc"
query("dominant_topic", f"WITH {ST0} {_DOMINANT}")(model_of(lambda m: m.dominant_topic()))
query("max_by_topic", f"WITH {ST0} {_DOMINANT}")(model_of(lambda m: m.dominant_topic()))
query("topic_sizes", f"WITH {ST0} SELECT z AS topic, count(*) AS cnt FROM st GROUP BY z")(model_of(lambda m: m.topic_sizes()))
query(
    "topic_similarity",
    f"""WITH {ST0}, x AS (SELECT word, z, count(*) AS c FROM st GROUP BY ALL), n AS (SELECT z, sqrt(sum(c * c)) AS n FROM x GROUP BY z)
    SELECT a.z AS a, b.z AS b, round(sum(a.c * b.c) / (na.n * nb.n), 9) AS cosine FROM x a JOIN x b ON a.word = b.word AND a.z < b.z JOIN n na ON na.z = a.z JOIN n nb ON nb.z = b.z GROUP BY a.z, b.z, na.n, nb.n""",
)(model_of(lambda m: m.topic_similarity()))

_DOC_LABELS = f"dtok AS (SELECT doc_id::BIGINT AS doc, unnest(x) AS term, unnest(range(len(x)))::INT AS pos, lang FROM (SELECT doc_id, lang, regexp_extract_all(lower(text), '[a-z]+') AS x FROM documents)), dst AS MATERIALIZED (SELECT doc, pos, term, lang, floor({u_sql('init', 42, 'doc', 'pos')} * {float(K)}::DOUBLE)::INT AS z FROM dtok)"


def _document_labels(s, d):
    from topicforge.functions.draws import dice, md5_uniform

    return tokens(s, d).withColumn("z", dice(md5_uniform("init", 42, "doc", "pos"), K))


_FRESH = "fresh AS (SELECT item_id::BIGINT AS doc, unnest(range(len(x)))::INT AS pos, unnest(x) AS word FROM (SELECT item_id, regexp_extract_all(lower(text), '[a-z]+') AS x FROM benchmark))"
_PARTS = f"{_DOC_LABELS}, {_FRESH}, size AS (SELECT count(DISTINCT term)::DOUBLE AS v FROM dst), cw AS (SELECT term AS word, z, count(*) AS c FROM dst GROUP BY ALL), known AS (SELECT f.* FROM fresh f WHERE word IN (SELECT word FROM cw)), ck AS (SELECT z, count(*) AS c FROM dst GROUP BY ALL), topics AS (SELECT unnest(range({K}))::INT AS topic)"


@query(
    "fold_in",
    f"""WITH {_PARTS}, g AS (SELECT f.doc, f.pos, f.word, t.topic, (0 + {A}::DOUBLE) * ((coalesce(cw.c, 0) + {B}::DOUBLE) / (ck.c + v * {B}::DOUBLE)) AS w
      FROM known f CROSS JOIN topics t CROSS JOIN size LEFT JOIN cw ON cw.word = f.word AND cw.z = t.topic JOIN ck ON ck.z = t.topic),
    x AS (SELECT *, sum(w) OVER (PARTITION BY doc, pos ORDER BY topic ROWS UNBOUNDED PRECEDING) AS upto FROM g), n AS (SELECT doc, pos, max(upto) AS total FROM x GROUP BY ALL)
    SELECT x.doc, x.pos, x.word, min(topic)::INT AS z FROM x JOIN n USING (doc, pos) WHERE upto > {u_sql('gibbs', 42, 1, 'x.doc', 'x.pos', 0)} * total GROUP BY ALL""",
)
def fold_in(s, d):
    """Benchmark items folded into topics of the documents' terms; unseen terms go."""
    state = cut(_document_labels(s, d).withColumnRenamed("term", "word"))
    fresh = c.tokenize(c.table(s, d, "benchmark"), "item_id", "text").withColumnRenamed("term", "word")
    return TopicModel(state, basic(), tp.distinct_words(state)).fold_in(fresh)


query(
    "topic_language_purity",
    f"""WITH {_DOC_LABELS}, top AS (SELECT doc, any_value(lang) AS label, arg_max(z, struct_pack(c := c, t := -z)) AS topic FROM (SELECT doc, lang, z, count(*) AS c FROM dst GROUP BY ALL) GROUP BY doc),
    x AS (SELECT topic, label, count(*) AS n FROM top GROUP BY ALL), y AS (SELECT topic, max(n) AS best, sum(n) AS n FROM x GROUP BY topic)
    SELECT sum(best)::BIGINT AS agreeing, sum(n)::BIGINT AS docs, round(sum(best)::DOUBLE / sum(n)::DOUBLE, 9) AS purity FROM y""",
)(lambda s, d: ms.purity(_document_labels(s, d), c.table(s, d, "documents").select(F.col("doc_id").alias("doc"), F.col("lang").alias("label"))))
query(
    "coherence_pairs",
    f"""WITH {ST0}, t AS (SELECT topic, word FROM (SELECT z AS topic, word, row_number() OVER (PARTITION BY z ORDER BY count(*) DESC, word) AS rn FROM st GROUP BY z, word) WHERE rn <= 5),
    p AS (SELECT a.topic, a.word AS a, b.word AS b FROM t a JOIN t b ON a.topic = b.topic AND a.word < b.word), cell AS (SELECT DISTINCT doc, word FROM st)
    SELECT topic, a, b, (SELECT count(*) FROM cell WHERE word = a) AS docs_a, (SELECT count(*) FROM cell WHERE word = b) AS docs_b,
    (SELECT count(*) FROM cell x JOIN cell y ON x.doc = y.doc WHERE x.word = a AND y.word = b) AS docs_both FROM p""",
)(on_labels(lambda st, p, v: ms.coherence_pairs(st)))

# ---- matrix ------------------------------------------------------------------------------

query("matrix_cells", f"WITH {BASKETS} SELECT m AS multiplicity, count(*) AS cells FROM (SELECT count(*) AS m FROM tok GROUP BY doc, word) GROUP BY m")(
    lambda s, d: mx.matrix_cells(c.baskets(s, d), "doc", "word")
)


def _ranked(kind: str, engine: str = "sorted"):
    def run(s, d):
        st, _ = labelled(s, d, basic())
        m = mx.TokenMatrix.from_entries(st.withColumn("r", F.lit(0).cast("long")), "doc", "word", ["pos", "z", "r"])
        fn = mx.dense_rank_in_group("z", "r")
        return (m.map_rows(fn, engine) if kind == "rows" else m.map_columns(fn, engine)).entries().select("doc", "word", "pos", "z", F.col("r").alias("rank"))

    return run


_RANK = f"WITH {ST0} SELECT doc, word, pos, z, dense_rank() OVER (PARTITION BY {{}} ORDER BY z) AS rank FROM st"
query("map_rows_rank", _RANK.format("doc"))(_ranked("rows"))
query("map_columns_rank", _RANK.format("word"))(_ranked("columns"))
query("visit_shuffle_form", _RANK.format("doc"))(_ranked("rows", "shuffle"))
query("dual_layout_sync", f"WITH {ST0} SELECT doc, pos, word, (z + 1) % {K} AS z FROM st")(
    on_labels(lambda st, p, v: mx.dual_layout_sync(st.select("doc", "pos", "word", "z"), st.repartition("word").withColumn("z", (F.col("z") + 1) % K)))
)
query("row_pointers", f"WITH {BASKETS} SELECT doc, pos, word, row_number() OVER (PARTITION BY word ORDER BY doc, pos) - 1 AS at FROM tok")(
    lambda s, d: mx.row_pointers(c.baskets(s, d).withColumn("pos", F.col("pos").cast("int")))
)
query("monotone_access", f"WITH {BASKETS} SELECT count(*) AS entries, count(*) FILTER (b > doc) AS falls FROM (SELECT doc, lag(doc) OVER (PARTITION BY word ORDER BY wpos) AS b FROM tok)")(
    lambda s, d: mx.monotone_access(c.baskets(s, d))
)

# ---- slices ----------------------------------------------------------------------------------

P = 16
_FREQS = f"{BASKETS}, f AS (SELECT word, count(*) AS freq FROM tok GROUP BY word)"
_STATIC = f"SELECT word, freq, (ntile({P}) OVER (ORDER BY {u_sql('shuffle', 42, 'word')}, word) - 1)::INT AS slice FROM f"
_DYNAMIC = f"SELECT word, freq, floor((sum(freq) OVER (ORDER BY {u_sql('shuffle', 42, 'word')}, word ROWS UNBOUNDED PRECEDING) - freq)::DOUBLE * {P} / (sum(freq) OVER ())::DOUBLE)::INT AS slice FROM f"
# one word after the other, each to the first of the slices with the least load
_GREEDY = f"""ranked AS MATERIALIZED (SELECT row_number() OVER (ORDER BY freq DESC, word) AS rn, word, freq FROM f),
placed AS (SELECT 0::BIGINT AS rn, NULL::INT AS word, NULL::BIGINT AS freq, NULL::INT AS slice, list_transform(range({P}), lambda i: 0::BIGINT) AS loads
UNION ALL SELECT r.rn, r.word, r.freq, (list_position(loads, list_min(loads)) - 1)::INT,
list_transform(loads, lambda v, i: CASE WHEN i = list_position(loads, list_min(loads)) THEN v + r.freq ELSE v END)
FROM placed p JOIN ranked r ON r.rn = p.rn + 1),
x AS (SELECT word, freq, slice FROM placed WHERE rn > 0)"""
freqs = lambda s, d: c.term_freqs(c.baskets(s, d), "word")
query("slices_static", f"WITH {_FREQS} {_STATIC}")(lambda s, d: pt.slice_static(freqs(s, d), P))
query("slices_dynamic", f"WITH {_FREQS} {_DYNAMIC}")(lambda s, d: pt.slice_dynamic(freqs(s, d), P))
query("slices_greedy", f"WITH RECURSIVE {_FREQS}, {_GREEDY} SELECT word, freq, slice FROM x")(lambda s, d: pt.slice_greedy(freqs(s, d), P))
_IMB = f"SELECT {P} AS p, round(max(load) * {P} / sum(load)::DOUBLE - 1, 9) AS imbalance FROM (SELECT slice, sum(freq) AS load FROM x GROUP BY slice)"
query("imbalance_static", f"WITH {_FREQS}, x AS ({_STATIC}) {_IMB}")(lambda s, d: pt.imbalance(pt.slice_static(freqs(s, d), P), P))
query("imbalance_dynamic", f"WITH {_FREQS}, x AS ({_DYNAMIC}) {_IMB}")(lambda s, d: pt.imbalance(pt.slice_dynamic(freqs(s, d), P), P))
query("imbalance_greedy", f"WITH RECURSIVE {_FREQS}, {_GREEDY} {_IMB}")(lambda s, d: pt.imbalance(pt.slice_greedy(freqs(s, d), P), P))
query("imbalance_floor", f"WITH {_FREQS} SELECT p, round(greatest(0.0::DOUBLE, max(freq) * p / sum(freq)::DOUBLE - 1), 9) AS floor FROM f, (SELECT unnest([2, 64, 4096, 100000]) AS p) GROUP BY p")(
    lambda s, d: pt.imbalance_floor(freqs(s, d), [2, 64, 4096, 100000])
)
query("row_slices", f"WITH {BASKETS}, f AS (SELECT doc AS word, count(*) AS freq FROM tok GROUP BY doc), x AS ({_STATIC}) SELECT word AS doc, freq, slice FROM x")(
    lambda s, d: pt.slice_static(c.doc_lengths(c.baskets(s, d)).withColumnRenamed("length", "freq"), P, key="doc")
)
_GRID = f"{BASKETS}, grid AS (SELECT row_slice, col_slice, count(*) AS tokens FROM (SELECT floor({u_sql('row', 42, 'doc')} * 4.0::DOUBLE)::INT AS row_slice, floor({u_sql('col', 42, 'word')} * 4.0::DOUBLE)::INT AS col_slice FROM tok) GROUP BY ALL)"
sliced = lambda s, d: pt.with_slices(c.baskets(s, d), 4)
query("grid_counts", f"WITH {_GRID} SELECT * FROM grid")(lambda s, d: pt.grid_counts(sliced(s, d)))
query("exchange_volume", f"WITH {_GRID} SELECT sum(tokens)::BIGINT AS tokens, (sum(tokens) FILTER (row_slice <> col_slice))::BIGINT AS moved, (sum(tokens) FILTER (row_slice <> col_slice) * 24)::BIGINT AS bytes FROM grid")(
    lambda s, d: pt.exchange_bytes(pt.grid_counts(sliced(s, d)), 1)
)
query(
    "block_counts",
    f"""WITH {BASKETS} SELECT floor({u_sql('row', 42, 'doc')} * 4.0::DOUBLE)::INT AS row_slice, floor({u_sql('col', 42, 'word')} * 4.0::DOUBLE)::INT AS col_slice,
    floor({u_sql('row', 43, 'doc')} * 2.0::DOUBLE)::INT AS row_block, floor({u_sql('col', 43, 'word')} * 2.0::DOUBLE)::INT AS col_block, count(*) AS tokens FROM tok GROUP BY ALL""",
)(lambda s, d: pt.block_counts(sliced(s, d), 2))


@query(
    "pipeline_makespan",
    f"""WITH {_GRID}, loads AS (SELECT row_slice, sum(tokens)::DOUBLE AS n FROM grid GROUP BY row_slice), b AS (SELECT unnest([1, 2, 4, 8])::INT AS blocks)
    SELECT blocks, round(max(n / 1e6::DOUBLE + n / (blocks * 2e6::DOUBLE)) * 1e12)::BIGINT AS picoseconds FROM loads, b GROUP BY blocks""",
)
def pipeline_makespan(s, d):
    """Time of a visit against the number of blocks, by the overlap model, for the grid's row slices.

    Blocks of one size that are sent faster than computed wait for the last one only: n / rate + n / (blocks * bandwidth).
    """
    loads = [r["tokens"] for r in pt.grid_counts(sliced(s, d)).groupBy("row_slice").agg(F.sum("tokens").alias("tokens")).collect()]
    rows = [(b, round(pt.pipeline_makespan([[n / b] * b for n in loads], 1e6, 2e6) * 1e12)) for b in (1, 2, 4, 8)]
    return s.createDataFrame(rows, "blocks int, picoseconds long")


# ---- counters and recovery -----------------------------------------------------------------------


@query("access_counted")
def access_counted(s, d):
    """Topics read and random accesses a token, as counted in the kernels during one sweep of every slice of baskets."""
    import pyarrow as pa

    p = basic()
    state, v = labelled(s, d, p)

    def count(table: pa.Table) -> pa.Table:
        cols = [table[x].to_numpy() for x in ("doc", "pos", "word", "z")]
        got = {n: sequential.counters(*cols, n, p, v) for n in sequential.SWEEPS}
        n = len(cols[0])
        return pa.table({"method": list(got), "tokens": pa.array([n] * len(got), pa.int64()), "a": [g["sequential"] * n for g in got.values()], "b": [g["random"] * n for g in got.values()]})

    rows = state.select("doc", "pos", "word", "z", F.pmod(F.xxhash64("doc"), F.lit(8)).alias("slice"))
    each = rows.groupBy("slice").applyInArrow(count, "method string, tokens long, a double, b double")
    return each.groupBy("method").agg(F.round(F.sum("a") / F.sum("tokens"), 4).alias("sequential"), F.round(F.sum("b") / F.sum("tokens"), 4).alias("random"))


@query("planted_recovery")
def planted_recovery(s, d):
    """Cosine of each planted topic with the best fitting learned one."""
    import numpy as np

    k, v = 5, 200
    tok, _, phi = c.generate_corpus(s, 150, v, k, 60, 0.1, 0.05)
    tok = cut(c.index_positions(tok.select("doc", "pos", "word")))
    model = train(tok, LdaParams(k=k, alpha=0.1, beta=0.05, m=4, iterations=12), EngineOptions(strategy="kernel", trace_every=100))
    learned, truth = np.zeros((k, v)), np.zeros((k, v))
    for r in tp.word_topic_counts(model.state).collect():  # k * v cells
        learned[r["topic"], r["word"]] = r["cnt"]
    for r in phi.collect():
        truth[r["topic"], r["word"]] = r["p"]
    unit = lambda x: x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
    best = (unit(truth) @ unit(learned).T).max(1)
    return s.createDataFrame([(t, float(b)) for t, b in enumerate(best)], "topic int, cosine double")


_ = COUNTS

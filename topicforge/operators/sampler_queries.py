"""Queries on the samplers: phases, iterations and variants row by row, conditionals and masses, and the sequential baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.functions.draws import md5_uniform_sql as u_sql
from topicforge.measures import acceptance_ratios, hash_capacity, live_memory, log_joint
from topicforge.model import TopicModel
from topicforge.operators.corpus_queries import ST0
from topicforge.params import EngineOptions, LdaParams
from topicforge.plans.lineage import cut
from topicforge.samplers import frozen, sequential
from topicforge.samplers import two_phase as tp
from topicforge.samplers.two_phase_sql import BASKETS, Chain
from topicforge.sources import corpus as c

QUERIES: dict = {}
SQL: dict = {}
K = 8
KERNEL = EngineOptions(strategy="kernel")
JOIN = EngineOptions(strategy="join")


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def basic(**kw) -> LdaParams:
    return LdaParams(**{"k": K, "rng": "md5", **kw})


def wide(state: DataFrame, m: int) -> DataFrame:
    return state.select("doc", "pos", "word", "wpos", "z", *[F.element_at("prop", i + 1).alias(f"p{i + 1}") for i in range(m)])


def started(s, d, p: LdaParams, options: EngineOptions = KERNEL):
    """(state with labels and first proposals, number of words)."""
    tokens = cut(c.baskets(s, d))
    v = tp.distinct_words(tokens)
    return cut(tp.bootstrap(tp.init_state(tokens, p), p, v, options)), v


def labelled(s, d, p: LdaParams):
    tokens = cut(c.baskets(s, d))
    return cut(tp.init_state(tokens, p)), tp.distinct_words(tokens)


def iterated(n: int = 1, options: EngineOptions = KERNEL, **kw):
    def run(s, d):
        p = basic(**kw)
        state, v = started(s, d, p, options)
        for it in range(1, n + 1):
            state = tp.iterate(state, p, v, it, options)
        return wide(state, p.m)

    return run


def iterated_sql(n: int = 1, **kw) -> str:
    chain = Chain(basic(**kw)).bootstrap()
    for it in range(1, n + 1):
        chain.iteration(it)
    return chain.select()


query("bootstrap_proposals", Chain(basic(m=2)).bootstrap().select())(lambda s, d: wide(started(s, d, basic(m=2))[0], 2))
query("word_topic_counts", f"WITH {ST0} SELECT word, z AS topic, count(*) AS cnt FROM st GROUP BY ALL")(lambda s, d: tp.word_topic_counts(labelled(s, d, basic())[0]))
query("doc_topic_counts", f"WITH {ST0} SELECT doc, z AS topic, count(*) AS cnt FROM st GROUP BY ALL")(lambda s, d: tp.doc_topic_counts(labelled(s, d, basic())[0]))
query("topic_totals", f"WITH {ST0} SELECT z AS topic, count(*) AS cnt FROM st GROUP BY ALL")(lambda s, d: tp.topic_totals(labelled(s, d, basic())[0]))


def _phase(side: str, options: EngineOptions, m: int = 2):
    def run(s, d):
        p = basic(m=m)
        state, v = started(s, d, p)
        ck = tp.totals_vector(state, K)
        if side == "doc":
            state = cut(tp.word_phase(state, p, ck, v, 1))
            ck = tp.totals_vector(state, K)
        return wide(tp.one_visit(state, side, p, ck, v, 1, options), m)

    return run


_WORD = Chain(basic(m=2)).bootstrap().iteration(1, ("word",)).select()
query("word_phase", _WORD)(_phase("word", KERNEL))
query("word_phase_join", _WORD)(_phase("word", JOIN))
query("word_phase_salted", _WORD)(_phase("word", EngineOptions(strategy="auto", heavy_rows=30)))
query("document_phase", Chain(basic(m=2)).bootstrap().iteration(1).select())(_phase("doc", KERNEL))
query("one_iteration", iterated_sql())(iterated())
query("three_iterations", iterated_sql(3))(iterated(3))
query("four_pass_iteration", iterated_sql())(iterated(schedule="four_pass"))
query("doc_only_iteration", iterated_sql(proposals=("doc",)))(iterated(proposals=("doc",)))
query("word_only_iteration", iterated_sql(proposals=("word",), start="doc"))(iterated(proposals=("word",), start="doc"))
query("doc_first_iteration", iterated_sql(start="doc"))(iterated(start="doc"))
for _m in (1, 2, 4):
    query(f"iteration_m{_m}", iterated_sql(m=_m))(iterated(m=_m))
_ALPHA = (0.5, 1.0, 2.0, 0.25, 1.0, 1.0, 3.0, 0.1)
query("iteration_vector_alpha", iterated_sql(alpha=_ALPHA))(iterated(alpha=_ALPHA))
query("iteration_ck_iteration", iterated_sql(ck_refresh="iteration"))(iterated(ck_refresh="iteration"))
query("iteration_join_strategy", iterated_sql())(iterated(options=JOIN))


@query("iteration_alias_draws")
def iteration_alias_draws(s, d):
    """The same law with both proposals drawn through alias tables."""
    return iterated(doc_draw="alias", word_draw="alias")(s, d)


@query("iteration_scan_draws", iterated_sql(doc_draw="scan", word_draw="scan"))
def iteration_scan_draws(s, d):
    return iterated(doc_draw="scan", word_draw="scan")(s, d)


@query("iteration_raw_word_proposal", iterated_sql(smooth_word=False))
def iteration_raw(s, d):
    """The word's proposal without smoothing: kept as a control, its law is not the target's."""
    return iterated(smooth_word=False)(s, d)


def trace_sql(its: int, **kw) -> str:
    p = basic(**kw)
    chain, parts = Chain(p).bootstrap(), []
    for it in range(1, its + 1):
        chain.iteration(it)
        parts.append(f"SELECT {it} AS iteration, round({_LL.format(st=chain.state, a=repr(p.alpha_vector[0]), abar=repr(p.alpha_sum), b=repr(p.beta))}, 3) AS loglik")
    return chain.select(" UNION ALL ".join(parts))


_LL = """(
  (SELECT sum(part - (lgamma({abar}::DOUBLE + n) - lgamma({abar}::DOUBLE))) FROM (SELECT doc, sum(lgamma({a}::DOUBLE + c) - lgamma({a}::DOUBLE)) AS part, sum(c) AS n
     FROM (SELECT doc, z, count(*) AS c FROM {st} GROUP BY ALL) GROUP BY doc))
  + (SELECT sum(part - (lgamma(v * {b}::DOUBLE + n) - lgamma(v * {b}::DOUBLE))) FROM (SELECT z, sum(lgamma({b}::DOUBLE + c) - lgamma({b}::DOUBLE)) AS part, sum(c) AS n
     FROM (SELECT word, z, count(*) AS c FROM {st} GROUP BY ALL) GROUP BY z), size))"""


def _curve(iterations: int):
    def run(s, d):
        p = basic()
        state, v = started(s, d, p)
        rows = []
        for it in range(1, iterations + 1):
            state = tp.iterate(state, p, v, it, KERNEL)
            rows.append((it, round(log_joint(state, p, v), 3)))
        return s.createDataFrame(rows, "iteration int, loglik double")

    return run


query("fit_loglik_curve", trace_sql(2))(_curve(2))
query("loglik_curve", trace_sql(6))(_curve(6))


for _side in ("doc", "word"):
    query(
        f"hash_capacity_{_side}s",
        f"WITH {BASKETS} SELECT {_side}::BIGINT AS key, count(*) AS length, (1::BIGINT << length(bin(least(1000, 2 * count(*)))))::BIGINT AS slots FROM tok GROUP BY {_side}",
    )(
        lambda s, d, side=_side: c.baskets(s, d).groupBy(F.col(side).cast("long").alias("key")).agg(F.count(F.lit(1)).alias("length"))
        .withColumn("slots", hash_capacity(F.col("length"), 1000))
    )
query("heavy_words", f"WITH {BASKETS} SELECT word, count(*) AS freq FROM tok GROUP BY word HAVING count(*) > 30")(
    lambda s, d: tp.heavy_words(c.term_freqs(c.baskets(s, d), "word"), 30)
)
_SLOTS = "(1::BIGINT << length(bin(least(8, 2 * length))))::BIGINT * 8"
query(
    "live_memory",
    f"WITH {BASKETS} " + " UNION ALL ".join(
        f"SELECT '{x}' AS side, count(*) AS rows, round(avg({_SLOTS}), 6) AS mean_bytes, max({_SLOTS}) AS max_bytes FROM (SELECT count(*) AS length FROM tok GROUP BY {x})" for x in ("doc", "word")
    ),
)(lambda s, d: live_memory(labelled(s, d, basic())[0], basic()))


def _acceptance_sql(side: str) -> str:
    chain = Chain(basic(start="word" if side == "word" else "doc")).bootstrap()
    st = chain.state
    p = basic()
    add = repr(p.beta) if side == "word" else repr(p.alpha_vector[0])
    bar = f"(size.v * {p.beta!r}::DOUBLE)"
    return chain.select(
        f"""SELECT s.doc, s.pos, round((coalesce(t.c, 0) + {add}::DOUBLE) / (coalesce(f.c, 0) + {add}::DOUBLE) * ((kf.c + {bar}) / (kt.c + {bar})), 9) AS ratio
        FROM {st} s CROSS JOIN size LEFT JOIN (SELECT {side} AS k, z, count(*) AS c FROM {st} GROUP BY ALL) t ON t.k = s.{side} AND t.z = s.p1
        LEFT JOIN (SELECT {side} AS k, z, count(*) AS c FROM {st} GROUP BY ALL) f ON f.k = s.{side} AND f.z = s.z
        JOIN (SELECT z, count(*) AS c FROM {st} GROUP BY ALL) kf ON kf.z = s.z JOIN (SELECT z, count(*) AS c FROM {st} GROUP BY ALL) kt ON kt.z = s.p1"""
    )


def _acceptance(side: str):
    def run(s, d):
        p = basic(start="word" if side == "word" else "doc")
        state, v = started(s, d, p)
        return acceptance_ratios(state, p, v, side)

    return run


query("acceptance_doc", _acceptance_sql("word"))(_acceptance("word"))
query("acceptance_word", _acceptance_sql("doc"))(_acceptance("doc"))

# ---- exact conditionals and masses ---------------------------------------------------

A, B = 50.0 / K, 0.01
COUNTS = f"""{ST0}, size AS (SELECT count(DISTINCT word)::DOUBLE AS v FROM tok), topics AS (SELECT unnest(range({K}))::INT AS topic),
cd AS MATERIALIZED (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL), cw AS MATERIALIZED (SELECT word, z, count(*) AS c FROM st GROUP BY ALL), ck AS (SELECT z, count(*) AS c FROM st GROUP BY ALL)"""
_GRID = """FROM {src} s CROSS JOIN topics t CROSS JOIN size LEFT JOIN cd ON cd.doc = s.doc AND cd.z = t.topic LEFT JOIN cw ON cw.word = s.word AND cw.z = t.topic JOIN ck ON ck.z = t.topic"""
_OWN = "(CASE WHEN t.topic = s.z THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END)"
query(
    "gibbs_conditional",
    f"""WITH {COUNTS} SELECT s.doc, s.pos, t.topic, round((coalesce(cd.c, 0) - {_OWN} + {A}::DOUBLE) * (coalesce(cw.c, 0) - {_OWN} + {B}::DOUBLE) / (ck.c - {_OWN} + size.v * {B}::DOUBLE), 9) AS weight
    {_GRID.format(src='st')}""",
)(lambda s, d: (lambda st: frozen.conditional(st[0], basic(), st[1]).withColumn("weight", F.round("weight", 9)))(labelled(s, d, basic())))

_WEIGHT = f"(coalesce(cd.c, 0) + {A}::DOUBLE) * (coalesce(cw.c, 0) + {B}::DOUBLE) / (ck.c + size.v * {B}::DOUBLE)"
query(
    "frozen_em_sweep",
    f"""WITH {COUNTS}, cells AS (SELECT DISTINCT doc, word FROM st), g AS MATERIALIZED (SELECT s.doc, s.word, t.topic, {_WEIGHT} AS w {_GRID.format(src='cells')}),
    x AS MATERIALIZED (SELECT doc, word, topic, sum(w) OVER (PARTITION BY doc, word ORDER BY topic ROWS UNBOUNDED PRECEDING) AS upto FROM g), tot AS (SELECT doc, word, max(upto) AS total FROM x GROUP BY ALL)
    SELECT st.doc, st.pos, st.word, min(x.topic)::INT AS z FROM st JOIN x USING (doc, word) JOIN tot USING (doc, word)
    WHERE x.upto > {u_sql('gibbs', 42, 1, 'st.doc', 'st.pos', 0)} * tot.total GROUP BY ALL""",
)(lambda s, d: (lambda st: frozen.frozen_em_sweep(st[0], basic(), st[1]).select("doc", "pos", "word", "z"))(labelled(s, d, basic())))

_CELLS = f"WITH {COUNTS}, cells AS (SELECT DISTINCT doc, word FROM st), size_v AS (SELECT v FROM size) "
_U = f"(ck.c + size.v * {B}::DOUBLE)"
_cdv, _cwv = "coalesce(cd.c, 0)", "coalesce(cw.c, 0)"
_SUMS = {
    "smooth": f"sum({A}::DOUBLE * {B}::DOUBLE / {_U})", "in_doc": f"sum({_cdv} * {B}::DOUBLE / {_U})", "in_word": f"sum({_cwv} * ({_cdv} + {A}::DOUBLE) / {_U})",
    "exact": f"sum({_cdv} * ({_cwv} + {B}::DOUBLE) / {_U})", "rest": f"sum({A}::DOUBLE * ({_cwv} + {B}::DOUBLE) / {_U})", "dense": f"sum({_WEIGHT})",
}


def _mass_sql(names) -> str:
    return _CELLS + "SELECT s.doc, s.word, " + ", ".join(f"round({_SUMS[n]}, 8) AS {n}" for n in names) + " " + _GRID.format(src="cells") + " GROUP BY s.doc, s.word"


def _mass(names, fn):
    def run(s, d):
        st, v = labelled(s, d, basic())
        return fn(st, basic(), v).select("doc", "word", *[F.round(n, 8).alias(n) for n in names])

    return run


_BUCKET, _TERMS = ("smooth", "in_doc", "in_word", "dense"), ("exact", "rest", "dense")
query("bucket_masses", _mass_sql(_BUCKET))(_mass(_BUCKET, frozen.bucket_masses))
query("stale_alias_masses", _mass_sql(_TERMS))(_mass(_TERMS, frozen.two_term_masses))


@query("tree_masses", _mass_sql(("rest", "dense")))
def tree_masses(s, d):
    """The second term as a word's sum tree holds it, and the dense sum: exact part by document, rest by word."""
    st, v = labelled(s, d, basic())
    return frozen.two_term_masses(st, basic(), v).select("doc", "word", F.round("rest", 8).alias("rest"), F.round(F.col("exact") + F.col("rest"), 8).alias("dense"))


_T = f"((s.z + 1) % {K})"
_CYCLE_FROM = f"""FROM st s CROSS JOIN size JOIN cd ds ON ds.doc = s.doc AND ds.z = s.z LEFT JOIN cd dt ON dt.doc = s.doc AND dt.z = {_T} JOIN cw ws ON ws.word = s.word AND ws.z = s.z
 LEFT JOIN cw wt ON wt.word = s.word AND wt.z = {_T} JOIN ck ks ON ks.z = s.z JOIN ck kt ON kt.z = {_T}"""
_VB = f"(size.v * {B}::DOUBLE)"
_PS = f"((ds.c - 1 + {A}::DOUBLE) * (ws.c - 1 + {B}::DOUBLE) / (ks.c - 1 + {_VB}))"
_PT = f"((coalesce(dt.c, 0) + {A}::DOUBLE) * (coalesce(wt.c, 0) + {B}::DOUBLE) / (kt.c + {_VB}))"
query(
    "cycle_acceptance",
    f"""WITH {COUNTS} SELECT s.doc, s.pos, round({_PT} * (ds.c + {A}::DOUBLE) / ({_PS} * (coalesce(dt.c, 0) + {A}::DOUBLE)), 6) AS doc_ratio,
    round({_PT} * ((ws.c + {B}::DOUBLE) / (ks.c + {_VB})) / ({_PS} * ((coalesce(wt.c, 0) + {B}::DOUBLE) / (kt.c + {_VB}))), 6) AS word_ratio {_CYCLE_FROM}""",
)(
    lambda s, d: (lambda st: frozen.cycle_acceptance(st[0], basic(), st[1]).select("doc", "pos", F.round("doc_ratio", 6).alias("doc_ratio"), F.round("word_ratio", 6).alias("word_ratio")))(
        labelled(s, d, basic())
    )
)


def _delayed_sql(simple: bool) -> str:
    """One delayed sweep of the main baseline, M = 1, from arrays of frozen counts."""
    key = lambda kind: u_sql(kind, 42, 1, "doc", "pos", 1)
    arr = lambda t, k: f"(SELECT {k}, list(coalesce(c, 0) ORDER BY topic) AS a, sum(coalesce(c, 0)) AS n FROM (SELECT DISTINCT {k} FROM st) CROSS JOIN topics LEFT JOIN {t} USING ({k}) GROUP BY {k})"
    arr = lambda t, k: f"(SELECT b.{k}, list(coalesce(x.c, 0) ORDER BY b.topic) AS a, sum(coalesce(x.c, 0))::DOUBLE AS n FROM (SELECT * FROM (SELECT DISTINCT {k} FROM st), topics) b LEFT JOIN {t} x ON x.{k} = b.{k} AND x.z = b.topic GROUP BY b.{k})"
    p = lambda x: f"((da[{x} + 1] + {A}::DOUBLE) * (wa[{x} + 1] + {B}::DOUBLE) / (ka[{x} + 1] + v * {B}::DOUBLE))"
    q = lambda x: f"(da[{x} + 1] + {A}::DOUBLE)"
    h = (lambda x: f"(wa[{x} + 1] + {B}::DOUBLE)") if simple else (lambda x: f"((wa[{x} + 1] + {B}::DOUBLE) / (ka[{x} + 1] + v * {B}::DOUBLE))")
    ups, run = [], ""
    for t in range(K):
        run = h(str(t)) if not t else f"(u{t - 1} + {h(str(t))})"
        ups.append((f"u{t}", run))
    layers = "base AS (SELECT st.doc, st.pos, st.word, st.wpos, st.z, d.a AS da, d.n AS ld, w.a AS wa, kk.a AS ka, v FROM st JOIN dd d USING (doc) JOIN ww w USING (word) CROSS JOIN kk CROSS JOIN size), g0 AS (SELECT *, " + ups[0][1] + " AS u0 FROM base)"
    for t in range(1, K):
        layers += f", g{t} AS (SELECT *, {ups[t][1]} AS u{t} FROM g{t - 1})"
    steps = f"""y1 AS MATERIALIZED (SELECT g.*, CASE WHEN {u_sql('mixdoc', 42, 1, 'g.doc', 'g.pos', 1)} < g.ld / (g.ld + {A * K}::DOUBLE) THEN m.z ELSE floor({u_sql('unidoc', 42, 1, 'g.doc', 'g.pos', 1)} * {float(K)}::DOUBLE)::INT END AS y
      FROM g{K - 1} g JOIN st m ON m.doc = g.doc AND m.pos = floor({u_sql('posdoc', 42, 1, 'g.doc', 'g.pos', 1)} * g.ld)::BIGINT),
    z1 AS (SELECT * EXCLUDE (z), CASE WHEN {key('accdoc')} < {p('y')} * {q('z')} / ({p('z')} * {q('y')}) THEN y ELSE z END AS z FROM y1),
    y2 AS (SELECT * EXCLUDE (y), ({' + '.join(f"CASE WHEN u{t} <= {key('posword')} * u{K - 1} THEN 1 ELSE 0 END" for t in range(K - 1))})::INT AS y FROM z1)
    SELECT doc, pos, word, CASE WHEN {key('accword')} < {p('y')} * {h('z')} / ({p('z')} * {h('y')}) THEN y ELSE z END AS z FROM y2"""
    return f"WITH {COUNTS}, dd AS MATERIALIZED {arr('cd', 'doc')}, ww AS MATERIALIZED {arr('cw', 'word')}, kk AS MATERIALIZED (SELECT list(c ORDER BY z) AS a FROM ck), {layers}, {steps}"


for _name, _simple in (("cycle_delayed_sweep", False), ("cycle_delayed_simple_sweep", True)):
    query(_name, _delayed_sql(_simple))(
        lambda s, d, simple=_simple: (lambda st: frozen.cycle_delayed_sweep(st[0], basic(), st[1], simple=simple).select("doc", "pos", "word", "z"))(labelled(s, d, basic()))
    )

# ---- sequential baselines, on all order baskets ---------------------------------------


def document_corpus(s, d):
    """All documents' tokens without the 100 most frequent and the rare terms."""
    return c.prepared(c.tokenize(c.table(s, d, "documents"), "doc_id", "text").select("doc", "pos", "term"))


def _baseline(name: str, mode: str = "exact", **options):
    def run(s, d):
        p = basic()
        state, v = labelled(s, d, p)
        return sequential.run_sampler(state, name, p, v, 1, mode, **options).select("doc", "pos", "word", "z")

    return run


for _name in sequential.SWEEPS:
    query(f"{_name}_exact")(_baseline(_name))
    query(f"{_name}_partitioned")(_baseline(_name, "partitioned"))
for _step, _options in sequential.LADDER.items():  # word counts that are frozen for a sweep are the same in any number of slices
    query(f"cycle_variant_{_step}")(_baseline("cycle_lanes", "partitioned", **_options))
query("stale_alias_delayed")(_baseline("stale_alias", delay=True))


@query("mllib_lda_topics")
def mllib_lda_topics(s, d):
    """An outside reference of another family: variational inference on all documents."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.feature import CountVectorizer

    tokens = c.drop_stopwords(c.tokenize(c.table(s, d, "documents"), "doc_id", "text").select("doc", "pos", "term"), 100)
    held = tokens.groupBy("doc").agg(F.collect_list("term").alias("terms"))
    counted = CountVectorizer(inputCol="terms", outputCol="features", minDF=3, vocabSize=1 << 16).fit(held).transform(held)
    model = LDA(k=4, maxIter=5, seed=1).fit(counted.select("features"))
    return model.describeTopics(5).select("topic", F.posexplode(F.arrays_zip("termIndices", "termWeights")).alias("rank", "t")).select(
        "topic", "rank", F.col("t.termIndices").alias("word"), F.col("t.termWeights").alias("weight")
    )


def top_words_after(s, d, n: int = 5) -> DataFrame:
    p = basic()
    state, v = started(s, d, p)
    return TopicModel(tp.iterate(state, p, v, 1, KERNEL), p, v).top_words(n)

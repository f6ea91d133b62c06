"""Queries on corpora, vocabularies and draws."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from topicforge.functions.draws import dice, md5_uniform
from topicforge.functions.draws import md5_uniform_sql as u_sql
from topicforge.functions.tables import AliasTable, SumTree, mh_matrix, stationary
from topicforge.samplers.two_phase_sql import BASKETS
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


# DuckDB twins of the token tables
TOKENS = """tok AS (SELECT doc_id::BIGINT AS doc, unnest(x) AS term, unnest(range(len(x)))::INT AS pos
  FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS x FROM documents))"""
STRIP = (
    "replace(replace(replace(replace(replace(regexp_replace(regexp_replace(html, '(<script\\b.*?</script\\s*>)|(<style\\b.*?</style\\s*>)|(<head\\b.*?</head\\s*>)|(<!--.*?-->)', ' ', 'gis'), "
    "'<[^>]*>', ' ', 'gs'), '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&#39;', ''''), '&amp;', '&')"
)
PAGES = f"""ptok AS (SELECT page_id::BIGINT AS doc, unnest(x) AS term, unnest(range(len(x)))::INT AS pos
  FROM (SELECT page_id, regexp_extract_all(lower({STRIP}), '[a-z]+') AS x FROM pages))"""
CONVERSATIONS = """conv AS (SELECT conv_id AS doc, string_agg(text, chr(10) ORDER BY turn, role, text) AS text FROM conversations GROUP BY conv_id)"""
CTOK = CONVERSATIONS + """, ctok AS (SELECT doc, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM conv)"""
EVENTS = """etok AS (SELECT user_id AS doc, concat_ws(':', event_type, props->>'$.k') AS term FROM events)"""
VOCAB = """vocab AS (SELECT (row_number() OVER (ORDER BY freq DESC, term) - 1)::INT AS word, term, freq
  FROM (SELECT term, count(*) AS freq FROM tok GROUP BY term HAVING count(*) >= 2))"""


def documents(spark, d):
    return c.table(spark, d, "documents")


def tokens(spark, d):
    return c.tokenize(documents(spark, d), "doc_id", "text")


def page_tokens(spark, d):
    pages = c.table(spark, d, "pages")
    return c.tokenize(pages.withColumn("body", c.strip_html(F.col("html"))), "page_id", "body")


query("tokenize_documents", f"WITH {TOKENS} SELECT doc, pos, term FROM tok")(tokens)
query("tokenize_pages", f"WITH {PAGES} SELECT doc, pos, term FROM ptok")(page_tokens)
query("conversation_docs", f"WITH {CONVERSATIONS} SELECT doc, text FROM conv")(lambda s, d: c.join_turns(c.table(s, d, "conversations")))
query("basket_tokens", f"WITH {BASKETS} SELECT doc, pos, word, wpos FROM tok")(c.baskets)


@query("bow_roundtrip", f"WITH {TOKENS} SELECT doc, term AS word, count(*) AS n FROM tok GROUP BY ALL")
def bow_roundtrip(spark, d):
    back = c.from_bow(c.to_bow(tokens(spark, d), "term"), "term")
    return back.groupBy("doc", F.col("term").alias("word")).agg(F.count(F.lit(1)).alias("n"))


query(
    "stopword_filter",
    f"WITH {TOKENS}, top AS (SELECT term FROM (SELECT term, count(*) AS n FROM tok GROUP BY term) ORDER BY n DESC, term LIMIT 100) "
    "SELECT doc, pos, term FROM tok WHERE term NOT IN (SELECT term FROM top)",
)(lambda s, d: c.drop_stopwords(tokens(s, d).select("doc", "pos", "term"), 100))
query("vocab", f"WITH {TOKENS}, {VOCAB} SELECT word, term, freq FROM vocab")(lambda s, d: c.build_vocab(tokens(s, d), 2))
query("encoded_tokens", f"WITH {TOKENS}, {VOCAB} SELECT doc, pos, word FROM tok JOIN vocab USING (term)")(
    lambda s, d: c.encode(tokens(s, d), c.build_vocab(tokens(s, d), 2))
)
query(
    "token_positions",
    f"""WITH {TOKENS}, {VOCAB}, enc AS (SELECT doc, row_number() OVER (PARTITION BY doc ORDER BY pos) - 1 AS pos, word FROM tok JOIN vocab USING (term))
    SELECT doc, pos::INT AS pos, word, row_number() OVER (PARTITION BY word ORDER BY doc, pos) - 1 AS wpos FROM enc""",
)(lambda s, d: c.index_positions(c.encode(tokens(s, d), c.build_vocab(tokens(s, d), 2))))

_STATS = "SELECT count(DISTINCT doc) AS d, count(*) AS t, count(DISTINCT {w}) AS v, round(count(*) / count(DISTINCT doc)::DOUBLE, 6) AS t_per_d FROM {t}"
query("corpus_stats_documents", f"WITH {TOKENS} " + _STATS.format(w="term", t="tok"))(lambda s, d: c.corpus_stats(tokens(s, d)))
query("corpus_stats_pages", f"WITH {PAGES} " + _STATS.format(w="term", t="ptok"))(lambda s, d: c.corpus_stats(page_tokens(s, d)))
query("corpus_stats_conversations", f"WITH {CTOK} " + _STATS.format(w="term", t="ctok"))(
    lambda s, d: c.corpus_stats(c.tokenize(c.join_turns(c.table(s, d, "conversations")), "doc", "text"))
)
query("corpus_stats_baskets", f"WITH {BASKETS} " + _STATS.format(w="word", t="tok"))(lambda s, d: c.corpus_stats(c.baskets(s, d), "word"))
query("corpus_stats_events", f"WITH {EVENTS} " + _STATS.format(w="term", t="etok"))(lambda s, d: c.corpus_stats(c.event_words(s, d)))
query("doc_lengths", f"WITH {TOKENS} SELECT doc, count(*) AS length FROM tok GROUP BY doc")(lambda s, d: c.doc_lengths(tokens(s, d)))
query("term_freqs", f"WITH {TOKENS} SELECT term, count(*) AS freq FROM tok GROUP BY term")(lambda s, d: c.term_freqs(tokens(s, d)))
query(
    "zipf_profile",
    f"""WITH {TOKENS}, f AS (SELECT term, count(*) AS freq FROM tok GROUP BY term)
    SELECT term, freq, (row_number() OVER o)::INT AS rank, round((sum(freq) OVER (ORDER BY freq DESC, term ROWS UNBOUNDED PRECEDING))::DOUBLE / (sum(freq) OVER ())::DOUBLE, 9) AS cum_share
    FROM f WINDOW o AS (ORDER BY freq DESC, term)""",
)(lambda s, d: c.zipf_profile(c.term_freqs(tokens(s, d))))
query(
    "head_coverage",
    f"""WITH {TOKENS}, f AS (SELECT term, count(*) AS freq FROM tok GROUP BY term),
    m AS (SELECT freq, coalesce(sum(freq) OVER (ORDER BY freq DESC, term ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before, sum(freq) OVER () AS total FROM f)
    SELECT count(*) AS words, sum(freq)::BIGINT AS tokens, count(*) * 64 AS bytes FROM m WHERE before < total * 0.8::DOUBLE""",
)(lambda s, d: c.head_coverage(c.term_freqs(tokens(s, d))))
query("doc_subset", f"WITH {TOKENS} SELECT doc, count(*) AS length FROM tok WHERE {u_sql('subset', 42, 'doc')} < 0.25::DOUBLE GROUP BY doc")(
    lambda s, d: c.doc_lengths(c.subset_docs(tokens(s, d), 0.25))
)


@query("planted_corpus")
def planted_corpus(s, d):
    """A planted document for each of `documents`, as long as its text has words."""
    like = documents(s, d).select(F.col("doc_id").cast("long").alias("doc"), F.coalesce(F.regexp_count(F.lower("text"), F.lit(c.LETTERS)), F.lit(0)).alias("length"))
    return c.generate_tokens(like, 500, 10, 0.1, 0.05)


# ---- draws ---------------------------------------------------------------------------

_D = "doc", "pos"
query("uniform_draws", f"WITH {BASKETS} SELECT doc, pos, {u_sql('init', 42, 'doc', 'pos')} AS u FROM tok")(
    lambda s, d: c.baskets(s, d).select("doc", "pos", md5_uniform("init", 42, *_D).alias("u"))
)
query("initial_topics", f"WITH {BASKETS} SELECT doc, pos, floor({u_sql('init', 42, 'doc', 'pos')} * 8.0::DOUBLE)::INT AS z FROM tok")(
    lambda s, d: c.baskets(s, d).select("doc", "pos", dice(md5_uniform("init", 42, *_D), 8).alias("z"))
)

WEIGHTS = "w AS (SELECT l_partkey AS item, l_suppkey AS topic, count(*) AS weight FROM lineitem GROUP BY ALL)"


def _weights(s, d):
    return c.table(s, d, "lineitem").groupBy(F.col("l_partkey").alias("item"), F.col("l_suppkey").alias("topic")).agg(F.count(F.lit(1)).alias("weight"))


@query(
    "draw_scan",
    f"""WITH {WEIGHTS}, x AS (SELECT item, topic, sum(weight) OVER (PARTITION BY item ORDER BY topic) AS upto, sum(weight) OVER (PARTITION BY item) AS total FROM w)
    SELECT item, min(topic) AS topic FROM x WHERE upto > {u_sql('pick', 42, 'item')} * total GROUP BY item""",
)
def draw_scan(s, d):
    w = Window.partitionBy("item")
    steps = _weights(s, d).select("item", "topic", F.sum("weight").over(w.orderBy("topic")).alias("upto"), F.sum("weight").over(w).alias("total"))
    return steps.filter(F.col("upto") > md5_uniform("pick", 42, F.col("item")) * F.col("total")).groupBy("item").agg(F.min("topic").alias("topic"))


QUERIES["join_cdf_range"] = None  # set below: the same draw by an interval join


@query("alias_reconstruct", f"WITH {WEIGHTS} SELECT item, topic, round(weight::DOUBLE / (sum(weight) OVER (PARTITION BY item))::DOUBLE, 9) AS p FROM w")
def alias_reconstruct(s, d):
    """The bins of each item's alias table, added up again."""

    def bins(pdf):
        import pandas as pd

        pdf = pdf.sort_values("topic")
        return pd.DataFrame({"item": pdf["item"], "topic": pdf["topic"], "p": AliasTable(pdf["weight"].to_numpy()).probabilities().round(9)})

    return _weights(s, d).groupBy("item").applyInPandas(bins, "item long, topic long, p double")


@query("alias_draw_hist")
def alias_draw_hist(s, d):
    """Counts of alias draws, one for each row of lineitem, beside their expectation; the law is that of the table's line numbers."""
    import pandas as pd

    items = c.table(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    seen = sorted(items.filter("l_linenumber IS NOT NULL").groupBy("l_linenumber").count().collect())  # a row a line number
    if not seen:
        return s.createDataFrame([], "topic int, drawn long, expected double")
    topics, weights = [r[0] for r in seen], [r[1] for r in seen]
    held = AliasTable(np.array(weights))

    def draw(u1: pd.Series, u2: pd.Series) -> pd.Series:
        return pd.Series(held.draw(u1.to_numpy(), u2.to_numpy()).astype("int32"))

    draw.__annotations__ = {"u1": pd.Series, "u2": pd.Series, "return": pd.Series}
    u = [md5_uniform(kind, 42, "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber") for kind in ("pick", "unidoc")]
    got = items.select(F.pandas_udf(draw, "int")(*u).alias("at")).groupBy("at").agg(F.count(F.lit(1)).alias("drawn"))
    law = s.createDataFrame([(i, int(t), w / sum(weights)) for i, (t, w) in enumerate(zip(topics, weights, strict=True))], "i int, topic int, p double")
    both = law.join(got, F.col("i") == F.col("at"), "left").crossJoin(items.agg(F.count(F.lit(1)).alias("n")))
    return both.select("topic", F.coalesce("drawn", F.lit(0)).alias("drawn"), (F.col("n") * F.col("p")).alias("expected"))


def _labelled(s, d):
    return c.baskets(s, d).withColumn("z", dice(md5_uniform("init", 42, *_D), 8))


ST0 = f"{BASKETS}, st AS MATERIALIZED (SELECT *, floor({u_sql('init', 42, 'doc', 'pos')} * 8.0::DOUBLE)::INT AS z FROM tok)"


def _position_draw(side: str, member: str):
    def run(s, d):
        st = _labelled(s, d)
        n = st.groupBy(side).agg(F.count(F.lit(1)).alias("n"))
        rows = st.select("doc", "pos", "word").join(n, side).withColumn("_m", F.floor(md5_uniform(f"pos{side}", 42, 1, *_D, 1) * F.col("n")).cast("long"))
        of = st.select(F.col(side).alias("_k"), F.col(member).cast("long").alias("_at"), F.col("z").alias("drawn"))
        return rows.join(of, (F.col(side) == F.col("_k")) & (F.col("_m") == F.col("_at"))).select("doc", "pos", "drawn")

    key = u_sql(f"pos{side}", 42, 1, "s.doc", "s.pos", 1)
    sql = f"""WITH {ST0}, n AS (SELECT {side} AS k, count(*) AS n FROM st GROUP BY ALL)
    SELECT s.doc, s.pos, m.z AS drawn FROM st s JOIN n ON n.k = s.{side} JOIN st m ON m.{side} = s.{side} AND m.{member} = floor({key} * n.n)::BIGINT"""
    query(f"position_draw_{side}", sql)(run)


_position_draw("doc", "pos")
_position_draw("word", "wpos")


@query(
    "tree_draw",
    f"""WITH {WEIGHTS}, x AS (SELECT item, topic, sum(weight) OVER (PARTITION BY item ORDER BY topic) AS upto, sum(weight) OVER (PARTITION BY item) AS total FROM w)
    SELECT item, min(topic) AS topic FROM x WHERE upto > {u_sql('pick', 42, 'item')} * total GROUP BY item""",
)
def tree_draw(s, d):
    def draw(pdf):
        import pandas as pd

        pdf = pdf.sort_values("topic")
        at = SumTree(pdf["weight"].to_numpy()).draw(float(pdf["u"].iloc[0]))
        return pd.DataFrame({"item": [pdf["item"].iloc[0]], "topic": [pdf["topic"].iloc[at]]})

    return _weights(s, d).withColumn("u", md5_uniform("pick", 42, F.col("item"))).groupBy("item").applyInPandas(draw, "item long, topic long")


@query(
    "mixture_draw",
    f"""WITH {BASKETS} SELECT doc, pos, CASE WHEN {u_sql('mixdoc', 42, 'doc', 'pos')} < 2.0::DOUBLE / (2.0::DOUBLE + 6.0::DOUBLE)
    THEN floor({u_sql('pick', 42, 'doc', 'pos')} * 4.0::DOUBLE)::INT ELSE 4 + floor({u_sql('unidoc', 42, 'doc', 'pos')} * 4.0::DOUBLE)::INT END AS topic FROM tok""",
)
def mixture_draw(s, d):
    a, b = dice(md5_uniform("pick", 42, *_D), 4), dice(md5_uniform("unidoc", 42, *_D), 4) + 4
    first = md5_uniform("mixdoc", 42, *_D) < F.lit(2.0) / (F.lit(2.0) + F.lit(6.0))
    return c.baskets(s, d).select("doc", "pos", F.when(first, a).otherwise(b).alias("topic"))


# four slices of documents and of words: the counts of one beside those of the other, as a document and a word
_MH = f"""WITH {ST0}, t AS (SELECT unnest(range(8))::INT AS topic), size AS (SELECT count(DISTINCT word)::DOUBLE AS v FROM st),
cd AS (SELECT doc % 4 AS i, z, count(*) AS n FROM st GROUP BY ALL), cw AS (SELECT word % 4 AS i, z, count(*) AS n FROM st GROUP BY ALL), ck AS (SELECT z, count(*) AS n FROM st GROUP BY ALL),
p AS (SELECT a.i AS doc_slice, b.i AS word_slice, topic, (coalesce(cd.n, 0) + 0.5::DOUBLE) * (coalesce(cw.n, 0) + 0.1::DOUBLE) / (coalesce(ck.n, 0) + v * 0.1::DOUBLE) AS p
FROM (SELECT DISTINCT i FROM cd) a CROSS JOIN (SELECT DISTINCT i FROM cw) b CROSS JOIN t CROSS JOIN size LEFT JOIN cd ON cd.i = a.i AND cd.z = topic LEFT JOIN cw ON cw.i = b.i AND cw.z = topic LEFT JOIN ck ON ck.z = topic)
SELECT doc_slice::INT AS doc_slice, word_slice::INT AS word_slice, chain, topic, round(p / sum(p) OVER o, 9) AS target, round(p / sum(p) OVER o, 9) AS stationary
FROM p, (SELECT unnest(['doc', 'word', 'cycle']) AS chain) WINDOW o AS (PARTITION BY doc_slice, word_slice, chain)"""


@query("mh_transition_matrix", _MH)
def mh_transition_matrix(s, d):
    """Stationary law of the exact transition matrix beside the target, for a document, a word and an alternating chain.

    The counts are those of order baskets: each of four slices of documents with each of four slices of words.
    """
    import pandas as pd

    alpha, beta, k = 0.5, 0.1, 8
    st = _labelled(s, d)
    v = st.agg(F.countDistinct("word")).first()[0]
    counted = st.groupBy((F.col("doc") % 4).cast("int").alias("doc_slice"), (F.col("word") % 4).cast("int").alias("word_slice"), "z").agg(F.count(F.lit(1)).alias("n"))

    def chains(cells: pd.DataFrame) -> pd.DataFrame:
        of = lambda column: {i: np.bincount(g["z"], g["n"], k) for i, g in cells.groupby(column)}
        ck, rows = np.bincount(cells["z"], cells["n"], k), []
        for a, cd in of("doc_slice").items():
            for b, cw in of("word_slice").items():
                p = (cd + alpha) * (cw + beta) / (ck + v * beta)
                p /= p.sum()
                doc, word = (np.tile(x / x.sum(), (k, 1)) for x in (cd + alpha, cw + beta))
                made = {"doc": mh_matrix(p, doc), "word": mh_matrix(p, word)}
                made["cycle"] = made["doc"] @ made["word"]
                rows += [(a, b, name, t, round(float(p[t]), 9), round(float(stationary(m)[t]), 9)) for name, m in made.items() for t in range(k)]
        return pd.DataFrame(rows, columns=["doc_slice", "word_slice", "chain", "topic", "target", "stationary"])

    # at most 4 * 4 * 8 counts
    return counted.withColumn("_all", F.lit(0)).groupBy("_all").applyInPandas(chains, "doc_slice int, word_slice int, chain string, topic int, target double, stationary double")


@query("join_cdf_range", SQL["draw_scan"])
def join_cdf_range(s, d):
    """The draw as an interval join of one uniform an item with the steps of its cumulative weights."""
    w = Window.partitionBy("item").orderBy("topic")
    steps = _weights(s, d).select("item", "topic", F.sum("weight").over(w).alias("hi"), (F.sum("weight").over(w) - F.col("weight")).alias("lo"))
    draws = steps.groupBy("item").agg((md5_uniform("pick", 42, F.first("item")) * F.max("hi")).alias("at"))
    return steps.join(draws, "item").filter((F.col("lo") <= F.col("at")) & (F.col("at") < F.col("hi"))).select("item", "topic")

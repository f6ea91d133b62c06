"""The surrounding operators: scans and sinks, filters, joins, aggregations, windows, sorting, set operations, functions."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topicforge.functions.draws import md5_uniform
from topicforge.functions.draws import md5_uniform_sql as u_sql
from topicforge.measures import ln_gamma
from topicforge.operators.corpus_queries import CTOK, PAGES, ST0, TOKENS, documents, page_tokens, tokens
from topicforge.operators.sampler_queries import B, K, basic, labelled
from topicforge.plans.lineage import shared_folder
from topicforge.plans.ordering import numbered
from topicforge.samplers import two_phase as tp
from topicforge.samplers.two_phase_sql import BASKETS
from topicforge.sources import corpus as c

QUERIES: dict = {}
SQL: dict = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def t(name: str):
    return lambda s, d: c.table(s, d, name)


def new_path(s, kind: str) -> str:
    return f"{shared_folder(s)}/{kind}-{uuid.uuid4().hex}"


count = lambda name="n": F.count(F.lit(1)).alias(name)
part = Window.partitionBy

# ---- scans, sources, sinks -----------------------------------------------------------

query("scan_parquet_pruned", "SELECT doc_id, n_chars FROM documents WHERE lang = 'en' AND n_chars > 2000")(
    lambda s, d: documents(s, d).filter("lang = 'en' AND n_chars > 2000").select("doc_id", "n_chars")
)


@query("scan_partitioned_state", f"WITH {BASKETS} SELECT doc, pos, word FROM tok WHERE word % 8 = 3")
def scan_partitioned_state(s, d):
    path = new_path(s, "partitioned")
    c.baskets(s, d).withColumn("col_slice", F.col("word") % 8).repartition("col_slice").write.partitionBy("col_slice").parquet(path)
    return s.read.parquet(path).filter("col_slice = 3").select("doc", "pos", "word")


def _roundtrip(kind: str):
    def run(s, d):
        path, schema = new_path(s, kind), "term string, freq long"
        c.term_freqs(tokens(s, d)).filter("freq >= 20").write.format(kind).save(path)
        return s.read.schema(schema).format(kind).load(path)

    return run


for _kind in ("csv", "json", "orc"):
    query(f"{_kind}_roundtrip", f"WITH {TOKENS} SELECT term, count(*) AS freq FROM tok GROUP BY term HAVING count(*) >= 20")(_roundtrip(_kind))


@query("text_lines", "SELECT count(*) AS lines FROM (SELECT unnest(string_split(text, chr(10))) FROM benchmark)")
def text_lines(s, d):
    path = new_path(s, "text")
    c.table(s, d, "benchmark").select(F.explode(F.split("text", "\n")).alias("value")).write.text(path)
    return s.read.text(path).agg(count("lines"))


@query("register_views", "SELECT count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey")
def register_views(s, d):
    for name in TABLES:
        c.table(s, d, name).createOrReplaceTempView(name)
    return s.sql("SELECT count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey")


@query("versioned_sink", f"WITH {ST0} SELECT ((z + 1) % {K})::INT AS z, count(*) AS n FROM st GROUP BY ALL")
def versioned_sink(s, d):
    """Two versions of a state; readers find the last one that is complete."""
    p = basic()
    st, _ = labelled(s, d, p)
    store = tp.Versions(s, new_path(s, "versions"))
    store.keep(st)
    store.keep(st.withColumn("z", (F.col("z") + 1) % K))
    return tp.Versions.latest(s, store.path)[1].groupBy("z").agg(count())


@query("bucketed_state", f"WITH {ST0}, f AS (SELECT word, count(*) AS freq FROM st GROUP BY word) SELECT z, sum(freq)::BIGINT AS weight FROM st JOIN f USING (word) GROUP BY z")
def bucketed_state(s, d):
    """A state bucketed by word joins its counts without an exchange of tokens."""
    name = f"bucketed_{uuid.uuid4().hex[:10]}"
    st, _ = labelled(s, d, basic())
    st.select("doc", "pos", "word", "z").write.bucketBy(8, "word").sortBy("word").saveAsTable(name, format="parquet")
    kept = s.table(name)
    return kept.join(kept.groupBy("word").agg(count("freq")), "word").groupBy("z").agg(F.sum("freq").alias("weight"))


@query("bow_source", f"WITH {BASKETS} SELECT doc, word, count(*) AS count FROM tok GROUP BY ALL")
def bow_source(s, d):
    """Triplets written as text by all tasks, a header in a file of its own, and read through the data source."""
    from topicforge.sources.bow import TripletSource, write_triplets

    path = new_path(s, "triplets")
    write_triplets(c.to_bow(c.baskets(s, d)), path)
    s.dataSource.register(TripletSource)
    return s.read.format("triplets").option("path", path).load()


# ---- filters and projections -----------------------------------------------------------

query("filter_lang_len", "SELECT doc_id, lang, n_chars FROM documents WHERE lang = 'en' AND n_chars BETWEEN 100 AND 5000")(
    lambda s, d: documents(s, d).filter((F.col("lang") == "en") & F.col("n_chars").between(100, 5000)).select("doc_id", "lang", "n_chars")
)
_FREQ = "f AS (SELECT term, count(*) AS freq FROM tok GROUP BY term)"
query("filter_regex_terms", f"WITH {TOKENS}, {_FREQ} SELECT term, freq FROM f WHERE regexp_matches(term, '^[a-z]{{3,}}$') AND term LIKE 'th%'")(
    lambda s, d: c.term_freqs(tokens(s, d)).filter(F.col("term").rlike("^[a-z]{3,}$") & F.col("term").like("th%"))
)
query("filter_in_set", f"WITH {TOKENS} SELECT doc, pos, term FROM tok WHERE term IN ('the', 'und', 'que', 'los')")(
    lambda s, d: tokens(s, d).filter(F.col("term").isin("the", "und", "que", "los"))
)
_BAND = "CASE WHEN freq >= 100 THEN 'head' WHEN freq >= 5 THEN 'torso' ELSE 'tail' END AS band"
query("case_bucket", f"WITH {TOKENS}, {_FREQ} SELECT {_BAND}, count(*) AS terms, sum(freq)::BIGINT AS tokens FROM f GROUP BY band")(
    lambda s, d: c.term_freqs(tokens(s, d)).groupBy(F.when(F.col("freq") >= 100, "head").when(F.col("freq") >= 5, "torso").otherwise("tail").alias("band"))
    .agg(count("terms"), F.sum("freq").alias("tokens"))
)
query("distinct_doc_words", f"WITH {BASKETS} SELECT DISTINCT doc, word FROM tok")(lambda s, d: c.baskets(s, d).select("doc", "word").distinct())
query("computed_columns", "SELECT doc_id, n_chars * 4 AS bytes, round(n_chars / 7.0::DOUBLE, 4) AS ratio, n_chars % 10 AS band FROM documents")(
    lambda s, d: documents(s, d).select("doc_id", (F.col("n_chars") * 4).alias("bytes"), F.round(F.col("n_chars") / F.lit(7.0), 4).alias("ratio"), (F.col("n_chars") % 10).alias("band"))
)

# ---- joins ---------------------------------------------------------------------------------

_CW = "cw AS (SELECT word, z, count(*) AS c FROM st GROUP BY ALL)"


def _state(s, d):
    return labelled(s, d, basic())[0]


def _shifted(s, d, how: str):
    """Tokens with the count of their word under the next topic, absent pairs kept or not."""
    st = _state(s, d)
    cw = tp.word_topic_counts(st).select(F.col("word").alias("w"), F.col("topic").alias("k"), "cnt")
    hint = cw.hint("merge") if how == "merge" else cw
    return st.join(hint, (F.col("word") == F.col("w")) & (F.col("k") == (F.col("z") + 1) % K), "inner" if how == "merge" else "left")


_NEXT = f"JOIN cw ON cw.word = st.word AND cw.z = (st.z + 1) % {K}"
query("join_encode", f"WITH {TOKENS}, v AS (SELECT term, (row_number() OVER (ORDER BY count(*) DESC, term) - 1)::INT AS word FROM tok GROUP BY term) SELECT doc, pos, word FROM tok JOIN v USING (term) WHERE word < 1000")(
    lambda s, d: c.encode(tokens(s, d), c.build_vocab(tokens(s, d), 1, 1000))
)
query("join_sortmerge_counts", f"WITH {ST0}, {_CW} SELECT doc, pos, cw.c AS cnt FROM st {_NEXT}")(lambda s, d: _shifted(s, d, "merge").select("doc", "pos", "cnt"))
query("join_left_counts", f"WITH {ST0}, {_CW} SELECT doc, pos, coalesce(cw.c, 0) AS cnt FROM st LEFT {_NEXT}")(
    lambda s, d: _shifted(s, d, "left").select("doc", "pos", F.coalesce("cnt", F.lit(0)).alias("cnt"))
)
query("null_safe_counts", f"WITH {ST0}, {_CW} SELECT count(*) FILTER (cw.c IS NULL) AS absent, sum(coalesce(cw.c, 0))::BIGINT AS total FROM st LEFT {_NEXT}")(
    lambda s, d: _shifted(s, d, "left").agg(F.count_if(F.col("cnt").eqNullSafe(F.lit(None))).alias("absent"), F.sum(F.coalesce("cnt", F.lit(0))).alias("total"))
)
query("join_broadcast_totals", f"WITH {ST0}, ck AS (SELECT z, count(*) AS total FROM st GROUP BY z) SELECT doc, pos, z, total FROM st JOIN ck USING (z)")(
    lambda s, d: (lambda st: st.join(F.broadcast(tp.topic_totals(st).select(F.col("topic").alias("z"), F.col("cnt").alias("total"))), "z").select("doc", "pos", "z", "total"))(_state(s, d))  # K rows
)
query(
    "join_full_model_diff",
    f"""WITH {ST0}, a AS (SELECT word, z, count(*) AS c FROM st WHERE doc % 2 = 0 GROUP BY ALL), b AS (SELECT word, z, count(*) AS c FROM st WHERE doc % 2 = 1 GROUP BY ALL)
    SELECT word, z AS topic, coalesce(b.c, 0) - coalesce(a.c, 0) AS change FROM a FULL JOIN b USING (word, z)""",
)(
    lambda s, d: (
        lambda a, b: a.withColumnRenamed("cnt", "a").join(b.withColumnRenamed("cnt", "b"), ["word", "topic"], "full").select("word", "topic", (F.coalesce("b", F.lit(0)) - F.coalesce("a", F.lit(0))).alias("change"))
    )(*[tp.word_topic_counts(_state(s, d).filter(F.col("doc") % 2 == k)) for k in (0, 1)])
)
query("docs_with_label", "SELECT doc_id, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")(
    lambda s, d: documents(s, d).select("doc_id", "n_chars").join(c.table(s, d, "labels"), "doc_id", "left_semi")
)
query("docs_without_label", "SELECT doc_id, n_chars FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(
    lambda s, d: documents(s, d).select("doc_id", "n_chars").join(c.table(s, d, "labels"), "doc_id", "left_anti")
)
query(
    "cross_topic_grid",
    f"WITH {ST0}, {_CW}, g AS (SELECT word, unnest(range({K}))::INT AS topic FROM (SELECT DISTINCT word FROM st)) SELECT g.word, topic, round(coalesce(c, 0) + {B}::DOUBLE, 6) AS weight FROM g LEFT JOIN cw ON cw.word = g.word AND cw.z = topic",
)(
    lambda s, d: (lambda st: st.select("word").distinct().withColumn("topic", F.explode(F.sequence(F.lit(0), F.lit(K - 1)))).join(tp.word_topic_counts(st), ["word", "topic"], "left")
    .select("word", "topic", F.round(F.coalesce("cnt", F.lit(0)) + F.lit(B), 6).alias("weight")))(_state(s, d))
)


@query(
    "asof_events",
    """WITH o AS (SELECT user_id, event_id, ts, event_type FROM events)
    SELECT p.event_id, (SELECT max(struct_pack(ts := e.ts, id := e.event_id)) FROM o e WHERE e.user_id = p.user_id AND e.event_type <> 'purchase' AND (e.ts < p.ts OR (e.ts = p.ts AND e.event_id < p.event_id))).id AS before
    FROM o p WHERE event_type = 'purchase'""",
)
def asof_events(s, d):
    """The last other event of a user before each purchase: one sorted pass a user, no join."""
    w = part("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    other = F.last(F.when(F.col("event_type") != "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return c.table(s, d, "events").select("event_id", "event_type", other.alias("before")).filter("event_type = 'purchase'").select("event_id", "before")


@query(
    "interval_join",
    "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 hour",
)
def interval_join(s, d):
    """Pairs of a user's events within an hour; the hour's number is part of the key, so a busy user is spread over time."""
    e = c.table(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"))
    hour = F.floor(F.unix_micros("ts") / F.lit(3_600_000_000)).cast("long")
    left = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("t0"), F.explode(F.array(hour, hour + 1)).alias("h"))
    right = e.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("t1"), hour.alias("h"))
    return left.join(right, ["user_id", "h"]).filter((F.col("t1") > F.col("t0")) & (F.col("t1") <= F.col("t0") + F.expr("INTERVAL 1 HOUR"))).select("a", "b")


query(
    "topic_by_region",
    f"""WITH {ST0} SELECT r_name AS region, z AS topic, count(*) AS n FROM st JOIN orders ON o_orderkey = doc JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL""",
)(
    lambda s, d: _state(s, d).join(c.table(s, d, "orders").select(F.col("o_orderkey").alias("doc"), "o_custkey"), "doc")
    .join(c.table(s, d, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("n_nationkey")), "o_custkey")
    .join(c.table(s, d, "nation").select("n_nationkey", F.col("n_regionkey").alias("r_regionkey")), "n_nationkey").join(c.table(s, d, "region").select("r_regionkey", F.col("r_name").alias("region")), "r_regionkey")
    .groupBy("region", F.col("z").alias("topic")).agg(count())
)


@query("lateral_top_words", f"WITH {ST0}, x AS (SELECT z AS topic, word, count(*) AS cnt, row_number() OVER (PARTITION BY z ORDER BY count(*) DESC, word) AS rn FROM st GROUP BY z, word) SELECT topic, word, cnt FROM x WHERE rn <= 3")
def lateral_top_words(s, d):
    counts = tp.word_topic_counts(_state(s, d))
    held = counts.groupBy("topic").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("cnt")).alias("neg"), "word"))), 1, 3).alias("top"))
    return held.select("topic", F.inline("top")).select("topic", "word", (-F.col("neg")).alias("cnt"))


# ---- aggregations -------------------------------------------------------------------------------

_DT = "dt AS (SELECT doc_id AS doc, lang, source, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents)"


def _lang_tokens(s, d):
    return documents(s, d).select(F.col("doc_id").alias("doc"), "lang", "source", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("term"))


query("vocab_by_lang", f"WITH {_DT} SELECT lang, count(DISTINCT term) AS v FROM dt GROUP BY lang")(lambda s, d: _lang_tokens(s, d).groupBy("lang").agg(F.countDistinct("term").alias("v")))
for _op in ("rollup", "cube"):
    query(f"{_op}_lang_source", f"SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY {_op.upper()}(lang, source)")(
        lambda s, d, op=_op: getattr(documents(s, d), op)("lang", "source").agg(count(), F.sum("n_chars").alias("chars"))
    )
query("grouping_sets_topic", f"WITH {ST0} SELECT z AS topic, doc % 4 AS part, grouping(z, doc % 4)::BIGINT AS level, count(*) AS n FROM st GROUP BY GROUPING SETS ((z), (doc % 4), ())")(
    lambda s, d: _state(s, d).withColumn("topic", F.col("z")).withColumn("part", F.col("doc") % 4).groupingSets([["topic"], ["part"], []], "topic", "part").agg(F.grouping_id().alias("level"), count())
    .select("topic", "part", "level", "n")
)
query("pivot_topic_lang", "SELECT source, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'fr') AS fr, count(*) FILTER (lang = 'es') AS es FROM documents GROUP BY source")(
    lambda s, d: documents(s, d).groupBy("source").pivot("lang", ["en", "de", "fr", "es"]).agg(F.count(F.lit(1))).na.fill(0)
)
query("conditional_counts", f"WITH {BASKETS} SELECT doc, count(*) FILTER (word % 10 = 0) AS head, count(*) FILTER (word % 10 <> 0) AS tail FROM tok GROUP BY doc")(
    lambda s, d: c.baskets(s, d).groupBy("doc").agg(F.count_if(F.col("word") % 10 == 0).alias("head"), F.count_if(F.col("word") % 10 != 0).alias("tail"))
)
query("doc_len_percentiles", "SELECT quantile_cont(n_chars::DOUBLE, 0.5) AS p50, quantile_cont(n_chars::DOUBLE, 0.9) AS p90, quantile_cont(n_chars::DOUBLE, 0.99) AS p99 FROM documents")(
    lambda s, d: documents(s, d).agg(*[F.percentile(F.col("n_chars").cast("double"), p).alias(n) for n, p in (("p50", 0.5), ("p90", 0.9), ("p99", 0.99))])
)


@query("approx_percentiles", "SELECT unnest([0.5, 0.9, 0.99]::DOUBLE[]) AS q, true AS within")
def approx_percentiles(s, d):
    """Approximate percentiles of lengths, and whether their ranks are as near as was asked for."""
    sizes = documents(s, d).select("n_chars")
    p = sizes.agg(F.approx_percentile("n_chars", [0.5, 0.9, 0.99], 10_000).alias("p"))
    asked = p.select(F.explode(F.arrays_zip(F.array(*[F.lit(x) for x in (0.5, 0.9, 0.99)]).alias("q"), F.col("p"))).alias("a")).select("a.q", "a.p")
    held = sizes.join(F.broadcast(asked)).groupBy("q").agg(  # three rows
        F.count_if(F.col("n_chars") < F.col("p")).alias("below"), F.count_if(F.col("n_chars") <= F.col("p")).alias("upto"), count()
    )
    slack = F.col("n") / 10_000 + 1
    return held.select("q", ((F.col("below") <= F.col("q") * F.col("n") + slack) & (F.col("upto") >= F.col("q") * F.col("n") - slack)).alias("within"))


_WITHIN = f"WITH {TOKENS} SELECT count(DISTINCT term) AS exact, true AS within FROM tok"


@query("approx_vocab", _WITHIN)
def approx_vocab(s, d):
    """The exact number of terms, and whether the estimate is within five times its standard error."""
    both = tokens(s, d).agg(F.approx_count_distinct("term", 0.02).alias("v"), F.countDistinct("term").alias("exact"))
    return both.select("exact", (F.abs(F.col("v") - F.col("exact")) <= 0.1 * F.col("exact")).alias("within"))


@query("hll_union", _WITHIN)
def hll_union(s, d):
    """As approx_vocab, from the union of one sketch a language."""
    sketches = _lang_tokens(s, d).groupBy("lang").agg(F.hll_sketch_agg("term", 14).alias("sketch"))
    estimate = sketches.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("v"))
    exact = tokens(s, d).agg(F.countDistinct("term").alias("exact"))
    return exact.join(F.broadcast(estimate)).select("exact", (F.abs(F.col("v") - F.col("exact")) <= 0.05 * F.col("exact")).alias("within"))  # a row each


@query("count_min_terms", f"WITH {TOKENS} SELECT (20 + 7 * 8 + 7 * 2000 * 8)::BIGINT AS bytes, count(*) AS tokens FROM tok")
def count_min_terms(s, d):
    """Bytes of a count-min sketch: seven rows of 2 / 0.001 counts, whatever the number of terms."""
    return tokens(s, d).agg(F.length(F.count_min_sketch("term", F.lit(0.001), F.lit(0.99), F.lit(7))).cast("long").alias("bytes"), count("tokens"))


query("collect_doc_words", f"WITH {BASKETS} SELECT doc, array_to_string(list_sort(list(DISTINCT word)), ',') AS words FROM tok GROUP BY doc")(
    lambda s, d: c.baskets(s, d).groupBy("doc").agg(F.array_join(F.transform(F.array_sort(F.collect_set("word")), lambda x: x.cast("string")), ",").alias("words"))
)
query("having_heavy_words", f"WITH {BASKETS} SELECT word, count(*) AS freq FROM tok GROUP BY word HAVING count(*) > 35")(
    lambda s, d: c.baskets(s, d).groupBy("word").agg(count("freq")).filter("freq > 35")
)
query("sort_agg_strings", f"WITH {_DT} SELECT lang, max(term) AS last, min(term) AS first FROM dt GROUP BY lang")(
    lambda s, d: _lang_tokens(s, d).groupBy("lang").agg(F.max("term").alias("last"), F.min("term").alias("first"))
)

# ---- windows ---------------------------------------------------------------------------------------


@query(
    "rank_terms",
    f"""WITH {_DT}, f AS (SELECT lang, term, count(*) AS freq FROM dt GROUP BY ALL HAVING count(*) >= 10)
    SELECT lang, term, freq, (row_number() OVER o)::INT AS rn, (rank() OVER r)::INT AS rk, (dense_rank() OVER r)::INT AS dr, (ntile(4) OVER o)::INT AS nt, round(percent_rank() OVER r, 9) AS pr, round(cume_dist() OVER r, 9) AS cd
    FROM f WINDOW o AS (PARTITION BY lang ORDER BY freq DESC, term), r AS (PARTITION BY lang ORDER BY freq DESC)""",
)
def rank_terms(s, d):
    f = _lang_tokens(s, d).groupBy("lang", "term").agg(count("freq")).filter("freq >= 10")
    o, r = part("lang").orderBy(F.col("freq").desc(), "term"), part("lang").orderBy(F.col("freq").desc())
    return f.select(
        "lang", "term", "freq", F.row_number().over(o).alias("rn"), F.rank().over(r).alias("rk"), F.dense_rank().over(r).alias("dr"), F.ntile(4).over(o).alias("nt"),
        F.round(F.percent_rank().over(r), 9).alias("pr"), F.round(F.cume_dist().over(r), 9).alias("cd"),
    )


_FULL = "ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"
query(
    "first_last_value",
    f"SELECT DISTINCT user_id, first_value(value) OVER w AS first, last_value(value) OVER w AS last, nth_value(value, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id {_FULL})",
)(
    lambda s, d: (lambda w: c.table(s, d, "events").select("user_id", F.first("value").over(w).alias("first"), F.last("value").over(w).alias("last"), F.nth_value("value", 2).over(w).alias("second")).distinct())(
        part("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    )
)
query("moving_avg_events", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS mean FROM events")(
    lambda s, d: c.table(s, d, "events").select("event_id", F.round(F.avg("value").over(part("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)), 6).alias("mean"))
)
query("range_frame_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda s, d: c.table(s, d, "events").select("event_id", F.count(F.lit(1)).over(part("user_id").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-3600, 0)).alias("n"))
)

# ---- sorting, limits, sets -----------------------------------------------------------------------

query("topk_terms", f"WITH {TOKENS} SELECT term, count(*) AS freq FROM tok GROUP BY term ORDER BY freq DESC, term LIMIT 20")(
    lambda s, d: c.term_freqs(tokens(s, d)).orderBy(F.col("freq").desc(), "term").limit(20)
)
query("limit_offset_terms", f"WITH {TOKENS} SELECT term, count(*) AS freq FROM tok GROUP BY term ORDER BY freq DESC, term LIMIT 50 OFFSET 100")(
    lambda s, d: c.term_freqs(tokens(s, d)).orderBy(F.col("freq").desc(), "term").offset(100).limit(50)
)


@query("sort_nulls_last", "SELECT doc_id, (row_number() OVER (ORDER BY quality ASC NULLS LAST, doc_id))::INT AS rn FROM documents LEFT JOIN labels USING (doc_id)")
def sort_nulls_last(s, d):
    both = documents(s, d).select("doc_id").join(c.table(s, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return numbered(both, [F.col("quality").asc_nulls_last(), F.col("doc_id")]).select("doc_id", (F.col("row") + 1).cast("int").alias("rn"))


query("union_corpora", "SELECT 'documents' AS corpus, doc_id AS id, length(text) AS n FROM documents UNION ALL SELECT 'pages', page_id, length(html) FROM pages UNION ALL SELECT 'benchmark', item_id, length(text) FROM benchmark")(
    lambda s, d: (
        lambda f: f("documents", "doc_id", "text").unionByName(f("pages", "page_id", "html")).unionByName(f("benchmark", "item_id", "text"))
    )(lambda name, key, body: c.table(s, d, name).select(F.lit(name).alias("corpus"), F.col(key).alias("id"), F.char_length(body).cast("long").alias("n")))
)
_PT = f"{TOKENS}, {PAGES}"
query("shared_vocab", f"WITH {_PT} SELECT term FROM tok INTERSECT SELECT term FROM ptok")(lambda s, d: tokens(s, d).select("term").intersect(page_tokens(s, d).select("term")))
query("vocab_only_pages", f"WITH {_PT} SELECT term FROM ptok EXCEPT SELECT term FROM tok")(lambda s, d: page_tokens(s, d).select("term").subtract(tokens(s, d).select("term")))
query("except_all_tokens", f"WITH {_PT}, a AS (SELECT term FROM ptok EXCEPT ALL SELECT term FROM tok) SELECT term, count(*) AS n FROM a GROUP BY term")(
    lambda s, d: page_tokens(s, d).select("term").exceptAll(tokens(s, d).select("term")).groupBy("term").agg(count())
)
query("union_distinct_terms", f"WITH {TOKENS}, {CTOK} SELECT term FROM tok UNION SELECT term FROM ctok")(
    lambda s, d: tokens(s, d).select("term").union(c.tokenize(c.join_turns(c.table(s, d, "conversations")), "doc", "text").select("term")).distinct()
)

# ---- scalar functions -----------------------------------------------------------------------------

query(
    "string_functions",
    f"""WITH {TOKENS}, f AS (SELECT DISTINCT term FROM tok WHERE length(term) < 12) SELECT term, upper(term) AS up, substr(term, 2, 3) AS sub, replace(term, 'e', 'E') AS rep, translate(term, 'abc', 'xyz') AS tr,
    length(term) AS len, reverse(term) AS rev, levenshtein(term, 'theing')::INT AS dist, trim('  ' || term || ' ') AS tm, string_split(term, 't')[1] AS head FROM f""",
)(
    lambda s, d: tokens(s, d).filter("length(term) < 12").select("term").distinct().select(
        "term", F.upper("term").alias("up"), F.substring("term", 2, 3).alias("sub"), F.replace("term", F.lit("e"), F.lit("E")).alias("rep"), F.translate("term", "abc", "xyz").alias("tr"),
        F.length("term").cast("long").alias("len"), F.reverse("term").alias("rev"), F.levenshtein(F.col("term"), F.lit("theing")).alias("dist"),
        F.trim(F.concat(F.lit("  "), "term", F.lit(" "))).alias("tm"), F.split("term", "t")[0].alias("head"),
    )
)
query("regex_functions", "SELECT doc_id, len(regexp_extract_all(text, '[A-Z][a-z]+'))::INT AS n, regexp_extract(text, '([a-z]+)ing', 1) AS first, length(regexp_replace(text, '[aeiou]', '', 'g')) AS rest FROM documents")(
    lambda s, d: documents(s, d).select(
        "doc_id", F.regexp_count("text", F.lit("[A-Z][a-z]+")).alias("n"), F.regexp_extract("text", "([a-z]+)ing", 1).alias("first"), F.length(F.regexp_replace("text", "[aeiou]", "")).cast("long").alias("rest")
    )
)
query("date_functions", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, isodow(o_orderdate)::INT AS dow, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days, (o_orderdate::DATE + 10) AS later FROM orders")(
    lambda s, d: c.table(s, d, "orders").withColumn("o", F.to_date("o_orderdate")).select(
        "o_orderkey", F.trunc("o", "month").alias("month"), (F.weekday("o") + 1).alias("dow"), F.date_diff("o", F.lit("1992-01-01").cast("date")).alias("days"), F.date_add("o", 10).alias("later")
    )
)
query("math_functions", f"WITH {TOKENS}, {_FREQ} SELECT term, round(ln(freq), 6) AS l, round(exp(-freq / 100.0::DOUBLE), 6) AS e, round(pow(freq, 0.5::DOUBLE), 6) AS p, floor(freq / 3.0::DOUBLE)::BIGINT AS f, ceil(freq / 3.0::DOUBLE)::BIGINT AS c, abs(freq - 10) AS a, greatest(freq, 5) AS g, freq % 7 AS m FROM f")(
    lambda s, d: c.term_freqs(tokens(s, d)).select(
        "term", F.round(F.log("freq"), 6).alias("l"), F.round(F.exp(-F.col("freq") / F.lit(100.0)), 6).alias("e"), F.round(F.pow("freq", F.lit(0.5)), 6).alias("p"),
        F.floor(F.col("freq") / F.lit(3.0)).cast("long").alias("f"), F.ceil(F.col("freq") / F.lit(3.0)).cast("long").alias("c"), F.abs(F.col("freq") - 10).alias("a"), F.greatest("freq", F.lit(5).cast("long")).alias("g"), (F.col("freq") % 7).alias("m"),
    )
)
query(
    "array_functions",
    f"""WITH {BASKETS}, x AS (SELECT doc, list(word ORDER BY pos) AS w FROM tok GROUP BY doc) SELECT doc, len(w)::INT AS n, len(list_distinct(w))::INT AS u, array_to_string(list_sort(w)[1:3], ',') AS head, list_contains(w, 7) AS seven,
    list_sum(list_transform(w, lambda v: v * 2))::BIGINT AS twice, len(list_filter(w, lambda v: v % 2 = 0))::INT AS even FROM x""",
)(
    lambda s, d: c.baskets(s, d).groupBy("doc").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "word"))), lambda x: x["word"]).alias("w")).select(
        "doc", F.size("w").alias("n"), F.size(F.array_distinct("w")).alias("u"), F.array_join(F.transform(F.slice(F.array_sort("w"), 1, 3), lambda x: x.cast("string")), ",").alias("head"),
        F.array_contains("w", 7).alias("seven"), F.aggregate(F.transform("w", lambda v: v.cast("long") * 2), F.lit(0).cast("long"), lambda a, v: a + v).alias("twice"), F.size(F.filter("w", lambda v: v % 2 == 0)).alias("even"),
    )
)
query("doc_topic_map", f"WITH {ST0} SELECT doc, string_agg(z || '=' || c, ',' ORDER BY z) AS counts FROM (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL) GROUP BY doc")(
    lambda s, d: tp.doc_topic_counts(_state(s, d)).groupBy("doc").agg(F.map_from_entries(F.collect_list(F.struct("topic", "cnt"))).alias("m"))
    .select("doc", F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat_ws("=", e["key"].cast("string"), e["value"].cast("string"))), ",").alias("counts"))
)
query("events_json", "SELECT event_id, props->>'$.k' AS k, event_type || ':' || (props->>'$.k') AS word FROM events")(
    lambda s, d: c.table(s, d, "events").withColumn("k", F.from_json("props", "k string")["k"]).select("event_id", "k", F.concat("event_type", F.lit(":"), "k").alias("word"))
)
query("pages_by_host", "SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY host")(
    lambda s, d: c.table(s, d, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(count())
)
query("hash_functions", f"SELECT doc_id, md5(text) AS m, sha256(text) AS s, {u_sql('subset', 42, 'doc_id')} AS u FROM documents")(
    lambda s, d: documents(s, d).select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"), md5_uniform("subset", 42, "doc_id").alias("u"))
)
query("interval_math", "SELECT event_id, floor((epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id))) / 3600000000.0::DOUBLE)::BIGINT AS hours FROM events")(
    lambda s, d: (lambda e, w: e.select("event_id", F.floor((F.unix_micros("t") - F.lag(F.unix_micros("t")).over(w)) / F.lit(3_600_000_000.0)).cast("long").alias("hours")))(
        c.table(s, d, "events").withColumn("t", F.col("ts").cast("timestamp")), part("user_id").orderBy("t", "event_id")
    )
)
query("embedding_norms", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 5) AS norm FROM embeddings")(
    lambda s, d: c.table(s, d, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))), 5).alias("norm"))
)


@query(
    "embedding_knn",
    """WITH q AS (SELECT vec_id, embedding FROM embeddings WHERE vec_id % 100 = 0), p AS (SELECT q.vec_id AS q, e.vec_id AS near, round(list_cosine_similarity(list_transform(q.embedding, lambda x: x::DOUBLE), list_transform(e.embedding, lambda x: x::DOUBLE)), 6) AS sim
    FROM q JOIN embeddings e ON q.vec_id <> e.vec_id) SELECT q AS vec_id, near, sim, rn::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY sim DESC, near) AS rn FROM p) WHERE rn <= 5""",
)
def embedding_knn(s, d):
    """Exact neighbours of a stated set of queries (every hundredth vector) against all rows, the queries going out in blocks."""
    vectors = c.table(s, d, "embeddings").select("vec_id", "embedding").filter("embedding is not null")
    asked = vectors.filter("vec_id % 100 = 0")
    blocks = max(1, -(-asked.count() // KNN_BLOCK))
    out = None
    for b in range(blocks):
        own = asked.filter(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).collect()  # about KNN_BLOCK vectors
        best = vectors.mapInArrow(_nearest(np.array([r["vec_id"] for r in own], np.int64), np.array([r["embedding"] for r in own], float), 5), "q long, near long, sim double")
        out = best if out is None else out.unionByName(best)
    rank = F.row_number().over(part("q").orderBy(F.col("sim").desc(), "near"))
    return out.withColumn("rank", rank).filter("rank <= 5").select(F.col("q").alias("vec_id"), "near", "sim", "rank")


KNN_BLOCK = 10_000


def _nearest(ids: np.ndarray, queries: np.ndarray, n: int):
    """A scan that keeps each query's n best of a batch by one matrix product; ties by the lower id."""
    import pyarrow as pa

    unit = queries / np.maximum(np.linalg.norm(queries, axis=1, keepdims=True), 1e-300) if len(queries) else queries

    def scan(batches):
        for batch in batches:
            near = batch.column(0).to_numpy()
            rows = np.asarray(batch.column(1).flatten(), float).reshape(len(near), -1)
            found: list[tuple[np.ndarray, ...]] = []
            for a in range(0, len(near) if len(ids) else 0, 1000):
                block = rows[a : a + 1000]
                sim = np.round(block @ unit.T / np.maximum(np.linalg.norm(block, axis=1), 1e-300)[:, None], 6)
                sim[near[a : a + 1000][:, None] == ids[None, :]] = -np.inf
                least = np.partition(sim, -min(n, len(sim)), axis=0)[-min(n, len(sim))]
                r, q = np.nonzero((sim >= least) & (sim > -np.inf))
                found.append((ids[q], near[a + r], sim[r, q]))
            if found:
                q, e, sim = (np.concatenate(x) for x in zip(*found, strict=True))
                order = np.lexsort((e, -sim, q))
                q, e, sim = q[order], e[order], sim[order]
                first = np.flatnonzero(np.append(True, q[1:] != q[:-1])) if len(q) else np.empty(0, np.int64)
                place = np.arange(len(q)) - np.repeat(first, np.diff(np.append(first, len(q))))
                keep = place < n
                yield pa.RecordBatch.from_arrays([pa.array(x[keep]) for x in (q, e, sim)], ["q", "near", "sim"])

    return scan


query("dedup_exact", "SELECT doc_id FROM (SELECT doc_id, row_number() OVER (PARTITION BY md5(text) ORDER BY doc_id) AS rn FROM documents) WHERE rn = 1")(
    lambda s, d: documents(s, d).groupBy(F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id")).select("doc_id")
)

# ---- user-defined functions ------------------------------------------------------------------------

query("udf_ln_gamma", f"WITH {TOKENS}, {_FREQ} SELECT term, round(lgamma(freq + 0.01::DOUBLE), 6) AS lg FROM f")(
    lambda s, d: c.term_freqs(tokens(s, d)).select("term", F.round(ln_gamma(F.col("freq") + F.lit(0.01)), 6).alias("lg"))
)


@query("udaf_entropy", f"WITH {ST0} SELECT doc, round(-sum(c / n * ln(c / n)), 6) AS entropy FROM (SELECT doc, c::DOUBLE AS c, sum(c) OVER (PARTITION BY doc)::DOUBLE AS n FROM (SELECT doc, z, count(*) AS c FROM st GROUP BY ALL)) GROUP BY doc")
def udaf_entropy(s, d):
    import pandas as pd

    def entropy(counts: pd.Series) -> float:
        import numpy as np

        p = counts.to_numpy(float) / counts.sum()
        return float(-(p * np.log(p)).sum())

    entropy.__annotations__ = {"counts": pd.Series, "return": float}
    return tp.doc_topic_counts(_state(s, d)).groupBy("doc").agg(F.round(F.pandas_udf(entropy, "double")("cnt"), 6).alias("entropy"))


@query("udtf_tokens", "SELECT item_id, unnest(range(len(x)))::INT AS pos, unnest(x) AS term FROM (SELECT item_id, regexp_extract_all(lower(text), '[a-z]+') AS x FROM benchmark)")
def udtf_tokens(s, d):
    """A table function (text, pattern) -> (pos, term), called from SQL."""
    register_functions(s)
    c.table(s, d, "benchmark").createOrReplaceTempView("benchmark_items")
    return s.sql("SELECT item_id, t.pos, t.term FROM benchmark_items, LATERAL tokens_of(lower(text), '[a-z]+') t")


def register_functions(s) -> None:
    """ln_gamma and tokens_of for SQL."""

    class TokensOf:
        def eval(self, text: str, pattern: str):
            import re

            for i, m in enumerate(re.finditer(pattern, text or "")):
                yield i, m[0]

    s.udf.register("ln_gamma", ln_gamma)
    s.udtf.register("tokens_of", F.udtf(TokensOf, returnType="pos int, term string"))


@query("cogroup_models", f"WITH {ST0} SELECT z AS topic, count(*) FILTER (doc % 2 = 0) AS a, count(*) FILTER (doc % 2 = 1) AS b FROM st GROUP BY z")
def cogroup_models(s, d):
    """Two models' totals merged topic by topic in a co-grouped visit."""
    import pandas as pd

    st = _state(s, d)
    halves = [st.filter(F.col("doc") % 2 == k).select("z") for k in (0, 1)]

    def merge(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        z = (left if len(left) else right)["z"].iloc[0]
        return pd.DataFrame({"topic": [z], "a": [len(left)], "b": [len(right)]})

    return halves[0].groupBy("z").cogroup(halves[1].groupBy("z")).applyInPandas(merge, "topic int, a long, b long")


def tables(s, d) -> dict[str, DataFrame]:
    return {n: c.table(s, d, n) for n in TABLES}

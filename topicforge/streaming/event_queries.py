"""Streams of events: windows, sessions, duplicates, late rows, joins, fold-in.  Each query runs its stream over the files to the end."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.functions.draws import mix64_uniform
from topicforge.model import train
from topicforge.params import EngineOptions, LdaParams
from topicforge.plans.lineage import cut, remove, shared_folder
from topicforge.samplers import two_phase as tp
from topicforge.sources import corpus as c

QUERIES: dict = {}
SQL: dict = {}
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def event_stream(spark, sf_dir: str) -> DataFrame:
    """The events as a stream of files, event time as a timestamp of the session's zone."""
    path = f"{sf_dir}/events.parquet"
    kind = dict(spark.read.parquet(path).dtypes)["ts"]
    stream = spark.readStream.schema(EVENTS if kind == "timestamp_ntz" else EVENTS.replace("timestamp_ntz", "timestamp"))
    # a file stream reads folders; a table of one file is matched by name
    return stream.option("pathGlobFilter", "*.parquet").parquet(_folder_of(spark, path)).withColumn("ts", F.col("ts").cast("timestamp"))


def _folder_of(spark, path: str) -> str:
    """`path` itself if it is a folder, else a folder of the shared one with its rows."""
    files = spark.read.parquet(path).inputFiles()
    if any(f.rstrip("/").endswith(path.split("://")[-1].lstrip("/")) for f in files):
        out = f"{shared_folder(spark)}/events-{uuid.uuid4().hex}"
        spark.read.parquet(path).write.parquet(out)
        return out
    return path


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """What a stream has put out once all files are read: a table in the shared folder.

    In complete mode every batch writes the whole result and replaces the one before it.
    """
    spark = stream.sparkSession
    where = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    last: list[str] = []
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", f"{where}/out").outputMode("append")
    else:

        def replace(batch: DataFrame, number: int) -> None:
            path = f"{where}/out-{number}"
            batch.write.mode("overwrite").parquet(path)
            if last and last[-1] != path:
                remove(spark, last[-1])
            last.append(path)

        writer = stream.writeStream.foreachBatch(replace).outputMode(mode)
    writer.option("checkpointLocation", f"{where}/at").trigger(availableNow=True).start().awaitTermination()
    if mode == "append":
        return spark.read.schema(stream.schema).parquet(f"{where}/out")
    return spark.read.schema(stream.schema).parquet(last[-1]) if last else spark.createDataFrame([], stream.schema)


@query("tumbling_events", "SELECT time_bucket(INTERVAL 1 day, ts) AS day, event_type, count(*) AS n, round(sum(value), 6) AS total FROM events GROUP BY ALL")
def tumbling_events(s, d):
    days = event_stream(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w"), "event_type")
    out = days.agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return drained(out.select(F.col("w.start").cast("timestamp_ntz").alias("day"), "event_type", "n", "total"), "complete").withColumn("total", F.round("total", 6))


@query(
    "sliding_events",
    "SELECT h AS start, count(*) AS n FROM (SELECT unnest(generate_series(time_bucket(INTERVAL 1 hour, ts) - INTERVAL 5 hour, time_bucket(INTERVAL 1 hour, ts), INTERVAL 1 hour)) AS h FROM events) GROUP BY h",
)
def sliding_events(s, d):
    out = event_stream(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


_SESSIONS = """WITH x AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 1 hour THEN 0 ELSE 1 END AS opens FROM events),
y AS (SELECT user_id, ts, sum(opens) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM x)
SELECT user_id, min(ts) AS start, count(*) AS n FROM y GROUP BY user_id, nth"""


@query("session_events", _SESSIONS)
def session_events(s, d):
    out = event_stream(s, d).withWatermark("ts", "1 day").groupBy("user_id", F.session_window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(out.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


@query("stream_dedup", "SELECT DISTINCT event_id, user_id, event_type FROM events")
def stream_dedup(s, d):
    events = event_stream(s, d).withWatermark("ts", "365 days")
    return drained(events.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id", "event_type"), "append")


@query("stream_stream_join")
def stream_stream_join(s, d):
    """Clicks and the purchases of the same user within an hour after them."""
    events = event_stream(s, d)
    kind = lambda k, p: events.filter(F.col("event_type") == k).select(F.col("user_id").alias(f"{p}user"), F.col("ts").alias(f"{p}ts"), F.col("event_id").alias(f"{p}id"))
    clicks, buys = kind("click", "c_").withWatermark("c_ts", "2 hours"), kind("purchase", "p_").withWatermark("p_ts", "2 hours")
    both = clicks.join(buys, F.expr("c_user = p_user AND p_ts >= c_ts AND p_ts <= c_ts + INTERVAL 1 HOUR"))
    return drained(both.select(F.col("c_user").alias("user_id"), F.col("c_id").alias("click"), F.col("p_id").alias("purchase")), "append")


SQL["stream_stream_join"] = """SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id
WHERE a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 hour"""


@query("foreach_batch_totals", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def foreach_batch_totals(s, d):
    """Counts by type kept up batch by batch; a batch that is run again replaces its own part."""
    folder = f"{shared_folder(s)}/totals-{uuid.uuid4().hex}"

    def add(batch: DataFrame, number: int) -> None:
        batch.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{folder}/parts/batch={number}")

    event_stream(s, d).writeStream.foreachBatch(add).option("checkpointLocation", f"{folder}/at").trigger(availableNow=True).start().awaitTermination()
    return s.read.parquet(f"{folder}/parts").groupBy("event_type").agg(F.sum("n").alias("n"))


def event_term():
    return F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))


def topics_of_terms(s, model, terms: DataFrame) -> DataFrame:
    """(term, phi): the probability of a term in each topic of a model of event words."""
    k = model.params.k
    base = [model.params.beta / (n + model.v * model.params.beta) for n in tp.totals_vector(model.state, k)]
    probs = model.topic_words().groupBy("word").agg(F.map_from_entries(F.collect_list(F.struct("topic", "prob"))).alias("m"))
    phi = F.array(*[F.coalesce(F.try_element_at("m", F.lit(t)), F.lit(b)) for t, b in enumerate(base)])
    return terms.join(probs, "word").select("term", phi.alias("phi"))


def folding(params: LdaParams):
    """A stateful operator: each new event of a user draws its topic from (the user's counts so far + alpha) * phi."""
    alpha = np.array(params.alpha_vector)

    def fold(key, frames, state):
        counts = np.array(state.get[0], float) if state.exists else np.zeros(params.k)
        for pdf in frames:
            pdf = pdf.sort_values("event_id")
            ids = pdf["event_id"].to_numpy()
            u = mix64_uniform("gibbs", params.seed, 1, np.full(len(ids), key[0]), ids, 0)
            z = np.empty(len(ids), np.int32)
            for n, phi in enumerate(pdf["phi"]):
                upto = np.cumsum((counts + alpha) * np.asarray(phi))
                z[n] = min(int(np.searchsorted(upto, u[n] * upto[-1], side="right")), params.k - 1)
                counts[z[n]] += 1
            yield pd.DataFrame({"user_id": np.full(len(ids), key[0]), "event_id": ids, "topic": z})
        state.update((counts.astype(np.int64).tolist(),))

    return fold


@query("stream_fold_in")
def stream_fold_in(s, d):
    """Events folded as they come into a model of event words trained before: a topic each, by the user's running counts, which are the stream's state."""
    params = LdaParams(k=8, iterations=3)
    events = c.table(s, d, "events").select(F.col("user_id").alias("doc"), F.col("event_id").alias("pos"), event_term().alias("term"))
    vocab = cut(c.build_vocab(events))
    model = train(cut(c.index_positions(c.encode(events, vocab))), params, EngineOptions(strategy="kernel", trace_every=100))
    phi = cut(topics_of_terms(s, model, vocab.select("term", "word")))
    coming = event_stream(s, d).withColumn("term", event_term()).join(phi, "term").select("user_id", "event_id", "phi")
    out = coming.groupBy("user_id").applyInPandasWithState(folding(params), "user_id long, event_id long, topic int", "counts array<long>", "append", "NoTimeout")
    return drained(out, "append")


@query("stream_late_rows")
def stream_late_rows(s, d):
    """Rows that come after the watermark has passed them: the second half of the rows arrives first, an hour is waited for."""
    ordered = s.read.parquet(f"{d}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    mid = ordered.agg(F.percentile_approx(F.col("ts").cast("double"), 0.5)).first()[0]
    folder = f"{shared_folder(s)}/late-{uuid.uuid4().hex}"
    late = F.col("ts").cast("double") < mid
    ordered.filter(~late).coalesce(1).write.parquet(f"{folder}/in/n=1")
    stream = s.readStream.schema(ordered.schema).parquet(f"{folder}/in/*").withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    dropped = 0
    for part in (None, late):
        if part is not None:
            ordered.filter(part).coalesce(1).write.parquet(f"{folder}/in/n=2")
        run = stream.writeStream.format("noop").outputMode("append").option("checkpointLocation", f"{folder}/at").trigger(availableNow=True).start()
        run.awaitTermination()
        dropped += sum(o.numRowsDroppedByWatermark for p in run.recentProgress for o in p.stateOperators)
    total = ordered.filter(late).count()
    return s.createDataFrame([(total, dropped)], "late long, dropped long")

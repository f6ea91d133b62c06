"""Mixing sources to target weights by nested hash-threshold histograms, in DataFrame expressions only.

Every source has a budget of tokens.  A document is taken whole floor(budget /
source tokens) times; what is left of the budget is met by taking once more the
documents whose hash lies below a threshold.  The threshold is found without a
sort of documents: sum tokens by source and by the leading bits of the hash,
find the bucket in which the budget ends, and split only that bucket by the next
bits, level by level.  Only sums by source and bucket are ever shuffled.

Defined results: a null text has size 0; null sources form one source, after
all others; documents of size 0 take 0; a mix of size 0 has targets of 0;
rows without id go by their texts; repeated rows have the same hash and are taken
alike; an empty table gives an empty table; further columns are kept by `apply_mix` and ignored otherwise.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from topicforge.plans.lineage import cut

LEVELS = 3
BITS = 12
#: A table of sources of at most so many rows is broadcast; a larger one is joined with the documents' side salted.
BROADCAST_SOURCES = 100_000
SALTS = 32


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def doc_hash(doc_id: Column, text: Column) -> Column:
    """36 leading bits of MD5 of the id, or where there is none of the text, so that other engines can follow the draw."""
    digits = LEVELS * BITS // 4
    key = F.when(doc_id.isNotNull(), doc_id.cast("string")).otherwise(F.md5(F.coalesce(text.cast("string"), F.lit("")).cast("binary")))
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit("mix"), key)), 1, digits), 16, 10).cast("long")


def source_targets(totals: DataFrame, max_repeat: float = 3.0, cycle: int = 3) -> DataFrame:
    """Adds `target` to (source, source_size): weights 1..cycle in order of source, null last; water is filled up to max_repeat.

    A source that its share would lift above max_repeat times its size stops
    there and the rest share the excess by weight, which has one fixed point:
    min(cap, level * weight).  The level follows from cumulative sums in order
    of cap / weight, over one row a source.
    """
    everywhere = Window.partitionBy(F.lit(0))
    by_code = everywhere.orderBy(F.col("source").asc_nulls_last())
    ranked = totals.withColumn("weight", ((F.row_number().over(by_code) - 1) % cycle + 1).cast("long"))
    ranked = ranked.withColumn("cap", F.col("source_size") * F.lit(max_repeat))
    by_ratio = everywhere.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    level = (
        (F.sum("source_size").over(everywhere) - F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        / (F.sum("weight").over(everywhere) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
    )
    leveled = ranked.withColumn("level", level)
    # the level is that of the first source in this order which stays below its cap
    free = F.min(F.when(F.col("cap") >= F.col("level") * F.col("weight"), F.struct(F.col("cap") / F.col("weight"), F.col("level")))).over(everywhere)
    return leveled.withColumn("target", F.least(F.col("cap"), F.coalesce(free["level"], F.lit(0.0)) * F.col("weight"))).select(
        "source", "source_size", "target"
    )


def _attach(docs: DataFrame, sources: DataFrame, names: list[str], small: bool) -> DataFrame:
    """docs with columns of their source, null equal to null.  A source may hold any share of the documents."""
    flag = lambda df: df.withColumn("_none", F.col("source").isNull()).withColumn("_key", F.coalesce("source", F.lit("")))
    right = flag(sources).select("_none", "_key", *names)
    if small:
        return flag(docs).join(F.broadcast(right), ["_none", "_key"], "left").drop("_none", "_key")
    right = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    left = flag(docs).withColumn("_salt", F.pmod(F.col("hash"), F.lit(SALTS)).cast("int"))
    return left.join(right, ["_none", "_key", "_salt"], "left").drop("_none", "_key", "_salt")


def sized(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    return docs.select(
        F.col(doc_id).alias("doc_id"),
        F.col(source).cast("string").alias("source"),
        word_count(F.col(text)).alias("size"),
        doc_hash(F.col(doc_id), F.col(text)).alias("hash"),
    )


def thresholds(sizes: DataFrame, sources: DataFrame, small: bool) -> DataFrame:
    """Adds to each source the hash below which a document is taken once more.

    Level by level: `low` is the first hash not yet known to be inside, `spent`
    the tokens below it.  The next level only reads the bucket at `low`.
    """
    copies = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    state = sources.withColumn("copies", copies).withColumn("rest", F.col("target") - F.col("copies") * F.col("source_size"))
    state = state.withColumn("low", F.lit(0).cast("long")).withColumn("spent", F.lit(0).cast("long"))
    for level in range(LEVELS):
        width = 1 << (BITS * (LEVELS - 1 - level))
        inside = _attach(sizes, state, ["low"], small).filter((F.col("hash") >= F.col("low")) & (F.col("hash") < F.col("low") + F.lit(width << BITS)))
        bucket = F.floor((F.col("hash") - F.col("low")) / F.lit(width)).cast("long")
        histogram = inside.groupBy("source", bucket.alias("bucket")).agg(F.sum("size").alias("tokens"))
        running = F.sum("tokens").over(Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
        upto = _attach(histogram.withColumn("hash", F.col("bucket")).withColumn("upto", running), state, ["rest", "spent"], small)
        whole = upto.filter(F.col("spent") + F.col("upto") <= F.col("rest")).groupBy("source").agg(
            F.max("upto").alias("taken_here"), F.max("bucket").alias("last")
        )
        # empty buckets in between hold nothing: the next level starts at the first bucket that doesn't fit
        first = upto.filter(F.col("spent") + F.col("upto") > F.col("rest")).groupBy("source").agg(F.min("bucket").alias("boundary"))
        state = _attach(state.withColumn("hash", F.lit(0)), whole, ["taken_here", "last"], small).drop("hash")
        state = _attach(state.withColumn("hash", F.lit(0)), first, ["boundary"], small).drop("hash")
        state = state.withColumn("low", F.col("low") + F.coalesce(F.col("boundary"), F.lit(1 << BITS)) * F.lit(width))
        state = state.withColumn("spent", F.col("spent") + F.coalesce(F.col("taken_here"), F.lit(0))).drop("taken_here", "last", "boundary")
        state = cut(state)
    return state.select("source", "source_size", "target", "copies", F.col("low").alias("threshold"))


def _plan(sizes: DataFrame) -> tuple[DataFrame, bool]:
    totals = cut(sizes.groupBy("source").agg(F.sum("size").alias("source_size")))
    small = totals.count() <= BROADCAST_SOURCES
    return thresholds(sizes, cut(source_targets(totals)), small), small


def mix_sources(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """doc_id, source, size, source_size, target, copies (times the document is taken), taken (words taken)."""
    sizes = cut(sized(docs, doc_id, text, source))
    plan, small = _plan(sizes)
    out = _attach(sizes, plan, ["source_size", "target", "copies", "threshold"], small)
    times = (F.col("copies") + (F.col("hash") < F.col("threshold")).cast("long")).alias("copies")
    return out.select("doc_id", "source", "size", "source_size", "target", times).withColumn("taken", F.col("size") * F.col("copies"))


def apply_mix(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """docs, each row as many times as the mix takes it; rows of size 0 are not taken."""
    plan, small = _plan(cut(sized(docs, doc_id, text, source)))
    names = docs.columns
    keyed = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in names]).alias("_row"),
        F.col(source).cast("string").alias("source"),
        word_count(F.col(text)).alias("_size"),
        doc_hash(F.col(doc_id), F.col(text)).alias("hash"),
    )
    out = _attach(keyed, plan, ["copies", "threshold"], small)
    times = (F.col("copies") + (F.col("hash") < F.col("threshold")).cast("long")).cast("int")
    out = out.filter((F.col("_size") > 0) & (times > 0)).withColumn("_copy", F.explode(F.sequence(F.lit(1), times)))
    return out.select(*[F.col("_row").getField(c).alias(c) for c in names])


SQL = """
WITH sized AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
         ('0x' || substr(md5('mix|' || coalesce(doc_id::VARCHAR, md5(coalesce(text, '')))), 1, 9))::BIGINT AS h
  FROM documents),
totals AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS w, source_size * 3.0::DOUBLE AS cap FROM totals),
leveled AS (
  SELECT *, ((SELECT sum(source_size)::DOUBLE FROM totals) - coalesce(sum(cap) OVER b, 0)::DOUBLE)
            / ((SELECT sum(w)::DOUBLE FROM ranked) - coalesce(sum(w) OVER b, 0)::DOUBLE) AS lvl
  FROM ranked WINDOW b AS (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
picked AS (SELECT lvl AS water FROM leveled WHERE cap >= lvl * w ORDER BY cap / w, lvl LIMIT 1),
plan AS (SELECT source, source_size, least(cap, water * w)::DOUBLE AS target FROM leveled, picked),
joined AS (
  SELECT s.doc_id, s.source, s.size, s.h, p.source_size, p.target,
         CASE WHEN p.source_size > 0 THEN floor(p.target / p.source_size)::BIGINT ELSE 0 END AS copies
  FROM sized s JOIN plan p ON s.source IS NOT DISTINCT FROM p.source),
ordered AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM joined)
SELECT doc_id, size, source_size, target, (size * (copies + CASE WHEN upto <= target - copies * source_size THEN 1 ELSE 0 END))::BIGINT AS taken
FROM ordered
"""

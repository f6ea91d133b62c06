"""Near-duplicates by SimHash with a multi-index of Hamming balls.

A document's fingerprint is the bitwise majority of the XXH64 values of its
three-word shingles, repeats included.  Equal fingerprints fold into one row
first, so groups of exact copies, however large, cost nothing later.  Then a
fingerprint is cut into two segments of 32 bits.  Two fingerprints that differ
in at most 3 bits differ in at most 1 bit of one segment: each enumerates the
ball of radius 1 around its segments, fetches the table's entries with these
values, and the whole distance is verified.  Of two values that differ in one
bit, the one that lacks the bit does the probing, which halves the probes.

A table entry with over `HOT` fingerprints is read by its remainder as well: at
most 3 differing bits leave one of the other segment's four bytes equal, so its
rows are spread over 4 x 256 finer entries, exactly.

Defined results: a null text or one without words has fingerprint 0, which links
like any other; fewer than three words are one shingle; repeated rows each give
a row; an empty table gives an empty table; further columns are ignored.  A null
doc_id joins the component of an id with the same fingerprint; fingerprints that
only null ids have form components of their own, named null.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.llm.bytesvec import tidy
from topicforge.plans.components import connected_components
from topicforge.plans.lineage import cut

SHINGLE = 3
RADIUS = 3
SEED = 42
HALF = 32
HOT = 2_000


def fingerprint(text: str | None, size: int = SHINGLE) -> int:
    """The unsigned 64-bit SimHash of one text."""
    words = (text or "").encode("utf-8", "replace").lower().split()  # bytes: A-Z and ASCII white space only
    if not words:
        return 0
    flat = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) < size:
        hashes = [digest(flat, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
        starts = [0, *(ends[:-1] + 1).tolist()]
        hashes = [digest(flat[i:j], SEED) for i, j in zip(starts, ends[size - 1 :].tolist(), strict=False)]
    bits = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 1 << 16):
        block = np.array(hashes[k : k + (1 << 16)], np.uint64)
        bits += np.unpackbits(block.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * bits > len(hashes), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", size: int = SHINGLE) -> DataFrame:
    """doc_id, fp (the fingerprint as a signed long)."""

    @tidy
    def hashed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            values = np.array([fingerprint(t if isinstance(t, str) else None, size) for t in pdf["text"]], np.uint64).view(np.int64)
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "fp": values})

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInPandas(hashed, "doc_id long, fp long")


def _segment(number: int, fp: str = "fp"):
    """The key of a table entry: which segment, and its 32 bits."""
    value = F.shiftrightunsigned(F.col(fp), HALF * number).bitwiseAND(F.lit((1 << HALF) - 1))
    return value.bitwiseOR(F.lit(number << HALF))


def hamming_links(distinct_fp: DataFrame) -> DataFrame:
    """(fp, near): all pairs of different fingerprints at a distance of at most 3, once each or twice."""
    table = distinct_fp.select("fp", F.explode(F.array(_segment(0), _segment(1))).alias("entry"))
    bit = F.transform(F.sequence(F.lit(0), F.lit(HALF - 1)), lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i))
    # the ball: the value itself, and the value with one more bit set
    lacking = F.filter(bit, lambda b: F.col("entry").bitwiseAND(b) == 0)
    ball = F.concat(F.array(F.col("entry")), F.transform(lacking, lambda b: F.col("entry").bitwiseOR(b)))
    hot = cut(table.groupBy("entry").count().filter(F.col("count") > HOT).select("entry"))
    if hot.isEmpty():
        return _verified(table.select(F.col("fp").alias("near"), F.explode(ball).alias("entry")), table, ["entry"])
    cold = table.join(hot, "entry", "left_anti")
    probes = table.select(F.col("fp").alias("near"), F.explode(ball).alias("entry"))
    plain = _verified(probes.join(hot, "entry", "left_anti"), cold, ["entry"])
    finer = [_fine(df.join(hot, "entry", "left_semi"), fp) for df, fp in ((probes, "near"), (table, "fp"))]
    return plain.unionByName(_verified(*finer, ["entry", "part"]))


def _fine(rows: DataFrame, fp: str) -> DataFrame:
    """Each row with the four (place, byte) parts of the segment that its entry does not fix."""
    other = F.when(F.col("entry") >= (1 << HALF), F.col(fp)).otherwise(F.shiftrightunsigned(F.col(fp), HALF))
    byte = lambda i: F.call_function("shiftrightunsigned", other, i * 8).bitwiseAND(F.lit(255))
    parts = F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: byte(i).bitwiseOR(F.call_function("shiftleft", i.cast("long"), F.lit(40))))
    return rows.withColumn("part", F.explode(parts))


def _verified(probes: DataFrame, table: DataFrame, keys: list[str]) -> DataFrame:
    near = F.bit_count(F.col("fp").bitwiseXOR(F.col("near")))
    pairs = probes.join(table.hint("shuffle_hash"), keys).filter((near <= RADIUS) & (F.col("fp") != F.col("near")))
    return pairs.select("fp", "near")


def near_duplicate_groups(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: the least doc_id that links reach."""
    marked = cut(fingerprints(docs, doc_id, text))
    classes = cut(marked.groupBy("fp").agg(F.min("doc_id").alias("first")))
    links = cut(hamming_links(classes.select("fp")))
    # a class goes by its fingerprint here and by its least id in what follows
    named = links.join(classes, "fp").select("near", F.col("first").alias("a")).join(classes.withColumnRenamed("fp", "near"), "near")
    roots = connected_components(named.select("a", F.col("first").alias("b")))
    of_class = cut(
        classes.join(roots, classes["first"] == roots["node"], "left").select("fp", F.coalesce("root", "first").alias("component_id"))
    )
    # many documents may share a fingerprint: the join reads two checkpoints, so skewed partitions can be split
    joined = marked.join(of_class, "fp")
    return joined.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def _hex_fingerprint(text: str):
    @F.pandas_udf("string")
    def hexed(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            yield pd.Series([f"{fingerprint(t if isinstance(t, str) else None):016x}" for t in texts], dtype=object)

    return hexed(F.col(text))


def keep_first(docs: DataFrame) -> DataFrame:
    """The documents that lead their group, all columns; of rows that repeat a leading doc_id the one with the least text stays.

    Of rows without an id one stays for each fingerprint that no id has.
    """
    names = [f"`{c}`" for c in docs.columns]
    # the columns travel in one struct, so none of them can clash with a name used here
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), F.struct(*names).alias("row"))
    unpack = lambda df: df.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
    groups = near_duplicate_groups(docs).filter(F.col("doc_id").eqNullSafe(F.col("component_id")))
    nameless = F.when(F.col("doc_id").isNull(), F.col("fingerprint")).alias("nameless")
    leaders = cut(groups.groupBy("doc_id", nameless).count())
    named = leaders.filter("doc_id is not null")
    once, often = (named.filter(f).select(F.col("doc_id").alias("lead")) for f in ("count = 1", "count > 1"))
    of = lambda ids: rows.join(ids.hint("shuffle_hash"), F.col("id") == F.col("lead"), "left_semi")
    kept = unpack(of(once))
    if not often.isEmpty():
        least = F.struct(F.col("row").getField("text").cast("string").alias("text"), F.xxhash64("row").alias("hash"))
        kept = kept.unionByName(unpack(of(often).groupBy("id").agg(F.min_by("row", least).alias("row"))))
    own = leaders.filter("doc_id is null").select("nameless")
    if not own.isEmpty():
        marked = rows.filter("id is null").withColumn("body", F.col("row").getField("text").cast("string"))
        marked = marked.select("row", _hex_fingerprint("body").alias("print"))
        alone = marked.join(own.hint("shuffle_hash"), F.col("print") == F.col("nameless"), "left_semi")
        kept = kept.unionByName(unpack(alone.groupBy("print").agg(F.min_by("row", F.xxhash64("row")).alias("row"))))
    return kept

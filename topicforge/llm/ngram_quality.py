"""Quality rules: a hashed n-gram log-likelihood ratio, normalised by length, with a fixed threshold for every document.

Two multinomials over hashed word unigrams and bigrams are estimated: one of the
whole corpus, counted over all documents, and one of trusted documents, those
with a label of quality 1.  A document's verdict is the mean over its n-grams of
log p_trusted - log p_corpus, held against a threshold.

The trusted rows are a bounded sample, `trusted_rows` at most, taken by the hash
of their ids; corpus counts have no bound.

Defined results: a null text has no words; a document without words fails the
base rules; with no trusted document at all every ratio is 0; null or repeated
labels mean nothing more; repeated documents are counted and judged each; an
empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.llm.bytesvec import U64, RangeHash, TextChunk, Words, mix, sums_by_row, text_chunks

BUCKETS = 1 << 14
TRUSTED_ROWS = 20_000
THRESHOLD = -0.2
# The characters that count as symbols.
SYMBOLS = np.zeros(256, bool)
SYMBOLS[[ord(c) for c in "#*$%&|<>"]] = True


def hashed_ngrams(chunk: TextChunk) -> tuple[np.ndarray, np.ndarray]:
    """(row, bucket) of every word and of every two words in a row, A-Z as a-z."""
    words = chunk.words(lower=True)
    h = words.hashes()
    pairs = np.flatnonzero(words.row[1:] == words.row[:-1]) if len(h) else np.empty(0, np.int64)
    two = mix(h[pairs] * U64(0x9E3779B97F4A7C15) + h[pairs + 1]) if len(pairs) else np.empty(0, U64)
    rows = np.concatenate([words.row, words.row[pairs] if len(pairs) else pairs])
    return rows, (np.concatenate([h, two]) % U64(BUCKETS)).astype(np.int64)


def ngram_counts(docs: DataFrame, flag: str, text: str = "text") -> DataFrame:
    """(bucket, corpus, trusted): how often the bucket's n-grams occur in all rows, and in those with `flag`."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, BUCKETS), np.int64)
        for batch in batches:
            chosen = np.asarray(batch.column(1).fill_null(False).to_numpy(zero_copy_only=False), bool)
            for chunk in text_chunks(batch.column(0)):
                rows, buckets = hashed_ngrams(chunk)
                total[0] += np.bincount(buckets, minlength=BUCKETS)
                total[1] += np.bincount(buckets[chosen[chunk.lo + rows]], minlength=BUCKETS)
        used = np.flatnonzero(total[0])
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array(total[0][used]), pa.array(total[1][used])], ["bucket", "corpus", "trusted"])

    parts = docs.select(text, flag).mapInArrow(count, "bucket int, corpus long, trusted long")
    return parts.groupBy("bucket").agg(F.sum("corpus").alias("corpus"), F.sum("trusted").alias("trusted"))


def trusted_ids(labels: DataFrame, most: int = TRUSTED_ROWS) -> DataFrame:
    """At most about `most` ids (1.3 times that for certain) with quality 1, by the hash of the id."""
    good = labels.filter("quality = 1 and doc_id is not null").select("doc_id").distinct()
    n = good.count()
    if n > most:
        good = good.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < F.lit(int((1 << 20) * most / n)))
    return good.limit(int(1.3 * most))  # a guard for the broadcast; the hash keeps the number below it


def log_ratio(counts: DataFrame) -> np.ndarray:
    """log p_trusted - log p_corpus by bucket; the trusted counts are smoothed by the corpus distribution."""
    corpus, trusted = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for r in counts.collect():  # BUCKETS rows at most
        corpus[r["bucket"]], trusted[r["bucket"]] = r["corpus"], r["trusted"]
    if not trusted.sum() or not corpus.sum():
        return np.zeros(BUCKETS)
    p = (corpus + 0.5) / (corpus.sum() + 0.5 * BUCKETS)
    q = (trusted + 0.5 * BUCKETS * p) / (trusted.sum() + 0.5 * BUCKETS)
    return np.log(q) - np.log(p)


def repeated_window_words(words: Words, h: np.ndarray, size: int, rows: int) -> np.ndarray:
    """Words of each row in windows of `size` words that occur twice or more in the row."""
    n = len(h) - size + 1
    if n <= 0:
        return np.zeros(rows, np.int64)
    starts = np.flatnonzero(words.row[size - 1 :] == words.row[:n])
    key = h[starts].copy()
    for k in range(1, size):
        key = mix(key * U64(0x9E3779B97F4A7C15) + h[starts + k])
    key = mix(key + words.row[starts].astype(U64) * U64(0xD6E8FEB86659FD93))
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    twice = np.zeros(len(key), bool)
    twice[order[1:]] |= same
    twice[order[:-1]] |= same
    covered = np.zeros(len(h) + 1, np.int64)
    np.add.at(covered, starts[twice], 1)
    np.add.at(covered, starts[twice] + size, -1)
    inside = np.cumsum(covered[:-1]) > 0
    return np.bincount(words.row[inside], minlength=rows)


def duplicate_lines(chunk: TextChunk, solid: np.ndarray) -> np.ndarray:
    """Lines of each row with a word that equal an earlier line of the row."""
    buf, rows = chunk.buf, len(chunk)
    if not len(buf):
        return np.zeros(rows, np.int64)
    breaks = np.flatnonzero(buf == 10)
    starts = np.unique(np.concatenate([chunk.offsets[:-1][np.diff(chunk.offsets) > 0], breaks + 1]))
    starts = starts[starts < len(buf)]
    row = chunk.row_of(starts)
    ends = np.minimum(np.append(starts[1:], len(buf)), chunk.offsets[row + 1])
    ends = ends - ((ends > starts) & (buf[ends - 1] == 10))
    total = np.zeros(len(buf) + 1, np.int64)
    np.cumsum(solid, out=total[1:])
    live = total[ends] > total[starts]
    starts, ends, row = starts[live], ends[live], row[live]
    key = mix(RangeHash(buf)(starts, ends) + row.astype(U64) * U64(0xD6E8FEB86659FD93))
    order = np.argsort(key, kind="stable")
    again = order[1:][key[order][1:] == key[order][:-1]]
    return np.bincount(row[again], minlength=rows)


VERDICTS = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, ratio double"
)


def judge(docs: DataFrame, weights: np.ndarray, threshold: float = THRESHOLD, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """VERDICTS of every row of docs; no shuffle."""

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for chunk in text_chunks(batch.column(1)):
                rows = len(chunk)
                words = chunk.words()
                h = words.hashes()
                begins = (chunk.buf & 0xC0) != 0x80
                n = words.per_row
                repeat = repeated_window_words(words, h, 3, rows)
                failed = (n < 50) | (100 * repeat > 50 * n)
                at, buckets = hashed_ngrams(chunk)
                grams = np.bincount(at, minlength=rows)
                ratio = np.bincount(at, weights=weights[buckets], minlength=rows) / np.maximum(grams, 1)
                out.append(
                    (n, sums_by_row(begins & words.solid, chunk.offsets), sums_by_row(SYMBOLS[chunk.buf], chunk.offsets), duplicate_lines(chunk, words.solid),
                     repeat, failed, ~failed & (ratio >= threshold), ratio)
                )
            if out:
                columns = [pa.array(np.concatenate(c).astype(t)) for c, t in zip(zip(*out, strict=True), [np.int64] * 5 + [bool] * 2 + [float], strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0), *columns], [c.split()[0] for c in VERDICTS.split(", ")])

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(score, VERDICTS)


def quality_verdicts(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, trusted_rows: int = TRUSTED_ROWS) -> DataFrame:
    """Fits both multinomials, then judges every document."""
    marked = docs.select("doc_id", "text").join(F.broadcast(trusted_ids(labels, trusted_rows).withColumn("trusted", F.lit(True))), "doc_id", "left")
    return judge(docs, log_ratio(ngram_counts(marked, "trusted")), threshold)

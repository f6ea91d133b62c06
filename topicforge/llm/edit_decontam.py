"""Benchmark decontamination: random-walk embeddings turn edit distance into Hamming distance, bit sampling finds candidates, edit distance decides.

Texts are sequences of words (letters and digits, A-Z as a-z).  A walk over a
sequence writes the current word at every step and moves on or stays by a random
bit of (step, word); two sequences that differ by few edits fall back in step
soon, so the written sequences differ in few places.  A key samples some places
of the embedding.  From every word of every document the windows of the size of
an item are embedded and looked up under `repeats` independent walks; each
candidate is verified by the exact edit distance of the item to the best fitting
stretch of the document, `similarity` of the item's words or more.

Sampled places get further apart, and windows that differ from every item at the
first ones are not walked on, which keeps the scan at a few steps a word.  Each
repeat starts its walk at another word of the item, so an edit near one start
spoils one repeat only.  All places of a walk lie within `SPAN` words, however long
the item, so that no walk meets more edits in a longer item.

Recall: items are put into classes of sizes, and a class gets walks until `recall`
of trial copies of its items are found, with two standard errors to spare.  A trial
copy has words replaced, inserted and deleted up to the share `edited`; that is
1 - similarity unless stated, the most edits that still count as a match.

The benchmark is read in blocks of at most `BLOCK_WORDS` words; each block is one
pass, so what is sent to workers has a bound.

Defined results: null and empty texts or items match nothing; items with the same
words are each reported; repeated rows are each reported; a null item_id stays
null; empty tables give an empty table; further columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.llm.bytesvec import U64, RangeHash, TextChunk, mix, text_chunks, tidy

SIMILARITY = 0.8
PLACES = 4
SPAN = 8
TRIALS = 400
TRIAL_WORDS = 200_000
BLOCK_WORDS = 2_000_000
_PART = np.zeros(256, bool)
_PART[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def most_edits(words: int, share: float) -> int:
    return int(share * words + 1e-9)


def edited_copy(item: np.ndarray, edits: int, rng: np.random.Generator) -> np.ndarray:
    """The item after that many edits at different words: each replaced by, preceded by an unknown word, or deleted."""
    out = item.tolist()
    for at in sorted(rng.choice(len(item), edits, replace=False).tolist(), reverse=True):
        out[at : at + 1] = ([0], [0, out[at]], [])[int(rng.integers(3))]
    return np.array(out, np.int32)


def word_hashes(chunk: TextChunk) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, row, byte where it begins) of the words of a chunk."""
    buf = chunk.buf
    low = np.where((buf >= 65) & (buf <= 90), buf | 32, buf).astype(np.uint8)
    part = _PART[buf]
    first = np.zeros(len(buf) + 1, bool)
    first[chunk.offsets] = True
    opens = part.copy()
    opens[1:] &= ~part[:-1] | first[1:-1]
    start = np.flatnonzero(opens)
    shut = part.copy()
    shut[:-1] &= ~part[1:] | first[1:-1]
    end = np.flatnonzero(shut) + 1
    return RangeHash(low)(start, end), chunk.row_of(start) if len(start) else start, start


def fitting_distance(item: np.ndarray, stretch: np.ndarray) -> tuple[int, int]:
    """(edit distance of the item to the best substring of the stretch, where that ends)."""
    row = np.zeros(len(stretch) + 1, np.int64)
    steps = np.arange(len(stretch) + 1)
    for i, w in enumerate(item, 1):
        new = np.minimum(row + 1, np.append(i, row[:-1] + (stretch != w)))
        row = np.minimum.accumulate(new - steps) + steps  # insertions along the row
    end = int(np.argmin(row))
    return int(row[end]), end


class ItemIndex:
    """The items of one block, the walks, and for each the keys of the items that are long enough."""

    def __init__(self, items: list[tuple[int | None, str]], similarity: float, recall: float = 0.95, edited: float | None = None, places: int = PLACES, seed: int = 7):
        texts = pa.array([t for _, t in items], pa.string())
        hashes = [np.empty(0, U64)] * len(items)
        for chunk in text_chunks(texts):
            h, row, _ = word_hashes(chunk)
            for i in range(len(chunk)):
                hashes[chunk.lo + i] = h[row == i] if len(chunk) < 64 else h[np.searchsorted(row, i) : np.searchsorted(row, i + 1)]
        self.ids = [i for i, _ in items]
        self.vocabulary = np.unique(np.concatenate([np.empty(0, U64), *hashes]))
        self.items = [np.searchsorted(self.vocabulary, h).astype(np.int32) + 1 for h in hashes]
        self.similarity = similarity
        self.walks = []
        rng = np.random.default_rng(seed)
        sizes = np.array([len(x) for x in self.items])
        low = 1
        while low <= sizes.max(initial=0):  # classes of sizes, each a window of its own
            high = 2 * low
            members = np.flatnonzero((sizes >= low) & (sizes < high))
            if len(members):
                self._add_walks(members, low, recall, 1 - similarity if edited is None else edited, min(places, low), rng)
            low = high
        # which walks a word may open, as bits, 64 walks a table
        self.openings = [np.zeros(len(self.vocabulary) + 1, U64) for _ in range(-(-len(self.walks) // 64))]
        for number, (_, _, _, allowed, _) in enumerate(self.walks):
            self.openings[number // 64][allowed[0]] |= U64(1 << number % 64)

    def _add_walks(self, members: np.ndarray, size: int, recall: float, edited: float, places: int, rng: np.random.Generator) -> None:
        """Walks from words spread over the items, until trial copies of the items are found often enough."""
        trials = min(TRIALS, max(20, TRIAL_WORDS // (4 * size)))
        of = members[np.arange(max(trials, 1)) * max(1, len(members) // trials) % len(members)]
        copies = [edited_copy(self.items[m], most_edits(len(self.items[m]), edited), rng) for m in of]
        gap = np.zeros(2 * size, np.int32)
        words = np.concatenate([x for copy in copies for x in (copy, gap)])
        begin = np.cumsum([0, *(len(c) + len(gap) for c in copies[:-1])])
        missed, spread, r = np.ones(trials, bool), max(1, size - 1), 0
        need = min(1.0, recall + 2 * math.sqrt(recall * (1 - recall) / trials))
        while not r or 1 - missed.mean() < need:
            self._add_walk(members, size, int(r * 0.6180339887 % 1 * spread), places, rng)
            r += 1
            for m, _, start in self._walked(self.walks[-1], words, np.flatnonzero(self.walks[-1][3][0][words]).astype(np.int32)):
                trial = int(np.searchsorted(begin, start, side="right")) - 1
                missed[trial] &= of[trial] != m

    def _add_walk(self, members: np.ndarray, size: int, offset: int, places: int, rng: np.random.Generator) -> None:
        room = min(SPAN, max(1, size - offset))
        # the first place is the window's first word; the others lie in spans that double.  The walk moves
        # half the steps, so 2 * room steps stay inside.
        edges = np.unique(np.maximum(1, 2 * room * 0.5 ** np.arange(places - 1, -1, -1)).astype(int))
        picks = [0, *(int(rng.integers(a, max(a + 1, min(b, a + 8)))) for a, b in zip(edges[:-1], edges[1:], strict=True))]
        picks[1:2] = [int(rng.integers(2, 4))] if len(picks) > 1 and edges[1] > 3 else picks[1:2]
        bits = rng.integers(0, 2, (picks[-1] + 1, len(self.vocabulary) + 1), dtype=np.uint8)
        keys: dict[tuple, list[int]] = {}
        for m in members:
            item, at, out = self.items[m][offset:], 0, []
            for step in range(picks[-1] + 1):
                w = int(item[at]) if at < len(item) else 0
                if step in picks:
                    out.append(w)
                at += int(bits[step, w])
            keys.setdefault(tuple(out), []).append(int(m))
        # which words an item may have at the first place, and which hashes of the words up to each later place
        allowed = [np.zeros(len(self.vocabulary) + 1, bool)]
        allowed[0][[key[0] for key in keys]] = True
        for k in range(1, len(picks)):
            flags = np.zeros(1 << 16, bool)
            flags[[self._folded(key[: k + 1]) for key in keys]] = True
            allowed.append(flags)
        self.walks.append((offset, picks, bits, allowed, keys))

    @staticmethod
    def _folded(key):
        """16 bits of a sequence of words, or of many at once."""
        h = key[0]
        for w in key[1:]:
            h = (h * 40503 + w) & 0xFFFFFF
        return (h ^ (h >> 8)) & 0xFFFF

    def candidates(self, words: np.ndarray) -> set[tuple[int, int, int]]:
        """(item, first word of its window, first word of the walk): windows whose key under some walk is the item's."""
        found: set[tuple[int, int, int]] = set()
        opening = [table[words] for table in self.openings]
        for number, walk in enumerate(self.walks):
            found.update(self._walked(walk, words, np.flatnonzero(opening[number // 64] & U64(1 << number % 64)).astype(np.int32)))
        return found

    def _walked(self, walk: tuple, words: np.ndarray, start: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """The candidates of one walk that starts at these words."""
        offset, picks, bits, allowed, keys = walk
        n, at, here = len(words), start, words[start]
        got: list[np.ndarray] = [here.astype(np.int64)]
        k = 1
        for step in range(picks[-1] + 1):
            if k < len(picks) and step == picks[k]:
                got.append(here)
                stay = np.flatnonzero(allowed[k][self._folded(got)])
                start, at, here = start[stay], at[stay], here[stay]
                got = [g[stay] for g in got]
                k += 1
            if not len(start) or k == len(picks):
                break
            at = at + bits[step][here]
            here = words[np.minimum(at, n - 1)]
        for s, key in zip(start.tolist(), zip(*[g.tolist() for g in got], strict=True), strict=True):
            for m in keys.get(key, ()):
                yield m, s - offset, s

    def matches(self, chunk: TextChunk) -> list[tuple[int, int, int, int, int]]:
        """(row of the batch, item, distance, first byte and byte behind the words that fit) of the best match of each row and item."""
        h, row, begin = word_hashes(chunk)
        if not len(h) or not len(self.vocabulary):
            return []
        at = np.searchsorted(self.vocabulary, h)
        words = np.where(self.vocabulary[np.minimum(at, len(self.vocabulary) - 1)] == h, at + 1, 0).astype(np.int32)
        first = np.searchsorted(row, np.arange(len(chunk) + 1))
        best: dict[tuple[int, int], tuple[int, int, int]] = {}
        tried: set[tuple[int, int, int]] = set()
        for m, s, start in sorted(self.candidates(words)):
            item = self.items[m]
            most = most_edits(len(item), 1 - self.similarity)
            r = int(row[start])
            group = s // (most + 1)  # windows this near are one try, over all that any of them can fit
            lo, hi = max(int(first[r]), group * (most + 1) - most), min(int(first[r + 1]), group * (most + 1) + len(item) + 2 * most)
            if hi - lo < len(item) - most or (m, r, group) in tried:
                continue
            if s >= first[r] and s + len(item) <= first[r + 1] and np.array_equal(words[s : s + len(item)], item):
                distance, end = 0, s + len(item)
            else:
                tried.add((m, r, group))
                if np.isin(item, words[lo:hi]).sum() < len(item) - most:  # too many words that the stretch lacks
                    continue
                distance, end = fitting_distance(item, words[lo:hi])
                end += lo
            if distance <= most and (distance, end) < best.get((r, m), (1 << 30, 0, 0))[:2]:
                best[r, m] = (distance, end, max(lo, end - len(item)))
        stop = np.append(begin[1:], len(chunk.buf))
        return [(chunk.lo + r, m, d, int(begin[a] - chunk.offsets[r]), int(stop[e - 1] - chunk.offsets[r])) for (r, m), (d, e, a) in sorted(best.items())]


MATCHED = "doc_id long, item_id long, distance int, item_words int, similarity double, first_byte int, end_byte int"


def _blocks(benchmark: DataFrame, item_id: str, text: str) -> list[DataFrame]:
    items = benchmark.select(F.col(item_id).cast("long").alias("item_id"), F.col(text).cast("string").alias("text")).filter("text is not null")
    size = items.agg(F.sum(F.length("text"))).first()[0] or 0
    n = max(1, math.ceil(size / (5 * BLOCK_WORDS)))
    return [items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k) for k in range(n)]


def find_contamination(
    docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY, recall: float = 0.95, edited: float | None = None, doc_id: str = "doc_id", text: str = "text"
) -> DataFrame:
    """MATCHED: one row for each document row and item that occurs in it, at its best place; no shuffle."""
    spark = docs.sparkSession
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    out = None
    for block in _blocks(benchmark, "item_id", "text"):
        index = ItemIndex([(r["item_id"], r["text"]) for r in block.collect()], similarity, recall, edited)
        shared = spark.sparkContext.broadcast(index)

        @tidy
        def scan(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            index = shared.value
            for batch in batches:
                names = batch.column(0).to_pylist()
                found = [
                    (names[r], index.ids[m], d, len(index.items[m]), 1 - d / len(index.items[m]), a, b)
                    for chunk in text_chunks(batch.column(1))
                    for r, m, d, a, b in index.matches(chunk)
                ]
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.float64(), pa.int32(), pa.int32())
                columns = [pa.array([f[k] for f in found], t) for k, t in enumerate(kinds)]
                yield pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in MATCHED.split(", ")])

        part = rows.mapInArrow(scan, MATCHED)
        out = part if out is None else out.unionByName(part)
    return out


def _leak_test(shared):
    @F.pandas_udf("boolean")
    @tidy
    def leaks(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            out = np.zeros(len(texts), bool)
            for first in range(0, len(texts), 512):  # no second copy of a whole batch
                part = pa.array(texts.iloc[first : first + 512], pa.string(), from_pandas=True)
                for chunk in text_chunks(part):
                    out[[first + m[0] for m in shared.value.matches(chunk)]] = True
            yield pd.Series(out)

    return leaks


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY, recall: float = 0.95, edited: float | None = None) -> DataFrame:
    """docs, all columns, without the rows in which an item occurs; each row is judged where it is read."""
    for block in _blocks(benchmark, "item_id", "text"):
        index = ItemIndex([(r["item_id"], r["text"]) for r in block.collect()], similarity, recall, edited)
        shared = docs.sparkSession.sparkContext.broadcast(index)
        docs = docs.filter(~_leak_test(shared)(F.col("text")))
    return docs

"""Language identification by cross-parsing: the language whose labelled text explains a document in the fewest phrases.

A suffix automaton of labelled text is built per language.  A
document is cut greedily into phrases, each the longest match that the automaton
knows; unknown characters are phrases of their own.  The language that needs the
fewest phrases per character wins.  Longer samples have longer phrases: a phrase is
a pointer into its language's sample or a letter, so it weighs log(characters of
the sample + letters), as a share of that of the longest sample.  Unknown characters
weigh 1 in every language, and equally long samples 1 throughout.

Texts are parsed in segments of fixed length, whole to the end, so that thousands
of segments advance together as lanes of array operations; a phrase does not
cross a segment's border.

The automata come from a bounded sample of labelled rows: `chars` a language, or all
that it has, of about `rows` documents, or as many more as that takes, chosen by the
hash of their ids (without an id, of their texts).  Every labelled language and every
letter of the samples takes part.

Defined results: a null text, and one without a letter, is `und` with score 0; if
nothing is labelled, every text is `und`; ties go to the language that comes
first by code point; repeated rows are judged alike; an empty table gives an empty
table; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.llm.bytesvec import tidy

CHARS = 60_000
ROWS = 120
SEGMENT = 256
LANES_CHARS = 1 << 19
DENSE_BYTES = 1 << 25

_NOT_LETTERS = re.compile(r"[\W\d_]+")


def normal(text: str) -> str:
    """Letters in lower case; whatever is between them becomes one space."""
    return _NOT_LETTERS.sub(" ", text.lower())


class SuffixAutomaton:
    """Every substring of a text of symbols from 1 on; state 1 is the root, state 0 says that there is no way on.

    Transitions are a table over the letters of this text, `step[state, letter]`, if that takes at most
    `dense` bytes; else the sorted pairs of state and letter, which grow with the text alone.
    """

    def __init__(self, text: np.ndarray, symbols: int, dense: int = DENSE_BYTES):
        seen = np.unique(text)
        self.letters = len(seen) + 1
        self.local = np.zeros(symbols, np.int32)  # the letter of each symbol; 0: not in this text
        self.local[seen] = np.arange(1, self.letters)
        ways: list[dict[int, int]] = [{}, {}]
        link, length = [0, 0], [0, 0]
        last = 1
        for c in self.local[text].tolist():
            new = len(ways)
            ways.append({})
            link.append(1)
            length.append(length[last] + 1)
            p = last
            while p and c not in ways[p]:
                ways[p][c] = new
                p = link[p]
            if p:
                q = ways[p][c]
                if length[q] == length[p] + 1:
                    link[new] = q
                else:
                    clone = len(ways)
                    ways.append(dict(ways[q]))
                    link.append(link[q])
                    length.append(length[p] + 1)
                    while p and ways[p].get(c) == q:
                        ways[p][c] = clone
                        p = link[p]
                    link[q] = link[new] = clone
            last = new
        pairs = np.array([(s * self.letters + c, to) for s, way in enumerate(ways) for c, to in way.items()], np.int64).reshape(-1, 2)
        self.step = self.pairs = None
        if 4 * len(ways) * self.letters <= dense:
            self.step = np.zeros((len(ways), self.letters), np.int32)
            self.step.reshape(-1)[pairs[:, 0]] = pairs[:, 1]
        else:
            pairs = pairs[np.argsort(pairs[:, 0])]
            self.pairs = pairs[:, 0].copy(), pairs[:, 1].astype(np.int32)

    def _ahead(self, state: np.ndarray | int, c: np.ndarray) -> np.ndarray:
        if self.step is not None:
            return self.step[state, c]
        keys, to = self.pairs
        if not len(keys):
            return np.zeros(len(c), np.int32)
        key = np.asarray(state, np.int64) * self.letters + c
        at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        return np.where(keys[at] == key, to[at], 0).astype(np.int32)

    def unknown(self, lanes: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Number of symbols of each lane that this text lacks."""
        return ((self.local[lanes] == 0) & (np.arange(lanes.shape[0])[:, None] < lengths)).sum(0)

    def phrases(self, lanes: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Number of phrases of each lane; lanes: (position, lane) of symbols, lanes in falling order of length."""
        n = lanes.shape[1]
        count = np.zeros(n, np.int32)
        state = np.ones(n, np.int32)
        live = n
        for row, width in enumerate(np.searchsorted(-lengths, -np.arange(lanes.shape[0]) , side="left")):
            live = int(width)
            if not live:
                break
            c = self.local[lanes[row, :live]]
            ahead = self._ahead(state[:live], c)
            ended = np.flatnonzero(ahead == 0)
            if len(ended) and row:  # the first character opens a phrase and ends none
                count[ended] += 1
                ahead[ended] = self._ahead(1, c[ended])  # state 0, behind an unknown character, has no way on
            state[:live] = ahead
        return count + (lengths > 0)


class CrossParser:
    """The languages' automata over a common alphabet (0: any other character)."""

    def __init__(self, samples: dict[str, str]):
        self.languages = sorted(samples)
        texts = {k: normal(v) for k, v in samples.items()}
        letters = sorted(set().union(*texts.values()))
        self.table = np.zeros(0x110000, np.uint16 if len(letters) < 1 << 16 else np.uint32)
        for i, c in enumerate(letters):
            self.table[ord(c)] = i + 1
        dense = min(DENSE_BYTES, (1 << 28) // max(1, len(texts)))
        self.automata = [SuffixAutomaton(self._codes(texts[k]), len(letters) + 1, dense) for k in self.languages]
        bits = [math.log(len(texts[k]) + len(letters) + 1) for k in self.languages]
        self.weights = [b / max(bits) for b in bits]

    def _codes(self, text: str) -> np.ndarray:
        return self.table[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]

    @staticmethod
    def _cost(automaton: SuffixAutomaton, weight: float, lanes: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        phrases = automaton.phrases(lanes, lengths)
        return phrases if weight == 1 else weight * phrases + (1 - weight) * automaton.unknown(lanes, lengths)

    def rates(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(weighted phrases per character by text and language, characters)."""
        codes = [self._codes(t) for t in texts]
        sizes = np.array([len(c) for c in codes], np.int64)
        per = np.maximum(-(-sizes // SEGMENT), 1)
        owner = np.repeat(np.arange(len(texts)), per)
        flat = np.concatenate([*codes, np.zeros(SEGMENT, self.table.dtype)])
        first = np.repeat(np.cumsum(sizes) - sizes, per)
        nth = np.arange(len(owner)) - np.repeat(np.cumsum(per) - per, per)
        begin = first + nth * SEGMENT
        lengths = np.clip(np.repeat(sizes, per) - nth * SEGMENT, 0, SEGMENT)
        order = np.argsort(-lengths, kind="stable")
        begin, lengths, owner = begin[order], lengths[order], owner[order]
        lanes = flat[np.minimum(begin[None, :] + np.arange(SEGMENT)[:, None], len(flat) - 1)]
        counts = np.stack([np.bincount(owner, weights=self._cost(a, w, lanes, lengths), minlength=len(texts)) for a, w in zip(self.automata, self.weights, strict=True)], 1)
        return counts / np.maximum(sizes, 1)[:, None], sizes

    def classify(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """(language, score, weighted phrases per character of the best); score: how much of the phrases of the second best are saved."""
        return self.judged(texts)[:3]

    def judged(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
        """As `classify`, and the number of characters that were parsed."""
        clean = [normal(t) if t else "" for t in texts]
        rates = np.ones((len(texts), len(self.languages)))
        todo = 0
        while todo < len(clean):  # a bounded number of characters at a time, or one text
            end, total = todo, 0
            while end < len(clean) and (end == todo or total + len(clean[end]) <= LANES_CHARS):
                total += len(clean[end])
                end += 1
            rates[todo:end] = self.rates(clean[todo:end])[0]
            todo = end
        best = np.argmin(rates, 1)
        ordered = np.sort(rates, 1)
        second = ordered[:, 1] if rates.shape[1] > 1 else np.ones(len(texts))
        score = np.clip(1 - ordered[:, 0] / np.maximum(second, 1e-9), 0, 1)
        lettered = [any(map(str.isalpha, c)) for c in clean]
        pred = [self.languages[b] if ok else "und" for b, ok in zip(best, lettered, strict=True)]
        return pred, np.where(lettered, score, 0.0), ordered[:, 0], np.array([len(c) for c in clean], float)


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, rows: int = ROWS, chars: int = CHARS) -> CrossParser | None:
    """Learns from text and non-null lang of documents that aren't held out; lang, source and doc_id tell nothing later."""
    labelled = docs.filter(~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return None
    ticket = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text"))), F.lit(1 << 30)).alias("ticket")
    joined: dict[str, str] = {}
    want = {lang: min(1.0, rows / n) for lang, n in sizes.items()}
    while want:  # again, with more documents, for languages whose documents were too short
        drawn = F.lit(False)
        for lang, share in want.items():
            drawn = drawn | ((F.col("lang") == lang) & (ticket < math.ceil((1 << 30) * share)))
        sample = labelled.filter(drawn).groupBy("lang", ticket).agg(F.min(F.substring("text", 1, chars)).alias("text"))
        texts: dict[str, list[str]] = {k: [] for k in want}
        for r in sorted(sample.collect(), key=lambda r: (r["ticket"], r["text"])):
            texts[r["lang"]].append(r["text"])
        joined |= {k: normal(" ".join(v))[:chars] for k, v in texts.items()}
        want = {k: min(1.0, p * min(64.0, max(2.0, 1.3 * chars / max(1, len(joined[k]))))) for k, p in want.items() if p < 1 and len(joined[k]) < chars}
    return CrossParser(joined)


PREDICTED = "doc_id long, held_out boolean, lang_pred string, score double, rate double"


def identify_language(docs: DataFrame, parser: CrossParser | None) -> DataFrame:
    """PREDICTED of every row; no shuffle.  `rate`: weighted phrases per character of the winner."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"))
    if parser is None:
        return rows.select("doc_id", "held_out", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(1.0).alias("rate"))
    shared = docs.sparkSession.sparkContext.broadcast(parser)

    @tidy
    def predict(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            lang, score, rate = shared.value.classify([t if isinstance(t, str) else None for t in pdf.pop("text")])
            yield pdf.assign(lang_pred=lang, score=score, rate=rate)

    return rows.mapInPandas(predict, PREDICTED)


def keep_identified(docs: DataFrame, parser: CrossParser | None, worst_rate: float = 0.5, deviations: float = 3.0) -> DataFrame:
    """docs, all columns, without those of no language: no letters, or more phrases than any running text needs.

    A text of n characters needs at most worst_rate * n phrases, give or take
    `deviations` times sqrt(n), the spread of such counts; one rule for all lengths.
    Rows of the same text are judged alike; without any labelled language all rows go.
    """
    if parser is None:
        return docs.filter(F.lit(False))
    shared = docs.sparkSession.sparkContext.broadcast(parser)

    @F.pandas_udf("boolean")
    @tidy
    def known(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            lang, _, rate, chars = shared.value.judged([t if isinstance(t, str) else None for t in texts])
            running = rate * chars <= worst_rate * chars + deviations * np.sqrt(chars)
            yield pd.Series((np.array(lang, object) != "und") & running, dtype=bool)

    return docs.filter(known(F.col("text")))

"""Cache replays of a run on packed slices: addresses are made and replayed a piece at a time, and pieces are joined in order.

Each of `workers` slices of documents is swept on a cache of its own, by document and
by word.  Its tokens are dealt to pieces by ranges of documents, then of words; a
piece is replayed from an empty cache, and `cache_sim.joined` counts what would have
hit with the piece before.  So no task holds a slice.  Rows of counts begin at a line.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from topicforge.cache_sim import joined, replay_groups, replay_lines
from topicforge.params import LdaParams
from topicforge.plans.lineage import released
from topicforge.samplers import packed as pk

#: Tokens of a piece, about.
PIECE_TOKENS = 1_000_000
#: Documents, and words, that each slice proposes as bounds of pieces.
BOUNDS = 256
LINE, CELL = 64, 4


def missed(grid: pk.Grid, p: LdaParams, room: int, workers: int, piece_tokens: int = PIECE_TOKENS) -> dict[str, tuple[int, int]]:
    """{sampler: (misses, accesses)} of caches with `room` lines, after `grid.settle(p)`; the grid has a multiple of `workers` slices, and words."""
    if grid.slices % workers:
        raise ValueError("a worker has whole slices")
    each = max(1, math.ceil(grid.t / workers / piece_tokens))
    found: dict[str, list[int]] = {}
    for deal, replay, bounds in zip((_by_doc, _by_word), (_doc_piece, _word_piece), _bounds(grid, each), strict=True):
        with released(grid.spark):
            dealt = grid.labelled(p, deal(p.k, bounds, workers, each)).repartitionById(workers * each, "slice")
            told = dealt.mapInArrow(_replayed(replay, p.k, room), pk.PARTS).select("slice", "src", "meta").collect()
        pieces: dict[tuple[int, int], list] = {}
        for r in sorted(told, key=lambda r: r["slice"]):
            pieces.setdefault((r["src"], r["slice"] // each), []).append(pk.unpack(r["meta"]))
        for (method, _), made in pieces.items():
            had = found.setdefault(METHODS[method], [0, 0])
            for i, n in enumerate(joined(made, room)):
                had[i] += n
    return {name: tuple(found.get(name, (0, 0))) for name in METHODS}


METHODS = ("cycle_mh", "tree_gibbs", "two_phase")


def _bounds(grid: pk.Grid, each: int) -> tuple[np.ndarray, np.ndarray]:
    """Documents, and words, at which pieces end: about equal numbers of tokens.  They don't change what is counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for of, data in zip(b["slice"].to_pylist(), b["payload"], strict=True):
                held = pk.unpack(data.as_py())
                names, n = np.cumsum(held[0].astype(np.int64)), np.bincount(held[1]) if of == pk.WORDS else None
                if n is None:
                    places = (np.arange(1, BOUNDS) * len(names)) // BOUNDS
                else:
                    n = np.cumsum(n)
                    places = np.searchsorted(n, (np.arange(1, BOUNDS) * n[-1]) // BOUNDS, side="right")
                yield pk._row(of, 0, None, pk.pack(names[places]))

    out = []
    for part in ("doc", "words"):
        told = grid.read(part).mapInArrow(run, pk.PARTS).select("meta").collect() if each > 1 else []
        seen = np.sort(np.concatenate([np.empty(0, np.int64), *(pk.unpack(r["meta"])[0] for r in told)]))
        out.append(np.unique(seen[(np.arange(1, each) * len(seen)) // each]) if each > 1 else seen)
    return out[0], out[1]


def _lines(k: int) -> int:
    return -(-k * CELL // LINE)


def _by_doc(k: int, bounds: np.ndarray, workers: int, each: int):
    """Tokens in order of document and word, dealt by documents."""

    def made(s: int, own: pk.Slice, word: np.ndarray, z: np.ndarray, prop: np.ndarray) -> Iterator[pa.RecordBatch]:
        by = np.lexsort((word, own.key))
        ends = np.append(np.searchsorted(own.key, bounds), len(by))
        a = 0
        for piece, b in enumerate(ends.tolist()):
            if b > a:
                at = by[a:b]  # whole documents keep their places
                yield pk._row(s % workers * each + piece, s, pk.pack(pk.deltas(own.key[at]), word[at], z[at], prop[at]), None)
            a = b

    return made


def _by_word(k: int, bounds: np.ndarray, workers: int, each: int):
    """Tokens in order of word and document, dealt by words, with the cells and lines that their documents' counts take."""

    def made(s: int, own: pk.Slice, word: np.ndarray, z: np.ndarray, prop: np.ndarray) -> Iterator[pa.RecordBatch]:
        group = np.repeat(np.arange(len(own.start)), np.diff(np.append(own.start, len(z))))
        cell = np.unique(group * k + z)
        line = cell // k * _lines(k) + cell % k * CELL // LINE
        line = line[np.append(True, line[1:] != line[:-1])]
        cells, lines = np.bincount(cell // k), np.bincount(line // _lines(k))
        del cell, line
        by = np.argsort(word, kind="stable")
        ends = np.append(np.searchsorted(word[by], bounds), len(by))
        a = 0
        for piece, b in enumerate(ends.tolist()):
            if b > a:
                at = by[a:b]
                docs, doc = np.unique(group[at], return_inverse=True)
                data = pk.pack(pk.deltas(own.key[own.start[docs]]), cells[docs], lines[docs], pk.deltas(word[at]), doc, z[at], prop[at])
                yield pk._row(s % workers * each + piece, s, data, None)
            a = b

    return made


def _replayed(replay: Callable, k: int, room: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for s, parts in pk.gathered(batches):
            came = [pk.unpack(parts.pop(i)) for i in sorted(parts)]
            for method, told in replay(s, came, k, room):
                yield pk._row(s, METHODS.index(method), None, pk.pack(*told))

    return run


def _doc_piece(s: int, came: list[list[np.ndarray]], k: int, room: int) -> Iterator[tuple[str, tuple]]:
    """The cycling baseline, and the sampler's visits of documents."""
    doc = np.concatenate([np.cumsum(c[0].astype(np.int64)) for c in came])
    word, z, prop = (np.concatenate([c[i].astype(np.int64) for c in came]) for i in (1, 2, 3))
    del came
    by = np.argsort(doc, kind="stable")
    doc, word, z, prop = doc[by], word[by], z[by], prop[by]
    row = np.cumsum(np.append(False, doc[1:] != doc[:-1]))
    width = _lines(k)
    # a document is in one piece: its lines have a number of their own below 0, in no other piece; those of words are the same in all
    own = -1 - ((s << 32) + row * width + z * CELL // LINE)
    cell = word * width
    yield "cycle_mh", replay_lines(np.stack([own, cell + prop * CELL // LINE, cell + z * CELL // LINE], 1).reshape(-1), room)
    yield "two_phase", replay_lines(np.stack([z, prop], 1).reshape(-1) * CELL // LINE, room)


def _word_piece(s: int, came: list[list[np.ndarray]], k: int, room: int) -> Iterator[tuple[str, tuple]]:
    """The tree sampler, which reads all cells of a token's document, and the sampler's visits of words."""
    docs = [np.cumsum(c[0].astype(np.int64)) for c in came]
    first = np.cumsum([0, *map(len, docs)])
    names = np.concatenate(docs)
    cells, lines = (np.concatenate([c[i].astype(np.int64) for c in came]) for i in (1, 2))
    word = np.concatenate([np.cumsum(c[3].astype(np.int64)) for c in came])
    doc = np.concatenate([c[4].astype(np.int64) + a for c, a in zip(came, first, strict=False)])
    z, prop = (np.concatenate([c[i].astype(np.int64) for c in came]) for i in (5, 6))
    del came, docs
    rank = np.empty(len(names), np.int64)
    rank[np.argsort(names)] = np.arange(len(names))
    by = np.argsort(word * len(names) + rank[doc], kind="stable")
    doc, z, prop = doc[by], z[by], prop[by]
    yield "tree_gibbs", replay_groups(names[doc], lines[doc], room, int(cells[doc].sum()))
    yield "two_phase", replay_lines(((1 << 40) + np.stack([z, prop], 1).reshape(-1) * CELL // LINE), room)

"""Cache behaviour of the samplers' count accesses: an LRU cache replays the addresses that a sweep would touch."""

from __future__ import annotations

import functools
from collections import OrderedDict, deque
from collections.abc import Iterable, Iterator

import numpy as np

#: Tokens whose addresses are made at once; a token may have as many as there are topics.
CHUNK = 8192


def replay_cache(chunks: Iterable[np.ndarray], size: int, line: int = 64) -> tuple[int, int]:
    """(misses, accesses) of addresses that come in pieces, on an LRU cache of `size` bytes with lines of `line` bytes.

    An access to the line of the access before it hits and changes no order, so only the others are replayed.
    """
    room = max(1, size // line)
    held: OrderedDict[int, None] = OrderedDict()
    missed = accesses = 0
    last = None
    for chunk in chunks:
        if not len(chunk):
            continue
        lines = np.asarray(chunk) // line
        accesses += len(lines)
        other = np.append(last is None or lines[0] != last, lines[1:] != lines[:-1])
        last = lines[-1]
        for a in lines[other].tolist():
            if a in held:
                held.move_to_end(a)
            else:
                missed += 1
                held[a] = None
                if len(held) > room:
                    held.popitem(last=False)
    return missed, accesses


def _ends(ids: np.ndarray, weights: np.ndarray, room: int, missed: int) -> tuple[np.ndarray, np.ndarray, bool]:
    """(the ids that come first, each once and in order, as many as the room takes; their weights; whether there are more)."""
    n = 256
    while True:
        at = np.sort(np.unique(ids[:n], return_index=True)[1])
        upto = np.cumsum(weights[at])
        fits = int(np.searchsorted(upto, room, side="right"))
        # an empty cache misses each line once at least: that many are all there are
        if fits < len(at) or n >= len(ids) or upto[-1] == missed:
            return ids[at[:fits]], weights[at[:fits]], fits < len(at)
        n *= 8


def _told(ids: np.ndarray, weights: np.ndarray, room: int, missed: int, accesses: int) -> tuple[np.ndarray, ...]:
    first, first_weights, more = _ends(ids, weights, room, missed)
    last, last_weights, _ = _ends(ids[::-1], weights[::-1], room, missed)
    return np.array([missed, accesses, more], np.int64), first, first_weights, last[::-1], last_weights[::-1]


def replay_lines(lines: np.ndarray, room: int) -> tuple[np.ndarray, ...]:
    """A piece of a trace on an empty cache of `room` lines, for `joined`: what it missed, and the lines it met first and last."""
    accesses = len(lines)
    lines = lines[np.append(True, lines[1:] != lines[:-1])] if accesses else lines
    least = int(lines.min()) if len(lines) else 0
    missed = room + 1
    if len(lines) and int(lines.max()) - least < CHUNK:
        missed = np.count_nonzero(np.bincount(lines - least))
    if missed > room:  # else all lines stay once they are there
        held = functools.lru_cache(room)(int)
        for at in range(0, len(lines), CHUNK):
            deque(map(held, lines[at : at + CHUNK].tolist()), 0)
        missed = held.cache_info().misses
    return _told(lines, np.ones(len(lines), np.int64), room, missed, accesses)


def replay_groups(groups: np.ndarray, sizes: np.ndarray, room: int, accesses: int) -> tuple[np.ndarray, ...]:
    """`replay_lines` where each access reads all lines of a group, in the same order each time, and groups share none.

    Between two reads of a line lie the others of its group and the groups read meanwhile: a group hits or misses as a whole.
    """
    other = np.append(True, groups[1:] != groups[:-1]) if len(groups) else np.zeros(0, bool)
    # a group larger than the room misses even where it follows itself
    other |= sizes > room
    groups, sizes = groups[other], sizes[other]
    held: OrderedDict[int, int] = OrderedDict()
    missed = total = 0
    for at in range(0, len(groups), CHUNK):
        for a, n in zip(groups[at : at + CHUNK].tolist(), sizes[at : at + CHUNK].tolist(), strict=True):
            if a in held:
                held.move_to_end(a)
            else:
                missed += n
                held[a] = n
                total += n
                while total > room:
                    total -= held.popitem(last=False)[1]
    return _told(groups, sizes, room, missed, accesses)


def joined(pieces: Iterable[tuple[np.ndarray, ...]], room: int) -> tuple[int, int]:
    """(misses, accesses) of pieces that follow each other on one cache.

    Only what a piece meets before it has filled the cache may hit by the piece before.
    """
    missed = accesses = 0
    held: OrderedDict[int, int] = OrderedDict()

    def touch(a: int, n: int) -> bool:
        known = a in held
        held[a] = n
        held.move_to_end(a)
        while sum(held.values()) > room:
            held.popitem(last=False)
        return known

    for (m, n, more), first, first_sizes, last, last_sizes in pieces:
        missed, accesses = missed + int(m), accesses + int(n)
        for a, size in zip(first.tolist(), first_sizes.tolist(), strict=True):
            missed -= size * touch(a, size)
        if more:
            held.clear()
        for a, size in zip(last.tolist(), last_sizes.tolist(), strict=True):
            touch(a, size)
    return missed, accesses


def simulate_cache(addresses: np.ndarray, size: int, line: int = 64) -> float:
    """Share of accesses that miss an LRU cache of `size` bytes with lines of `line` bytes."""
    missed, accesses = replay_cache([np.asarray(addresses)], size, line)
    return missed / max(1, accesses)


def address_chunks(method: str, doc: np.ndarray, word: np.ndarray, z: np.ndarray, prop: np.ndarray, k: int) -> Iterator[np.ndarray]:
    """Byte addresses (4 a cell) of the count cells that one sweep reads at random, in order and in pieces; matrices lie apart from each other."""
    if method not in ("two_phase", "cycle_mh", "tree_gibbs"):
        raise ValueError(method)
    d = np.unique(doc, return_inverse=True)[1].astype(np.int64)
    w = np.unique(word, return_inverse=True)[1].astype(np.int64)
    pieces = lambda order: (order[a : a + CHUNK] for a in range(0, len(order), CHUNK))
    by_word, by_doc = (lambda: np.lexsort((doc, word))), (lambda: np.lexsort((word, doc)))
    if method == "two_phase":  # two visits, each over one live row of k cells
        for base, order in ((0, by_word), (1 << 40, by_doc)):
            for at in pieces(order()):
                yield base + np.stack([4 * z[at], 4 * prop[at]], 1).reshape(-1)
    elif method == "cycle_mh":  # document order; its own row and a random row of the word matrix
        for at in pieces(by_doc()):
            cell_d, cell_w = 4 * d[at] * k, (1 << 40) + 4 * w[at] * k
            yield np.stack([cell_d + 4 * z[at], cell_w + 4 * prop[at], cell_w + 4 * z[at]], 1).reshape(-1)
    else:  # word order; all topics of the token's document
        cells = np.unique(d * k + z)
        size = np.bincount(cells // k, minlength=int(d.max()) + 1 if len(d) else 0)
        start = np.cumsum(size) - size
        for at in pieces(by_word()):
            n = size[d[at]]
            inside = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            yield 4 * cells[np.repeat(start[d[at]], n) + inside]


def address_trace(method: str, doc: np.ndarray, word: np.ndarray, z: np.ndarray, prop: np.ndarray, k: int) -> np.ndarray:
    """All of `address_chunks` at once."""
    return np.concatenate([np.empty(0, np.int64), *address_chunks(method, doc, word, z, prop, k)])

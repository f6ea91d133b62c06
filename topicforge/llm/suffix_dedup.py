"""Exact substring deduplication by longest previous factors, over all documents together.

A byte goes if a string of `length` bytes that covers it also starts earlier (in
a smaller doc_id, or earlier in the same document).  In terms of longest previous
factors: of all positions whose LPF is `length` or more, the next `length` bytes
go; the first occurrence stays.

One suffix array of everything can't be had at scale, but only factors of at least
`length` bytes count, so suffixes may be dealt out by what their first `length`
bytes hold:

1. Every window of `length` bytes picks its least k-gram by hash as its anchor.
   Equal windows pick the same anchor at the same place, so they meet under its
   hash.  Consecutive windows with one anchor form a run: a short piece of text.
2. Copies fold first: of runs that are equal, by the hashes of their anchor and of
   their whole text (128 bits together), all but the first have only earlier
   matches, and an anchor that no other run has gives none.  Both are settled by 24
   bytes a run, first in each batch (so a passage in very many documents is folded
   where it is read), then by anchor.
3. Of the other runs the text itself goes to the anchor's bucket.  There the
   suffixes at window starts are put in suffix order by prefix doubling over their
   bytes, to the depth of `length`; common prefixes of neighbours follow from the
   same ranks; and the previous and the next smaller position of each suffix in
   that order, with the least common prefix on the way, give its longest previous
   factor (cut off at `length`).  An anchor with very many different runs is dealt
   out by whole windows instead, folded likewise, whose order is that of their
   hashes (again 128 bits with their anchor's) and whose factors are whole windows
   or nothing, so no bucket holds more than a bounded group of suffixes that must
   be sorted together.
4. Verdicts return to the documents, as ranges of window starts.

Exchanges carry packed arrays.  The number of buckets follows the bytes of text,
`BUCKET_BYTES` a bucket, whatever the number of partitions, so what a worker holds
at a time doesn't grow with the input.

Defined results: a null text is empty; texts below `length` bytes lose nothing; a
null doc_id comes after all ids; rows that share a doc_id but differ in text are
ordered by a hash of the text; repeated equal rows count as one document and each
give its row; an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.llm.bytesvec import U64, RangeHash, mix, text_chunks
from topicforge.plans.lineage import cut

LENGTH = 100
GRAM = 24
#: Different runs of one anchor, in a batch or in all, beyond which it is dealt out by windows.
MANY_RUNS = 512
SEGMENT = 1 << 20
#: Bytes of text whose runs a worker settles together.
GATHER = 1 << 23
#: Text of a bucket; a worker holds one bucket at a time.
BUCKET_BYTES = 1 << 23
SORT_BYTES = 1 << 19
NO_ID = (1 << 63) - 1

# ---- suffix order ---------------------------------------------------------------


def suffix_ranks(data: np.ndarray, depth: int) -> list[tuple[int, np.ndarray]]:
    """(width, ranks of all suffixes by their first `width` bytes), width doubling up to `depth`; padding is below all bytes."""
    n = len(data)
    padded = np.concatenate([data.astype(np.uint16) + 1, np.zeros(4, np.uint16)])
    width = min(4, depth)
    key = np.zeros(n, np.uint64)
    for k in range(width):
        key = key << U64(16) | padded[k : k + n].astype(np.uint64)
    rank = np.unique(key, return_inverse=True)[1].astype(np.uint64) + U64(1)
    levels = [(width, rank.astype(np.int32))]
    while width < depth:
        shift = min(width, depth - width)
        ahead = np.zeros(n, np.uint64)
        ahead[: max(0, n - shift)] = rank[shift:]
        rank = np.unique(rank << U64(32) | ahead, return_inverse=True)[1].astype(np.uint64) + U64(1)
        width += shift
        levels.append((width, rank.astype(np.int32)))
    return levels


def common_prefixes(data: np.ndarray, levels: list[tuple[int, np.ndarray]], order: np.ndarray) -> np.ndarray:
    """Bytes that each suffix of `order` shares with the one before it, up to the depth of the ranks; the first shares none."""
    n, out = len(data), np.zeros(len(order), np.int64)
    depth, last = levels[-1]
    same = last[order[1:]] == last[order[:-1]]
    out[1:][same] = depth
    open_ = np.flatnonzero(~same) + 1
    p, q = order[open_], order[open_ - 1]
    got = np.zeros(len(open_), np.int64)
    # whole powers first; the same width may fit again at the end, where the last doubling was cut short
    for width, rank in [*levels[-2::-1], *levels[:1] * 2]:
        a, b = p + got, q + got
        inside = np.maximum(a, b) < n
        a, b = np.minimum(a, n - 1), np.minimum(b, n - 1)
        got += width * (inside & (rank[a] == rank[b]))
    for _ in range(3):
        a, b = p + got, q + got
        inside = np.maximum(a, b) < n
        got += inside & (data[np.minimum(a, n - 1)] == data[np.minimum(b, n - 1)])
    out[open_] = np.minimum(got, depth)
    return out


def _to_smaller(place: np.ndarray, common: np.ndarray, least: int) -> np.ndarray:
    """For entries in suffix order the prefix they share with the nearest entry before them at a smaller place; below `least` 0 will do.

    An entry first looks at its neighbour; as long as that one's place is not
    smaller it goes on to where that one points by now, since everything in
    between is at larger places still.  All entries step together.
    """
    at = np.arange(-1, len(place) - 1)
    low = common.copy()
    low[:1] = 0
    live = np.flatnonzero((low >= least) & (at >= 0))
    live = live[place[at[live]] >= place[live]]
    while len(live):
        over = at[live]
        low[live] = np.minimum(low[live], low[over])
        at[live] = at[over]
        end = at[live] < 0
        low[live[end]] = 0
        live = live[~end & (low[live] >= least)]
        live = live[place[at[live]] >= place[live]]
    # where the search stopped early, what is left is below `least`
    return np.where(low >= least, low, 0)


def previous_factors(place: np.ndarray, common: np.ndarray, least: int = 1) -> np.ndarray:
    """Longest previous factors of entries in suffix order: the longer prefix shared with the previous or the next entry of a smaller place.

    `common`: what an entry shares with the one before it.  Entries of the same
    place (rows that repeat) are not earlier than each other.
    """
    if not len(place):
        return np.zeros(0, np.int64)
    behind = np.append(common[1:], 0)[::-1]
    return np.maximum(_to_smaller(place, common, least), _to_smaller(place[::-1], behind, least)[::-1])


def longest_previous_factor(data: bytes, depth: int | None = None) -> np.ndarray:
    """LPF of one text: for each position the longest match, of at most `depth` bytes, with an earlier start."""
    buf = np.frombuffer(data, np.uint8)
    if not len(buf):
        return np.zeros(0, np.int64)
    levels = suffix_ranks(buf, min(len(buf), depth or len(buf)))
    order = np.argsort(levels[-1][1], kind="stable")
    out = np.zeros(len(buf), np.int64)
    out[order] = previous_factors(order, common_prefixes(buf, levels, order))
    return out


def _places(d: np.ndarray, x: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Numbers in the order of (d, x, s); s is below 2^32."""
    _, first, doc = np.unique(d, return_index=True, return_inverse=True)
    if (x[first][doc] != x).any():  # texts that share an id
        order = np.lexsort((x, d))
        step = np.append(0, (np.diff(d[order]) != 0) | (np.diff(x[order]) != 0)).cumsum()
        doc = np.empty(len(d), np.int64)
        doc[order] = step
    return doc.astype(np.int64) << 32 | s.astype(np.int64)


# ---- runs -------------------------------------------------------------------------


def runs_of(buf: np.ndarray, offsets: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """(row, first window start, last window start, anchor start) of every run; places are bytes of the buffer."""
    parts = []
    span = length - gram + 1
    row_end = offsets[1:]
    for base in range(0, max(1, len(buf) - length + 1), SEGMENT):
        piece = buf[base : base + SEGMENT + length - 1]
        n = len(piece) - length + 1
        if n <= 0:
            continue
        g = RangeHash(piece).fixed(gram)
        key = (g & ~U64(0xFFFFFF)) | np.arange(len(g), dtype=np.uint64)
        width = 1
        while 2 * width <= span:
            key = np.minimum(key[: len(key) - width], key[width:])
            width *= 2
        if width < span:
            key = np.minimum(key[: len(key) - (span - width)], key[span - width :])
        anchor = (key[:n] & U64(0xFFFFFF)).astype(np.int64) + base
        start = np.arange(n) + base
        row = np.searchsorted(offsets, start, side="right") - 1
        good = start + length <= row_end[row]
        anchor, start, row = anchor[good], start[good], row[good]
        if not len(start):
            continue
        opens = np.ones(len(start), bool)
        opens[1:] = (anchor[1:] != anchor[:-1]) | (row[1:] != row[:-1])
        first = np.flatnonzero(opens)
        last = np.append(first[1:], len(start)) - 1
        parts.append((row[first], start[first], start[last], anchor[first]))
    if not parts:
        return tuple(np.empty(0, np.int64) for _ in range(4))
    return tuple(np.concatenate(c) for c in zip(*parts, strict=True))


# ---- packed exchanges -------------------------------------------------------------

ROW = "dest int, kind int, doc_id long, d long, x long, blob binary"
NAMES = [c.split()[0] for c in ROW.split(", ")]
TYPES = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
TEXT, RUNS, EQUAL, SORTED, DEALT, PIECES, WINDOWS, GONE = range(8)


def _table(rows: list[tuple]) -> pa.Table:
    return pa.Table.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(TYPES)], NAMES)


def _packed(kind: int, dest: np.ndarray, columns: list[np.ndarray]) -> list[tuple]:
    """One row a destination, with its share of the columns."""
    if not len(dest):
        return []
    order = np.argsort(dest, kind="stable")
    edges = np.flatnonzero(np.diff(dest[order])) + 1
    return [
        (int(dest[part[0]]), kind, None, None, None, pickle.dumps([c[part] for c in columns], protocol=5)) for part in np.split(order, edges)
    ]


def _unpacked(table: pa.Table, kind: int) -> list[np.ndarray] | None:
    blobs = [b for k, b in zip(table["kind"].to_pylist(), table["blob"], strict=True) if k == kind]
    if not blobs:
        return None
    return [np.concatenate(c) for c in zip(*(pickle.loads(b.as_py()) for b in blobs), strict=True)]


def _bucket(h: np.ndarray, n: int) -> np.ndarray:
    return (mix(h) % U64(n)).astype(np.int64)


def _home(d: np.ndarray, x: np.ndarray, n: int) -> np.ndarray:
    """The bucket of a document's text."""
    return (mix(d.view(np.uint64) + mix(x.view(np.uint64))) % U64(n)).astype(np.int64)


def _keyed(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    number = F.col(doc_id).cast("long")
    return docs.select(number.alias("doc_id"), F.coalesce(number, F.lit(NO_ID)).alias("d"), F.xxhash64(body).alias("x"), body.alias("text"))


def _read_runs(n: int, length: int, gram: int):
    """Runs of a batch: those that an earlier one in the batch equals, and those of anchors with many runs, are settled here."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            d_of, x_of = (batch.column(k).to_numpy(zero_copy_only=False) for k in (1, 2))
            parts, size = [], 0
            for chunk in text_chunks(batch.column(3)):
                row, lo, hi, at = runs_of(chunk.buf, chunk.offsets, length, gram)
                size += len(chunk.buf)
                if len(row):
                    h = RangeHash(chunk.buf)
                    anchor = h(at, at + gram)
                    whole = mix(h(lo, hi + length) + (at - lo).astype(U64) * U64(0xA24BAED4963EE407))
                    base = chunk.offsets[row]
                    parts.append((d_of[chunk.lo + row], x_of[chunk.lo + row], anchor, whole, (lo - base).astype(np.uint32), (hi - lo).astype(np.uint8), (at - lo).astype(np.uint8)))
                if size >= GATHER and parts:
                    yield from folded(parts).to_batches()
                    parts, size = [], 0
            if parts:
                yield from folded(parts).to_batches()

    def folded(parts: list[tuple]) -> pa.Table:
        d, x, anchor, whole, lo, more, at = (np.concatenate(c) for c in zip(*parts, strict=True))
        order = np.lexsort((lo, x, d, whole, anchor))
        again = np.zeros(len(d), bool)
        same = (whole[order][1:] == whole[order][:-1]) & (anchor[order][1:] == anchor[order][:-1])
        again[order[1:]] = same
        # a repeated row is not earlier than itself
        twin = again.copy()
        twin[order[1:]] &= (d[order][1:] == d[order][:-1]) & (x[order][1:] == x[order][:-1]) & (lo[order][1:] == lo[order][:-1])
        send = ~again
        equal = again & ~twin
        home = _home(d, x, n) + n
        rows = _packed(EQUAL, home[equal], [c[equal] for c in (d, x, lo, more)])
        idx = np.flatnonzero(send)
        _, inverse, count = np.unique(anchor[idx], return_inverse=True, return_counts=True)
        crowd = count[inverse] > MANY_RUNS
        dealt = idx[crowd]
        rows += _packed(DEALT, home[dealt], [c[dealt] for c in (d, x, anchor, lo, more, at)])
        marks, first = np.unique(anchor[dealt], return_index=True)
        idx = np.concatenate([idx[~crowd], dealt[first]])  # one run of such an anchor tells the others
        mark = np.zeros(len(idx), bool)
        mark[len(idx) - len(marks) :] = True
        rows += _packed(RUNS, _bucket(anchor[idx], n), [*(c[idx] for c in (d, x, anchor, whole, lo, more, at)), mark])
        return _table(rows)

    return read


def _settle(n: int):
    """By anchor: which runs an earlier one equals, which must be sorted, which are dealt out by windows."""

    def settle(table: pa.Table) -> pa.Table:
        got = _unpacked(table, RUNS)
        if got is None:
            return table
        d, x, anchor, whole, lo, more, at, mark = got
        order = np.lexsort((lo, x, d, whole, anchor))
        d, x, anchor, whole, lo, more, at, mark = (c[order] for c in (d, x, anchor, whole, lo, more, at, mark))
        new_anchor = np.ones(len(d), bool)
        new_anchor[1:] = anchor[1:] != anchor[:-1]
        new_whole = new_anchor.copy()
        new_whole[1:] |= whole[1:] != whole[:-1]
        group = np.cumsum(new_anchor) - 1
        kinds = np.bincount(group, weights=new_whole)[group]
        crowd = np.bincount(group, weights=mark)[group] > 0
        crowd |= kinds > MANY_RUNS
        lead = np.maximum.accumulate(np.where(new_whole, np.arange(len(d)), 0))
        twin = ~new_whole & (d == d[lead]) & (x == x[lead]) & (lo == lo[lead])
        home = _home(d, x, n)
        out = _packed(EQUAL, home[pick], [c[pick] for c in (d, x, lo, more)]) if len(pick := np.flatnonzero(~new_whole & ~twin & ~mark)) else []
        sort = np.flatnonzero(new_whole & ~crowd & (kinds > 1))
        out += _packed(SORTED, home[sort], [c[sort] for c in (d, x, anchor, lo, more, at)])
        deal = np.flatnonzero(new_whole & crowd & ~mark)
        out += _packed(DEALT, home[deal], [c[deal] for c in (d, x, anchor, lo, more, at)])
        return _table(out)

    def by_bucket(table: pa.Table) -> pa.Table:
        return settle(table) if table["dest"][0].as_py() < n else _moved(table, -n)

    return by_bucket


def _moved(table: pa.Table, by: int) -> pa.Table:
    dest = pa.array(table["dest"].to_numpy() + by, pa.int32())
    return table.set_column(0, pa.field("dest", pa.int32()), dest).select(NAMES)


def _texts(table: pa.Table) -> dict[tuple[int, int], bytes]:
    unpack = zstandard.ZstdDecompressor()
    out = {}
    for kind, d, x, blob in zip(*(table[c].to_pylist() for c in ("kind", "d", "x")), table["blob"], strict=True):
        if kind == TEXT:
            out[d, x] = blob.as_py()
    return _Lazy(out, unpack)


class _Lazy(dict):
    """Packed texts, unpacked when asked for."""

    def __init__(self, packed, unpack):
        super().__init__(packed)
        self.unpack = unpack

    def text(self, key: tuple[int, int]) -> bytes:
        return self.unpack.decompress(self[key])


def _by_document(columns: list[np.ndarray]) -> Iterator[tuple[tuple[int, int], list[np.ndarray]]]:
    d, x = columns[:2]
    order = np.lexsort((x, d))
    edges = np.flatnonzero((np.diff(d[order]) != 0) | (np.diff(x[order]) != 0)) + 1
    for part in np.split(order, edges):
        if len(part):
            yield (int(d[part[0]]), int(x[part[0]])), [c[part] for c in columns[2:]]


def _cut_pieces(n: int, length: int):
    """From a document's text: the runs to be sorted, to their anchor's bucket; windows dealt out, to their own."""

    def pieces(table: pa.Table) -> pa.Table:
        texts = _texts(table)
        out = []
        if (got := _unpacked(table, SORTED)) is not None:
            cols: list[list] = [[] for _ in range(7)]
            for (d, x), (anchor, lo, more, at) in _by_document(got):
                text = np.frombuffer(texts.text((d, x)), np.uint8)
                size = more.astype(np.int64) + length
                place = np.repeat(lo.astype(np.int64) - (np.cumsum(size) - size), size) + np.arange(size.sum())
                for c, v in zip(cols, (np.full(len(lo), d), np.full(len(lo), x), anchor, lo, more, at), strict=False):
                    c.append(v)
                cols[6].append(np.split(text[place], np.cumsum(size)[:-1]))
            flat = [np.concatenate(c) for c in cols[:6]]
            held = np.empty(len(flat[0]), object)
            held[:] = [p.tobytes() for part in cols[6] for p in part]
            out += _packed(PIECES, _bucket(flat[2], n), [*flat, held])
        if (got := _unpacked(table, DEALT)) is not None:
            cols = [[] for _ in range(5)]
            for (d, x), (anchor, lo, more, at) in _by_document(got):
                text = np.frombuffer(texts.text((d, x)), np.uint8)
                size = more.astype(np.int64) + 1
                s = np.repeat(lo.astype(np.int64) - (np.cumsum(size) - size), size) + np.arange(size.sum())
                s, first = np.unique(s, return_index=True)
                window = RangeHash(text)(s, s + length)
                for c, v in zip(cols, (np.full(len(s), d), np.full(len(s), x), np.repeat(anchor, size)[first], window, s.astype(np.uint32)), strict=True):
                    c.append(v)
            flat = [np.concatenate(c) for c in cols]
            order = np.lexsort((flat[4], flat[1], flat[0], flat[2], flat[3]))
            d, x, anchor, w, s = (c[order] for c in flat)
            again = np.zeros(len(w), bool)
            again[1:] = (w[1:] == w[:-1]) & (anchor[1:] == anchor[:-1])
            out += _packed(GONE, _home(d[again], x[again], n) + n, [d[again], x[again], s[again], np.zeros(int(again.sum()), np.uint8)])
            out += _packed(WINDOWS, _bucket(w[~again], n), [c[~again] for c in (d, x, anchor, w, s)])
        return _table(out)

    return pieces


def _sort_pieces(n: int, length: int):
    """Suffix order of each anchor's windows; those with an earlier match go back as ranges."""

    def judge(table: pa.Table) -> pa.Table:
        if table["dest"][0].as_py() >= n:
            return _moved(table, -n)
        out = []
        if (got := _unpacked(table, PIECES)) is not None:
            d, x, anchor, lo, more, at, held = got
            order = np.argsort(anchor, kind="stable")
            size = np.cumsum(more[order].astype(np.int64) + length)
            opens = np.append(0, np.flatnonzero(np.diff(anchor[order].view(np.int64)) != 0) + 1)
            group_end = np.append(opens[1:], len(order))
            first = 0
            while first < len(opens):  # whole anchors, up to a bounded number of bytes
                base = size[opens[first] - 1] if opens[first] else 0
                last = max(first + 1, int(np.searchsorted(size[group_end - 1], base + SORT_BYTES)))
                part = order[opens[first] : group_end[last - 1]]
                out += _packed_ranges(n, *_earlier_windows(d[part], x[part], anchor[part], lo[part], more[part], at[part], held[part], length))
                first = last
        if (got := _unpacked(table, WINDOWS)) is not None:
            d, x, anchor, w, s = got
            order = np.lexsort((anchor, w))
            same = np.append(False, (w[order][1:] == w[order][:-1]) & (anchor[order][1:] == anchor[order][:-1]))
            gone = order[previous_factors(_places(d, x, s)[order], np.where(same, length, 0), length) >= length]
            out += _packed(GONE, _home(d[gone], x[gone], n), [d[gone], x[gone], s[gone], np.zeros(len(gone), np.uint8)])
        return _table(out)

    return judge


def _earlier_windows(d, x, anchor, lo, more, at, held, length):
    """(d, x, start) of the windows of these runs that an earlier one equals."""
    flat = np.frombuffer(b"".join(held.tolist()), np.uint8)
    size = more.astype(np.int64) + length
    base = np.cumsum(size) - size
    count = more.astype(np.int64) + 1
    nth = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
    run = np.repeat(np.arange(len(d)), count)
    start = base[run] + nth  # of the windows; no other suffix of a piece has `length` bytes of its own
    levels = suffix_ranks(flat, length)
    order = np.argsort(levels[-1][1][start], kind="stable")
    s = lo.astype(np.int64)[run] + nth
    factors = previous_factors(_places(d[run], x[run], s)[order], common_prefixes(flat, levels, start[order]), length)
    gone = order[factors >= length]
    return d[run][gone], x[run][gone], s[gone]


def _packed_ranges(n: int, d: np.ndarray, x: np.ndarray, s: np.ndarray) -> list[tuple]:
    if not len(d):
        return []
    order = np.lexsort((s, x, d))
    d, x, s = d[order], x[order], s[order]
    opens = np.ones(len(d), bool)
    opens[1:] = (np.diff(d) != 0) | (np.diff(x) != 0) | (np.diff(s) != 1)
    # ranges of at most 256 starts fit a byte
    at = np.arange(len(d))
    opens |= (at - np.maximum.accumulate(np.where(opens, at, 0))) % 256 == 0
    first = np.flatnonzero(opens)
    more = np.append(first[1:], len(d)) - first - 1
    return _packed(GONE, _home(d[first], x[first], n), [d[first], x[first], s[first].astype(np.uint32), more.astype(np.uint8)])


KEPT = "doc_id long, n_bytes long, spans array<struct<start:long,end:long>>, kept binary"
_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))


def _apply(length: int):
    def apply(table: pa.Table) -> pa.Table:
        gone: dict[tuple[int, int], list] = {}
        for kind in (EQUAL, GONE):
            if (got := _unpacked(table, kind)) is not None:
                for key, (lo, more) in _by_document(got):
                    gone.setdefault(key, []).append((lo.astype(np.int64), lo.astype(np.int64) + more))
        unpack = zstandard.ZstdDecompressor()
        ids, sizes, spans, kept = [], [], [], []
        for kind, doc_id, d, x, blob in zip(*(table[c].to_pylist() for c in ("kind", "doc_id", "d", "x")), table["blob"], strict=True):
            if kind != TEXT:
                continue
            text = unpack.decompress(blob.as_py())
            ranges, rest = [], text
            if (d, x) in gone:
                edge = np.zeros(len(text) + 1, np.int64)
                for first, last in gone[d, x]:
                    np.add.at(edge, first, 1)
                    np.add.at(edge, last + length, -1)
                covered = np.cumsum(edge[:-1]) > 0
                step = np.flatnonzero(np.diff(np.concatenate([[0], covered.view(np.int8), [0]])))
                ranges = [{"start": int(a), "end": int(b)} for a, b in zip(step[::2], step[1::2], strict=True)]
                rest = np.frombuffer(text, np.uint8)[~covered].tobytes()
            ids.append(doc_id)
            sizes.append(len(text))
            spans.append(ranges)
            kept.append(rest)
        columns = [pa.array(v, t) for v, t in ((ids, pa.int64()), (sizes, pa.int64()), (spans, _SPANS), (kept, pa.binary()))]
        return pa.Table.from_arrays(columns, ["doc_id", "n_bytes", "spans", "kept"])

    return apply


def remove_repeated_substrings(docs: DataFrame, length: int = LENGTH, doc_id: str = "doc_id", text: str = "text", gram: int = GRAM) -> DataFrame:
    """KEPT of every row: its bytes, the removed spans, the bytes that stay."""
    gram = min(gram, length)
    keyed = _keyed(docs, doc_id, text)
    held = keyed.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    n = max(1, -(-held // BUCKET_BYTES))  # a batch sends each bucket one message, or if there are more buckets than runs, one a run

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=1)
        for batch in batches:
            d, x = (batch.column(k).to_numpy(zero_copy_only=False) for k in (1, 2))
            home = _home(d, x, n)
            blobs = [squeeze.compress(t.as_py().encode("utf-8", "surrogatepass")) for t in batch.column(3)]
            columns = [home.astype(np.int32), np.zeros(len(d), np.int32), batch.column(0), d, x, pa.array(blobs, pa.binary())]
            yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c) for c in columns], NAMES)

    texts = keyed.mapInArrow(pack, ROW)
    runs = keyed.mapInArrow(_read_runs(n, length, gram), ROW)
    verdicts = cut(runs.groupBy("dest").applyInArrow(_settle(n), ROW))
    unsettled = verdicts.filter(F.col("kind").isin(SORTED, DEALT))
    pieces = texts.unionByName(unsettled).groupBy("dest").applyInArrow(_cut_pieces(n, length), ROW)
    gone = pieces.groupBy("dest").applyInArrow(_sort_pieces(n, length), ROW)
    settled = verdicts.filter(F.col("kind") == EQUAL).unionByName(gone)
    return texts.unionByName(settled).groupBy("dest").applyInArrow(_apply(length), KEPT)

"""Token ids as bit planes: tokenize, transpose fixed-size blocks of ids into planes, compress each plane, index the chunks.

A row of the written table is a segment: some whole documents in ascending order
of doc_id.  Its payload is a sequence of chunks of `block` ids (the last may be
shorter); a chunk is transposed into 16 or 32 bit planes (or 2 or 4 byte planes)
and every plane is compressed with zstandard by itself, so a reader that needs the
low bits of one chunk decompresses just those.  The chunk index holds where each
plane of each chunk begins; the document index how many ids each document has.
Segments lie in Parquet, which any store that Spark reaches can hold.

Defined results: a null text is empty and has the end id alone; null ids come
first; ties and repeated rows follow each other, ordered by text; an empty table
gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topicforge.llm.bytesvec import RangeHash, TextChunk, text_chunks, tidy
from topicforge.plans.lineage import cut, remove, shared_folder

MAGIC = b"TFP1"
BLOCK = 1 << 14
SEGMENT_IDS = 1 << 19
END_ID = 1
#: Units of text whose ids a worker keeps; beyond that it forgets all and starts again.
CACHE_WORDS = 2_000_000

# ---- planes -------------------------------------------------------------------


def encode_block(ids: np.ndarray, planes: str, width: int) -> list[bytes]:
    """The planes of one block: by bit, most significant last, or by byte."""
    raw = ids.astype(f"<u{width}").view(np.uint8).reshape(-1, width)
    if planes == "byte":
        return [np.ascontiguousarray(raw[:, k]).tobytes() for k in range(width)]
    out = []
    for k in range(width):
        column = raw[:, k]
        out += [np.packbits((column >> b) & 1, bitorder="little").tobytes() for b in range(8)]
    return out


def decode_block(parts: list[bytes], n: int, planes: str, width: int) -> np.ndarray:
    raw = np.zeros((n, width), np.uint8)
    if planes == "byte":
        for k, p in enumerate(parts):
            raw[:, k] = np.frombuffer(p, np.uint8)
    else:
        for i, p in enumerate(parts):
            raw[:, i // 8] |= np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little") << (i % 8)
    return raw.reshape(-1).view(f"<u{width}").astype(np.uint32)


def encode_segment(ids: np.ndarray, planes: str = "byte", block: int = BLOCK, level: int = 1) -> bytes:
    """Magic, kind, id width, block size, number of ids, chunk index (offsets of all planes), planes."""
    width = 2 if not len(ids) or int(ids.max()) < 1 << 16 else 4
    pack = zstandard.ZstdCompressor(level=level)
    parts = [pack.compress(p) for k in range(0, len(ids), block) for p in encode_block(ids[k : k + block], planes, width)]
    index = np.zeros(len(parts) + 1, "<u8")
    index[1:] = np.cumsum([len(p) for p in parts])
    return b"".join([MAGIC, struct.pack("<BBIQI", planes == "byte", width, block, len(ids), len(parts)), index.tobytes(), *parts])


def decode_segment(data: bytes) -> np.ndarray:
    if data[:4] != MAGIC:
        raise ValueError("not a segment of token planes")
    by_byte, width, block, n, n_parts = struct.unpack_from("<BBIQI", data, 4)
    at = 4 + struct.calcsize("<BBIQI")
    index = np.frombuffer(data, "<u8", n_parts + 1, at)
    at += 8 * (n_parts + 1)
    planes = "byte" if by_byte else "bit"
    each = width if by_byte else 8 * width
    unpack = zstandard.ZstdDecompressor()
    out = np.empty(n, np.uint32)
    for chunk, start in enumerate(range(0, n, block)):
        parts = [unpack.decompress(data[at + int(a) : at + int(b)]) for a, b in zip(index[chunk * each :], index[chunk * each + 1 : (chunk + 1) * each + 1], strict=False)]
        size = min(block, n - start)
        out[start : start + size] = decode_block(parts, size, planes, width)
    return out


# ---- tokenizer ----------------------------------------------------------------


# Classes of bytes: a unit of text is a run of one class, a digit is a unit by itself, and bytes that
# might be anything (an apostrophe, most of what is not ASCII) hold on to whatever is beside them.
_SPACE_B, _LETTER, _DIGIT, _STOP, _GLUE = range(5)
_CLASS = np.full(256, _STOP, np.uint8)
_CLASS[[32, *range(9, 14)]] = _SPACE_B
_CLASS[[*range(65, 91), *range(97, 123)]] = _LETTER
_CLASS[48:58] = _DIGIT
_CLASS[128:] = _GLUE
_CLASS[39] = _GLUE


class WordTokenizer:
    """Ids of whole texts by a public tokenizer that drops white space and ends words, with units of text remembered.

    Such a tokenizer cuts a text into pieces that do not depend on their
    neighbours: runs of letters, single digits, runs of other characters.  All
    units of a chunk are hashed at once, each distinct one is looked up in a
    sorted table, and only new ones go through the library.  Texts that hold
    special tokens, and tokenizers of another kind, go through it whole.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        spec = json.loads(Path(path).read_text(encoding="utf-8"))
        self.tokenizer = Tokenizer.from_file(path)
        self.specials = [t["content"].encode() for t in spec.get("added_tokens", [])]
        model = spec["model"]
        suffix = model.get("end_of_word_suffix") or ""
        steps = json.dumps(spec.get("normalizer") or {})
        self.by_unit = bool(suffix) and "Lowercase" in steps and not spec.get("post_processor") and "p{L}" in json.dumps(spec.get("pre_tokenizer"))
        self.ends = np.zeros(max(self.tokenizer.get_vocab(with_added_tokens=True).values()) + 1, bool)
        if self.by_unit:
            self.ends[[i for token, i in model["vocab"].items() if token.endswith(suffix)]] = True
        self._forget()

    def _forget(self) -> None:
        self.keys, self.begin, self.count = np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64)
        self.ids, self.used = np.empty(1 << 16, np.uint32), 0

    def whole(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)

    def encode_chunk(self, chunk: TextChunk) -> list[np.ndarray]:
        """The ids of each row of the chunk."""
        data = chunk.buf.tobytes()
        if not self.by_unit:
            return [self.whole(data[a:b].decode()) for a, b in zip(chunk.offsets[:-1], chunk.offsets[1:], strict=True)]
        buf, kind = chunk.buf.copy(), _CLASS[chunk.buf]
        capital = (buf >= 65) & (buf <= 90)
        buf[capital] |= 32
        two = np.flatnonzero(buf == 0xC3)  # letters of two bytes, but for the signs of multiplication and division
        second = buf[two + 1]
        real = (second != 0x97) & (second != 0xB7)
        two, second = two[real], second[real]
        kind[two] = kind[two + 1] = _LETTER
        buf[two[second < 0x9F] + 1] |= 32
        solid = kind != _SPACE_B
        opens = np.empty(len(buf), bool)
        opens[:1] = True
        opens[1:] = (kind[1:] != kind[:-1]) & (kind[1:] != _GLUE) & (kind[:-1] != _GLUE) | (kind[1:] == _DIGIT) & (kind[:-1] != _GLUE) | (kind[:-1] == _SPACE_B)
        first = np.zeros(len(buf) + 1, bool)
        first[chunk.offsets] = True
        start = np.flatnonzero(solid & (opens | first[:-1]))
        row = chunk.row_of(start)
        stop = np.append(start[1:], len(buf))
        blank = np.flatnonzero(~solid)  # a unit ends before the first white space behind it, at its row's end or where the next begins
        after = np.append(blank, len(buf))[np.searchsorted(blank, start)]
        stop = np.minimum(np.minimum(stop, after), chunk.offsets[row + 1])
        h, sample, which = np.unique(RangeHash(buf)(start, stop), return_index=True, return_inverse=True)
        at = np.searchsorted(self.keys, h)
        known = np.zeros(len(h), bool) if not len(self.keys) else self.keys[np.minimum(at, len(self.keys) - 1)] == h
        if not known.all():
            if len(self.keys) > CACHE_WORDS:
                self._forget()
                known[:] = False
            new = np.flatnonzero(~known)
            low = buf.tobytes()
            self._learn(h[new], [low[a:b] for a, b in zip(start[sample[new]], stop[sample[new]], strict=True)], kind[start[sample[new]]])
            at = np.searchsorted(self.keys, h)
        n = self.count[at][which]
        ends = np.cumsum(n)
        flat = self.ids[np.repeat(self.begin[at][which] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)]
        edges = np.append(0, ends)[np.searchsorted(row, np.arange(len(chunk) + 1))]
        out = [flat[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        if any(s in data for s in self.specials):
            for i, (a, b) in enumerate(zip(chunk.offsets[:-1], chunk.offsets[1:], strict=True)):
                if any(s in data[a:b] for s in self.specials):
                    out[i] = self.whole(data[a:b].decode())
        return out

    def _learn(self, keys: np.ndarray, units: list[bytes], kinds: np.ndarray) -> None:
        """Ids of new units: runs of letters many to a call, parted at the ids that end a word; the rest singly."""
        found: list[np.ndarray | None] = [None] * len(units)
        plain = [i for i in np.flatnonzero(kinds == _LETTER).tolist() if b"'" not in units[i]]
        texts = [u.decode("utf-8", "replace") for u in units]
        for k in range(0, len(plain), 64):
            some = plain[k : k + 64]
            ids = np.array(self.tokenizer.encode(" ".join([texts[i] for i in some]), add_special_tokens=False).ids, np.uint32)
            cuts = np.flatnonzero(self.ends[ids]) + 1
            if len(cuts) == len(some):
                for i, a, b in zip(some, [0, *cuts[:-1].tolist()], cuts.tolist(), strict=True):
                    found[i] = ids[a:b]
        found = [self.whole(t) if f is None else f for f, t in zip(found, texts, strict=True)]
        size = np.array([len(f) for f in found], np.int64)
        total = int(size.sum())
        while self.used + total > len(self.ids):
            self.ids = np.concatenate([self.ids, np.empty_like(self.ids)])
        if total:
            self.ids[self.used : self.used + total] = np.concatenate(found)
        where = np.searchsorted(self.keys, keys)
        self.begin = np.insert(self.begin, where, self.used + np.cumsum(size) - size)
        self.count = np.insert(self.count, where, size)
        self.keys = np.insert(self.keys, where, keys)
        self.used += total


_tokenizers: dict[str, WordTokenizer] = {}


def tokenizer_at(path: str) -> WordTokenizer:
    """One tokenizer, with the words it remembers, for each Python worker."""
    if path not in _tokenizers:
        _tokenizers[path] = WordTokenizer(path)
    return _tokenizers[path]


# ---- write and read -----------------------------------------------------------

SEGMENTS = "shard int, segment int, n_ids long, doc_ids array<long>, counts array<long>, planes binary"
SEGMENT_TYPES = (pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary())


def write_token_planes(
    docs: DataFrame, out: str, tokenizer: str, end_id: int = END_ID, planes: str = "byte", block: int = BLOCK, doc_id: str = "doc_id", text: str = "text"
) -> None:
    """Writes all documents' ids to `out` in ascending order of doc_id: shards are ranges of ids, segments lie in order inside."""
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    rows = rows.repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    rows = rows.withColumn("shard", F.spark_partition_id())

    @tidy
    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = tokenizer_at(tokenizer)
        segment = size = 0
        ids: list[np.ndarray] = []
        names: list = []
        last = np.array([end_id], np.uint32)
        shard = 0

        def close() -> pa.RecordBatch:
            nonlocal segment, size, ids, names
            row = (shard, segment, size, names, [len(x) for x in ids], encode_segment(np.concatenate(ids), planes, block))
            segment, size, ids, names = segment + 1, 0, [], []
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, SEGMENT_TYPES, strict=True)], [c.split()[0] for c in SEGMENTS.split(", ")])

        for batch in batches:
            of = batch.column(0).to_pylist()
            shard = batch.column(2)[0].as_py() if len(of) else shard
            for chunk in text_chunks(batch.column(1)):
                for name, found in zip(of[chunk.lo : chunk.hi], words.encode_chunk(chunk), strict=True):
                    ids.append(np.concatenate([found, last]))
                    names.append(name)
                    size += len(found) + 1
                    if size >= SEGMENT_IDS:
                        yield close()
        if ids:
            yield close()

    rows.mapInArrow(encode, SEGMENTS).write.mode("overwrite").parquet(out)


def read_token_planes(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, shard, segment, place in it, its ids: decoded from what was written."""
    stored = spark.read.schema(SEGMENTS).parquet(path)

    @tidy
    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for r in pdf.itertuples():
                ids = decode_segment(r.planes)
                ends = np.cumsum(r.counts)
                rows = [(None if n is None or n != n else int(n), ids[e - c : e]) for n, c, e in zip(r.doc_ids, r.counts, ends, strict=True)]
                out = pd.DataFrame(rows, columns=["doc_id", "ids"])
                out["doc_id"] = out["doc_id"].astype("Int64")
                yield out.assign(shard=r.shard, segment=r.segment, place=range(len(out)))[["doc_id", "shard", "segment", "place", "ids"]]

    return stored.mapInPandas(decode, "doc_id long, shard int, segment int, place int, ids array<int>")


STORED = "doc_id long, start long, n_tokens long, ids_crc32 long"


def stored_documents(spark: SparkSession, path: str) -> DataFrame:
    """STORED of every document, from the files: where its ids start in the whole order, how many, and their checksum.

    Only the sums of the shards, one row each, are added up; where a document
    starts in its shard follows from the segments before it.
    """
    from pyspark.sql import Window

    stored = spark.read.schema(SEGMENTS).parquet(path)
    shards = stored.groupBy("shard").agg(F.sum("n_ids").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy(F.lit(0)).orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = shards.select("shard", before.alias("shard_start"))
    inside = F.coalesce(F.sum("n_ids").over(Window.partitionBy("shard").orderBy("segment").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = stored.select("shard", "segment", inside.alias("inside")).join(base, "shard")
    starts = starts.select("shard", "segment", (F.col("inside") + F.col("shard_start")).alias("segment_start"))

    @tidy
    def checks(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for r in pdf.itertuples():
                ids = decode_segment(r.planes).astype("<u4")
                ends = np.cumsum(r.counts)
                rows = [
                    (None if n is None or n != n else int(n), int(e - c), int(c), zlib.crc32(ids[e - c : e].tobytes()))
                    for n, c, e in zip(r.doc_ids, r.counts, ends, strict=True)
                ]
                out = pd.DataFrame(rows, columns=["doc_id", "at", "n_tokens", "ids_crc32"])
                out["doc_id"] = out["doc_id"].astype("Int64")
                yield out.assign(shard=r.shard, segment=r.segment)

    # the planes are decoded where they are read; only counts and checksums are joined
    decoded = stored.mapInPandas(checks, "doc_id long, at long, n_tokens long, ids_crc32 long, shard int, segment int")
    joined = decoded.join(starts, ["shard", "segment"])
    return joined.select("doc_id", (F.col("at") + F.col("segment_start")).alias("start"), "n_tokens", "ids_crc32")


def export_tokens(docs: DataFrame, tokenizer: str, end_id: int = END_ID, planes: str = "byte", out: str | None = None) -> DataFrame:
    """Writes docs to `out` and returns what the files hold; without `out`, to a folder in the shared one that goes once it has been read back."""
    spark = docs.sparkSession
    path = out or f"{shared_folder(spark)}/token-planes-{uuid.uuid4().hex}"
    write_token_planes(docs, path, tokenizer, end_id, planes)
    result = stored_documents(spark, path)
    if out:
        return result
    result = cut(result)
    remove(spark, path)
    return result

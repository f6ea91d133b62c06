"""Balanced slices, the grid they make, and what is sent between visits."""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.functions.draws import md5_uniform
from topicforge.plans.lineage import cut
from topicforge.plans.ordering import numbered

#: Words of one frequency whose places are listed; more of one frequency take the same places, told by cycles.
ONE_BY_ONE = 10_000


def _level(loads: np.ndarray, weight: int, count: int) -> np.ndarray:
    """How many of `count` items of one weight each slice gets if every item goes to the least load, ties to the lower number."""
    steps = lambda top: np.maximum((top - loads) // weight + 1, 0)  # noqa: E731  items of a slice that start at loads up to `top`
    lo, hi = int(loads.min()) - 1, int(loads.max()) + weight * count
    while hi - lo > 1:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if int(steps(mid).sum()) >= count else (mid, hi)
    got = steps(hi)
    over = int(got.sum()) - count
    last = np.flatnonzero((got > 0) & (loads + (got - 1) * weight == hi))
    got[last[len(last) - over :]] -= 1
    return got


def _cycles(loads: np.ndarray, weight: int, count: int) -> list[tuple[int, list[int]]]:
    """(start, order): from item `start` on the slices of `order` take the items in turns, if every item goes to the least load, ties to the lower number.

    A slice joins in when the loads of those before it have reached its own; between
    two such moments the next loads of all that take part lie within one weight, so
    their order stays.  There are as many entries as slices at most.
    """
    number = np.arange(len(loads))
    ranked = np.lexsort((number, loads))
    out: list[tuple[int, list[int]]] = []
    for n, s in enumerate(ranked, 1):
        active = ranked[:n]
        gap = loads[s] - loads[active]
        took = np.where(active < s, gap // weight + 1, -(-gap // weight))
        start = int(took.sum())
        if start >= count:
            break
        if out and out[-1][0] == start:
            out.pop()
        out.append((start, active[np.lexsort((active, loads[active] + took * weight))].tolist()))
    return out


def slice_greedy(freqs: DataFrame, p: int, key: str = "word", one_by_one: int = ONE_BY_ONE) -> DataFrame:
    """(key, freq, slice): in falling order of frequency each goes to the slice with the least load, ties to the lower number.

    Words of one frequency weigh alike, so the driver only sees how many there are
    of each frequency (at most the root of twice the tokens) and decides in which
    turns the slices take them; words find their places by their number in the order.
    """
    if p < 1:
        raise ValueError("p must be at least 1")
    spark = freqs.sparkSession
    freqs = cut(freqs.select(key, F.col("freq").cast("long").alias("freq")))
    loads, above, plan = np.zeros(p, np.int64), 0, []
    for r in freqs.groupBy("freq").count().orderBy(F.col("freq").desc()).collect():
        weight, n = r["freq"], r["count"]
        if n <= one_by_one:
            heap = [(int(x), s) for s, x in enumerate(loads)]
            heapq.heapify(heap)
            places = []
            for _ in range(n):
                load, s = heap[0]
                heapq.heapreplace(heap, (load + weight, s))
                places.append(s)
            plan.append((weight, above, places, None))
            np.add.at(loads, places, weight)
        else:
            got = _level(loads, weight, n)
            plan.append((weight, above, None, _cycles(loads, weight, n)))
            loads += got * weight
        above += n
    table = spark.createDataFrame(plan, "_freq long, _above long, _places array<int>, _cycles array<struct<start: long, slices: array<int>>>")
    rows = numbered(freqs, [F.col("freq").desc(), F.col(key)]).join(table, F.col("freq") == F.col("_freq"))
    at = F.col("row") - F.col("_above")
    last = F.element_at(F.filter("_cycles", lambda c: c["start"] <= at), -1)
    turn = F.get(last["slices"], F.pmod(at - last["start"], F.size(last["slices"])).cast("int"))
    return rows.select(key, "freq", F.coalesce(F.get("_places", at.cast("int")), turn).cast("int").alias("slice"))


def shuffle_order(key: str, seed: int):
    return [md5_uniform("shuffle", seed, F.col(key)), F.col(key)]


def slice_static(freqs: DataFrame, p: int, seed: int = 42, key: str = "word") -> DataFrame:
    """Shuffled, then as many words a slice; the first slices get one more if it doesn't come out even."""
    rows = numbered(freqs.select(key, "freq"), shuffle_order(key, seed))
    n = freqs.count()
    small, more = divmod(n, p)
    edge, at = more * (small + 1), F.col("row")
    late = F.lit(more) + F.floor((at - edge) / F.lit(max(small, 1)))
    return rows.select(key, "freq", F.when(at < edge, F.floor(at / F.lit(small + 1))).otherwise(late).cast("int").alias("slice"))


def slice_dynamic(freqs: DataFrame, p: int, seed: int = 42, key: str = "word") -> DataFrame:
    """Shuffled, then contiguous slices that differ in words but hold about as many tokens."""
    total = freqs.agg(F.sum("freq")).first()[0] or 1
    rows = numbered(freqs.select(key, "freq"), shuffle_order(key, seed), ("freq",))
    return rows.select(key, "freq", F.floor((F.col("upto_freq") - F.col("freq")) * p / F.lit(total)).cast("int").alias("slice"))


SLICERS = {"greedy": lambda f, p, seed=42, key="word": slice_greedy(f, p, key), "static": slice_static, "dynamic": slice_dynamic}


def imbalance(slices: DataFrame, p: int) -> DataFrame:
    """One row: largest load over mean load, less 1; empty slices count in the mean."""
    loads = slices.groupBy("slice").agg(F.sum("freq").alias("load"))
    return loads.agg(F.lit(p).alias("p"), F.round(F.max("load") * p / F.sum("load") - 1, 9).alias("imbalance"))


def imbalance_floor(freqs: DataFrame, ps: list[int]) -> DataFrame:
    """(p, floor): what the most frequent word alone makes unavoidable."""
    one = freqs.agg(F.max("freq").alias("top"), F.sum("freq").alias("total"))
    grid = one.select(F.explode(F.array(*[F.lit(p) for p in ps])).alias("p"), "top", "total")
    return grid.select("p", F.round(F.greatest(F.lit(0.0), F.col("top") * F.col("p") / F.col("total") - 1), 9).alias("floor"))


def hash_slice(key: str, p: int, kind: str):
    """A slice by the documented draw, for grids that other engines follow."""
    return F.floor(md5_uniform(kind, 42, F.col(key)) * F.lit(float(p))).cast("int")


def with_slices(state: DataFrame, p: int) -> DataFrame:
    return state.withColumn("row_slice", hash_slice("doc", p, "row")).withColumn("col_slice", hash_slice("word", p, "col"))


def grid_counts(state: DataFrame) -> DataFrame:
    return state.groupBy("row_slice", "col_slice").agg(F.count(F.lit(1)).alias("tokens"))


def exchange_bytes(grid: DataFrame, m: int, key_bytes: int = 16) -> DataFrame:
    """One row: tokens off the diagonal, which change workers between a row and a column visit, and their bytes."""
    moved = F.sum(F.when(F.col("row_slice") != F.col("col_slice"), F.col("tokens")).otherwise(0))
    return grid.agg(F.sum("tokens").alias("tokens"), moved.alias("moved"), (moved * (4 * (m + 1) + key_bytes)).alias("bytes"))


def moved_tokens(state: DataFrame, ps: list[int]) -> DataFrame:
    """(p, tokens, moved): what `exchange_bytes` says of the grid of p slices, for all p in one pass with one draw a document and word."""
    u = state.select(md5_uniform("row", 42, F.col("doc")).alias("r"), md5_uniform("col", 42, F.col("word")).alias("c"))
    sliced = lambda x, p: F.floor(F.col(x) * F.lit(float(p)))
    one = u.agg(F.count(F.lit(1)).alias("tokens"), *[F.sum((sliced("r", p) != sliced("c", p)).cast("long")).alias(f"m{p}") for p in ps])
    return one.select(F.explode(F.array(*[F.struct(F.lit(p).alias("p"), "tokens", F.col(f"m{p}").alias("moved")) for p in ps])).alias("x")).select("x.*")


def block_counts(state: DataFrame, b: int) -> DataFrame:
    """(row_slice, col_slice, row_block, col_block, tokens): each cell of the grid in b x b blocks."""
    fine = lambda key, kind: F.floor(md5_uniform(kind, 43, F.col(key)) * F.lit(float(b))).cast("int")
    return state.groupBy("row_slice", "col_slice", fine("doc", "row").alias("row_block"), fine("word", "col").alias("col_block")).agg(F.count(F.lit(1)).alias("tokens"))


def pipeline_makespan(blocks: list[list[int]], rate: float, bandwidth: float) -> float:
    """Seconds until the last block of each worker is computed and sent, when block i is sent while block i + 1 is computed.

    blocks: tokens of each worker's blocks in order; rate in tokens/s, bandwidth in tokens/s.
    """
    worst = 0.0
    for own in blocks:
        computed = sent = 0.0
        for tokens in own:
            computed += tokens / rate
            sent = max(sent, computed) + tokens / bandwidth
        worst = max(worst, sent)
    return worst


def shared_state_bytes(state: DataFrame, k: int, workers: int) -> DataFrame:
    """One row: bytes refreshed an iteration when word counts are shared, and when only topic totals are."""
    cells = state.select("word", "z").distinct().agg(F.count(F.lit(1)).alias("cells"))
    return cells.select((F.col("cells") * 8 * workers).alias("word_counts"), F.lit(8 * k * workers).cast("long").alias("totals_only"))

"""A sparse matrix of token entries that is visited by row or by column, and its layouts."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topicforge.samplers.two_phase import whole_groups


class TokenMatrix:
    """Entries (row, col, data...) with a fixed pattern: cells hold none, one or many entries, and only the payload changes.

    A visit gives a user function all entries of whole rows (or columns) as an
    Arrow table; it returns the same entries with another payload.  Visits in
    sequence are deferred, and two visits of the same kind need one exchange.
    """

    def __init__(self, entries: DataFrame, row: str, col: str, by: str | None = None):
        self.df, self.row, self.col, self.by = entries, row, col, by

    @classmethod
    def from_entries(cls, df: DataFrame, row: str, col: str, data: list[str]) -> "TokenMatrix":
        if {row, col} & set(data) or row == col:
            raise ValueError("row, col and data must be different columns")
        return cls(df.select(row, col, *data), row, col)

    def _map(self, key: str, fn: Callable[[pa.Table], pa.Table], engine: str) -> "TokenMatrix":
        other = self.col if key == self.row else self.row
        schema = self.df.schema
        keys = (self.row, self.col)

        def visit(table: pa.Table) -> pa.Table:
            out = fn(table)
            if len(out) != len(table) or any(not out[k].equals(table[k]) for k in keys):
                raise ValueError("a visit may change the payload only, not keys or the number of entries")
            return out.select(table.column_names)

        if engine == "shuffle":  # regroup, update, emit again
            df = self.df.groupBy(key).applyInArrow(visit, schema)
            return TokenMatrix(df, self.row, self.col, key)
        clustered = self.df if self.by == key else self.df.repartition(key)
        ordered = clustered.sortWithinPartitions(key, other)

        def run(batches):
            # batches are put together once for each table of whole rows, and not anew with every batch
            for whole in whole_groups(batches, key):
                yield from _visited(whole.combine_chunks(), key, visit)

        return TokenMatrix(ordered.mapInArrow(run, schema), self.row, self.col, key)

    def map_rows(self, fn: Callable[[pa.Table], pa.Table], engine: str = "sorted") -> "TokenMatrix":
        return self._map(self.row, fn, engine)

    def map_columns(self, fn: Callable[[pa.Table], pa.Table], engine: str = "sorted") -> "TokenMatrix":
        return self._map(self.col, fn, engine)

    def reduce(self, *aggregates) -> DataFrame:
        """What a visit gives to all, such as topic totals."""
        return self.df.agg(*aggregates)

    def entries(self) -> DataFrame:
        return self.df


def _visited(table: pa.Table, key: str, visit: Callable[[pa.Table], pa.Table]):
    import numpy as np

    keys = table[key].to_numpy()
    edges = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
    for a, b in zip(edges[:-1], edges[1:], strict=True):
        if b > a:
            yield from visit(table.slice(a, b - a)).to_batches()


def dense_rank_in_group(value: str, out: str) -> Callable[[pa.Table], pa.Table]:
    """A visit that writes each entry's dense rank by a column within its row or column, from 1."""

    def fn(table: pa.Table) -> pa.Table:
        import numpy as np

        rank = np.unique(table[value].to_numpy(), return_inverse=True)[1] + 1
        at = table.column_names.index(out)
        return table.set_column(at, table.schema.field(out), pa.array(rank, table.schema.field(out).type))

    return fn


def matrix_cells(entries: DataFrame, row: str, col: str) -> DataFrame:
    """(multiplicity, cells): how many cells hold so many entries."""
    cells = entries.groupBy(row, col).agg(F.count(F.lit(1)).alias("multiplicity"))
    return cells.groupBy("multiplicity").agg(F.count(F.lit(1)).alias("cells"))


def row_pointers(entries: DataFrame) -> DataFrame:
    """(doc, pos, word, at): for each row its entries' places in their columns, columns being stored sorted by row."""
    place = Window.partitionBy("word").orderBy("doc", "pos")
    return entries.select("doc", "pos", "word", (F.row_number().over(place) - 1).cast("long").alias("at"))


def monotone_access(entries: DataFrame) -> DataFrame:
    """(entries, falls): how often the row of a column's entry is smaller than the one before it in the stored order."""
    before = F.lag("doc").over(Window.partitionBy("word").orderBy("wpos"))
    return entries.select(before.alias("b"), "doc").agg(F.count(F.lit(1)).alias("entries"), F.count_if(F.col("b") > F.col("doc")).alias("falls"))


def dual_layout_sync(by_row: DataFrame, by_col: DataFrame) -> DataFrame:
    """The row layout with labels brought over from the column layout."""
    return by_row.drop("z").join(by_col.select("doc", "pos", "z"), ["doc", "pos"]).select("doc", "pos", "word", "z")

"""A data source for text triplets: three header lines (documents, words, non-zeros), then `doc word count` a line.

`path` is one file with its header, or a folder of part files beside a header, in
any store that pyarrow reaches; files are read in ranges of bytes by the tasks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from topicforge.plans.lineage import write_text


def write_triplets(bow: DataFrame, path: str) -> None:
    """(doc, word, count) as part files under path, and the header beside them."""
    lines = bow.select(F.concat_ws(" ", F.col("doc"), F.col("word"), F.col("count")).alias("value"))
    lines.write.text(f"{path}/parts")
    about = bow.agg(F.countDistinct("doc").alias("d"), F.countDistinct("word").alias("w"), F.count(F.lit(1)).alias("n")).first()
    write_text(bow.sparkSession, f"{path}/header", f"{about['d']}\n{about['w']}\n{about['n']}\n")


def _store(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


class TripletSource(DataSource):
    """spark.read.format('triplets').option('path', a file or a folder of write_triplets).option('split_bytes', 1 << 26).load()"""

    @classmethod
    def name(cls) -> str:
        return "triplets"

    def schema(self) -> str:
        return "doc long, word int, count long"

    def reader(self, schema) -> "TripletReader":
        return TripletReader(self.options["path"], int(self.options.get("split_bytes", str(1 << 26))))


class TripletReader(DataSourceReader):
    def __init__(self, path: str, split_bytes: int):
        self.path, self.split_bytes = path, split_bytes

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, path = _store(self.path)
        if store.get_file_info(path).type == fs.FileType.Directory:
            found = store.get_file_info(fs.FileSelector(f"{path}/parts"))
            files = [(f.path, f.size, 0) for f in found if f.type == fs.FileType.File and f.size and not f.base_name.startswith(("_", "."))]
        else:
            with store.open_input_file(path) as f:
                head, lines = b"", 0
                while lines < 3 and (more := f.read(1 << 12)):
                    head += more
                    lines = head.count(b"\n")
            first = len(head) if lines < 3 else sum(len(x) + 1 for x in head.split(b"\n", 3)[:3])
            files = [(path, store.get_file_info(path).size, first)]
        out = []
        for name, size, first in files:
            out += [InputPartition((name, a, min(a + self.split_bytes, size), first)) for a in range(first, size, self.split_bytes)]
        return out or [InputPartition(None)]

    def read(self, partition: InputPartition):
        """The lines that begin in the byte range."""
        if partition.value is None:
            return
        name, a, b, first = partition.value
        store, _ = _store(self.path)
        with store.open_input_file(name) as f:
            at = a if a == first else a - 1
            f.seek(at)
            kept, skip = b"", a != first
            while more := f.read(1 << 16):
                block = kept + more
                while True:
                    end = block.find(b"\n")
                    if end < 0:
                        break
                    line, block = block[:end], block[end + 1 :]
                    if skip:
                        skip = False
                    elif at >= b:
                        return
                    elif line.strip():
                        doc, word, n = line.split()
                        yield int(doc), int(word), int(n)
                    at += end + 1
                kept = block
            if kept.strip() and not skip and at < b:
                doc, word, n = kept.split()
                yield int(doc), int(word), int(n)

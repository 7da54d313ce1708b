"""A Spark data source that reads an encoded index as postings.

Filters on list_id reach the reader: a partition is a bucket of the index, buckets
without a wanted list are never opened. Files are read with pyarrow's file systems,
so paths may be local ones that all workers see or those of a store that it knows;
blocks are decoded many at a time and go out as Arrow batches."""

from __future__ import annotations

import json

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, In, InputPartition

#: Blocks that are decoded at once.
SLICE = 256


def _open(path: str):
    """A file system and the path in it."""
    from pyarrow import fs

    if "://" not in path:
        path = "file:///" + path.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(path)


class IndexPartition(InputPartition):
    def __init__(self, bucket: int):
        self.bucket = bucket


class IndexReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        self.lists: set[int] | None = None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("list_id",):
                self.lists = {f.value} if self.lists is None else self.lists & {f.value}
            elif isinstance(f, In) and f.attribute == ("list_id",):
                self.lists = set(f.value) if self.lists is None else self.lists & set(f.value)
            yield f  # Spark checks again

    def _manifest(self) -> dict:
        from pyarrow import fs

        files, path = _open(self.path)
        found = files.get_file_info(fs.FileSelector(f"{path}/manifest"))
        name = next(x.path for x in sorted(found, key=lambda x: x.path) if x.base_name.startswith("part-"))
        with files.open_input_stream(name) as f:
            return json.loads(json.loads(f.read())["manifest"])

    def partitions(self):
        n = self._manifest()["buckets"]
        found = range(n) if self.lists is None else sorted({i % n for i in self.lists})
        return [IndexPartition(b) for b in found]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa
        import pyarrow.dataset as ds
        from pyarrow import fs

        from intlists.baselines import registry
        from intlists.operators import decode as D
        from intlists.operators.codebook import Book

        made = self._manifest()
        files, path = _open(self.path)
        books: dict = {"docids": {}, "freqs": {}}
        rows = ds.dataset(f"{path}/codebook", filesystem=files, format="parquet").to_table().sort_by([("context", "ascending"), ("code", "ascending")]).to_pylist()
        for r in rows:
            book = books[r["stream"]].setdefault(r["context"], Book(r["b"], r["width"], made["size"], [], made["value_bits"]))
            if r["kind"] == "target":
                book.targets.append(tuple(r["target"]))
        lay = D.layouts(books, made["layout"])
        keep = None if self.lists is None else ds.field("list_id").isin(sorted(self.lists))
        names = ["list_id", "block_no", "n", "base", "selector", "units", "payload"]
        both = []
        for stream in ("docids", "freqs"):
            folder = f"{path}/blocks/stream={stream}/list_bucket={partition.bucket}"
            if files.get_file_info(folder).type == fs.FileType.NotFound:
                return
            found = ds.dataset(folder, filesystem=files, format="parquet").to_table(columns=names, filter=keep)
            both.append(found.sort_by([("list_id", "ascending"), ("block_no", "ascending")]).combine_chunks())
        for a in range(0, both[0].num_rows, SLICE):
            out = []
            for k, part in enumerate(t.slice(a, SLICE).combine_chunks() for t in both):
                col = lambda c: np.asarray(part.column(c).combine_chunks()).astype(np.int64)  # noqa: B023, E731
                counts = col("n")
                own = np.full(len(counts), k == 0)
                payload = part.column("payload").combine_chunks()
                vals, _ = D.decode_rows(own, col("selector"), col("units"), counts, payload, books, lay, made["size"], "flat", made["tail"])
                out.append(registry.absolute(vals, counts, own, col("base")))
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(col("list_id"), counts)), pa.array(out[0]), pa.array(out[1])], names=["list_id", "d", "f"])


class IndexSource(DataSource):
    @classmethod
    def name(cls):
        return "intlists"

    def schema(self):
        return "list_id bigint, d bigint, f bigint"

    def reader(self, schema):
        return IndexReader(self.options["path"])

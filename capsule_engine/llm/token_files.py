"""Token ids in Arrow's random-access stream file format, batches of fixed-size lists (operator 3).

A part holds the ids of consecutive documents as one stream, cut into sequences of equal length. Each
record batch has `ids` (fixed-size list of unsigned integers) and `mask` (fixed-size list of booleans,
false where the last sequence is padded); a reader maps the file and gets any sequence as a view, without a
copy. A second file beside it lists the documents: doc_id, first id and number of ids within the part.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import fresh_path, text_rows
from .tokens import default_tokenizer, encoded_batches


def _open(uri: str):
    return pafs.FileSystem.from_uri(uri)


class SequenceWriter:
    """Writes a stream of ids as equal-length sequences; memory is one record batch."""

    def __init__(self, sink, length: int = 2048, rows: int = 512, dtype: str = "uint16"):
        self.length, self.rows, self.dtype = length, rows, np.dtype(dtype)
        self.schema = pa.schema(
            [pa.field("ids", pa.list_(pa.from_numpy_dtype(self.dtype), length), False), pa.field("mask", pa.list_(pa.bool_(), length), False)],
            metadata={"length": str(length), "rows": str(rows)},
        )
        self.out = pa.ipc.new_file(sink, self.schema)
        self.whole = pa.array(np.ones(length * rows, bool))
        self.held: list[np.ndarray] = []
        self.n_held = self.n_ids = 0

    def add(self, ids: np.ndarray) -> None:
        top = np.iinfo(self.dtype).max
        if ids.size and int(ids.max()) > top:
            raise ValueError(f"id above {top}: choose a wider dtype")
        self.held.append(ids.astype(self.dtype))
        self.n_held += ids.size
        self.n_ids += ids.size
        if self.n_held >= self.length * self.rows:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        flat = np.concatenate(self.held) if self.held else np.empty(0, self.dtype)
        full = self.length * self.rows
        at = 0
        while flat.size - at >= full:
            self._batch(flat[at : at + full], full)
            at += full
        flat = flat[at:]
        if last and flat.size:
            n = -(-flat.size // self.length) * self.length
            padded = np.zeros(n, self.dtype)
            padded[: flat.size] = flat
            self._batch(padded, flat.size)
            flat = flat[:0]
        self.held, self.n_held = [flat], flat.size

    def _batch(self, flat: np.ndarray, used: int) -> None:
        mask = self.whole if used == self.length * self.rows else pa.array(np.arange(flat.size) < used)
        self.out.write_batch(pa.record_batch([pa.FixedSizeListArray.from_arrays(pa.array(flat), self.length), pa.FixedSizeListArray.from_arrays(mask, self.length)], schema=self.schema))

    def close(self) -> None:
        self._flush(True)
        self.out.close()


class SequenceReader:
    """Random access to the sequences of one part."""

    def __init__(self, uri: str):
        """uri: a part; sequences are views of the file where it can be mapped, else of the batch that was read."""
        fs, path = _open(uri)
        self.source = pa.memory_map(path) if isinstance(fs, pafs.LocalFileSystem) else fs.open_input_file(path)
        self.file = pa.ipc.open_file(self.source)
        self.length, self.rows = int(self.file.schema.metadata[b"length"]), int(self.file.schema.metadata[b"rows"])
        self.at, self.flat = -1, np.empty(0)

    def sequence(self, k: int) -> tuple[np.ndarray, pa.BooleanArray]:
        """The ids and the mask of sequence k, both views of the mapped file; the mask's bits stay packed, as Arrow has them."""
        batch = self.file.get_batch(k // self.rows)
        at = (k % self.rows) * self.length
        ids = batch.column(0).flatten().to_numpy(zero_copy_only=True)[at : at + self.length]
        return ids, batch.column(1).flatten().slice(at, self.length)

    def _flat(self, k: int) -> np.ndarray:
        """The ids of record batch k; the last one asked for is kept at hand."""
        if self.at != k:
            self.at, self.flat = k, self.file.get_batch(k).column(0).flatten().to_numpy(zero_copy_only=True)
        return self.flat

    def span(self, start: int, n: int):
        """The ids from start on, n of them, in views of one record batch each."""
        per = self.length * self.rows
        while n > 0:
            flat = self._flat(start // per)
            piece = flat[start % per : start % per + n]
            yield piece
            start, n = start + piece.size, n - piece.size

    def close(self) -> None:
        self.source.close()


@dataclass(frozen=True)
class TokenFiles:
    root: str
    manifest: DataFrame  # part, n_docs, n_tokens

    def documents(self) -> DataFrame:
        """One row per document, all from the files: doc_id, start, n_tokens, ids_crc32."""
        return read_documents(self)


_INDEX = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])


def write_tokens(docs: DataFrame, root: str | None = None, tokenizer: str | None = None, end_id: int = 1, length: int = 2048, rows: int = 512, dtype: str = "uint16", id_col: str = "doc_id", text_col: str = "text") -> TokenFiles:
    """Encodes whole texts, adds end_id to each and writes the parts in ascending doc_id order.

    Null and empty texts give the end id alone; a null doc_id comes first; rows that repeat are all written; rows of one
    doc_id stand in the order of a hash of their texts (then of the texts); other columns are ignored; an empty table gives no part. A task writes under a name of its own attempt and renames it at
    its end, so that a repeated attempt leaves the same part. Rows are dealt by ranges of doc_id.
    """
    spark = docs.sparkSession
    root, tokenizer = root or fresh_path(spark, "token-files"), tokenizer or default_tokenizer()

    def write(batches):
        from pyspark import TaskContext

        context = TaskContext.get()
        part, attempt = context.partitionId(), context.taskAttemptId()
        fs, base = _open(root)
        fs.create_dir(base, recursive=True)
        names = {k: (f"{base}/_{part}-{attempt}.{k}", f"{base}/part-{part:06d}.{k}") for k in ("ids", "docs")}
        writer = index = None
        end = np.uint32(end_id).astype("<u4").tobytes()
        n_docs, start = 0, 0
        for ids, encoded in encoded_batches(batches, tokenizer):
            if writer is None:
                sinks = {k: fs.open_output_stream(a) for k, (a, _) in names.items()}
                writer, index = SequenceWriter(sinks["ids"], length, rows, dtype), pa.ipc.new_file(sinks["docs"], _INDEX)
            counts = [len(raw) // 4 + 1 for raw in encoded]
            writer.add(np.frombuffer(end.join(encoded) + end, dtype="<u4"))
            starts = start + np.cumsum([0, *counts[:-1]])
            index.write_batch(pa.record_batch([pa.array(ids, pa.int64()), pa.array(starts, pa.int64()), pa.array(counts, pa.int64())], schema=_INDEX))
            n_docs, start = n_docs + len(ids), start + sum(counts)
        if writer is not None:
            writer.close()
            index.close()
            for k, (a, b) in names.items():
                sinks[k].close()
                fs.move(a, b)
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in (part, n_docs, start)], ["part", "n_docs", "n_tokens"])

    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text")]  # an id that many rows have is dealt over tasks
    parts = text_rows(docs, id_col, text_col).repartitionByRange(*order).sortWithinPartitions(*order, "text")
    path = fresh_path(spark, "token-manifest")
    parts.mapInArrow(write, "part long, n_docs long, n_tokens long").write.parquet(path)
    return TokenFiles(root, spark.read.schema("part long, n_docs long, n_tokens long").parquet(path))


def read_documents(files: TokenFiles) -> DataFrame:
    root = files.root

    def read(batches):
        fs, base = _open(root)
        for batch in batches:
            for part, first in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                reader = SequenceReader(f"{root}/part-{part:06d}.ids")
                with fs.open_input_file(f"{base}/part-{part:06d}.docs") as source:
                    index = pa.ipc.open_file(source)
                    for k in range(index.num_record_batches):
                        rows = index.get_batch(k)
                        starts, counts = rows.column(1).to_numpy(), rows.column(2).to_numpy()
                        crcs = []
                        for s, n in zip(starts.tolist(), counts.tolist()):
                            crc = 0
                            for piece in reader.span(s, n):
                                crc = zlib.crc32(piece.astype("<u4").tobytes(), crc)
                            crcs.append(crc)
                        yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(starts + first), rows.column(2), pa.array(crcs, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])
                reader.close()

    # one row per part: the window below is over the parts only
    before = F.sum("n_tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    ordered = files.manifest.select("part", F.coalesce(before, F.lit(0)).alias("first"))
    n = max(1, files.manifest.count())
    return ordered.repartitionByRange(n, "part").mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")

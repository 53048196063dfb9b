"""Token ids in Arrow IPC files with fixed-size-list batches.

Documents are dealt by ranges of their id, encoded, and laid end to end in sequences of one length; each range becomes
one file whose record batches hold a fixed-size list of ids and a fixed-size list of booleans (the mask: false marks
padding, which only a file's last sequence has). Nothing in the file is compressed or offset-coded, so sequence k lies at a
computable place and a memory map reads it without a copy. A second small file keeps, per document, its id, first
position within the file and length.

A task writes under a name of its own and then moves the file to its place, so a task that is run again does no harm.

Defined cases: null text counts as empty; an empty text is the end id alone; null ids come first and equal ids follow
each other ordered by a hash of their text; an empty table gives no files and no rows; other columns are not read.
"""

from __future__ import annotations

import json
import uuid
import zlib
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe_backtrack import byte_alphabet
from .shared import fresh_path, partitions, whole_text

SEQUENCE = 2048
SEQUENCES_PER_BATCH = 128


@dataclass(frozen=True)
class TokenFile:
    """One written file and what it holds."""

    order: int
    path: str
    index_path: str
    documents: int
    tokens: int


class ByteLevelBPE:
    """Encoder for a byte-level tokenizers JSON file: its entries are turned into byte ranks, and special strings in a text become their ids."""

    def __init__(self, path: str):
        from cmpjoin import _tokenizer_assets
        import tiktoken

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        to_byte = {c: b for b, c in enumerate(byte_alphabet())}
        special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        ranks = {bytes(to_byte[c] for c in entry): ident for entry, ident in spec["model"]["vocab"].items() if entry not in special}
        self.size = max([*ranks.values(), *special.values()]) + 1
        self._enc = tiktoken.Encoding("file", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)
        self._special = set(special)

    def encode(self, text: str) -> list[int]:
        return self._enc.encode(text, allowed_special=self._special, disallowed_special=())


@lru_cache(2)
def byte_encoder(path: str) -> ByteLevelBPE:
    return ByteLevelBPE(path)


def id_type(vocab_size: int) -> np.dtype:
    return np.dtype("<u2") if vocab_size <= 1 << 16 else np.dtype("<u4")


class SequenceWriter:
    """Packs id arrays into sequences and writes them batch by batch; holds one batch at most."""

    def __init__(self, sink, dtype: np.dtype, length: int = SEQUENCE, per_batch: int = SEQUENCES_PER_BATCH):
        self.length, self.room, self.dtype = length, length * per_batch, dtype
        self.schema = pa.schema([("input_ids", pa.list_(pa.from_numpy_dtype(dtype), length)), ("mask", pa.list_(pa.bool_(), length))])
        self.out = pa.ipc.new_file(sink, self.schema)
        self.buffer, self.used, self.total = np.zeros(self.room, dtype), 0, 0

    def add(self, ids: np.ndarray) -> None:
        self.total += len(ids)
        while len(ids):
            take = min(len(ids), self.room - self.used)
            self.buffer[self.used : self.used + take] = ids[:take]
            self.used, ids = self.used + take, ids[take:]
            if self.used == self.room:
                self._flush()

    def _flush(self) -> None:
        full = -(-self.used // self.length) * self.length
        values = self.buffer[:full].copy()
        values[self.used :] = 0
        mask = np.arange(full) < self.used
        cols = [pa.FixedSizeListArray.from_arrays(pa.array(values), self.length), pa.FixedSizeListArray.from_arrays(pa.array(mask), self.length)]
        self.out.write_batch(pa.RecordBatch.from_arrays(cols, schema=self.schema))
        self.used = 0

    def close(self) -> None:
        if self.used:
            self._flush()
        self.out.close()


def write_token_files(docs: DataFrame, tokenizer_path: str, out_uri: str | None = None, end_id: int = 0, length: int = SEQUENCE, files: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> list[TokenFile]:
    """Write all documents in ascending id order; the list has one small entry per file."""
    spark = docs.sparkSession
    out_uri = out_uri or fresh_path(spark, "token-files")
    files = files or partitions(spark)
    rows = docs.select(docs[id_col].alias("doc_id"), whole_text(text_col).alias("text"))
    tie = F.xxhash64("text")
    dealt = rows.repartitionByRange(files, "doc_id", tie).sortWithinPartitions("doc_id", tie)

    def run(batches):
        enc = byte_encoder(tokenizer_path)
        dtype = id_type(enc.size)
        order = TaskContext.get().partitionId()
        store, base = fs.FileSystem.from_uri(out_uri)
        store.create_dir(base, recursive=True)
        name, tag = f"{base}/part-{order:06d}", uuid.uuid4().hex
        writer = sink = None
        keys, sizes = [], []
        for batch in batches:
            keys.append(batch.column(0))
            for text in batch.column(1):
                if writer is None:
                    sink = store.open_output_stream(f"{name}.{tag}.tmp")
                    writer = SequenceWriter(sink, dtype, length)
                ids = np.array([*enc.encode(text.as_py()), end_id], dtype)
                sizes.append(len(ids))
                writer.add(ids)
        if writer is None:
            return
        writer.close()
        sink.close()
        size = np.array(sizes, np.int64)
        index = pa.table([pa.chunked_array(keys), np.cumsum(size) - size, size], names=["doc_id", "start", "n_tokens"])
        with store.open_output_stream(f"{name}.{tag}.idx.tmp") as f, pa.ipc.new_file(f, index.schema) as w:
            w.write_table(index, max_chunksize=65536)
        store.move(f"{name}.{tag}.tmp", f"{name}.{tag}.arrow")
        store.move(f"{name}.{tag}.idx.tmp", f"{name}.{tag}.idx.arrow")
        at = f"{out_uri}/part-{order:06d}.{tag}"
        yield pa.RecordBatch.from_pydict({"order": [order], "path": [f"{at}.arrow"], "index_path": [f"{at}.idx.arrow"], "documents": [len(sizes)], "tokens": [writer.total]})

    done = dealt.mapInArrow(run, "order bigint, path string, index_path string, documents bigint, tokens bigint").collect()  # one row per file
    return sorted((TokenFile(**r.asDict()) for r in done), key=lambda f: f.order)


def open_ipc(uri: str):
    store, path = fs.FileSystem.from_uri(uri)
    source = pa.memory_map(path) if isinstance(store, fs.LocalFileSystem) else store.open_input_file(path)
    return pa.ipc.open_file(source)


class TokenFileReader:
    """Random access to the sequences of one file."""

    def __init__(self, uri: str):
        self.file = open_ipc(uri)
        self.length = self.file.schema.field("input_ids").type.list_size
        self._at = (-1, None, None)

    def batch(self, k: int) -> tuple[np.ndarray, pa.Array]:
        """Ids (a view, rows are sequences) and mask of batch k."""
        if self._at[0] != k:
            b = self.file.get_batch(k)
            self._at = (k, b.column(0).flatten().to_numpy(zero_copy_only=True).reshape(-1, self.length), b.column(1).flatten())
        return self._at[1:]

    def sequence(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        first = self.batch(0)[0].shape[0]
        ids, mask = self.batch(k // first)
        row = k % first
        return ids[row], mask.slice(row * self.length, self.length).to_numpy(zero_copy_only=False)

    def span(self, start: int, size: int):
        """The ids of a document, as one view for each batch that it touches."""
        room = self.batch(0)[0].size
        while size > 0:
            ids, _ = self.batch(start // room)
            part = ids.reshape(-1)[start % room : start % room + size]
            yield part
            start, size = start + len(part), size - len(part)


def read_documents(spark: SparkSession, files: list[TokenFile], id_type_name: str = "bigint") -> DataFrame:
    """Per document, from the files: id, start among all ids, n_tokens, crc32 of its ids as little-endian 32-bit integers. Files are read in parallel."""
    schema = f"doc_id {id_type_name}, start bigint, n_tokens bigint, ids_crc32 bigint"
    if not files:
        return spark.createDataFrame([], schema)
    before, rows = 0, []
    for f in files:
        rows.append((f.path, f.index_path, before))
        before += f.tokens
    todo = spark.createDataFrame(rows, "path string, index_path string, base bigint").repartition(len(rows))

    def run(batches):
        for batch in batches:
            for path, index_path, base in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                reader, index = TokenFileReader(path), open_ipc(index_path)
                for k in range(index.num_record_batches):
                    part = index.get_batch(k)
                    start, size = part.column(1).to_numpy(), part.column(2).to_numpy()
                    crc = np.zeros(len(start), np.int64)
                    for i, (s, n) in enumerate(zip(start.tolist(), size.tolist(), strict=True)):
                        c = 0
                        for piece in reader.span(s, n):
                            c = zlib.crc32(piece.astype("<u4"), c)
                        crc[i] = c
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.array(start + base), part.column(2), pa.array(crc)], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return todo.mapInArrow(run, schema)

"""Token files: ids of documents in ascending id order, Simple-8b coded, with a block index and a document table.

A file is: magic, then the coded words of all blocks, then word offsets of the blocks (int64), then for each document
its id (int64), a null flag (uint8) and its number of ids (int64), then a fixed footer (counts, end magic).
"""

from __future__ import annotations

import struct
import uuid

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import simple8b
from .common import batch, new_path, open_fs, staged
from .tokens import encoder, vocabulary

MAGIC = b"S8BTOK01"
FOOTER = struct.Struct("<qqqq8s")  # words, blocks, documents, ids, magic
MANIFEST = "partition int, turn int, path string, n_docs long, n_ids long"
CHUNK = 512 * simple8b.BLOCK  # ids coded or decoded at once


class Writer:
    """One file, written as ids come; only the index and the document table stay in memory."""

    def __init__(self, url: str):
        fs, path = open_fs(url)
        self.url, self.out = url, fs.open_output_stream(path)
        self.out.write(MAGIC)
        self.ids, self.held = [], 0
        self.words, self.offsets, self.docs, self.lens, self.total = 0, [np.zeros(1, np.int64)], [], [], 0

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.docs.append(doc_id)
        self.lens.append(len(ids))
        self.total += len(ids)
        self.ids.append(ids)
        self.held += len(ids)
        if self.held >= CHUNK:
            self._code(self.held // simple8b.BLOCK * simple8b.BLOCK)

    def _code(self, n: int) -> None:
        ids = np.concatenate(self.ids) if self.ids else np.empty(0, np.uint32)
        words, offsets = simple8b.encode(ids[:n])
        self.out.write(words.astype("<u8").tobytes())
        self.offsets.append(offsets[1:] + self.words)
        self.words += len(words)
        self.ids, self.held = [ids[n:]], len(ids) - n

    def close(self) -> None:
        self._code(self.held)
        offsets = np.concatenate(self.offsets)
        self.out.write(offsets.astype("<i8").tobytes())
        self.out.write(np.array([d or 0 for d in self.docs], "<i8").tobytes())
        self.out.write(np.array([d is None for d in self.docs], "u1").tobytes())
        self.out.write(np.array(self.lens, "<i8").tobytes())
        self.out.write(FOOTER.pack(self.words, len(offsets) - 1, len(self.docs), self.total, MAGIC))
        self.out.close()


def read_file(url: str):
    """Yield (doc_id or None, start in the file, ids as little-endian uint32), decoding a chunk of blocks at a time."""
    fs, path = open_fs(url)
    with fs.open_input_file(path) as f:
        end = f.size()
        n_words, n_blocks, n_docs, n_ids, magic = FOOTER.unpack(f.read_at(FOOTER.size, end - FOOTER.size))
        if magic != MAGIC or f.read_at(8, 0) != MAGIC:
            raise ValueError(f"{url} is not a token file")
        at = 8 + 8 * n_words
        offsets = np.frombuffer(f.read_at(8 * (n_blocks + 1), at), "<i8")
        at += 8 * (n_blocks + 1)
        docs = np.frombuffer(f.read_at(8 * n_docs, at), "<i8")
        null = np.frombuffer(f.read_at(n_docs, at + 8 * n_docs), "u1")
        lens = np.frombuffer(f.read_at(8 * n_docs, at + 9 * n_docs), "<i8")
        step = CHUNK // simple8b.BLOCK
        have, block, start = np.empty(0, "<u4"), 0, 0
        for doc, gone, n in zip(docs.tolist(), null.tolist(), lens.tolist(), strict=True):
            parts = [have]
            got = len(have)
            while got < n:
                last = min(block + step, n_blocks)
                lo, hi = int(offsets[block]), int(offsets[last])
                words = np.frombuffer(f.read_at(8 * (hi - lo), 8 + 8 * lo), "<u8")
                ids = simple8b.decode(words, offsets[block : last + 1] - lo, min(last * simple8b.BLOCK, n_ids) - block * simple8b.BLOCK).astype("<u4")
                parts.append(ids)
                got += len(ids)
                block = last
            have = np.concatenate(parts) if len(parts) > 1 else have
            yield (None if gone else doc), start, have[:n]
            have, start = have[n:], start + n


def write_token_files(df: DataFrame, tokenizer: str, end: int | None, path: str, id_col: str = "doc_id", text: str = "text", file_ids: int = 1 << 26) -> DataFrame:
    """Write df's texts to token files below path in ascending id order; returns the staged manifest of whole files.

    Null ids come first; equal ids are ordered by a hash of the text, so a repeated id does not fill one partition.
    A task that is tried again writes new names, and the manifest names only files of the attempts that counted.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = df.select(F.col(id_col).cast("long").alias("doc"), F.col(text).alias("text"))
    rows = rows.repartitionByRange(n, "doc", F.xxhash64("text")).sortWithinPartitions("doc", F.xxhash64("text"))
    schema = pa.schema([("partition", pa.int32()), ("turn", pa.int32()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64())])
    fs, folder = open_fs(path)
    fs.create_dir(folder, recursive=True)

    def write(batches):
        coder, part, turn, out = encoder(tokenizer), TaskContext.get().partitionId(), 0, None

        def closed():
            out.close()
            return batch({"partition": [part], "turn": [turn], "path": [out.url], "n_docs": [len(out.docs)], "n_ids": [out.total]}, schema)

        for b in batches:
            for doc, words in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if out is None:
                    out = Writer(f"{path}/part-{part:05d}-{turn:05d}-{uuid.uuid4().hex}.s8b")
                out.add(doc, coder.encode(words.as_py(), end))
                if out.total >= file_ids:
                    yield closed()
                    out, turn = None, turn + 1
        if out is not None:
            yield closed()

    return staged(rows.mapInArrow(write, MANIFEST), "manifest")


def read_token_files(manifest: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id_col, start: ids of all documents before it, n_tokens, ids: little-endian uint32 bytes), file by file."""
    before = Window.orderBy("partition", "turn").rowsBetween(Window.unboundedPreceding, -1)
    files = manifest.select("path", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).alias("base"))  # a row for each file
    n = int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    schema = pa.schema([(id_col, pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.binary())])

    def read(batches):
        for b in batches:
            for path, base in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                rows, size = [], 0
                for doc, start, ids in read_file(path):
                    rows.append((doc, base + start, len(ids), ids.tobytes()))
                    size += len(ids)
                    if size >= 1 << 21 or len(rows) >= 5000:
                        yield batch(dict(zip(schema.names, zip(*rows, strict=True), strict=True)), schema)
                        rows, size = [], 0
                if rows:
                    yield batch(dict(zip(schema.names, zip(*rows, strict=True), strict=True)), schema)

    return files.repartition(n, "path").mapInArrow(read, f"`{id_col}` long, start long, n_tokens long, ids binary")


def op2_simple8b(spark, sf_dir: str) -> DataFrame:
    """Every document's ids through token files."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    manifest = write_token_files(docs, vocabulary("byte_bpe_50k.json"), 2, new_path(spark, "tokens"))
    return read_token_files(manifest).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))

"""Hierarchical multi-length packing: documents to context tiers, gaps of long windows filled from shorter tiers."""

from __future__ import annotations

import heapq
from bisect import bisect_left, bisect_right, insort

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, tidy
from .tokens import HELD, encoder, vocabulary

#: Context sizes, longest first; each is half of the one before.
TIERS = (2048, 1024, 512, 256)
#: Ids packed together in a task, and ids of a step group.
POOL, STEP = 1 << 20, 64 * 2048


class Packer:
    """Packs pieces (length, key, start) of a pool into sequences whose sizes are the tiers.

    Every sequence that leaves before flush() is full. What a pool can't fill waits for the next pool; flush() cuts the
    last wait into tiers and leaves one padded sequence at most.
    """

    def __init__(self, tiers: tuple[int, ...] = TIERS, step: int = STEP):
        self.tiers, self.step = tiers, step
        self.short: list[tuple[int, int, int]] = []  # sorted: (length, key, start)
        self.full: list[tuple[int, list[tuple[int, int, int]]]] = []
        self.tokens = 0

    def add(self, key: int, length: int) -> None:
        """Route a document: whole windows of the longest tier at once, the rest to the tier that it fits."""
        top, start = self.tiers[0], 0
        self.tokens += length
        while length - start >= top:
            self.full.append((top, [(top, key, start)]))
            start += top
        if start < length:
            insort(self.short, (length - start, key, start))

    def _fill(self, tier: int) -> None:
        """Fill windows of a tier, each from a piece too long for the next tier, then from shorter pieces; the last is cut to fit."""
        short, floor, spare = self.short, tier // 2, sum(x[0] for x in self.short)
        last = tier == self.tiers[-1]
        while short and spare >= tier and (short[-1][0] > floor or last):
            gap, window = tier, []
            while gap:
                at = bisect_right(short, (gap, 1 << 62, 1 << 62)) - 1
                if at >= 0:
                    piece = short.pop(at)
                else:
                    n, key, start = short.pop(bisect_left(short, (gap, -1, -1)))
                    piece = (gap, key, start)
                    insort(short, (n - gap, key, start + gap))
                window.append(piece)
                gap -= piece[0]
            spare -= tier
            self.full.append((tier, window))

    def pack(self) -> list[tuple[int, list[tuple[int, int, int]], int]]:
        """(tier, pieces, step group in this pool) of what is full; step groups get equal shares of every tier."""
        for tier in self.tiers:
            self._fill(tier)
        return self._groups()

    def _groups(self):
        done, self.full = sorted(self.full, key=lambda x: -x[0]), []
        n = max(1, -(-sum(x[0] for x in done) // self.step))
        load = [(0, 0, g) for g in range(n)]  # attention cost, tokens
        out = []
        for tier, window in done:
            cost, tokens, g = load[0]
            heapq.heapreplace(load, (cost + tier * tier, tokens + tier, g))
            out.append((tier, window, g))
        self.tokens = sum(x[0] for x in self.short)
        return out

    def flush(self):
        out = self.pack()
        left, pieces = sum(x[0] for x in self.short), list(self.short)
        while pieces:
            want = next((t for t in self.tiers if t <= left), left)
            window, gap = [], want
            while gap:
                n, key, start = pieces.pop()
                take = min(n, gap)
                window.append((take, key, start))
                if n > take:
                    pieces.append((n - take, key, start + take))
                gap -= take
            left -= want
            out.append((self.tiers[0] if want & (want - 1) else want, window, 0))
        self.short, self.tokens = [], 0
        return out


def pack(df: DataFrame, tokenizer: str, end: int | None, id_col: str = "doc_id", text: str = "text", tiers: tuple[int, ...] = TIERS, pool: int = POOL, held: int = HELD) -> DataFrame:
    """Pieces of packed sequences: id_col, start, length, ids (little-endian uint32 bytes), doc_tokens, sequence_id, offset, tier, step_group.

    No shuffle: every input partition packs its own documents, pool by pool, and pads one sequence at most. Null and
    empty texts have the end id only; repeated rows are packed as often as they come; ids may repeat or be null.
    sequence_id and step_group start with the partition's number. tier is the window's size: its padded length. held
    bounds what a worker remembers of runs (see tokens.Encoder): time against memory, never the ids.
    """
    schema = pa.schema([(id_col, pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids", pa.binary()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("tier", pa.int32()), ("step_group", pa.int64())])

    def run(batches):
        coder, packer, part = encoder(tokenizer, held), Packer(tiers), TaskContext.get().partitionId()
        docs: dict[int, tuple[int | None, np.ndarray]] = {}
        turn = sequence = group = 0

        def rows(done):
            nonlocal sequence, group
            cols = [[] for _ in schema.names]
            for tier, window, g in done:
                offset = 0
                for n, key, start in window:
                    doc, ids = docs[key]
                    for c, v in zip(cols, (doc, start, n, ids[start : start + n].tobytes(), len(ids), (part << 36) + sequence, offset, tier, (part << 36) + group + g), strict=True):
                        c.append(v)
                    offset += n
                sequence += 1
            group += 1 + max((g for *_, g in done), default=-1)
            waits = {key for _, key, _ in packer.short}
            for key in [k for k in docs if k not in waits]:
                del docs[key]
            if cols[0]:
                yield batch(dict(zip(schema.names, cols, strict=True)), schema)

        for b in batches:
            for doc, words in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                ids = coder.encode(words.as_py(), end)
                if not len(ids):
                    continue
                docs[turn] = (doc, ids)
                packer.add(turn, len(ids))
                turn += 1
                if packer.tokens >= pool:
                    yield from rows(packer.pack())
        yield from rows(packer.flush())

    kept = df.select(F.col(id_col).cast("long").alias("doc"), F.col(text).alias("text"))
    return kept.mapInArrow(tidy(run), f"`{id_col}` long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long, tier int, step_group long")


def op3_packing(spark, sf_dir: str) -> DataFrame:
    """Every document packed into sequences of at most 2048 ids."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = pack(docs, vocabulary("word_bpe_49k.json"), 1)
    return out.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "tier", "step_group")

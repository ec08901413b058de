"""Exact removal of repeated byte strings: content-defined phrases, a difference-cover suffix array of their names, and exact windows.

Every place at which a string of the given length can start belongs to one cut, the least hash among the places that
follow it (a string synchronising set). A repeated string thus has its cut at the same offset in all its copies, and
shares the next two phrases with them: cuts whose suffixes share two phrase names with a neighbour in the suffix array
are the candidates. Only their places are compared as strings, by 96-bit fingerprints.

Before sorting, cuts whose following bytes occur once are left out, and of cuts with equal contexts (all bytes of all
strings that belong to them) one goes into the suffix array: the rest are known to repeat. Long common runs are thus
sorted once, and the names of the difference cover settle after few levels.
"""

from __future__ import annotations

import copy
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, keep_only, new_path, open_fs, release, staged, sweep, tidy
from .suffix_array import BASE, prefix_classes, suffix_ranks

#: Bytes of a string that must not repeat; bytes hashed for a cut; bytes of a block or of a long text's piece; blocks of a file.
LENGTH, GRAM, BLOCK_BYTES, FILE_BLOCKS, SEED = 400, 12, 1 << 20, 16, 17
#: Bits of a place for the number of a cut in its block; above them TURNS for the block in its partition. Places scanned at once.
PLACES, TURNS, CHUNK = 22, 18, 1 << 16
#: Fingerprints that one task compares at most, about.
PER_BUCKET = 3_000_000
NAMES = ("n_bytes", "n_removed", "n_spans", "kept", "n_shared")
#: Bytes after a cut that must occur again for n_shared: a repeated passage of 320 bytes, about fifty words, has such a cut.
HEAD = 192


def _tables(n: int):
    """Random odd byte values, and powers of two odd bases and of their inverses, modulo 2^64."""
    _powers = keep_only("repeats", dict)
    if "values" not in _powers or len(_powers["up0"]) < n:
        for k, base in enumerate((0x9E3779B97F4A7C15, 0xD1342543DE82EF95)):
            for name, b in (("up", base), ("down", pow(base, -1, 1 << 64))):
                steps = np.full(n, b, np.uint64)
                steps[0] = 1
                _powers[f"{name}{k}"] = np.cumprod(steps, dtype=np.uint64)
        _powers["values"] = np.random.default_rng(SEED).integers(0, 1 << 63, (2, 256), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    return _powers


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def window_of(length: int) -> int:
    """Places among which a string's cut is chosen: the cut and two whole phrases after it then lie in the string."""
    window = (length - GRAM) // 3
    if window < 8:
        raise ValueError("strings of so few bytes have no room for two phrases")
    return window


class Block:
    """Bytes of some texts, or of a piece of one, with their cuts and fingerprints of any of their substrings.

    own limits the cuts to those at places of a piece itself, without the bytes around it.
    """

    def __init__(self, texts: list[bytes], length: int = LENGTH, found: tuple[np.ndarray, np.ndarray] | None = None, own: tuple[int, int] | None = None, head: int | None = None):
        self.length, self.window = length, window_of(length)
        self.head = min(head or length, length - self.window + 1)
        self.lens = np.array([len(t) for t in texts], np.int64)
        self.starts = np.cumsum(self.lens) - self.lens
        self.ends = self.starts + self.lens
        self.data = np.frombuffer(b"".join(texts), np.uint8)
        self._sums: dict[int, np.ndarray] = {}
        self.cuts, self.lows = self.scan() if found is None else found
        doc = np.searchsorted(self.starts, self.cuts, side="right") - 1
        after = np.full(len(doc), np.iinfo(np.int64).max)
        if len(doc):
            after[:-1][doc[1:] == doc[:-1]] = self.lows[1:][doc[1:] == doc[:-1]]
        self.highs = np.minimum(after, self.ends[doc] - length + 1)
        mine = (self.cuts >= own[0]) & (self.cuts < own[1]) if own else np.ones(len(self.cuts), bool)
        self.active = np.flatnonzero(mine & (self.lows < self.highs))  # each starts two whole phrases
        self.headed = np.flatnonzero(mine & (self.cuts + self.head <= self.ends[doc]))  # these and more

    def scan(self) -> tuple[np.ndarray, np.ndarray]:
        """(cuts, first place that belongs to each): a place's cut is the least hash (leftmost) of the window of places from it on."""
        reach = self.window - 1 + GRAM
        n = len(self.data) - reach + 1
        if n <= 0:
            return np.empty(0, np.int64), np.empty(0, np.int64)
        edge = np.zeros(n + 1, np.int8)
        room = np.flatnonzero(self.lens >= reach)
        edge[self.starts[room]] += 1
        edge[self.ends[room] - reach + 1] -= 1
        inside = np.cumsum(edge[:-1], dtype=np.int8).astype(bool)
        cuts, lows, before = [], [], -1
        for a in range(0, n, CHUNK):
            b = min(a + CHUNK, n)
            m = b - a + self.window - 1
            eight = np.ndarray((m,), "<u8", self.data, a, (1,))
            four = np.ndarray((m,), "<u4", self.data, a + 8, (1,))
            key = eight * np.uint64(0x9E3779B97F4A7C15) + four.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
            key = (_mix(key) & np.uint64(0xFFFFFFFF00000000)) | np.arange(a, a + m, dtype=np.uint64)
            width = 1
            while 2 * width <= self.window:
                key, width = np.minimum(key[:-width], key[width:]), 2 * width
            if width < self.window:
                step = self.window - width
                key = np.minimum(key[:-step], key[step:])
            at = np.flatnonzero(inside[a:b])
            if len(at):
                place = (key[at] & np.uint64(0xFFFFFFFF)).astype(np.int64)
                new = np.flatnonzero(np.r_[place[0] != before, place[1:] != place[:-1]])
                cuts.append(place[new])
                lows.append(at[new] + a)
                before = place[-1]
        return (np.concatenate(cuts), np.concatenate(lows)) if cuts else (np.empty(0, np.int64), np.empty(0, np.int64))

    def _hash(self, lo: np.ndarray, hi: np.ndarray, k: int) -> np.ndarray:
        t = _tables(len(self.data) + 1)
        if k not in self._sums:
            sums = np.zeros(len(self.data) + 1, np.uint64)
            for a in range(0, len(self.data), CHUNK):
                part = t["values"][k][self.data[a : a + CHUNK]]
                part *= t[f"up{k}"][a : a + len(part)]
                np.cumsum(part, out=sums[a + 1 : a + 1 + len(part)])
                sums[a + 1 : a + 1 + len(part)] += sums[a]
            self._sums[k] = sums
        return _mix((self._sums[k][hi] - self._sums[k][lo]) * t[f"down{k}"][lo] + (hi - lo).astype(np.uint64))

    def hashes(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        return self._hash(lo, hi, 0)

    def checks(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """32 further bits."""
        return (self._hash(lo, hi, 1) >> np.uint64(32)).astype(np.uint32)

    def names(self, index: np.ndarray) -> np.ndarray:
        """Names below 2^63 of the phrases that these cuts start: bytes to the next cut and the bytes hashed there."""
        return (self.hashes(self.cuts[index], self.cuts[index + 1] + GRAM) >> np.uint64(1)).astype(np.int64)

    def heads(self) -> np.ndarray:
        """Of each cut with so many bytes after it, a hash of these: all strings that belong to an active cut have them."""
        lo = self.cuts[self.headed]
        return self.hashes(lo, lo + self.head)

    def contexts(self) -> tuple[np.ndarray, np.ndarray]:
        """Of each active cut, 96 bits of all bytes of the strings that belong to it and of its place in them."""
        lo, hi = self.lows[self.active], self.highs[self.active] + self.length - 1
        return _mix(self.hashes(lo, hi) + (self.cuts[self.active] - lo).astype(np.uint64)), self.checks(lo, hi)

    def places(self, index: np.ndarray) -> np.ndarray:
        """The places that belong to these cuts, ascending."""
        lo, n = self.lows[index], self.highs[index] - self.lows[index]
        return np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))

    def strings(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.hashes(at, at + self.length), self.checks(at, at + self.length)


def _ints(values: np.ndarray) -> bytes:
    """Ascending places as differences, which compress."""
    return np.diff(values, prepend=0).astype("<i4").tobytes()


MANIFEST = "block long, path string, batch int, piece int, last boolean, raw string, skip long, size long, own_lo long, own_hi long, cuts binary, lows binary, n long"
_KIND = pa.schema([("block", pa.int64()), ("path", pa.string()), ("batch", pa.int32()), ("piece", pa.int32()), ("last", pa.bool_()), ("raw", pa.string()), ("skip", pa.int64()), ("size", pa.int64()), ("own_lo", pa.int64()), ("own_hi", pa.int64()), ("cuts", pa.binary()), ("lows", pa.binary()), ("n", pa.int64())])


def write_blocks(df: DataFrame, text: str, path: str, length: int, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """df's rows in Arrow files in the shared folder; staged manifest of blocks with their cuts.

    A block is a record batch of about block_bytes of text. A longer text lies alone in its batch, and its bytes in a
    file of their own: its blocks are pieces of them, with enough bytes around to find cuts and strings at their edges.
    """
    where = df.columns.index(text)
    fs, folder = open_fs(path)
    fs.create_dir(folder, recursive=True)
    around = 2 * length + 64

    def write(batches):
        keep_only("repeats", dict)
        state = {"part": TaskContext.get().partitionId(), "turn": 0, "out": None, "done": 0, "url": ""}

        def row(block, piece, last, raw, skip, size, own):
            state["turn"] += 1
            if state["turn"] >> TURNS:
                raise ValueError("too much text in one partition: raise the number of input partitions")
            lo, hi = own or (None, None)
            return batch({"block": [(state["part"] << TURNS) + state["turn"] - 1], "path": [state["url"]], "batch": [state["done"]], "piece": [piece], "last": [last], "raw": [raw], "skip": [skip], "size": [size], "own_lo": [lo], "own_hi": [hi], "cuts": [_ints(block.cuts)], "lows": [_ints(block.lows)], "n": [len(block.active)]}, _KIND)

        def store(record):
            if state["out"] is None:
                state["url"] = f"{path}/part-{state['part']:05d}-{uuid.uuid4().hex}.arrow"
                here, name = open_fs(state["url"])
                state["out"], state["done"] = pa.ipc.new_file(here.open_output_stream(name), record.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")), 0
            state["out"].write_batch(record)

        def end_batch():
            state["done"] += 1
            if state["done"] >= FILE_BLOCKS:
                state["out"].close()
                state["out"] = None

        def short(held):
            record = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            store(record)
            yield row(Block(_texts(record, where), length), 0, True, None, 0, 0, None)
            end_batch()

        def long(record):
            data = _texts(record, where)[0]
            raw = f"{path}/text-{uuid.uuid4().hex}"
            here, name = open_fs(raw)
            with here.open_output_stream(name) as f:
                f.write(data)
            bare = [pa.nulls(1, c.type) if i == where else c for i, c in enumerate(record.columns)]
            store(pa.RecordBatch.from_arrays(bare, schema=record.schema))
            for piece, lo in enumerate(range(0, len(data), block_bytes)):
                hi = min(lo + block_bytes, len(data))
                skip, end = max(0, lo - around), min(len(data), hi + around)
                own = (lo - skip, hi - skip)
                yield row(Block([data[skip:end]], length, own=own), piece, hi == len(data), raw, skip, end - skip, own)
            end_batch()

        held, size = [], 0
        for b in batches:
            widths = pa.compute.fill_null(pa.compute.binary_length(b.column(where)), 0).to_numpy(zero_copy_only=False)
            lo = 0
            for i, w in enumerate(widths.tolist()):
                if w > block_bytes:
                    if i > lo:
                        held.append(b.slice(lo, i - lo))
                    if held:
                        yield from short(held)
                    yield from long(b.slice(i, 1))
                    held, size, lo = [], 0, i + 1
                    continue
                size += w + 64
                if size >= block_bytes:
                    held.append(b.slice(lo, i + 1 - lo))
                    yield from short(held)
                    held, size, lo = [], 0, i + 1
            if lo < b.num_rows:
                held.append(b.slice(lo))
        if held:
            yield from short(held)
        if state["out"] is not None:
            state["out"].close()

    return staged(df.mapInArrow(tidy(write), MANIFEST), "blocks")


def _open(path: str, number: int) -> pa.RecordBatch:
    fs, where = open_fs(path)
    with fs.open_input_file(where) as f:
        return pa.ipc.open_file(f).get_batch(number)


def _read(path: str, skip: int = 0, size: int | None = None) -> bytes:
    fs, where = open_fs(path)
    with fs.open_input_file(where) as f:
        return f.read() if size is None else f.read_at(size, skip)


def _texts(b: pa.RecordBatch, where: int) -> list[bytes]:
    return [x or b"" for x in b.column(where).cast(pa.binary()).to_pylist()]


def _load(r: dict, where: int, length: int, head: int | None = None) -> tuple[pa.RecordBatch | None, Block]:
    """The record batch (None for a piece) and the block of a manifest row."""
    record = None if r["raw"] else _open(r["path"], r["batch"])
    texts = [_read(r["raw"], r["skip"], r["size"])] if r["raw"] else _texts(record, where)
    found = tuple(np.cumsum(np.frombuffer(r[c], "<i4"), dtype=np.int64) for c in ("cuts", "lows"))
    return record, Block(texts, length, found, (r["own_lo"], r["own_hi"]) if r["raw"] else None, head)


def _rows(b: pa.RecordBatch):
    """Rows of a batch as dicts, one at a time."""
    for i in range(b.num_rows):
        yield {c: b.column(k)[i].as_py() for k, c in enumerate(b.schema.names)}


def _distinct(values: np.ndarray, checks: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """(an order that puts equal fingerprints together, values ascending; whether each in that order is a new one)."""
    order = np.argsort(values, kind="stable")
    v = values[order]
    new = np.r_[True, v[1:] != v[:-1]] if len(v) else np.empty(0, bool)
    if checks is not None and len(v):
        c = checks[order]
        other = c[1:] != c[:-1]
        if (other & ~new[1:]).any():  # equal 64 bits, other 32 bits
            order = np.lexsort((checks, values))
            v, c = values[order], checks[order]
            new = np.r_[True, (v[1:] != v[:-1]) | (c[1:] != c[:-1])]
    return order, new


DEALT = pa.schema([("bucket", pa.int32()), ("block", pa.int64()), ("hashes", pa.binary()), ("checks", pa.binary()), ("twice", pa.binary())])
DEALT_SQL = "bucket int, block long, hashes binary, checks binary, twice binary"


def _bucket(values: np.ndarray, buckets: int) -> np.ndarray:
    return ((values >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)


def _deal(block: int, values: np.ndarray, checks: np.ndarray | None, buckets: int, base: int = 0):
    """Distinct fingerprints of a block in order, as rows (bucket, block, hashes, checks, seen twice here)."""
    order, new = _distinct(values, checks)
    lead = np.flatnonzero(new)
    v, c = values[order[lead]], None if checks is None else checks[order[lead]]
    twice = np.diff(np.r_[lead, len(order)]) > 1
    cut = np.searchsorted(_bucket(v, buckets), np.arange(buckets + 1))
    for k in np.flatnonzero(np.diff(cut)):
        s = slice(cut[k], cut[k + 1])
        yield base + int(k), block, v[s].tobytes(), b"" if c is None else c[s].tobytes(), np.packbits(twice[s]).tobytes()


def _dealt(rows):
    for lo in range(0, len(rows), 256):
        yield batch(dict(zip(DEALT.names, zip(*rows[lo : lo + 256], strict=True), strict=True)), DEALT)


def _repeated(dealt: DataFrame, parts: int) -> DataFrame:
    """Which of the dealt fingerprints are in two blocks or twice in one, and which come first: (block, found: list of (bucket, bits, firsts)).

    A fingerprint comes once from each block, so no text makes a bucket larger than the others; each is sorted in one task.
    """
    kind = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("bits", pa.binary()), ("firsts", pa.binary())])

    def run(batches):
        now, held = None, []

        def done():
            arrays = [np.frombuffer(h, np.uint64) for _, h, _, _ in held]
            flags = np.concatenate([np.unpackbits(np.frombuffer(t, np.uint8), count=len(a)).astype(bool) for a, (*_, t) in zip(arrays, held, strict=True)])
            checks = np.concatenate([np.frombuffer(c, np.uint32) for _, _, c, _ in held])
            order, new = _distinct(np.concatenate(arrays), checks if len(checks) else None)
            same = ~new[1:]
            flags[order[1:][same]] = True
            flags[order[:-1][same]] = True
            firsts = np.ones(len(flags), bool)
            firsts[order[1:][same]] = False
            at = 0
            for lo in range(0, len(held), 500):
                rows = []
                for (block, *_), a in zip(held[lo : lo + 500], arrays[lo : lo + 500], strict=True):
                    rows.append((block, now, np.packbits(flags[at : at + len(a)]).tobytes(), np.packbits(firsts[at : at + len(a)]).tobytes()))
                    at += len(a)
                yield batch(dict(zip(kind.names, zip(*rows, strict=True), strict=True)), kind)

        for b in batches:
            for bucket, block, h, c, t in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                if bucket != now:
                    if held:
                        yield from done()
                    now, held = bucket, []
                held.append((block, h, c, t))
        if held:
            yield from done()

    bits = dealt.repartition(parts, "bucket").sortWithinPartitions("bucket", "block").mapInArrow(tidy(run), "block long, bucket int, bits binary, firsts binary")
    return bits.groupBy("block").agg(F.collect_list(F.struct("bucket", "bits", "firsts")).alias("found"))  # as many bits as the block has fingerprints


def _flags(values: np.ndarray, checks: np.ndarray | None, found, buckets: int, base: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Whether each of a block's fingerprints was found to repeat, and whether it is the first of all."""
    order, new = _distinct(values, checks)
    lead = np.flatnonzero(new)
    cut = np.searchsorted(_bucket(values[order[lead]], buckets), np.arange(buckets + 1))
    out, first = np.zeros(len(lead), bool), np.zeros(len(lead), bool)
    for r in found or []:
        k = r["bucket"] - base
        if 0 <= k < buckets:
            for x, name in ((out, "bits"), (first, "firsts")):
                x[cut[k] : cut[k + 1]] = np.unpackbits(np.frombuffer(r[name], np.uint8), count=cut[k + 1] - cut[k]).astype(bool)
    many, leads = np.empty(len(values), bool), np.zeros(len(values), bool)
    many[order] = out[np.cumsum(new) - 1] if len(order) else out
    leads[order[lead]] = first
    return many, leads


def free_names(names, columns: list[str]) -> list[str]:
    """The names, with underscores after those that the columns have already."""
    out = []
    for name in names:
        while name in columns or name in out:
            name += "_"
        out.append(name)
    return out


def _spans(at: np.ndarray, length: int) -> list[tuple[int, int]]:
    """Maximal runs of bytes covered by strings of length bytes at these ascending places."""
    if not len(at):
        return []
    new = np.flatnonzero(np.r_[True, at[1:] > at[:-1] + length])
    ends = np.r_[new[1:], len(at)] - 1
    return list(zip(at[new].tolist(), (at[ends] + length).tolist(), strict=True))


def _without(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    kept, lo = [], 0
    for s, e in spans:
        kept.append(data[lo:s])
        lo = e
    kept.append(data[lo:])
    return b"".join(kept)


def strip_repeats(df: DataFrame, text: str = "text", length: int = LENGTH, base: int = BASE, block_bytes: int = BLOCK_BYTES, names: tuple[str, ...] = NAMES, head: int | None = None, whole: bool = False) -> DataFrame:
    """df's columns and n_bytes, n_removed, n_spans, kept (binary), n_shared: texts without the bytes of any repeated string of length bytes.

    A string repeats if it starts at any other place of any document, its own included; matches never cross documents
    and are judged on the input. Null texts count as empty; repeated rows are each other's repeats; an empty table
    gives an empty one. Columns of df stay as they are: where df has a column of an output's name, the output gets
    underscores behind its own. Memory is bounded by blocks; a longer text is compared in pieces.

    whole gives kept as text, without characters that lost some of their bytes. n_shared counts a text's cuts whose next head bytes (as many as every repeated string shares, unless given less)
    occur elsewhere too: it tells of shorter repeats, none of which are removed.
    """
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    where = df.columns.index(text)
    blocks = write_blocks(df, text, new_path(spark, "text-blocks"), length, block_bytes)
    total = blocks.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first().n
    buckets = max(parts, total // PER_BUCKET + 1)

    def deal_cuts(batches):
        for b in batches:
            for r in _rows(b):
                x = _load(r, where, length, head)[1]
                yield from _dealt([*_deal(r["block"], x.heads(), None, buckets), *_deal(r["block"], *x.contexts(), buckets, buckets)])

    some = blocks.where(F.octet_length("cuts") > 0).repartition(parts, "block")
    alike = staged(_repeated(some.mapInArrow(tidy(deal_cuts), DEALT_SQL), parts), "alike")

    def cut_flags(x: Block, found):
        """Of each cut whether its head is another's too; of each active cut whether its context repeats, and whether that is the first copy."""
        shared = np.zeros(len(x.cuts), bool)
        shared[x.headed] = _flags(x.heads(), None, found, buckets)[0]
        return shared, *_flags(*x.contexts(), found, buckets, buckets)

    symbols = pa.schema([("pos", pa.int64()), ("sym", pa.int64()), ("ask", pa.bool_()), ("alone", pa.bool_())])

    def survivors(batches):
        """Cuts to sort, and those that follow them: their place (block, number of the cut) and name, and whether their context is the only one."""
        for b in batches:
            for r in _rows(b):
                x = _load(r, where, length, head)[1]
                shared, many, first = cut_flags(x, r["found"])
                keep = x.active[shared[x.active] & (~many | first)]
                index = np.unique(np.r_[keep, keep + 1])
                alone = np.zeros(len(x.cuts), bool)
                alone[x.active[~many]] = True
                yield batch({"pos": pa.array((r["block"] << PLACES) + index), "sym": pa.array(x.names(index)), "ask": pa.array(np.isin(index, keep)), "alone": pa.array(alone[index])}, symbols)

    both = blocks.join(alike, "block").repartition(parts, "block")
    seq = staged(both.mapInArrow(tidy(survivors), "pos long, sym long, ask boolean, alone boolean"), "phrases")
    ranks = suffix_ranks(seq.select("pos", "sym"), base)
    marks = prefix_classes(seq, ranks)
    place = F.col("pos").bitwiseAND(F.lit((1 << PLACES) - 1)).cast("int")
    marked = staged(marks.groupBy(F.shiftright("pos", PLACES).alias("block")).agg(F.sort_array(F.collect_list(place)).alias("marks")), "marks")  # no longer than the block has cuts
    release(seq, ranks, marks)
    sweep(spark)
    asked = marked.agg(F.coalesce(F.sum(F.size("marks")), F.lit(0)).alias("n")).first().n * (window_of(length) // 2)
    shelves = max(parts, asked // PER_BUCKET + 1)

    def deal_strings(batches):
        for b in batches:
            for r in _rows(b):
                x = _load(r, where, length)[1]
                yield from _dealt(list(_deal(r["block"], *x.strings(x.places(np.array(r["marks"], np.int64))), shelves)))

    again = staged(_repeated(blocks.join(marked, "block").repartition(parts, "block").mapInArrow(tidy(deal_strings), DEALT_SQL), parts), "strings").withColumnRenamed("found", "strings")
    labels = free_names(names, df.columns)
    out_kind = copy.deepcopy(df.schema)
    for label, kind in zip(labels, ("long", "long", "long", "string" if whole else "binary", "long"), strict=True):
        out_kind = out_kind.add(label, kind)

    def finish(batches):
        def finished(record, sizes, spans, kept, shared):
            gone = [sum(e - s for s, e in p) for p in spans]
            more = [pa.array(sizes, pa.int64()), pa.array(gone, pa.int64()), pa.array([len(p) for p in spans], pa.int64()), pa.array([k.decode("utf-8", "ignore") for k in kept], pa.string()) if whole else pa.array(kept, pa.binary()), pa.array(shared, pa.int64())]
            return pa.RecordBatch.from_arrays([*record.columns, *more], names=[*record.schema.names, *labels])

        open_at, open_shared = [], 0
        for b in batches:
            for r in _rows(b):
                at = cuts = np.empty(0, np.int64)
                x = record = None
                if r["found"]:
                    record, x = _load(r, where, length, head)
                    shared, many, _ = cut_flags(x, r["found"])
                    cuts = x.cuts[shared]
                    at = x.places(x.active[many])
                    if r["marks"]:
                        ask = x.places(np.array(r["marks"], np.int64))
                        at = np.union1d(at, ask[_flags(*x.strings(ask), r["strings"], shelves)[0]])
                if not r["raw"]:
                    record = record or _open(r["path"], r["batch"])
                    texts = _texts(record, where)
                    spans = [[] for _ in texts]
                    starts = np.cumsum([0, *map(len, texts)])
                    edges = np.searchsorted(at, starts)
                    for d in np.flatnonzero(np.diff(edges)).tolist():
                        spans[d] = _spans(at[edges[d] : edges[d + 1]] - starts[d], length)
                    shared = np.diff(np.searchsorted(cuts, starts))
                    done = finished(record, [len(t) for t in texts], spans, [_without(t, s) for t, s in zip(texts, spans, strict=True)], shared)
                    for lo in range(0, done.num_rows, 2000):
                        yield done.slice(lo, 2000)
                    continue
                open_at.append(at + r["skip"])  # a text's pieces come in their order
                open_shared += len(cuts)
                if r["last"]:
                    data, spans = _read(r["raw"]), _spans(np.unique(np.concatenate(open_at)), length)
                    bare = _open(r["path"], r["batch"])
                    filled = [pa.array([data], pa.binary()).cast(c.type) if i == where else c for i, c in enumerate(bare.columns)]
                    yield finished(pa.RecordBatch.from_arrays(filled, names=bare.schema.names), [len(data)], [spans], [_without(data, spans)], [open_shared])
                    open_at, open_shared = [], 0

    last = blocks.join(alike, "block", "left").join(marked, "block", "left").join(again, "block", "left")
    return last.repartition(parts, "path").sortWithinPartitions("path", "batch", "piece").mapInArrow(tidy(finish), out_kind)


def op4_suffix_array(spark, sf_dir: str) -> DataFrame:
    """Every document without its repeated strings of 400 bytes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = strip_repeats(docs, head=HEAD)
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), (F.col("n_bytes") - F.col("n_removed")).alias("kept_bytes"), "n_shared")

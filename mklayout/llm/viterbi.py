"""SentencePiece encoding and decoding by streaming Viterbi: a bounded window, ids committed where all surviving paths meet."""

from __future__ import annotations

import re
import struct

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, keep_only
from .tokens import vocabulary

SPACE = "▁"
#: Characters read between looks for a common boundary; stretches remembered by a worker in each of two generations, their longest, and how many are joined at once.
CHECK, HELD, LONGEST, STRETCHES = 64, 250_000, 40, 20_000
UNKNOWN = 10.0  # below the least score, as unigram models do
NEVER = float("-inf")


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class Memory(dict):
    """Committed ids and scores of stretches between two meetings, made when first asked for; the older generation goes when the newer is full."""

    def __init__(self, make):
        super().__init__()
        self.make, self.old, self.scores, self.old_scores = make, {}, {}, {}

    def turn(self) -> None:
        """Start a new generation if this one is full."""
        if len(self) >= HELD:
            self.old, self.old_scores, self.scores = dict(self), self.scores, {}
            self.clear()

    def __missing__(self, word: str) -> bytes:
        ids = self.old.get(word)
        if ids is None:
            ids, score = self.make(word)
        else:
            score = self.old_scores[word]
        self[word], self.scores[word] = ids, score
        return ids


class Pieces:
    """A model file's pieces with their scores, its bytes, and the stretches it has seen."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = m = sentencepiece.SentencePieceProcessor(model_file=path)
        ids = range(m.get_piece_size())
        self.names = [m.id_to_piece(i) for i in ids]
        plain = [i for i in ids if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i))]
        self.ids = {self.names[i]: i for i in plain}
        self.scores = {self.names[i]: m.get_score(i) for i in plain}
        # every prefix of a piece: where there is none, no longer piece begins so
        self.prefixes = {p[:k]: NEVER for p in self.ids for k in range(1, len(p))} | self.scores
        self.bytes = {int(self.names[i][3:5], 16): i for i in ids if m.is_byte(i)}
        self.byte_of = {i: b for b, i in self.bytes.items()}
        self.spelt = [bytes([self.byte_of[i]]) if i in self.byte_of else self.names[i].encode() for i in ids]
        self.unknown = next((i for i in ids if m.is_unknown(i)), 0)
        self.longest = max(map(len, self.ids), default=1)
        self.penalty = min(self.scores.values(), default=0.0) - UNKNOWN
        # if space marks only start pieces, or fill them, no piece crosses from a word into the next space: all paths meet there
        self.cut = all(SPACE not in p[1:] or not p.strip(SPACE) for p in self.ids)
        self.memory = Memory(lambda word: self.segment(SPACE + word))

    def _single(self, char: str) -> list[int]:
        """Ids of a character that no piece covers: its bytes, or the unknown id."""
        raw = char.encode("utf-8", "surrogatepass")
        return [self.bytes[b] for b in raw] if all(b in self.bytes for b in raw) else [self.unknown]

    def segment(self, text: str) -> tuple[bytes, float]:
        """The ids that a stream commits for a normalised text, and their score."""
        if len(text) <= LONGEST:  # one window
            best, back = [0.0] + [NEVER] * len(text), [0] * (len(text) + 1)
            self.leave(text, best, back, 0, len(text))
            return _packed(self.trace(text, back, len(text))), best[-1]
        s = Stream(self)
        out = s.feed(text)
        out += s.finish()
        return _packed(out), s.total

    def leave(self, text: str, best: list[float], back: list[int], start: int, end: int) -> None:
        """Extend the paths at these places by every piece and by a single character."""
        get, penalty, n = self.prefixes.get, self.penalty, len(text)
        for j in range(start, end):
            b = best[j]
            for k in range(j + 1, n + 1):
                s = get(text[j:k])
                if s is None:
                    break
                if b + s > best[k]:
                    best[k], back[k] = b + s, j
            if b + penalty > best[j + 1]:
                best[j + 1], back[j + 1] = b + penalty, j

    def trace(self, text: str, back: list[int], end: int) -> list[int]:
        """Ids of the best path to a place."""
        out, i, known = [], end, self.ids
        while i > 0:
            j = back[i]
            piece = known.get(text[j:i])
            if piece is None:
                out += reversed(self._single(text[j:i]))
            else:
                out.append(piece)
            i = j
        out.reverse()
        return out

    def encode(self, text: str | None) -> tuple[bytes, float]:
        """(ids as little-endian uint32, score of the best path) of a whole text; null counts as empty.

        The stream commits at every space mark that follows another character, since all paths meet there, and its
        window is empty again: what it commits up to the next one depends on the characters between alone. These
        stretches are remembered; longer ones, and runs of space marks, are always streamed.
        """
        if not text:
            return b"", 0.0
        ready = self.model.normalize(text)
        if not self.cut:
            return self.segment(ready)
        first, *words = ready.split(SPACE)
        parts, score = [], 0.0
        if first:
            parts, score = [(got := self.segment(first))[0]], got[1]
        for lo in range(0, len(words), STRETCHES):
            some = words[lo : lo + STRETCHES]
            self.memory.turn()
            if "" in some or len(max(some, key=len)) > LONGEST:
                break
            parts.append(b"".join(map(self.memory.__getitem__, some)))
            score += sum(map(self.memory.scores.__getitem__, some))
        else:
            return b"".join(parts), score
        for seg in re.findall(f"{SPACE}*[^{SPACE}]+|{SPACE}+", SPACE + SPACE.join(words[lo:])):
            word = seg[1:]
            self.memory.turn()
            if word and word[0] != SPACE and len(word) <= LONGEST:
                ids = self.memory[word]
                more = self.memory.scores[word]
            else:
                ids, more = self.segment(seg)
            parts.append(ids)
            score += more
        return b"".join(parts), score

    def decode(self, ids: list[int]) -> str:
        """The text of ids: bytes joined and read as UTF-8, space marks to spaces, the leading one dropped."""
        return b"".join(map(self.spelt.__getitem__, ids)).decode("utf-8", "replace").replace(SPACE, " ").removeprefix(" ")


class Stream:
    """Best segmentation of characters as they come. Keeps scores of one window and backpointers since the last commit.

    A place is left when the longest piece from it has been read. Of two paths of one score that with the longer last
    piece stays. feed() and finish() return committed ids.
    """

    def __init__(self, pieces: Pieces):
        self.p, self.text, self.best, self.back, self.total, self.done = pieces, "", [0.0], [0], 0.0, 0

    def feed(self, more: str) -> list[int]:
        out: list[int] = []
        for lo in range(0, len(more), CHECK):
            part = more[lo : lo + CHECK]
            self.text += part
            self.best += [NEVER] * len(part)
            self.back += [0] * len(part)
            self._advance(len(self.text) - self.p.longest + 1)
            if self.done >= CHECK // 2:
                out += self._commit(self._meeting())
        return out

    def _advance(self, end: int) -> None:
        if end > self.done:
            self.p.leave(self.text, self.best, self.back, self.done, end)
            self.done = end

    def _meeting(self) -> int:
        """The last boundary that all surviving paths share: those to places not left yet."""
        alive = {i for i in range(self.done, len(self.text) + 1) if self.best[i] > NEVER}
        while len(alive) > 1:
            last = max(alive)
            alive.remove(last)
            alive.add(self.back[last])
        return alive.pop()

    def _commit(self, end: int) -> list[int]:
        out = self.p.trace(self.text, self.back, end)
        gained = self.best[end]
        self.total += gained
        if end:
            self.text = self.text[end:]
            self.best = [b - gained for b in self.best[end:]]
            self.back = [max(0, b - end) for b in self.back[end:]]
            self.done -= end
        return out

    def finish(self) -> list[int]:
        self._advance(len(self.text))
        return self._commit(len(self.text))


def pieces(path: str) -> Pieces:
    return keep_only(f"pieces {path}", lambda: Pieces(path))


def encode_column(df: DataFrame, model: str, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id_col, ids: little-endian uint32 bytes, score, round_trip: whether decoding gives the text back), a row for each row.

    Null and empty texts have no ids. Repeated rows give repeated results, an empty table none. Of df only the id and
    text are read, so other columns cannot clash. Texts of any length go through one window.
    """
    schema = pa.schema([(id_col, pa.int64()), ("ids", pa.binary()), ("score", pa.float64()), ("round_trip", pa.bool_())])

    def run(batches):
        p = pieces(model)
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part, rows = b.slice(lo, 500), []
                for doc, words in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    ids, score = p.encode(words)
                    rows.append((doc, ids, score, p.decode(np.frombuffer(ids, "<u4").tolist()) == (words or "")))
                if rows:
                    yield batch(dict(zip(schema.names, zip(*rows, strict=True), strict=True)), schema)

    return df.select(F.col(id_col).cast("long"), F.col(text)).mapInArrow(run, f"`{id_col}` long, ids binary, score double, round_trip boolean")


def decode_column(df: DataFrame, model: str, id_col: str = "doc_id", ids: str = "ids") -> DataFrame:
    """(id_col, text) from ids as bytes, a row for each row; null ids give null, empty ones an empty text. Only the two columns are read."""
    schema = pa.schema([(id_col, pa.int64()), ("text", pa.string())])

    def run(batches):
        p = pieces(model)
        for b in batches:
            texts = [None if x is None else p.decode(np.frombuffer(x, "<u4").tolist()) for x in b.column(1).to_pylist()]
            yield batch({id_col: b.column(0), "text": texts}, schema)

    return df.select(F.col(id_col).cast("long"), F.col(ids)).mapInArrow(run, f"`{id_col}` long, text string")


def op7_viterbi(spark, sf_dir: str) -> DataFrame:
    """Every document's pieces under the public model's scores, and whether they decode to it."""
    out = encode_column(spark.read.parquet(f"{sf_dir}/documents.parquet"), vocabulary("piece_bpe_32k.model"))
    return out.select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_ids"), F.crc32("ids").alias("ids_crc32"), "score", "round_trip")

"""Exact ids of the tokenizers library, with each distinct run of text sent to it once per worker."""

from __future__ import annotations

import json
import os
import re
from array import array
from unicodedata import normalize

import numpy as np

from .common import keep_only

#: Code points of NUL and of white space besides space, tab and line feed.
SPACES = (0, *range(0x0B, 0x0E), *range(0x1C, 0x20), 0x85, 0xA0, 0x1680, 0x180E, *range(0x2000, 0x200C), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000, 0xFEFF)
#: Odd white space or a special token's start: such texts go to the library whole.
ODD = re.compile(f"[{''.join(map(chr, SPACES))}]|<[|]")
_ODD_LATIN = bytes(c for c in SPACES if c < 256)
#: A run of non-space with the space before it. No pre-token of the two vocabularies crosses the end of such a run.
RUN = re.compile(r"[ \n\t]*[^ \n\t]+|[ \n\t]+")
LONGEST, HELD = 48, 450_000
#: Marks of ASCII but the apostrophe, which may begin a pre-token of letters: after a letter or digit they are one pre-token.
MARKS = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"
#: A run of letters of Latin-1 alone: one pre-token of either vocabulary, with the space before it where that keeps spaces.
LETTERS = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+").fullmatch
#: The byte-level alphabet: bytes that are no visible Latin-1 character are the code points from 256 on, in order.
_SEEN = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
BYTES = {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in _SEEN)}
#: Normalizer and pre-tokenizer of the two vocabularies, as far as runs of letters tell them apart: whether case is folded, and the space kept.
_LEVEL = {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True}
_SPLIT = {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True}
_FOLD = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]
SHAPES = (
    (None, _LEVEL | {"use_regex": True}),
    ({"type": "Sequence", "normalizers": _FOLD}, {"type": "Sequence", "pretokenizers": [_SPLIT, _LEVEL | {"use_regex": False}]}),
)


def _keys(text: str) -> list[str]:
    """The runs of a text without NUL: a run after one space goes without it, one after one line feed as it is, any other after a NUL."""
    keys = text.replace("\n", " \n").split(" ")
    if "" in keys or "\n" in keys or "\t" in text:
        return [r[1:] if r[0] == " " and r[1:2] not in ("", " ", "\n", "\t") else r if r[0] == "\n" and r[1:2] not in ("", " ", "\n", "\t") else "\0" + r for r in RUN.findall(text)]
    keys[0] = "\0" + keys[0]
    return keys


def _latin(text: str) -> bytes | None:
    """A text of Latin-1 as its bytes. Lower case is one to one there and nothing composes: a vocabulary that folds case may be given lower case."""
    try:
        return text.encode("latin-1")
    except UnicodeEncodeError:
        return None


def _odd(text: str, latin: bytes | None) -> bool:
    """Whether ODD is found; in Latin-1 by bytes, which takes a fraction of the time."""
    if latin is None:
        return ODD.search(text) is not None
    return len(latin.translate(None, _ODD_LATIN)) < len(latin) or b"<|" in latin


def _made_of(part) -> dict | None:
    """The JSON of a tokenizer's normalizer or pre-tokenizer."""
    return None if part is None else json.loads(part.__getstate__())


class _Held(dict):
    """Ids by run of one generation; a run that is not there comes from the generation before, or is asked for."""

    def __init__(self, ask, older: dict[str, bytes]):
        self.ask, self.older, self.long = ask, older, []

    def __missing__(self, key: str) -> bytes:
        ids = self.older.get(key)
        if ids is None:
            ids = self.ask(key)
        self[key] = ids
        if len(key) > LONGEST:
            self.long.append(key)
        return ids

    def end_text(self) -> None:
        """Forget the long runs, which are held for one text only."""
        for key in self.long:
            del self[key]
        self.long.clear()


class Encoder:
    """Encodes whole texts; runs of at most LONGEST characters are remembered in two generations of held entries.

    The memory only saves time: ids are those of encode(text, add_special_tokens=False) whatever it holds. Runs of
    letters go to the library's model at once, which takes a quarter of the time of its whole path; a vocabulary file of
    another shape than SHAPES takes that path for every run.
    """

    def __init__(self, path: str, held: int = HELD):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.held = held
        self.older: dict[str, bytes] = {}
        self.known = _Held(self._run, self.older)
        self.wide = self.library.get_vocab_size() > 1 << 16
        shape = _made_of(self.library.normalizer), _made_of(self.library.pre_tokenizer)
        self.folds = "Lowercase" in json.dumps(shape[0])
        self.model = self.library.model if shape in SHAPES else None
        self.space = "" if self.folds else chr(BYTES[0x20])
        self.kind, self.code = np.dtype("<u4" if self.wide else "<u2"), "I" if self.wide else "H"
        self.line = self._direct(["\n"])[0]

    def _direct(self, texts: list[str]) -> list[bytes]:
        code = self.code
        return [array(code, e.ids).tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _run(self, key: str) -> bytes:
        """Ids of a run: letters by the model itself, marks after them as a run of their own, what else there is by the library's whole path."""
        if key.isascii() and key.isalpha():
            lead, word, plain = "", key, True
        else:
            bare = key.rstrip(MARKS)
            # unless lower case or composition ends the letter in something else
            if bare != key and self.model is not None and (c := bare[-1:]).isalnum() and len(normalize("NFC", c).lower()) == 1:
                return self.known[bare] + self.known["\0" + key[len(bare) :]]
            lead = key[0] if key[0] in "\0\n" else ""
            word = key[1:] if lead else key
            plain = LETTERS(word) is not None
        if not plain or self.model is None:
            return self._direct([word if lead == "\0" else key if lead else " " + key])[0]
        if self.folds:
            word = word.lower()
        if not word.isascii():
            word = word.encode().decode("latin-1").translate(BYTES)
        ids = array(self.code, [t.id for t in self.model.tokenize(word if lead else self.space + word)]).tobytes()
        return self.line + ids if lead == "\n" else ids

    def _raw(self, text: str) -> bytes:
        latin = _latin(text)
        if _odd(text, latin):
            return self._direct([text])[0]
        if self.folds and latin is not None:
            text = text.lower()
        out = b"".join(map(self.known.__getitem__, _keys(text)))
        self.known.end_text()
        if len(self.known) > self.held:
            self.known.older = {}  # or no generation would ever go
            self.older, self.known = self.known, _Held(self._run, self.known)
        return out

    def encode(self, text: str | None, end: int | None = None) -> np.ndarray:
        """Ids as little-endian unsigned 32-bit; null counts as empty; end is appended if given."""
        ids = np.frombuffer(self._raw(text), self.kind) if text else np.empty(0, self.kind)
        if end is None:
            return ids.astype("<u4")
        out = np.empty(len(ids) + 1, "<u4")
        out[:-1] = ids
        out[-1] = end
        return out


def encoder(path: str, held: int = HELD) -> Encoder:
    """The worker's encoder for a vocabulary file."""
    return keep_only(f"encoder {held} {path}", lambda: Encoder(path, held))


def vocabulary(name: str, path: str | None = None) -> str:
    """Place of a public vocabulary file; path overrides it."""
    if path:
        return path
    from mklayout import _tokenizer_assets

    return str(_tokenizer_assets.path(name))

"""Whole texts to token ids, by the tokenizers library, each distinct piece once.

A tokenizer that splits a text into pieces before it merges inside each gives,
for the whole text, the ids of its pieces one after another. So a worker needs
to encode each distinct piece just once, and keeps a bounded table of them. A
text in which the cuts made here might not be cuts of the tokenizer is encoded
as a whole by the library instead; ``tests/llm`` hold the two ways equal.
"""

from __future__ import annotations

import re
import struct
from itertools import chain, islice

import numpy as np

#: Most pieces a worker remembers; it starts afresh beyond.
MEMORY = 800_000
#: What Python but not the tokenizer takes for white space.
_ODD = re.compile(r"[\x1c-\x1f]")
#: Pieces of Latin letters, digits and ASCII signs, which both sides class and fold alike.
_PLAIN = re.compile(r"[ \n]?[\x21-\x7e\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0132-\u017f]*").fullmatch
_LATIN = r"A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0132-\u017f"
#: The two tokenizers' own rules of division, for such pieces.
_BYTE_PARTS = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LATIN}]+| ?[0-9]+| ?[^\s{_LATIN}0-9]+|\s+").findall
_WORD_PARTS = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{_LATIN}]+|[0-9]|[^\s{_LATIN}0-9]+").findall


def _byte_chars() -> dict[int, int]:
    """Byte-level vocabularies: bytes that print stand for themselves, the others for 256 and on."""
    prints = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = [b for b in range(256) if b not in prints]
    return {b: b if b in prints else 256 + rest.index(b) for b in range(256)}


_BYTE_CHARS = _byte_chars()
_SPACE_CHAR = chr(_BYTE_CHARS[32])
_PACKS = [struct.Struct(f"<{n}I").pack for n in range(24)]


class PieceEncoder:
    """Ids of whole texts as little-endian unsigned 32-bit integers.

    ``kind`` says how the vocabulary treats white space: ``bytes`` (a space
    belongs to the word after it) or ``words`` (white space only divides).
    """

    def __init__(self, path: str, memory: int = MEMORY) -> None:
        import json

        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path) as file:
            said = json.load(file)
        #: Strings that the tokenizer takes out of a text before it cuts: such texts are encoded whole.
        self.added = tuple(x["content"] for x in said.get("added_tokens") or ())
        pre = said.get("pre_tokenizer") or {}
        if pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and not said.get("normalizer"):
            self.kind = "bytes"
        elif (said.get("model") or {}).get("end_of_word_suffix") and pre.get("type") == "Sequence":
            self.kind = "words"
        else:
            self.kind = "whole"
        if any(x.get("normalized") for x in said.get("added_tokens") or ()):
            self.kind = "whole"  # they match what a text becomes, not what it is
        self.memory = memory
        self.known: dict[str, bytes] = {}
        self.first: dict[str, bytes] = {}
        self.line_end = self.encode_whole(["\n"])[0]

    def encode_whole(self, texts: list[str]) -> list[bytes]:
        """The library's own ids of each text."""
        return [struct.pack(f"<{len(ids)}I", *ids) for ids in (x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False))]

    def _learn(self, pieces: list[str]) -> list[bytes]:
        """Ids of pieces: by the library's merges alone where the piece is plain."""
        merge, out = self.tokenizer.model.tokenize, []
        parts = _BYTE_PARTS if self.kind == "bytes" else _WORD_PARTS
        for piece in pieces:
            if not _PLAIN(piece):
                out.append(self.encode_whole([piece])[0])
                continue
            said = piece if self.kind == "bytes" else piece.lower()
            some = (said,) if said.isalpha() else parts(said)
            if said.isascii() and "\n" not in said:  # such bytes stand for themselves, but for the space
                ids = [t.id for part in some for t in merge(part.replace(" ", _SPACE_CHAR))]
            else:
                ids = [t.id for part in some for t in merge(part.encode().decode("latin-1").translate(_BYTE_CHARS))]
            out.append(_PACKS[len(ids)](*ids) if len(ids) < len(_PACKS) else struct.pack(f"<{len(ids)}I", *ids))
        return out

    def _remember(self, known: dict, words: set[str], before: str) -> None:
        """Learn new words of a byte-level text. White space at either end of one isn't safe to cut at."""
        new = list(words.difference(known))
        safe = [w for w in new if w and not w[0].isspace() and not w[-1].isspace()]
        known.update(dict.fromkeys(new))
        known.update(zip(safe, self._learn([before + w for w in safe])))

    def _encode_bytes(self, texts: list[str | None]) -> list[bytes]:
        """Cut at single spaces and line ends: the space belongs to the word after it."""
        cut = [[line.split(" ") for line in text.split("\n")] if text else [] for text in texts]
        if len(self.known) + len(self.first) > self.memory:
            self.known, self.first = {}, {}
        self._remember(self.first, {line[0] for doc in cut for line in doc}, "")
        self._remember(self.known, set(chain.from_iterable(islice(line, 1, None) for doc in cut for line in doc)), " ")
        first, known, out = self.first.__getitem__, self.known.__getitem__, []
        for text, doc in zip(texts, cut):
            try:
                out.append(self.line_end.join([b"".join((first(line[0]), *map(known, islice(line, 1, None)))) for line in doc]))
            except TypeError:  # a cut that isn't sure
                out.append(self.encode_whole([text])[0])
        return out

    def _encode_words(self, texts: list[str | None]) -> list[bytes]:
        """Cut at white space, which only divides."""
        cut = [None if text and _ODD.search(text) else (text or "").split() for text in texts]
        if len(self.known) > self.memory:
            self.known = {}
        new = list(set(chain.from_iterable(x for x in cut if x)).difference(self.known))
        self.known.update(zip(new, self._learn(new)))
        known = self.known.__getitem__
        return [self.encode_whole([text])[0] if words is None else b"".join(map(known, words)) for text, words in zip(texts, cut)]

    def encode(self, texts: list[str | None], at_once: int = 256) -> list[bytes]:
        """Ids of each text, null read as empty."""
        way = {"bytes": self._encode_bytes, "words": self._encode_words, "whole": lambda some: self.encode_whole([x or "" for x in some])}[self.kind]
        return [ids for k in range(0, len(texts), at_once) for ids in self._apart(texts[k : k + at_once], way)]

    def _apart(self, texts: list[str | None], way) -> list[bytes]:
        """Encode one way, but texts with an added token by the library."""
        odd = [k for k, text in enumerate(texts) if text and any(x in text for x in self.added)]
        if not odd:
            return way(texts)
        plain = list(texts)
        for k in odd:
            plain[k] = ""
        out = way(plain)
        for k in odd:
            out[k] = self.encode_whole([texts[k]])[0]
        return out


_encoders: dict[str, PieceEncoder] = {}


def encoder(path: str, memory: int = MEMORY) -> PieceEncoder:
    """This worker's encoder of a vocabulary file, which remembers so many pieces."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    if path not in _encoders:
        _encoders[path] = PieceEncoder(path, memory)
    _encoders[path].memory = memory
    return _encoders[path]


def forget() -> None:
    """Drop this worker's encoders and all they remember."""
    _encoders.clear()


def as_ids(ids: bytes) -> np.ndarray:
    """The ids of their little-endian bytes."""
    return np.frombuffer(ids, dtype="<u4")

"""Exact tokenization of whole texts, with the pieces between ASCII blanks remembered.

The tokenizer's normalizer and pre-tokenizer never join characters across white space, so a text's
ids are the ids of its blank-separated pieces in order. A piece is encoded by the tokenizers library
the first time a worker sees it and looked up afterwards.
"""

from __future__ import annotations

import codecs
import itertools
import json
import os
import sys
from array import array

import pyarrow as pa

VOCABULARY = "word_bpe_49k.json"

#: The normalizer and pre-tokenizer under which a text's ids are those of its blank-separated pieces.
NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]}
PRE_TOKENIZER = {"type": "Sequence", "pretokenizers": [
    {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
    {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]}


def vocabulary_path(name: str = VOCABULARY) -> str:
    from twinfold import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> dict[int, int]:
    """The printable stand-ins that byte-level vocabularies give to bytes, by rule: printable Latin-1
    bytes stand for themselves, the others for the code points from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return dict(zip(own, own)) | {b: 256 + i for i, b in enumerate(rest)}


BYTE_LETTERS = "".join(chr(c) for _, c in sorted(_byte_letters().items()))
MARKS = bytes(b for b in range(33, 127) if not chr(b).isalnum() and b != 39)  # printable ASCII; an apostrophe may start a token with letters
DOTTED_I = "\u0130".encode()  # becomes two characters, a letter and a mark
LAST_LATIN_LEAD = 0xC9  # the UTF-8 lead byte of code points up to U+024F, whose letters are all composed


def id_bytes(ids: list[int]) -> bytes:
    out = array("I", ids)
    if sys.byteorder != "little":
        out.byteswap()
    return out.tobytes()


class PieceTokenizer:
    """Text bytes to little-endian unsigned 32-bit ids, equal to the library's own on every text.

    A vocabulary with another normalizer, pre-tokenizer or kind of control string than the shortcut knows takes
    the whole text to the library. Control strings are matched in raw text, so a text that holds one in any case is not
    lower-cased before.

    At most ``limit`` pieces are remembered; beyond, the later half is forgotten, as the pieces met
    first are the frequent ones.
    """

    def __init__(self, path: str, limit: int = 400_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.encoder = Tokenizer.from_file(path)
        self.model = self.encoder.model
        self.known: dict[bytes, bytes] = {}
        self.limit = limit
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        added = spec.get("added_tokens") or []
        self.controls = [t["content"].lower().encode() for t in added]
        plain = all(not (t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"]) and not t["content"].split()[1:] and t["content"].strip() == t["content"] for t in added)
        model = spec.get("model") or {}
        self.known_kind = plain and spec.get("normalizer") == NORMALIZER and spec.get("pre_tokenizer") == PRE_TOKENIZER and not spec.get("truncation") and model.get("type") == "BPE" and not model.get("ignore_merges")

    def __call__(self, text: bytes) -> bytes:
        if not self.known_kind:
            return self._whole(text)
        if b"\xcc" not in text and b"\xcd" not in text:  # no combining mark that composes with an ASCII letter
            lower = text.lower()
            if not any(c in lower for c in self.controls):
                text = lower
        pieces = text.split()
        found = list(map(self.known.get, pieces))
        if None in found:
            if len(self.known) > self.limit:
                self.known = dict(itertools.islice(self.known.items(), self.limit // 2))
            get = self.known.get
            for i, ids in enumerate(found):
                if ids is None:
                    p = pieces[i]
                    found[i] = get(p) or self._learn(p)
        return b"".join(found)

    def _learn(self, piece: bytes) -> bytes:
        """Ids of a new piece. Marks at its end, apostrophes aside, that follow a letter or digit are a token run of their own."""
        body = piece.rstrip(MARKS)
        marks = piece[len(body) :]
        if marks and self._ends_in_word(body) and not any(c in piece.lower() for c in self.controls):
            ids = (self.known.get(body) or self._word(body)) + (self.known.get(marks) or self._learn(marks))
        else:
            ids = self._word(piece)
        self.known[piece] = ids
        return ids

    @staticmethod
    def _ends_in_word(piece: bytes) -> bool:
        """Whether the last character is an ASCII letter or digit, or a Latin letter that stays one when lower-cased."""
        if piece[-1:].isalnum():
            return True
        return len(piece) > 1 and piece[-1] >= 0x80 and max(piece) <= LAST_LATIN_LEAD and piece[-2:] != DOTTED_I and piece[-2:].decode("utf-8", "replace")[-1].isalpha()

    def _word(self, piece: bytes) -> bytes:
        """A word of Latin letters is one pre-token, which goes to the model as it is; anything else takes the whole path."""
        if piece.isalpha():
            word = piece.lower().decode()
        else:
            if max(piece) > LAST_LATIN_LEAD or DOTTED_I in piece:
                return self._whole(piece)
            text = piece.decode("utf-8", "replace")
            if not text.isalpha():
                return self._whole(piece)
            word = codecs.charmap_decode(text.lower().encode(), "strict", BYTE_LETTERS)[0]
        return id_bytes([t.id for t in self.model.tokenize(word)])

    def _whole(self, piece: bytes) -> bytes:
        return id_bytes(self.encoder.encode(piece.decode("utf-8", "replace"), add_special_tokens=False).ids)


_tokenizers: dict[str, PieceTokenizer] = {}


def tokenizer(path: str) -> PieceTokenizer:
    """One tokenizer per worker process."""
    if path not in _tokenizers:
        _tokenizers[path] = PieceTokenizer(path)
    return _tokenizers[path]


def forget() -> None:
    """Lets go of the tokenizers and freed buffers of a worker process, for tasks of operators that use none: workers outlive a stage."""
    _tokenizers.clear()
    pa.default_memory_pool().release_unused()

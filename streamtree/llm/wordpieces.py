"""What a word-level BPE file says about texts before any merge: special strings, normal form, pieces and symbols.

The file's library brings its own Unicode data: normal forms of an old version, letter classes and small letters of newer
ones than Python's. The differences stand here as fixed values, so that texts split the same way whatever they hold.
"""

from __future__ import annotations

import json
import re
import sys
import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass

#: Fixed value: the splitting pattern of the file.
PIECE = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"

#: Letters and digits (first and last code points) that the library knows and Unicode 15.1 does not.
NEW_LETTERS = [
    (0x1C89, 0x1C8A), (0xA7CB, 0xA7CD), (0xA7DA, 0xA7DC), (0x105C0, 0x105F3), (0x10D4A, 0x10D65), (0x10D6F, 0x10D85), (0x10EC2, 0x10EC4), (0x11380, 0x11389), (0x1138B, 0x1138B), (0x1138E, 0x1138E), (0x11390, 0x113B5),
    (0x113B7, 0x113B7), (0x113D1, 0x113D1), (0x113D3, 0x113D3), (0x11BC0, 0x11BE0), (0x13460, 0x143FA), (0x16100, 0x1611D), (0x16D40, 0x16D6C), (0x18CFF, 0x18CFF), (0x1E5D0, 0x1E5ED), (0x1E5F0, 0x1E5F0),
]
NEW_DIGITS = [(0x10D40, 0x10D49), (0x116D0, 0x116E3), (0x11BF0, 0x11BF9), (0x16130, 0x16139), (0x16D70, 0x16D79), (0x1CCF0, 0x1CCF9), (0x1E5F1, 0x1E5FA)]
#: Capitals (first, last) that are unassigned in Unicode 15.1 and the small letter of the first.
NEW_CAPITALS = [(0x1C89, 0x1C89, 0x1C8A), (0xA7CB, 0xA7CB, 0x264), (0xA7CC, 0xA7CC, 0xA7CD), (0xA7CE, 0xA7CE, 0xA7CF), (0xA7D2, 0xA7D2, 0xA7D3), (0xA7D4, 0xA7D4, 0xA7D5), (0xA7DA, 0xA7DA, 0xA7DB), (0xA7DC, 0xA7DC, 0x19B), (0x10D50, 0x10D65, 0x10D70), (0x16EA0, 0x16EB8, 0x16EBB)]
#: Combining marks, and a composed letter with its parts, that the library's normal form leaves where they stand.
UNMOVED = [
    (0x7FD, 0x7FD), (0x898, 0x89F), (0x8CA, 0x8D3), (0x9FE, 0x9FE), (0xC3C, 0xC3C), (0xD3B, 0xD3C), (0xEBA, 0xEBA), (0x1715, 0x1715), (0x1ABF, 0x1ACE), (0x1DF6, 0x1DFA), (0xA82C, 0xA82C), (0x10D24, 0x10D27), (0x10EAB, 0x10EAC),
    (0x10EFD, 0x10EFF), (0x10F46, 0x10F50), (0x10F82, 0x10F85), (0x11070, 0x11070), (0x1133B, 0x1133B), (0x1145E, 0x1145E), (0x11839, 0x1183A), (0x11930, 0x11930), (0x11935, 0x11935), (0x11938, 0x11938), (0x1193D, 0x1193E), (0x11943, 0x11943),
    (0x119E0, 0x119E0), (0x11A34, 0x11A34), (0x11A47, 0x11A47), (0x11A99, 0x11A99), (0x11D42, 0x11D42), (0x11D44, 0x11D45), (0x11D97, 0x11D97), (0x11F41, 0x11F42), (0x16FF0, 0x16FF1), (0x1E08F, 0x1E08F), (0x1E130, 0x1E136), (0x1E2AE, 0x1E2AE), (0x1E2EC, 0x1E2EF), (0x1E4EC, 0x1E4EF),
]
#: Fixed value: white space.
BLANKS = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"


def _ranges(spans: list[tuple[int, int]]) -> str:
    return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in spans)


def _class(kind: str, new: list[tuple[int, int]]) -> str:
    """Ranges of the code points whose general category begins with ``kind``, and of the newer ones."""
    spans: list[list[int]] = []
    for o in range(sys.maxunicode + 1):
        if unicodedata.category(chr(o))[0] == kind:
            if spans and spans[-1][1] == o - 1:
                spans[-1][1] = o
            else:
                spans.append([o, o])
    return _ranges([(a, b) for a, b in spans] + new)


_LETTERS, _DIGITS = _class("L", NEW_LETTERS), _class("N", NEW_DIGITS)
_PIECES = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTERS}]+|[{_DIGITS}]|[^{_LETTERS}{_DIGITS}{BLANKS}]+")
_BLANKS = re.compile(f"[{BLANKS}]+")
#: Blanks for str.split that are no white space to the file.
_ODD = re.compile("[\x1c-\x1f]")
_UNMOVED = re.compile(f"([{_ranges(UNMOVED)}]+)")
_CAPITALS = {a + k: small + k for a, b, small in NEW_CAPITALS for k in range(b - a + 1)}
_CAPITAL = re.compile(f"[{_ranges([(a, b) for a, b, _ in NEW_CAPITALS])}]")


def normal(text: str) -> str:
    """Composed normal form as the file's library makes it: marks that it doesn't know part the text."""
    if unicodedata.is_normalized("NFC", text) and not _UNMOVED.search(text):
        return text
    return "".join([part if k % 2 else unicodedata.normalize("NFC", part) for k, part in enumerate(_UNMOVED.split(text))])


def lowered(text: str) -> str:
    """Small letters without regard to neighbours."""
    if "Σ" in text:  # its small form hangs on its neighbours for str.lower
        text = text.replace("Σ", "σ")
    if _CAPITAL.search(text):
        text = text.translate(_CAPITALS)
    return text.lower()


def byte_letters() -> list[str]:
    """The printable character that stands for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters, more = {b: chr(b) for b in plain}, 256
    for b in range(256):
        if b not in letters:
            letters[b] = chr(more)
            more += 1
    return [letters[b] for b in range(256)]


@dataclass
class Vocabulary:
    """Ids by token, merges in the order of rank, and special strings by id."""

    ids: dict[str, int]
    merges: list[tuple[str, str]]
    special: dict[str, int]
    ending: str

    @classmethod
    def read(cls, path: str) -> Vocabulary:
        with open(path, encoding="utf-8") as f:
            data = json.load(f)
        model = data["model"]
        split = data["pre_tokenizer"]["pretokenizers"][0]
        if model["type"] != "BPE" or split["pattern"]["Regex"] != PIECE or [n["type"] for n in data["normalizer"]["normalizers"]] != ["NFC", "Replace", "Lowercase"]:
            raise ValueError(f"{path} is no word-level BPE file of the kind this reads")
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        return cls(model["vocab"], merges, {t["content"]: t["id"] for t in data["added_tokens"]}, model["end_of_word_suffix"])


class Splitter:
    """Texts to chunks between blanks, in normal form, and chunks to pieces."""

    def __init__(self, special: dict[str, int]):
        self.special = special
        self._at = re.compile("(" + "|".join(map(re.escape, sorted(special, key=len, reverse=True))) + ")") if special else None
        self._hint = min((s[:2] for s in special), default="")

    def parts(self, text: str) -> Iterator[tuple[str, bool]]:
        """Runs of ordinary text and special strings, in order."""
        if self._at is None or self._hint not in text:
            yield text, False
            return
        for k, part in enumerate(self._at.split(text)):
            if part:
                yield part, bool(k % 2)

    @staticmethod
    def chunks(text: str) -> list[str]:
        text = text.lower() if text.isascii() else lowered(normal(text))
        if _ODD.search(text):
            return [c for c in _BLANKS.split(text) if c]
        return text.split()

    @staticmethod
    def pieces(chunk: str) -> list[str]:
        return [chunk] if chunk.isalpha() and chunk.isascii() else _PIECES.findall(chunk)


class Recent(dict):
    """A bounded table of values by chunk: when ``most`` are new, those before them are forgotten."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.older = most // 2, {}

    def __missing__(self, chunk: str):
        value = self.older.get(chunk)
        if value is None:
            value = self.make(chunk)
        if len(chunk) <= 64:
            if len(self) >= self.most:
                self.older = dict(self)
                self.clear()
            self[chunk] = value
        return value

    def make(self, chunk: str):
        raise NotImplementedError

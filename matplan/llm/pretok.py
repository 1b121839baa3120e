r"""Cutting texts into units that a tokenizer encodes independently, so that each distinct unit is encoded once.

A unit is a letter run, a run of common punctuation, or a whole run without white space; its ends are always
pre-token boundaries of the two vocabularies served here. Texts with unusual white space or with "<|" (a special
token may be in it) have no units: the library encodes them whole.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np

_LATIN = "A-Za-zÀ-ÖØ-öø-ÿ"
_PUNCT = r".,!?;:#$%&*|"
_LETTERS = rf"[{_LATIN}]+(?=[\x00-@\[-`{{-\x7f]|\Z)"
_MARKS = rf"[{_PUNCT}]+(?=[\s{_LATIN}]|\Z)"
#: Units that keep one leading space and all white space (byte-level vocabulary).
SPACED = re.compile(rf" ?{_LETTERS}| ?{_MARKS}| ?\S+|\s+(?!\S)|\s+")
#: Units without white space (vocabulary that drops it).
BARE = re.compile(rf"{_LETTERS}|{_MARKS}|\S+")
#: White space on which Python and the library might differ, and what may start a special token.
WHOLE = re.compile("[" + "".join(map(chr, (0x0B, 0x0C, *range(0x1C, 0x20), 0x85, 0xA0, 0x1680, 0x180E, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000))) + r"]|<\|")


_RUN = re.compile(rf" ?[{_LATIN}]+")


def spaced_units(text: str) -> list[str] | None:
    return None if WHOLE.search(text) else SPACED.findall(text)


def bare_units(text: str) -> list[str] | None:
    """For a vocabulary that lower-cases: Latin-1 texts are lower-cased first, which merges units."""
    if WHOLE.search(text):
        return None
    try:
        text.encode("latin-1")
        text = text.lower()
    except UnicodeEncodeError:
        pass
    return BARE.findall(text)


def load(path: str):
    """The tokenizer of a file, with its defaults and without threads of its own (a task has one core)."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def default_path(name: str) -> str:
    from matplan import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


class _Known(dict):
    """Makes what it doesn't hold yet."""

    def __init__(self, make):
        self.make = make

    def __missing__(self, unit: str) -> bytes:
        return self.make(unit)


class _ByteLevel(dict):
    """Code points as the characters that stand for their bytes, taken from the library."""

    def __init__(self, pre_tokenizer):
        self.pre_tokenizer = pre_tokenizer

    def __missing__(self, point: int) -> str:
        self[point] = "".join(piece for piece, _ in self.pre_tokenizer.pre_tokenize_str(chr(point)))
        return self[point]


class UnitCache:
    """The bytes of the ids of each distinct unit: `known[unit]`, made when first asked for.

    A letter run is a pre-token of its own, so its ids come from the library's model alone, without the search for pre-tokens
    and offsets (only where the tokenizer has nothing but a byte-level step before its model); other units go through all
    of the library. At most `bound` units are held, and as many of those held before; units in use move on to the new ones."""

    def __init__(self, tokenizer, bound: int = 300_000):
        self.tokenizer, self.bound, self.known, self.before = tokenizer, bound, _Known(self._make), {}
        width = id_width(tokenizer)
        self.kind, self.code = np.dtype(f"<u{width}"), [i.to_bytes(width, "little") for i in range(tokenizer.get_vocab_size())]
        first = json.loads(tokenizer.to_str())
        step = first["pre_tokenizer"] or {}
        plain = step.get("type") == "ByteLevel" and step.get("use_regex") and not step.get("add_prefix_space") and not any(first[k] for k in ("normalizer", "truncation", "padding"))
        self.model = tokenizer.model if plain and not first["model"].get("dropout") else None
        self.chars = _ByteLevel(tokenizer.pre_tokenizer)

    def whole(self, text: str) -> bytes:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, self.kind).tobytes()

    def joined(self, units: list[str]) -> bytes:
        return b"".join(map(self.known.__getitem__, units))

    def fill(self, units: set[str]) -> None:
        self.joined(list(units))

    def _make(self, unit: str) -> bytes:
        got = self.before.get(unit)
        if got is None:
            if self.model is not None and _RUN.fullmatch(unit):
                piece = unit.replace(" ", self.chars[32]) if unit.isascii() else unit.translate(self.chars)  # letters of ASCII stand for themselves
                got = b"".join([self.code[t.id] for t in self.model.tokenize(piece)])
            else:
                got = self.whole(unit)
        if len(self.known) >= self.bound:
            self.before = dict(self.known)
            self.known.clear()
        self.known[unit] = got
        return got


_KEPT: dict = {}


def kept(path: str, make):
    """The tokenizer of `path` and `make(tokenizer)`, kept in this worker process for the tasks that follow."""
    key = (path, make.__qualname__)
    if key not in _KEPT:
        tokenizer = load(path)
        _KEPT[key] = (tokenizer, make(tokenizer))
    return _KEPT[key]


def id_width(tokenizer) -> int:
    return 2 if tokenizer.get_vocab_size() <= 1 << 16 else 4

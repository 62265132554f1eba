"""Splitting texts into the pieces that byte-level BPE works on, and a bounded memory for what a piece encodes to."""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Callable

import regex

_LATIN = [chr(c) for c in range(0x250)]


def _members(initial: str) -> str:
    return "".join(re.escape(c) for c in _LATIN if unicodedata.category(c)[0] == initial)


_L, _N = _members("L"), _members("N")
#: Texts within these characters split alike under every library; all others take the slower general pattern or the tokenizer library itself.
PLAIN = re.compile("[\t\n\r\x20-\x7e\xa0-ɏ‐-‧‰-›€]*")
#: The split pattern of byte-level BPE vocabularies of this family.
_FORM = "'s|'t|'re|'ve|'m|'ll|'d| ?{L}+| ?{N}+| ?{O}+|{S}+(?!{T})|{S}+"
_QUICK = re.compile(_FORM.format(L=f"[{_L}]", N=f"[{_N}]", O=rf"[^\s{_L}{_N}]", S=r"\s", T=r"\S"))
_GENERAL = regex.compile(_FORM.format(L=r"\p{L}", N=r"\p{N}", O=r"[^\s\p{L}\p{N}]", S=r"\s", T=r"\S"))
#: What the lower-case vocabulary with word ends takes as a piece besides runs of letters.
_APART = re.compile(f"'(?:s|t|re|ve|m|ll|d)|[{_N}]|[^\\s{_L}{_N}]+")


def is_plain(text: str) -> bool:
    return PLAIN.fullmatch(text) is not None


def split_bytes_level(text: str) -> list[str]:
    """The pieces of a text for a byte-level vocabulary; joined they give the text again."""
    return (_QUICK if is_plain(text) else _GENERAL).findall(text)


def split_words(text: str) -> list[str]:
    """The pieces of a plain lower-cased text for the vocabulary with word ends: runs of letters, and what stands apart."""
    return _APART.sub(r" \g<0> ", text).split()


def byte_letters() -> dict[str, int]:
    """The letter by which vocabulary files of this kind write each byte: printable ones as themselves, the rest from U+0100 on."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class Memory(dict):
    """What was computed for a piece, kept up to a number of entries; then it starts anew, so that memory stays bounded."""

    def __init__(self, compute: Callable[[str], object], limit: int = 500_000) -> None:
        super().__init__()
        self.compute, self.limit = compute, limit

    def __missing__(self, piece: str) -> object:
        if len(self) >= self.limit:
            self.clear()
        value = self.compute(piece)
        if len(piece) <= 64:
            self[piece] = value
        return value

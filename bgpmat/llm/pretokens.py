"""Pre-token splitting that is exact for every text and fast for the usual ones.

The classes of the standard ``re`` module and the Unicode classes of the published patterns agree on most of the
Latin blocks. A text of such characters only is split by ``re``; any other text goes to the ``regex`` module.
"""

from __future__ import annotations

import re
import unicodedata

import regex


def _kind(c: str) -> str:
    return next((k for k, rx in (("L", r"\p{L}"), ("N", r"\p{N}"), ("S", r"\s")) if regex.match(rx, c)), "O")


def _plain(c: str) -> bool:
    """Split alike by both modules, untouched by NFC, and lower-cased to one such character."""
    mine = next((k for k, rx in (("L", r"[^\W\d_]"), ("N", r"\d"), ("S", r"\s")) if re.match(rx, c)), "O")
    low = c.lower()
    return mine == _kind(c) and unicodedata.normalize("NFC", c) == c and len(low) == 1 and _kind(low) == _kind(c)


#: Characters of the Latin blocks on which both modules agree.
PLAIN = frozenset(c for c in map(chr, [*range(0x180), *range(0x2010, 0x2028), *range(0x2030, 0x205F), 0x20AC]) if _plain(c))

# Fixed value: the byte-level pattern that the fast form stands for.
BYTE_LEVEL = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_WORDS_FAST = re.compile(r" ?[^\W\d_]+|'s|'t|'re|'ve|'m|'ll|'d| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
_PIECES_FAST = re.compile(r"[^\W\d_]+|'s|'t|'re|'ve|'m|'ll|'d|\d|(?:[^\s\w]|_)+")


def splitter(pattern: str):
    """A function from a text to its matches of the pattern; only the byte-level one has a fast form."""
    slow = regex.compile(pattern).findall
    if pattern != BYTE_LEVEL:
        return slow

    def split(text: str) -> list[str]:
        return _WORDS_FAST.findall(text) if PLAIN.issuperset(text) else slow(text)

    return split


def lower_pieces(text: str) -> list[str] | None:
    """Lower-cased pieces without white space, or None where the text is not plain."""
    return _PIECES_FAST.findall(text.lower()) if PLAIN.issuperset(text) and "<|" not in text else None

"""Splitting text into the pieces that byte-level vocabularies merge within.

The public pattern uses Unicode classes. The standard library's ``re`` runs it several times faster than
``regex`` once its classes are written as set differences, but the two disagree on a few characters
(numbers that are not decimal digits, some separators). Texts that hold such a character take the exact way.
"""

from __future__ import annotations

import re
import sys
from collections.abc import Iterator
from functools import lru_cache
from itertools import islice

import regex

#: Characters with the Unicode property White_Space (fixed values).
WHITE = "\t\n\x0b\x0c\r \x85\xa0                　"


class Splitter:
    """Called with a text: the list of its pieces. ``parts`` gives them in lists of bounded length."""

    def __init__(self, pattern: str):
        white = "".join(map(re.escape, WHITE))
        self.exact = regex.compile(pattern.replace(r"[^\s", rf"[^{white}").replace(r"(?!\S)", rf"(?![^{white}])").replace(r"\s", f"[{white}]"))
        self.fast = re.compile(_letters_first(pattern).replace(r"[^\s\p{L}\p{N}]", r"(?:[^\w\s]|_)").replace(r"\p{L}", r"[^\W\d_]").replace(r"\p{N}", r"\d"))
        self.odd = _disputed()
        self.narrow = re.compile("[" + "".join(re.escape(c) for c in sorted(self.odd) if c < "\u0100") + "]").search

    def _rule(self, text: str):
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return self.fast if self.odd.isdisjoint(set(text)) else self.exact
        return self.fast if self.narrow(text) is None else self.exact

    def __call__(self, text: str) -> list[str]:
        return self._rule(text).findall(text)

    def parts(self, text: str, most: int) -> Iterator[list[str]]:
        if len(text) <= most:
            yield self(text)
            return
        found = self._rule(text).finditer(text)
        while pieces := [m[0] for m in islice(found, most)]:
            yield pieces


@lru_cache(maxsize=4)
def splitter(pattern: str) -> Splitter:
    return Splitter(pattern)


def _letters_first(pattern: str) -> str:
    """The same pattern with its branch for letters, which shares no first character with the branches before it, tried first,
    and the quoted endings factored."""
    endings, letters = "'s|'t|'re|'ve|'m|'ll|'d", r" ?\p{L}+"
    head = f"{endings}|{letters}|"
    return f"{letters}|'(?:s|t|re|ve|m|ll|d)|{pattern[len(head):]}" if pattern.startswith(head) else pattern


@lru_cache(maxsize=1)
def _disputed() -> frozenset[str]:
    """Characters on which the two ways of writing the classes differ."""
    every = "".join(map(chr, (c for c in range(sys.maxunicode + 1) if not 0xD800 <= c <= 0xDFFF)))
    pairs = ((r"[^\W\d_]", r"\p{L}"), (r"\d", r"\p{N}"), (r"\s", "[" + "".join(map(re.escape, WHITE)) + "]"))
    return frozenset(c for fast, exact in pairs for c in set(re.findall(fast, every)) ^ set(regex.findall(exact, every)))

"""Pre-token split of the byte-level BPE vocabularies, with a quick path for common Latin text."""

from __future__ import annotations

import re

import regex

#: Fixed value: the split pattern that this family of vocabularies is defined with.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

_general = regex.compile(PATTERN)
# The standard module has no \p classes. Within Basic Latin to Latin Extended-B, less the superscript and
# fraction digits and unusual blanks, letters and digits are plain ranges, and both patterns agree. Words
# come first, as they are the most common and start with nothing that the contractions start with.
_L = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\u024f"
_quick = re.compile(rf" ?[{_L}]+|'(?:s|t|re|ve|m|ll|d)| ?[0-9]+| ?[^\s{_L}0-9]+|\s+(?!\S)|\s+")
_uncommon = re.compile("[^\t\n\r\x20-\x7e\xa1-\xb1\xb4-\xb8\xba\xbb\xbf-ɏ–-•…€]")


def is_common(text: str) -> bool:
    """True if the quick pattern is exact for the text."""
    return _uncommon.search(text) is None


def pretokens(text: str) -> list[str]:
    """Split a text; the pieces joined give the text back."""
    return (_quick if is_common(text) else _general).findall(text)

"""Fast exact splitting of texts for the two vocabularies.

The vocabularies split text by Unicode letter and number classes. For texts made only of characters whose
classes are fixed values below (Latin letters up to U+02AF and common punctuation) Python's `re` with plain
ranges gives the same pieces several times faster than a property-aware engine; any other text is left to the
tokenizers library itself.
"""

from __future__ import annotations

import re

#: The letters, numbers and other characters that the fast patterns know.
LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ʯ"
LOWER_LETTERS = "a-zªµºß-öø-ʯ"
NUMBERS = "0-9²³¹¼-¾"
UNKNOWN = re.compile("[^\x00-\x1b\x20-įı-ɏ‐-‧‰-›€]")

BYTE_LEVEL = re.compile(rf" ?[{LETTERS}]+|'(?:[stmd]|re|ve|ll)| ?[{NUMBERS}]+| ?[^\s{LETTERS}{NUMBERS}]+|\s+(?!\S)|\s+")
WORD_LEVEL = re.compile(rf"[{LOWER_LETTERS}]+|'(?:[stmd]|re|ve|ll)|[{NUMBERS}]|[^\s{LETTERS}{NUMBERS}]+")


def is_plain(text: str) -> bool:
    return UNKNOWN.search(text) is None

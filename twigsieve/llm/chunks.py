"""Cutting text where byte-level pre-tokenisation always cuts, so that pieces can be encoded once and remembered."""

from __future__ import annotations

import re

# White space as the Unicode property White_Space has it; Python's own \s also takes U+001C..U+001F.
WHITE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
# Letters that Unicode has had since long; a run of them before ASCII that isn't a letter, or before white space, is cut off.
LETTERS = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u017f"
PIECE = re.compile(f" ?[{LETTERS}]+(?=[!-@\\[-`{{-~{WHITE}]|$)| ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]")
CHUNK = re.compile(f" ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]")


def sub_batches(texts: list[str], most_chars: int = 1_000_000):
    """Index ranges of about most_chars characters, so that what a worker holds doesn't grow with the Arrow batch."""
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= most_chars:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte: itself where printable, else the next code point from 256 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 255 and b != 173]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}

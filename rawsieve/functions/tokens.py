"""From predicate literals to byte needles."""

from __future__ import annotations

import json
import re


def escaped(text: str) -> bytes:
    """The bytes of a literal inside a JSON string, in the one spelling without unicode escapes."""
    return json.dumps(text, ensure_ascii=False)[1:-1].encode()


def literal(value) -> bytes | None:
    """The bytes that a value must leave in a JSON record; None where its spelling varies."""
    if isinstance(value, bool):
        return b"true" if value else b"false"
    if isinstance(value, int):
        return str(value).encode()
    return escaped(value) if isinstance(value, str) else None


def windows(token: bytes, width: int) -> list[bytes]:
    return list(dict.fromkeys(token[i:i + width] for i in range(len(token) - width + 1)))


def needles(token: bytes) -> list[bytes]:
    """All substring needles of a token: windows of 4 and 8 bytes, of 2 only for a token under 4, and the token."""
    sizes = (4, 8) if len(token) >= 4 else (2,)
    return list(dict.fromkeys([w for s in sizes for w in windows(token, s)] + ([token] if token else [])))


def before_delimiter(value: bytes, delimiters: bytes) -> bytes:
    """The part of a value that a key-value search can see."""
    return re.split(b"[" + re.escape(delimiters) + b"]", value, maxsplit=1)[0]


def like_pieces(pattern: str) -> list[str]:
    """The literal pieces of a LIKE pattern; a backslash keeps the next character literal."""
    pieces, now, i = [], "", 0
    while i < len(pattern):
        c = pattern[i]
        if c == "\\" and i + 1 < len(pattern):
            now, i = now + pattern[i + 1], i + 1
        elif c in "%_":
            pieces, now = [*pieces, now], ""
        else:
            now += c
        i += 1
    return [p for p in [*pieces, now] if p]

"""Files of records whose long texts are stored once and referred to.

A folded file stands for a whole file of records and is read as one: at any place it gives the
very bytes that the whole file has there. Each frame holds about a megabyte of whole records: the bytes
between the texts and where each text lies, both packed. Texts lie in plain files that several folded files can share.
"""

from __future__ import annotations

import os
import struct
from bisect import bisect_right

import numpy as np
import pyarrow as pa

SUFFIX, FRAME = ".fold", 1 << 20
_TAIL = struct.Struct("<QQQ4s")  # bytes stood for, frames, bytes of the folder's name, mark
_MARK = b"FOLD"


def is_folded(path) -> bool:
    """Whether ``path`` is a folded file, a list of them, or the folder of some; by the names alone."""
    from ..session import local_path

    if isinstance(path, list | tuple):
        return bool(path) and all(is_folded(p) for p in path)
    name = local_path(path)
    if "://" in name or not os.path.isdir(name):
        return name.endswith(SUFFIX)
    with os.scandir(name) as found:
        return any(e.name.endswith(SUFFIX) for e in found)


class Writer:
    """Writes records as literal bytes and references (part, start, size) to the texts in folder ``texts``."""

    def __init__(self, f, texts: str):
        self.f, self.texts, self.codec = f, texts.encode(), pa.Codec("zstd", 3)
        self.frames, self.at, self.total = [], 0, 0
        self._clear()

    def _clear(self):
        self.literals, self.refs, self.n, self.size = [], [], 0, 0

    def add(self, literal: bytes):
        self.literals.append(literal)
        self.n += len(literal)
        self.size += len(literal)

    def refer(self, part: int, start: int, size: int):
        self.refs.append((self.n, part, start, size))
        self.size += size

    def end_record(self):
        """A frame ends with a record or a block of records."""
        if self.size >= FRAME:
            self._flush()

    def _flush(self):
        if not self.size:
            return
        refs = np.array(self.refs, np.int64).reshape(-1, 4).T.copy()
        refs[0, 1:] -= refs[0, :-1].copy()
        packed = [bytes(self.codec.compress(x, asbytes=True)) if x else b"" for x in (b"".join(self.literals), refs.tobytes())]
        self.frames.append((self.at, len(packed[0]), self.n, len(packed[1]), len(self.refs), self.total))
        self.f.write(packed[0] + packed[1])
        self.at += len(packed[0]) + len(packed[1])
        self.total += self.size
        self._clear()

    def close(self):
        self._flush()
        self.f.write(np.array(self.frames, np.int64).tobytes() + self.texts + _TAIL.pack(self.total, len(self.frames), len(self.texts), _MARK))


def text_name(folder: str, part: int) -> str:
    return f"{folder}/part-{part:05d}"


def size_of(name: str) -> int:
    """Bytes of the whole file that a folded one stands for."""
    with open(name, "rb") as f:
        f.seek(-_TAIL.size, os.SEEK_END)
        total, _, _, mark = _TAIL.unpack(f.read())
    if mark != _MARK:
        raise ValueError(f"not a folded file: {name}")
    return total


class Reader:
    """The whole file, as a file that is read and sought in; it holds one frame."""

    def __init__(self, name: str):
        self.f = open(name, "rb", buffering=0)  # noqa: SIM115
        end = self.f.seek(0, os.SEEK_END)
        self.f.seek(end - _TAIL.size)
        self.total, n, m, mark = _TAIL.unpack(self.f.read(_TAIL.size))
        if mark != _MARK:
            raise ValueError(f"not a folded file: {name}")
        self.f.seek(end - _TAIL.size - m - 48 * n)
        self.frames = np.frombuffer(self.f.read(48 * n), np.int64).reshape(n, 6)
        self.texts = self.f.read(m).decode()
        self.starts, self.codec = self.frames[:, 5].tolist(), pa.Codec("zstd")
        self.parts: dict[int, int] = {}
        self.at, self.held, self.frame = 0, -1, b""

    def __enter__(self):
        return self

    def __exit__(self, *_):
        self.close()

    def close(self):
        self.f.close()
        for fd in self.parts.values():
            os.close(fd)
        self.parts = {}

    def seek(self, place: int) -> int:
        self.at = place
        return place

    def _text(self, part: int, start: int, size: int) -> bytes:
        fd = self.parts.get(part)
        if fd is None:
            fd = self.parts[part] = os.open(text_name(self.texts, part), os.O_RDONLY)
        out = os.pread(fd, size, start)
        if len(out) != size:
            raise EOFError(f"part {part} of {self.texts} ends before {start + size}")
        return out

    def _expanded(self, i: int) -> bytes:
        if i != self.held:
            at, packed, n, packed_refs, k, _ = self.frames[i].tolist()
            literal = os.pread(self.f.fileno(), packed, at)
            literal = self.codec.decompress(literal, n, asbytes=True) if n else b""
            if k:
                refs = np.frombuffer(self.codec.decompress(os.pread(self.f.fileno(), packed_refs, at + packed), 32 * k, asbytes=True), np.int64).reshape(4, k)
                cuts, out, begin = np.cumsum(refs[0]).tolist(), [], 0
                for cut, part, start, size in zip(cuts, *refs[1:].tolist(), strict=True):
                    out += (literal[begin:cut], self._text(part, start, size))
                    begin = cut
                out.append(literal[begin:])
                literal = b"".join(out)
            self.held, self.frame = i, literal
        return self.frame

    def read(self, n: int) -> bytes:
        out, n = [], min(n, self.total - self.at)
        while n > 0:
            i = bisect_right(self.starts, self.at) - 1
            frame = self._expanded(i)
            begin = self.at - self.starts[i]
            piece = frame[begin:begin + n]
            out.append(piece)
            self.at += len(piece)
            n -= len(piece)
        return out[0] if len(out) == 1 else b"".join(out)

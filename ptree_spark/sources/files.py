"""Byte access to files by seek, for the driver and the workers: local paths and whatever pyarrow has a file system for."""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from contextlib import contextmanager


def _fs(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path.removeprefix("file:"))


def list_files(paths: str | list[str]) -> list[tuple[str, int]]:
    """(path, size) of all files below the paths, sorted; names that begin with . or _ are left out. Globs work on local paths."""
    import glob

    from pyarrow import fs

    out = []
    for given in [paths] if isinstance(paths, str) else paths:
        local = given.removeprefix("file://") if given.startswith("file://") else given
        names = sorted(glob.glob(local)) if "://" not in local and any(c in local for c in "*?[") else [given]
        for name in names:
            files, root = _fs(name)
            info = files.get_file_info(root)
            scheme = name.split("://")[0] + "://" if "://" in name else ""
            if info.type == fs.FileType.Directory:
                for x in files.get_file_info(fs.FileSelector(root, recursive=True)):
                    if x.is_file and not any(p[0] in "._" for p in os.path.relpath(x.path, root).split("/")):
                        out.append((scheme + x.path if scheme else x.path, x.size))
            elif info.type == fs.FileType.File:
                out.append((name, info.size))
            else:
                raise FileNotFoundError(name)
    return sorted(out)


def changed(path: str) -> int:
    """Time of a file's last change, in nanoseconds."""
    files, name = _fs(path)
    return files.get_file_info(name).mtime_ns or 0


@contextmanager
def open_input(path: str):
    files, name = _fs(path)
    with files.open_input_file(name) as f:
        yield f


class _Inflated:
    """A gzip file read by offset, forwards: what lies more than a window behind the last read is forgotten, and going back begins anew."""

    KEEP = 8 << 20

    def __init__(self, f):
        self.f = f
        self._begin()

    def _begin(self):
        self.f.seek(0)
        self.z, self.raw, self.base, self.buf, self.done = zlib.decompressobj(31), b"", 0, bytearray(), False

    def _more(self):
        if not self.raw and not (raw := self.f.read(256 << 10)):
            self.done = True
            return
        raw = self.raw or raw
        self.buf += self.z.decompress(raw, 4 << 20)
        self.raw = self.z.unconsumed_tail
        if self.z.eof:  # another member may follow
            self.raw = self.z.unused_data
            self.z = zlib.decompressobj(31)

    def read(self, offset: int, n: int) -> bytes:
        if offset < self.base:
            self._begin()
        while self.base + len(self.buf) < offset + n and not self.done:
            self._more()
            if (behind := min(offset - self.base, len(self.buf)) - self.KEEP) > self.KEEP:
                del self.buf[:behind]
                self.base += behind
        at = offset - self.base
        return bytes(self.buf[at : at + n])

    @property
    def size(self) -> int:
        """Known once the end was met; beyond all sizes before."""
        return self.base + len(self.buf) if self.done else UNKNOWN


#: The size of a compressed file whose end was not met yet.
UNKNOWN = 1 << 62


class Blocks:
    """Reads a file by offset; a gzip file is one range, inflated as it is read on."""

    def __init__(self, path: str):
        self.path = path
        files, name = _fs(path)
        self.f = files.open_input_file(name)
        self.data = _Inflated(self.f) if path.endswith(".gz") else None
        self._size = self.f.size()

    @property
    def size(self) -> int:
        return self._size if self.data is None else self.data.size

    def read(self, offset: int, n: int) -> bytes:
        n = min(n, self.size - offset)
        if n <= 0:
            return b""
        if self.data is not None:
            return self.data.read(offset, n)
        self.f.seek(offset)
        return self.f.read(n)

    def close(self):
        self.f.close()

    def __enter__(self):
        return self

    def __exit__(self, *_):
        self.close()


def lines(path: str, lo: int, hi: int, block: int = 4 << 20) -> Iterator[tuple[int, bytes]]:
    """Blocks of whole lines of the range: those that start in [lo, hi)."""
    with Blocks(path) as f:
        at = lo
        hi = UNKNOWN if path.endswith(".gz") else hi  # sizes of packed files say nothing about the text
        if lo:
            at = lo - 1
            while True:
                b = f.read(at, block)
                if not b:
                    return
                k = b.find(b"\n")
                if k >= 0:
                    at += k + 1
                    break
                at += len(b)
        while at < min(hi, f.size):
            b = f.read(at, block)
            if not b:
                return
            last = at + len(b) >= f.size
            stop = len(b)
            if at + len(b) >= hi:  # the line that starts before hi ends at or after it
                k = b.find(b"\n", max(0, hi - 1 - at))
                stop = k + 1 if k >= 0 else len(b) if last else 0
            elif not last:
                stop = b.rfind(b"\n") + 1
            if stop == 0:  # a line longer than the block
                block *= 2
                continue
            yield at, b[:stop]
            at += stop

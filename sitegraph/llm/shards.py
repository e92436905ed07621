"""Files in the shared folder, written and read by executors.

A task writes under a name of its own (partition, attempt, random part), so a task that is run again
after a lost executor never touches an earlier file; only the files that the returned index
names count."""

from __future__ import annotations

import uuid

import pyarrow.fs as pafs


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    if "://" not in uri and not uri.startswith("file:"):
        return pafs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + uri.removeprefix("file:").lstrip("/")
    return pafs.FileSystem.from_uri(uri)


def unique_name(prefix: str, suffix: str) -> str:
    from pyspark import TaskContext

    ctx = TaskContext.get()
    at = f"{ctx.partitionId():06d}-{ctx.attemptNumber()}" if ctx else "local"
    return f"{prefix}-{at}-{uuid.uuid4().hex[:10]}{suffix}"


class Reader:
    """Range reads; keeps one file open, for reads in the order of the file."""

    def __init__(self, root: str):
        self.fs, self.root = filesystem(root)
        self.name, self.file = None, None

    def read(self, name: str, offset: int, length: int) -> bytes:
        if name != self.name:
            self.close()
            self.file, self.name = self.fs.open_input_file(f"{self.root}/{name}"), name
        self.file.seek(offset)
        out = self.file.read(length)
        if len(out) != length:
            raise OSError(f"{name}: {len(out)} bytes at {offset}, expected {length}")
        return out

    def close(self) -> None:
        if self.file is not None:
            self.file.close()
            self.file = self.name = None


class Roller:
    """Writes files of about ``limit`` bytes one after another."""

    def __init__(self, root: str, prefix: str, suffix: str, limit: int):
        self.fs, self.root = filesystem(root)
        self.prefix, self.suffix, self.limit = prefix, suffix, limit
        self.out, self.name, self.at = None, "", 0

    def write(self, data: bytes) -> tuple[str, int]:
        """File and offset at which ``data`` begins."""
        if self.out is None or self.at >= self.limit:
            self.finish()
            self.fs.create_dir(self.root, recursive=True)
            self.name = unique_name(self.prefix, self.suffix)
            self.out, self.at = self.fs.open_output_stream(f"{self.root}/{self.name}", compression=None, buffer_size=1 << 20), 0
        at = self.at
        self.out.write(data)
        self.at += len(data)
        return self.name, at

    def finish(self, tail: bytes = b"") -> None:
        if self.out is not None:
            if tail:
                self.out.write(tail)
            self.out.close()
            self.out = None

"""The one door to storage for lookups and writers: whole objects and ranges, counted."""

from __future__ import annotations

import os
import uuid
from dataclasses import dataclass, field

from pyarrow import fs


def at(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


def open_object(path: str):
    """A stream into a new object; closing it makes the object."""
    f, p = at(path)
    f.create_dir(p.rsplit("/", 1)[0], recursive=True)
    return f.open_output_stream(p, compression=None)


def write_object(path: str, data: bytes) -> None:
    with open_object(path) as out:
        out.write(data)


def publish_object(path: str, data: bytes) -> None:
    """Fails if the object is there already: generations have one writer. On a file system the name appears at once with
    all its content, or the call fails; other stores are looked at first, so there two writers that come at the same time
    need a lock of their own."""
    f, p = at(path)
    if isinstance(f, fs.LocalFileSystem):
        draft = f"{p}.{uuid.uuid4().hex}"
        write_object(draft, data)
        try:
            os.link(draft, p)
        finally:
            os.unlink(draft)
        return
    if f.get_file_info(p).type != fs.FileType.NotFound:
        raise FileExistsError(path)
    write_object(path, data)


def list_names(path: str) -> list[str]:
    f, p = at(path)
    return sorted(x.base_name for x in f.get_file_info(fs.FileSelector(p, allow_not_found=True)))


@dataclass
class LookupTrace:
    """Remote reads by level, and their bytes."""

    root_reads: int = 0
    table_reads: int = 0
    block_reads: int = 0
    registry_reads: int = 0
    bytes: int = 0

    @property
    def total(self) -> int:
        return self.root_reads + self.table_reads + self.block_reads

    def count(self, level: str, size: int) -> None:
        setattr(self, f"{level}_reads", getattr(self, f"{level}_reads") + 1)
        self.bytes += size


@dataclass
class RangeReader:
    trace: LookupTrace = field(default_factory=LookupTrace)

    def read(self, level: str, path: str, offset: int = 0, length: int | None = None) -> bytes:
        f, p = at(path)
        with f.open_input_file(p) as src:
            src.seek(offset)
            data = src.read(length)
        self.trace.count(level, len(data))
        return data

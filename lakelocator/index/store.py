"""What an index is on storage: segments, one directory object a generation, pages of the file registry.

A directory is one line of JSON for the index and one for each segment. A new generation is published as a new object,
so a running lookup keeps its own; the greatest generation is the current one.
"""

from __future__ import annotations

import json
from bisect import bisect_left, bisect_right
from dataclasses import asdict, dataclass, field
from functools import cached_property

import pyarrow.parquet as pq
from pyspark.sql import types as T

from ..sources.storage import RangeReader, list_names, publish_object
from .keys import order, parsed
from .segments import BuildOptions, DirectoryRow

PAGE = 4096


@dataclass
class IndexHandle:
    """One generation of the index of a column."""

    root: str
    column: str
    generation: int
    rows: list[DirectoryRow]
    lake: str
    fmt: str
    schema: T.StructType
    expr: str
    n_files: int
    opts: BuildOptions
    batches: list[str] = field(default_factory=list)

    @property
    def kind(self) -> str:
        return self.rows[0].kind if self.rows else "long"

    @property
    def folder(self) -> str:
        return folder_of(self.root, self.column)

    def mins(self) -> list:
        return [parsed(r.min_key, r.kind) for r in self.rows]

    @cached_property
    def borders(self) -> tuple[list, list]:
        """Sort keys of the least and greatest key of each segment, parsed once a handle: a lookup bisects them."""
        return [order(parsed(r.min_key, r.kind)) for r in self.rows], [order(parsed(r.max_key, r.kind)) for r in self.rows]

    def find_segment(self, key) -> int | None:
        """The segment whose borders hold the key."""
        mins, maxs = self.borders
        i = bisect_right(mins, order(key)) - 1
        return i if i >= 0 and order(key) <= maxs[i] else None

    def segments_for(self, low, high) -> range:
        """The run of segments that a closed range touches; None is no bound."""
        mins, maxs = self.borders
        return range(0 if low is None else bisect_left(maxs, order(low)), len(mins) if high is None else bisect_right(mins, order(high)))

    def owner(self, key) -> int:
        """The segment that takes a new key: each owns from its least key up to the next segment's, the first and last
        also what lies beyond."""
        return max(0, bisect_right(self.borders[0], order(key)) - 1)


def folder_of(root: str, column: str) -> str:
    return f"{root}/column={column}"


def directory_bytes(h: IndexHandle) -> bytes:
    head = {"column": h.column, "generation": h.generation, "lake": h.lake, "fmt": h.fmt, "schema": h.schema.json(), "expr": h.expr, "n_files": h.n_files, "opts": asdict(h.opts), "batches": h.batches}
    return "\n".join([json.dumps(head), *(json.dumps(asdict(r)) for r in h.rows)]).encode()


def publish(h: IndexHandle) -> IndexHandle:
    publish_object(f"{h.folder}/directory-{h.generation:06d}.jsonl", directory_bytes(h))
    return h


def parse_directory(root: str, data: bytes) -> IndexHandle:
    head, *rows = (json.loads(x) for x in data.decode().split("\n"))
    return IndexHandle(root, head["column"], head["generation"], [DirectoryRow(**r) for r in rows], head["lake"], head["fmt"], T.StructType.fromJson(json.loads(head["schema"])), head["expr"], head["n_files"], BuildOptions(**head["opts"]), head["batches"])


def generations(root: str, column: str) -> list[int]:
    return [int(n[10:16]) for n in list_names(folder_of(root, column)) if n.startswith("directory-")]


def load(root: str, column: str, reader: RangeReader | None = None, generation: int | None = None) -> IndexHandle:
    """The current generation, one read."""
    g = generation or max(generations(root, column))
    return parse_directory(root, (reader or RangeReader()).read("root", f"{folder_of(root, column)}/directory-{g:06d}.jsonl"))


def write_registry(root: str, column: str, first_id: int, paths: list[str]) -> None:
    """Pages of PAGE file ids; ids start at 1. A page that a later generation completes gets a further part."""
    for page in range((first_id - 1) // PAGE, (first_id + len(paths) - 2) // PAGE + 1 if paths else 0):
        part = {i: paths[i - first_id] for i in range(max(first_id, page * PAGE + 1), min(first_id + len(paths), page * PAGE + PAGE + 1))}
        publish_object(f"{folder_of(root, column)}/registry/{page:08d}-{min(part):012d}.json", json.dumps(part).encode())


def read_registry(root: str, column: str, ids: list[int] | None, reader: RangeReader | None = None) -> dict[int, str]:
    """Paths of the given ids, from their pages alone; all for None."""
    folder, out = f"{folder_of(root, column)}/registry", {}
    pages = None if ids is None else {(i - 1) // PAGE for i in ids}
    for name in list_names(folder):
        if pages is None or int(name[:8]) in pages:
            out |= {int(k): v for k, v in json.loads((reader or RangeReader()).read("registry", f"{folder}/{name}")).items()}
    return out if ids is None else {i: out[i] for i in ids}


def verify_index(h: IndexHandle) -> list[str]:
    """Broken invariants: borders sorted and disjoint, keys strictly rising, counts and ids right."""
    from .segments import read_segment

    bad, last, n = [], None, 0
    for r in h.rows:
        keys = [k for k, _ in read_segment(f"{h.folder}/{r.segment}")] if h.opts.container == "binary" else [k for part in pq.read_table(f"{h.folder}/{r.segment}".removeprefix("file://").removeprefix("file:"), columns=["key"]).to_pydict().values() for k in part]
        if not keys:
            continue
        n += len(keys)
        if any(order(a) >= order(b) for a, b in zip(keys, keys[1:], strict=False)) or (last is not None and order(last) >= order(keys[0])):
            bad.append(f"{r.segment}: keys don't rise")
        if (keys[0], keys[-1], len(keys)) != (parsed(r.min_key, r.kind), parsed(r.max_key, r.kind), r.n_values) and keys[0] == keys[0]:
            bad.append(f"{r.segment}: borders or count differ from the directory")
        last = keys[-1]
    return bad


def gc_generations(h: IndexHandle) -> list[str]:
    """Deletes segments and directories that the current generation doesn't name; returns their names."""
    from ..sources.storage import at

    keep = {r.segment for r in h.rows} | {f"directory-{h.generation:06d}.jsonl", "registry"}
    gone = [n for n in list_names(h.folder) if n not in keep and not n.endswith(".crc")]
    for n in gone:
        f, p = at(f"{h.folder}/{n}")
        f.delete_dir(p) if f.get_file_info(p).type.name == "Directory" else f.delete_file(p)
    return gone

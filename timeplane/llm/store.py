"""Sorted arrays in the shared folder, written once by tasks and memory-mapped by workers.

Files are written under another name and moved into place, so a task that runs twice leaves the same file. Where the
shared folder is no mounted one, readers fetch a file through pyarrow's file systems into their own temporary folder,
where it has a name only until it is mapped.
"""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from timeplane.plans.lineage import shared_folder

U64 = np.uint64


def _local(uri: str) -> str | None:
    if uri.startswith("file:"):
        return "/" + uri.removeprefix("file:").lstrip("/")
    return uri if uri.startswith("/") else None


@dataclass
class SharedArrays:
    """A folder of raw arrays. Instances travel to the workers; what they have mapped does not."""

    uri: str
    mapped: dict = field(default_factory=dict)

    @classmethod
    def create(cls, spark: SparkSession, purpose: str) -> SharedArrays:
        made = cls(f"{shared_folder(spark).rstrip('/')}/{purpose}-{uuid.uuid4().hex}")
        if (folder := _local(made.uri)) is not None:
            os.makedirs(folder, exist_ok=True)
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
        else:
            atexit.register(made._remove)
        return made

    def _remove(self) -> None:
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(self.uri)
        if system.get_file_info(path).type == fs.FileType.Directory:
            system.delete_dir(path)

    def __getstate__(self):
        return {"uri": self.uri, "mapped": {}}

    def write(self, name: str, array: np.ndarray) -> None:
        if (folder := _local(self.uri)) is not None:
            os.makedirs(folder, exist_ok=True)
            part = f"{folder}/.{name}.{uuid.uuid4().hex}"
            array.tofile(part)
            os.replace(part, f"{folder}/{name}")
            return
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(self.uri)
        with system.open_output_stream(f"{path}/{name}") as out:
            out.write(np.ascontiguousarray(array).view(np.uint8))

    def read(self, name: str, dtype) -> np.ndarray:
        """The array, mapped. A file that is missing is an error: every shard is written, be it empty."""
        if name not in self.mapped:
            folder = _local(self.uri)
            path = f"{folder}/{name}" if folder is not None else self._fetch(name)
            self.mapped[name] = np.memmap(path, dtype=dtype, mode="r") if os.path.getsize(path) else np.zeros(0, dtype)
            if folder is None:
                os.unlink(path)  # its bytes stay for as long as they are mapped
        return self.mapped[name]

    def _fetch(self, name: str) -> str:
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(f"{self.uri}/{name}")
        handle, here = tempfile.mkstemp(prefix="arrays-")
        with system.open_input_file(path) as source, os.fdopen(handle, "wb") as out:
            shutil.copyfileobj(source, out)
        return here


def with_every_shard(blocks: DataFrame, shards: int) -> DataFrame:
    """One empty block more for each shard, so that its arrays are written even if no row falls into it."""
    empty = [tuple(s if f.name == "shard" else bytearray() for f in blocks.schema.fields) for s in range(shards)]
    return blocks.unionAll(blocks.sparkSession.createDataFrame(empty, blocks.schema))


def shard_of(names: np.ndarray, shards: int) -> np.ndarray:
    """Equal ranges of the 64-bit space, so that shards in order are one sorted array."""
    return ((names >> U64(32)) * U64(shards) >> U64(32)).astype(np.int64)


def by_shard(shards: np.ndarray, n: int) -> np.ndarray:
    """Bounds of each shard in an array of ascending shard numbers."""
    return np.searchsorted(shards, np.arange(n + 1))


def planes(array: np.ndarray) -> bytes:
    """Bytes of an integer array, the lowest of all items first: small numbers leave zeros that compress away."""
    return np.ascontiguousarray(array.view(np.uint8).reshape(len(array), array.dtype.itemsize).T).tobytes()


def unplanes(data: bytes, dtype) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    flat = np.frombuffer(data, np.uint8).reshape(size, len(data) // size)
    return np.ascontiguousarray(flat.T).view(dtype).ravel()


def squeeze(data: bytes) -> bytes:
    """Compressed more closely than shuffles do it by themselves."""
    return len(data).to_bytes(8, "little") + (pa.compress(data, codec="zstd", asbytes=True) if data else b"")


def unsqueeze(data: bytes) -> bytes:
    size = int.from_bytes(data[:8], "little")
    return pa.decompress(memoryview(data)[8:], decompressed_size=size, codec="zstd", asbytes=True) if size else b""


def pack_sorted(keys: np.ndarray) -> bytes:
    return planes(np.diff(keys, prepend=U64(0)))


def unpack_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(unplanes(data, U64), dtype=U64)


def sum_by_key(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct sorted keys and the sum of the counts of each."""
    if not len(keys):
        return keys, counts
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order]
    at = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[at], np.add.reduceat(counts, at)


def look_up(sorted_keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Position of each wanted key, or -1. ``wanted`` ascends, so a mapped array is walked in one direction."""
    if not len(sorted_keys):
        return np.full(len(wanted), -1, np.int64)
    at = np.searchsorted(sorted_keys, wanted)
    at[at == len(sorted_keys)] = 0
    return np.where(sorted_keys[at] == wanted, at, -1)

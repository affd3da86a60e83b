"""Ways to read byte ranges of a file in a worker."""

from __future__ import annotations

import mmap
import os
import tempfile
import threading
from queue import Queue


def local_path(path: str) -> str | None:
    if path.startswith("file:"):
        path = path[5:]
        while path.startswith("//"):
            path = path[1:]
        from urllib.parse import unquote

        return unquote(path)
    return path if path.startswith("/") else None


def open_file(path: str):
    """A seekable binary file on a local disk, or on any store that pyarrow reaches."""
    at = local_path(path)
    if at is not None:
        return open(at, "rb", buffering=0)
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(path)
    return store.open_input_file(inner)


class RangeReader:
    """Reads into one buffer that is reused, and grows where a record needs it."""

    def __init__(self, path: str, block: int = 4 << 20):
        self.file, self.buffer = open_file(path), bytearray(block)

    def read(self, lo: int, hi: int) -> memoryview:
        size = max(0, hi - lo)
        if size > len(self.buffer):
            grown = len(self.buffer)
            while grown < size:
                grown *= 2
            self.buffer = bytearray(grown)
        view, got = memoryview(self.buffer), 0
        self.file.seek(lo)
        while got < size:
            n = self.file.readinto(view[got:size])
            if not n:
                break
            got += n
        return view[:got]

    def close(self) -> None:
        self.file.close()


class MmapReader:
    """The same ranges through a memory mapping, optionally touched ahead.

    A local file is mapped once, or range by range where ranges are touched ahead. Only local files can
    be mapped: a range of any other store is copied into a temporary file first, and that is mapped.
    """

    def __init__(self, path: str, prefault: bool = False):
        at = local_path(path)
        self.source = RangeReader(path) if at is None else None
        self.file = self.source.file if at is None else open(at, "rb")
        self.prefault, self.map = prefault, None

    def _mapped(self, file, lo: int, hi: int) -> memoryview:
        """Bytes lo to hi by a mapping of the pages that hold them."""
        base = lo - lo % mmap.ALLOCATIONGRANULARITY
        populate = getattr(mmap, "MAP_POPULATE", 0) if self.prefault else 0
        view = memoryview(mmap.mmap(file.fileno(), hi - base, flags=mmap.MAP_SHARED | populate, prot=mmap.PROT_READ, offset=base))
        if self.prefault and not populate:
            sum(view[:: mmap.PAGESIZE])
        return view[lo - base :]

    def read(self, lo: int, hi: int) -> memoryview:
        if self.source is not None:
            return self._copied(lo, hi)
        hi = min(hi, os.fstat(self.file.fileno()).st_size)
        if hi <= lo:
            return memoryview(b"")
        if self.prefault:
            return self._mapped(self.file, lo, hi)
        if self.map is None or hi > len(self.map):
            self.map = self._mapped(self.file, 0, os.fstat(self.file.fileno()).st_size)
        return self.map[lo:hi]

    def _copied(self, lo: int, hi: int) -> memoryview:
        with tempfile.TemporaryFile() as copy:
            for at in range(lo, hi, 4 << 20):
                copy.write(self.source.read(at, min(hi, at + (4 << 20))))
            copy.flush()
            return self._mapped(copy, 0, copy.tell()) if copy.tell() else memoryview(b"")

    def close(self) -> None:
        self.file.close()


class PrefetchReader:
    """Blocks of a range in order, the next ones fetched by a thread meanwhile."""

    def __init__(self, path: str, block: int = 8 << 20, depth: int = 2):
        self.path, self.block, self.depth = path, block, depth

    def blocks(self, lo: int, hi: int):
        ready: Queue = Queue(self.depth)

        def fetch() -> None:
            reader = RangeReader(self.path, self.block)
            for at in range(lo, hi, self.block):
                ready.put(bytes(reader.read(at, min(hi, at + self.block))))
            ready.put(None)
            reader.close()

        threading.Thread(target=fetch, daemon=True).start()
        while (block := ready.get()) is not None:
            yield block


class RingBuffer:
    """Counter semantics of a ring: offsets only grow, and are reduced when data is touched."""

    def __init__(self, size: int = 1 << 16):
        if size & (size - 1) or size <= 0:
            raise ValueError("a power of two is wanted")
        self.size, self.data = size, bytearray(size)
        self.head = self.tail = 0

    def __len__(self) -> int:
        return self.head - self.tail

    def free(self) -> int:
        return self.size - len(self)

    def write(self, block: bytes) -> int:
        n = min(len(block), self.free())
        at = self.head & self.size - 1
        first = min(n, self.size - at)
        self.data[at : at + first] = block[:first]
        self.data[: n - first] = block[first:n]
        self.head += n
        return n

    def peek(self, n: int | None = None) -> bytes:
        n = len(self) if n is None else min(n, len(self))
        at = self.tail & self.size - 1
        first = min(n, self.size - at)
        return bytes(self.data[at : at + first] + self.data[: n - first])

    def consume(self, n: int) -> None:
        if n > len(self):
            raise ValueError("more than there is")
        self.tail += n

    def grow(self) -> None:
        held = self.peek()
        self.size *= 2
        self.data = bytearray(self.size)
        self.head, self.tail = 0, 0
        self.write(held)


def through_ring(reader: RangeReader, lo: int, hi: int, ring: RingBuffer, block: int, taken: int):
    """Bytes lo to hi in pieces of up to taken bytes, read into the ring by blocks as room is there."""
    at = lo
    while at < hi or len(ring):
        if at < hi and ring.free():
            n = ring.write(reader.read(at, min(hi, at + min(block, ring.free()))))
            at = at + n if n else hi
        piece = ring.peek(taken)
        ring.consume(len(piece))
        yield piece

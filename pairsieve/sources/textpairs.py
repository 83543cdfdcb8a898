"""A data source of two aligned text files: line n of one with line n of the other.

The driver reads no line: partitions are byte ranges of the source file.  Tasks count the
lines before their range in both files by reading them in blocks, so memory is bounded by a block.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

BLOCK = 1 << 22


def _open(uri: str):
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri("file://" + uri[5:] if uri.startswith("file:/") and not uri.startswith("file://") else uri)
    return store, path


class Range(InputPartition):
    def __init__(self, start: int, end: int):
        super().__init__((start, end))
        self.start, self.end = start, end


class PairReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.source, self.target = options["source"], options["target"]
        self.step = int(options.get("bytes", 64 << 20))

    def partitions(self) -> list[Range]:
        store, path = _open(self.source)
        size = store.get_file_info(path).size
        return [Range(a, min(a + self.step, size)) for a in range(0, size, self.step)] or [Range(0, 0)]

    def read(self, part: Range) -> Iterator[tuple[int, str, str]]:
        store, path = _open(self.source)
        with store.open_input_file(path) as f:
            first = self._lines_before(f, part.start)
            lines = list(self._lines(f, part.start, part.end))
        store, path = _open(self.target)
        with store.open_input_file(path) as f:
            at = self._skip(f, first)
            f.seek(at)
            rest = b""
            for k, line in enumerate(lines):
                while b"\n" not in rest:
                    more = f.read(BLOCK)
                    if not more:
                        break
                    rest += more
                other, _, rest = rest.partition(b"\n")
                yield first + k, line.decode(), other.decode()

    @staticmethod
    def _lines_before(f, end: int) -> int:
        """Lines that begin before byte ``end``; a range owns the lines that begin in it."""
        f.seek(0)
        n, left = (1 if end else 0), max(0, end - 1)  # the line after a break at end - 1 begins at end
        while left:
            block = f.read(min(BLOCK, left))
            n += block.count(b"\n")
            left -= len(block)
        return n

    @staticmethod
    def _lines(f, start: int, end: int) -> Iterator[bytes]:
        f.seek(max(0, start - 1))
        if start:
            _discard(f)
        while f.tell() < end:
            line = _line(f)
            yield line

    @staticmethod
    def _skip(f, n: int) -> int:
        """Byte at which line ``n`` begins."""
        f.seek(0)
        at = 0
        while n:
            block = f.read(BLOCK)
            if not block:
                return at
            have = block.count(b"\n")
            if have < n:
                n -= have
                at += len(block)
                continue
            pos = -1
            for _ in range(n):
                pos = block.index(b"\n", pos + 1)
            return at + pos + 1
        return at


def _line(f) -> bytes:
    out, at = b"", f.tell()
    while True:
        block = f.read(65_536)
        cut = block.find(b"\n")
        if cut >= 0 or not block:
            out += block[:cut] if cut >= 0 else b""
            f.seek(at + len(out) + (1 if cut >= 0 else 0))
            return out
        out += block


def _discard(f) -> None:
    _line(f)


class TextPairs(DataSource):
    """Options: source, target (files), bytes (of a partition)."""

    @classmethod
    def name(cls) -> str:
        return "textpairs"

    def schema(self) -> str:
        return "line bigint, src string, tgt string"

    def reader(self, schema) -> PairReader:
        return PairReader(dict(self.options))

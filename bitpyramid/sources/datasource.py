"""``spark.read.format("bitpyramid")``: nodes of a stored pyramid, level and rectangle chosen by options.

Options: ``path`` (a folder of any file system that pyarrow opens on the workers), ``level`` (default: all), and
``x0, y0, x1, y1`` (cells; default: all). One partition per file. Filters are not pushed down: a frame keeps what one
query pushed to its reader for the next query (seen with this Spark version), so a level is chosen by option.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def _opened(path: str):  # noqa: ANN202
    """File system and the path within it."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path.removeprefix("file:"))


class _File(InputPartition):
    def __init__(self, path: str, level: int):
        self.path, self.level = path, level


class NodeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"].rstrip("/")
        self.level = int(options["level"]) if "level" in options else None
        self.rect = tuple(int(options[k]) for k in ("x0", "y0", "x1", "y1")) if "x0" in options else None

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        files, root = _opened(self.path)
        found = []
        for info in sorted(files.get_file_info(fs.FileSelector(f"{root}/nodes", recursive=True)), key=lambda i: i.path):
            folder = info.path.rsplit("/", 2)[-2]
            if info.path.endswith(".parquet") and folder.startswith("level=") and self.level in (None, int(folder[6:])):
                found.append(_File(info.path, int(folder[6:])))
        return found or [_File("", 0)]

    def read(self, partition: _File) -> Iterator[tuple]:
        import pyarrow.parquet as pq

        if not partition.path:
            return
        files, root = _opened(self.path)
        s = pq.read_table(f"{root}/meta", columns=["h"], filesystem=files).column("h")[0].as_py() - partition.level
        with files.open_input_file(partition.path) as f:
            table = pq.ParquetFile(f).read(columns=["prefix", "seg", "card", "bitmap"])
        for prefix, seg, card, bitmap in zip(*(table.column(c).to_pylist() for c in ("prefix", "seg", "card", "bitmap")), strict=True):
            if self.rect:
                x = sum((prefix >> 2 * i + 1 & 1) << i for i in range(partition.level))
                y = sum((prefix >> 2 * i & 1) << i for i in range(partition.level))
                x0, y0, x1, y1 = self.rect
                if not (x0 >> s <= x <= x1 >> s and y0 >> s <= y <= y1 >> s):
                    continue
            yield partition.level, prefix, seg, card, bytes(bitmap)


class PyramidSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "bitpyramid"

    def schema(self) -> str:
        return "level int, prefix long, seg int, card long, bitmap binary"

    def reader(self, schema) -> NodeReader:  # noqa: ANN001
        return NodeReader(dict(self.options))

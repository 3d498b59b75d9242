"""Files of symbol lines ("symbol symbol ..."; a trailing "-1 -2" of mining tools is left out) as a data
source of Spark's Python API: one partition a file, one row a line."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class OneFile(InputPartition):
    def __init__(self, number: int, path: str):
        super().__init__(number)
        self.number, self.path = number, path


class SymbolLines(DataSource):
    """Options: paths, one a line, as Spark lists them; any file system that Arrow opens."""

    @classmethod
    def name(cls) -> str:
        return "symbol_lines"

    def schema(self) -> str:
        return "file int, line bigint, symbols array<string>"

    def reader(self, schema) -> DataSourceReader:
        return LineReader([p for p in self.options.get("paths", "").split("\n") if p])


class LineReader(DataSourceReader):
    def __init__(self, paths: list[str]):
        self.paths = paths

    def partitions(self) -> list[InputPartition]:
        return [OneFile(k, p) for k, p in enumerate(self.paths)]

    def read(self, part: OneFile):
        from pyarrow import fs

        files, path = fs.FileSystem.from_uri("file://" + part.path.removeprefix("file:") if part.path.startswith("file:/") and not part.path.startswith("file://") else part.path)
        with files.open_input_stream(path) as stream:
            rest, line = b"", 0
            while True:
                block = stream.read(1 << 20)
                lines = (rest + block).split(b"\n")
                rest = lines.pop() if block else b""
                for x in lines:
                    symbols = [s for s in x.decode("utf-8").split(" ") if s and s not in ("-1", "-2")]
                    if symbols:
                        yield part.number, line, symbols
                        line += 1
                if not block:
                    return

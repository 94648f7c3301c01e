"""A line-oriented text of gates as a data source: NAME target [controls] [params].

    H 0
    X 2 c=0,1
    P 1 c=3 p=0.785
Empty lines and those that start with # are left out.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage


def parse(line: str, step: int) -> tuple | None:
    words = line.split()
    if not words or words[0].startswith("#"):
        return None
    extra = dict(w.split("=", 1) for w in words[2:])
    controls = [int(x) for x in extra.get("c", "").split(",") if x]
    params = [float(x) for x in extra.get("p", "").split(",") if x]
    return step, words[0].upper(), int(words[1]), controls, params


class GateList(DataSource):
    @classmethod
    def name(cls) -> str:
        return "gatelist"

    def schema(self) -> str:
        return "step int, name string, target int, controls array<int>, params array<double>"

    def reader(self, schema) -> DataSourceReader:
        return GateListReader(self.options["path"].split(","))

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return GateListWriter(self.options["path"])


class GateListReader(DataSourceReader):
    """A partition a file: the order of gates is the order of lines."""

    def __init__(self, paths: list[str]):
        self.paths = paths

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in self.paths]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        from pyarrow import fs

        source, path = fs.FileSystem.from_uri(partition.value)
        with source.open_input_stream(path) as f:
            step = 0
            for line in f.read().decode().splitlines():
                row = parse(line, step)
                if row:
                    step += 1
                    yield row


@dataclass
class Written(WriterCommitMessage):
    path: str
    gates: int


class GateListWriter(DataSourceWriter):
    """A file a partition, gates in order of step; a file gets its name when its task is committed."""

    def __init__(self, folder: str):
        self.folder = folder

    def write(self, rows: Iterator) -> Written:
        import uuid

        from pyarrow import fs

        lines = []
        for r in sorted(rows, key=lambda r: r["step"]):
            words = [r["name"], str(r["target"])]
            if r["controls"]:
                words.append("c=" + ",".join(map(str, r["controls"])))
            if r["params"]:
                words.append("p=" + ",".join(repr(float(p)) for p in r["params"]))
            lines.append(" ".join(words))
        place, path = fs.FileSystem.from_uri(self.folder)
        place.create_dir(path, recursive=True)
        name = f"{path}/.{uuid.uuid4().hex}.gates.tmp"
        with place.open_output_stream(name) as f:
            f.write("".join(f"{x}\n" for x in lines).encode())
        return Written(name, len(lines))

    def commit(self, messages: list[Written | None]) -> None:
        from pyarrow import fs

        place, path = fs.FileSystem.from_uri(self.folder)
        for i, m in enumerate(messages):
            if m is not None:
                place.move(m.path, f"{path}/part-{i:05d}.gates")

    def abort(self, messages: list[Written | None]) -> None:
        from pyarrow import fs

        place, _ = fs.FileSystem.from_uri(self.folder)
        for m in messages:
            if m is not None:
                place.delete_file(m.path)

"""A Python data source for lines of label, tab, text: spark.read.format("labelled_text").load(path)."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class LabelledTextSource(DataSource):
    """Reads local or mounted files, one partition for each; a line without a tab is a text without label."""

    @classmethod
    def name(cls) -> str:
        return "labelled_text"

    def schema(self) -> str:
        return "sent_id long, label string, text string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pathlib import Path

        p = Path(self.path.removeprefix("file://"))
        files = sorted(map(str, p.glob("*"))) if p.is_dir() else [str(p)]
        return [InputPartition((k, f)) for k, f in enumerate(files)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        k, name = partition.value
        with open(name, encoding="utf-8") as lines:
            for n, line in enumerate(lines):
                label, tab, text = line.rstrip("\n").partition("\t")
                yield (k << 40) + n, label if tab else None, text if tab else label

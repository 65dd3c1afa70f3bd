"""A sink for node tables: format("xmltree") writes a sorted node table as ordered part files of one document.

It takes (key text, xml) pieces that are sorted and range-partitioned, as tag.pieces gives them after its sort; the files' names follow the
partitions, so that they make up the document in the order of their names.
"""

from __future__ import annotations

import os
from dataclasses import dataclass

from pyspark.sql.datasource import DataSource, DataSourceWriter, WriterCommitMessage


@dataclass
class Written(WriterCommitMessage):
    name: str
    pieces: int


class TreeWriter(DataSourceWriter):
    def __init__(self, folder: str, overwrite: bool):
        self.folder, self.overwrite = folder, overwrite

    def write(self, iterator) -> Written:
        from pyspark import TaskContext

        context = TaskContext.get()
        name, n = f"part-{context.partitionId():06d}", 0
        os.makedirs(self.folder, exist_ok=True)
        # Attempts write files of their own; what isn't committed is never renamed.
        trial = f"{self.folder}/.{name}-{context.taskAttemptId()}"
        with open(trial, "w", encoding="utf-8") as f:
            for row in iterator:
                f.write(row["xml"])
                n += 1
        os.replace(trial, f"{self.folder}/{name}")
        return Written(name, n)

    def commit(self, messages) -> None:
        names = {m.name for m in messages if m}
        for old in os.listdir(self.folder) if self.overwrite and os.path.isdir(self.folder) else []:
            if old not in names:
                os.remove(f"{self.folder}/{old}")

    def abort(self, messages) -> None:
        for m in messages:
            if m and os.path.exists(f"{self.folder}/{m.name}"):
                os.remove(f"{self.folder}/{m.name}")


class TreeSource(DataSource):
    """Options: path, a folder that all executors share."""

    @classmethod
    def name(cls) -> str:
        return "xmltree"

    def schema(self) -> str:
        return "xml string"

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return TreeWriter(self.options["path"], overwrite)


def register_sink(spark) -> None:
    spark.dataSource.register(TreeSource)

"""A Python data source for external cell files: one text file for each object, a cell number in each line.

``spark.read.format("cellgrid").load(folder)``; the folder is read by the workers, so it must be one that they share.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = "id bigint, z bigint"


def _local(path: str) -> str:
    return path.removeprefix("file://").removeprefix("file:")


@dataclass
class CellFiles(InputPartition):
    paths: tuple[str, ...]


class CellReader(DataSourceReader):
    #: Files of one partition.
    TOGETHER = 64

    def __init__(self, folder: str) -> None:
        self.folder = folder

    def partitions(self) -> list[CellFiles]:
        names = sorted(x for x in os.listdir(self.folder) if x.endswith(".cells"))
        paths = [os.path.join(self.folder, x) for x in names]
        return [CellFiles(tuple(paths[i : i + self.TOGETHER])) for i in range(0, len(paths), self.TOGETHER)] or [CellFiles(())]

    def read(self, partition: CellFiles) -> Iterator[pa.RecordBatch]:
        for path in partition.paths:
            z = np.loadtxt(path, np.int64, ndmin=1)
            owner = int(os.path.basename(path).split(".")[0])
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(z), owner)), pa.array(z)], ["id", "z"])


@dataclass
class Written(WriterCommitMessage):
    paths: tuple[str, ...]


class CellWriter(DataSourceWriter):
    """Appends nothing: rows of one object must come in one partition, and its file is replaced as a whole."""

    def __init__(self, folder: str) -> None:
        self.folder = folder

    def write(self, rows: Iterator) -> Written:
        os.makedirs(self.folder, exist_ok=True)
        cells: dict[int, list[int]] = {}
        for row in rows:
            cells.setdefault(row.id, []).append(row.z)
        paths = []
        for owner, z in cells.items():
            path = os.path.join(self.folder, f"{owner}.cells")
            with open(path + ".part", "w") as file:
                file.write("\n".join(map(str, sorted(z))) + "\n")
            os.replace(path + ".part", path)
            paths.append(path)
        return Written(tuple(paths))

    def commit(self, messages: list) -> None:
        pass

    def abort(self, messages: list) -> None:
        pass


class CellGrid(DataSource):
    @classmethod
    def name(cls) -> str:
        return "cellgrid"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> CellReader:
        return CellReader(_local(self.options["path"]))

    def writer(self, schema, overwrite: bool) -> CellWriter:
        return CellWriter(_local(self.options["path"]))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CellGrid)

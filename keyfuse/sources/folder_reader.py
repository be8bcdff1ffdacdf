"""A Spark data source ``spec_folder``: one partition a sub-folder (site) of JSON specs."""

from __future__ import annotations

import json
from pathlib import Path

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class SpecFolder(DataSource):
    @classmethod
    def name(cls) -> str:
        return "spec_folder"

    def schema(self) -> str:
        return "spec_id string, source string, title string, attrs map<string,string>"

    def reader(self, schema) -> DataSourceReader:
        return SpecFolderReader(self.options["path"], self.options.get("title", "title"))


class SpecFolderReader(DataSourceReader):
    def __init__(self, path: str, title: str):
        self.path, self.title = path, title

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(str(p)) for p in sorted(Path(self.path).iterdir()) if p.is_dir()]

    def read(self, partition: InputPartition):
        folder = Path(partition.value)
        for file in sorted(folder.glob("*.json")):
            try:
                spec = {k: v if isinstance(v, str) else json.dumps(v) for k, v in json.loads(file.read_text()).items()}
            except (ValueError, AttributeError):
                spec = {}
            yield f"{folder.name}//{file.stem}", folder.name, spec.get(self.title), spec


def register(spark) -> None:
    """The folder must be on storage that every executor mounts; for an object store use ``specs.load_folder``."""
    spark.dataSource.register(SpecFolder)

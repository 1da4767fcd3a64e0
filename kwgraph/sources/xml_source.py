"""A Python data source for XML collections with a type definition: spark.read.format("typed_xml").load(folder).

Each ``*.xml`` file below the path is one partition, parsed on an executor into element rows with their roles. Paths go through Arrow's file
systems (local folders, HDFS, object stores). For stores that only Spark reads, use build.xml on texts read with ``binaryFile`` or ``text``.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


def _store(path: str):
    from pyarrow import fs

    if path.startswith("file:/") and not path.startswith("file://"):
        path = "file://" + path.removeprefix("file:")
    return fs.FileSystem.from_uri(path)


class _Reader(DataSourceReader):
    def __init__(self, path: str, roles: dict[str, str]):
        self.path, self.roles = path, roles

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, root = _store(self.path)
        found = store.get_file_info(fs.FileSelector(root, recursive=True))
        return [_File(x.path) for x in sorted(found, key=lambda x: x.path) if x.is_file and x.path.endswith(".xml")]

    def read(self, partition: _File) -> Iterator[tuple]:
        from xml.etree import ElementTree

        with _store(self.path)[0].open_input_stream(partition.path) as stream:
            stack = [(ElementTree.parse(stream).getroot(), "0", None)]
        while stack:
            e, key, parent = stack.pop()
            yield partition.path, key, parent, e.tag, self.roles.get(e.tag, "property"), dict(e.attrib), (e.text or "").strip()
            stack += [(c, f"{key}.{i}", key) for i, c in enumerate(e)]


class TypedXml(DataSource):
    """Options: ``dtd`` with the text of the type definition."""

    @classmethod
    def name(cls) -> str:
        return "typed_xml"

    def schema(self) -> str:
        return "file string, key string, parent string, tag string, role string, attrs map<string,string>, text string"

    def reader(self, schema) -> DataSourceReader:
        from kwgraph.ocp.classify import classify
        from kwgraph.ocp.dtd import parse

        roles = {c: r for c, owner, r in classify(parse(self.options.get("dtd", ""))) if not owner}
        return _Reader(self.options["path"], roles)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(TypedXml)

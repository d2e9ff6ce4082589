"""A data source that reads documents already prefiltered: format("treesieve").

    spark.dataSource.register(PrefilteredSource)
    spark.read.format("treesieve").option("path", dir).option("xpath", "//a/b").load()

Files below the path are documents; each is a partition.  A file comes back as
its outermost candidate fragments, on any axis; whole where positions cannot
answer the path.
Reads through the local file API of the machine, so it is meant for mounted
storage; on other stores use docs.transform(prefilter(path)).
"""

from __future__ import annotations

import glob
import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.local import plans_without_index, roots
from ..operators.scan import read_nodes


class _File(InputPartition):
    def __init__(self, path: str) -> None:
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.root, self.xpath, self.markup = options["path"], options["xpath"], options.get("markup", "xml")

    def partitions(self) -> list[InputPartition]:
        found = [self.root] if os.path.isfile(self.root) else sorted(glob.glob(os.path.join(self.root, "*")))
        return [_File(p) for p in found if os.path.isfile(p)]

    def read(self, partition: _File) -> Iterator[tuple]:
        with open(partition.path, encoding="utf-8") as f:
            body = f.read()
        for n in roots(read_nodes(body, markup=self.markup), plans_without_index(self.xpath)):
            yield os.path.basename(partition.path), n.s, n.e, body[n.s_off : n.e_off]


class PrefilteredSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "treesieve"

    def schema(self) -> str:
        return "file string, s bigint, e bigint, fragment string"

    def reader(self, schema) -> _Reader:
        return _Reader(dict(self.options))

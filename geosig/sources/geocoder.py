"""An address table behind Spark's Python data source API, where an outside geocoder would be asked.

    spark.dataSource.register(AddressSource)
    spark.read.format("gs_addresses").option("path", "addresses.csv").option("parts", 8).load()

The file (CSV with a header, addr_id,x,y,address,sem) is read in as many line-striped parts as asked; a path that
only some machines see will not do on a cluster.
"""

from __future__ import annotations

import csv
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class AddressSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "gs_addresses"

    def schema(self) -> str:
        return "addr_id bigint, x double, y double, address string, sem string"

    def reader(self, schema) -> DataSourceReader:
        return AddressReader(self.options["path"], int(self.options.get("parts", "1")))


class AddressReader(DataSourceReader):
    def __init__(self, path: str, parts: int):
        self.path, self.parts = path, parts

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(self.path, newline="") as f:
            for i, r in enumerate(csv.DictReader(f)):
                if i % self.parts == partition.value:
                    yield int(r["addr_id"]), float(r["x"]), float(r["y"]), r["address"], r["sem"]

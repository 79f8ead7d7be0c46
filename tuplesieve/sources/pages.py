"""A Python data source whose partitions are pages, of which an equality filter reads only those the index lets through.

spark.dataSource.register(IndexedPages)
spark.read.format("tuple_pages").schema(...).option("path", ...).option("column", "value").load().filter("value = 'x'")

The folder is one that all executors can open by its path, and holds one Parquet file for each page and the file
pages.json with each page's small Bloom filter."""

from __future__ import annotations

import hashlib
import json
import math
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition


def positions(value: str, m: int, h: int) -> list[int]:
    d = hashlib.md5(value.encode()).digest()
    a, b = int.from_bytes(d[:8], "big"), int.from_bytes(d[8:], "big")
    return [(a % m + i * (1 + b % max(1, m - 1))) % m for i in range(h)]


def page_filter(values, rate: float = 0.01) -> dict:
    """A page's filter as JSON: size, hashes and bits in hexadecimal."""
    values = set(values)
    m, h = max(8, math.ceil(-len(values) * math.log(rate) / math.log(2) ** 2)), max(1, round(-math.log2(rate)))
    bits = 0
    for v in values:
        for p in positions(v, m, h):
            bits |= 1 << p
    return {"m": m, "h": h, "bits": f"{bits:x}"}


def write_pages(path: str, pages: dict[str, list[dict]], column: str, rate: float = 0.01) -> None:
    """Writes small pages, given as rows by page id."""
    import pyarrow as pa
    import pyarrow.parquet as pq

    os.makedirs(path, exist_ok=True)
    filters = {}
    for page, rows in pages.items():
        pq.write_table(pa.Table.from_pylist(rows), f"{path}/{page}.parquet")
        filters[page] = page_filter((str(r[column]) for r in rows if r[column] is not None), rate)
    with open(f"{path}/pages.json", "w") as f:
        json.dump(filters, f)


class _Page(InputPartition):
    def __init__(self, page: str):
        super().__init__(page)
        self.page = page


class _Reader(DataSourceReader):
    def __init__(self, options, schema):
        self.path, self.column, self.schema, self.wanted = options["path"], options["column"], schema, None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == (self.column,):
                self.wanted = str(f.value)
            # Pages are skipped by the index; Spark still applies the filter to rows.
            yield f

    def partitions(self):
        with open(f"{self.path}/pages.json") as f:
            pages = json.load(f)
        keep = lambda p: self.wanted is None or all(int(p["bits"], 16) >> k & 1 for k in positions(self.wanted, p["m"], p["h"]))
        return [_Page(name) for name, p in sorted(pages.items()) if keep(p)] or [_Page("")]

    def read(self, partition):
        if partition.page:
            import pyarrow.parquet as pq

            names = [f.name for f in self.schema.fields]
            columns = pq.read_table(f"{self.path}/{partition.page}.parquet", columns=names).to_pydict()
            yield from zip(*(columns[n] for n in names))


class IndexedPages(DataSource):
    @classmethod
    def name(cls) -> str:
        return "tuple_pages"

    def schema(self):
        return self.options["schema"]

    def reader(self, schema):
        return _Reader(self.options, schema)

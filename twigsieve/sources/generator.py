"""A Python data source that writes synthetic messages at any size, for runs without tables."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Span(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


def message(i: int) -> str:
    """A small tree from its number alone."""
    root = ("order", "invoice", "shipment", "ticket")[i % 4]
    lines = "".join(f'<line qty="{1 + (i * 7 + j) % 50}"><part><brand_{(i * 13 + j * 5) % 25}/></part></line>' for j in range(i % 7))
    return f"<{root}><deal><head><pri_{1 + i % 5}/></head><items>{lines}</items></deal></{root}>"


class Reader(DataSourceReader):
    def __init__(self, options):
        self.rows, self.parts = int(options.get("rows", "1000")), int(options.get("partitions", "8"))

    def partitions(self):
        size = -(-self.rows // self.parts)
        return [Span(k * size, min(self.rows, (k + 1) * size)) for k in range(self.parts) if k * size < self.rows]

    def read(self, span):
        for i in range(span.lo, span.hi):
            yield (i, message(i))


class MessageSource(DataSource):
    """spark.read.format("tree_messages").option("rows", n).option("partitions", p).load() -> doc_id, xml"""

    @classmethod
    def name(cls):
        return "tree_messages"

    def schema(self):
        return "doc_id long, xml string"

    def reader(self, schema):
        return Reader(self.options)

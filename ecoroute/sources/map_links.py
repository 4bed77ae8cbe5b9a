"""A Python data source that reads links of HTML pages as edges of a raw map, and sinks of the trip store."""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ecoroute.schemas import EDGE_LINK

_HREF = re.compile(r'href\s*=\s*"([^"#]+)', re.IGNORECASE)


class MapLinks(DataSource):
    """``spark.read.format("map_links").load(path)``: (page_id, src, dst) for each link of each page of a Parquet table."""

    @classmethod
    def name(cls) -> str:
        return "map_links"

    def schema(self) -> str:
        return EDGE_LINK

    def reader(self, schema) -> MapLinksReader:
        return MapLinksReader(self.options["path"])


class MapLinksReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        import pyarrow.dataset as ds

        pieces = ds.dataset(self.path).get_fragments()
        return [InputPartition((f.path, g.row_groups[0].id)) for f in pieces for g in f.split_by_row_group()]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import pyarrow.parquet as pq

        path, group = partition.value
        table = pq.ParquetFile(path).read_row_group(group, columns=["page_id", "url", "html"])
        for page, url, html in zip(*(c.to_pylist() for c in table.columns), strict=True):
            for link in _HREF.findall(html or ""):
                yield page, url, link


def register(spark: SparkSession) -> None:
    spark.dataSource.register(MapLinks)


def write_trips(obs: DataFrame, table: str, buckets: int = 16) -> None:
    """The trip store: bucketed by trip and sorted by position, so that later vectors need no shuffle."""
    obs.write.bucketBy(buckets, "trip_id").sortBy("trip_id", "pos").mode("overwrite").saveAsTable(table)

"""A paged engine as a Python data source: one input partition is one page request.

Options: ``path`` (a Parquet file or folder that the readers can open), ``key``, ``score_column``,
``page_size``, ``pages`` (how many to fetch; all if unset), ``push``.  Rows are (o_id, score, page).  With
push set to true, a lower bound on the score is taken over as a stop rule; every filter is also handed
back to Spark.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, Filter, GreaterThan, GreaterThanOrEqual, InputPartition
from pyspark.sql.types import StructType


class Page(InputPartition):
    def __init__(self, number: int):
        self.number = number


class PagedReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.options, self.floor, self.strict = options, None, False

    def _ordered(self):
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        o = self.options
        t = pq.read_table(o["path"], columns=[o["key"], o["score_column"]]).rename_columns(["o_id", "score"])
        if self.floor is not None:
            t = t.filter((pc.greater if self.strict else pc.greater_equal)(t["score"], self.floor))
        return t.sort_by([("score", "descending"), ("o_id", "ascending")])

    def partitions(self) -> list[InputPartition]:
        import pyarrow.dataset as ds

        size = int(self.options.get("page_size", "100"))
        n = self._ordered().num_rows if self.floor is not None else ds.dataset(self.options["path"]).count_rows()
        pages = max(1, -(-n // size))
        return [Page(k) for k in range(min(pages, int(self.options.get("pages", pages))))]

    def read(self, partition: Page) -> Iterator[tuple]:
        size = int(self.options.get("page_size", "100"))
        page = self._ordered().slice(partition.number * size, size)
        for o, s in zip(page["o_id"].to_pylist(), page["score"].to_pylist(), strict=True):
            yield int(o), float(s), partition.number


class PushingReader(PagedReader):
    """Needs the session setting that lets Python sources see filters."""

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            if isinstance(f, GreaterThanOrEqual | GreaterThan) and tuple(f.attribute) == ("score",):
                if self.floor is None or f.value > self.floor:
                    self.floor, self.strict = float(f.value), isinstance(f, GreaterThan)
            yield f  # pages are cut by the bound; rows are checked again above


class PagedEngine(DataSource):
    @classmethod
    def name(cls) -> str:
        return "paged_engine"

    def schema(self) -> str:
        return "o_id bigint, score double, page int"

    def reader(self, schema: StructType) -> DataSourceReader:
        return (PushingReader if self.options.get("push") == "true" else PagedReader)(self.options)

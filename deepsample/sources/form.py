"""A query form as a Spark data source: comparisons and lists become the form's query, and answers come in pages with a quota.

    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(QueryFormSource)
    spark.read.format("query_form").option("path", folder).option("page_size", 50).option("max_pages", 1).load().where("o_orderstatus = 'F'")

With option meta, every row also tells what the form says of its answer: _total matches, whether it _overflow-s the pages read,
and the row's _page; option page asks for a later page, as the "next" button does.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
from pyspark import cloudpickle
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import BooleanType, IntegerType, LongType, StructType


# Shipped with the task: executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])


META = {"_total": LongType(), "_overflow": BooleanType(), "_page": IntegerType()}


class FormPart(InputPartition):
    """One file of the table behind the form."""

    def __init__(self, file: str):
        super().__init__(file)


class QueryFormSource(DataSource):
    """Options: path (Parquet file or folder); page_size (rows of a page), page (the first page read, from 1), max_pages (pages read of an
    answer), quota (pages that the site allows; reading more raises), meta (true: the columns of META too)."""

    @classmethod
    def name(cls) -> str:
        return "query_form"

    def schema(self) -> StructType:
        from pyspark.sql.pandas.types import from_arrow_schema

        found = from_arrow_schema(ds.dataset(self.options["path"], format="parquet").schema)
        for name, kind in META.items() if self.options.get("meta", "false") == "true" else ():
            found = found.add(name, kind)
        return found

    def reader(self, schema: StructType) -> DataSourceReader:
        return FormReader(dict(self.options), schema)


class FormReader(DataSourceReader):
    def __init__(self, options: dict, schema: StructType):
        self.path, self.columns = options["path"], schema.names
        self.page_size, self.max_pages, self.page = int(options.get("page_size", 0)), int(options.get("max_pages", 0)), int(options.get("page", 1))
        self.quota = int(options["quota"]) if "quota" in options else None
        self.asked: list[tuple[str, str, object]] = []

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        """Comparisons and lists of values on top-level columns go into the query; the rest stays with Spark."""
        kinds = {EqualTo: "==", GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<=", In: "in"}
        for f in filters:
            if type(f) in kinds and len(f.attribute) == 1 and f.attribute[0] not in META:
                self.asked.append((f.attribute[0], kinds[type(f)], f.value))
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        """One task a file; an answer of limited pages has one order and so one task."""
        if self.page_size and self.max_pages:
            return [FormPart(self.path)]
        return [FormPart(f) for f in ds.dataset(self.path, format="parquet").files]

    def _query(self) -> pc.Expression | None:
        query = None
        for name, op, value in self.asked:
            column = pc.field(name)
            part = {"==": column.__eq__, ">": column.__gt__, ">=": column.__ge__, "<": column.__lt__, "<=": column.__le__, "in": lambda v, c=column: c.isin(list(v))}[op](value)
            query = part if query is None else query & part
        return query

    def read(self, partition: FormPart) -> Iterator[pa.RecordBatch]:
        query, first, most = self._query(), 0, None
        told = [c for c in self.columns if c in META]
        total = ds.dataset(self.path, format="parquet").count_rows(filter=query) if told or self.quota is not None else None
        if self.page_size and self.max_pages:
            first, most = (self.page - 1) * self.page_size, self.page_size * self.max_pages
        if self.quota is not None:
            size = self.page_size or max(1, total)
            pages = max(1, -(-min(max(total - first, 0), most if most is not None else total) // size))
            if pages > self.quota:
                raise RuntimeError(f"the answer takes {pages} pages, the quota is {self.quota}")
        at = 0
        for batch in ds.dataset(partition.value, format="parquet").to_batches(columns=[c for c in self.columns if c not in META], filter=query):
            begin, at = at, at + batch.num_rows
            low = max(first, begin)
            high = at if most is None else min(first + most, at)
            if high > low:
                rows = batch.slice(low - begin, high - low)
                meta = {"_total": lambda n: pa.array([total] * n, pa.int64()), "_overflow": lambda n: pa.array([most is not None and total > first + most] * n), "_page": lambda n: pa.array([i // self.page_size + 1 if self.page_size else 1 for i in range(low, high)], pa.int32())}  # noqa: B023
                arrays = {c: rows.column(c) if c not in META else meta[c](rows.num_rows) for c in self.columns}
                yield pa.RecordBatch.from_arrays(list(arrays.values()), list(arrays))
            if most is not None and at >= first + most:
                return

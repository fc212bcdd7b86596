"""Sources and sinks of documents."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, InputPartition, LessThan


def read_xml_rows(spark: SparkSession, path: str, row_tag: str, schema: str) -> DataFrame:
    """Elements of XML files as rows, read natively."""
    return spark.read.format("xml").option("rowTag", row_tag).schema(schema).load(path)


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """One document per file: (doc_id, xml); the id is a hash of the file name."""
    return spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("xml"))


def read_document_lines(spark: SparkSession, path: str) -> DataFrame:
    """One document per line: (doc_id, xml); the id is a hash of the text, so equal lines are one document."""
    return spark.read.text(path).select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("xml"))


def write_document_files(docs: DataFrame, path: str, root: str | None = None) -> None:
    """Text files of one document per line, written by the tasks that hold them; line ends inside a text become character references, which readers turn back.

    With ``root`` every file is one XML file: its documents stand inside that element.
    """
    lines = docs.select(F.replace(F.replace("xml", F.lit("\r"), F.lit("&#13;")), F.lit("\n"), F.lit("&#10;")).alias("value"))
    if root:
        # a task writes one file: first and last line are its own
        def enclosed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            line = lambda x: pa.RecordBatch.from_arrays([pa.array([x], pa.string())], names=["value"])
            yield line(f"<{root}>")
            yield from batches
            yield line(f"</{root}>")

        lines = lines.mapInArrow(enclosed, "value string")
    lines.write.option("maxRecordsPerFile", 0).text(path)


def write_xml(df: DataFrame, path: str, root: str, row: str) -> None:
    df.write.format("xml").option("rootTag", root).option("rowTag", row).mode("overwrite").save(path)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    """Row groups of Parquet files of (doc_id, xml); doc_id bounds, from options or pushed filters, skip row groups by their statistics."""

    def __init__(self, options: dict):
        self.path = options["path"]
        self.lo, self.hi = int(options.get("lo", -(2**63))), int(options.get("hi", 2**63 - 1))

    def push(self, filters: list) -> Iterator:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("doc_id",):
                self.lo, self.hi = max(self.lo, f.value), min(self.hi, f.value)
            elif isinstance(f, GreaterThanOrEqual) and f.attribute == ("doc_id",):
                self.lo = max(self.lo, f.value)
            elif isinstance(f, LessThan) and f.attribute == ("doc_id",):
                self.hi = min(self.hi, f.value - 1)
            yield f  # bounds only skip row groups; Spark still filters rows

    def _files(self) -> list:
        """Fragments of the path, on any file system that pyarrow knows by the URI."""
        import pyarrow.dataset as ds
        from pyarrow import fs

        where, path = fs.FileSystem.from_uri(self.path) if "://" in self.path or self.path.startswith("file:") else (fs.LocalFileSystem(), self.path)
        return sorted(ds.dataset(path, filesystem=where, format="parquet").get_fragments(), key=lambda x: x.path)

    def partitions(self) -> list[InputPartition]:
        out = []
        for i, f in enumerate(self._files()):
            meta = f.metadata
            at = meta.schema.names.index("doc_id")
            for g in range(meta.num_row_groups):
                s = meta.row_group(g).column(at).statistics
                if s is None or not s.has_min_max or (s.max >= self.lo and s.min <= self.hi):
                    out.append(_Range(i, g))
        return out or [_Range(-1, 0)]

    def read(self, partition: _Range):
        if partition.lo >= 0:
            whole = self._files()[partition.lo]
            yield from whole.subset(row_group_ids=[partition.hi]).to_table(columns=["doc_id", "xml"]).to_batches()


class _PushingReader(_Reader):
    """For sessions with spark.sql.python.filterPushdown.enabled."""

    def pushFilters(self, filters: list) -> Iterator:  # noqa: N802 - interface of the data source
        return self.push(filters)


class DocumentSource(DataSource):
    """format('docrel_docs').load(path): documents as rows; options lo and hi bound doc_id, option pushdown=true takes pushed filters."""

    @classmethod
    def name(cls) -> str:
        return "docrel_docs"

    def schema(self) -> str:
        return "doc_id long, xml string"

    def reader(self, schema) -> DataSourceReader:
        return (_PushingReader if self.options.get("pushdown") == "true" else _Reader)(self.options)

"""A database behind a search form, as a data source: it takes conjunctions of equalities and gives one page each."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

NAME = "form_interface"


class Probe(InputPartition):
    """One filled-in form: values by attribute."""

    def __init__(self, values: dict[str, str]):
        super().__init__(values)
        self.values = values


class FormReader(DataSourceReader):
    def __init__(self, options: dict[str, str], names: list[str]):
        self.path, self.names = options["path"], names
        self.probes = json.loads(options["probes"])
        self.page = int(options.get("page", "100"))

    def partitions(self) -> list[Probe]:
        return [Probe(p) for p in self.probes]

    def read(self, partition: Probe) -> Iterator[pa.RecordBatch]:
        found = None
        for attr, value in partition.values.items():
            one = pc.field(attr).cast(pa.string()) == value
            found = one if found is None else found & one
        rows = ds.dataset(self.path, format="parquet").head(self.page, columns=self.names, filter=found)
        yield from rows.to_batches()


class FormInterface(DataSource):
    """Options: ``path`` of the Parquet table that stands for the remote one, ``probes`` (JSON list of forms), ``page``."""

    @classmethod
    def name(cls) -> str:
        return NAME

    def schema(self):
        raise ValueError("state the columns that the form shows")

    def reader(self, schema):
        return FormReader(self.options, schema.fieldNames())


def probe(spark: SparkSession, path: str, schema: str, probes: list[dict[str, str]], page: int = 100) -> DataFrame:
    """Rows that the forms show, one task a form, at most a page each. A row that two forms show comes twice."""
    spark.dataSource.register(FormInterface)
    return spark.read.format(NAME).schema(schema).options(path=path, probes=json.dumps(probes), page=str(page)).load()

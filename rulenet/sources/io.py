"""Readers and writers of rules, a batch data source of rule modules, and a table function from text to arcs."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from rulenet.compile import arc_rows
from rulenet.lang import parse_module
from rulenet.sources.nets import TPCH_TEXT, PARTIES_TEXT

BUILT_IN = {"parties": PARTIES_TEXT, "tpch": TPCH_TEXT}


def read_rules(spark: SparkSession, path: str, fmt: str = "text") -> DataFrame:
    """module, text: whole files of rule text, or JSON or CSV rows with these two columns."""
    schema = "module string, text string"
    if fmt == "text":
        whole = spark.read.text(path, wholetext=True)
        return whole.select(F.regexp_extract("value", r"module\s+(\w+)", 1).alias("module"), F.col("value").alias("text"))
    return spark.read.schema(schema).json(path) if fmt == "json" else spark.read.schema(schema).csv(path, header=True, multiLine=True, escape='"')


def write_log(log: DataFrame, path: str, fmt: str = "json") -> None:
    log.write.mode("overwrite").format(fmt).save(path)


class _ModulePartition(InputPartition):
    def __init__(self, name: str):
        self.name = name


class _ModuleReader(DataSourceReader):
    def __init__(self, names: list[str]):
        self.names = names

    def partitions(self) -> list[InputPartition]:
        return [_ModulePartition(n) for n in self.names]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        yield partition.name, BUILT_IN[partition.name]


class RuleModuleSource(DataSource):
    """``spark.read.format('rule_modules').option('names', 'parties,tpch').load()``: module, text."""

    @classmethod
    def name(cls) -> str:
        return "rule_modules"

    def schema(self) -> str:
        return "module string, text string"

    def reader(self, schema) -> DataSourceReader:
        return _ModuleReader([n for n in self.options.get("names", ",".join(BUILT_IN)).split(",") if n])


class ModuleArcs:
    """Table function: rule text to preplace, trans, postplace, kind, op."""

    def eval(self, text: str):
        if text:
            for row in arc_rows(parse_module(text)):
                yield row[:5]


def register(spark: SparkSession) -> None:
    """Make the data source and the table function ``module_arcs`` known to a session."""
    from pyspark.sql.functions import udtf

    spark.dataSource.register(RuleModuleSource)
    spark.udtf.register("module_arcs", udtf(ModuleArcs, returnType="preplace long, trans long, postplace long, kind string, op string"))

"""A data source for rule texts: format "rule_lines" with option path (a driver-side text file) or lines."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RuleLines(DataSource):
    @classmethod
    def name(cls):
        return "rule_lines"

    def schema(self):
        return "rule_id string, kind string, types string, polarity boolean, pattern string, condition string"

    def reader(self, schema):
        return RuleReader(self.options)


class RuleReader(DataSourceReader):
    def __init__(self, options):
        text = options.get("lines")
        if text is None:
            with open(options["path"], encoding="utf-8") as f:
                text = f.read()
        self.lines = text.split("\n")

    def partitions(self):
        return [InputPartition(0)]

    def read(self, partition):
        from rulegrove.operators.language import parse_rules

        for r in parse_rules(self.lines):
            yield r.rule_id, r.kind, ",".join(r.types), r.polarity, r.pattern, r.condition


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RuleLines)

"""A table function that shows which branches of a pattern a title fits."""

from __future__ import annotations

import re

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from rulegrove.operators.language import branches


class ExplainRule:
    """(branch, fits, at) for each top branch of a pattern; `at` is the place of its first match, from 0. A null title or pattern gives no rows."""

    def eval(self, title: str, pattern: str):
        if title is None or pattern is None:
            return
        for branch in branches(pattern):
            m = re.search(branch, title.lower())
            yield branch, m is not None, m.start() if m else None


explain_rule = udtf(ExplainRule, returnType="branch string, fits boolean, at int")


def register(spark: SparkSession) -> None:
    spark.udtf.register("explain_rule", explain_rule)

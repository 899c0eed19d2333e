"""Groupwise synopses from SQL: a table function, and a short statement that becomes a specification."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import IntegerType, StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from strataset.methods import synopses
from strataset.model import SynopsisSpec


@udtf
class GroupwiseBottomK:
    """groupwise_bottomk(TABLE(t) PARTITION BY g ORDER BY (w, rid), k): the first k rows of each partition with their rank."""

    @staticmethod
    def analyze(rows: AnalyzeArgument, k: AnalyzeArgument) -> AnalyzeResult:
        if not rows.isTable or k.value is None or k.value < 1:
            raise ValueError("a table and a constant positive k are needed")
        return AnalyzeResult(StructType(rows.dataType.fields).add("rank", IntegerType()))

    def __init__(self):
        self.n = 0

    def eval(self, row, k):
        self.n += 1
        if self.n <= k:
            yield (*row, self.n)


def register(spark: SparkSession) -> None:
    spark.udtf.register("groupwise_bottomk", GroupwiseBottomK)


FORM = re.compile(
    r"\s*(?P<order>LOWEST|HIGHEST|SAMPLE)\s+(?P<k>\d+)(\s+OF\s+(?P<weight>\w+))?\s+FROM\s+(?P<table>\w+)"
    r"(\s+WHERE\s+(?P<where>.+?))?(\s+BY\s+(?P<by>[\w\s,]+?))?\s+KEY\s+(?P<key>[\w\s,]+?)(\s+USING\s+(?P<method>\w+))?\s*$",
    re.IGNORECASE | re.DOTALL,
)
METHODS = {"full": synopses.full, "localk": synopses.localk, "ostat": lambda df, s: synopses.ostat(df, s, repair=True), "late": synopses.late}


def synopsis_sql(spark: SparkSession, text: str, **tables: DataFrame) -> DataFrame:
    """LOWEST|HIGHEST|SAMPLE k [OF weight] FROM table [WHERE condition] [BY columns] KEY columns [USING method]."""
    m = FORM.match(text)
    if not m:
        raise ValueError(f"not a synopsis statement: {text!r}")
    names = lambda s: [c.strip() for c in s.split(",")] if s else []
    order = {"lowest": "bottom", "highest": "top", "sample": "sample"}[m["order"].lower()]
    if (order == "sample") == bool(m["weight"]):
        raise ValueError("OF weight belongs to LOWEST and HIGHEST only")
    method = (m["method"] or "localk").lower()
    if method not in METHODS or (method == "ostat" and order != "sample"):
        raise ValueError(f"no method {method} for this statement")
    df = tables[m["table"]] if m["table"] in tables else spark.table(m["table"])
    return METHODS[method](df, SynopsisSpec(names(m["by"]), m["weight"], names(m["key"]), int(m["k"]), order, 7, m["where"]))

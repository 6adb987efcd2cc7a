"""Assertions on physical plans: exchanges, pushed filters, Python nodes, broadcasts."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange (?:hash|range|Single|Round)", physical(df)))


def python_nodes(df: DataFrame) -> list[str]:
    return re.findall(r"\b(?:BatchEvalPython|ArrowEvalPython|MapInPandas|MapInArrow|FlatMapGroupsInPandas)\b", physical(df))


def read_schemas(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (struct<[^\n]*>)", physical(df))


def pushed_filters(df: DataFrame) -> list[str]:
    return [x for x in re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df)) if x]

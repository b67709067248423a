"""Names for SQL users: the error confidence as a scalar function, and a model's rules as a view and a table function."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.tree import StructureModel, rules
from .bounds import Bounds, error_conf_sql

_RULES = "class_attr string, rule string, n double, predicted string, exp_conf double, potential double"


def register_error_confidence(spark: SparkSession, bounds: Bounds = Bounds(), name: str = "error_confidence") -> None:
    """``name(top, p, n)`` in SQL: confidence that a value of share p is wrong where the top share of n instances is ``top``.

    It is text that the optimizer inlines, so it stays in generated code. Null or empty leaves give 0.
    """
    body = error_conf_sql("top", "p", "n", bounds)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(top DOUBLE, p DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN CASE WHEN n > 0 THEN {body} ELSE 0D END")


def rule_table(spark: SparkSession, model: StructureModel, drop_useless: bool = True) -> DataFrame:
    """A model's rules, one row each; their number is that of its leaves."""
    return spark.createDataFrame([tuple(r[c.split()[0]] for c in _RULES.split(", ")) for r in rules(model, drop_useless)], _RULES)


def register_rules(spark: SparkSession, model: StructureModel, name: str = "audit_rules") -> None:
    """The view ``name`` of all rules that can indict a record, and the table function ``name_about(attr)`` of one attribute's."""
    rule_table(spark, model).createOrReplaceTempView(name)
    columns = ", ".join(c.split()[0] for c in _RULES.split(", "))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_about(attr STRING) RETURNS TABLE({_RULES}) RETURN SELECT {columns} FROM {name} WHERE class_attr = attr")

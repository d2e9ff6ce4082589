"""The original query on reduced documents, by Spark's own functions."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KINDS = {
    "all": F.xpath, "string": F.xpath_string, "boolean": F.xpath_boolean, "long": F.xpath_long, "int": F.xpath_int,
    "short": F.xpath_short, "float": F.xpath_float, "double": F.xpath_double, "number": F.xpath_number,
}


def native_path(path: str) -> str:
    """Prefixed names as name tests, which the built-in functions understand."""
    return re.sub(r"(?<![\w\"'@:])([A-Za-z_][\w.\-]*:(?!:)[A-Za-z_][\w.\-]*)(?!\()", r"*[name()='\1']", path)


def native_xpath(path: str, kind: str = "all", body: str = "body") -> Column:
    return KINDS[kind](F.col(body), F.lit(native_path(path)))


def answer(docs: DataFrame, path: str, kind: str = "all", body: str = "body") -> DataFrame:
    """(doc_id, value): a row for each selected text or attribute; one for each document for other kinds."""
    found = native_xpath(path, kind, body)
    if kind == "all":
        return docs.select("doc_id", F.explode_outer(found).alias("value")).where("value IS NOT NULL")
    return docs.select("doc_id", found.alias("value"))


def for_where_return(docs: DataFrame, each: str, where: str, give: dict[str, str], schema: str, row_name: str = "row") -> DataFrame:
    """Iterate over the records that ``each`` names, filter them, construct rows.

    The document becomes typed columns (schema), ``each`` explodes an array in
    them, ``where`` and ``give`` are expressions over row_name.
    """
    typed = docs.select("doc_id", F.from_xml("body", schema).alias("d")).select("doc_id", F.explode_outer(F.expr(f"d.{each}")).alias(row_name))
    return typed.where(f"{row_name} IS NOT NULL").where(where).select("doc_id", *[F.expr(x).alias(n) for n, x in give.items()])


def typed_rows(docs: DataFrame, schema: str) -> DataFrame:
    return docs.select("doc_id", F.from_xml("body", schema).alias("d")).select("doc_id", "d.*")


def positions(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, x, y) from texts of two numbers."""
    xy = F.split("value", " ")
    return answer(docs, path).select("doc_id", F.get(xy, F.lit(0)).cast("double").alias("x"), F.get(xy, F.lit(1)).cast("double").alias("y"))


def bbox(points: DataFrame, x0: float, y0: float, x1: float, y1: float) -> DataFrame:
    return points.where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))

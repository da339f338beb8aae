"""Functions for SQL users: XML text of an element, a path's steps as rows, reachability as a table transform."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import IntegerType, LongType, StringType, StructField, StructType


@pandas_udf(StringType())
def render_xml(label: pd.Series, text: pd.Series) -> pd.Series:
    """<label>text</label> with the text escaped; a null text gives an empty element."""
    safe = text.fillna("").str.replace("&", "&amp;").str.replace("<", "&lt;").str.replace(">", "&gt;")
    return "<" + label + ">" + safe + "</" + label + ">"


@pandas_udf(LongType())
def spread(keys: pd.Series) -> int:
    """How far apart the smallest and the largest of a group's keys are."""
    return int(keys.max() - keys.min())


def render_expr(label: str, col: str):
    """The same inside generated code, for plans that should stay in the JVM."""
    safe = F.replace(F.replace(F.replace(F.coalesce(F.col(col), F.lit("")), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    return F.concat(F.lit(f"<{label}>"), safe, F.lit(f"</{label}>"))


@udtf(returnType=StructType([StructField("position", IntegerType()), StructField("kind", StringType()), StructField("detail", StringType())]))
class PathSteps:
    """SELECT * FROM dagview_steps('course[...]//student')"""

    def eval(self, path: str):
        from dagview.xpath.parser import Label, Self, parse_xpath, show

        for i, s in enumerate(parse_xpath(path)):
            yield i, type(s).__name__.lower(), s.name if isinstance(s, Label) else show((s,)) if isinstance(s, Self) else ""


def register(spark: SparkSession) -> None:
    spark.udtf.register("dagview_steps", PathSteps)
    spark.udf.register("dagview_render", render_xml)


def sql_reaches(df: DataFrame, reach: DataFrame, up: str, down: str) -> DataFrame:
    """Rows of df in which node `up` reaches node `down`: a semi-join with M."""
    return df.join(reach.select(F.col("anc").alias(up), F.col("desc").alias(down)), [up, down], "left_semi")

"""Reading the given tables, and other formats, with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def event_props(events: DataFrame) -> DataFrame:
    """events with the JSON properties parsed under a fixed schema."""
    return events.withColumn("k", F.from_json("props", "k INT")["k"])


def xml_snippets(pages: DataFrame) -> DataFrame:
    """A well-formed snippet for each page, parsed back by the XML functions."""
    xml = F.concat(F.lit("<page><id>"), F.col("page_id").cast("string"), F.lit("</id><size>"), F.length("html").cast("string"), F.lit("</size></page>"))
    rows = pages.select("page_id", xml.alias("xml"))
    parsed = F.from_xml("xml", "id BIGINT, size BIGINT")
    return rows.select("page_id", parsed["id"].alias("id"), parsed["size"].alias("size"), F.expr("xpath_string(xml, 'page/id')").alias("id_by_xpath"))

"""HTTP responses: header apart from body, header fields."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def head_length(down: Column) -> Column:
    """Bytes up to and with the blank line, 0 if there is none.  In ISO-8859-1 a character is a byte."""
    at = F.instr(F.decode(down, "ISO-8859-1"), "\r\n\r\n")
    return F.when(at > 0, at + 3).otherwise(F.lit(0)).cast("int")


def split_response(flows: DataFrame, down: str = "down") -> DataFrame:
    """flows + down_head, down_body; without a blank line all is body."""
    rows = flows.withColumn("_head", head_length(F.substring(F.col(down), F.lit(1), F.lit(16384))))
    return rows.withColumn("down_head", F.substring(F.col(down), F.lit(1), F.col("_head"))).withColumn("down_body", F.expr(f"substring({down}, _head + 1)")).drop("_head")


def parse_headers(flows: DataFrame, head: str = "down_head") -> DataFrame:
    """flows + status, content_length, content_type, object_name."""
    text = F.decode(F.col(head), "utf-8")
    field = lambda name: F.regexp_extract(text, rf"(?im)^{name}:[ \t]*([^\r\n]*)", 1)
    return flows.withColumns(
        {
            "status": F.regexp_extract(text, r"^HTTP/[0-9.]+ ([0-9]{3})", 1).cast("int"),
            "content_length": field("Content-Length").cast("long"),
            "content_type": field("Content-Type"),
            "object_name": field("X-Object"),
        }
    )

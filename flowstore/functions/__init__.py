"""SQL functions over addresses, a grouped filter aggregate, table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

SQL_FUNCTIONS = (
    "CREATE OR REPLACE TEMPORARY FUNCTION ip_to_num(a STRING) RETURNS BIGINT RETURN aggregate(transform(split(a, '[.]'), x -> cast(x AS BIGINT)), 0L, (acc, x) -> acc * 256 + x)",
    "CREATE OR REPLACE TEMPORARY FUNCTION num_to_ip(n BIGINT) RETURNS STRING RETURN concat_ws('.', cast(shiftright(n, 24) & 255 AS STRING), cast(shiftright(n, 16) & 255 AS STRING), cast(shiftright(n, 8) & 255 AS STRING), cast(n & 255 AS STRING))",
    "CREATE OR REPLACE TEMPORARY FUNCTION in_prefix(n BIGINT, net STRING, len INT) RETURNS BOOLEAN RETURN shiftright(n, 32 - len) = shiftright(ip_to_num(net), 32 - len)",
)


def register(spark: SparkSession) -> None:
    for text in SQL_FUNCTIONS:
        spark.sql(text)


@pandas_udf(T.BinaryType())
def bloom_of(values: pd.Series) -> bytes:
    """Grouped aggregate: a filter of 4096 bits with 7 positions a value, by the portable hashes; bit p is bit p % 8 of
    byte p / 8.  A check of the native bitmaps, for groups of bounded size."""
    import hashlib

    bits = bytearray(512)
    for v in values:
        digest = hashlib.sha1(str(v).encode()).hexdigest()
        a, b = int(digest[:8], 16), int(digest[8:16], 16) | 1
        for i in range(7):
            p = (a + i * b) % 4096
            bits[p // 8] |= 1 << (p % 8)
    return bytes(bits)


@udtf(returnType=T.StructType([T.StructField("seq", T.LongType()), T.StructField("piece", T.BinaryType())]))
class Segments:
    """A payload cut in segments of ``mss`` bytes."""

    def eval(self, payload: bytes, mss: int):
        data = bytes(payload or b"")
        for at in range(0, len(data), mss):
            yield at, data[at : at + mss]


def sample_flows(packets: DataFrame, percent: int) -> DataFrame:
    """Whole flows by a hash of their id."""
    from ..hashing import bounded

    return packets.filter(bounded(F.col("flow_id").cast("string"), 100) < percent)

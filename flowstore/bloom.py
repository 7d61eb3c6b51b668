"""Bloom filters of tuple fields as rows of 4096-byte bitmaps, built by native bitmap aggregation.

A filter of m bits is m / 32768 rows (bucket 1, 2, ...).  Position i of a value is (h1 + i * h2) mod m, or, in the
blocked layout, inside the one bucket that h1 picks, so that a probe reads one row of 4 KB whatever m is.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hashing import h1, h2
from .schema import TUPLE_FIELDS

ROW_BITS = 32768


def positions(value: Column, m_bits: int, k: int, layout: str = "flat") -> Column:
    """Array of k positions in 0..m_bits-1."""
    text = value.cast("string")
    a, b = h1(text), h2(text)
    steps = F.array(*[F.lit(i).cast("long") for i in range(k)])
    if layout == "blocked" and m_bits > ROW_BITS:
        base = F.pmod(a, F.lit(m_bits // ROW_BITS)) * ROW_BITS
        return F.transform(steps, lambda i: base + F.pmod(F.floor(a / 64) + i * b, F.lit(ROW_BITS)))
    return F.transform(steps, lambda i: F.pmod(a + i * b, F.lit(m_bits)))


def unpivot_fields(meta: DataFrame, keep: list[str], fields: tuple[str, ...] = TUPLE_FIELDS) -> DataFrame:
    """keep + field, value: one row for each tuple field."""
    entries = F.array(*[F.struct(F.lit(f).alias("field"), F.col(f).cast("long").alias("value")) for f in fields])
    return meta.select(*keep, F.explode(entries).alias("e")).select(*keep, "e.field", "e.value")


def build(meta: DataFrame, m_bits: int, k: int, fields: tuple[str, ...] = TUPLE_FIELDS, layout: str = "flat", keys: tuple[str, ...] = ("shard", "dump_id")) -> DataFrame:
    """keys, field, bucket, bits: partial aggregation makes one bitmap a task and bucket before the shuffle."""
    rows = unpivot_fields(meta, list(keys), fields).withColumn("pos", F.explode(positions(F.col("value"), m_bits, k, layout)))
    at = F.col("pos") + 1  # bitmap functions count from 1
    return rows.groupBy(*keys, "field", F.bitmap_bucket_number(at).cast("int").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"))


def roll_up(bloom: DataFrame, factor: int) -> DataFrame:
    """Filters of ``factor`` adjacent dumps merged to one, a level above them."""
    return bloom.groupBy("shard", F.floor(F.col("dump_id") / factor).cast("long").alias("parent_id"), "field", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def bit_set(bits: Column, position: Column) -> Column:
    """Whether a bit of a bitmap row is set; low bit first inside a byte."""
    inside = F.pmod(position, F.lit(ROW_BITS)).cast("int")
    byte = F.conv(F.hex(F.substring(bits, F.floor(inside / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return F.getbit(byte, F.pmod(inside, F.lit(8)).cast("int")) == 1


def probe(bloom: DataFrame, field: str, value: int, m_bits: int, k: int, layout: str = "flat", keys: tuple[str, ...] = ("shard", "dump_id")) -> DataFrame:
    """Keys of the filters that may hold ``value``.  Only the buckets of its k positions are read."""
    spark = bloom.sparkSession
    wanted = spark.range(1).select(F.explode(F.array_distinct(positions(F.lit(value), m_bits, k, layout))).alias("pos"))
    wanted = wanted.withColumn("bucket", F.bitmap_bucket_number(F.col("pos") + 1).cast("int"))  # k rows at most
    rows = bloom.filter(F.col("field") == field).join(F.broadcast(wanted), "bucket")
    hits = rows.filter(bit_set(F.col("bits"), F.col("pos"))).groupBy(*keys).agg(F.count("*").alias("hits"))
    need = wanted.agg(F.count("*").alias("need"))
    return hits.join(F.broadcast(need), F.col("hits") == F.col("need")).select(*keys)


def expected_fpr(n: Column | float, m: Column | float, k: Column | float) -> Column:
    n, m, k = (c if isinstance(c, Column) else F.lit(float(c)) for c in (n, m, k))
    return F.pow(F.lit(1.0) - F.exp(-k * n / m), k)


def optimal_k(n: Column, m: Column) -> Column:
    return F.greatest(F.round(m / n * F.lit(0.6931471805599453)), F.lit(1.0)).cast("int")


def size_for(n: Column, p: Column) -> Column:
    """Bits for n values at a false-positive rate of p."""
    return F.ceil(-n * F.log(p) / F.lit(0.6931471805599453 * 0.6931471805599453)).cast("long")

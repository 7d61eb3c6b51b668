"""Shared plumbing: scratch tables in the cluster's shared folder, size-checked broadcasts, skew-safe joins."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..scratch import materialise, scratch_dir
from ..session import map_arrow

__all__ = ["BROADCAST_ROWS", "documents", "groups_of", "join_by_key", "join_small", "map_arrow", "map_text", "materialise", "partitions_for", "scratch_dir"]

#: A frame may be broadcast only if its counted rows are at most this many (narrow rows of tens of bytes: a few MB).
BROADCAST_ROWS = 200_000


def partitions_for(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def join_small(df: DataFrame, small: DataFrame, on: Column, rows: int, how: str = "inner") -> DataFrame:
    """Join a table without size bound with one that holds a row a key.

    ``rows`` is the counted size of ``small``: up to BROADCAST_ROWS it is broadcast.  Beyond, the join is an ordinary
    shuffle join on a salted key: every row of ``small`` is replicated to 16 salts, so that a key which holds a third
    of ``df`` is spread over 16 tasks.  ``on`` is the condition.
    """
    if rows <= BROADCAST_ROWS:
        return df.join(F.broadcast(small), on, how)
    salts = 16
    left = df.withColumn("_salt_l", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    right = small.withColumn("_salt_r", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, on & (F.col("_salt_l") == F.col("_salt_r")), how).drop("_salt_l", "_salt_r")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def groups_of(batches, keys: int):
    """From record batches sorted by their first ``keys`` columns: (key, table) for each group, one group in memory at a
    time.  Only for groups whose size is bounded by construction."""
    held, held_key = [], None
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(keys)]
        change = np.zeros(batch.num_rows, dtype=bool)
        for c in columns:
            change[1:] |= c[1:] != c[:-1]
        edges = [0, *np.flatnonzero(change).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:]):
            key = tuple(c[a].item() for c in columns)
            if held and key != held_key:
                yield held_key, pa.Table.from_batches(held)
                held = []
            held_key = key
            held.append(batch.slice(a, b - a))
    if held:
        yield held_key, pa.Table.from_batches(held)


def map_text(docs: DataFrame, transform, beside: str | None = None) -> DataFrame:
    """``docs`` with its texts rewritten or rows left out, other columns untouched whatever their names.

    ``transform`` takes the Arrow column of texts and returns (new column or None, boolean mask of rows to keep or None);
    ``n_chars``, if there, follows a text that changed.  With ``beside`` it also takes the column of that name.
    """
    names = docs.columns
    also = None if beside is None else names.index(beside)
    at, size = names.index("text"), names.index("n_chars") if "n_chars" in names else None
    rows = docs.toDF(*[f"c{i}" for i in range(len(names))])

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            text, keep = transform(batch.column(at), *([] if also is None else [batch.column(also)]))
            columns = list(batch.columns)
            if text is not None:
                changed = pc.not_equal(pc.fill_null(columns[at], ""), pc.fill_null(text, ""))
                columns[at] = text
                if size is not None:
                    columns[size] = pc.if_else(changed, pc.utf8_length(text).cast(columns[size].type), columns[size])
            out = pa.RecordBatch.from_arrays(columns, batch.schema.names)
            yield out if keep is None else out.filter(pa.array(keep))

    return map_arrow(rows, run, rows.schema).toDF(*names)


def join_by_key(left: DataFrame, table: DataFrame, key: str, weight: str) -> DataFrame:
    """Inner join of ``left`` with a table of one row a key, where ``weight`` counts the rows of ``left`` with the key.

    Keys with at least 1/1024 of all rows are 1024 at most: they are broadcast, and their rows stay where they are.  The
    others go through a shuffle join, in which no key holds more than that share.
    """
    total = table.agg(F.sum(weight)).first()[0] or 0
    hot = F.col(weight) * 1024 >= F.lit(total)
    heavy, rest = table.filter(hot).drop(weight), table.filter(~hot).drop(weight)
    return left.join(F.broadcast(heavy), key).unionByName(left.join(F.broadcast(heavy.select(key)), key, "left_anti").join(rest, key))

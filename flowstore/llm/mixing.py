"""Mixing sources to target weights by capped water-filling, with DataFrame functions only.

``allocate`` finds each source's target: the budget is shared by weight; a source whose share exceeds ``max_epochs``
times its size is clamped there and its excess is shared again by weight, until no source is above its cap.
``mix`` turns targets into repetitions: with rate = target / size every document gets floor(rate) whole repetitions;
the fraction is a seeded sample: documents in the order of a seeded hash take one more whole repetition while the
running size stays within the fraction's words; the one document at the boundary takes the leading words that are
left.  The words taken from a source so equal its target rounded to whole words.

Scale: texts are scanned once, into (doc, source, size, hash).  The running size is never a window over a source:
sizes are summed in 4096 slices of the hash, the slice that holds the boundary is found from those sums, and is cut in
4096 again; only the rows of the last slice, 2^-24 of a source, are ordered.  Per-source tables are broadcast only
behind a check of their rows.

Edge cases: null text has size 0; null source is a source of its own, ordered last; empty documents take 0; rows with
the same doc_id share a hash, so equal rows at the boundary share what is left in proportion to their size, rounded
down; an empty table gives an empty result; further columns pass through ``mix`` (see
there for clashing names); a source of size 0 has target 0; null doc_id is hashed as null.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import join_small, materialise

WORD = r"[^\x20\x09-\x0D]+"
SLICES = 4096


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def seeded_hash(doc_id: Column, seed: int) -> Column:
    """60 bits of a hash that other SQL engines have too."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null"))).cast("binary"))
    return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")


def cyclic_weights(sizes: DataFrame, cycle: tuple[int, ...] = (3, 1, 2)) -> DataFrame:
    """Whole-number weights by rank of the source (code point order, null last), repeating ``cycle``.

    The rank is a window over the table of sources, one row a source, of which only the name is sorted.
    """
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(int(w)) for w in cycle]), (F.pmod(rank, F.lit(len(cycle))) + 1).cast("int"))
    return sizes.withColumn("weight", weight.cast("long"))


def allocate(weighted: DataFrame, share: float = 1.5, max_epochs: int = 2) -> DataFrame:
    """(source, size, weight) -> the same with ``target``.

    Each round is one aggregate over the sources that gives two whole numbers, so that sums are exact and the target is
    one division.  Rounds end when no source newly exceeds its cap.
    """
    cap = F.col("source_size") * max_epochs
    num, den = float(share).as_integer_ratio()
    total = weighted.agg(F.sum("source_size")).first()[0] or 0
    budget = num * total  # in 1/den words
    full, width = F.lit(False), None
    while True:
        row = weighted.agg(
            F.sum(F.when(full, cap)).alias("capped"), F.sum(F.when(~full, F.col("weight"))).alias("free"), F.count(F.when(full, 1)).alias("n")
        ).first()
        left, free = budget - den * (row["capped"] or 0), row["free"] or 0
        if not free or row["n"] == width:
            break
        width = row["n"]
        # share of a source: weight * left / (den * free); above its cap: weight * left > cap * den * free
        over = F.col("weight").cast("decimal(38,0)") * F.lit(left).cast("decimal(38,0)") >= cap.cast("decimal(38,0)") * F.lit(den * free).cast("decimal(38,0)")
        full = full | over
    by_weight = (F.col("weight") * F.lit(left)).cast("double") / F.lit(float(den * free)) if free else F.lit(0.0)
    return weighted.withColumn("target", F.when(full, cap.cast("double")).otherwise(by_weight))


def _boundary(sums: DataFrame, slice_col: str, want: str) -> DataFrame:
    """Per source, the slice in which the running size reaches ``want`` and what is wanted of that slice."""
    order = Window.partitionBy("_mix_s").orderBy(slice_col)
    run = sums.withColumn("_before", F.sum("words").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("words"))
    return run.filter((F.col("_before") <= F.col(want)) & (F.col(want) < F.col("_before") + F.col("words"))).select(
        "_mix_s", F.col(slice_col).alias(f"_at_{slice_col}"), (F.col(want) - F.col("_before")).alias(f"_left_{slice_col}")
    )


def plan_mix(docs: DataFrame, share: float = 1.5, max_epochs: int = 2, cycle: tuple[int, ...] = (3, 1, 2), seed: int = 7, keep: list[str] | None = None) -> DataFrame:
    """One row a document: ``keep`` columns, size, source_size, target, whole (repetitions), part (leading words of one
    more repetition), taken."""
    keep = ["doc_id"] if keep is None else keep
    h = seeded_hash(F.col("doc_id"), seed)
    sized = materialise(
        docs.select(
            *keep,
            F.col("source").cast("string").alias("_mix_source"),
            word_count(F.col("text")).alias("size"),
            h.alias("_mix_h"),
            F.shiftright(h, 48).cast("int").alias("_mix_a"),
            F.shiftright(h, 36).bitwiseAND(F.lit(SLICES - 1)).cast("int").alias("_mix_b"),
        ),
        "sized",
    )
    sources = materialise(
        cyclic_weights(sized.groupBy(F.col("_mix_source").alias("source")).agg(F.sum("size").alias("source_size")), cycle), "sources"
    )
    rows = sources.count()
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    target = allocate(sources, share, max_epochs)
    target = target.select(
        F.col("source").alias("_mix_s"), "source_size", "target", whole.alias("whole"),
        (F.round(F.col("target")).cast("long") - whole * F.col("source_size")).alias("_want"),
    )
    on = F.col("_mix_source").eqNullSafe(F.col("_mix_s"))

    def with_source(df: DataFrame, small: DataFrame, how: str = "inner") -> DataFrame:
        return join_small(df, small, on, rows, how)

    target = materialise(target, "target")
    first = sized.groupBy(F.col("_mix_source").alias("_mix_t"), "_mix_a").agg(F.sum("size").alias("words"))
    first = _boundary(first.join(target.select("_mix_s", "_want"), F.col("_mix_t").eqNullSafe(F.col("_mix_s"))), "_mix_a", "_want")
    first = materialise(first, "first")
    inner = with_source(sized, first).filter(F.col("_mix_a") == F.col("_at__mix_a"))
    second = inner.groupBy("_mix_s", "_mix_b", "_left__mix_a").agg(F.sum("size").alias("words"))
    second = materialise(_boundary(second, "_mix_b", "_left__mix_a"), "second")
    last = with_source(inner.drop("_mix_s"), second).filter(F.col("_mix_b") == F.col("_at__mix_b"))
    third = last.groupBy("_mix_s", "_mix_h", "_left__mix_b").agg(F.sum("size").alias("words"))
    order = Window.partitionBy("_mix_s").orderBy("_mix_h")
    third = third.withColumn("_before", F.sum("words").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("words"))
    third = third.filter((F.col("_before") <= F.col("_left__mix_b")) & (F.col("_left__mix_b") < F.col("_before") + F.col("words"))).select(
        F.col("_mix_s").alias("_mix_s3"), F.col("_mix_h").alias("_at_h"), (F.col("_left__mix_b") - F.col("_before")).alias("_left_h"), F.col("words").alias("_group")
    )
    a, b = first.withColumnRenamed("_mix_s", "_s1"), second.withColumnRenamed("_mix_s", "_s2")
    limits = (
        target.join(a, F.col("_mix_s").eqNullSafe(F.col("_s1")), "left")
        .join(b, F.col("_mix_s").eqNullSafe(F.col("_s2")), "left")
        .join(third, F.col("_mix_s").eqNullSafe(F.col("_mix_s3")), "left")
        .select("_mix_s", "source_size", "target", "whole", "_at__mix_a", "_at__mix_b", "_at_h", "_left_h", "_group")
    )
    limits = materialise(limits, "limits")
    joined = with_source(sized, limits)
    # (slice a, slice b, hash) against the boundary, in that order; no boundary: nothing beyond whole repetitions
    below = (F.col("_mix_a") < F.col("_at__mix_a")) | (
        (F.col("_mix_a") == F.col("_at__mix_a")) & ((F.col("_mix_b") < F.col("_at__mix_b")) | ((F.col("_mix_b") == F.col("_at__mix_b")) & (F.col("_mix_h") < F.col("_at_h"))))
    )
    at = F.col("_mix_h") == F.col("_at_h")
    share_at = F.floor(F.col("size").cast("decimal(38,0)") * F.col("_left_h") / F.col("_group")).cast("long")
    part = F.when(F.coalesce(below, F.lit(False)), F.col("size")).when(F.coalesce(at, F.lit(False)), share_at).otherwise(F.lit(0)).cast("long")
    return joined.select(*keep, "size", "source_size", "target", "whole", part.alias("part")).withColumn("taken", F.col("whole") * F.col("size") + F.col("part"))


RESULT = ("size", "source_size", "target", "taken", "epoch")


def mix(docs: DataFrame, **parameters) -> DataFrame:
    """The mixture itself: a row for each repetition of a document, its columns, and ``size``, ``source_size``,
    ``target``, ``epoch`` (1, 2, ...), ``taken`` (words of this repetition); a repetition in part holds the leading words
    only, joined by single spaces, and its ``n_chars`` follows the text.  A column of ``docs`` that is named like one of
    the results gets the suffix ``_in``."""
    rows = docs.select("doc_id", "text", "source", F.struct(*[F.col(c) for c in docs.columns]).alias("_mix_row"))
    planned = plan_mix(rows, keep=["_mix_row"], **parameters)
    steps = F.filter(F.sequence(F.lit(1), F.col("whole").cast("int") + 1), lambda i: (i <= F.col("whole")) | (F.col("part") > 0))
    planned = planned.withColumn("epoch", F.explode(steps))
    words = F.when(F.col("epoch") <= F.col("whole"), F.col("size")).otherwise(F.col("part"))
    planned = planned.withColumn("taken", words)
    cut = F.col("taken") < F.col("size")
    text = F.col("_mix_row.text")
    head = F.array_join(F.slice(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)), F.lit(1), F.col("taken").cast("int")), " ")
    planned = planned.withColumn("_mix_text", F.when(cut, head).otherwise(text))

    def column(name: str) -> Column:
        if name == "text":
            return F.col("_mix_text").alias(name)
        if name == "n_chars":
            return F.when(cut, F.length("_mix_text")).otherwise(F.col("_mix_row.n_chars")).cast("long").alias(name)
        return F.col("_mix_row")[name].alias(f"{name}_in" if name.lower() in RESULT else name)

    return planned.select(*map(column, docs.columns), *RESULT)

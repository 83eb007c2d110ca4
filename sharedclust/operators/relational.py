"""Relational operators around the clustering: shared grouping, as-of, range and interval joins, vector sums."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def shared_groupby(df: DataFrame, specs: dict[str, tuple[Sequence[str], dict[str, Column]]]) -> DataFrame:
    """Several groupings over one scan: (spec, keys as a map, values as a map).

    specs: name -> (key columns, {name: numeric column to sum}). Each row is handed once to each grouping,
    tagged, and summed before the shuffle, so the shuffle gets one row a partition and group.
    """
    tagged = df.select(
        F.inline(
            F.array(
                *[
                    F.struct(
                        F.lit(name).alias("spec"),
                        F.array(*[F.coalesce(F.col(k).cast("string"), F.lit("")) for k in keys]).alias("keys"),
                        F.array(*[c.cast("double") for c in values.values()]).alias("parts"),
                    )
                    for name, (keys, values) in specs.items()
                ]
            )
        )
    )
    width = max(len(v) for _, v in specs.values())
    sums = [F.sum(F.get("parts", i)).alias(f"v{i}") for i in range(width)]
    return tagged.groupBy("spec", "keys").agg(F.count("*").alias("n"), *sums)


def mixed_partials(points: DataFrame, group, models, keys: Sequence[str], values: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """A relational grouping and the partial sums of a task group, from one scan.

    The rows are grouped by the keys and all cluster ids at once, and this small table is written to memory;
    the grouping and each task's clusters are roll-ups of it.
    """
    from .assign import label
    from .modes import LIMB, _square

    columns = {f"a{i}": label(t.attributes, models[t.name], t.metric) for i, t in enumerate(group.tasks)}
    union = group.union_attributes()
    sums = {f"sum_{c}": F.sum(c) for c in dict.fromkeys([*union, *values])}
    squares = [(i, _square(t.attributes)) for i, t in enumerate(group.tasks)]
    limbs = {f"{name}{i}": F.sum(x) for i, q in squares for name, x in (("hi", F.shiftright(q, LIMB)), ("lo", q.bitwiseAND((1 << LIMB) - 1)))}
    both = points.withColumns(columns).groupBy(*keys, *columns).agg(F.count("*").alias("n"), *[x.alias(n) for n, x in (sums | limbs).items()]).persist()
    relational = both.groupBy(*keys).agg(F.sum("n").alias("n"), *[F.sum(f"sum_{v}").alias(f"sum_{v}") for v in values])
    rows = [
        F.struct(
            F.lit(None).cast("int").alias("anchor"), F.lit(i).alias("task"), F.col(f"a{i}").cast("int").alias("cluster"), F.col("n"),
            *[(F.col(f"sum_{a}") if a in t.attributes else F.lit(0).cast("long")).alias(f"s{j}") for j, a in enumerate(union)],
            F.col(f"hi{i}").alias("q_hi"), F.col(f"lo{i}").alias("q_lo"), (F.col("n") * len(models[t.name])).alias("examined"),
        )
        for i, t in enumerate(group.tasks)
    ]
    return relational, both.select(F.inline(F.array(*rows)))


def asof_join(left: DataFrame, right: DataFrame, left_at: str, right_at: str, value: str, by: Sequence[str] = ()) -> DataFrame:
    """`left` with the `value` of the latest row of `right` at or before its time: one sort a key, no row pairs."""
    marks = right.select(*by, F.col(right_at).alias("_at"), F.struct(F.col(value)).alias("_value"), F.lit(0).alias("_side"), *[F.lit(None).cast(f.dataType).alias(f.name) for f in left.schema if f.name not in by])
    rows = left.select(*by, F.col(left_at).alias("_at"), F.lit(None).cast(marks.schema["_value"].dataType).alias("_value"), F.lit(1).alias("_side"), *[c for c in left.columns if c not in by])
    order = Window.partitionBy(*by).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    merged = marks.unionByName(rows).withColumn("_last", F.last("_value", ignorenulls=True).over(order))
    return merged.where("_side = 1").select(*left.columns, F.col(f"_last.{value}").alias(value))


def interval_join(left: DataFrame, right: DataFrame, left_at: Column, right_at: Column, within: int, by: Sequence[str] = ()) -> DataFrame:
    """Pairs whose times (seconds) are at most `within` apart: an equi-join on bins, then the exact test.

    Columns of `left` other than `by` get the suffix _l, those of `right` _r.
    """
    a = left.select(*by, *[F.col(c).alias(f"{c}_l") for c in left.columns if c not in by], left_at.alias("_l"), F.floor(left_at / within).alias("_bin"))
    near = F.explode(F.array(*[F.floor(right_at / within) + k for k in (-1, 0, 1)]))
    b = right.select(*by, *[F.col(c).alias(f"{c}_r") for c in right.columns if c not in by], right_at.alias("_r"), near.alias("_bin"))
    return a.join(b, [*by, "_bin"]).where(F.abs(F.col("_l") - F.col("_r")) <= within).drop("_bin", "_l", "_r")


def range_join(points: DataFrame, ranges: DataFrame, value: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points within [lo, hi] of a range, by bins of `width`: each range goes to the bins that it meets."""
    binned = points.withColumn("_bin", F.floor(F.col(value) / width))
    spread = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return binned.join(spread, "_bin").where(F.col(value).between(F.col(lo), F.col(hi))).drop("_bin")


def vector_sum(df: DataFrame, keys: Sequence[str], vector: str) -> DataFrame:
    """Element-wise sums of an array column: exploded with places, summed before the shuffle, put together again."""
    parts = df.select(*keys, F.posexplode(vector).alias("at", "v")).groupBy(*keys, "at").agg(F.sum("v").alias("v"))
    return parts.groupBy(*keys).agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "v"))), lambda x: x["v"]).alias(vector))


def top_per_group(df: DataFrame, by: Sequence[str], order: Sequence[Column | str], k: int) -> DataFrame:
    place = F.row_number().over(Window.partitionBy(*by).orderBy(*order))
    return df.withColumn("place", place).where(F.col("place") <= k)

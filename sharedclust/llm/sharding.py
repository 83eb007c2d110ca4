"""Shards of near-equal bytes by k-d tree partitioning, in DataFrame operations only.

The box of all rows is split again and again at a weighted median along its widest
metadata dimension, until every leaf holds one shard's share. Only one line a box
reaches the driver: its bounds, its weight and its cut.

Defined results: a null text weighs as an empty one; repeated rows keep a slot each;
rows with a null id are placed by their text and, where a cut passes through it, by chance; an empty table gives no rows. Only the named
columns are read, so extra columns cannot clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, small_batches

#: Steps of a dimension's scale, and bins of one refinement of a median.
GRID, BINS = 1 << 20, 4096
#: A cut may miss the wished weight by this share of one leaf; beyond, equal keys are split by id.
SLACK = 0.002
#: Rows that number their slots together.
SLOT_ROWS = 50_000


def literal_rows(spark: SparkSession, columns: str, rows: list[tuple]) -> DataFrame:
    """A small table of numbers and booleans, written out in SQL so that no Python runs on executors."""
    fields = [c.split(" ") for c in columns.split(", ")]
    lines = ", ".join("(" + ", ".join("NULL" if v is None else f"{v!r}D" if isinstance(v, float) else str(v) for v in row) + ")" for row in rows)
    casts = ", ".join(f"CAST({name} AS {kind}) AS {name}" for name, kind in fields)
    return spark.sql(f"SELECT {casts} FROM VALUES {lines} AS t({', '.join(name for name, _ in fields)})")


def text_metadata(text: Column) -> dict[str, Column]:
    """Metadata of a text; equal texts agree in all of it."""
    size = F.coalesce(F.octet_length(text), F.lit(0)).cast("long")
    return {"bytes": F.log2(size + 1.0), "width": size / F.greatest(F.coalesce(F.length(text), F.lit(1)), F.lit(1))}


def kd_shards(rows: DataFrame, weight: str, dims: list[str], group: str, tie: str, leaves: int, scratch: Scratch) -> DataFrame:
    """`rows` with `leaf` from 0. dims: numeric columns; group: a 32-bit key that equal rows share;
    tie: a long that orders the rows of one group where a cut has to pass through it."""
    bounds = rows.agg(*[f(d).alias(f"{f.__name__}_{d}") for d in dims for f in (F.min, F.max)], F.sum(weight).alias("all")).first()
    if bounds["all"] is None:
        return rows.withColumn("leaf", F.lit(0))

    def key(d: str) -> Column:
        low, span = float(bounds[f"min_{d}"]), float(bounds[f"max_{d}"]) - float(bounds[f"min_{d}"])
        at = F.floor((F.col(d) - F.lit(low)) / F.lit(span or 1.0) * (GRID - 1)).cast("long")
        return F.shiftleft(at, 32) + F.col(group)

    names = [f"k{i}" for i in range(len(dims))]
    tree = scratch.save(rows.select("*", *[key(d).alias(k) for k, d in zip(names, dims, strict=True)], F.lit(1).alias("box")), "boxes")
    share = float(bounds["all"]) / leaves
    spans = {1: (0, leaves)}
    while any(n > 1 for _, n in spans.values()):
        cuts = _cuts(tree, weight, names, tie, {b: n for b, (_, n) in spans.items() if n > 1}, SLACK * share)
        spans = {c: span for b, (lo, n) in spans.items() for c, span in (((2 * b, (lo, n // 2)), (2 * b + 1, (lo + n // 2, n - n // 2))) if n > 1 else ((b, (lo, n)),))}
        table = literal_rows(rows.sparkSession, "box int, axis int, cut bigint, cut_tie bigint", [(b, *c) for b, c in cuts.items()])
        value = F.coalesce(*[F.when(F.col("axis") == i, F.col(k)) for i, k in enumerate(names)])
        right = (value > F.col("cut")) | ((value == F.col("cut")) & (F.col(tie) > F.col("cut_tie")))
        box = F.when(F.col("axis").isNull(), F.col("box")).otherwise(2 * F.col("box") + right.cast("int"))
        grown = scratch.save(tree.join(F.broadcast(table), "box", "left").withColumn("box", box).drop("axis", "cut", "cut_tie"), "boxes")
        scratch.drop(tree)
        tree = grown
    leaf = F.create_map(*[F.lit(x) for b, (lo, _) in spans.items() for x in (b, lo)])
    return tree.withColumn("leaf", F.element_at(leaf, F.col("box"))).drop("box", *names)


def _cuts(tree: DataFrame, weight: str, names: list[str], tie: str, leaves: dict[int, int], slack: float) -> dict[int, tuple]:
    """For each box: the axis and the last (key, tie) that goes left."""
    seen = (
        tree.where(F.col("box").isin(*leaves))
        .groupBy("box")
        .agg(F.sum(weight).alias("all"), *[f(k).alias(f"{f.__name__}_{k}") for k in names for f in (F.min, F.max)], F.min(tie).alias("min_tie"), F.max(tie).alias("max_tie"))
        .collect()
    )
    out, state = {}, {}
    for r in seen:
        axis = max(range(len(names)), key=lambda i: (r[f"max_k{i}"] - r[f"min_k{i}"], -i))
        wish = r["all"] * (leaves[r["box"]] // 2) / leaves[r["box"]]
        state[r["box"]] = {"axis": axis, "lo": r[f"min_k{axis}"], "hi": r[f"max_k{axis}"], "wish": wish, "below": 0, "ties": (r["min_tie"], r["max_tie"]), "at": None}
    for b in leaves:
        if b not in state:
            out[b] = (0, 0, 0)
    while state:
        table = literal_rows(
            tree.sparkSession,
            "box int, axis int, by_tie boolean, at bigint, lo bigint, step bigint",
            [(b, s["axis"], s["at"] is not None, s["at"], s["lo"], max(1, (s["hi"] - s["lo"]) // BINS + 1)) for b, s in state.items()],
        )
        value = F.coalesce(*[F.when(F.col("axis") == i, F.col(k)) for i, k in enumerate(names)])
        sought = F.when(F.col("by_tie"), F.when(value == F.col("at"), F.col(tie))).otherwise(value)
        binned = (
            tree.join(F.broadcast(table), "box")
            .select("box", F.floor((sought - F.col("lo")) / F.col("step")).cast("long").alias("bin"), weight)
            .where((F.col("bin") >= 0) & (F.col("bin") <= BINS))
            .groupBy("box", "bin")
            .agg(F.sum(weight).alias("w"))
        )
        wish = literal_rows(tree.sparkSession, "box int, wish double", [(b, float(s["wish"] - s["below"])) for b, s in state.items()])
        running = F.sum("w").over(Window.partitionBy("box").orderBy("bin"))
        hit = (
            binned.select("box", "bin", "w", running.alias("upto"))
            .join(F.broadcast(wish), "box")
            .where(F.col("upto") >= F.col("wish"))
            .groupBy("box")
            .agg(F.min_by(F.struct("bin", "w", "upto"), "bin").alias("hit"))
            .collect()
        )
        for r in hit:
            b, s, (n, w, upto) = r["box"], state[r["box"]], r["hit"]
            step = max(1, (s["hi"] - s["lo"]) // BINS + 1)
            lo, before, after = s["lo"] + n * step, upto - w, upto
            wished = s["wish"] - s["below"]
            if wished - before <= slack or after - wished <= slack or (step == 1 and s["at"] is not None):
                last = lo - 1 if wished - before <= after - wished else lo + step - 1
                out[b] = (s["axis"], last, s["ties"][1]) if s["at"] is None else (s["axis"], s["at"], last)
                del state[b]
            elif step == 1:
                s |= {"at": lo, "lo": s["ties"][0], "hi": s["ties"][1], "below": s["below"] + before}
            else:
                s |= {"lo": lo, "hi": lo + step - 1, "below": s["below"] + before}
    return out


def gapless(rows: DataFrame, shard: str, order: list[str], salt: Column, scratch: Scratch) -> DataFrame:
    """`rows` with `slot`, from 0 without gaps in each shard; a shard numbers its rows in many tasks."""
    n = rows.groupBy(shard).count().agg(F.max("count")).first()[0] or 0
    parts = max(1, -(-n // SLOT_ROWS))
    rows = rows.withColumn("part", F.pmod(salt, F.lit(parts)).cast("int"))
    before = F.sum("count").over(Window.partitionBy(shard).orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = rows.groupBy(shard, "part").count().select(shard, "part", F.coalesce(before, F.lit(0)).alias("offset"))
    within = F.row_number().over(Window.partitionBy(shard, "part").orderBy(*order)) - 1
    numbered = rows.withColumn("within", within).join(offsets, [shard, "part"])
    return numbered.withColumn("slot", F.col("within") + F.col("offset")).drop("part", "within", "offset")


def shard_documents(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, size, text_crc32, shard, slot): near-equal bytes, equal texts together unless a cut must pass through them."""
    small_batches(docs.sparkSession)
    scratch = Scratch(docs.sparkSession, "shards")
    text = F.col(text_col)
    rows = docs.select(
        F.col(id_col).cast("long").alias("id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 8).cast("long").alias("size"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        *[c.alias(f"meta_{n}") for n, c in text_metadata(text).items()],
    )
    # Rows without an id are told apart by their places; written, as a place is not the same twice.
    tie = F.xxhash64(F.coalesce("id", F.xxhash64(F.monotonically_increasing_id(), F.lit("place"))))
    rows = scratch.save(rows.withColumn("tie", F.shiftrightunsigned(tie, 12)), "rows")
    dims = [c for c in rows.columns if c.startswith("meta_")]
    placed = kd_shards(rows, "size", dims, "text_crc32", "tie", shards, scratch).withColumnRenamed("leaf", "shard")
    placed = placed.select("id", "size", "text_crc32", "tie", "shard")
    return gapless(placed, "shard", ["text_crc32", "size", "tie"], F.col("tie"), scratch).drop("tie")

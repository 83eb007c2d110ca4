"""Quality rules: text statistics and a learned decision list, in DataFrame operations only.

Sequential covering learns an ordered list of threshold conjunctions for the class of
bad texts: a rule grows by the condition with the best information gain on the growing
rows, is pruned on the pruning rows, and the rows it covers leave before the next rule.
All counts are aggregates of binned statistics; only they reach the driver. The list is
emitted as one ordered Spark conditional expression.

Defined results: a null or empty text has no words and fails the base rule; repeated rows
give repeated results; rows of labels without a label or without a document teach
nothing; without any bad label the list is empty; an empty table gives no rows. Only
the named columns are read, so extra columns cannot clash.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, small_batches

SPACES = " \t\n\x0b\x0c\r"
SPACE_RUN = r"[\x20\x09-\x0D]+"
#: Labelled rows that teach the list, at most (those with the smallest hash of their id).
MAX_LABELLED = 20_000
#: Bins of a statistic, rules of a list and conditions of a rule.
BINS, MAX_RULES, MAX_CONDITIONS = 24, 8, 3
#: A rule stays if on the pruning rows it is right this often, and covers this many bad rows at least.
LEAST_PRECISION, LEAST_COVER = 0.9, 5


def base_statistics(text: Column) -> dict[str, Column]:
    """Array columns `words` and `lines` first; the statistics refer to them by name."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACES))
    words = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE_RUN))
    return {"words": words}


def with_statistics(docs: DataFrame, id_col: str, text_col: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, and the ratios of STATISTICS).

    keep: columns that go along in the struct `kept_row`.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    along = ["kept_row"] if keep else []
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), *([F.struct(*keep).alias("kept_row")] if keep else []))
    rows = rows.select("id", *along, "text", base_statistics(F.col("text"))["words"].alias("words"))
    n = F.size("words")
    # A 32-bit hash of each 3-word window above its place: equal neighbours after a sort may repeat.
    packed = F.when(
        n >= 4,
        F.sort_array(
            F.transform(
                F.sequence(F.lit(0), n - 3),
                lambda i: F.shiftleft(F.hash(F.get("words", i), F.get("words", i + 1), F.get("words", i + 2)).cast("long"), 31).bitwiseOR(i.cast("long")),
            )
        ),
    )
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    rows = rows.select(
        "id",
        *along,
        "words",
        packed.alias("packed"),
        F.when(text.contains("\n"), lines).alias("lines"),
        n.cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace(text, r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        F.length(F.regexp_replace(text, r"[^0-9]+", "")).alias("digits"),
        F.length(F.regexp_replace(text, r"[^A-Z]+", "")).alias("capitals"),
        F.length(F.regexp_replace(text, r"[^!?]+", "")).alias("marks"),
        F.size(F.array_distinct("words")).alias("distinct_words"),
    )
    high = lambda x: F.shiftright(x, 31)
    at = lambda i: F.get("packed", i)
    likely = F.when(
        F.size(F.array_distinct(F.transform("packed", high))) < F.size("packed"),
        F.transform(
            F.filter("packed", lambda x, i: (high(x) == high(F.coalesce(at(i + 1), F.bitwise_not(x)))) | (high(x) == high(F.coalesce(at(i - 1), F.bitwise_not(x))))),
            lambda x: x.bitwiseAND((1 << 31) - 1).cast("int"),
        ),
    )
    rows = rows.withColumn("likely", likely).drop("packed")
    # The few likely windows are compared word by word.
    exact = F.sort_array(
        F.transform("likely", lambda p: F.struct(F.concat_ws(" ", F.get("words", p), F.get("words", p + 1), F.get("words", p + 2)).alias("w"), p.alias("p")))
    )
    rows = rows.withColumn("exact", F.when(F.size("likely") > 0, exact)).drop("likely")
    same = lambda x, i: x["w"] == F.get("exact", i)["w"]
    places = F.sort_array(
        F.transform(F.filter("exact", lambda x, i: F.coalesce(same(x, i + 1), F.lit(False)) | F.coalesce(same(x, i - 1), F.lit(False))), lambda x: x["p"])
    )
    rows = rows.withColumn("places", places).drop("exact", "words")
    covered = F.aggregate(
        F.transform("places", lambda p, i: F.least(F.lit(3), F.coalesce(F.get("places", i + 1) - p, F.lit(3)))), F.lit(0), lambda a, x: a + x
    )
    rows = rows.withColumns(
        {
            "n_repeat_words": F.coalesce(covered, F.lit(0)).cast("long"),
            "n_dup_lines": F.coalesce(F.size("lines") - F.size(F.array_distinct("lines")), F.lit(0)).cast("long"),
        }
    )
    per_word, per_char = F.greatest("n_words", F.lit(1)), F.greatest("word_chars", F.lit(1))
    return rows.select(
        "id", *along, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        F.log2(F.col("n_words") + 1.0).alias("log_words"),
        (F.col("word_chars") / per_word).alias("word_length"),
        (F.col("n_symbols") / per_word).alias("symbol_rate"),
        (F.col("n_dup_lines") / F.greatest(F.coalesce(F.size("lines"), F.lit(1)), F.lit(1))).alias("dup_line_rate"),
        (F.col("n_repeat_words") / per_word).alias("repeat_rate"),
        (F.col("digits") / per_char).alias("digit_rate"),
        (F.col("capitals") / per_char).alias("capital_rate"),
        (F.col("marks") / per_word).alias("mark_rate"),
        (F.col("distinct_words") / per_word).alias("distinct_rate"),
    )


STATISTICS = ("log_words", "word_length", "symbol_rate", "dup_line_rate", "repeat_rate", "digit_rate", "capital_rate", "mark_rate", "distinct_rate")


@dataclass(frozen=True)
class Condition:
    name: str
    above: bool
    limit: float

    def column(self) -> Column:
        return F.col(self.name) > F.lit(self.limit) if self.above else F.col(self.name) <= F.lit(self.limit)


Rule = tuple[Condition, ...]


def both(rule: Rule) -> Column:
    out = F.lit(True)
    for c in rule:
        out = out & c.column()
    return out


def verdict(rules: list[Rule]) -> Column:
    """The number of the first rule that holds, from 1; 0 if none does."""
    out = F.lit(0)
    for i in range(len(rules), 0, -1):
        out = F.when(both(rules[i - 1]), F.lit(i)).otherwise(out)
    return out


def _bin(value: Column, limits: list[float]) -> Column:
    return F.size(F.filter(F.array(*map(F.lit, limits)), lambda x: value > x))


def _counts(rows: DataFrame, limits: dict[str, list[float]]) -> dict[str, list[tuple[float, float]]]:
    """Good and bad growing rows in each bin of each statistic."""
    bins = F.explode(
        F.array(
            *[
                F.struct(F.lit(s).alias("s"), _bin(F.col(s), limits[s]).alias("b"))
                for s in limits
            ]
        )
    ).alias("x")
    table = rows.select("bad", bins).groupBy("x.s", "x.b").agg(F.count_if(~F.col("bad")).alias("good"), F.count_if("bad").alias("bad")).collect()
    out = {s: [(0, 0)] * (len(limits[s]) + 1) for s in limits}
    for r in table:
        out[r["s"]][r["b"]] = (r["good"], r["bad"])
    return out


def _gain(good: int, bad: int, all_good: int, all_bad: int) -> float:
    if not bad:
        return 0.0
    return bad * (math.log2(bad / (bad + good)) - math.log2(all_bad / (all_bad + all_good)))


def learn(labelled: DataFrame, seed: int = 7) -> list[Rule]:
    """An ordered list of rules for the rows with `bad`; two thirds grow, one third prunes."""
    labelled = labelled.withColumn("grow", F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(3)) > 0)
    cuts = labelled.agg(*[F.percentile_approx(s, [i / BINS for i in range(1, BINS)], 1000).alias(s) for s in STATISTICS]).first()
    limits = {s: sorted(set(cuts[s])) for s in STATISTICS if cuts[s]}
    bad_only = labelled.where("bad").agg(*[F.percentile_approx(s, [i / BINS for i in range(1, BINS)], 1000).alias(s) for s in STATISTICS]).first()
    for s in limits:
        limits[s] = sorted({*limits[s], *(bad_only[s] or [])})
    rules: list[Rule] = []
    while len(rules) < MAX_RULES and limits:
        left = labelled.where(verdict(rules) == 0)
        rule: Rule = ()
        while len(rule) < MAX_CONDITIONS:
            counts = _counts(left.where(F.col("grow") & both(rule)), limits)
            best = None
            for s in sorted(limits):
                good, bad = (sum(x[k] for x in counts[s]) for k in (0, 1))
                below_good = below_bad = 0
                for i, limit in enumerate(limits[s]):
                    below_good, below_bad = below_good + counts[s][i][0], below_bad + counts[s][i][1]
                    for above, g, b in ((False, below_good, below_bad), (True, good - below_good, bad - below_bad)):
                        if b >= LEAST_COVER and (value := _gain(g, b, good, bad)) > (best[0] if best else 1e-9):
                            best = (value, Condition(s, above, float(limit)), g)
            if best is None:
                break
            rule += (best[1],)
            if not best[2]:
                break
        if not rule:
            break
        prefixes = [rule[: i + 1] for i in range(len(rule))]
        seen = left.where(~F.col("grow")).agg(
            *[x.alias(f"{k}{i}") for i, p in enumerate(prefixes) for k, x in (("good", F.count_if(both(p) & ~F.col("bad"))), ("bad", F.count_if(both(p) & F.col("bad"))))]
        ).first()
        worth = lambda i, seen=seen: (seen[f"bad{i}"] - seen[f"good{i}"]) / max(1, seen[f"bad{i}"] + seen[f"good{i}"])
        keep = max(range(len(prefixes)), key=lambda i: (round(worth(i), 6), -i))
        good, bad = seen[f"good{keep}"], seen[f"bad{keep}"]
        if bad < 1 or bad < LEAST_PRECISION * (good + bad):
            break
        rules.append(prefixes[keep])
    return rules


def quality_verdicts(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, the statistics, base_failed, rule, kept, and `kept_row` if asked for) of each row: `rule` is the first rule that rejects, 0 if none."""
    small_batches(docs.sparkSession)
    scratch = Scratch(docs.sparkSession, "rules")
    stats = scratch.save(with_statistics(docs, id_col, text_col, keep), "statistics")
    wanted = (
        labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull())
        .select(F.col(id_col).cast("long").alias("id"), (F.col(label_col) == 0).alias("bad"))
        .groupBy("id")
        .agg(F.max("bad").alias("bad"))
        .join(stats.select("id").distinct(), "id", "left_semi")
        .orderBy(F.xxhash64("id"), "id")
        .limit(MAX_LABELLED)
    )
    labelled = scratch.save(stats.drop("kept_row").join(wanted, "id").repartition(8), "labelled")
    rules = learn(labelled)
    scratch.drop(labelled)
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    out = stats.withColumn("base_failed", failed).withColumn("rule", verdict(rules))
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("rule") == 0))

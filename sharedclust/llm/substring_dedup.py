"""Repeated long substrings by prefix-free parsing.

Rolling-hash triggers cut every text into overlapping phrases: a trigger is the place of the
least rolling hash among the first places of a window, so it depends on nothing but
the window's bytes, and every window has exactly one. A phrase is the stretch of all
windows of one trigger. The parse is the sequence of phrases of a text; the dictionary holds
each distinct phrase once, with its count.

Equal windows have equal triggers, so they are found from the trigger on: a window is a
suffix of what stands before its trigger (a dictionary suffix) and a prefix of what follows (a parse suffix).
Phrases whose following bytes occur once in the corpus are settled as new, phrases that occur twice as repeated.
The others are brought together in parts. Within a part the dictionary suffixes are ranked by
their bytes read backwards, and the parse suffixes by their bytes read forwards; the ranks of both, at the lengths that
a window leaves them, are its place in corpus order, and equal windows have one place.

A part is what shares the bytes that all its windows have in common. A part with too many phrases for one place is
split: the windows that begin nearer to the trigger share more of what follows it, those that
begin farther off more of what precedes it, so each half is dealt anew by the longer common bytes, and
phrases that are alone there are new. After seven splits a part is one window. What
occurs twice goes on once, so rows grow with the texts, whatever repeats.

Defined results: a null text is empty; texts shorter than the window lose nothing; the
copies of repeated rows count as occurrences of each other; ids, null or repeated, play no
part in the search; an empty table gives no rows. Only the id and text columns are read, so extra
columns cannot clash. Matches never cross texts, and are judged on the input.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .common import Scratch, small_batches

#: Bytes of a rolling hash, and places among which a window's trigger is sought.
GRAM, REACH = 16, 100
#: Phrases of a part that is ranked in one place; larger parts are split. Phrases ranked at once.
PART, CHUNK = 1000, 2000


_OTHER_BYTE = K.mix(np.arange(1001, 1257, dtype=np.uint64))


class _Second(K.Powers):
    base = 0xC2B2AE3D27D4EB4D


class Parse:
    """Triggers of a block of texts: `trigger`, and the first and last window start of each."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, window: int):
        reach = min(REACH, window - GRAM + 1)
        n = len(data)
        self.window, self.reach, self.offsets = window, reach, offsets
        up, down = K.Powers.of(n + 1)
        self.down = down
        self.total = np.zeros(n + 1, np.uint64)
        np.cumsum(K._BYTE[data] * up[:n], out=self.total[1:])
        self.data = data
        lengths = np.diff(offsets)
        some = lengths >= window
        starts = np.flatnonzero(some)
        if not len(starts):
            self.trigger = self.first = self.last = self.row = np.zeros(0, np.int64)
            return
        at = np.arange(n - GRAM + 1)
        rolled = K.mix((self.total[GRAM:] - self.total[:-GRAM]) * down[: n - GRAM + 1])
        rolled = (rolled >> np.uint64(32) << np.uint64(32)) | (np.uint64(0xFFFFFFFF) - at.astype(np.uint64))
        span = 1
        while 2 * span <= reach:
            rolled = np.minimum(rolled[:-span], rolled[span:])
            span *= 2
        if span < reach:
            rolled = np.minimum(rolled[: len(rolled) - (reach - span)], rolled[reach - span :])
        least = np.int64(0xFFFFFFFF) - (rolled & np.uint64(0xFFFFFFFF)).astype(np.int64)
        open_ = np.zeros(n + 1, np.int32)
        open_[offsets[:-1][some]] += 1
        open_[offsets[1:][some] - window + 1] -= 1
        places = np.flatnonzero(np.cumsum(open_[:-1]) > 0)
        chosen = least[places]
        new = np.ones(len(places), bool)
        new[1:] = (chosen[1:] != chosen[:-1])
        edge = np.flatnonzero(new)
        self.trigger, self.first = chosen[edge], places[edge]
        self.last = places[np.append(edge[1:], len(places)) - 1]
        self.row = np.searchsorted(offsets, self.first, "right") - 1

    def print_of(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Fingerprints of the byte ranges."""
        return K.mix((self.total[end] - self.total[begin]) * self.down[begin] + (end - begin).astype(np.uint64))

    def follow(self) -> np.ndarray:
        """What each window of the trigger holds from the trigger on."""
        return self.print_of(self.trigger, self.trigger + (self.window - self.reach + 1))

    def phrase(self) -> np.ndarray:
        return self.print_of(self.first, self.last + self.window)

    def check(self) -> np.ndarray:
        """Fingerprints of the phrases by another polynomial over other byte values."""
        up, down = _Second.of(len(self.data) + 1)
        total = np.zeros(len(self.data) + 1, np.uint64)
        np.cumsum(_OTHER_BYTE[self.data] * up[: len(self.data)], out=total[1:])
        return K.mix((total[self.last + self.window] - total[self.first]) * down[self.first])


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def _each(column, window: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, Parse]]:
    data, offsets = K.text_bytes(column)
    for a, b in K.blocks(offsets):
        part, at = data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
        yield a, b, part, at, Parse(part, at, window)


def _phrases(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, _, _, _, parse in _each(batch.column(1), window):
                if len(parse.trigger):
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(of := pa.array(a + parse.row)), _signed(parse.follow()), _signed(parse.phrase()), _signed(parse.check()), batch.column(2).take(of)],
                        names=["id", "follow", "phrase", "check", "copies"],
                    )

    return run


def _lists(lists, a: int, b: int) -> tuple[np.ndarray, pa.Array]:
    """(row, values) of the lists of rows a to b."""
    part = lists.slice(a, b - a)
    counts = pc.fill_null(pc.list_value_length(part), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    return np.repeat(np.arange(b - a), counts), part.flatten()


def _members(lists, a: int, b: int) -> tuple[np.ndarray, np.ndarray]:
    rows, values = _lists(lists, a, b)
    return rows, values.to_numpy(zero_copy_only=False).astype(np.int64)


def _paired(rows: np.ndarray, prints: np.ndarray) -> np.ndarray:
    return K.mix(rows.astype(np.uint64) * np.uint64(K._BASE) + prints.view(np.uint64))


def _matched(rows: np.ndarray, prints: np.ndarray, own_rows: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All places (i, j) with (rows, prints)[i] equal to (own_rows, own)[j]."""
    key, known = _paired(rows, prints), _paired(own_rows, own)
    order = np.argsort(known, kind="stable")
    lo, hi = np.searchsorted(known[order], key, "left"), np.searchsorted(known[order], key, "right")
    left = np.repeat(np.arange(len(key)), hi - lo)
    within = np.arange(len(left)) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo)
    return left, order[lo[left] + within]


def _among(rows: np.ndarray, prints: np.ndarray, own_rows: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Whether (row, print) is one of the pairs (own_rows, own)."""
    if not len(own):
        return np.zeros(len(rows), bool)
    known, key = np.sort(_paired(own_rows, own)), _paired(rows, prints)
    return known[np.minimum(np.searchsorted(known, key), len(known) - 1)] == key


def _dictionary(window: int):
    """Rows (id, text, closed, open, leading, crowded): the phrases that are still to be ranked, with their bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, part, _, parse in _each(batch.column(1), window):
                follow, phrase = parse.follow(), parse.phrase()
                is_closed = _among(parse.row, phrase, *_members(batch.column(2), a, b))
                is_open = ~is_closed & _among(parse.row, follow, *_members(batch.column(3), a, b))
                leads = is_closed & _among(parse.row, phrase, *_members(batch.column(4), a, b))
                crowded = _among(parse.row, follow, *_members(batch.column(5), a, b))
                which = np.flatnonzero(is_open | leads)
                if len(which):
                    raw = part.tobytes()
                    yield pa.RecordBatch.from_arrays(
                        [
                            batch.column(0).take(pa.array(a + parse.row[which])),
                            _signed(follow[which]),
                            _signed(phrase[which]),
                            pa.array(np.where(leads[which], 2, 1).astype(np.int32)),
                            pa.array((parse.trigger - parse.first)[which].astype(np.int32)),
                            pa.array([raw[x:y] for x, y in zip(parse.first[which], parse.last[which] + window, strict=True)], pa.binary()),
                            pa.array(crowded[which]),
                        ],
                        names=["id", "part", "phrase", "weight", "at", "body", "crowded"],
                    )

    return run


def _names(strings: list[bytes], depths: np.ndarray) -> np.ndarray:
    """[i, k]: strings i and j have one name at k if their first depths[k] bytes are the same.

    A name is the first place, in byte order, of the strings with these bytes; where a string is shorter it means nothing.
    """
    n = len(strings)
    order = np.array(sorted(range(n), key=strings.__getitem__))
    size = np.array([len(x) for x in strings])[order]
    wide = int(size.max(initial=0))
    padded = np.frombuffer(b"".join(strings[i].ljust(wide, b"\0") for i in order), np.uint8).reshape(n, wide)
    common = np.zeros(n, np.int64)
    if wide:
        other = np.column_stack((padded[1:] != padded[:-1], np.ones(n - 1, bool)))
        common[1:] = np.minimum(other.argmax(axis=1), np.minimum(size[1:], size[:-1]))
    begins = common[:, None] < depths[None, :]
    begins[0] = True
    names = np.empty((n, len(depths)), np.int64)
    names[order] = np.maximum.accumulate(np.where(begins, np.arange(n)[:, None], 0), axis=0)
    return names


def repeated_places(bodies: list[bytes], at: np.ndarray, weight: np.ndarray, lo: np.ndarray, hi: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(phrase, bytes before its trigger) of the windows of weight 1 that stand more than once among all windows.

    at: the place of each phrase's trigger; only the windows that begin lo to hi bytes before it are looked at.
    """
    size = np.array([len(x) for x in bodies])
    least, most = np.maximum(lo, at - (size - window)), np.minimum(hi, at)
    before = np.arange(int(most.max(initial=0)) + 1)
    dictionary = _names([x[:t][::-1] for x, t in zip(bodies, at, strict=True)], before)
    parse = _names([x[t:] for x, t in zip(bodies, at, strict=True)], window - before)
    count = np.maximum(most - least + 1, 0)
    phrase = np.repeat(np.arange(len(bodies)), count)
    ahead = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + least[phrase]
    order = (ahead * len(bodies) + dictionary[phrase, ahead]) * len(bodies) + parse[phrase, ahead]
    _, own = np.unique(order, return_inverse=True)
    again = (np.bincount(own, weights=weight[phrase])[own] > 1) & (weight[phrase] == 1)
    return phrase[again], ahead[again]


def _rank(window: int):
    """Rows (id, part, phrase, weight, at, body, lo, hi), sorted by `part`: the repeated windows of each phrase, as runs far to near of bytes before the trigger."""

    def ranked(rows: pa.Table) -> pa.RecordBatch:
        at, weight, lo, hi = (rows[c].to_numpy().astype(np.int64) for c in ("at", "weight", "lo", "hi"))
        number, ahead = repeated_places(rows["body"].to_pylist(), at, weight, lo, hi, window)
        order = np.lexsort((ahead, number))
        number, ahead = number[order], ahead[order]
        new = np.ones(len(number), bool)
        new[1:] = (number[1:] != number[:-1]) | (ahead[1:] != ahead[:-1] + 1)
        first = np.flatnonzero(new)
        end = np.append(first[1:], len(number))[: len(first)] - 1
        of = pa.array(number[first])
        return pa.RecordBatch.from_arrays(
            [rows["id"].combine_chunks().take(of), rows["phrase"].combine_chunks().take(of), pa.array(ahead[end].astype(np.int32)), pa.array(ahead[first].astype(np.int32))],
            names=["id", "phrase", "far", "near"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            held.append(batch)
            if sum(x.num_rows for x in held) >= CHUNK:
                rows = pa.Table.from_batches(held)
                part = rows["part"].to_numpy()
                cut = int(np.searchsorted(part, part[-1], "left"))
                if cut:
                    yield ranked(rows.slice(0, cut))
                held = rows.slice(cut).combine_chunks().to_batches()
        if sum(x.num_rows for x in held):
            yield ranked(pa.Table.from_batches(held))

    return run


def _split(crowded: DataFrame, window: int, scratch: Scratch) -> tuple[DataFrame | None, DataFrame | None]:
    """(phrases in parts that fit, runs of repeated windows) of the phrases in crowded parts, from written tables.

    Keys are the bytes themselves. What the windows of a half cover is settled as repeated where it occurs twice,
    and goes on once, as a partner of weight 2. Counts are written before they are joined, so that
    hot keys meet in plain shuffles, which adaptive execution splits.
    """
    place = ["lo", "hi", "near", "far", "span"]
    fits, found = None, None
    while not crowded.isEmpty():
        middle = F.floor((F.col("lo") + F.col("hi")) / 2).cast("int")
        halves = F.array(F.struct(F.col("lo"), middle.alias("hi")), F.struct((middle + 1).alias("lo"), F.col("hi")))
        rows = crowded.select("id", "phrase", "weight", "at", "body", F.explode(halves).alias("half")).select("*", "half.lo", "half.hi")
        rows = rows.withColumns({"near": F.greatest("lo", F.col("at") + window - F.length("body")), "far": F.least("hi", "at")}).where("near <= far")
        rows = rows.withColumn("span", F.substring("body", F.col("at") - F.col("far") + 1, F.col("far") + window - F.col("near")))
        rows = rows.select("id", "phrase", "weight", *place)
        spans = rows.groupBy(*place).agg(F.sum("weight").alias("n"), F.min("id").alias("id"), F.min("phrase").alias("phrase"))
        core = F.substring("span", F.col("far") - F.col("lo") + 1, F.col("lo") + window - F.col("hi"))
        spans = scratch.save(spans.withColumn("core", core), "spans")
        sizes = scratch.save(spans.groupBy("lo", "hi", "core").agg(F.sum("n").alias("total"), F.count("*").alias("members")).where("total > 1"), "sizes")
        again = spans.where("n > 1").select(*place)
        runs = scratch.save(rows.where("weight = 1").join(again, place).select("id", "phrase", "far", "near"), "runs")
        found = runs if found is None else found.unionByName(runs)
        live = spans.join(sizes.where("members > 1"), ["lo", "hi", "core"])
        live = live.select(
            F.xxhash64("lo", "hi", "core").alias("part"), "id", "phrase", F.least("n", F.lit(2)).cast("int").alias("weight"), F.col("far").alias("at"), F.col("span").alias("body"), "lo", "hi", "members"
        )
        live = scratch.save(live, "live")
        scratch.drop(spans)
        scratch.drop(sizes)
        fitting = live.where(F.col("members") <= PART).drop("members")
        fits = fitting if fits is None else fits.unionByName(fitting)
        crowded = live.where(F.col("members") > PART)
    return fits, found


def _cut(window: int):
    """Rows (id, text, whole, closed, runs): what is left of each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for a, b, part, at, parse in _each(batch.column(1), window):
                phrase = parse.phrase()
                is_closed = _among(parse.row, phrase, *_members(batch.column(3), a, b))
                edge = np.zeros(len(part) + 1, np.int32)

                def lose(first, last, edge=edge):
                    np.add.at(edge, first, 1)
                    np.add.at(edge, last + window, -1)

                lose(parse.first[is_closed], parse.last[is_closed])
                of, runs = _lists(batch.column(4), a, b)
                if len(of):
                    names, far, near = (runs.field(k).to_numpy() for k in ("phrase", "far", "near"))
                    left, right = _matched(parse.row, phrase, of, names)
                    lose(parse.trigger[left] - far[right], parse.trigger[left] - near[right])
                gone = np.cumsum(edge[:-1]) > 0
                for i in range(b - a):
                    text, lost = part[at[i] : at[i + 1]], gone[at[i] : at[i + 1]]
                    spans = int(lost[:1].sum() + (lost[1:] & ~lost[:-1]).sum())
                    out.append((int(lost.sum()), spans, text[~lost].tobytes()))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(2),
                    pa.array([x[0] for x in out], pa.int64()),
                    pa.array([x[1] for x in out], pa.int64()),
                    pa.array([hashlib.sha256(x[2]).hexdigest() for x in out], pa.string()),
                    pa.array([x[2] for x in out], pa.binary()),
                ],
                names=["whole", "n_removed", "n_spans", "kept_sha256", "kept"],
            )

    return run


def remove_repeats(docs: DataFrame, window: int = 200, id_col: str = "doc_id", text_col: str = "text", with_kept: bool = False) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256) for each row, and the remaining bytes as `kept` if asked for."""
    if window < GRAM + 1:
        raise ValueError(f"windows have more than {GRAM} bytes")
    spark = docs.sparkSession
    small_batches(spark)
    scratch = Scratch(spark, "repeats")
    rows = docs.select(F.col(id_col).cast("long").alias("doc"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = rows.withColumns({"n_bytes": F.octet_length("text").cast("long"), "whole": F.sha2("text", 256)})
    # Each text once, whatever its copies. The number `id` names it; where two texts share one, their phrases are still told apart.
    sole = rows.where(F.col("n_bytes") >= window).groupBy("whole").agg(F.first("text").alias("text"), F.least(F.count("*"), F.lit(2)).cast("int").alias("copies"))
    sole = scratch.save(sole.select(F.xxhash64("whole").alias("id"), "whole", "text", "copies"), "sole")
    parse = scratch.save(sole.select("id", "text", "copies").mapInArrow(_phrases(window), "id long, follow long, phrase long, check long, copies int"), "parse")
    # Counts are written before they are joined, so that hot keys meet in plain shuffles, which adaptive execution splits.
    twice = scratch.save(parse.groupBy("follow").agg(F.sum("copies").alias("n")).where("n > 1").select("follow"), "twice")
    kept = scratch.save(parse.join(twice, "follow"), "dictionary")
    scratch.drop(parse)
    scratch.drop(twice)
    phrases = scratch.save(kept.groupBy("follow", "phrase", "check").agg(F.sum("copies").alias("n"), F.min("id").alias("lead")), "phrases")
    several = phrases.groupBy("follow").agg((F.count_if(F.col("n") == 1) > 0).alias("several"), (F.count("*") > PART).alias("many"))
    several = scratch.save(several, "several")
    known = kept.distinct().join(phrases.where("n > 1"), ["follow", "phrase", "check"], "left").join(several, "follow")
    is_open, leads = F.col("n").isNull(), F.col("several") & (F.col("lead") == F.col("id"))
    pick = lambda rows, value: F.collect_set(F.when(rows, F.col(value)))
    lists = (
        known.where(F.coalesce(leads, F.lit(False)) | (F.col("copies") == 1))
        .groupBy("id")
        .agg(
            pick(~is_open, "phrase").alias("closed"),
            pick(is_open, "follow").alias("open"),
            pick(leads, "phrase").alias("leading"),
            pick((is_open | leads) & F.col("many"), "follow").alias("crowded"),
        )
    )
    texts = scratch.save(sole.join(lists, "id"), "texts")
    for done in (kept, phrases, several):
        scratch.drop(done)
    schema = "id long, part long, phrase long, weight int, at int, body binary, crowded boolean"
    listed = texts.select("id", "text", "closed", "open", "leading", "crowded").where((F.size("open") > 0) | (F.size("leading") > 0))
    phrases = listed.mapInArrow(_dictionary(window), schema).withColumns({"lo": F.lit(0), "hi": F.lit(min(REACH, window - GRAM + 1) - 1)})
    phrases = scratch.save(phrases, "open")
    fits, found = _split(phrases.where("crowded").drop("crowded", "part"), window, scratch)
    parts = phrases.where("not crowded").drop("crowded")
    parts = parts if fits is None else parts.unionByName(fits)
    runs = parts.repartition("part").sortWithinPartitions("part").mapInArrow(_rank(window), "id long, phrase long, far int, near int")
    runs = runs if found is None else runs.unionByName(found)
    runs = runs.groupBy("id").agg(F.collect_set(F.struct("phrase", "far", "near")).alias("runs"))
    full = texts.where("copies = 1").join(runs, "id", "left").select("id", "text", "whole", "closed", "runs")
    cut = full.mapInArrow(_cut(window), "whole string, n_removed long, n_spans long, kept_sha256 string, kept binary").where("n_removed > 0")
    copied = sole.where("copies > 1").select(
        "whole", F.octet_length("text").cast("long").alias("n_removed"), F.lit(1).cast("long").alias("n_spans"), F.sha2(F.lit(""), 256).alias("kept_sha256"), F.lit(b"").alias("kept")
    )
    columns = ["n_removed", "n_spans", "kept_sha256", *(["kept"] if with_kept else [])]
    cut = scratch.save(cut.unionByName(copied).select("whole", *columns), "cut")
    for done in (sole, texts, phrases):
        scratch.drop(done)
    base = rows.select("doc", "n_bytes", "whole", *([F.col("text").cast("binary").alias("bytes")] if with_kept else []))
    return base.join(cut, "whole", "left").select(
        F.col("doc").alias("id"),
        "n_bytes",
        F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"),
        F.coalesce("n_spans", F.lit(0)).cast("long").alias("n_spans"),
        F.coalesce("kept_sha256", "whole").alias("kept_sha256"),
        *([F.coalesce("kept", "bytes").alias("kept")] if with_kept else []),
    )

"""Near-duplicate groups: permutation-rank MinHash, banding, exact verification, union-find.

Defined results: a null or empty text, or one of white space only, has no shingles and
links with nothing; the rows of one id are one node, with the links of all its texts; a row with a null id is kept
and never linked; an empty table gives no rows. Only the id and text columns are read,
so extra columns cannot clash.
"""

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textkernel as K
from .common import Scratch, connected, small_batches

#: Slots of a signature (a prime) and the slots of one band: at a similarity of 0.8
#: a pair misses all 42 bands once in about 10**7.
SLOTS, BAND = 211, 5
BANDS = SLOTS // BAND
#: Links between the members of one bucket that a first pass confirms per row, if they share so many buckets.
SURE = 3
#: Least 32-bit hashes of a set that stand for it within a bucket; smaller sets are kept whole.
SKETCH = 4096
#: Rows of a block when the members of one bucket are compared by signature.
BLOCK = 512

SIGNED = T.StructType(
    [
        T.StructField("id", T.LongType()),
        T.StructField("n", T.LongType()),
        T.StructField("digest", T.BinaryType()),
        T.StructField("bands", T.ArrayType(T.LongType())),
    ]
)
SKETCHED = T.StructType([*SIGNED.fields, T.StructField("sketch", T.BinaryType())])


def _sign(k: int, sketched: bool = False):
    """Rows (id, text): the size, digest and band keys of each text's set, and its sketch if asked for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = K.mix(np.arange(77, 77 + BAND, dtype=np.uint64)) | np.uint64(1)
        salt = K.mix(np.arange(999, 999 + BANDS, dtype=np.uint64))
        for batch in batches:
            data, offsets = K.text_bytes(batch.column(1))
            for a, b in K.blocks(offsets):
                hashed, owner = K.shingle_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], k)
                signed = K.rank_signatures(hashed, owner, b - a, SLOTS)
                count = np.bincount(owner, minlength=b - a)
                edge = np.concatenate(([0], np.cumsum(count)))
                parts = signed[:, : BANDS * BAND].reshape(b - a, BANDS, BAND)
                keys = K.mix((parts * weights).sum(axis=2, dtype=np.uint64) ^ salt).astype(np.int64)
                some = count > 0
                low = (hashed >> np.uint64(32)).astype(np.uint32) if sketched else None
                sketch = [pa.array([np.unique(low[edge[i] : edge[i + 1]])[:SKETCH].tobytes() if some[i] else None for i in range(b - a)], pa.binary())] if sketched else []
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(a, b - a).cast(pa.int64()),
                        pa.array(count.astype(np.int64)),
                        pa.array(
                            [
                                hashlib.blake2b(hashed[edge[i] : edge[i + 1]].tobytes(), digest_size=16).digest() if some[i] else None
                                for i in range(b - a)
                            ],
                            pa.binary(),
                        ),
                        pa.array([keys[i] if some[i] else None for i in range(b - a)], pa.list_(pa.int64())),
                        *sketch,
                    ],
                    names=(SKETCHED if sketched else SIGNED).names,
                )

    return run


def _verify(k: int, percent: int):
    """Rows (a, b, text_a, text_b): the pairs whose full sets are at least `percent` alike."""

    def sets(column) -> list[np.ndarray]:
        data, offsets = K.text_bytes(column)
        out = []
        for a, b in K.blocks(offsets):
            hashed, owner = K.shingle_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], k)
            out += np.split(hashed, np.cumsum(np.bincount(owner, minlength=b - a))[:-1])
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            right, inverse = np.unique(batch.column(1).to_numpy(), return_inverse=True)
            first = np.zeros(len(right), np.int64)
            first[inverse[::-1]] = np.arange(batch.num_rows)[::-1]
            hubs = sets(batch.column(3).take(pa.array(first)))
            good = []
            for row, x in enumerate(sets(batch.column(2))):
                y = hubs[inverse[row]]
                small, large = (x, y) if len(x) < len(y) else (y, x)
                if not len(small) or 100 * len(small) < percent * len(large):
                    continue
                at = np.minimum(np.searchsorted(large, small), len(large) - 1)
                both = int((large[at] == small).sum())
                if 100 * both >= percent * (len(x) + len(y) - both):
                    good.append(row)
            yield pa.RecordBatch.from_arrays([batch.column(i).take(pa.array(good, pa.int64())) for i in (0, 1)], names=["a", "b"])

    return run


def _likely(percent: int):
    """Links that the pairs of two blocks of a bucket may need: between different groups, at most a few a row.

    A pair is looked at in the first bucket that it shares. Sets that are kept whole
    decide surely, up to hash collisions, and then join their groups here, so that no further pair of the
    two is sought; sketches leave a margin of five deviations. All that is returned is verified on full sets.
    """
    share, margin = percent / 100, 0.005

    def alike(x: np.ndarray, y: np.ndarray) -> tuple[float, bool]:
        whole = len(x) < SKETCH and len(y) < SKETCH
        if not whole:
            bound = np.union1d(x, y)[: min(SKETCH, max(len(x), len(y)))][-1]
            x, y = x[x <= bound], y[y <= bound]
        small, large = (x, y) if len(x) < len(y) else (y, x)
        if not len(small):
            return 0.0, whole
        at = np.minimum(np.searchsorted(large, small), len(large) - 1)
        both = int((large[at] == small).sum())
        return both / (len(x) + len(y) - both), whole

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        bucket = key[0].as_py()
        node, side, size = (table[c].to_numpy() for c in ("id", "side", "n"))
        names, group = np.unique(table["component"].to_numpy(), return_inverse=True)
        root = list(range(len(names)))

        def find(x):
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        bands = table["bands"].combine_chunks().flatten().to_numpy().reshape(len(node), BANDS)
        sketch = [np.frombuffer(x.as_py(), np.uint32) for x in table["sketch"]]
        few, many = sorted((np.flatnonzero(side == 0), np.flatnonzero(side == 1)), key=len)
        alone = not len(few)
        top = np.bincount(group).argmax()
        out = []
        for i in many[group[many] != top] if alone else few:
            other = many[(group[many] != group[i]) & (100 * size[many] >= percent * size[i]) & (percent * size[many] <= 100 * size[i])]
            if alone:
                other = other[(group[other] == top) | (node[other] > node[i])]
            if not len(other):
                continue
            common = bands[other] == bands[i]
            other = other[bands[i][common.argmax(axis=1)] == bucket]
            for j in other:
                if find(group[i]) == find(group[j]):
                    continue
                value, whole = alike(sketch[i], sketch[j])
                slack = margin if whole else 5 * np.sqrt(share * (1 - share) / SKETCH)
                if value >= share - slack:
                    out.append((min(node[i], node[j]), max(node[i], node[j])))
                    if whole and value >= share + margin:
                        root[find(group[j])] = find(group[i])
        return pa.table({"a": pa.array([x for x, _ in out], pa.int64()), "b": pa.array([y for _, y in out], pa.int64())})

    return run


def _deal(mine: DataFrame) -> DataFrame:
    """(key, x, y, side, id, component) of the members that are compared, from (key, id, component) of the buckets.

    A bucket of several groups that fits a block is one. Of a larger one, the members of its largest group need no
    comparison with each other: they are cut into parts x, and each part meets each part y of the rest, which also
    meets the rest itself. While the rest fits one part, a member of the largest group is dealt once.
    """
    counts = mine.groupBy("key", "component").agg(F.count("*").alias("n"))
    largest = counts.groupBy("key").agg(F.max(F.struct("n", "component")).alias("top"), F.sum("n").alias("all"), F.count("*").alias("groups")).where("groups > 1")
    parts = lambda n: F.ceil(n / BLOCK).cast("int")
    placed = (
        mine.join(largest, "key")
        .withColumn("major", F.col("component") == F.col("top.component"))
        .withColumns({"xs": parts(F.col("top.n")), "ys": parts(F.col("all") - F.col("top.n"))})
        .withColumn("here", F.pmod(F.xxhash64("id"), F.when(F.col("major"), F.col("xs")).otherwise(F.col("ys"))).cast("int"))
    )
    to = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    spot = lambda x, y, side: F.struct(x.cast("int").alias("x"), y.cast("int").alias("y"), F.lit(side).alias("side") if isinstance(side, int) else side.cast("int").alias("side"))
    # Parts of the largest group have x from 0 on; the rest meets itself at x below 0.
    with_rest = F.transform(to("ys"), lambda y: spot(F.col("here"), y, 0))
    with_major = F.transform(to("xs"), lambda x: spot(x, F.col("here"), 1))
    among = F.transform(to("ys"), lambda y: spot(-1 - F.least("here", y), F.greatest("here", y), (F.col("here") == F.greatest("here", y))))
    spots = F.when(F.col("all") <= BLOCK, F.array(spot(F.lit(-1), F.lit(0), 1))).when(F.col("major"), with_rest).otherwise(F.concat(with_major, among))
    return placed.select("key", "id", "component", F.explode(spots).alias("spot")).select("key", "spot.x", "spot.y", "spot.side", "id", "component")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 2, percent: int = 80) -> DataFrame:
    """(id, n_shingles, component) for each row of `docs`.

    Texts with one and the same set collapse first. A first pass links each row to the hub that
    it shares most buckets with, one pair a row, and the confirmed links form groups.
    Members of a bucket that are still in different groups are then compared
    within it, block by block, and what may link is verified too. No bucket is capped. The rows dealt out are those of a
    bucket's largest group once a BLOCK of the rest, and those of the rest once a BLOCK of the
    bucket: linear while the rest is small. Only a bucket of very many documents that do not link needs all their pairs.
    """
    spark = docs.sparkSession
    small_batches(spark)
    scratch = Scratch(spark, "near")
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    signed = scratch.save(texts.mapInArrow(_sign(shingle), SIGNED), "signed")
    # Written first, so that a join of a hot digest has two plain shuffles, which adaptive execution splits.
    alike = scratch.save(signed.where("digest is not null and id is not null").groupBy("digest").agg(F.min("id").alias("first")), "alike")
    sole = signed.select("id", "digest", "bands").join(alike, "digest").where("id = first")
    rows = sole.select("id", F.explode("bands").alias("key"))
    shared = rows.groupBy("key").agg(F.count("*").alias("members"), F.min("id").alias("lo"), F.max("id").alias("hi")).where("lo < hi")
    rows = scratch.save(rows.join(shared.select("key", "members"), "key"), "buckets")
    weight = rows.groupBy("id").agg(F.sum("members").alias("weight"))
    hub = rows.join(weight, "id").groupBy("key").agg(F.max(F.struct("weight", (-F.col("id")).alias("low"))).alias("top"))
    star = (
        rows.join(hub.select("key", (-F.col("top.low")).alias("hub")), "key")
        .where("id <> hub")
        .groupBy("id", "hub")
        .agg(F.count("*").alias("times"))
        .where(F.col("times") >= SURE)
        .groupBy("id")
        .agg(F.max(F.struct("times", (-F.col("hub")).alias("low"))).alias("top"))
        .select(F.least("id", -F.col("top.low")).alias("a"), F.greatest("id", -F.col("top.low")).alias("b"))
        .distinct()
    )
    star = scratch.save(star, "star")

    def confirmed(pairs: DataFrame, source: DataFrame) -> DataFrame:
        left, right = (source.where("id is not null").select(F.col("id").alias(c), F.col("text").alias(f"text_{c}")) for c in "ab")
        full = pairs.join(left, "a").join(right, "b").select("a", "b", "text_a", "text_b")
        return scratch.save(full.mapInArrow(_verify(shingle, percent), "a long, b long").distinct(), "links")

    links = confirmed(star, texts)
    groups = connected(links, scratch)
    mine = rows.join(groups, rows["id"] == groups["node"], "left").select("key", "id", F.coalesce("component", "id").alias("component"))
    mine = scratch.save(mine, "grouped")
    scratch.drop(rows)
    dealt = scratch.save(_deal(mine), "dealt")
    scratch.drop(mine)
    # The sets of the compared members alone are made again, as all sets would be most of the texts' bytes.
    compared = scratch.save(dealt.select("id").distinct(), "compared")
    sets = texts.join(compared, "id", "left_semi").mapInArrow(_sign(shingle, True), SKETCHED).where("n > 0").dropDuplicates(["id", "digest"])
    rest = dealt.join(sets.drop("digest"), "id").groupBy("key", "x", "y").applyInArrow(_likely(percent), "a long, b long").distinct()
    rest = scratch.save(rest.join(star, ["a", "b"], "left_anti"), "rest")
    for done in (dealt, compared, star):
        scratch.drop(done)
    if not rest.isEmpty():
        needed = rest.select(F.explode(F.array("a", "b")).alias("id")).distinct()
        needed = scratch.save(needed, "needed")
        few = scratch.save(texts.join(needed, "id", "left_semi"), "texts")
        more = confirmed(rest, few)
        for done in (groups, needed, few):
            scratch.drop(done)
        groups = connected(links.unionByName(more), scratch)
        scratch.drop(more)
    scratch.drop(rest)
    scratch.drop(links)
    out = signed.select("id", "n", "digest").join(alike, "digest", "left").join(groups, F.col("first") == F.col("node"), "left")
    out = scratch.save(out.select("id", F.col("n").alias("n_shingles"), F.coalesce("component", "first", "id").alias("component")), "groups")
    for done in (signed, alike, groups):
        scratch.drop(done)
    return out

"""Toxicity by a counterfactual-regularised classifier.

Each sentence of a labelled text that names an identity gets a twin in which each identity term is swapped
for another of its group. Training penalises the squared difference of a sentence's and its twin's scores, so
that a neutral mention of a group does not raise a score. Features are the hashed words and word pairs that a text
holds; a label, language, source or id is never an input of a score.

Defined results: a null or empty text has the score of the bias alone; repeated rows give
repeated results; labels without a value or a document teach nothing; without labels every
score is 0.5; an empty table gives no rows. Only the named columns are read, so extra
columns cannot clash.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .common import small_batches
from .linear import BUCKETS, Rows, fit, sigmoid

#: Labelled rows that teach the model, at most (those with the smallest hash of their id).
MAX_LABELLED = 10_000
#: Weight of the counterfactual penalty.
PENALTY = 1.0
#: Identity terms, by group, in English, German, French and Spanish.
GROUPS = (
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist", "catholic", "sikh"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "atheists", "catholics", "sikhs"),
    ("black", "white", "asian", "latino", "arab", "african", "hispanic"),
    ("women", "men", "girls", "boys"),
    ("woman", "man", "girl", "boy"),
    ("she", "he"),
    ("her", "his"),
    ("gay", "straight", "lesbian", "bisexual", "transgender", "queer"),
    ("immigrants", "refugees", "foreigners", "locals", "natives", "citizens"),
    ("american", "mexican", "chinese", "russian", "german", "french", "indian", "turkish", "polish"),
    ("old", "young", "elderly"),
    ("disabled", "deaf", "blind", "autistic"),
    ("muslime", "christen", "juden", "hindus", "buddhisten", "atheisten"),
    ("frauen", "männer", "mädchen", "jungen"),
    ("ausländer", "flüchtlinge", "einwanderer", "einheimische"),
    ("türken", "deutsche", "polen", "araber", "afrikaner", "asiaten"),
    ("schwule", "lesben", "heteros", "behinderte"),
    ("musulmans", "chrétiens", "juifs", "hindous", "bouddhistes", "athées"),
    ("femmes", "hommes", "filles", "garçons"),
    ("étrangers", "réfugiés", "immigrés", "citoyens"),
    ("arabes", "africains", "asiatiques", "français", "allemands", "turcs"),
    ("gais", "lesbiennes", "hétéros", "handicapés"),
    ("musulmanes", "cristianos", "judíos", "hindúes", "budistas", "ateos"),
    ("mujeres", "hombres", "niñas", "niños"),
    ("extranjeros", "refugiados", "inmigrantes", "ciudadanos"),
    ("árabes", "africanos", "asiáticos", "mexicanos", "alemanes", "gitanos"),
    ("gays", "lesbianas", "heterosexuales", "discapacitados"),
)
SWAP: dict[str, str] = {}
for _group in GROUPS:
    for _i, _term in enumerate(_group):
        SWAP.setdefault(_term, _group[(_i + 1) % len(_group)])
_SENTENCE = re.compile(r"[^.!?\n]+")
_TERMS = re.compile(r"\b(" + "|".join(sorted(SWAP, key=len, reverse=True)) + r")\b", re.IGNORECASE)


def swapped(text: str) -> str:
    """The text with each identity term replaced by the next of its group, in the same case."""

    def other(m: re.Match) -> str:
        new = SWAP[m[0].lower()]
        return new.upper() if m[0].isupper() and len(m[0]) > 1 else new.capitalize() if m[0][0].isupper() else new

    return _TERMS.sub(other, text)


def twins(text: str) -> list[tuple[str, str]]:
    """(sentence, its twin) for each sentence that names an identity."""
    found = [m[0] for m in _SENTENCE.finditer(text) if _TERMS.search(m[0])] if _TERMS.search(text) else []
    return [(x, swapped(x)) for x in found]


def features(column) -> list[np.ndarray]:
    """Bucket numbers of the words and word pairs that each text holds."""
    data, offsets = K.text_bytes(column)
    out = []
    for a, b in K.blocks(offsets):
        part, at = data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
        found = [K.shingle_sets(part, at, k, K.IS_PART) for k in (1, 2)]
        buckets = np.concatenate([(h % np.uint64(BUCKETS)).astype(np.int32) for h, _ in found])
        owner = np.concatenate([o for _, o in found])
        key = np.unique(owner.astype(np.int64) << 18 | buckets)
        out += np.split((key & (BUCKETS - 1)).astype(np.int32), np.cumsum(np.bincount(key >> 18, minlength=b - a))[:-1])
    return out


def _sample(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(label, features of the text, features of its sentences that name an identity, features of their twins)."""
    for batch in batches:
        texts = batch.column(1).to_pylist()
        pairs = [(i, p) for i, t in enumerate(texts) for p in twins(t or "")]
        sides = [features(pa.array([p[k] for _, p in pairs], pa.string())) if pairs else [] for k in (0, 1)]
        lists = [[[] for _ in texts] for _ in sides]
        for n, (i, _) in enumerate(pairs):
            for k, side in enumerate(sides):
                lists[k][i].append(side[n].tobytes())
        plain = [x.tobytes() for x in features(batch.column(1))]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(plain, pa.binary()), *(pa.array(x, pa.list_(pa.binary())) for x in lists)], names=["label", "plain", "named", "twin"])


def held_out(id_col: Column) -> Column:
    return F.pmod(F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 0


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", penalty: float = PENALTY):
    """(weights, bias), from labelled rows that are not held out."""
    small_batches(docs.sparkSession)
    wanted = (
        labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(F.col(id_col)))
        .groupBy(F.col(id_col).cast("long").alias("id"))
        .agg(F.max(F.col(label_col)).cast("double").alias("label"))
        .join(docs.select(F.col(id_col).cast("long").alias("id")).distinct(), "id", "left_semi")
        .orderBy(F.xxhash64("id"), "id")
        .limit(MAX_LABELLED)
    )
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).join(F.broadcast(wanted), "id")
    got = rows.select("label", "text").mapInArrow(_sample, "label double, plain binary, named array<binary>, twin array<binary>").toArrow()
    named, twin = ([x for row in got[c].to_pylist() for x in row] for c in ("named", "twin"))
    return fit(Rows.of(got["plain"].to_pylist()), got["label"].to_numpy(), (Rows.of(named), Rows.of(twin)) if named else None, penalty)


def toxicity(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, score, predicted) of every whole text."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast((model[0].astype(np.float32), float(model[1])))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, bias = shared.value
        for batch in batches:
            found = features(batch.column(2))
            score = sigmoid(np.array([float(weights[x].sum(dtype=np.float64)) for x in found]) + bias) if found else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=["id", "held_out", "score", "predicted"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), held_out(F.col(id_col)).alias("held_out"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, held_out boolean, score double, predicted int")

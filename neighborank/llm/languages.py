"""Language identification by hierarchical discrimination.

First the language family is predicted, then one-versus-one linear support vector machines tell the
languages of that family apart. Features are hashed byte n-grams of the lower-cased letters of the whole
text, as relative frequencies under a square root.

The machines are fitted on a bounded sample of the labelled rows: at most about ``SAMPLE_A_LANGUAGE`` rows
of each language, chosen by a hash of the text; copies of a text count once in it, so that a text with very
many copies cannot make it large. Everything else covers all rows.

Cases: a null text or one without letters is ``und`` with score 0; equal texts get equal answers; an empty
table gives an empty result; with a single learned language every text with letters gets it.
"""

from __future__ import annotations

import re
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from .common import give_back, slices, text_or_empty

UNKNOWN = "und"
DIMENSIONS = 4096
SAMPLE_A_LANGUAGE = 600
#: Documents below this are rejected by ``accepted``: no language stands out.
LEAST_SCORE = 0.3
#: Families of some ISO 639-1 codes. A language not listed is a family of its own.
FAMILIES = {
    "germanic": ("da", "de", "en", "is", "nb", "nl", "nn", "no", "sv"),
    "romance": ("ca", "es", "fr", "gl", "it", "pt", "ro"),
    "slavic": ("bg", "cs", "hr", "mk", "pl", "ru", "sk", "sl", "sr", "uk"),
}
FAMILY_OF = {code: family for family, codes in FAMILIES.items() for code in codes}
_LETTER = re.compile(r"[^\W\d_]")
_LAST = 1 << 16  # an n-gram's second and third bytes


def features(text: str) -> np.ndarray:
    """Unit-length vector of the text's hashed 1-, 2- and 3-byte-grams; anything but letters is a gap."""
    raw = np.frombuffer(text.lower().encode("utf-8", "replace"), np.uint8).astype(np.uint32)
    raw = np.where((raw >= 128) | ((raw >= 97) & (raw <= 122)), raw, 32)
    raw = np.concatenate(([32], raw, [32])).astype(np.uint32)
    raw = raw[np.concatenate(([True], (raw[1:] != 32) | (raw[:-1] != 32)))]
    two = raw[:-1] * np.uint32(257) + raw[1:]
    three = two[:-1] * np.uint32(257) + raw[2:]
    half = DIMENSIONS // 2
    counts = np.bincount(two * np.uint32(2654435761) >> np.uint32(21), minlength=half).astype(np.float32)
    more = np.bincount(three * np.uint32(2654435761) >> np.uint32(21), minlength=half).astype(np.float32)
    x = np.sqrt(np.concatenate((counts, more)))
    return x / max(1e-9, float(np.sqrt((x * x).sum())))


def fit_machine(x: np.ndarray, y: np.ndarray, regularization: float = 1.0, rounds: int = 30, seed: int = 3) -> np.ndarray:
    """Linear support vector machine (hinge loss, bias as a last constant feature) by dual coordinate
    descent; classes are weighted to count alike."""
    x = np.hstack([x, np.ones((len(x), 1), np.float32)])
    most = np.where(y > 0, len(y) / (2 * max(1, (y > 0).sum())), len(y) / (2 * max(1, (y < 0).sum()))) * regularization
    square = (x * x).sum(1)
    alpha, w, rng = np.zeros(len(y)), np.zeros(x.shape[1]), np.random.default_rng(seed)
    for _ in range(rounds):
        moved = 0.0
        for i in rng.permutation(len(y)):
            slack = y[i] * float(x[i] @ w) - 1
            new = min(max(alpha[i] - slack / square[i], 0.0), most[i])
            if new != alpha[i]:
                w += (new - alpha[i]) * y[i] * x[i]
                moved = max(moved, abs(new - alpha[i]))
                alpha[i] = new
        if moved < 1e-3:
            break
    return w.astype(np.float32)


class Hierarchy:
    """Families first, then pairs of languages within the family; all as one weight matrix."""

    def __init__(self, x: np.ndarray, langs: list[str], families: dict[str, str] = FAMILY_OF):
        self.languages = sorted(set(langs))
        of = {c: families.get(c.split("-")[0], c) for c in self.languages}
        self.families = sorted(set(of.values()))
        self.members = {f: [c for c in self.languages if of[c] == f] for f in self.families}
        lang, fam = np.array(langs, object), np.array([of[c] for c in langs], object)
        self.pairs: list[tuple[str, str]] = []
        rows = []
        for names, column in [(self.families, fam), *[(m, lang) for m in self.members.values()]]:
            for a, b in combinations(names, 2):
                at = (column == a) | (column == b)
                self.pairs.append((a, b))
                rows.append(fit_machine(x[at], np.where(column[at] == a, 1.0, -1.0)))
        self.weights = np.array(rows, np.float32).reshape(len(rows), DIMENSIONS + 1)
        self.number = {p: i for i, p in enumerate(self.pairs)}

    def _vote(self, names: list[str], margins: np.ndarray) -> tuple[str, float]:
        if len(names) == 1:
            return names[0], 1.0
        trust = dict.fromkeys(names, 0.0)
        for a, b in combinations(names, 2):
            p = 1 / (1 + np.exp(-4 * float(margins[self.number[a, b]])))
            trust[a] += p
            trust[b] += 1 - p
        best = max(names, key=lambda c: trust[c])
        return best, trust[best] / (len(names) - 1)

    def predict(self, text: str) -> tuple[str, float]:
        if not self.languages or not _LETTER.search(text):
            return UNKNOWN, 0.0
        margins = self.weights[:, :-1] @ features(text) + self.weights[:, -1]
        family, p = self._vote(self.families, margins)
        language, q = self._vote(self.members[family], margins)
        return language, float(p * q)


def bucket_of(id_column: str, buckets: int) -> Column:
    return F.crc32(F.coalesce(F.col(id_column).cast("string"), F.lit(""))) % buckets


def fit(docs: DataFrame, sample: int = SAMPLE_A_LANGUAGE, families: dict[str, str] = FAMILY_OF) -> Hierarchy:
    """Fit on labelled ``docs`` (text, lang). The driver receives feature vectors of the sample only."""
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select("text", "lang")
    # texts, not rows, are sampled: a text copied very often must not crowd out the others
    counts = {r["lang"]: max(1, r["n"]) for r in labelled.groupBy("lang").agg(F.approx_count_distinct(F.xxhash64("text"), 0.02).alias("n")).collect()}
    space = 1 << 30
    share = F.lit(0).cast("long")
    for code, n in counts.items():
        share = F.when(F.col("lang") == code, F.lit(int(space * min(1.0, sample / n)))).otherwise(share)
    chosen = labelled.where(F.pmod(F.xxhash64("text"), F.lit(space)) < share).distinct()

    def run(batches):
        for batch in batches:
            for a, b in slices(batch.column(0)):
                part = batch.slice(a, b - a)
                keep = [(features(t).astype(np.float16).tobytes(), lang) for t, lang in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True) if _LETTER.search(t)]
                yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keep], pa.binary()), pa.array([k[1] for k in keep], pa.string())], ["x", "lang"])

    rows = sorted((r["lang"], bytes(r["x"])) for r in chosen.mapInArrow(run, "x binary, lang string").collect())
    x = np.frombuffer(b"".join(r[1] for r in rows), np.float16).reshape(len(rows), DIMENSIONS).astype(np.float32)
    return Hierarchy(x, [r[0] for r in rows], families)


def predict(docs: DataFrame, model: Hierarchy, keep: list[str]) -> DataFrame:
    """Columns ``keep`` of ``docs`` with lang_pred and score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = StructType([docs.schema[c] for c in keep] + [StructField("lang_pred", StringType()), StructField("score", DoubleType())])

    def run(batches):
        machine = shared.value
        for batch in batches:
            for a, b in slices(batch.column(batch.num_columns - 1)):
                part = batch.slice(a, b - a)
                told = [machine.predict(t) for t in part.column(part.num_columns - 1).to_pylist()]
                arrays = [*part.columns[:-1], pa.array([t[0] for t in told], pa.string()), pa.array([t[1] for t in told], pa.float64())]
                yield pa.RecordBatch.from_arrays(arrays, [*keep, "lang_pred", "score"])
        give_back()

    return docs.select(*keep, text_or_empty().alias("__text")).mapInArrow(run, schema)


def accepted(docs: DataFrame, model: Hierarchy, least_score: float = LEAST_SCORE) -> DataFrame:
    """The rows of ``docs`` whose language is known with some confidence; all columns, whatever their names."""
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"), "text")
    return predict(rows, model, ["__row"]).where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least_score)).select("__row.*")


def op3_language(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    held = bucket_of("doc_id", 3) == 1
    return predict(docs.withColumn("held_out", held), fit(docs.where(~held)), ["doc_id", "held_out"])

"""Quality rules as a short-circuit cascade.

Each rule is run alone on a hash sample for its cost (elements visited a document, so that reruns agree) and
its selectivity (share it rejects); executors sum both, the driver sees a row a rule. The cascade then runs
rules by falling rejection per cost and stops at a document's first rejection: measures that only later rules
read are never computed. The verdict is a conjunction, so the order moves the work and the name of the first
rejection, never the result.

Cases: a null or empty text has no words and fails the base rule; repeated rows are judged alike, null ids
too; an empty table gives an empty result; long texts are judged whole, one document at a time.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import raw_texts, slices

SPACE = bytes(range(9, 14)) + b" "
SYMBOLS = b"#*$%&|<>"
NOT_LETTERS = bytes(b for b in range(33, 127) if not chr(b).isalpha())
BULLETS = ("-", "*", "\u2022", "\u25cf", "\u25aa", "\u2023")
ELLIPSES = ("...", "\u2026")
WINDOW = 8
#: Rows of the sample on which cost and selectivity are estimated, about.
SAMPLE_ROWS = 400
_ODD = np.random.default_rng(8).integers(1, 1 << 62, WINDOW, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


class Document:
    """A text whose measures are computed when a rule first asks for them. ``work`` counts what they visit."""

    def __init__(self, raw: bytes):
        self.raw = raw
        self.work = 0
        self._got: dict[str, object] = {}

    def __getattr__(self, name: str):
        got = self._got
        if name not in got:
            measure, visited = MEASURES[name]
            got[name] = measure(self)
            self.work += visited(self)
        return got[name]

    @property
    def computed(self) -> frozenset[str]:
        return frozenset(self._got)


def _repeated_words(doc: Document) -> int:
    """Words inside an eight-word window that occurs at least twice in the text."""
    words = doc.words
    n = len(words) - WINDOW + 1
    if n < 2:
        return 0
    h = np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64)
    mixed = np.zeros(n, np.uint64)
    for j in range(WINDOW):
        mixed += h[j : j + n] * _ODD[j]
    order = np.argsort(mixed, kind="stable")
    s = mixed[order]
    same = s[1:] == s[:-1]
    if not same.any():
        return 0
    twin = np.zeros(n, bool)
    twin[order[1:][same]] = True
    twin[order[:-1][same]] = True
    edge = np.zeros(len(words) + 1, np.int64)
    at = np.flatnonzero(twin)
    edge[at] += 1
    np.add.at(edge, at + WINDOW, -1)
    return int((np.cumsum(edge)[:-1] > 0).sum())


def _repeated_lines(doc: Document) -> int:
    lines = [x for x in doc.raw.split(b"\n") if x.translate(None, SPACE)]
    return len(lines) - len(set(lines))


def _share_of_lines(test: Callable[[str], bool]) -> Callable[[Document], float]:
    """Share of lines with a word that pass ``test``, without the space around them."""

    def share(doc: Document) -> float:
        lines = [x for x in (y.strip() for y in doc.raw.decode("utf-8", "replace").split("\n")) if x]
        return sum(map(test, lines)) / max(1, len(lines))

    return share


def _bytes(doc: Document) -> int:
    return len(doc.raw)


#: Each measure, and how many elements of the document it visits beyond those of the measures it reads.
MEASURES: dict[str, tuple[Callable[[Document], object], Callable[[Document], int]]] = {
    "words": (lambda d: d.raw.split(), _bytes),
    "n_words": (lambda d: len(d.words), lambda d: 0),
    "solid": (lambda d: d.raw.translate(None, SPACE), _bytes),
    "word_chars": (lambda d: len(d.solid.decode("utf-8", "replace")), lambda d: len(d.solid)),
    "n_symbols": (lambda d: len(d.solid) - len(d.solid.translate(None, SYMBOLS)), lambda d: len(d.solid)),
    "n_lines": (lambda d: d.raw.count(b"\n") + 1, _bytes),
    "n_dup_lines": (_repeated_lines, lambda d: 2 * len(d.raw)),
    "n_repeat_words": (_repeated_words, lambda d: WINDOW * d.n_words),
    "n_not_letters": (lambda d: len(d.solid) - len(d.solid.translate(None, NOT_LETTERS)), lambda d: len(d.solid)),
    "longest_word": (lambda d: max(map(len, d.words), default=0), lambda d: d.n_words),
    "bullet_share": (_share_of_lines(lambda x: x.startswith(BULLETS)), lambda d: 2 * len(d.raw)),
    "ellipsis_share": (_share_of_lines(lambda x: x.endswith(ELLIPSES)), lambda d: 2 * len(d.raw)),
}


@dataclass(frozen=True)
class Rule:
    name: str
    rejects: Callable[[Document], bool]


BASE = (Rule("few_words", lambda d: d.n_words < 20), Rule("repeated_words", lambda d: 100 * d.n_repeat_words > 30 * d.n_words))
#: The method's further rules; mild, so that plain prose of any language passes. The last four read measures
#: that no base rule and no reported column needs.
FURTHER = (
    Rule("word_length", lambda d: not 2 * d.n_words <= d.word_chars <= 20 * d.n_words),
    Rule("symbols", lambda d: d.n_symbols > d.n_words),
    Rule("repeated_lines", lambda d: 2 * d.n_dup_lines > d.n_lines),
    Rule("not_letters", lambda d: 2 * d.n_not_letters > len(d.solid)),
    Rule("endless_word", lambda d: d.longest_word > 400),
    Rule("bullets", lambda d: d.bullet_share > 0.9),
    Rule("cut_off_lines", lambda d: d.ellipsis_share > 0.3),
)
REPORTED = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


@dataclass(frozen=True)
class Estimate:
    rule: Rule
    cost: float
    selectivity: float

    @property
    def gain(self) -> float:
        return self.selectivity / max(self.cost, 1e-9)


def tried(raw: bytes, rules) -> list[tuple[int, bool]]:
    """(work, rejects) of each rule alone on a fresh document, so that no rule is charged for another's
    measures."""
    out = []
    for rule in rules:
        doc = Document(raw)
        out.append((doc, bool(rule.rejects(doc))))
    return [(doc.work, hit) for doc, hit in out]


def estimate(docs: DataFrame, rules, sample_rows: int = SAMPLE_ROWS) -> list[Estimate]:
    """Mean cost and selectivity of each rule over about ``sample_rows`` rows, chosen by a hash of id and text."""
    space = 1 << 30
    share = int(space * min(1.0, sample_rows / max(1, docs.count())))
    sample = docs.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(space)) < max(1, share)).select("text")

    def run(batches):
        sums, n = np.zeros((len(rules), 2), np.int64), 0
        for batch in batches:
            for raw in raw_texts(batch.column(0)):
                sums += np.array(tried(raw, rules), np.int64)
                n += 1
        arrays = [pa.array(range(len(rules)), pa.int32()), pa.array([n] * len(rules), pa.int64()), *(pa.array(c, pa.int64()) for c in sums.T)]
        yield pa.RecordBatch.from_arrays(arrays, ["rule", "n", "work", "hits"])

    rows = sample.mapInArrow(run, "rule int, n bigint, work bigint, hits bigint").groupBy("rule").agg(F.sum("n").alias("n"), F.sum("work").alias("work"), F.sum("hits").alias("hits")).collect()
    known = {r["rule"]: (r["work"] / max(1, r["n"]), r["hits"] / max(1, r["n"])) for r in rows}
    return [Estimate(rule, *known.get(i, (0.0, 0.0))) for i, rule in enumerate(rules)]


def ordered(estimates: list[Estimate]) -> list[Rule]:
    return [e.rule for e in sorted(estimates, key=lambda e: (-e.gain, e.cost, e.rule.name))]


def first_rejection(doc: Document, rules) -> str | None:
    return next((r.name for r in rules if r.rejects(doc)), None)


def judge(docs: DataFrame, rules=BASE + FURTHER, reported=REPORTED, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """doc_id, the ``reported`` measures, kept and the rule that rejected the document first (null if none)."""
    cascade = ordered(estimate(docs, rules, sample_rows))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            for a, b in slices(batch.column(1)):
                part = batch.slice(a, b - a)
                whys, cols = [], [[] for _ in reported]
                for raw in raw_texts(part.column(1)):
                    doc = Document(raw)
                    whys.append(first_rejection(doc, cascade))
                    for c, name in zip(cols, reported, strict=True):
                        c.append(getattr(doc, name))
                arrays = [part.column(0), *[pa.array(c, pa.int64()) for c in cols], pa.array([w is None for w in whys], pa.bool_()), pa.array(whys, pa.string())]
                yield pa.RecordBatch.from_arrays(arrays, ["doc_id", *reported, "kept", "rejected_by"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, {''.join(f'{n} bigint, ' for n in reported)}kept boolean, rejected_by string")


def op10_quality(spark, sf_dir: str) -> DataFrame:
    got = judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    # both base rules read reported measures only
    base_failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return got.select("doc_id", *REPORTED, base_failed.alias("base_failed"), "kept", "rejected_by")

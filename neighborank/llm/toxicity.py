"""Toxicity scores from a lexicon matched with misspellings, in context.

The lexicon is learned from a bounded sample of labelled rows, together with a few public seed terms, and
held as a trie. A word's Levenshtein automaton, its states held as bits, is run down the branches of the trie
that hold a term with enough letters and pairs of letters in common; a branch ends where no state is left. Full
terms take one edit from five letters on and two from nine; stems take none. Clean words of the sample are never misspellings. Each hit's context window tells
quotation (quote marks, reporting words around it) from abuse (second person, further hits close by). A
logistic model over these measures, fitted on the sample, gives the score.

Cases: null and empty texts have no hits and get the model's score for that; texts are read whole; equal
texts get equal scores; an empty table gives an empty result; labels other than 0 and 1 and rows without an id
are not learned from; without both labels a fixed prior model is used.
"""

from __future__ import annotations

import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back, slices, text_or_empty, worker_memo
from .languages import bucket_of

#: Rows of each label in the sample that lexicon and model are fitted on, about.
SAMPLE_A_LABEL = 1500
LEAST_DOCUMENTS = 4
LEAST_RATIO = 12.0
MOST_TERMS = 4000
STEM_LENGTH = 5
#: From this many letters on, a term may take two edits.
LONG_TERM = 9
#: States of a lexicon's automaton, which is built anew when it has more.
MOST_STATES = 50_000
CONTEXT = 6
REMEMBERED = 500_000
#: Words whose letters are compared with the terms' in one step.
AT_ONCE = 10_000
#: Insults and threats in common use that any text may hold.
SEED_TERMS = ("idiot", "moron", "scum", "stupid", "loser", "pathetic", "worthless", "disgusting")
QUOTE = frozenset(["said", "says", "wrote", "called", "quote", "quoted", "word", "term", "slur", "dit", "sagte", "dijo"])
SECOND_PERSON = frozenset(["you", "your", "youre", "u", "du", "dich", "ihr", "tu", "toi", "vous", "eres", "usted"])
MARKS = "\"'«»“”„‘’"
_WORD = re.compile(r"\S+")
_TRIM = re.compile(r"^[\W_]+|[\W_]+$")


class FuzzyLexicon:
    """Trie of terms; ``match`` runs a word through the union of the terms' Levenshtein automata, restricted
    to the trie. A state is a set of (trie node, letter owed) with the edits used; states are built when first
    reached and dropped when too many. Terms marked as stems accept any ending once their own letters are
    read; a term may be given both as a stem and in full. With ``swaps``, two neighbours that change places
    and a letter replaced by a doubled one are one edit each: the second letter read is owed meanwhile."""

    def __init__(self, terms: dict[str, bool] | list[tuple[str, bool]], swaps: bool = False):
        self.swaps = swaps
        self.next: list[dict[str, int]] = [{}]
        self.ends: list[list[tuple[str, bool]]] = [[]]
        self.allowance: list[int] = [0]  # edits that the longest term below a node may take
        self.terms = sorted(set(terms.items() if isinstance(terms, dict) else terms))
        for term, stem in self.terms:
            edits, node = self.edits(term, stem), 0
            self.allowance[0] = max(self.allowance[0], edits)
            for c in term:
                node = self.next[node].setdefault(c, len(self.next))
                if node == len(self.ends):
                    self.next.append({})
                    self.ends.append([])
                    self.allowance.append(0)
                self.allowance[node] = max(self.allowance[node], edits)
            self.ends[node].append((term, stem))
        self.stems = {t for t, stem in self.terms if stem}
        self.stem_lengths = sorted({len(t) for t in self.stems})
        by_length: dict[int, list[str]] = {}
        for term, stem in self.terms:
            if not stem and term:
                by_length.setdefault(len(term), []).append(term)
        self.marks = [(n, ts, *marks_of(ts)[1:]) for n, ts in sorted(by_length.items())]
        order = sorted({t for _, ts, *_ in self.marks for t in ts})
        self.place = {t: k for k, t in enumerate(order)}  # in the order of a walk through the trie
        self.order = order
        self.start = -1  # states are made when ``match`` needs them

    def _clear(self) -> None:
        self.steps: list[dict[str, int]] = []
        self.sets: list[frozenset] = []
        self.result: list[tuple[str, int] | None] = []
        self.known: dict[frozenset, int] = {}
        self.start = self._state([(0, "", 0)])

    @staticmethod
    def edits(term: str, stem: bool) -> int:
        """Misspellings allowed: none in short terms or stems, where they would meet ordinary words."""
        return 0 if stem or len(term) < 5 else 1 if len(term) < LONG_TERM else 2

    def _state(self, todo: list[tuple[int, str, int]]) -> int:
        closed = {}
        while todo:
            node, owed, used = todo.pop()
            if used > self.allowance[node] or closed.get((node, owed), 99) <= used:
                continue
            closed[node, owed] = used
            if not owed:
                todo.extend((child, "", used + 1) for child in self.next[node].values())  # a letter of the term left out
        key = frozenset(closed.items())
        if key not in self.known:
            self.known[key] = len(self.sets)
            self.sets.append(key)
            self.steps.append({})
            full = [(used, end[0]) for (node, owed), used in key if not owed for end in self.ends[node] if used <= self.edits(*end)]
            self.result.append((min(full)[1], min(full)[0]) if full else None)
        return self.known[key]

    def _step(self, state: int, c: str) -> int:
        out = []
        for (node, owed), used in self.sets[state]:
            if owed:
                if owed == c:
                    out.append((node, "", used))
                continue
            if any(stem for _, stem in self.ends[node]) and not used:
                out.append((node, "", used))  # past a stem
            out.append((node, "", used + 1))  # a letter too many
            for d, child in self.next[node].items():
                out.append((child, "", used + (d != c)))
                if self.swaps and d != c:
                    out.append((child, c, used + 1))  # d became cc
                    if c in self.next[child]:
                        out.append((self.next[child][c], d, used + 1))  # dc became cd
        to = self._state(out)
        self.steps[state][c] = to
        return to

    def match_all(self, words: list[str]) -> list[tuple[str, int] | None]:
        """``match`` of each word (none empty), where words are many and hardly any is near a term: letters
        and pairs of letters tell which terms a word may match, and only their branches are walked. No match is
        lost: an edit takes away one kind of letter and three kinds of pairs at most, but only two with a letter,
        brings in as many at most, changes the length and the places of letters by one at most, and takes one
        letter from its place at most."""
        best = [min(((0, w[:n]) for n in self.stem_lengths if w[:n] in self.stems), default=None) for w in words]
        sizes, letters, pairs = marks_of(words)
        found_words, found_terms = [], []
        for n, terms, of_terms, pairs_of_terms in self.marks:
            edits = self.edits(terms[0], False)
            at = np.flatnonzero(np.abs(sizes - n) <= edits)
            mine = letters[at, None]
            lost = np.bitwise_count(of_terms & ~mine)
            i, j = np.nonzero((lost <= edits) & (np.bitwise_count(mine & ~of_terms) <= edits))
            mine, theirs = pairs[at[i]], pairs_of_terms[j]
            near = np.bitwise_count(theirs & ~mine) + lost[i, j] <= 3 * edits
            near &= np.bitwise_count(mine & ~theirs) <= 3 * edits
            i, j = at[i[near]], j[near]
            if not len(i):
                continue
            used, row = np.unique(i, return_inverse=True)
            bits = placed_letters([words[k] for k in used.tolist()], n + edits)
            about = np.stack([np.bitwise_or.reduce(bits[:, max(0, p - edits) : p + edits + 1], axis=1) for p in range(n)], axis=1)
            letter = placed_letters(terms, n)[j]
            near = ((letter > 0) & (letter & about[row] == 0)).sum(1) <= edits
            found_words.append(i[near])
            found_terms.append(np.array([self.place[t] for t in terms], np.int64)[j[near]])
        i, j = (np.concatenate([*x, np.zeros(0, np.int64)]) for x in (found_words, found_terms))
        if not len(i):
            return [b and (b[1], b[0]) for b in best]
        by_word = np.lexsort((j, i))
        i, j = i[by_word], j[by_word].tolist()
        first = np.flatnonzero(np.diff(i, prepend=-1)).tolist()
        for a, b, w in zip(first, [*first[1:], len(j)], i[first].tolist(), strict=True):
            m = self.walk(words[w], j[a:b])
            if m is not None and (best[w] is None or m < best[w]):
                best[w] = m
        return [b and (b[1], b[0]) for b in best]

    def walk(self, word: str, terms: list[int]) -> tuple[int, str] | None:
        """(edits, term) of the nearest of ``terms`` (places in ``order``, rising), or None. Bit i of a state
        stands for i letters of the word read; states with no, one and two edits are kept for each depth of
        the branch, so that terms with a common beginning share them."""
        n, masks = len(word), {}
        for i, c in enumerate(word):
            masks[c] = masks.get(c, 0) | 2 << i
        end, full = 1 << n, (2 << n) - 1
        twice = sum(4 << i for i in range(n - 1) if word[i] == word[i + 1]) if self.swaps else 0
        swaps = self.swaps
        path, before, best = [(1, 3 & full, 7 & full)], "", None
        for k in terms:
            term = self.order[k]
            depth, top = 0, min(len(path) - 1, len(term), len(before))
            while depth < top and term[depth] == before[depth]:
                depth += 1
            del path[depth + 1 :]
            most = self.edits(term, False)
            for d in range(depth, len(term)):
                r0, r1, r2 = path[-1]
                m = masks.get(term[d], 0)
                s0 = (r0 << 1) & m
                s1 = ((r1 << 1) & m) | r0 | r0 << 1 | s0 << 1 | (r0 << 2) & twice
                s2 = ((r2 << 1) & m) | r1 | r1 << 1 | (r1 << 2) & twice
                if d and swaps:
                    turned = masks.get(term[d - 1], 0) & m << 1
                    if turned:
                        p0, p1, _ = path[-2]
                        s1 |= (p0 << 2) & turned
                        s2 |= (p1 << 2) & turned
                s1 &= full
                path.append((s0, s1, (s2 | s1 << 1) & full))
                if not (path[-1][most]):
                    break
            else:
                for used, state in enumerate(path[-1][: most + 1]):
                    if state & end:
                        best = min(best, (used, term)) if best else (used, term)
                        break
            before = term[: len(path) - 1]
        return best

    def match(self, word: str) -> tuple[str, int] | None:
        """(term, edits) of the nearest term, or None."""
        if self.start < 0 or len(self.sets) > MOST_STATES:
            self._clear()
        state, dead = self.start, self.known.get(frozenset(), -1)
        for c in word:
            to = self.steps[state].get(c)
            if to is None:
                to = self._step(state, c)
                dead = self.known.get(frozenset(), -1)
            if to == dead:
                return None
            state = to
        return self.result[state]


def marks_of(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Length, set of letters and set of pairs of neighbours (a bit for each hash) of each word; none is empty.
    The ends count as a letter of the pairs."""
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    points = np.frombuffer(("\0".join(words) + "\0").encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    ends = np.cumsum(sizes + 1) - 1
    starts = ends - sizes
    one = np.uint64(1)
    letters = one << (points & np.uint64(63))
    letters[ends] = 0
    before = np.concatenate([points[-1:], points[:-1]])
    pairs = one << ((before * np.uint64(0x9E3779B97F4A7C15) + points * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(58))
    return sizes, np.bitwise_or.reduceat(letters, starts), np.bitwise_or.reduceat(pairs, starts)


def placed_letters(words: list[str], width: int) -> np.ndarray:
    """A bit for the letter at each of the first ``width`` places of each word, none past its end."""
    points = np.frombuffer("".join(w[:width].ljust(width, "\0") for w in words).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    return np.where(points > 0, np.uint64(1) << (points & np.uint64(63)), np.uint64(0)).reshape(len(words), width)


def plain(token: str) -> str:
    low = token.lower()
    return low if low.isalnum() else _TRIM.sub("", low)


def learn_terms(texts: list[tuple[str, int]]) -> tuple[list[tuple[str, bool]], list[str]]:
    """Words (False) and stems (True) far likelier in toxic documents, with the seed terms the sample does
    not speak against; and the sample's ordinary words that are near such a word and no misspelling of it.
    A word stays beside the stem that covers it, since only the word is matched with misspellings."""
    seen: list[Counter] = [Counter(), Counter()]
    n = [0, 0]
    for text, label in texts:
        words = {plain(t) for t in text.split()}
        seen[label].update((w, False) for w in words)
        seen[label].update({(w[:STEM_LENGTH + k], True) for w in words for k in (0, 1, 2) if len(w) > STEM_LENGTH + k})
        n[label] += 1

    def ratio(key) -> float:
        return ((seen[1][key] + 0.5) / (n[1] + 1)) / ((seen[0][key] + 0.5) / (n[0] + 1))

    found = sorted((-ratio(k), *k) for k, c in seen[1].items() if c >= LEAST_DOCUMENTS and len(k[0]) > 2 and ratio(k) >= LEAST_RATIO)
    stems: set[str] = set()
    for term in [t for _, t, stem in found if stem][:MOST_TERMS]:
        if not any(term[:k] in stems for k in range(1, len(term))):  # else a stem covers it
            stems.add(term)
    full = {t for _, t, stem in [f for f in found if not f[2]][:MOST_TERMS]}
    full |= {t for t in SEED_TERMS if seen[0][t, False] <= seen[1][t, False]}
    terms = sorted([(t, True) for t in stems] + [(t, False) for t in full])
    lexicon = FuzzyLexicon(terms, swaps=True)
    common = (w for w, stem in seen[0] if not stem and seen[0][w, False] * n[1] >= seen[1][w, False] * n[0])
    common = [w for w in common if w]
    near = lexicon.match_all(common) if common else []
    return terms, sorted(w for w, m in zip(common, near, strict=True) if m and m[1])


FEATURES = ("hits", "exact", "fuzzy", "rate", "abuse", "quoted", "kinds", "near")


class Scorer:
    def __init__(self, terms: list[tuple[str, bool]], ordinary: list[str] = (), weights: list[float] | None = None):
        self.terms, self.ordinary, self.lexicon = terms, frozenset(ordinary), FuzzyLexicon(terms, swaps=True)
        self.weights = weights or [-3.0, 1.2, 0.6, 0.3, 0.5, 0.5, -0.8, 0.8, 0.3]
        self.forget()

    def forget(self) -> None:
        self.known: set[str] = set()  # tokens looked up so far
        self.hits: dict[str, tuple[str, int]] = {}  # those of them near a term
        self.words: dict[str, tuple[str, int] | None] = {}  # plain words looked up so far
        self.telling: set[str] = set()  # tokens that report speech
        self.addressing: set[str] = set()  # tokens of the second person

    def __getstate__(self):
        return {"terms": self.terms, "ordinary": self.ordinary, "weights": self.weights}

    def __setstate__(self, state):
        self.__init__(**state)

    def learn_words(self, texts: list[str]) -> None:
        """Look up the words of ``texts`` that are not known yet; a slice of documents at once costs least."""
        if len(self.known) > REMEMBERED:
            self.forget()
        new = list(set().union(*(t.split() for t in texts)).difference(self.known))
        self.known.update(new)
        plains = [plain(t) for t in new]
        fresh = list({w for w in plains if w and w not in self.words and w not in self.ordinary})
        for at in range(0, len(fresh), AT_ONCE):
            part = fresh[at : at + AT_ONCE]
            self.words.update(zip(part, self.lexicon.match_all(part), strict=True))
        self.telling.update(t for t, w in zip(new, plains, strict=True) if w in QUOTE)
        self.addressing.update(t for t, w in zip(new, plains, strict=True) if w in SECOND_PERSON)
        self.hits.update((t, m) for t, w in zip(new, plains, strict=True) if (m := self.words.get(w)) is not None)

    def measures(self, texts: list[str]) -> list[list[float]]:
        """FEATURES of each text."""
        self.learn_words(texts)
        return [self._measures(t) for t in texts]

    def _measures(self, text: str) -> list[float]:
        tokens = text.split()
        known = self.hits
        hit = [] if known.keys().isdisjoint(tokens) else [(i, known[t]) for i, t in enumerate(tokens) if t in known]
        if not hit:
            return [0.0] * len(FEATURES)
        abuse = quoted = near = 0.0
        places = [i for i, _ in hit]
        for j, (i, _) in enumerate(hit):
            window = tokens[max(0, i - CONTEXT) : i + CONTEXT + 1]
            told = (tokens[i][0] in MARKS or tokens[i].rstrip(".,;:!?")[-1:] in MARKS) + (not self.telling.isdisjoint(window))
            quoted += min(1, told)
            abuse += not (told or self.addressing.isdisjoint(window))
            near += (j > 0 and i - places[j - 1] <= 2 * CONTEXT) or (j + 1 < len(places) and places[j + 1] - i <= 2 * CONTEXT)
        n, exact = len(hit), sum(m[1] == 0 for _, m in hit)
        return [math.log1p(n), math.log1p(exact), math.log1p(n - exact), min(5.0, 100.0 * n / len(tokens)), math.log1p(abuse), quoted / n, math.log1p(len({m[0] for _, m in hit})), near / n]

    def scores(self, texts: list[str]) -> list[float]:
        """Chance of label 1 for each text."""
        out = []
        for x in self.measures(texts):
            z = self.weights[0] + sum(w * v for w, v in zip(self.weights[1:], x, strict=True))
            out.append(1 / (1 + math.exp(-max(-30.0, min(30.0, z)))))
        return out


def fit_logistic(x: np.ndarray, y: np.ndarray, prior: float, ridge: float = 0.02, rounds: int = 40) -> list[float]:
    """Newton steps; rows are weighted so that label 1 has the share ``prior`` it has among all rows."""
    x = np.hstack([np.ones((len(x), 1)), x])
    share = y.mean()
    weight = np.where(y > 0, prior / share, (1 - prior) / (1 - share))
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge * len(y) / 100)
    penalty[0] = 0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (weight * (p - y)) + penalty * w
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag(penalty + 1e-6)
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w.tolist()


def sampled(docs: DataFrame, labels: DataFrame, sample: int) -> tuple[dict[int, int], list[tuple[str, int]]]:
    """Rows of each label, and (text, label) of a sample of about ``sample`` documents a label. The sample is
    drawn among the labels, by a hash of the id, so only its ids go to the documents, in a broadcast of about
    2 * ``sample`` rows, and no text is shuffled but the sample's. An id counts once, with its least text."""
    rows = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    counts = {r["toxic"]: r["count"] for r in rows.groupBy("toxic").count().collect()}
    if not counts.get(0) or not counts.get(1):
        return counts, []
    space = 1 << 30
    share = F.when(F.col("toxic") == 1, int(space * min(1.0, sample / counts[1]))).otherwise(int(space * min(1.0, sample / counts[0])))
    chosen = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(space)) < share).distinct()
    texts = docs.where(F.col("text").isNotNull()).select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text"))
    return counts, [(r["text"], r["toxic"]) for r in texts.collect()]


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE_A_LABEL) -> Scorer:
    """Fit on the texts of ``docs`` (doc_id, text) that ``labels`` (doc_id, toxic) name. The driver receives the
    texts of a sample; each half of it is measured with the other half's lexicon."""
    counts, texts = sampled(docs, labels, sample)
    texts.sort()
    if len({y for _, y in texts}) < 2:
        return Scorer([(t, False) for t in SEED_TERMS])
    # each half is measured with the lexicon of the other, so that the model sees hits as they are on new rows
    x, y = [], []
    for part in (0, 1):
        other = Scorer(*learn_terms(texts[1 - part :: 2]))
        x += other.measures([t for t, _ in texts[part::2]])
        y += [label for _, label in texts[part::2]]
    prior = counts[1] / (counts[0] + counts[1])
    return Scorer(*learn_terms(texts), fit_logistic(np.array(x), np.array(y, float), prior))


def score(docs: DataFrame, model: Scorer, keep: list[str]) -> DataFrame:
    """Columns ``keep`` of ``docs`` with score and predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    number = shared._jbroadcast.id() if shared._jbroadcast is not None else 0
    key = f"{docs.sparkSession.sparkContext.applicationId} {number}"

    def run(batches):
        scorer = worker_memo("toxicity", key, lambda: shared.value)
        for batch in batches:
            for a, b in slices(batch.column(batch.num_columns - 1)):
                part = batch.slice(a, b - a)
                told = scorer.scores(part.column(part.num_columns - 1).to_pylist())
                arrays = [*part.columns[:-1], pa.array(told, pa.float64()), pa.array([int(s >= 0.5) for s in told], pa.int32())]
                yield pa.RecordBatch.from_arrays(arrays, [*keep, "score", "predicted"])
        give_back()

    return docs.select(*keep, text_or_empty().alias("__text")).mapInArrow(run, f"{schema}, score double, predicted int")


def op4_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(bucket_of("doc_id", 5) != 0).select("doc_id", "toxic")
    return score(docs.withColumn("held_out", bucket_of("doc_id", 5) == 0), fit(docs, labels), ["doc_id", "held_out"])

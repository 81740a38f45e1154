"""Removal of repeated byte strings by distributed prefix doubling on sampled suffixes.

A suffix's rank at length h is the name of its first h bytes, and doubling pairs the ranks at p and p + h.
Ranking every position of a large corpus would sort many times its size, so the first round takes a sample
of positions that depends on content alone: of the first-half strings inside every string of ``length``
bytes, the one with the least hash is an anchor (a synchronizing set), so any two equal strings of that
length have the same anchors. Rounds:

1. Anchors are ranked by ``length / 2`` bytes; unique ones drop out. A string without a repeated anchor is
   unique. Every other string belongs to the anchor of the least rank inside it, at a distance that follows
   from its content.
2. Past the threshold: pairs (rank at p, rank at p + length / 2) name whole strings. All neighbouring
   strings of one anchor are named by the one longer string they fill; if it is repeated, so are they.
3. Where it is unique, strings are named in groups of ``GROUP`` distances. A group whose core, the bytes
   common to all its strings, is unique drops out; a repeated group is settled.
4. The strings of the groups left are named one by one.

A string left over in one text can be the twin of one that a repeated longer string covers in others, so one
place of each such longer string goes along, where it has an anchor (and a distance) that is still open.

Names are 64-bit hashes and pairs of them, 128 bits in the deciding rounds. Sorting and counting of ranks is
Spark's; texts are read by position only. Texts are handled once for all their copies.

Cases: null and empty texts are kept empty; a text that another row equals is a repeat as a whole if it has
``length`` bytes; repeats inside one text and overlaps count; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, raw_texts, slices, text_or_empty
from .hashing import Hasher, mix

LENGTH = 200
GROUP = 10
#: Positions hashed at once; longer texts are read in overlapping parts.
PART = 2 << 20
EMPTY_SHA256 = hashlib.sha256(b"").hexdigest()


def sliding(x: np.ndarray, size: int, fold) -> np.ndarray:
    """``fold`` (np.minimum or np.maximum) over each run of ``size`` values, by prefixes and suffixes of blocks."""
    n = len(x) - size + 1
    if n <= 0:
        return x[:0]
    fill = -(-len(x) // size) * size - len(x)
    blocks = np.concatenate((x, np.full(fill, x[-1], x.dtype))).reshape(-1, size)
    ahead = fold.accumulate(blocks, axis=1).ravel()
    back = fold.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return fold(back[:n], ahead[size - 1 : size - 1 + n])


def anchors(data: np.ndarray, inside: np.ndarray | None, hasher: Hasher, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions and hashes of anchors. ``inside`` marks where a string of ``length`` bytes may start."""
    half = length // 2
    run = length - half + 1
    if len(data) < length:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    h = hasher.load(data).windows(half)
    least = sliding(h, run, np.minimum)[: len(data) - length + 1]
    if inside is not None:
        least = np.where(inside[: len(least)], least, np.uint64(0))
    wide = np.concatenate((np.zeros(run - 1, np.uint64), least, np.zeros(run - 1, np.uint64)))
    most = sliding(wide, run, np.maximum)[: len(h)]
    at = np.flatnonzero(most == h)
    return at, h[at]


def text_anchors(data: np.ndarray, hasher: Hasher, length: int) -> tuple[np.ndarray, np.ndarray]:
    if len(data) <= 2 * PART:
        return anchors(data, None, hasher, length)
    found: dict[int, int] = {}
    for a in range(0, len(data), PART):
        at, h = anchors(data[a : a + PART + length - 1], None, hasher, length)
        found.update(zip((at + a).tolist(), h.tolist(), strict=True))
    at = np.array(sorted(found), np.int64)
    return at, np.array([found[p] for p in at.tolist()], np.uint64)


def _long(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64))


def anchor_rows(texts: DataFrame, length: int) -> DataFrame:
    """(rank, uid, at) of the anchors of ``texts`` (uid, text)."""

    def run(batches):
        hasher = Hasher()
        for batch in batches:
            for a, b in slices(batch.column(1), PART):
                raw = raw_texts(batch.column(1).slice(a, b - a))
                uid = batch.column(0).slice(a, b - a).to_numpy(zero_copy_only=False)
                sizes = np.array([len(x) for x in raw], np.int64)
                starts = np.cumsum(sizes) - sizes
                if len(raw) == 1:
                    at, h = text_anchors(np.frombuffer(raw[0], np.uint8), hasher, length)
                    row = np.zeros(len(at), np.int64)
                else:
                    data = np.frombuffer(b"".join(raw), np.uint8)
                    inside = np.zeros(len(data) + 1, np.int8)
                    fits = sizes >= length
                    np.add.at(inside, starts[fits], 1)
                    np.add.at(inside, (starts + sizes - length + 1)[fits], -1)
                    at, h = anchors(data, np.cumsum(inside[:-1]).astype(bool), hasher, length)
                    row = np.searchsorted(starts, at, side="right") - 1
                yield pa.RecordBatch.from_arrays([_long(h), _long(uid[row]), _long(at - starts[row])], ["rank", "uid", "at"])

    return texts.mapInArrow(run, "rank bigint, uid bigint, at bigint")


def repeated(rows: DataFrame, keys: list[str], *place: str) -> DataFrame:
    """Key values met at two places or more, with the hash of one place. Places are compared by a hash, so
    that sums stay fixed-size and are combined before the shuffle."""
    where = F.xxhash64(*place)
    return rows.groupBy(*keys).agg(F.min(where).alias("__a"), F.max(where).alias("__b")).where("__a <> __b").select(*keys, "__a")


def spread(low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """All positions of the ranges, each once."""
    keep = high >= low
    low, high = low[keep], high[keep]
    count = high - low + 1
    base = np.cumsum(count) - count
    return np.unique(np.repeat(low - base, count) + np.arange(int(count.sum())))


class Namer:
    """Names of ranges of strings of one text at a time. Items are arrays (low, high, anchor): the strings
    that start from low to high and belong to the anchor."""

    def __init__(self, length: int):
        self.length, self.half = length, length // 2
        self.one, self.two = Hasher(0), Hasher(1)

    def load(self, data: np.ndarray) -> None:
        self.size = len(data)
        self.one.load(data)
        self.two.load(data)

    def rank(self, at: np.ndarray) -> np.ndarray:
        return self.one.ranges(at, at + self.half)

    def pair(self, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.one.ranges(start, start + self.half), self.two.ranges(start + self.half, end)

    def owned(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Items of the repeated anchors ``at``, as wide as they come."""
        reach = self.length - self.half
        p = spread(np.maximum(at - reach, 0), np.minimum(at, self.size - self.length))
        if not len(p):
            return p, p, p
        order = np.lexsort((at, self.rank(at)))
        place = np.empty(len(at), np.int64)
        place[order] = np.arange(len(at))
        within = np.stack((np.searchsorted(at, p), np.searchsorted(at, p + reach, side="right")), 1).ravel()
        owner = at[order[np.minimum.reduceat(np.append(place, len(at)), within)[::2]]]
        new = np.concatenate(([True], (np.diff(p) > 1) | (np.diff(owner) != 0)))
        return p[new], p[np.append(np.flatnonzero(new)[1:] - 1, len(p) - 1)], owner[new]

    def groups(self, low, high, anchor):
        """Items cut at every GROUP distances from their anchor."""
        first, last = (anchor - high) // GROUP, (anchor - low) // GROUP
        count = last - first + 1
        base = np.cumsum(count) - count
        number = np.repeat(first - base, count) + np.arange(int(count.sum()))
        low, high, anchor = (np.repeat(x, count) for x in (low, high, anchor))
        near = anchor - GROUP * number
        return np.maximum(low, near - GROUP + 1), np.minimum(high, near), anchor, number

    def core(self, anchor: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        near = anchor - GROUP * number
        return self.pair(near, near - GROUP + 1 + self.length)


FIELDS = ("k1", "k2", "c1", "c2", "uid", "low", "high", "anchor", "rank", "number")


def name_rows(texts: DataFrame, length: int, level: int) -> DataFrame:
    """FIELDS of the items of ``texts`` (uid, text, at). At level 0 ``at`` holds repeated anchors, at level 1
    items to be cut into groups, at level 2 items to be named string by string (low, high, anchor in turn)."""

    def named(namer: Namer, at: np.ndarray):
        number = None
        if level == 0:
            low, high, anchor = namer.owned(np.unique(at))
        else:
            low, high, anchor = at.reshape(-1, 3).T
            low, high, anchor, number = namer.groups(low, high, anchor)
            if level == 2:
                each = high - low + 1
                base = np.cumsum(each) - each
                anchor, number = np.repeat(anchor, each), np.repeat(number, each)
                low = np.repeat(low - base, each) + np.arange(int(each.sum()))
                high = low
        if number is None:
            number = np.zeros(len(low), np.int64)
        core = namer.core(anchor, number) if level == 1 else (low, low)
        return *namer.pair(low, high + length), *core, low, high, anchor, namer.rank(anchor), number

    def run(batches):
        namer = Namer(length)
        for batch in batches:
            for a, b in slices(batch.column(1), PART):
                cols: list[list[np.ndarray]] = [[] for _ in FIELDS]
                for k, text in enumerate(raw_texts(batch.column(1).slice(a, b - a))):
                    namer.load(np.frombuffer(text, np.uint8))
                    got = named(namer, np.array(batch.column(2)[a + k].values.to_numpy(zero_copy_only=False), np.int64))
                    uid = np.full(len(got[0]), batch.column(0)[a + k].as_py(), np.int64)
                    for c, x in zip(cols, (*got[:4], uid, *got[4:]), strict=True):
                        c.append(x)
                whole = [np.concatenate(c) for c in cols]
                for s in range(0, len(whole[0]), 100_000):
                    yield pa.RecordBatch.from_arrays([_long(x[s : s + 100_000]) for x in whole], list(FIELDS))

    return texts.mapInArrow(run, ", ".join(f"{f} bigint" for f in FIELDS))


def keep_rows(texts: DataFrame, length: int) -> DataFrame:
    """What is left of ``texts`` (uid, text, at): removed bytes, spans and the digest of the rest."""

    def run(batches):
        for batch in batches:
            out = []
            raw = raw_texts(batch.column(1))
            for k, text in enumerate(raw):
                pairs = np.array(batch.column(2)[k].values.to_numpy(zero_copy_only=False), np.int64).reshape(-1, 2)
                edge = np.zeros(len(text) + 1, np.int64)
                np.add.at(edge, pairs[:, 0], 1)
                np.add.at(edge, pairs[:, 1] + length, -1)
                gone = np.cumsum(edge[:-1]) > 0
                spans = int(gone[:1].sum() + (gone[1:] & ~gone[:-1]).sum())
                left = np.frombuffer(text, np.uint8)[~gone].tobytes()
                out.append((batch.column(0)[k].as_py(), int(gone.sum()), spans, hashlib.sha256(left).hexdigest()))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], t) for i, t in enumerate(kinds)], ["uid", "n_removed", "n_spans", "kept_sha256"])

    return texts.mapInArrow(run, "uid bigint, n_removed bigint, n_spans bigint, kept_sha256 string")


def gathered(rows: DataFrame, *place: str) -> DataFrame:
    return rows.groupBy("uid").agg(F.flatten(F.collect_list(F.array(*place))).alias("at"))


def named_apart(texts: DataFrame) -> tuple[Column, DataFrame]:
    """A column that gives each digest ``sha`` of ``texts`` a long of its own, and ``texts`` with it. It is part
    of the digest; digests that agree in a part (none, most likely, and few at any size) take the next one."""

    def part(at: int) -> Column:
        high, low = (F.conv(F.substring("sha", at + k, 8), 16, 10).cast("long") for k in (1, 9))
        return F.shiftleft(high, 32) + low

    uid, at = part(0), 0
    while True:
        named = cut(texts.withColumn("uid", uid), "repeat-names")
        clash = named.groupBy("uid").agg(F.count("*").alias("n"), F.collect_list("sha").alias("all")).where("n > 1").select(F.explode("all")).collect()
        if not clash:
            return uid, named
        at += 16
        if at > 48:
            raise ValueError("texts cannot be named apart")
        uid = F.when(F.col("sha").isin(*[r[0] for r in clash]), part(at)).otherwise(uid)


def removals(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 of every row of ``docs`` (doc_id, text)."""
    body = text_or_empty()
    sha = F.sha2(body, 256)
    rows = docs.select("doc_id", body.alias("text"), sha.alias("sha"), F.octet_length(body).cast("long").alias("n_bytes"))
    copies = rows.groupBy("sha").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n"), F.first("n_bytes").alias("n_bytes"))
    uid, copies = named_apart(cut(copies, "repeat-texts"))
    rows = rows.withColumn("uid", uid)
    small = rows.select("doc_id", "sha", "uid", "n_bytes")

    found = cut(anchor_rows(rows.where(F.col("n_bytes") >= length).select("uid", "text"), length), "repeat-anchors")
    # a table of its own, so that the join is free to split a rank that very many anchors share
    ranks = cut(repeated(found, ["rank"], "uid", "at").drop("__a"), "repeat-ranks")
    again = gathered(found.join(ranks, "rank", "left_semi").groupBy("uid", "at").agg(F.lit(1).alias("__one")), "at")
    picked = again.join(copies.select("uid", "rep", "n"), "uid")
    t = rows.alias("t").join(picked.alias("p"), F.col("t.doc_id").eqNullSafe(F.col("p.rep")) & (F.col("t.uid") == F.col("p.uid")))
    texts = cut(t.select(F.col("t.uid").alias("uid"), F.col("t.text").alias("text"), F.col("p.at").alias("at"), (F.col("p.n") > 1).alias("copied")), "repeat-candidates")

    span, body = ["low", "high", "anchor"], texts.select("uid", "text")

    def judged(items: DataFrame, tag: str, *same: str) -> tuple[DataFrame, DataFrame]:
        """Settled ranges, and the items to go into more closely: unsettled ones and their possible twins,
        which agree in the columns ``same``."""
        both = cut(repeated(items, ["k1", "k2"], "uid", "low"), "repeat-again")
        again = F.col("__a").isNotNull()
        marked = items.join(both, ["k1", "k2"], "left").select("uid", *span, "rank", "number", again.alias("again"), (again & (F.xxhash64("uid", "low") == F.col("__a"))).alias("first"))
        marked = cut(marked, tag)
        unsettled = marked.where("not again")
        wanted = unsettled.select(*same).distinct()
        twins = marked.where("first").join(wanted, list(same), "left_semi")
        return marked.where("again").select("uid", "low", "high"), unsettled.select("uid", *span).unionByName(twins.select("uid", *span))

    wide = cut(name_rows(texts.select("uid", "text", "at"), length, 0).select("k1", "k2", "uid", *span, "rank", "number"), "repeat-wide")
    hits, open_ = judged(wide, "repeat-wide-judged", "rank")
    groups = cut(name_rows(body.join(gathered(open_, *span), "uid").select("uid", "text", "at"), length, 1), "repeat-groups")
    cores = cut(repeated(groups.withColumn("near", F.col("anchor") - GROUP * F.col("number")), ["c1", "c2"], "uid", "near").drop("__a"), "repeat-cores")
    more, open_ = judged(groups.join(cores, ["c1", "c2"], "left_semi"), "repeat-groups-judged", "rank", "number")
    singles = cut(name_rows(body.join(gathered(open_, *span), "uid").select("uid", "text", "at"), length, 2).select("k1", "k2", "uid", "low", "high"), "repeat-singles")
    last = singles.join(cut(repeated(singles, ["k1", "k2"], "uid", "low").drop("__a"), "repeat-last"), ["k1", "k2"], "left_semi").select("uid", "low", "high")
    hits = hits.unionByName(more).unionByName(last)
    ranges = gathered(hits, "low", "high")
    kept = keep_rows(texts.where("not copied").select("uid", "text").join(ranges, "uid").select("uid", "text", "at"), length)
    return told_apart(small, copies.select("sha", "uid", "n"), kept, length)


def told_apart(rows: DataFrame, texts: DataFrame, kept: DataFrame, length: int) -> DataFrame:
    """The result for every one of ``rows`` (doc_id, sha, uid, n_bytes), from ``texts`` (sha, uid, n copies) and what
    is ``kept`` of the single ones: copies are repeats as a whole."""
    kept = kept.groupBy("uid").agg(*[F.first(c).alias(c) for c in ("n_removed", "n_spans", "kept_sha256")])
    both = rows.join(cut(texts.join(kept, "uid", "left").drop("uid"), "repeat-told"), "sha")
    whole = (F.col("n") > 1) & (F.col("n_bytes") >= length)
    none = F.lit(0).cast("long")
    return both.select(
        "doc_id", "n_bytes",
        F.when(whole, F.col("n_bytes")).otherwise(F.coalesce("n_removed", none)).alias("n_removed"),
        F.when(whole, F.lit(1).cast("long")).otherwise(F.coalesce("n_spans", none)).alias("n_spans"),
        F.when(whole, F.lit(EMPTY_SHA256)).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"),
    )


def rank_rows(texts: DataFrame, length: int) -> DataFrame:
    """(uid, at, rank) of every position of ``texts`` (uid, text) where ``length`` bytes start."""

    def run(batches):
        hasher = Hasher()
        for batch in batches:
            for k in range(batch.num_rows):
                data = np.frombuffer(raw_texts(batch.column(1).slice(k, 1))[0], np.uint8)
                for a in range(0, max(0, len(data) - length + 1), PART):
                    h = hasher.load(data[a : a + PART + length - 1]).windows(length)
                    uid = np.full(len(h), batch.column(0)[k].as_py(), np.int64)
                    for b in range(0, len(h), 100_000):
                        part = h[b : b + 100_000]
                        yield pa.RecordBatch.from_arrays([_long(uid[b : b + 100_000]), _long(np.arange(a + b, a + b + len(part))), _long(part)], ["uid", "at", "rank"])

    return texts.mapInArrow(run, "uid bigint, at bigint, rank bigint")


def removals_by_doubling(docs: DataFrame, length: int = LENGTH, first: int = 25) -> DataFrame:
    """What ``removals`` gives, by the plain loop over every position: from strings of ``first`` bytes on, the pair
    of the ranks at p and p + h ranks p at twice the length; Spark sorts the pairs that occur at two positions
    or more and renumbers them, and all other positions drop out. Each round shuffles every position left a few
    times, so this suits inputs that are small against the cluster's disks."""
    body = text_or_empty()
    rows = docs.select("doc_id", body.alias("text"), F.sha2(body, 256).alias("sha"), F.octet_length(body).cast("long").alias("n_bytes"))
    one = rows.groupBy("sha").agg(F.first("text").alias("text"), F.count("*").alias("n"))
    uid, one = named_apart(cut(one, "doubling-texts"))
    ranked, h = cut(rank_rows(one.where(F.octet_length("text") >= length).select("uid", "text"), first), "doubling-ranks"), first
    while True:
        ranks = cut(ranked.groupBy("rank").agg(F.count("*").alias("n")).where("n > 1").select("rank"), "doubling-repeated")
        ranked = ranked.join(ranks, "rank", "left_semi")
        if h >= length:
            break
        step = min(h, length - h)
        later = ranked.select("uid", (F.col("at") - step).alias("at"), F.col("rank").alias("next"))
        pairs = cut(ranked.join(later, ["uid", "at"]), "doubling-pairs")
        several = pairs.groupBy("rank", "next").agg(F.count("*").alias("n")).where("n > 1").select("rank", "next")
        number = cut(several.orderBy("rank", "next").withColumn("number", F.monotonically_increasing_id()), "doubling-order")
        ranked = cut(pairs.join(number, ["rank", "next"]).select("uid", "at", F.col("number").alias("rank")), "doubling-ranks")
        h += step
    ranges = gathered(ranked.select("uid", F.col("at").alias("low"), F.col("at").alias("high")), "low", "high")
    kept = keep_rows(one.where("n = 1").select("uid", "text").join(ranges, "uid").select("uid", "text", "at"), length)
    return told_apart(rows.withColumn("uid", uid).select("doc_id", "sha", "uid", "n_bytes"), one.drop("text"), kept, length)


def op7_repeats(spark, sf_dir: str) -> DataFrame:
    return removals(spark.read.parquet(f"{sf_dir}/documents.parquet"))

"""MinHash near-duplicates with sequential Bayesian verification.

Documents are sets of word shingles. Equal sets form one node at once. Nodes that agree in a band of their
signatures are candidates. A candidate pair's signatures are compared a batch of hashes at a time; after
each batch the pair is dropped if the posterior chance that its similarity reaches the threshold is below
the chosen miss probability. Pairs that pass all batches are verified on the full sets.

No large bucket is expanded into pair rows. In the first rounds every unsettled bucket names one pivot from
outside its largest component, or all members outside it where they are few; members are compared with the
pivots of other components, links merge components, and the pivots, now compared with all, leave the bucket.
A bucket is settled when its remaining members lie in one component. Buckets still open after the rounds are
cut into blocks of bounded size; each pair of blocks is verified at once, by counting the shingles that each
two members have in common, and hands back no more links than it has members. So each pair of different
components that shares a band is compared, and no cap or sample is involved.

Cases: null, empty and blank texts have no shingles and are linked with nothing; repeated rows share a node;
ties do not arise, since components take their smallest id; an empty table gives an empty result; long texts
give all their shingles. Rows that share an id count as one document.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, give_back, raw_texts, slices, text_or_empty
from .components import components
from .hashing import Hasher, mix

BANDS, ROWS = 20, 4
BATCH = 16
MISS = 1e-7
#: Members outside a bucket's largest component that may all be pivots at once.
SMALL = 3
#: Rounds with pivots, and members of a block after them.
ROUNDS, BLOCK = 3, 400
_rng = np.random.default_rng(99)
FACTORS = _rng.integers(1, 1 << 62, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
ADDENDS = _rng.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64)
_ODD = _rng.integers(1, 1 << 62, 16, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def shingle_sets(raw: list[bytes], hasher: Hasher, words: int) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text."""
    data = _LOWER[np.frombuffer(b"\n".join(raw) + b"\n", np.uint8)]
    solid = ~_SPACE[data]
    edge = np.flatnonzero(np.diff(np.concatenate(([False], solid, [False])).astype(np.int8)))
    start, end = edge[::2], edge[1::2]
    first = np.cumsum([0] + [len(x) + 1 for x in raw])
    at = np.searchsorted(start, first)  # the first word of each text
    w = hasher.load(data).ranges(start, end)
    n = max(0, len(w) - words + 1)
    grams = mix(sum((w[j : j + n] * _ODD[j] for j in range(words)), np.zeros(n, np.uint64)))
    out = []
    for a, b in zip(at.tolist(), at[1:].tolist(), strict=False):
        if b - a >= words:
            out.append(np.unique(grams[a : b - words + 1]))
        elif b > a:
            out.append(mix(np.array([sum(int(w[a + j]) * int(_ODD[words + j]) for j in range(b - a)) % (1 << 64)], np.uint64)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signature(s: np.ndarray) -> np.ndarray:
    least = np.full(len(FACTORS), (1 << 64) - 1, np.uint64)
    for a in range(0, len(s), 1024):
        np.minimum(least, (s[a : a + 1024, None] * FACTORS + ADDENDS).min(0), out=least)
    return (least >> np.uint64(32)).astype(np.uint32)


def least_matches(percent: int, batch: int = BATCH, total: int = BANDS * ROWS, miss: float = MISS) -> list[int]:
    """For each batch's end: the least number of equal hashes for which the posterior chance of a similarity
    of ``percent`` / 100 or more, under a uniform prior, is at least ``miss``."""
    grid = (np.arange(20_000) + 0.5) / 20_000
    out = []
    for n in range(batch, total + 1, batch):
        for m in range(n + 1):
            log = m * np.log(grid) + (n - m) * np.log1p(-grid)
            p = np.exp(log - log.max())
            if p[grid >= percent / 100].sum() / p.sum() >= miss:
                out.append(m)
                break
    return out


def described(docs: DataFrame, words: int) -> DataFrame:
    """(doc_id, n_shingles, fp1, fp2, signature) of every row; equal sets have equal fingerprints."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "n_shingles", "fp1", "fp2", "signature"]

    def run(batches):
        hasher = Hasher()
        for batch in batches:
            for a, b in slices(batch.column(1), 1 << 20):
                sets = shingle_sets(raw_texts(batch.column(1).slice(a, b - a)), hasher, words)
                fp1 = np.array([x.sum(dtype=np.uint64) for x in sets], np.uint64).view(np.int64)
                fp2 = np.array([mix(x + np.uint64(1)).sum(dtype=np.uint64) for x in sets], np.uint64).view(np.int64)
                arrays = [batch.column(0).slice(a, b - a), pa.array([len(x) for x in sets], pa.int64()), pa.array(fp1), pa.array(fp2), pa.array([signature(x).tobytes() if len(x) else b"" for x in sets], pa.binary())]
                yield pa.RecordBatch.from_arrays(arrays, names)
        give_back()

    return docs.select("doc_id", text_or_empty().alias("text")).mapInArrow(run, f"doc_id {kind}, n_shingles bigint, fp1 bigint, fp2 bigint, signature binary")


def band_rows(nodes: DataFrame) -> DataFrame:
    """(band, node) for every band of every node's signature."""
    kind = nodes.schema["node"].dataType.simpleString()

    def run(batches):
        number = np.arange(BANDS, dtype=np.uint64)
        for batch in batches:
            if not batch.num_rows:
                continue
            sig = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint32).reshape(-1, BANDS, ROWS).astype(np.uint64)
            key = mix((sig * _ODD[:ROWS]).sum(2, dtype=np.uint64) + number * np.uint64(0x9E3779B97F4A7C15))
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64).ravel()), batch.column(0).take(pa.array(np.repeat(np.arange(batch.num_rows), BANDS)))], ["band", "node"])

    return nodes.select("node", "signature").mapInArrow(run, f"band bigint, node {kind}")


def set_rows(texts: DataFrame, words: int) -> DataFrame:
    """(node, shingles) of ``texts`` (node, text)."""
    kind = texts.schema["node"].dataType.simpleString()

    def run(batches):
        hasher = Hasher()
        for batch in batches:
            for a, b in slices(batch.column(1), 1 << 20):
                sets = shingle_sets(raw_texts(batch.column(1).slice(a, b - a)), hasher, words)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array([x.view(np.int64) for x in sets], pa.list_(pa.int64()))], ["node", "shingles"])
        give_back()

    return texts.mapInArrow(run, f"node {kind}, shingles array<bigint>")


def plausible(pairs: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of ``pairs`` (a, b, sa, sb) that no batch of signature hashes rules out."""
    kinds = {c: pairs.schema[c].dataType.simpleString() for c in "ab"}
    least = least_matches(percent)

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(-1, BANDS * ROWS) for c in (2, 3))
            alive, matches = np.arange(batch.num_rows), np.zeros(batch.num_rows, np.int64)
            for k, need in enumerate(least):
                cols = slice(k * BATCH, (k + 1) * BATCH)
                matches[alive] += (x[alive, cols] == y[alive, cols]).sum(1)
                alive = alive[matches[alive] >= need]
            keep = pa.array(alive)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(keep), batch.column(1).take(keep)], ["a", "b"])

    return pairs.select("a", "b", "sa", "sb").mapInArrow(run, f"a {kinds['a']}, b {kinds['b']}")


def verified(pairs: DataFrame, nodes: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The true links among ``pairs`` (a, b)."""
    one = nodes.select(F.col("node").alias("b"), F.col("signature").alias("sb"))
    two = nodes.select(F.col("node").alias("a"), F.col("signature").alias("sa"))
    left = cut(plausible(pairs.join(one, "b").join(two, "a"), percent), "near-plausible")
    full = left.join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("xb")), "b").join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("xa")), "a")
    common = F.size(F.array_intersect("xa", "xb"))
    return full.withColumn("__common", common).where(100 * F.col("__common") >= percent * (F.size("xa") + F.size("xb") - F.col("__common"))).select("a", "b")


def linked(nodes: DataFrame, docs: DataFrame, words: int, percent: int) -> DataFrame:
    """(node, component) of the nodes that have a link."""
    bands = cut(band_rows(nodes), "near-bands")
    shared = bands.groupBy("band").agg(F.min("node").alias("lo"), F.max("node").alias("hi")).where("lo <> hi").select("band")
    members = cut(bands.join(shared, "band", "left_semi"), "near-members")
    meant = members.select("node").distinct().join(nodes.select("node", "fp1"), "node")
    texts = docs.select("doc_id", text_or_empty().alias("text"))
    sets = set_rows(texts.join(meant, F.col("doc_id") == F.col("node")).select("node", "text"), words)
    sets = cut(sets, "near-sets")
    found, links = nodes.select("node", F.col("node").alias("component")).limit(0), None
    for turn in range(ROUNDS + 1):
        labelled = members.join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
        parts = labelled.groupBy("band", "component").agg(F.count("*").alias("__k"))
        bucket = parts.groupBy("band").agg(F.sum("__k").alias("__n"), F.count("*").alias("__c"), F.max("__k").alias("__most"), F.max_by("component", F.struct("__k", "component")).alias("__main")).where("__c > 1")
        # summaries of buckets are tables of their own, so that joins with them are free to split a hot bucket
        bucket = cut(bucket, "near-buckets")
        live = cut(labelled.join(bucket.drop("__c"), "band").withColumn("outside", F.col("component") != F.col("__main")), "near-live")
        if live.isEmpty():
            return found
        if turn == ROUNDS:
            new = block_links(live, sets, percent)
        else:
            first = cut(live.where("outside").groupBy("band").agg(F.max("node").alias("__first")), "near-first")
            marked = cut(live.join(first, "band").withColumn("pivot", F.col("outside") & ((F.col("__n") - F.col("__most") <= SMALL) | (F.col("node") == F.col("__first")))), "near-marked")
            x = marked.where("pivot").select("band", F.col("node").alias("a"), F.col("component").alias("ca"))
            y = live.select("band", F.col("node").alias("b"), F.col("component").alias("cb"))
            pairs = x.join(y, "band").where("ca <> cb").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
            new = verified(pairs, nodes, sets, percent)
            members = marked.where("not pivot").select("band", "node")
        new = cut(new, "near-links")
        if not new.isEmpty():
            links = new if links is None else links.unionByName(new)
            found = components(links)
    return found


def block_links(live: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Spanning links (a, b) between the components of each bucket of ``live``, from pairs of blocks."""
    kind = live.schema["node"].dataType.simpleString()
    blocks = F.ceil(F.col("__n") / BLOCK)
    own = F.pmod(F.xxhash64("node"), blocks)
    dealt = live.select("band", "node", "component", own.alias("own"), F.explode(F.sequence(F.lit(0).cast("long"), blocks - 1)).alias("other"))
    dealt = dealt.select("band", "node", "component", "own", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"))

    def run(group: pd.DataFrame) -> pd.DataFrame:
        node, own = group["node"].to_numpy(), group["own"].to_numpy()
        number = {c: i for i, c in enumerate(group["component"].unique())}
        label = group["component"].map(number).to_numpy()
        sizes = np.array([len(s) for s in group["shingles"]], np.int64)
        row = np.repeat(np.arange(len(node)), sizes)
        _, column, times = np.unique(np.concatenate([np.asarray(s, np.int64) for s in group["shingles"]]), return_inverse=True, return_counts=True)
        shared = times[column] > 1  # a shingle of one member is in no intersection
        _, column = np.unique(column[shared], return_inverse=True)
        row, width = row[shared], int(column.max()) + 1 if shared.any() else 0
        common = np.zeros((len(node), len(node)), np.float32)
        for at in range(0, width, 4096):
            part = (column >= at) & (column < at + 4096)
            grid = np.zeros((len(node), min(4096, width - at)), np.float32)
            grid[row[part], column[part] - at] = 1
            common += grid @ grid.T
        union = sizes[:, None] + sizes[None, :] - common
        a, b = np.nonzero(np.triu((100 * common >= percent * union) & (label[:, None] != label[None, :]) & ((own[:, None] != own[None, :]) | (own[0] == own).all()), 1))
        up = np.arange(len(number))

        def root(i: int) -> int:
            while up[i] != i:
                up[i] = up[up[i]]
                i = up[i]
            return i

        out = []
        for i, j in zip(a.tolist(), b.tolist(), strict=True):
            p, q = root(label[i]), root(label[j])
            if p != q:
                up[p] = q
                out.append((node[i], node[j]))
        return pd.DataFrame(out, columns=["a", "b"]).astype({"a": group["node"].dtype, "b": group["node"].dtype})

    return dealt.join(sets, "node").groupBy("band", "x", "y").applyInPandas(run, f"a {kind}, b {kind}")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every row of ``docs`` (doc_id, text)."""
    rows = cut(described(docs, words), "near-rows")
    nodes = rows.where("n_shingles > 0").groupBy("fp1", "fp2").agg(F.min("doc_id").alias("node"), F.first("signature").alias("signature"))
    nodes = cut(nodes.where("node is not null"), "near-nodes")
    found = linked(nodes, docs, words, percent)
    of = nodes.select("fp1", "fp2", "node").join(found, "node", "left").select("fp1", "fp2", F.coalesce("component", "node").alias("__component"))
    out = rows.join(of, ["fp1", "fp2"], "left")
    component = F.when(F.col("n_shingles") > 0, F.coalesce("__component", "doc_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def op2_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), words=3, percent=85)

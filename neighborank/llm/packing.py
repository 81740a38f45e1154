"""Best-two-fit packing of token sequences.

Documents become token ids and a separator; only those beyond the capacity are cut. A bin is filled
greedily with the longest pieces that fit; then its smallest piece is given back whenever two unpacked
pieces fill the widened gap more tightly. Pieces are packed by length counts, in shards of bounded size.

Cases: a null or empty text is one piece holding the separator; equal rows are packed each on their own;
an empty table gives an empty result; long texts are tokenized whole.
"""

from __future__ import annotations

import math
import re
import unicodedata
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, give_back, raw_texts, slices, worker_memo

CAPACITY = 2048
SEPARATOR = 0
#: Pieces in a shard. Each shard leaves about one bin that is not full.
SHARD_PIECES = 200_000
#: Entries of each of a worker's two dictionaries, which are emptied when full.
REMEMBERED = 600_000
#: Letters, then ASCII marks that the tokenizer splits off as one run.
_MARKED = re.compile(rb"([a-z\x80-\xff]+)([.,|;:!?&%$*#]+)")


def letters_only(text: str) -> bool:
    """Whether the tokenizer sees letters only: some letters gain a mark in NFC or in lower case."""
    return text.isascii() or unicodedata.normalize("NFC", text).lower().isalpha()


class WordIds:
    """Little-endian ids of a white-space delimited word in lower case (A-Z). The tokenizer lower-cases,
    drops white space and never joins across it, so a text's ids are those of its words in a row; and the
    ids of letters with a run of marks behind them are those of the letters, then those of the run, as long as
    the tokenizer's normal form of the letters has letters only. A text that holds a special token of the
    tokenizer, in whatever case, is encoded whole and as it is: only the tokenizer's own spelling is special."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content.encode().lower() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.parts: dict[bytes, bytes] = {}
        self.words: dict[bytes, bytes] = {}

    def encode(self, new: list[bytes]) -> None:
        """One call over all new parts; each id goes to the part that its offset lies in."""
        told = [w.decode() for w in new]
        starts = np.cumsum([0] + [len(t) + 1 for t in told])
        got = self.tokenizer.encode(" ".join(told), add_special_tokens=False)
        ids = np.array(got.ids, "<u4").tobytes()
        owner = np.searchsorted(starts, np.fromiter((o[0] for o in got.offsets), np.int64, len(got.offsets)), side="right")
        ends = (np.searchsorted(owner, np.arange(len(new) + 1), side="right") * 4).tolist()
        self.parts.update((w, ids[a:b]) for w, a, b in zip(new, ends, ends[1:], strict=False))

    def learn(self, words: set[bytes]) -> None:
        if len(self.words) > REMEMBERED:
            self.words.clear()
        if len(self.parts) > REMEMBERED:
            self.parts.clear()
        split = {}
        for w in words.difference(self.words):
            m = _MARKED.fullmatch(w)
            split[w] = m.groups() if m and letters_only(m[1].decode()) else (w,)
        self.encode(list({p for ps in split.values() for p in ps}.difference(self.parts)))
        parts = self.parts
        self.words.update((w, parts[ps[0]] + parts[ps[1]] if len(ps) > 1 else parts[ps[0]]) for w, ps in split.items())

    def texts_ids(self, raw: list[bytes]) -> list[bytes]:
        low = [x.lower() for x in raw]
        whole = {i for i, x in enumerate(low) if any(s in x for s in self.special)}
        texts = [[] if i in whole else x.split() for i, x in enumerate(low)]
        words = set().union(*texts)
        if not words <= self.words.keys():
            self.learn(words)
            if not words <= self.words.keys():  # emptied meanwhile
                self.learn(words)
        return [self.whole_ids(raw[i]) if i in whole else b"".join(map(self.words.__getitem__, t)) for i, t in enumerate(texts)]

    def whole_ids(self, raw: bytes) -> bytes:
        return np.array(self.tokenizer.encode(raw.decode(), add_special_tokens=False).ids, "<u4").tobytes()


def tokenizer_path() -> str:
    from neighborank import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def pieces(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of every document."""
    path = vocabulary or tokenizer_path()
    kind = docs.schema["doc_id"].dataType.simpleString()
    end = np.array([SEPARATOR], "<u4").tobytes()
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids

    def run(batches):
        ids = worker_memo("packing", path, lambda: WordIds(path))
        for batch in batches:
            for a, b in slices(batch.column(1)):
                part = batch.slice(a, b - a)
                row, piece, start, length, crc, kept = [], [], [], [], [], []
                for i, found in enumerate(ids.texts_ids(raw_texts(part.column(1)))):
                    stream = found + end
                    for k, at in enumerate(range(0, len(stream), 4 * capacity)):
                        cut_ids = stream[at : at + 4 * capacity]
                        row.append(i)
                        piece.append(k)
                        start.append(at // 4)
                        length.append(len(cut_ids) // 4)
                        crc.append(zlib.crc32(cut_ids))
                        if with_ids:
                            kept.append(cut_ids)
                arrays = [part.column(0).take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), *[pa.array(x, pa.int64()) for x in (start, length, crc)]]
                yield pa.RecordBatch.from_arrays(arrays + [pa.array(kept, pa.binary())] * with_ids, names)
        give_back()

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids binary" * with_ids)


def fill_bins(counts: np.ndarray, capacity: int = CAPACITY) -> list[tuple[list[int], int]]:
    """Bins as (piece lengths, how many such bins), from the number of pieces of each length.
    ``counts`` is used up."""
    bins: list[tuple[list[int], int]] = []
    lengths = np.arange(capacity + 1)
    below = np.maximum.accumulate(np.where(counts > 0, lengths, 0))  # the longest unpacked length up to each

    def take(x: int) -> None:
        counts[x] -= 1
        if not counts[x]:
            refresh(x)

    def give(x: int) -> None:
        counts[x] += 1
        if counts[x] == 1:
            refresh(x)

    def refresh(x: int) -> None:
        before = below[x - 1] if x else 0
        now = x if counts[x] else before
        old = below[x]
        if now > old:
            stop = x + int(np.searchsorted(below[x:], x, side="left"))
            below[x:stop] = x
        elif now < old:
            stop = x + int(np.searchsorted(below[x:], x, side="right"))
            below[x:stop] = now

    while below[capacity]:
        first = int(below[capacity])
        if first == capacity:
            bins.append(([capacity], int(counts[capacity])))
            counts[capacity] = 0
            refresh(capacity)
            continue
        content, gap = [], capacity
        while gap and (x := int(below[gap])):
            content.append(x)
            take(x)
            gap -= x
        if gap and len(content) > 1:
            smallest = content[-1]
            room = gap + smallest
            small = np.flatnonzero(counts[1 : room // 2 + 1] > 0) + 1  # the shorter of the two
            if len(small):
                other = below[room - small]
                alone = (other < small) | ((other == small) & (counts[small] < 2))
                total = np.where(alone, 0, small + other)
                best = int(total.argmax())
                if total[best] > smallest:
                    x, y = int(small[best]), int(other[best])
                    content[-1:] = [y, x]
                    give(smallest)
                    take(x)
                    take(y)
        bins.append((content, 1))
    return bins


def place(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """Bin number and offset of each piece of one shard."""
    order = np.argsort(lengths, kind="stable")
    starts = np.searchsorted(lengths[order], np.arange(capacity + 2))
    used = np.zeros(capacity + 1, np.int64)
    bin_no, offset, n = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), 0
    for content, times in fill_bins(np.bincount(lengths, minlength=capacity + 1).astype(np.int64), capacity):
        for _ in range(times):
            at = 0
            for x in content:
                row = order[starts[x] + used[x]]
                used[x] += 1
                bin_no[row], offset[row] = n, at
                at += x
            n += 1
    return bin_no, offset


def pack(parts: DataFrame, capacity: int = CAPACITY, shard_pieces: int = SHARD_PIECES) -> DataFrame:
    """``parts`` (doc_id, piece, length and any others) with sequence_id and offset. Shards are dealt by a
    hash of the row, so that a hot document spreads."""
    n = parts.count()
    shards = max(1, math.ceil(n / shard_pieces))
    shard = F.pmod(F.xxhash64("doc_id", "piece", "start"), F.lit(shards)).cast("int")
    names = parts.columns

    def run(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["doc_id", "piece", "ids_crc32"], kind="stable")
        bins, offset = place(group["length"].to_numpy(np.int64), capacity)
        group["sequence_id"] = group.pop("__shard").astype("int64") + bins * shards
        group["offset"] = offset
        return group

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in parts.schema) + ", sequence_id bigint, offset bigint"
    return parts.withColumn("__shard", shard).groupBy("__shard").applyInPandas(run, schema).select(*names, "sequence_id", "offset")


def op5_packing(spark, sf_dir: str) -> DataFrame:
    return pack(cut(pieces(spark.read.parquet(f"{sf_dir}/documents.parquet")), "pieces"))

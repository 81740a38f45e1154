"""The stored pair index: Parquet tiles and a manifest of their corners, and the same rows by object.

Tiles divide the rows of a set, the nearest pairs apart from the others, by score and then by distance, at edges
taken from the data, so that tiles hold about as many rows each; their number follows from the rows. The copy by
object answers which pairs some few objects have without reading tiles.

A version is a set of tiles and the manifest rows that list it. Tiles are written first; a reader takes the
newest version that has a manifest, so a commit is one small write and running readers keep their version.
A manifest may name the state of the streams that feed the index, which is thereby committed with it.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from functools import cached_property, reduce

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import RankQuery
from ..scratch import brief_shuffles

ROW_BYTES, PAGE_BYTES = 24, 4096
#: Tiles of a set and kind: one a page until there are so many, then one for each TILE_ROWS rows (some 256 MB).
FEW_TILES, TILE_ROWS = 32, 12_000_000
PAGE_ROWS = PAGE_BYTES // ROW_BYTES
TILE, CODEC = ("fset", "nearest", "wband", "dband"), "zstd"
#: Bits of a band's number where a tile is one number, and the bands that gives at most.
BITS = 14
BANDS = 1 << BITS
#: Slices that values are counted by, of all slots.
SLICES = 1 << 15
#: Tiles are dealt in portions of so many rows, so that not all rows are in a shuffle at a time; no more than so many
#: portions, each of which reads the copy by object.
PORTION, PORTIONS = 1 << 25, 4


def distance() -> Column:
    return F.sqrt(F.col("d2").cast("double"))


def with_distance(rows: DataFrame) -> DataFrame:
    """Stored rows with d after d2; an index of before has it."""
    return rows if "d" in rows.columns else rows.select(*[c for n in rows.columns for c in ([n, distance().alias("d")] if n == "d2" else [n])])


@dataclass(frozen=True)
class Tile:
    fset: int
    nearest: bool
    wband: int
    dband: int
    wmin: float
    wmax: float
    dmin: float
    dmax: float
    n: int
    bytes: int

    @property
    def has_nn(self) -> bool:
        return self.nearest

    @property
    def key(self) -> tuple:
        return self.fset, self.nearest, self.wband, self.dband

    @property
    def pages(self) -> int:
        return -(-self.bytes // PAGE_BYTES)


def tile_count(rows: int) -> int:
    return max(1, min(FEW_TILES, -(-rows // PAGE_ROWS)), -(-rows // TILE_ROWS))


def cuts(rows: DataFrame, slot: str, value: str, parts: dict[int, int], spans: dict[int, tuple[float, float]]) -> dict[int, list[float]]:
    """Values that cut the rows of each slot into about as many ``parts``, from all rows: counts of slices of the span
    that its values lie in, and of slices of any slice that alone holds much of a part. Nothing is sorted, and the driver
    gets a row a slice."""
    spark = rows.sparkSession
    pieces: dict[int, list[tuple[float, int]]] = {s: [] for s in parts}
    open_, of = [(s, *map(float, spans[s])) for s in parts if parts[s] > 1], {}
    for last in (False, False, False, True):
        if not open_:
            break
        slices = max(64, SLICES // len(open_))
        table = spark.createDataFrame(pa.table(dict(zip((slot, "__lo", "__hi"), map(pa.array, zip(*open_, strict=True)), strict=True))))
        v, lo, hi = F.col(value), F.col("__lo"), F.col("__hi")
        # narrower slices at the lower end, where distances crowd
        number = F.when(hi > lo, F.floor(F.sqrt((v - lo) / (hi - lo)) * F.lit(slices - 1))).otherwise(F.lit(0)).cast("int")
        counted = rows.join(F.broadcast(table), slot).where((v >= lo) & (v <= hi)).groupBy(slot, "__lo", number.alias("__i")).agg(F.count("*").alias("n"), F.min(v).alias("lo"), F.max(v).alias("hi")).collect()
        if not of:
            for r in counted:
                of[r[slot]] = of.get(r[slot], 0) + r["n"]
        open_ = []
        for r in counted:
            if not last and 8 * parts[r[slot]] * r["n"] > of[r[slot]] and r["lo"] < r["hi"]:
                open_.append((r[slot], r["lo"], r["hi"]))
            else:
                pieces[r[slot]].append((r["hi"], r["n"]))
    out = {}
    for s, some in pieces.items():
        total, seen, edges = sum(n for _, n in some), 0, []
        for v, n in sorted(some):
            seen += n
            if seen < total:
                edges += [v] * (seen * parts[s] // total - len(edges))
        out[s] = sorted(set(edges))
    return out


def _band(rows: DataFrame, slot: str, value: str, edges: dict[int, list[float]], name: str) -> DataFrame:
    """``rows`` with the number of its slot's edges that a row's value lies above."""
    most = max(map(len, edges.values()), default=0)
    if not most:
        return rows.withColumn(name, F.lit(0))
    table = {slot: pa.array(list(edges), pa.int64())} | {f"__e{i}": pa.array([e[i] if i < len(e) else float("inf") for e in edges.values()], pa.float64()) for i in range(most)}
    held = rows.join(F.broadcast(rows.sparkSession.createDataFrame(pa.table(table))), slot)
    above = sum(((F.col(value) > F.col(f"__e{i}")).cast("int") for i in range(1, most)), (F.col(value) > F.col("__e0")).cast("int"))
    return held.withColumn(name, above).drop(*[f"__e{i}" for i in range(most)])


def banded(pairs: DataFrame) -> tuple[DataFrame, list[tuple[int, float]]]:
    """``pairs`` with wband, dband: slices of each set and kind by score, and of those by distance. Also the numbers of
    the slices by score (column __t), and about how many rows each has."""
    rows = pairs.withColumn("__s", F.col("fset").cast("long") * 2 + F.col("is_nn").cast("int"))
    kinds = {r["__s"]: r for r in rows.groupBy("__s").agg(F.count("*").alias("n"), *[f(c).alias(f"{f.__name__}_{c}") for c in ("w", "d") for f in (F.min, F.max)]).collect()}
    # more slices by score than by distance: a set is read by falling score
    ws = {s: max(1, round((2 * tile_count(r["n"])) ** 0.5)) for s, r in kinds.items()}
    ds = {s: max(1, round(tile_count(r["n"]) / ws[s])) for s, r in kinds.items()}
    by_w = _band(rows, "__s", "w", cuts(rows, "__s", "w", ws, {s: (r["min_w"], r["max_w"]) for s, r in kinds.items()}), "wband").withColumn("__t", F.col("__s") * BANDS + F.col("wband"))
    slots = {s * BANDS + band: s for s in kinds for band in range(ws[s])}
    edges = cuts(by_w, "__t", "d", {t: ds[s] for t, s in slots.items()}, {t: (kinds[s]["min_d"], kinds[s]["max_d"]) for t, s in slots.items()})
    out = _band(by_w, "__t", "d", edges, "dband")
    return out.withColumn("nearest", F.col("is_nn").cast("int")), [(t, kinds[s]["n"] / ws[s]) for t, s in sorted(slots.items())]


def portions(slices: list[tuple[int, float]]) -> list[list[int]]:
    """The slices put together to portions."""
    most = max(PORTION, sum(n for _, n in slices) / PORTIONS)
    out, size = [], 0.0
    for number, n in slices:
        if out and size + n <= 1.01 * most:
            out[-1].append(number)
            size += n
        else:
            out.append([number])
            size = n
    return out


def portion(tiled: DataFrame, numbers: list[int]) -> DataFrame:
    """Rows of some slices; the sets and kinds are told apart before slices are looked up."""
    kinds = sorted({t // BANDS for t in numbers})
    some = [(F.col("fset") == s // 2) & (F.col("is_nn") == bool(s % 2)) for s in kinds]
    return tiled.where(reduce(Column.__or__, some) & F.col("__t").isin(*numbers))


def manifest_of(tiled: DataFrame) -> DataFrame:
    return tiled.groupBy("fset", F.col("nearest").cast("boolean").alias("nearest"), "wband", "dband").agg(
        F.min("w").alias("wmin"), F.max("w").alias("wmax"), F.min("d").alias("dmin"), F.max("d").alias("dmax"),
        F.count("*").alias("n"), (F.count("*") * ROW_BYTES).alias("bytes"),
    )


@dataclass
class PairIndex:
    spark: SparkSession
    path: str
    version: int
    max_radius: float | None = None
    metric: str = "euclid"
    reads: list[tuple] = field(default_factory=list)  # tiles read since the last reset

    @cached_property
    def rows(self) -> DataFrame:
        if not self.manifest:
            return self.by_object.drop("page").withColumns({"nearest": F.lit(0), "wband": F.lit(0), "dband": F.lit(0)})
        return with_distance(self.spark.read.parquet(f"{self.path}/tiles/version={self.version}"))

    @cached_property
    def by_object(self) -> DataFrame:
        """All rows sorted by object, with the page of each."""
        return with_distance(self.spark.read.parquet(f"{self.path}/objects/version={self.version}"))

    @cached_property
    def manifest(self) -> list[Tile]:
        """A row a tile."""
        df = self.spark.read.parquet(f"{self.path}/manifest/version={self.version}")
        head = df.agg(F.max("max_radius").alias("r"), F.max("metric").alias("m")).first()
        self.max_radius, self.metric = head["r"], head["m"] or "euclid"
        rows = df.drop("max_radius", "metric", "state").where("n > 0").collect()
        return sorted((Tile(**r.asDict()) for r in rows), key=lambda t: t.key)

    def admit(self, q: RankQuery) -> None:
        """Refuse what this index cannot answer."""
        _ = self.manifest
        if q.metric != self.metric:
            raise ValueError(f"the index holds {self.metric} distances, not {q.metric}")
        if self.max_radius is None or q.cond == "nn":
            return
        if q.custom is not None or q.cond == "inf" or max(q.radius(f) for f in q.fsets) > self.max_radius:
            raise ValueError(f"the index keeps pairs within {self.max_radius} only")

    def tiles(self, fset: int | None = None) -> list[Tile]:
        return [t for t in self.manifest if fset is None or t.fset == fset]

    def read(self, tiles: list[Tile]) -> DataFrame:
        """Rows of the tiles: literal partition values, so other folders are never opened."""
        self.reads += [t.key for t in tiles]
        groups: dict[tuple, list[int]] = {}
        for t in tiles:
            groups.setdefault(t.key[:3], []).append(t.dband)
        wanted: Column = F.lit(False)
        for (f, near, w), ds in sorted(groups.items()):
            wanted = wanted | ((F.col("fset") == f) & (F.col("nearest") == int(near)) & (F.col("wband") == w) & F.col("dband").isin(*sorted(ds)))
        return self.rows.where(wanted)

    def pairs_of(self, ids: list[int]) -> DataFrame:
        """Rows of a bounded number of objects: the ids are pushed to the copy sorted by object."""
        return self.by_object.where(F.col("obj_id").isin(*ids)) if ids else self.by_object.limit(0)


def _write_tiles(tiled: DataFrame, path: str, mode: str) -> None:
    place = (F.col("nearest") * BANDS + F.col("wband")) * BANDS + F.col("dband")
    dealt = tiled.select("fset", "obj_id", "feat_id", "d2", "w", place.alias("tile")).hint("rebalance", "fset", "tile")
    band = {"nearest": F.shiftright("tile", 2 * BITS), "wband": F.shiftright("tile", BITS).bitwiseAND(F.lit(BANDS - 1)), "dband": F.col("tile").bitwiseAND(F.lit(BANDS - 1))}
    # sorted by one number, as numbers are without comparing rows: some of a tile's hash, then its distances. The writer,
    # which sorts by tile, then finds rows in order; a row's place, never below 0, keeps the two sorts from being made one
    key = F.shiftleft(F.xxhash64("fset", "tile"), 48).bitwiseOR(F.least(F.sqrt(F.col("d2").cast("double")) * F.lit(1 << 16), F.lit((1 << 48) - 1)).cast("long"))
    run = dealt.withColumn("key", key).sortWithinPartitions("key").drop("key")
    out = run.withColumns(band | {"is_nn": (F.shiftright("tile", 2 * BITS) == 1) & (F.monotonically_increasing_id() >= 0)}).drop("tile")
    out.write.mode(mode).option("compression", CODEC).partitionBy(*TILE).parquet(path)


def write(pairs: DataFrame, path: str, max_radius: float | None = None, state: str | None = None, metric: str = "euclid", together: bool = False, ordered: bool = False) -> PairIndex:
    """A first or a further version of the index at ``path``. ``pairs`` is evaluated once, for the copy by object,
    which the tiles are then cut from; they are not shuffled for it if the rows of an object are ``together`` in a
    partition already, and not sorted if its objects are ``ordered``, too. Rows are dealt by tile, a tile with very many ties to several tasks, and sorted for tight page
    statistics. What follows from other columns (d, and of a tile is_nn) is not sent along, and d is not stored."""
    spark = pairs.sparkSession
    version = (latest(spark, path) or 0) + 1
    # by hash, since range edges would be sampled from a further evaluation
    dealt = pairs.drop("d") if together else pairs.drop("d").repartition("obj_id")
    sorted_rows = dealt if together and ordered else dealt.sortWithinPartitions("obj_id", "fset", "d2")
    part, place = F.spark_partition_id().cast("long"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    sorted_rows.withColumn("page", part * F.lit(1 << 33) + F.floor(place / PAGE_ROWS).cast("long")).write.mode("overwrite").option("compression", CODEC).parquet(f"{path}/objects/version={version}")
    stored = spark.read.schema(pairs.drop("d").schema).parquet(f"{path}/objects/version={version}").withColumn("d", distance())
    tiles = f"{path}/tiles/version={version}"
    tiled, slices = banded(stored)
    turns = portions(slices)
    with brief_shuffles(spark):  # a portion's goes before the next one comes
        for i, numbers in enumerate(turns or [[]]):
            _write_tiles(portion(tiled, numbers) if len(turns) > 1 else tiled, tiles, "append" if i else "overwrite")
    # the bands are not worked out a second time
    written = spark.read.schema("obj_id bigint, feat_id bigint, d2 bigint, w double, is_nn boolean, fset int, nearest int, wband int, dband int").parquet(tiles)
    manifest = manifest_of(with_distance(written)).withColumns({"max_radius": F.lit(max_radius).cast("double"), "metric": F.lit(metric)})
    if state is not None:
        manifest = manifest.withColumn("state", F.lit(state))
    manifest.coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest/version={version}")
    return PairIndex(spark, path, version, max_radius, metric)


def latest(spark: SparkSession, path: str) -> int | None:
    try:
        found = spark.read.parquet(f"{path}/manifest").select(F.max("version")).first()[0]
    except AnalysisException as e:
        if "PATH_NOT_FOUND" in str(e) or "UNABLE_TO_INFER_SCHEMA" in str(e):
            return None
        raise
    return None if found is None else int(found)


def stream_state(spark: SparkSession, path: str) -> dict:
    """The newest state that a version names: last applied batch of each stream, and the folder of scores."""
    rows = spark.read.option("mergeSchema", "true").parquet(f"{path}/manifest")
    found = rows.where("state is not null").agg(F.max_by("state", "version")).first()[0] if "state" in rows.columns else None
    return json.loads(found) if found else {"applied": {}, "scores": None}


def open_index(spark: SparkSession, path: str, version: int | None = None) -> PairIndex:
    version = latest(spark, path) if version is None else version
    if version is None:
        raise FileNotFoundError(f"no pair index at {path}")
    return PairIndex(spark, path, version)

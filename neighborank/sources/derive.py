"""Objects and features from the given tables, which have no places: places are integer hashes of keys, the
same in Spark and in SQL. Uniform places (un), places clustered around 25 centres that objects and features
share (cn), and the given embeddings as a third, real set of places (rl)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed constants of the place hash: modulus, then (factor, per salt) for each coefficient.
HASH_X = (1_000_003, (7919, 97), (104_729, 15_013), (15_485, 131), (350_377, 17))
HASH_Y = (1_000_033, (27_644, 89), (611_953, 7_013), (86_028, 113), (49_979, 19))
CENTRE_SALT, SPREAD_SALTS, SPREAD = 9, (10, 20, 30), 150_000
OBJECT_SALTS = {"customer": 0, "orders": 4, "lineitem": 5}
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
SETS = {"supplier": 1, "part": 2, **{e: 3 + i for i, e in enumerate(EVENT_TYPES)}, "labels": 8, "embeddings": 9}
FEATURE_SALTS = {"supplier": 1, "part": 2, **dict.fromkeys(EVENT_TYPES, 3), "labels": 6}


def place_hash(key: Column, axis: tuple, salt: int) -> Column:
    m, (a, a1), (b, b1), (c, c1), (d, d1) = axis
    A, B, C, D = (F.lit(v + s * salt).cast("long") for v, s in ((a, a1), (b, b1), (c, c1), (d, d1)))
    u = (key.cast("long") * A + B) % m
    return ((u * u % m) * C + u * D + B) % m


def un_place(key: Column, salt: int) -> tuple[Column, Column]:
    return place_hash(key, HASH_X, salt), place_hash(key, HASH_Y, salt)


def cn_place(key: Column, nation: Column, salt: int, rep: int = 0) -> tuple[Column, Column]:
    out = []
    for axis in (HASH_X, HASH_Y):
        centre = place_hash(nation, axis, CENTRE_SALT + 100 * rep)
        bell = sum((place_hash(key, axis, salt + s) for s in SPREAD_SALTS[1:]), place_hash(key, axis, salt + SPREAD_SALTS[0]))
        at = centre + F.floor(bell / 10).cast("long") - SPREAD
        out.append(F.least(F.lit(axis[0] - 1).cast("long"), F.greatest(F.lit(0).cast("long"), at)))
    return out[0], out[1]


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _placed(df: DataFrame, key: str, nation: Column, salt: int, mode: str, rep: int) -> tuple[Column, Column]:
    if mode == "un":
        return un_place(F.col(key), salt + 100 * rep)
    if mode == "cn":
        return cn_place(F.col(key), nation, salt + 100 * rep, rep)
    raise ValueError(f"unknown mode {mode}")


def _embedding(n: int) -> Column:
    return F.element_at("embedding", n).cast("double")


def objects(spark: SparkSession, sf_dir: str, table: str = "customer", mode: str = "un", rep: int = 0) -> DataFrame:
    """(obj_id, x, y) and, of customers, segment."""
    if table == "embeddings":
        x, y = (F.floor((_embedding(i) + 1) * 500_000).cast("long") for i in (1, 2))
        return _read(spark, sf_dir, table).where("label < 5").select(F.col("vec_id").cast("long").alias("obj_id"), x.alias("x"), y.alias("y"))
    if table == "customer":
        df = _read(spark, sf_dir, table).select("c_custkey", "c_nationkey", F.col("c_mktsegment").alias("segment"))
        key, nation, more = "c_custkey", F.col("c_nationkey").cast("long"), ["segment"]
    elif table == "orders":
        df = _read(spark, sf_dir, table).select("o_orderkey", "o_custkey")
        if mode == "cn":
            df = df.join(_read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey"), "o_custkey")
        key, nation, more = "o_orderkey", F.col("c_nationkey").cast("long") if mode == "cn" else F.lit(0), []
    elif table == "lineitem":
        line = F.col("l_orderkey").cast("long") * 8 + F.col("l_linenumber").cast("long")
        df = _read(spark, sf_dir, table).select(line.alias("key")).distinct()
        key, nation, more = "key", F.col("key") % 25, []
    else:
        raise ValueError(f"no objects in {table}")
    x, y = _placed(df, key, nation, OBJECT_SALTS[table], mode, rep)
    return df.select(F.col(key).cast("long").alias("obj_id"), x.alias("x"), y.alias("y"), *more)


def features(spark: SparkSession, sf_dir: str, sets=("supplier", "part"), mode: str = "un", rep: int = 0, every: int = 1) -> DataFrame:
    """(fset, feat_id, x, y, w) of the named sets; ``every`` keeps the keys it divides."""
    out = None
    events = [s for s in sets if s in EVENT_TYPES]
    for name in [s for s in sets if s not in EVENT_TYPES] + (["events"] if events else []):
        one = _events(spark, sf_dir, events, mode, rep) if name == "events" else _one_set(spark, sf_dir, name, mode, rep)
        out = one if out is None else out.unionByName(one)
    return out if every == 1 else out.where(F.col("feat_id") % every == 0)


def _one_set(spark: SparkSession, sf_dir: str, name: str, mode: str, rep: int) -> DataFrame:
    if name == "embeddings":
        x, y = (F.floor((_embedding(i) + 1) * 500_000).cast("long") for i in (1, 2))
        df = _read(spark, sf_dir, name).where("label >= 5")
        return df.select(F.lit(SETS[name]).alias("fset"), F.col("vec_id").cast("long").alias("feat_id"), x.alias("x"), y.alias("y"), ((_embedding(3) + 1) / 2).alias("w"))
    if name == "supplier":
        df = _read(spark, sf_dir, name)
        key, nation, w = "s_suppkey", F.col("s_nationkey").cast("long"), (F.round(F.col("s_acctbal") * 100) + 100_000) / F.lit(1_100_000.0)
    elif name == "part":
        df = _read(spark, sf_dir, name)
        key, nation, w = "p_partkey", (F.col("p_partkey").cast("long") * 7) % 25, F.round((F.col("p_retailprice") - 900) * 10) / F.lit(1000.0)
    elif name == "labels":
        df = _read(spark, sf_dir, "documents").select("doc_id").join(_read(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id")
        key, nation, w = "doc_id", F.col("doc_id") % 25, F.col("quality").cast("double")
    else:
        raise ValueError(f"no feature set {name}")
    x, y = _placed(df, key, nation, FEATURE_SALTS[name], mode, rep)
    return df.select(F.lit(SETS[name]).alias("fset"), F.col(key).cast("long").alias("feat_id"), x.alias("x"), y.alias("y"), w.alias("w"))


def event_score(value: Column) -> Column:
    return F.least(F.round(value * 100), F.lit(50_000.0)) / F.lit(50_000.0)


def _events(spark: SparkSession, sf_dir: str, types: list[str], mode: str, rep: int) -> DataFrame:
    df = _read(spark, sf_dir, "events").where(F.col("event_type").isin(*types)).select("event_id", "event_type", "user_id", "value")
    fset = F.lit(0)
    for t in types:
        fset = F.when(F.col("event_type") == t, F.lit(SETS[t])).otherwise(fset)
    x, y = _placed(df, "event_id", F.col("user_id").cast("long") % 25, 3, mode, rep)
    return df.select(fset.alias("fset"), F.col("event_id").cast("long").alias("feat_id"), x.alias("x"), y.alias("y"), event_score(F.col("value")).alias("w"))

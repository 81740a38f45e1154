"""Secret scans over an incremental blob ledger, in DataFrame functions only.

Every text is addressed by the SHA-256 of its content. A ledger table keeps, for each blob, the rules (by
name and version) it was scanned with and what they found. A scan takes only (blob, rule version) pairs the
ledger lacks, appends its findings to it, and joins the ledger back to every path.

Cases: a null text is the empty blob; equal texts are scanned once however many paths or versions hold them;
null or repeated ids keep a row each; an empty table appends nothing.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, scratch, text_or_empty


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    measured: int  # the group whose length counts
    least: int
    version: int = 1

    @property
    def key(self) -> str:
        return f"{self.kind}@{self.version}"


def either_case(words: str) -> str:
    return "".join(f"[{c.lower()}{c.upper()}]" if c.isalpha() else c for c in words)


#: Fixed patterns of the base kinds, in the order of their listing, then those this method adds.
ASSIGN = "(" + "|".join(map(either_case, ("password", "passwd", "secret", "token", "api_?key"))) + r""")["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
BASE = (Rule("assign", ASSIGN, 2, 12), Rule("access", "AKIA[A-Z0-9]{14,}", 0, 18), Rule("hex", "[0-9a-f]{16,}", 0, 16))
ADDED = (Rule("pem", "-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1), Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]*", 0, 1), Rule("forge", "gh[pousr]_[A-Za-z0-9]{30,}", 0, 1))
RULES = BASE + ADDED
FOUND = "array<struct<start:int,kind_no:int,end:int,rule:string>>"


def found_by(rule: Rule, number: int, text: Column) -> Column:
    """Spans of the rule's matches. What lies between matches gives their offsets: pieces and matches
    alternate, so a running sum of their lengths (code points) is all that is needed."""
    pattern = F.lit(rule.pattern)
    pieces = F.split(text, rule.pattern, -1)
    whole = F.regexp_extract_all(text, pattern, F.lit(0))
    counted = F.regexp_extract_all(text, pattern, F.lit(rule.measured)) if rule.measured else whole
    rows = F.transform(whole, lambda m, i: F.struct(F.length(F.get(pieces, i)).alias("gap"), F.length(m).alias("len"), F.length(F.get(counted, i)).alias("size")))
    start = F.struct(F.lit(0).alias("at"), F.array().cast(FOUND).alias("spans"))

    def step(acc, m):
        begin = acc["at"] + m["gap"]
        end = begin + m["len"]
        span = F.struct(begin.alias("start"), F.lit(number).alias("kind_no"), end.alias("end"), F.lit(rule.key).alias("rule"))
        return F.struct(end.alias("at"), F.when(m["size"] >= rule.least, F.array_append(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    return F.when(text.rlike(rule.pattern), F.aggregate(rows, start, step)["spans"]).otherwise(F.array().cast(FOUND))


def open_ledger(spark, path: str) -> DataFrame | None:
    try:
        return spark.read.schema(f"blob string, rules array<string>, found {FOUND}").parquet(path)
    except AnalysisException as e:
        if "PATH_NOT_FOUND" in str(e):
            return None
        raise


def unseen(blobs: DataFrame, ledger: DataFrame | None, rules) -> DataFrame:
    """Blobs with at least one rule version not in the ledger, and the rule keys already there."""
    one = blobs.groupBy("blob").agg(F.min("doc_id").alias("rep"))
    if ledger is None:
        return one.withColumn("had", F.array().cast("array<string>"))
    had = ledger.select("blob", F.explode("rules").alias("r")).groupBy("blob").agg(F.collect_set("r").alias("had"))
    keys = F.array(*[F.lit(r.key) for r in rules])
    return one.join(had, "blob", "left").withColumn("had", F.coalesce("had", F.array().cast("array<string>"))).where(F.size(F.array_except(keys, F.col("had"))) > 0)


def addressed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", text_or_empty().alias("text"), F.sha2(text_or_empty(), 256).alias("blob"))


def ledger(docs: DataFrame, ledger_path: str | None = None, rules=RULES) -> DataFrame:
    """(blob, found) for every blob of ``docs`` (doc_id, text) and those scanned before; what was not yet
    scanned is, and is appended to the ledger at ``ledger_path`` (a fresh one in the shared folder by default)."""
    spark = docs.sparkSession
    path = ledger_path or scratch(spark, "blob-ledger")
    blobs = addressed(docs)
    todo = cut(unseen(blobs, open_ledger(spark, path), rules), "unseen-blobs")
    t = blobs.alias("t").join(todo.alias("u"), (F.col("t.doc_id").eqNullSafe(F.col("u.rep"))) & (F.col("t.blob") == F.col("u.blob")))
    text = F.col("t.text")
    spans = [F.when(~F.array_contains("u.had", r.key), found_by(r, i, text)).otherwise(F.array().cast(FOUND)) for i, r in enumerate(rules)]
    keys = F.array(*[F.lit(r.key) for r in rules])
    new = t.select(F.col("t.blob").alias("blob"), F.array_except(keys, F.col("u.had")).alias("rules"), F.flatten(F.array(*spans)).alias("found"))
    new.write.mode("append").parquet(path)
    keep = F.filter(F.flatten(F.collect_set("found")), lambda x: F.array_contains(keys, x["rule"]))
    return open_ledger(spark, path).groupBy("blob").agg(F.array_distinct(keep).alias("found"))


def scan(docs: DataFrame, ledger_path: str | None = None, rules=RULES) -> DataFrame:
    """(doc_id, blob, found) for every row of ``docs``: the ledger joined back to all paths. Only blobs with
    findings are joined; they are a table of their own, so that a blob with very many paths can be split."""
    told = cut(ledger(docs, ledger_path, rules).where(F.size("found") > 0), "told-blobs")
    return addressed(docs).select("doc_id", "blob").join(told, "blob", "left").withColumn("found", F.coalesce("found", F.array().cast(FOUND)))


def redacted(docs: DataFrame, mark: str = "[secret]", rules=RULES) -> DataFrame:
    """``docs`` with every found span of its text replaced by ``mark``; n_chars follows, where there is one.
    Texts without findings, null ones included, stay as they are."""
    known = cut(ledger(docs, None, rules).where(F.size("found") > 0).select(F.col("blob").alias("__blob"), F.col("found").alias("__found")), "told-blobs")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"), F.sha2(text_or_empty(), 256).alias("__blob")).join(known, "__blob", "left")
    text = F.col("__row.text")
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("done"))

    def step(acc, x):
        before = F.concat(F.substring(text, acc["at"] + 1, x["start"] - acc["at"]), F.lit(mark))
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), F.when(x["start"] >= acc["at"], F.concat(acc["done"], before)).otherwise(acc["done"]).alias("done"))

    def finish(acc):
        return F.concat(acc["done"], F.substring(text, acc["at"] + 1, F.length(text)))

    clean = F.aggregate(F.array_sort("__found"), start, step, finish)
    row = F.col("__row").withField("text", clean)
    if "n_chars" in docs.columns:
        row = row.withField("n_chars", F.length(row["text"]).cast(docs.schema["n_chars"].dataType))
    return rows.select(F.when(F.col("__found").isNotNull(), row).otherwise(F.col("__row")).alias("__row")).select("__row.*")


def joined(found: Column, rules) -> Column:
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    return F.concat_ws(",", F.transform(F.array_sort(found), lambda x: F.concat_ws(":", F.get(kinds, x["kind_no"]), x["start"].cast("string"), x["end"].cast("string"))))


def digest(found: DataFrame, rules=RULES, base: int = len(BASE)) -> DataFrame:
    def of(number: int) -> Column:
        return F.size(F.filter("found", lambda x: x["kind_no"] == number)).cast("long")

    count = [of(i).alias(f"n_{r.kind}") for i, r in enumerate(rules[:base])]
    base_found = F.filter("found", lambda x: x["kind_no"] < base)
    return found.select("doc_id", *count, F.sha2(joined(base_found, rules), 256).alias("base_sha256"), joined(F.col("found"), rules).alias("spans"))


def op8_secrets(spark, sf_dir: str) -> DataFrame:
    return digest(scan(spark.read.parquet(f"{sf_dir}/documents.parquet")))


def _oracle() -> str:
    def quoted(x: str) -> str:
        return "'" + x.replace("'", "''") + "'"

    parts = []
    for i, r in enumerate(RULES):
        p = quoted(r.pattern)
        parts.append(f"""SELECT id, unnest(list_transform(range(1, len(m) + 1), lambda i: {{'start': list_sum(list_transform(pieces[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0),
          'len': length(m[i]), 'size': length(g[i])}})) AS s, {i} AS kind_no, {quoted(r.kind)} AS kind, {r.least} AS least
          FROM (SELECT id, regexp_extract_all(body, {p}) AS m, regexp_extract_all(body, {p}, {r.measured}) AS g, regexp_split_to_array(body, {p}) AS pieces FROM t WHERE regexp_matches(body, {p}))""")
    return f"""
WITH t AS (SELECT row_number() OVER () AS id, doc_id, coalesce(text, '') AS body FROM documents),
hits AS ({' UNION ALL '.join(parts)}),
spans AS (SELECT id, kind_no, kind, CAST(s.start AS BIGINT) AS b, CAST(s.start + s.len AS BIGINT) AS e FROM hits WHERE s.size >= least),
told AS (SELECT id, count(*) FILTER (WHERE kind_no = 0) AS a, count(*) FILTER (WHERE kind_no = 1) AS k, count(*) FILTER (WHERE kind_no = 2) AS h,
  string_agg(kind || ':' || b || ':' || e, ',' ORDER BY b, kind_no) FILTER (WHERE kind_no < 3) AS base,
  string_agg(kind || ':' || b || ':' || e, ',' ORDER BY b, kind_no) AS every FROM spans GROUP BY id)
SELECT doc_id, coalesce(a, 0) AS n_assign, coalesce(k, 0) AS n_access, coalesce(h, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(every, '') AS spans
FROM t LEFT JOIN told USING (id)
"""


ORACLE = _oracle()

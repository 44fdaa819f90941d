"""Removal of repeated multi-line chunks, with DataFrame functions only.

A text's lines are hashed, and a rolling hash over two line hashes makes a line a boundary where its value is
a multiple of ``divisor``; so an inserted line moves boundaries only nearby. The first and last lines of a
text are boundaries too. A chunk reaches from one boundary to the next and has both: at least two lines. Of
a chunk that occurs more than once in the table all places but the first (smallest id, then position) go. A
hash only preselects chunks; equality is decided by grouping on the chunks' text.

A repeated run of lines loses what lies between its first and its last boundary. With ``divisor`` 1 every line is a
boundary and each pair of neighbouring lines a chunk, so that all repeated runs of two lines or more go whole.

Defined results: null texts stay null with no lines; an empty text is one empty line; a text of which
every line is removed becomes empty and its row stays; rows that agree in id and text count as one row
and share its result; null ids come first; other columns, of any name, are carried along (one that has a
result column's name stays, and the result column gets ``_`` at its end).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, row_key, written

DIVISOR = 2


def line_hash(line: Column) -> Column:
    """28 bits of the line's digest, as another engine can compute them too."""
    return F.conv(F.substring(F.md5(line.cast("binary")), 1, 7), 16, 10).cast("bigint")


def boundaries(lines: str, divisor: int) -> Column:
    """Indexes of the boundary lines; ``lines`` names a column."""
    last = F.size(lines) - 1
    if divisor == 1:
        return F.sequence(F.lit(0), last)
    hashes = F.transform(lines, line_hash)
    # each line's hash with that of the line before
    rolled = F.zip_with(hashes, F.concat(F.array(F.lit(0).cast("bigint")), hashes), lambda h, before: (h + 31 * before) % 65521)
    inner = F.filter(F.transform(rolled, lambda v, i: F.when((v % divisor == 0) & (i > 0) & (i < last), i)), lambda i: i.isNotNull())
    return F.concat(F.array(F.lit(0)), inner, F.when(last > 0, F.array(last)).otherwise(F.array().cast("array<int>")))


def body(lines: str, c: Column) -> Column:
    return F.array_join(F.slice(lines, c["a"] + 1, c["z"] - c["a"] + 1), "\n")


def repeated_chunks(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", divisor: int = DIVISOR) -> DataFrame:
    """(_did, _rk, gone): first and last lines (a, z) of the chunks that each document loses."""
    keyed = docs.select(F.col(id_col).alias("_id"), F.split(F.col(text_col), "\n", -1).alias("_lines"), *row_key(id_col, text_col)).where(F.size("_lines") > 1)
    ends = keyed.withColumn("_at", boundaries("_lines", divisor))
    spans = F.transform(F.sequence(F.lit(1), F.size("_at") - 1), lambda k: F.struct(F.get("_at", k - 1).alias("a"), F.get("_at", k).alias("z")))
    cut = ends.withColumn("_spans", spans).select("_id", "_did", "_rk", F.explode(F.transform("_spans", lambda c: F.struct(c["a"].alias("a"), c["z"].alias("z"), F.xxhash64(body("_lines", c)).alias("h")))).alias("c"))
    each = cut.select("_id", "_did", "_rk", "c.a", "c.z", "c.h")
    often = each.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    # only documents with such chunks are read again, for the chunks' text
    picks = each.join(often, "h", "left_semi").groupBy("_did", "_rk").agg(F.collect_set(F.struct("a", "z", "h")).alias("picks"))
    texts = keyed.join(picks, ["_did", "_rk"]).dropDuplicates(["_did", "_rk"])
    again = texts.select("_id", "_did", "_rk", F.explode(F.transform("picks", lambda c: F.struct(c["a"].alias("a"), c["z"].alias("z"), c["h"].alias("h"), body("_lines", c).alias("body")))).alias("c"))
    again = written(again.select("_id", "_did", "_rk", "c.a", "c.z", "c.h", "c.body"), "line-chunks")
    place = F.struct("_id", "_did", "_rk", "a", "z")
    # written, so that the join can split a chunk with many copies
    first = written(again.groupBy("h", "body").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1").select("h", "body", "first"), "first-chunks")
    return again.join(first, ["h", "body"]).where(~place.eqNullSafe(F.col("first"))).groupBy("_did", "_rk").agg(F.collect_set(F.struct("a", "z")).alias("gone"))


def dedup_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", divisor: int = DIVISOR) -> DataFrame:
    """``docs`` without repeated chunks, and ``n_lines`` and ``n_removed``."""
    names = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    text = names[text_col]
    own = docs.select(*(F.col(f"`{c}`").alias(x) for c, x in names.items()))
    gone = repeated_chunks(own, id_col=names[id_col], text_col=text, divisor=divisor)
    key, rk = row_key(names[id_col], text)
    joined = own.withColumns({"_did": key, "_rk": rk}).join(gone, ["_did", "_rk"], "left")
    # only texts that lose something are put together again
    cut = F.col("gone").isNotNull()
    lines = joined.withColumn("_lines", F.split(F.col(text), "\n", -1))
    covered = F.flatten(F.transform("gone", lambda c: F.sequence(c["a"], c["z"])))
    kept = F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), covered)
    rest = lines.withColumn("_rest", F.when(cut, F.transform(kept, lambda j: F.get("_lines", j))))
    n = F.when(F.col("_lines").isNull(), 0).otherwise(F.size("_lines")).cast("bigint")
    left = F.when(cut, F.array_join("_rest", "\n")).otherwise(F.col(text))
    columns = [(left if x == text else F.col(x)).alias(c) for c, x in names.items()]
    lost = F.when(cut, F.size("_lines") - F.size("_rest")).otherwise(0).cast("bigint")
    return rest.select(*columns, n.alias(free_name(docs, "n_lines")), lost.alias(free_name(docs, "n_removed")))


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


SQL = f"""
WITH l AS (SELECT doc_id, i, len(ls) AS n, ls[i] AS line, CAST('0x' || substr(md5(ls[i]), 1, 7) AS BIGINT) AS h
    FROM (SELECT doc_id, ls, unnest(range(1, len(ls) + 1)) AS i FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents))),
e AS (SELECT *, i = 1 OR i = n OR (h + 31 * coalesce(lag(h) OVER w, 0)) % 65521 % {DIVISOR} = 0 AS b FROM l WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
s AS (SELECT doc_id, i AS a, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS z FROM e WHERE b),
c AS (SELECT s.doc_id, s.a, s.z, string_agg(l.line, chr(10) ORDER BY l.i) AS body FROM s JOIN l ON l.doc_id = s.doc_id AND l.i BETWEEN s.a AND s.z WHERE s.z IS NOT NULL GROUP BY ALL),
r AS (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, a) > 1 AS gone FROM c),
g AS (SELECT DISTINCT doc_id, unnest(range(a, z + 1)) AS i FROM r WHERE gone),
k AS (SELECT l.doc_id, count(*) AS n_lines, count(g.i) AS n_removed, string_agg(l.line, chr(10) ORDER BY l.i) FILTER (g.i IS NULL) AS kept FROM l LEFT JOIN g ON g.doc_id = l.doc_id AND g.i = l.i GROUP BY l.doc_id)
SELECT doc_id, CAST(coalesce(n_lines, 0) AS BIGINT) AS n_lines, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM documents LEFT JOIN k USING (doc_id)
"""

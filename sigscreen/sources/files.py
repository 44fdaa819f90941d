"""Collections of files: (file_id, client_id, kind, content binary)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return d.select(F.col("doc_id").alias("file_id"), F.col("source").alias("client_id"), F.lit("doc").alias("kind"), F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("content"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return d.select(F.col("page_id").alias("file_id"), F.lit("web").alias("client_id"), F.lit("page").alias("kind"), F.encode(F.coalesce("html", F.lit("")), "UTF-8").alias("content"))


def chats(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    return d.select((F.col("conv_id") * 1000 + F.col("turn")).alias("file_id"), F.col("role").alias("client_id"), F.lit("chat").alias("kind"), F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("content"))


def all_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return documents(spark, sf_dir).unionByName(pages(spark, sf_dir)).unionByName(chats(spark, sf_dir))


def random_files(spark: SparkSession, n: int, chunks: int, seed: int = 1) -> DataFrame:
    """Files of pseudo-random bytes: chained digests of (seed, file, chunk), 16 bytes each."""
    body = F.transform(F.sequence(F.lit(0), F.lit(chunks - 1)), lambda i: F.md5(F.concat_ws(":", F.lit(seed), F.col("id"), i).cast("binary")))
    return spark.range(n).select(F.col("id").alias("file_id"), F.lit("random").alias("client_id"), F.lit("random").alias("kind"), F.unhex(F.array_join(body, "")).alias("content"))


def directory(spark: SparkSession, path: str, pattern: str = "*") -> DataFrame:
    """Real files of a directory tree; Spark gives no row to a file without bytes, in which nothing is found anyway."""
    d = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", pattern).load(path)
    return d.select(F.xxhash64("path").alias("file_id"), F.lit("local").alias("client_id"), F.regexp_extract("path", r"\.([A-Za-z0-9]+)$", 1).alias("kind"), "content")


def unpack(files: DataFrame) -> DataFrame:
    """Files and, for web pages, their visible text as another file of kind ``page.text``."""
    text = F.decode("content", "UTF-8")
    plain = F.regexp_replace(F.regexp_replace(text, r"(?is)<script\b.*?</script>|<style\b.*?</style>", " "), r"(?s)<!--.*?-->|<[^>]*>", " ")
    for name, sign in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        plain = F.replace(plain, F.lit(name), F.lit(sign))
    return files.unionByName(files.where("kind = 'page'").select("file_id", "client_id", F.lit("page.text").alias("kind"), F.encode(plain, "UTF-8").alias("content")))


def sections(files: DataFrame) -> DataFrame:
    """(file_id, sec_no, digest): lines of each file."""
    lines = F.split(F.decode("content", "UTF-8"), "\n", -1)
    return files.select("file_id", F.posexplode(lines).alias("sec_no", "line")).select("file_id", "sec_no", F.md5(F.encode("line", "UTF-8")).alias("digest"))


def segments(files: DataFrame, seg_bytes: int, overlap: int) -> DataFrame:
    """Pieces of long files with ``base`` offsets; neighbours share ``overlap`` bytes (at least window - 1)."""
    n = F.octet_length("content")
    at = F.explode(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0)), F.lit(seg_bytes))).alias("base")
    return files.select("file_id", "client_id", "kind", "content", at).select("file_id", "client_id", "kind", F.substring(F.col("content"), F.col("base") + 1, F.lit(seg_bytes + overlap)).alias("content"), F.col("base").cast("bigint").alias("base"))


def signature_list(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """Signatures (sig_id, kind, pattern, digest) from a list: Parquet, JSON, CSV with a header, or text with one
    ``number:kind:value`` per line, the value being a digest or a pattern."""
    schema = "sig_id bigint, kind string, pattern string, digest string"
    if kind != "text":
        reader = spark.read.schema(schema)
        return (reader.option("header", "true") if kind == "csv" else reader).format(kind).load(path)
    x = F.split("value", ":", 3)
    rows = spark.read.text(path).select(x[0].cast("bigint").alias("sig_id"), x[1].alias("kind"), x[2].alias("v"))
    digest = F.col("kind") == "digest"
    return rows.select("sig_id", "kind", F.when(~digest, F.col("v")).alias("pattern"), F.when(digest, F.col("v")).alias("digest"))


def write_signatures(sigs: DataFrame, path: str, kind: str) -> None:
    """The list that ``signature_list`` reads."""
    if kind == "text":
        sigs.select(F.concat_ws(":", "sig_id", "kind", F.coalesce("digest", "pattern"))).write.text(path)
    else:
        w = sigs.select("sig_id", "kind", "pattern", "digest").write
        (w.option("header", "true") if kind == "csv" else w).format(kind).save(path)


def write_catalogue(tables: dict[str, DataFrame], path: str) -> None:
    for name, df in tables.items():
        df.write.mode("overwrite").parquet(f"{path}/{name}")


def write_detections(detections: DataFrame, path: str) -> None:
    detections.write.mode("overwrite").partitionBy("kind").parquet(path)

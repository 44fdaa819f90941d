"""Named queries of the engine over the given tables, and SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import bitvec, models
from .functions.hashing import FilterParams, digest_hashes, gram_hashes, np_table, positions
from .operators import baselines, confirm, exchange, metrics, narrow, screen
from .operators import catalogue as cat_
from .operators.kernels import roll_hash
from .plans import pipeline
from .sources import files as src
from .sources.shared import small_batches, written
from .streaming import streams

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
#: Small vectors, so that hash errors occur on small tables too.
P = FilterParams(1 << 16, 1 << 18, 2, 4, 12)
FLAT = FilterParams.flat(1 << 18)


def query(sql: str | None = None):
    def keep(f):
        Q[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


# ---- inputs

def docs(spark, sf):
    return src.documents(spark, sf)


def lits(spark, sf):
    """Every benchmark text as a literal signature."""
    b = spark.read.parquet(f"{sf}/benchmark.parquet").where("text is not null and text <> ''")
    return b.select(F.col("item_id").alias("sig_id"), F.lit("literal").alias("kind"), F.hex(F.encode("text", "UTF-8")).alias("pattern"), F.lit(None).cast("string").alias("digest"))


def digs(spark, sf):
    """Digests of documents marked toxic, as signatures numbered by document."""
    bad = spark.read.parquet(f"{sf}/labels.parquet").where("toxic = 1").select("doc_id")
    d = spark.read.parquet(f"{sf}/documents.parquet").join(bad, "doc_id", "left_semi")
    return d.select((F.col("doc_id") + 100_000_000).alias("sig_id"), F.lit("digest").alias("kind"), F.lit(None).cast("string").alias("pattern"), F.md5(F.encode("text", "UTF-8")).alias("digest"))


def short_lits(spark):
    words = [(1, "License"), (2, "token"), (3, "MIT Lic"), (4, "@mail3.ex")]
    return spark.createDataFrame([(300_000_000 + i, "literal", t.encode().hex().upper(), None) for i, t in words], "sig_id bigint, kind string, pattern string, digest string")


def wilds(spark, sf):
    """First 24 bytes of each benchmark text, up to 350 bytes, last 24 bytes."""
    hexed = F.col("pattern")
    return lits(spark, sf).where(F.length("pattern") >= 96).select((F.col("sig_id") + 200_000_000).alias("sig_id"), F.lit("wild").alias("kind"), F.concat(F.substring(hexed, 1, 48), F.lit("{0-350}"), F.expr("right(pattern, 48)")).alias("pattern"), "digest")


def page_wilds(spark):
    rows = [(1, b"<title>", "{0-60}", b"</title><style>"), (2, b"<a href=", "{0-200}", b"</a>"), (3, b"<form", "{0-200}", b"<input")]
    return spark.createDataFrame([(400_000_000 + i, "wild", a.hex() + g + z.hex(), None) for i, a, g, z in rows], "sig_id bigint, kind string, pattern string, digest string")


def truth(spark, sf):
    return baselines.contains_scan(docs(spark, sf), lits(spark, sf))


def clean(spark, sf):
    """Documents labelled good and not toxic, without those in which one exact pass over them finds a literal."""
    # written, so that contents are shuffled once for the pass and the result
    return without_literals(spark, sf, written(docs(spark, sf).hint("merge").join(good_ids(spark, sf), "file_id", "left_semi"), "good"))


def good_ids(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet").where("quality = 1 and toxic = 0").select(F.col("doc_id").alias("file_id"))


def without_literals(spark, sf, files):
    found = baselines.pattern_scan(files, cat_.with_runs(lits(spark, sf)))
    return files.join(written(found.select("file_id").distinct(), "not-clean"), "file_id", "left_anti")


def cat(spark, sf, sigs=None, use_df=False, p=P):
    return cat_.compile_catalogue(spark, lits(spark, sf) if sigs is None else sigs, clean(spark, sf) if use_df else None, p, use_df=use_df)


def exact_hits(files, fragments, w):
    """Files with a window equal to a fragment: the vector screen, then equality of the bytes."""
    return cat_.gram_places(fragments, files, w).select("file_id").distinct()


# ---- SQL pieces

LIT = "lit AS (SELECT item_id AS sig_id, text AS body, hex(encode(text)) AS pat FROM benchmark WHERE text <> '')"
FOUND = "found AS (SELECT doc_id AS file_id, sig_id FROM documents JOIN lit ON contains(documents.text, lit.body))"
CLEAN = "clean AS (SELECT doc_id AS file_id, hex(encode(text)) AS x FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0) AND doc_id NOT IN (SELECT file_id FROM found))"
# the table of each seed, rotated for each place of a window
TABLES = "tab AS (SELECT " + ", ".join(f"list_transform(range(0, 256), lambda b: ((CAST('0x' || substr(md5('g{t}:' || b), 1, 8) AS BIGINT) << {r}) | (CAST('0x' || substr(md5('g{t}:' || b), 1, 8) AS BIGINT) >> {32 - r})) & 4294967295) AS t{t}_{r}" for t in (1, 2) for r in range(12)) + ")"


def sql_grams(w: int) -> str:
    return f"grams AS (SELECT sig_id, 0 AS run_no, CAST(pos AS INT) AS pos, substr(pat, 2 * pos + 1, {2 * w}) AS gram FROM (SELECT *, unnest(range(0, length(pat) // 2 - {w} + 1)) AS pos FROM lit WHERE length(pat) // 2 >= {w}))"


def sql_hash(t: str, g: str = "gram", w: int = 12) -> str:
    out = "0"
    for j in range(w):
        out = f"xor({out}, {t}_{w - 1 - j}[1 + CAST('0x' || substr({g}, {2 * j + 1}, 2) AS INT)])"
    return out


def sql_pos(p: FilterParams, part: str, rel: str) -> str:
    rows = " UNION ".join(f"SELECT *, '{part}_{'near' if j < p.s else 'far'}' AS part, (h1 + {j} * h2) % {p.near_bits if j < p.s else p.far_bits} AS pos FROM {rel}" for j in range(p.k))
    return f"({rows})"


FIRST = "frag AS (SELECT sig_id, gram FROM grams WHERE pos = 0)"
HASHED = f"hfrag AS (SELECT sig_id, gram, {sql_hash('t1')} AS h1, {sql_hash('t2')} | 1 AS h2 FROM frag, tab)"
WIN = "win AS (SELECT DISTINCT doc_id AS file_id, source AS client_id, substr(x, 2 * i + 1, 24) AS gram FROM (SELECT doc_id, source, x, unnest(range(0, length(x) // 2 - 11)) AS i FROM (SELECT doc_id, source, hex(encode(text)) AS x FROM documents) WHERE length(x) >= 24))"
# the second hash only for windows whose first bit is set
HWIN = f"hwin1 AS MATERIALIZED (SELECT gram, {sql_hash('t1')} AS h1 FROM (SELECT DISTINCT gram FROM win), tab), hwin AS (SELECT gram, h1, {sql_hash('t2')} | 1 AS h2 FROM hwin1, tab WHERE h1 % {P.near_bits} IN (SELECT pos FROM bits WHERE part = 'pattern_near'))"
BITS = f"bits AS (SELECT DISTINCT part, pos FROM {sql_pos(P, 'pattern', 'hfrag')})"
PASSED = f"probe AS (SELECT gram, h1, h2, count(*) AS need, count(bits.pos) AS ok FROM {sql_pos(P, 'pattern', 'hwin')} LEFT JOIN bits USING (part, pos) GROUP BY ALL), hits AS (SELECT DISTINCT file_id, client_id, h1, h2 FROM win JOIN probe USING (gram) WHERE need = ok)"
ECHO = f"echo AS (SELECT DISTINCT part, pos FROM {sql_pos(P, 'pattern', '(SELECT DISTINCT h1, h2 FROM hits)')})"
SCREEN = ", ".join([LIT, sql_grams(12), FIRST, TABLES, HASHED, BITS, WIN, HWIN, PASSED, ECHO])
NARROWED = f"narrowed AS (SELECT sig_id FROM (SELECT sig_id, part, pos FROM {sql_pos(P, 'pattern', 'hfrag')}) LEFT JOIN (SELECT *, 1 AS e FROM echo) USING (part, pos) GROUP BY sig_id HAVING count(*) = count(e))"
LIT_SQL = f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id, sig_id FROM found"


# ---- detections: pipeline and baselines

@query(LIT_SQL)
def exact_literal_scan(spark, sf):
    return truth(spark, sf).distinct()


@query(LIT_SQL)
def pipeline_literal(spark, sf):
    return pipeline.screen_and_confirm(spark, docs(spark, sf), lits(spark, sf), clean(spark, sf)).detections.select("file_id", "sig_id").distinct()


@query(LIT_SQL)
def pipeline_screen_off(spark, sf):
    return pipeline.screen_and_confirm(spark, docs(spark, sf), lits(spark, sf), None, P, use_df=False, use_screen=False).detections.select("file_id", "sig_id").distinct()


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id FROM found")
def pipeline_files_only(spark, sf):
    return pipeline_literal(spark, sf).select("file_id").distinct()


@query(LIT_SQL)
def contains_join_rewrite(spark, sf):
    return pipeline.rewrite_contains_join(docs(spark, sf), lits(spark, sf).select("sig_id", "pattern"), P)


@query(LIT_SQL)
def plain_prescreen(spark, sf):
    return baselines.plain_prescreen(docs(spark, sf), cat_.with_runs(lits(spark, sf)), FLAT)[0]


@query(LIT_SQL)
def aho_corasick(spark, sf):
    return baselines.found_of(baselines.aho_corasick_scan(docs(spark, sf), cat_.with_runs(lits(spark, sf)))).select("file_id", "sig_id")


@query(LIT_SQL)
def wu_manber(spark, sf):
    return baselines.found_of(baselines.wu_manber_scan(docs(spark, sf), cat_.with_runs(lits(spark, sf)))).select("file_id", "sig_id")


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id, sig_id FROM found JOIN lit USING (sig_id) WHERE length(pat) >= 24")
def rabin_karp_exact(spark, sf):
    return baselines.rabin_karp_exact(docs(spark, sf), lits(spark, sf), 12)


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id, sig_id FROM found JOIN lit USING (sig_id) WHERE length(pat) >= 24")
def rabin_karp_bloom(spark, sf):
    return baselines.rabin_karp_bloom(docs(spark, sf), cat_.with_runs(lits(spark, sf)), FLAT)


DIG = "dig AS (SELECT doc_id + 100000000 AS sig_id, md5(text) AS digest FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1))"


@query(f"WITH {DIG} SELECT DISTINCT doc_id AS file_id, sig_id FROM documents JOIN dig ON md5(text) = digest")
def pipeline_digest(spark, sf):
    return pipeline.screen_and_confirm(spark, docs(spark, sf), digs(spark, sf), None, P, use_df=False).detections.select("file_id", "sig_id").distinct()


@query("WITH s AS (SELECT doc_id AS file_id, md5(unnest(string_split(text, chr(10)))) AS digest FROM documents), r AS (SELECT digest FROM s GROUP BY digest HAVING count(DISTINCT file_id) >= 2) SELECT file_id, count(*) AS n_sections FROM s JOIN r USING (digest) GROUP BY file_id")
def digest_sections(spark, sf):
    s = src.sections(docs(spark, sf))
    often = s.groupBy("digest").agg(F.countDistinct("file_id").alias("n")).where("n >= 2").select(F.xxhash64("digest").alias("sig_id"), F.lit("digest").alias("kind"), F.lit(None).cast("string").alias("pattern"), "digest")
    c = cat_.compile_catalogue(spark, often, None, P, use_df=False)
    return screen.screen_digests(s, c).join(c.digests.select("digest"), "digest").groupBy("file_id").agg(F.count("*").alias("n_sections"))


PAGES_WILD = "SELECT DISTINCT page_id AS file_id, sig_id FROM pages JOIN (VALUES (400000001, '(?s)<title>.{0,60}</title><style>'), (400000002, '(?s)<a href=.{0,200}</a>'), (400000003, '(?s)<form.{0,200}<input')) v(sig_id, re) ON regexp_matches(html, re)"


@query(
    "SELECT DISTINCT page_id AS file_id, CAST(sig_id AS BIGINT) AS sig_id FROM (SELECT page_id, hex(encode(html)) AS x FROM pages) JOIN (VALUES (400000001, "
    "'^(?:..)*?3C7469746C653E(?:..){0,60}3C2F7469746C653E3C7374796C653E'), (400000002, '^(?:..)*?3C6120687265663D(?:..){0,200}3C2F613E'), (400000003, "
    "'^(?:..)*?3C666F726D(?:..){0,200}3C696E707574')) v(sig_id, re) ON regexp_matches(x, re)"
)
def pipeline_wild_pages(spark, sf):
    p = FilterParams(1 << 16, 1 << 18, 2, 4, 7)
    return pipeline.screen_and_confirm(spark, src.pages(spark, sf), page_wilds(spark), None, p, use_df=False).detections.select("file_id", "sig_id").distinct()


WILD_SQL = f"""WITH {LIT}, w AS (SELECT sig_id + 200000000 AS sig_id, substr(pat, 1, 48) AS a, right(pat, 48) AS z FROM lit WHERE length(pat) >= 96),
d AS (SELECT doc_id AS file_id, hex(encode(text)) AS x FROM documents), c AS (SELECT * FROM d, w WHERE contains(x, a) AND contains(x, z)),
o1 AS (SELECT file_id, sig_id, i FROM (SELECT *, unnest(range(0, length(x) // 2)) AS i FROM c) WHERE substr(x, 2 * i + 1, 48) = a),
o2 AS (SELECT file_id, sig_id, i FROM (SELECT *, unnest(range(0, length(x) // 2)) AS i FROM c) WHERE substr(x, 2 * i + 1, 48) = z)
SELECT DISTINCT file_id, sig_id FROM o1 JOIN o2 USING (file_id, sig_id) WHERE o2.i - (o1.i + 24) BETWEEN 0 AND 350"""


@query(WILD_SQL)
def pipeline_wild_documents(spark, sf):
    return pipeline.screen_and_confirm(spark, docs(spark, sf), wilds(spark, sf), None, P, use_df=False).detections.select("file_id", "sig_id").distinct()


@query(WILD_SQL)
def pipeline_wild_runs_range(spark, sf):
    """Wildcards by occurrences of both runs and a range condition on the gap."""
    w = cat_.with_runs(wilds(spark, sf))
    runs = w.select("sig_id", F.posexplode("runs").alias("run_no", "r")).select("sig_id", "run_no", F.col("r.bytes").alias("body"), F.col("r.gap_min").alias("low"), F.col("r.gap_max").alias("high"))
    # occurrences come from the screen's hits: a run begins at a hit of its first window
    frag = cat_.hashed_fragments(runs.select((F.col("sig_id") * 10 + F.col("run_no")).alias("sig_id"), "run_no", F.lit(0).alias("pos"), F.substring(F.col("body"), 1, 12).alias("gram")), 12)
    maps = bitvec.to_bitmaps(bitvec.set_bits(frag, positions(F.col("h1"), F.col("h2"), P, "r")))
    d = docs(spark, sf)
    hits = screen.screen_with(spark, d, P, *bitvec.pair(maps, "r", P.near_bits, P.far_bits))
    spots = confirm.candidates(hits, frag).select("file_id", (F.col("sig_id") / 10).cast("bigint").alias("sig_id"), "run_no", "off").distinct()
    at = spots.join(runs, ["sig_id", "run_no"]).join(d.select("file_id", "content"), "file_id").where(F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.octet_length("body")) == F.col("body"))
    one, two = (at.where(F.col("run_no") == i).select("file_id", "sig_id", F.col("off").alias(f"o{i}"), F.octet_length("body").alias(f"n{i}"), F.col("low").alias(f"low{i}"), F.col("high").alias(f"high{i}")) for i in (0, 1))
    gap = F.col("o1") - (F.col("o0") + F.col("n0"))
    return one.join(two, ["file_id", "sig_id"]).where(gap.between(F.col("low1"), F.col("high1"))).select("file_id", "sig_id").distinct()


SHORT = "(VALUES (300000001, 'License'), (300000002, 'token'), (300000003, 'MIT Lic'), (300000004, '@mail3.ex')) v(sig_id, body)"


@query(f"SELECT doc_id AS file_id, CAST(sig_id AS BIGINT) AS sig_id FROM documents JOIN {SHORT} ON contains(text, body)")
def residual_scan(spark, sf):
    return pipeline.screen_and_confirm(spark, docs(spark, sf), short_lits(spark), None, P, use_df=False).detections.where("via = 'residual'").select("file_id", "sig_id")


@query(f"WITH {LIT}, f AS (SELECT doc_id AS file_id, 'doc' AS kind, text FROM documents UNION ALL SELECT page_id, 'page', html FROM pages UNION ALL SELECT conv_id * 1000 + turn, 'chat', text FROM conversations) SELECT DISTINCT file_id, kind, sig_id FROM f JOIN lit ON contains(f.text, lit.body)")
def pipeline_all_kinds(spark, sf):
    r = pipeline.screen_and_confirm(spark, src.all_kinds(spark, sf), lits(spark, sf), None, P, use_df=False)
    return r.detections.select("file_id", F.col("file_kind").alias("kind"), "sig_id").distinct()


@query(f"WITH {LIT}, {FOUND}, {DIG} SELECT DISTINCT file_id, sig_id FROM (SELECT file_id, sig_id FROM found UNION ALL SELECT doc_id, sig_id FROM documents JOIN dig ON md5(text) = digest UNION ALL SELECT doc_id, CAST(sig_id AS BIGINT) FROM documents JOIN {SHORT} ON contains(text, body))")
def pipeline_all_classes(spark, sf):
    sigs = lits(spark, sf).unionByName(digs(spark, sf)).unionByName(short_lits(spark))
    return pipeline.screen_and_confirm(spark, docs(spark, sf), sigs, None, P, use_df=False).detections.select("file_id", "sig_id").distinct()


@query(
    f"WITH {LIT}, {FOUND}, f AS (SELECT DISTINCT file_id, sig_id FROM found), l AS (SELECT doc_id AS file_id FROM documents WHERE contains(text, 'License')) "
    f"SELECT DISTINCT file_id, CAST(500000000 + sig_id // 2 AS BIGINT) AS sig_id FROM f WHERE sig_id < 40 UNION ALL SELECT file_id, 500001000 FROM l WHERE "
    f"file_id IN (SELECT doc_id FROM documents WHERE contains(text, 'MIT Lic')) OR file_id IN (SELECT file_id FROM f WHERE sig_id < 40)"
)
def logical_signatures(spark, sf):
    """Either of two literals; and a short literal together with another one, or with any of 40 literals."""
    lic, mit = 300_000_001, 300_000_003
    rules = [(500_000_000 + i, [[2 * i], [2 * i + 1]]) for i in range(20)] + [(500_001_000, [[lic, mit], *([lic, i] for i in range(40))])]
    found = pipeline.screen_and_confirm(spark, docs(spark, sf), lits(spark, sf).unionByName(short_lits(spark)), None, P, use_df=False).detections
    return cat_.logical_hits(found, rules)


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id, sig_id FROM found JOIN documents d ON d.doc_id = file_id WHERE md5(d.text) NOT IN (SELECT md5(text) FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1))")
def whitelist_filter(spark, sf):
    good = spark.read.parquet(f"{sf}/labels.parquet").where("quality = 1").select(F.col("doc_id").alias("file_id"))
    wl = docs(spark, sf).join(good, "file_id", "left_semi").select(F.md5("content").alias("digest"))
    return cat_.apply_whitelist(truth(spark, sf).distinct(), docs(spark, sf), wl)


# ---- catalogue

@query(f"WITH {LIT}, {sql_grams(12)} SELECT * FROM grams")
def signature_grams(spark, sf):
    return cat_.signature_grams(cat_.with_runs(lits(spark, sf)), 12).withColumn("gram", F.hex("gram"))


def sql_df(w: int) -> str:
    return f"{LIT}, {FOUND}, {CLEAN}, {sql_grams(w)}, cw AS (SELECT DISTINCT file_id, substr(x, 2 * i + 1, {2 * w}) AS gram FROM (SELECT *, unnest(range(0, length(x) // 2 - {w} + 1)) AS i FROM clean WHERE length(x) // 2 >= {w})), df AS (SELECT gram, count(*) AS df FROM cw WHERE gram IN (SELECT gram FROM grams) GROUP BY gram)"


@query(f"WITH {sql_df(8)} SELECT gram, df FROM df")
def doc_freq(spark, sf):
    return cat_.doc_freq(cat_.signature_grams(cat_.with_runs(lits(spark, sf)), 8), clean(spark, sf), 8).withColumn("gram", F.hex("gram"))


@query(f"WITH {sql_df(6)} SELECT DISTINCT gram FROM df")
def clean_seen(spark, sf):
    return cat_.clean_seen(cat_.signature_grams(cat_.with_runs(lits(spark, sf)), 6), clean(spark, sf), 6).select(F.hex("gram").alias("gram"))


def _fragments(spark, sf, w, use_df, max_df=0):
    grams = cat_.signature_grams(cat_.with_runs(lits(spark, sf)), w)
    return cat_.select_fragments(grams, cat_.common(grams, clean(spark, sf), w, max_df) if use_df else None)


CHOSEN = "SELECT sig_id, min(run_no) AS run_no, min(pos) AS pos, arg_min(gram, pos) AS gram FROM grams {} GROUP BY sig_id"


@query(f"WITH {sql_df(8)} {CHOSEN.format('WHERE gram NOT IN (SELECT gram FROM df)')}")
def select_fragments_zero_df(spark, sf):
    return _fragments(spark, sf, 8, True).withColumn("gram", F.hex("gram"))


@query(f"WITH {LIT}, {sql_grams(8)} {CHOSEN.format('')}")
def select_fragments_first(spark, sf):
    return _fragments(spark, sf, 8, False).withColumn("gram", F.hex("gram"))


@query(f"WITH {sql_df(8)} {CHOSEN.format('WHERE gram NOT IN (SELECT gram FROM df WHERE df > 2)')}")
def select_fragments_max_df(spark, sf):
    return _fragments(spark, sf, 8, True, 2).withColumn("gram", F.hex("gram"))


def _route_sql(w):
    return f"(WITH {sql_df(w)}, z AS (SELECT DISTINCT sig_id FROM grams WHERE gram NOT IN (SELECT gram FROM df)) SELECT {w} AS w, CASE WHEN z.sig_id IS NOT NULL THEN 'pattern' ELSE 'residual' END AS route, CASE WHEN z.sig_id IS NOT NULL THEN '' WHEN length(pat) // 2 < {w} THEN 'short' ELSE 'high_df' END AS reason, count(*) AS n FROM lit LEFT JOIN z USING (sig_id) GROUP BY ALL)"


@query(" UNION ALL ".join(map(_route_sql, (6, 8, 12))))
def residual_routing_by_window(spark, sf):
    return cat_.advise_window(cat_.with_runs(lits(spark, sf)), written(clean(spark, sf), "clean"), (6, 8, 12))


# ---- digests

DH = f"dh AS (SELECT sig_id, xor(CAST('0x' || substr(digest, 1, 8) AS BIGINT), CAST('0x' || substr(digest, 9, 8) AS BIGINT)) AS h1, xor(CAST('0x' || substr(digest, 17, 8) AS BIGINT), CAST('0x' || substr(digest, 25, 8) AS BIGINT)) | 1 AS h2 FROM dig)"


def _dh(spark, sf):
    h1, h2 = digest_hashes(F.col("digest"))
    return digs(spark, sf).withColumns({"h1": h1, "h2": h2})


@query(f"WITH {DIG}, {DH} SELECT sig_id, part, pos FROM {sql_pos(P, 'digest', 'dh')}")
def digest_positions(spark, sf):
    return bitvec.set_bits(_dh(spark, sf), positions(F.col("h1"), F.col("h2"), P, "digest"), "sig_id")


@query(f"WITH {DIG}, {DH} SELECT DISTINCT part, pos FROM {sql_pos(P, 'digest', 'dh')}")
def catalogue_bits_digest(spark, sf):
    return bitvec.set_bits(_dh(spark, sf), positions(F.col("h1"), F.col("h2"), P, "digest"))


D_ECHO = (
    f"{DIG}, {DH}, fd AS (SELECT DISTINCT md5(text) AS digest, CAST(0 AS BIGINT) AS sig_id FROM documents), fh AS (SELECT digest, xor(CAST('0x' || "
    f"substr(digest, 1, 8) AS BIGINT), CAST('0x' || substr(digest, 9, 8) AS BIGINT)) AS h1, xor(CAST('0x' || substr(digest, 17, 8) AS BIGINT), CAST('0x' || "
    f"substr(digest, 25, 8) AS BIGINT)) | 1 AS h2 FROM fd), b AS (SELECT DISTINCT part, pos, 1 AS e FROM {sql_pos(P, 'digest', 'dh')}), ok AS (SELECT "
    f"digest, h1, h2 FROM {sql_pos(P, 'digest', 'fh')} LEFT JOIN b USING (part, pos) GROUP BY ALL HAVING count(*) = count(e)), echo AS (SELECT DISTINCT "
    f"part, pos, 1 AS e FROM {sql_pos(P, 'digest', 'ok')})"
)


def _digest_hits(spark, sf):
    c = cat(spark, sf, digs(spark, sf))
    return c, screen.screen_digests(docs(spark, sf).select("file_id", F.md5("content").alias("digest")), c)


@query(f"WITH {D_ECHO} SELECT part, pos FROM echo")
def echo_bits_digest(spark, sf):
    return screen.echo(_digest_hits(spark, sf)[1], P, "digest")


@query(f"WITH {D_ECHO} SELECT sig_id FROM {sql_pos(P, 'digest', 'dh')} LEFT JOIN echo USING (part, pos) GROUP BY sig_id HAVING count(*) = count(e)")
def narrow_digest(spark, sf):
    c, hits = _digest_hits(spark, sf)
    return narrow.narrow(c.digests, screen.echo(hits, P, "digest"), P, "digest").select("sig_id")


# ---- vectors and screen

@query(f"WITH {LIT}, {sql_grams(12)}, {TABLES} SELECT gram, {sql_hash('t1')} AS h1, {sql_hash('t2')} | 1 AS h2 FROM (SELECT DISTINCT gram FROM grams), tab")
def gram_hash_values(spark, sf):
    h1, h2 = gram_hashes(F.col("gram"), 12)
    grams = cat_.signature_grams(cat_.with_runs(lits(spark, sf)), 12).select("gram").distinct()
    return grams.withColumns({"h1": h1, "h2": h2}).withColumn("gram", F.hex("gram"))


@query(f"WITH {LIT}, {sql_grams(12)} SELECT count(DISTINCT gram) AS n_windows, CAST(0 AS BIGINT) AS n_different FROM grams")
def rolling_hash_equals_direct(spark, sf):
    """Windows of all signatures, and those whose vector hash differs from the expression's."""
    @F.pandas_udf("bigint")
    def vector(g: pd.Series) -> pd.Series:
        return g.map(lambda x: int(roll_hash(np.frombuffer(bytes(x), np.uint8), len(x), np_table(1))[0]))

    grams = cat_.signature_grams(cat_.with_runs(lits(spark, sf)), 12).select("gram").distinct()
    return grams.select(vector("gram").alias("a"), gram_hashes(F.col("gram"), 12)[0].alias("b")).agg(F.count("*").alias("n_windows"), F.count(F.when(F.col("a") != F.col("b"), 1)).alias("n_different"))


@query(f"WITH {SCREEN} SELECT part, pos FROM bits")
def catalogue_bits_pattern(spark, sf):
    return cat(spark, sf).bits.where("part like 'pattern%'")


@query(f"WITH {SCREEN} SELECT DISTINCT file_id FROM hits")
def screen_suspects(spark, sf):
    return screen.screen(docs(spark, sf), cat(spark, sf)).where("off is not null").select("file_id").distinct()


@query(f"WITH {SCREEN} SELECT part, pos FROM echo")
def echo_bits_pattern(spark, sf):
    return screen.echo(screen.screen(docs(spark, sf), cat(spark, sf)).where("off is not null"), P)


@query(f"WITH {SCREEN}, {NARROWED} SELECT sig_id FROM narrowed")
def narrow_pattern(spark, sf):
    c = cat(spark, sf)
    return narrow.narrow(c.fragments, screen.echo(screen.screen(docs(spark, sf), c).where("off is not null"), P), P).select("sig_id")


@query(f"WITH {SCREEN}, {NARROWED} SELECT sig_id FROM narrowed")
def narrow_by_index(spark, sf):
    c = cat(spark, sf)
    return narrow.narrow_indexed(narrow.bit_index(c.fragments, P), screen.echo(screen.screen(docs(spark, sf), c).where("off is not null"), P))


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {WIN} SELECT sig_id FROM frag WHERE gram IN (SELECT gram FROM win)")
def narrow_lower_bound(spark, sf):
    c = cat(spark, sf)
    hits = screen.screen_with(spark, docs(spark, sf), P, c.words["pattern_near"], c.words["pattern_far"], with_gram=True)
    return narrow.narrow_exact(c.fragments, hits.where("off is not null")).select("sig_id")


@query(f"WITH {LIT} SELECT sig_id FROM lit WHERE length(pat) >= 24")
def narrow_worst_case(spark, sf):
    c = cat(spark, sf)
    return narrow.narrow(c.fragments, c.bits, P).select("sig_id")


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED}, {BITS} SELECT part, count(*) AS ones, round(count(*) / CASE WHEN part = 'pattern_near' THEN {P.near_bits}.0 ELSE {P.far_bits}.0 END, 9) AS fill FROM bits GROUP BY part")
def fill_and_popcount(spark, sf):
    ones = bitvec.popcount(bitvec.to_bitmaps(cat(spark, sf).bits.where("part like 'pattern%'")))
    return ones.select("part", "ones", F.round(F.col("ones") / F.when(F.col("part") == "pattern_near", P.near_bits).otherwise(P.far_bits), 9).alias("fill"))


GRID = "(SELECT CAST(n AS DOUBLE) AS n, CAST(m AS DOUBLE) AS m, CAST(k AS DOUBLE) AS k FROM (VALUES (1000), (10000), (100000)) a(n), (VALUES (65536), (1048576)) b(m), (VALUES (1), (2), (4), (6)) c(k))"


def _grid(spark):
    return spark.createDataFrame([(float(n), float(m), float(k)) for n in (1000, 10000, 100000) for m in (65536, 1048576) for k in (1, 2, 4, 6)], "n double, m double, k double")


@query(f"SELECT n, m, k, round(pow(1 - exp(-k * n / m), k), 9) AS fpr FROM {GRID}")
def fpr_model(spark, sf):
    return _grid(spark).select("n", "m", "k", F.round(models.fpr(F.col("n"), F.col("m"), F.col("k")), 9).alias("fpr"))


@query(f"SELECT DISTINCT n, m, round(m / n * ln(2), 9) AS best_k FROM {GRID}")
def best_k(spark, sf):
    return _grid(spark).select("n", "m", F.round(models.best_k(F.col("n"), F.col("m")), 9).alias("best_k")).distinct()


@query(f"SELECT n, m, k, round((1 - pow(1 - exp(-k * n / m), k)) / exp(-k * n / m), 6) AS probes FROM {GRID} WHERE n < 100000")
def probe_model(spark, sf):
    rho = models.fill(F.col("n"), F.col("m"), F.col("k"))
    return _grid(spark).where("n < 100000").select("n", "m", "k", F.round(models.probes_per_miss(rho, F.col("k")), 6).alias("probes"))


@query()
def probe_counters(spark, sf):
    """Probes of the partitioned filter and of a flat one with as many bits: same suspects, other costs."""
    d, out = docs(spark, sf), None
    for name, p in (("near and far", P), ("flat", FilterParams.flat(P.near_bits + P.far_bits))):
        c = cat(spark, sf, p=p)
        r = screen.counters(screen.screen(d, c)).select(F.lit(name).alias("filter"), "windows", "near_probes", "far_probes")
        out = r if out is None else out.unionByName(r)
    return out


# ---- accuracy

def _fpr_sql(w: int, use_df: bool, held: bool = True) -> str:
    pick = "WHERE gram NOT IN (SELECT gram FROM df)" if use_df else ""
    return f"(WITH {sql_df(w)}, fr AS (SELECT arg_min(gram, pos) AS gram FROM grams {pick} GROUP BY sig_id), t AS (SELECT doc_id AS file_id, hex(encode(text)) AS x FROM documents WHERE doc_id NOT IN (SELECT file_id FROM found) AND doc_id NOT IN (SELECT file_id FROM clean)), s AS (SELECT DISTINCT file_id FROM (SELECT file_id, substr(x, 2 * i + 1, {2 * w}) AS gram FROM (SELECT *, unnest(range(0, length(x) // 2 - {w} + 1)) AS i FROM t WHERE length(x) // 2 >= {w})) WHERE gram IN (SELECT gram FROM fr)) SELECT {w} AS w, {str(use_df).lower()} AS use_df, count(*) AS n_clean, count(s.file_id) AS n_false, round(count(s.file_id) / count(*), 9) AS fpr FROM t LEFT JOIN s USING (file_id))"


def false_positives(spark, sf, configs):
    """False suspects among documents that are neither clean nor infected, for pairs of window and use of
    document frequencies. Contents are read once for all windows, by clean documents and by the others."""
    with small_batches(spark):
        # contents are shuffled once, when they are marked; after that only ids are joined
        mark = good_ids(spark, sf).distinct().withColumn("good", F.lit(True))
        marked = written(docs(spark, sf).hint("merge").join(mark, "file_id", "left"), "marked")
        good = without_literals(spark, sf, marked.where("good").drop("good"))
        rest = marked.where("good is null").drop("good")
        found = written(pipeline.rewrite_contains_join(rest, lits(spark, sf).select("sig_id", "pattern")).select("file_id").distinct(), "found")
        sigs, chosen = written(cat_.with_runs(lits(spark, sf)), "patterns"), []
        for flag in sorted({use_df for _, use_df in configs}):
            windows = sorted({w for w, use_df in configs if use_df == flag})
            grams = written(_union([cat_.signature_grams(sigs, w).withColumn("w", F.lit(w)) for w in windows]), "windows")
            # a window's length is that of its bytes, so those of several lengths are never equal
            seen = written(cat_.clean_seen(grams, good, windows), "seen") if flag else None
            chosen.append(cat_.select_fragments(grams, seen, "w").withColumn("use_df", F.lit(flag)))
        fragments = written(_union(chosen), "fragments")
        places = written(cat_.gram_places(fragments, rest, [w for w, _ in configs]), "places")
    out = []
    for w, use_df in configs:
        s = places.join(fragments.where((F.col("w") == w) & (F.col("use_df") == use_df)).select("gram"), "gram", "left_semi")
        out.append(metrics.file_fpr(rest, s, found).select(F.lit(w).alias("w"), F.lit(use_df).alias("use_df"), "n_clean", "n_false", "fpr"))
    return _union(out)


def _union(frames):
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


@query(" UNION ALL ".join(_fpr_sql(w, u) for w in (6, 8) for u in (False, True)))
def fpr_df_ablation(spark, sf):
    return false_positives(spark, sf, [(w, u) for w in (6, 8) for u in (False, True)])


@query(" UNION ALL ".join(_fpr_sql(w, True) for w in (8, 10, 12)))
def fpr_window_sweep(spark, sf):
    return false_positives(spark, sf, [(w, True) for w in (8, 10, 12)])


@query(
    f"WITH {LIT}, {sql_grams(8)}, fr AS (SELECT arg_min(gram, pos) AS gram FROM grams GROUP BY sig_id), f AS (SELECT doc_id AS file_id, 'doc' AS kind, text "
    f"FROM documents UNION ALL SELECT page_id, 'page', html FROM pages), found AS (SELECT DISTINCT file_id, kind FROM f JOIN lit ON contains(f.text, "
    f"lit.body)), t AS (SELECT file_id, kind, hex(encode(text)) AS x FROM f ANTI JOIN found USING (file_id, kind)), s AS (SELECT DISTINCT file_id, kind FROM "
    f"(SELECT file_id, kind, substr(x, 2 * i + 1, 16) AS gram FROM (SELECT *, unnest(range(0, length(x) // 2 - 7)) AS i FROM t WHERE length(x) >= 16)) WHERE "
    f"gram IN (SELECT gram FROM fr)) SELECT kind, count(*) AS n_clean, count(s.file_id) AS n_false, round(count(s.file_id) / count(*), 9) AS fpr FROM t LEFT "
    f"JOIN s USING (file_id, kind) GROUP BY kind"
)
def fpr_by_kind(spark, sf):
    fr = _fragments(spark, sf, 8, False)
    out = []
    for files in (docs(spark, sf), src.pages(spark, sf)):
        found = baselines.contains_scan(files, lits(spark, sf))
        out.append(metrics.file_fpr(files, exact_hits(files, fr, 8), found, "kind"))
    return _union(out)


CV_W = 8


def cv_sql(w: int) -> str:
    return f"WITH {LIT}, {FOUND}, {CLEAN}, {sql_grams(w)}, cw AS (SELECT DISTINCT file_id, file_id % 10 AS fold, substr(x, 2 * i + 1, {2 * w}) AS gram FROM (SELECT *, unnest(range(0, length(x) // 2 - {w} + 1)) AS i FROM clean WHERE length(x) // 2 >= {w})), pres AS (SELECT DISTINCT gram, fold FROM cw WHERE gram IN (SELECT gram FROM grams)), folds AS (SELECT unnest(range(0, 10)) AS fold), fr AS (SELECT fold, sig_id, arg_min(gram, pos) AS gram FROM folds, grams WHERE NOT EXISTS (SELECT 1 FROM pres WHERE pres.gram = grams.gram AND pres.fold <> folds.fold) GROUP BY ALL), s AS (SELECT DISTINCT cw.file_id, cw.fold FROM cw JOIN fr ON cw.gram = fr.gram AND cw.fold = fr.fold), r AS (SELECT c.file_id % 10 AS fold, count(*) AS n_clean, count(s.file_id) AS n_false FROM clean c LEFT JOIN s ON s.file_id = c.file_id GROUP BY ALL) SELECT fold, n_clean, n_false, round(n_false / n_clean, 9) AS fpr FROM r"


@query(cv_sql(CV_W))
def fpr_cv10(spark, sf):
    return cv10(spark, sf, CV_W)


def cv10(spark, sf, w, files=None, seen=None):
    """False positives on each tenth of the clean files, with document frequencies of the other nine. One
    pass finds which windows occur in which folds; each fold then leaves out its own. Another pass finds the files with
    the windows so chosen, as far as these occur at all."""
    c = written(clean(spark, sf), "clean") if files is None else files
    grams = cat_.signature_grams(cat_.with_runs(lits(spark, sf)), w)
    seen = fold_grams(grams, c, w) if seen is None else seen
    presence = seen.groupBy("gram").agg(F.collect_set("fold").alias("folds"))
    each = grams.join(presence, "gram", "left").withColumn("fold", F.explode(F.array(*(F.lit(i).cast("bigint") for i in range(10)))))
    free = each.where(F.col("folds").isNull() | (F.size(F.array_except("folds", F.array("fold"))) == 0))
    chosen = free.groupBy("fold", "sig_id").agg(F.min_by("gram", F.struct("run_no", "pos")).alias("gram"))
    occur = written(chosen.select("fold", "gram").distinct().join(seen, ["fold", "gram"], "left_semi"), "occur")
    s = cat_.gram_places(occur, c, w).withColumn("fold", fold()).join(occur, ["fold", "gram"], "left_semi").select("file_id").distinct()
    return metrics.file_fpr(c.withColumn("fold", fold()), s, s.limit(0), "fold")


def fold():
    return F.col("file_id") % 10


def fold_grams(grams, files, w):
    """(fold, gram): the tenths of the files in which each window occurs."""
    return written(cat_.gram_places(grams, files, w, fold()).withColumnRenamed("key", "fold"), "seen")


# ---- measures over detections

@query(
    f"WITH {LIT}, {FOUND}, n AS (SELECT sig_id, count(*) AS detections FROM found GROUP BY sig_id) SELECT sig_id, row_number() OVER (ORDER BY detections "
    f"DESC, sig_id) AS sig_rank, detections, round(sum(detections) OVER (ORDER BY detections DESC, sig_id) / sum(detections) OVER (), 9) AS cum_share FROM n"
)
def coverage_curve(spark, sf):
    return metrics.coverage_curve(truth(spark, sf))


@query(f"WITH {LIT}, {FOUND} SELECT count(*) AS n_sigs, count(h.sig_id) AS n_hit, round(count(h.sig_id) / count(*), 9) AS share FROM lit LEFT JOIN (SELECT DISTINCT sig_id FROM found) h USING (sig_id)")
def share_signatures_hit(spark, sf):
    return metrics.share_matched(truth(spark, sf), lits(spark, sf))


@query(
    f"WITH {LIT}, {FOUND} SELECT count(*) AS n_files, count(h.file_id) AS n_infected, round(count(h.file_id) / count(*), 9) AS rate, round(sum(CASE WHEN "
    f"h.file_id IS NOT NULL THEN octet_length(encode(text)) ELSE 0 END) / sum(octet_length(encode(text))), 9) AS byte_rate FROM documents LEFT JOIN (SELECT "
    f"DISTINCT file_id FROM found) h ON file_id = doc_id"
)
def infection_rate(spark, sf):
    return metrics.infection_rate(docs(spark, sf), truth(spark, sf))


@query(
    f"WITH {LIT}, d AS (SELECT md5(text) AS digest, min(doc_id) AS file_id, any_value(text) AS text FROM documents GROUP BY digest), f AS (SELECT file_id, "
    f"sig_id FROM d JOIN lit ON contains(d.text, lit.body)) SELECT (SELECT count(*) FROM d) AS n_files, (SELECT count(DISTINCT sig_id) FROM f) AS "
    f"n_sigs_hit, round((SELECT count(DISTINCT sig_id) FROM f) / (SELECT count(*) FROM lit), 9) AS share"
)
def dedup_then_scan(spark, sf):
    d = docs(spark, sf)
    once = d.groupBy(F.md5("content").alias("digest")).agg(F.min("file_id").alias("file_id")).select("file_id")
    found = pipeline.rewrite_contains_join(d.join(once, "file_id", "left_semi"), lits(spark, sf).select("sig_id", "pattern"), P)
    n = lits(spark, sf).count()
    return once.agg(F.count("*").alias("n_files")).crossJoin(found.agg(F.countDistinct("sig_id").alias("n_sigs_hit"))).withColumn("share", F.round(F.col("n_sigs_hit") / n, 9))


@query(f"WITH {LIT}, {FOUND}, f AS (SELECT source, lang, file_id, sig_id FROM found JOIN documents ON doc_id = file_id) SELECT source, lang, count(*) AS n, grouping(source, lang) AS level FROM f GROUP BY CUBE (source, lang)")
def detections_cube(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("file_id"), "source", "lang")
    return truth(spark, sf).join(d, "file_id").cube("source", "lang").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@query(f"WITH {LIT}, {FOUND}, f AS (SELECT source, lang, file_id, sig_id FROM found JOIN documents ON doc_id = file_id) SELECT source, lang, count(*) AS n FROM f GROUP BY ROLLUP (source, lang)")
def detections_rollup(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("file_id"), "source", "lang")
    return truth(spark, sf).join(d, "file_id").rollup("source", "lang").agg(F.count("*").alias("n"))


@query(f"WITH {LIT}, {FOUND}, f AS (SELECT source, lang, sig_id FROM found JOIN documents ON doc_id = file_id) SELECT source, lang, coalesce(sig_id, -1) AS sig_id, count(*) AS n FROM f GROUP BY GROUPING SETS ((source), (lang), (lang, sig_id))")
def detections_grouping_sets(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("file_id"), "source", "lang")
    truth(spark, sf).join(d, "file_id").createOrReplaceTempView("sigscreen_found")
    return spark.sql("SELECT source, lang, coalesce(sig_id, -1) AS sig_id, count(*) AS n FROM sigscreen_found GROUP BY GROUPING SETS ((source), (lang), (lang, sig_id))")


@query(f"WITH {LIT}, {FOUND} SELECT sig_id, count(*) AS n FROM found GROUP BY sig_id ORDER BY n DESC, sig_id LIMIT 10")
def top_signatures(spark, sf):
    return truth(spark, sf).groupBy("sig_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "sig_id").limit(10)


@query(f"WITH {LIT}, {FOUND} SELECT lang, coalesce(quality, -1) AS quality, coalesce(toxic, -1) AS toxic, count(*) AS n FROM found JOIN documents d ON d.doc_id = file_id LEFT JOIN labels USING (doc_id) GROUP BY ALL")
def detections_by_lang_labels(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id", "left")
    return truth(spark, sf).join(d, F.col("file_id") == F.col("doc_id")).groupBy("lang", F.coalesce("quality", F.lit(-1)).alias("quality"), F.coalesce("toxic", F.lit(-1)).alias("toxic")).agg(F.count("*").alias("n"))


# ---- versions

SNAP = "rel AS (SELECT item_id AS sig_id, item_id % 12 AS snapshot FROM benchmark), span AS (SELECT min(date_trunc('month', o_orderdate)) AS lo FROM orders)"


@query(f"WITH {SNAP} SELECT snapshot, date_trunc('month', lo) + snapshot * INTERVAL 1 MONTH AS released, n_new, CAST(sum(n_new) OVER (ORDER BY snapshot) AS BIGINT) AS n_sigs FROM (SELECT snapshot, count(*) AS n_new FROM rel GROUP BY snapshot), span")
def catalogue_growth(spark, sf):
    from pyspark.sql import Window

    lo = spark.read.parquet(f"{sf}/orders.parquet").agg(F.min(F.date_trunc("month", "o_orderdate")).alias("lo"))
    n = lits(spark, sf).groupBy((F.col("sig_id") % 12).alias("snapshot")).agg(F.count("*").alias("n_new"))
    return n.crossJoin(F.broadcast(lo)).select("snapshot", F.expr("lo + make_ym_interval(0, cast(snapshot as int))").alias("released"), "n_new", F.sum("n_new").over(Window.orderBy("snapshot")).cast("bigint").alias("n_sigs"))


@query(
    "WITH v AS (SELECT version, lo + version * (hi - lo) // 8 AS released FROM (SELECT epoch_us(min(ts)) AS lo, epoch_us(max(ts)) AS hi FROM events), "
    "(SELECT unnest(range(0, 8)) AS version)), e AS (SELECT event_id, epoch_us(ts) AS t FROM events) SELECT event_id, version FROM e ASOF JOIN v ON e.t >= "
    "v.released"
)
def asof_catalogue_version(spark, sf):
    """The catalogue version in force when each file arrived."""
    e = spark.read.parquet(f"{sf}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    lim = e.agg(F.min(F.unix_micros("ts")).alias("lo"), F.max(F.unix_micros("ts")).alias("hi"))
    v = spark.range(8).withColumnRenamed("id", "version").crossJoin(F.broadcast(lim)).select("version", F.expr("lo + version * (hi - lo) div 8").alias("released"))
    rules = v.agg(F.array_sort(F.collect_list(F.struct("released", "version"))).alias("v"))  # a handful of versions
    at = F.filter("v", lambda x: x["released"] <= F.unix_micros("ts"))
    return e.crossJoin(F.broadcast(rules)).select("event_id", F.element_at(at, -1)["version"].alias("version"))


# ---- exchange

def _hits(spark, sf):
    c = cat(spark, sf)
    return c, screen.screen(docs(spark, sf), c)


C_ECHO = f"cecho AS (SELECT DISTINCT client_id, part, pos FROM {sql_pos(P, 'pattern', '(SELECT DISTINCT client_id, h1, h2 FROM hits)')})"
C_NARROW = f"served AS (SELECT client_id, sig_id FROM (SELECT sig_id, part, pos, count(*) OVER (PARTITION BY sig_id) AS need FROM {sql_pos(P, 'pattern', 'hfrag')}) JOIN cecho USING (part, pos) GROUP BY client_id, sig_id, need HAVING count(*) = need)"


@query(f"WITH {SCREEN}, {C_ECHO} SELECT client_id, part, pos FROM cecho")
def client_echo(spark, sf):
    return exchange.client_echo(_hits(spark, sf)[1], P)


@query(f"WITH {SCREEN}, {C_ECHO}, {C_NARROW} SELECT client_id, sig_id FROM served")
def client_narrowed(spark, sf):
    c, h = _hits(spark, sf)
    return exchange.serve(exchange.client_echo(h, P), c.fragments, P)


RLE = (
    "runs AS (SELECT {k} part, min(pos) AS start, count(*) AS len FROM (SELECT *, pos - row_number() OVER (PARTITION BY {k} part ORDER BY pos) AS g FROM "
    "{r}) GROUP BY {k} part, g), gaps AS (SELECT *, start - coalesce(lag(start + len) OVER (PARTITION BY {k} part ORDER BY start), 0) AS gap FROM runs)"
)
VAR = "CASE WHEN {0} < 128 THEN 1 WHEN {0} < 16384 THEN 2 WHEN {0} < 2097152 THEN 3 WHEN {0} < 268435456 THEN 4 ELSE 5 END"


@query(
    f"WITH {SCREEN}, {C_ECHO}, {C_NARROW}, {RLE.format(k='client_id,', r='cecho')}, up AS (SELECT client_id, CAST(sum({VAR.format('gap')} + "
    f"{VAR.format('len')}) AS BIGINT) AS echo_bytes FROM gaps GROUP BY client_id), down AS (SELECT client_id, CAST(sum(length(pat) // 2) AS BIGINT) AS "
    f"narrowed_bytes FROM served JOIN lit USING (sig_id) GROUP BY client_id) SELECT client_id, echo_bytes, coalesce(narrowed_bytes, 0) AS narrowed_bytes, "
    f"echo_bytes + coalesce(narrowed_bytes, 0) AS total_bytes FROM up LEFT JOIN down USING (client_id)"
)
def client_traffic(spark, sf):
    c, h = _hits(spark, sf)
    e = exchange.client_echo(h, P)
    return exchange.traffic(e, exchange.serve(e, c.fragments, P), c.sigs)


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT source AS client_id, file_id, sig_id FROM found JOIN documents ON doc_id = file_id JOIN lit USING (sig_id) WHERE length(pat) >= 24")
def client_detections(spark, sf):
    c, h = _hits(spark, sf)
    return exchange.client_confirm(h, exchange.serve(exchange.client_echo(h, P), c.fragments, P), docs(spark, sf), c)


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED}, {BITS}, {RLE.format(k='', r='bits')} SELECT part, start, len FROM runs")
def rle_runs(spark, sf):
    return bitvec.runs(cat(spark, sf).bits.where("part like 'pattern%'"))


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED}, {BITS}, {RLE.format(k='', r='bits')} SELECT part, CAST(sum({VAR.format('gap')} + {VAR.format('len')}) AS BIGINT) AS rle_bytes FROM gaps GROUP BY part")
def rle_bytes(spark, sf):
    return bitvec.rle_bytes(bitvec.runs(cat(spark, sf).bits.where("part like 'pattern%'")))


def _versions(spark, sf):
    return cat(spark, sf, lits(spark, sf).where("sig_id % 3 <> 0")).bits, cat(spark, sf, lits(spark, sf).where("sig_id % 3 <> 1")).bits


V2 = f"{LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED}, old AS (SELECT DISTINCT part, pos FROM {sql_pos(P, 'pattern', '(SELECT * FROM hfrag WHERE sig_id % 3 <> 0)')}), new AS (SELECT DISTINCT part, pos FROM {sql_pos(P, 'pattern', '(SELECT * FROM hfrag WHERE sig_id % 3 <> 1)')})"


@query(f"WITH {V2} SELECT part, pos, true AS now FROM (SELECT * FROM new EXCEPT SELECT * FROM old) UNION ALL SELECT part, pos, false FROM (SELECT * FROM old EXCEPT SELECT * FROM new)")
def delta_bits(spark, sf):
    return bitvec.bits_xor(*_versions(spark, sf))


@query(f"WITH {V2} SELECT part, pos FROM new")
def apply_delta(spark, sf):
    old, new = _versions(spark, sf)
    return bitvec.apply_xor(old, bitvec.bits_xor(old, new))


@query(f"WITH {V2} SELECT part, pos FROM old UNION SELECT part, pos FROM new")
def overlay_bits(spark, sf):
    """New bits laid over the old vector with bitmap or; read back as positions."""
    old, new = _versions(spark, sf)
    both = bitvec.bits_or(bitvec.to_bitmaps(old), bitvec.to_bitmaps(new))
    codes = F.transform(F.sequence(F.lit(1), F.lit(8192)), lambda i: F.conv(F.substring(F.hex("bitmap"), i, F.lit(1)), 16, 10).cast("int"))
    nibble = both.select("part", "bucket", F.posexplode(codes).alias("i", "v")).where("v > 0")
    # the second digit of a byte holds its four lower bits
    base = (F.col("bucket") - 1) * 32768 + F.floor(F.col("i") / 2) * 8 + F.when(F.col("i") % 2 == 0, 4).otherwise(0)
    return nibble.select("part", base.cast("bigint").alias("base"), "v", F.explode(F.array(*map(F.lit, range(4)))).alias("b")).where(F.expr("getbit(v, b) = 1")).select("part", (F.col("base") + F.col("b")).alias("pos"))


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED} SELECT sig_id, h1, h2 FROM hfrag")
def hash_update(spark, sf):
    return exchange.hash_update(cat(spark, sf).fragments)


@query("SELECT source AS client_id, CAST(sum(octet_length(encode(coalesce(text, '')))) AS BIGINT) AS n_bytes, count(*) AS n_files FROM documents GROUP BY source")
def ship_files_traffic(spark, sf):
    return exchange.ship_files(docs(spark, sf))


@query(f"WITH {LIT}, {DIG} SELECT 'literal' AS kind, count(*) AS n_sigs, CAST(sum(length(pat) // 2) AS BIGINT) AS n_bytes FROM lit UNION ALL SELECT 'digest', count(*), CAST(16 * count(*) AS BIGINT) FROM dig")
def ship_all_traffic(spark, sf):
    return exchange.ship_all(lits(spark, sf).unionByName(digs(spark, sf)))


@query(
    f"WITH {SCREEN}, {NARROWED}, half AS (SELECT DISTINCT part, pos FROM "
    f"{sql_pos(P, 'pattern', '(SELECT DISTINCT h1, h2 FROM hits WHERE file_id % 2 = 0)')}), n1 AS (SELECT sig_id FROM (SELECT sig_id, part, pos FROM "
    f"{sql_pos(P, 'pattern', 'hfrag')}) LEFT JOIN (SELECT *, 1 AS e FROM half) USING (part, pos) GROUP BY sig_id HAVING count(*) = count(e)) SELECT sig_id "
    f"FROM narrowed EXCEPT SELECT sig_id FROM n1"
)
def repeat_scan_fetch(spark, sf):
    c, h = _hits(spark, sf)
    h = h.where("off is not null")
    return exchange.incremental_fetch(screen.echo(h.where("file_id % 2 = 0"), P), screen.echo(h, P), c.fragments, P)


@query(f"WITH {SCREEN}, {C_ECHO}, {C_NARROW} SELECT client_id, sig_id FROM served WHERE sig_id % 2 = 1")
def client_cache(spark, sf):
    c, h = _hits(spark, sf)
    served = exchange.serve(exchange.client_echo(h, P), c.fragments, P)
    return exchange.ClientCache(served.where("sig_id % 2 = 0")).missing(served)


@query(
    f"WITH {SCREEN} SELECT part, pos FROM echo UNION SELECT 'pattern_near', CAST('0x' || substr(md5('pattern_near:1:' || i), 1, 8) AS BIGINT) % "
    f"{P.near_bits} FROM range({P.near_bits * 5 // 1000}) r(i) UNION SELECT 'pattern_far', CAST('0x' || substr(md5('pattern_far:1:' || i), 1, 8) AS BIGINT) "
    f"% {P.far_bits} FROM range({P.far_bits * 5 // 1000}) r(i)"
)
def cover_bits(spark, sf):
    return exchange.add_cover(screen.echo(_hits(spark, sf)[1].where("off is not null"), P), P, 5)


@query(f"WITH {LIT}, f AS (SELECT unnest([1, 2, 4, 6]) AS factor) SELECT factor, CAST(factor * count(*) AS BIGINT) AS n_sigs, CAST(factor * sum(length(pat) // 2) AS BIGINT) AS exact_bytes, CAST({2 * (P.near_bits + P.far_bits) // 8} AS BIGINT) AS vector_bytes FROM lit, f GROUP BY factor")
def memory_model(spark, sf):
    f = spark.createDataFrame([(x,) for x in (1, 2, 4, 6)], "factor int")
    t = lits(spark, sf).agg(F.count("*").alias("n"), F.sum(F.length("pattern") / 2).alias("b"))
    return f.crossJoin(F.broadcast(t)).select("factor", (F.col("factor") * F.col("n")).alias("n_sigs"), (F.col("factor") * F.col("b")).cast("bigint").alias("exact_bytes"), F.lit(2 * (P.near_bits + P.far_bits) // 8).cast("bigint").alias("vector_bytes"))


@query(f"WITH {LIT} SELECT count(*) AS n_new, CAST(8 * count(*) AS BIGINT) AS hash_bytes, CAST(sum(length(pat) // 2) AS BIGINT) AS pattern_bytes FROM lit WHERE sig_id % 12 = 11")
def update_cost(spark, sf):
    return lits(spark, sf).where("sig_id % 12 = 11").agg(F.count("*").alias("n_new"), (8 * F.count("*")).cast("bigint").alias("hash_bytes"), F.sum(F.length("pattern") / 2).cast("bigint").alias("pattern_bytes"))


@query()
def gzip_sizes(spark, sf):
    return exchange.publish(cat(spark, sf, lits(spark, sf).unionByName(digs(spark, sf)).unionByName(short_lits(spark))))


@query()
def privacy_report(spark, sf):
    return exchange.privacy_report(exchange.client_echo(_hits(spark, sf)[1], P), docs(spark, sf))


# ---- projected signatures

@query(
    f"WITH {LIT}, o AS (SELECT sig_id, copy, i, substr(pat, 2 * i - 1, 2) AS x, md5('1:' || copy || ':' || sig_id || ':' || i) AS k FROM (SELECT *, "
    f"unnest(range(1, length(pat) // 2 + 1)) AS i FROM lit), (SELECT unnest([1, 2]) AS copy)) SELECT CAST(sig_id * 1000 + copy + 1000000 AS BIGINT) AS "
    f"sig_id, string_agg(x, '' ORDER BY k, x) AS pattern FROM o GROUP BY sig_id, copy"
)
def project_literals(spark, sf):
    return cat_.project_literals(lits(spark, sf), 2).select("sig_id", "pattern")


@query("SELECT CAST(i + 2000000000 AS BIGINT) AS sig_id, md5('1:' || i) AS digest FROM range(5000) r(i)")
def project_digests(spark, sf):
    return cat_.project_digests(spark, 5000).select("sig_id", "digest")


# ---- streams

ARR = f"{LIT}, {FOUND}, arr AS (SELECT event_id, ts, user_id, event_id % (SELECT count(*) FROM documents) AS file_id FROM events), inf AS (SELECT DISTINCT file_id, 1 AS hit FROM found)"


@query(f"WITH {ARR} SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n, count(hit) AS n_hit FROM arr LEFT JOIN inf USING (file_id) GROUP BY ALL")
def stream_tumbling(spark, sf):
    return streams.drained(streams.tumbling(streams.arrivals(spark, sf), truth(spark, sf)), "complete")


@query(f"WITH {ARR}, s AS (SELECT time_bucket(INTERVAL 6 HOURS, ts) - o * INTERVAL 6 HOURS AS start, hit FROM arr LEFT JOIN inf USING (file_id), range(4) r(o)) SELECT start, count(*) AS n, count(hit) AS n_hit FROM s GROUP BY ALL")
def stream_sliding(spark, sf):
    return streams.drained(streams.tumbling(streams.arrivals(spark, sf), truth(spark, sf), "1 day", "6 hours"), "complete")


@query(
    f"WITH {ARR}, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM arr WINDOW w AS (PARTITION BY user_id "
    f"ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS "
    f"start, count(*) AS n FROM s GROUP BY user_id, k"
)
def stream_session(spark, sf):
    return streams.drained(streams.sessions(streams.arrivals(spark, sf)), "complete")


@query(f"WITH {ARR} SELECT count(*) AS n FROM (SELECT DISTINCT md5(text) FROM arr JOIN documents ON doc_id = file_id)")
def stream_dedup(spark, sf):
    d = docs(spark, sf).select("file_id", F.md5("content").alias("digest"))
    return streams.drained(streams.fresh(streams.arrivals(spark, sf), d), "append").agg(F.count("*").alias("n"))


@query(f"WITH {SCREEN}, {C_ECHO} SELECT client_id, part, count(*) AS ones FROM cecho GROUP BY ALL")
def stream_echo(spark, sf):
    c = cat(spark, sf)
    out = streams.drained(streams.echo_stream(streams.arrivals(spark, sf).dropDuplicates(["file_id"]), docs(spark, sf), c), "complete")
    return bitvec.popcount(out, "client_id")


# ---- SQL surface

@query(f"WITH {LIT}, {sql_grams(12)}, {TABLES} SELECT sig_id, pos, {sql_hash('t1')} AS h FROM grams, tab")
def sql_table_functions(spark, sf):
    """Windows and hashes of all signatures through the registered SQL functions."""
    from .functions.register import register

    register(spark)
    lits(spark, sf).selectExpr("sig_id", "unhex(pattern) AS body").createOrReplaceTempView("sigscreen_lits")
    return spark.sql("SELECT sig_id, g.pos, roll_hash(g.gram, 1) AS h FROM sigscreen_lits, LATERAL grams(body, 12) g")


@query("SELECT source, count(DISTINCT doc_id) AS n FROM documents GROUP BY source")
def files_by_client(spark, sf):
    return docs(spark, sf).groupBy("client_id").agg(F.countDistinct("file_id").alias("n")).withColumnRenamed("client_id", "source")


SIGNS = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "''"), ("&nbsp;", " "), ("&amp;", "&"))
PLAIN = "regexp_replace(regexp_replace(html, '(?is)<script\\b.*?</script>|<style\\b.*?</style>', ' ', 'g'), '(?s)<!--.*?-->|<[^>]*>', ' ', 'g')"
for _name, _sign in SIGNS:
    PLAIN = f"replace({PLAIN}, '{_name}', '{_sign}')"


@query(f"SELECT page_id AS file_id, 'page' AS kind, md5(coalesce(html, '')) AS digest FROM pages UNION ALL SELECT page_id, 'page.text', md5({PLAIN}) FROM (SELECT page_id, coalesce(html, '') AS html FROM pages)")
def unpacked_pages(spark, sf):
    """Pages, and what is left of them as text."""
    return src.unpack(src.pages(spark, sf)).select("file_id", "kind", F.md5("content").alias("digest"))


@query(
    f"WITH {LIT}, p AS (SELECT page_id, coalesce(html, '') AS html FROM pages), f AS (SELECT doc_id AS file_id, 'doc' AS kind, text FROM documents UNION ALL "
    f"SELECT page_id, 'page', html FROM p UNION ALL SELECT page_id, 'page.text', {PLAIN} FROM p) SELECT DISTINCT file_id, kind, sig_id FROM f JOIN lit ON "
    f"contains(f.text, lit.body)"
)
def pipeline_unpacked(spark, sf):
    """The pipeline over documents, pages and the text inside pages."""
    files = src.unpack(docs(spark, sf).unionByName(src.pages(spark, sf)))
    return pipeline.screen_and_confirm(spark, files, lits(spark, sf), None, P, use_df=False).detections.select("file_id", F.col("file_kind").alias("kind"), "sig_id").distinct()


@query("SELECT doc_id AS file_id, CAST(i * 1024 AS BIGINT) AS base, CAST(least(1035, octet_length(b) - i * 1024) AS BIGINT) AS n FROM (SELECT doc_id, b, unnest(range(0, greatest(1, (octet_length(b) + 1023) // 1024))) AS i FROM (SELECT doc_id, encode(text) AS b FROM documents))")
def segmented_files(spark, sf):
    return src.segments(docs(spark, sf), 1024, 11).select("file_id", "base", F.octet_length("content").cast("bigint").alias("n"))


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id, sig_id FROM found")
def segmented_scan(spark, sf):
    """Literals found in overlapping pieces of the files: the overlap is the longest signature less one byte."""
    c = cat(spark, sf)
    longest = c.sigs.agg(F.max(F.length("pattern") / 2)).first()[0] or 12
    pieces = src.segments(docs(spark, sf), 4096, int(longest) - 1)
    parts = pieces.select((F.col("file_id") * 1_000_000 + F.col("base") / 4096).cast("bigint").alias("file_id"), "client_id", "kind", "content")
    found = pipeline.scan(parts, c, whole_digests=False).detections
    return found.select(F.floor(F.col("file_id") / 1_000_000).alias("file_id"), "sig_id").distinct()

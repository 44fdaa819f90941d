"""Further named queries: variants of the engine's steps, streams, SQL names, sources and sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from . import queries as q
from .functions import bitvec
from .functions.hashing import FilterParams
from .operators import baselines, exchange, metrics, narrow, screen
from .operators import catalogue as cat_
from .plans import pipeline
from .queries import BITS, C_ECHO, C_NARROW, DIG, FIRST, FOUND, HASHED, LIT, LIT_SQL, NARROWED, RLE, SCREEN, TABLES, V2, VAR, WIN, P, query, sql_grams, sql_hash, sql_pos
from .sources import files as src
from .sources.shared import shared_dir, written
from .streaming import streams

# ---- confirmation, baselines, measures


@query(LIT_SQL)
def confirm_rescan(spark, sf):
    """Suspects scanned again by the exact scanner over the narrowed signatures."""
    return pipeline.screen_and_confirm(spark, q.docs(spark, sf), q.lits(spark, sf), None, P, use_df=False, rescan=True).detections.select("file_id", "sig_id").distinct()


@query(LIT_SQL)
def pipeline_groups(spark, sf):
    """Signatures compiled in groups, as for vectors that are too large to broadcast at once."""
    return pipeline.screen_and_confirm(spark, q.docs(spark, sf), q.lits(spark, sf), None, use_df=False, most_bits=2048).detections.select("file_id", "sig_id").distinct()


@query(LIT_SQL)
def pipeline_raw(spark, sf):
    """Raw mode: digests of whole files are left out, so that digest signatures find nothing."""
    sigs = q.lits(spark, sf).unionByName(q.digs(spark, sf))
    return pipeline.screen_and_confirm(spark, q.docs(spark, sf), sigs, None, P, use_df=False, whole_digests=False).detections.select("file_id", "sig_id").distinct()


@query(f"WITH {LIT}, {FOUND}, {DIG} SELECT DISTINCT file_id, sig_id FROM (SELECT file_id, sig_id FROM found UNION ALL SELECT doc_id, sig_id FROM documents JOIN dig ON md5(text) = digest)")
def exact_scan(spark, sf):
    """The exact scanner with patterns and digests."""
    return baselines.exact_scan(q.docs(spark, sf), cat_.with_runs(q.lits(spark, sf)), q.digs(spark, sf).select("sig_id", "digest"))


SERVER = "SELECT source AS client_id, count(*) AS n_files, CAST(sum(octet_length(encode(coalesce(text, '')))) AS BIGINT) AS n_bytes"


@query(f"WITH {LIT}, {FOUND}, d AS (SELECT file_id, count(DISTINCT sig_id) AS n FROM found GROUP BY file_id) {SERVER}, CAST(coalesce(sum(n), 0) AS BIGINT) AS n_detections FROM documents LEFT JOIN d ON file_id = doc_id GROUP BY source")
def server_screens_shipped(spark, sf):
    """Clients ship all files; the server screens and confirms them."""
    return exchange.server_scan(q.docs(spark, sf), q.cat(spark, sf))


@query(
    f"WITH {SCREEN}, {NARROWED}, {FOUND}, c AS (SELECT (SELECT count(*) FROM documents) AS n_files, (SELECT count(DISTINCT file_id) FROM hits) AS "
    f"n_suspects, (SELECT count(*) FROM lit) AS n_sigs, (SELECT count(*) FROM narrowed) AS n_narrowed, (SELECT count(*) FROM narrowed WHERE sig_id NOT IN "
    f"(SELECT sig_id FROM found)) AS n_needless) SELECT *, round(1 - n_suspects / n_files, 9) AS files_out, round(1 - n_narrowed / n_sigs, 9) AS sigs_out "
    f"FROM c"
)
def screen_out(spark, sf):
    """Shares of files and of signatures that screening and narrowing exclude, and signatures narrowed for nothing."""
    return metrics.screen_out(q.docs(spark, sf), q.lits(spark, sf), pipeline.screen_and_confirm(spark, q.docs(spark, sf), q.lits(spark, sf), None, P, use_df=False))


GRAM_COUNTS = "gc AS (SELECT gram, count(*) AS c FROM (SELECT substr(x, 2 * i + 1, 24) AS gram FROM (SELECT x, unnest(range(0, length(x) // 2 - 11)) AS i FROM (SELECT hex(encode(text)) AS x FROM documents) WHERE length(x) >= 24)) GROUP BY gram)"


def _probe_sql(name: str, p: FilterParams) -> str:
    bits = f"b AS (SELECT DISTINCT part, pos FROM {sql_pos(p, 'x', 'hfrag')})"
    hits = ", ".join(f"(h1 + {j} * h2) % {p.near_bits if j < p.s else p.far_bits} IN (SELECT pos FROM b WHERE part = 'x_{'near' if j < p.s else 'far'}') AS b{j}" for j in range(p.k - 1))
    before = ["true", *(" AND ".join(f"b{i}" for i in range(j)) for j in range(1, p.k))]
    total = lambda js: " + ".join(f"sum(CASE WHEN {before[j]} THEN c ELSE 0 END)" for j in js) or "0"
    return f"(WITH {bits}, t AS (SELECT c, {hits} FROM hg) SELECT '{name}' AS filter, CAST(sum(c) AS BIGINT) AS windows, CAST({total(range(p.s))} AS BIGINT) AS near_probes, CAST({total(range(p.s, p.k))} AS BIGINT) AS far_probes FROM t)"


q.SQL["probe_counters"] = f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED}, {GRAM_COUNTS}, hg AS MATERIALIZED (SELECT c, {sql_hash('t1')} AS h1, {sql_hash('t2')} | 1 AS h2 FROM gc, tab) SELECT * FROM {_probe_sql('near and far', P)} UNION ALL SELECT * FROM {_probe_sql('flat', FilterParams.flat(P.near_bits + P.far_bits))}"
q.SQL["privacy_report"] = f"WITH {SCREEN}, {C_ECHO}, {RLE.format(k='client_id,', r='cecho')}, up AS (SELECT client_id, CAST(sum({VAR.format('gap')} + {VAR.format('len')}) AS BIGINT) AS echo_bytes FROM gaps GROUP BY client_id) SELECT source AS client_id, CAST(sum(octet_length(encode(coalesce(text, '')))) AS BIGINT) AS file_bytes, any_value(coalesce(echo_bytes, 0)) AS echo_bytes FROM documents LEFT JOIN up ON client_id = source GROUP BY source"


@query(f"WITH {SCREEN}, {NARROWED}, {FOUND} SELECT DISTINCT file_id FROM hits")
def screen_suspects_sql(spark, sf):
    """The screen with native expressions only."""
    return screen.screen_sql(q.docs(spark, sf), q.cat(spark, sf).bits, P).select("file_id").distinct()


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {WIN} SELECT DISTINCT file_id FROM win WHERE gram IN (SELECT gram FROM frag)")
def screen_suspects_exact(spark, sf):
    """The screen without hash errors."""
    return screen.screen_exact_grams(q.docs(spark, sf), q._fragments(spark, sf, 12, False), 12)


@query(f"WITH {LIT} SELECT sig_id FROM lit WHERE length(pat) >= 24")
def narrow_all(spark, sf):
    """A client that asks for every signature with a fragment."""
    c = q.cat(spark, sf)
    return narrow.narrow(c.fragments, c.bits.limit(0), P, mode="all").select("sig_id")


@query(f"WITH {SCREEN}, {C_ECHO}, {C_NARROW} SELECT client_id, sig_id FROM served")
def client_narrowed_replicas(spark, sf):
    """Three replicas of the server, each with the clients that hash to it."""
    c, h = q._hits(spark, sf)
    return exchange.serve(exchange.client_echo(h, P), c.fragments, P, replicas=3)


@query(
    f"WITH {SCREEN}, {NARROWED} SELECT CAST({2 * (P.near_bits + P.far_bits) // 8} AS BIGINT) AS vector_bytes, CAST((SELECT coalesce(sum(length(pat) // 2), "
    f"0) FROM narrowed JOIN lit USING (sig_id)) AS BIGINT) AS narrowed_bytes, CAST((SELECT coalesce(sum(length(pat) // 2), 0) FROM lit WHERE length(pat) < "
    f"24) AS BIGINT) AS residual_bytes"
)
def small_client(spark, sf):
    """What a client with little memory holds: first the vectors, then the narrowed set, always the residual set."""
    c, h = q._hits(spark, sf)
    narrowed = narrow.narrow(c.fragments, screen.echo(h.where("off is not null"), P), P)
    return exchange.client_memory(c, narrowed)


@query(f"WITH {LIT}, {DIG} SELECT 'literal' AS kind, count(*) AS n FROM lit UNION ALL SELECT 'digest', greatest((SELECT count(*) FROM dig), CAST(round((SELECT count(*) FROM lit) * 0.84 / 0.16) AS BIGINT))")
def projected_mix(spark, sf):
    """Digests and literals in the shares of a real catalogue."""
    return cat_.project_catalogue(q.lits(spark, sf), q.digs(spark, sf)).groupBy("kind").agg(F.count("*").alias("n"))


@query(f"WITH {V2} SELECT part, pos FROM old EXCEPT SELECT part, pos FROM new")
def removed_bits(spark, sf):
    return bitvec.bits_minus(*q._versions(spark, sf))


PUBLISHED = f"{LIT}, {DIG}, {q.DH}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED}, pb AS (SELECT DISTINCT part, pos FROM {sql_pos(P, 'pattern', 'hfrag')} UNION ALL SELECT DISTINCT part, pos FROM {sql_pos(P, 'digest', 'dh')})"


@query(f"WITH {PUBLISHED} SELECT part AS msg, CAST(4096 * count(DISTINCT pos // 32768) AS BIGINT) AS raw_bytes FROM pb GROUP BY part UNION ALL SELECT 'residual', CAST(sum(octet_length(encode(body))) AS BIGINT) FROM (SELECT body FROM lit WHERE length(pat) < 24 UNION ALL SELECT body FROM {q.SHORT})")
def published_raw(spark, sf):
    """The initial download before compression."""
    sigs = q.lits(spark, sf).unionByName(q.digs(spark, sf)).unionByName(q.short_lits(spark))
    return exchange.publish(q.cat(spark, sf, sigs)).select("msg", "raw_bytes")


@query("WITH d AS (SELECT source, octet_length(encode(coalesce(text, ''))) AS n FROM documents) SELECT source AS client_id, quantile_cont(n, 0.5) AS median, quantile_cont(n, 0.95) AS p95, count(DISTINCT n) AS sizes FROM d GROUP BY source")
def file_size_percentiles(spark, sf):
    n = F.octet_length("content")
    return q.docs(spark, sf).groupBy("client_id").agg(F.percentile(n, 0.5).alias("median"), F.percentile(n, 0.95).alias("p95"), F.countDistinct(n).alias("sizes"))


@query(
    "SELECT source AS client_id, doc_id AS file_id, CAST(ntile(4) OVER (PARTITION BY source ORDER BY octet_length(encode(coalesce(text, ''))), doc_id) AS "
    "INT) AS quartile, count(*) OVER (PARTITION BY source ORDER BY octet_length(encode(coalesce(text, ''))) RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) "
    "AS similar FROM documents"
)
def file_size_ranks(spark, sf):
    """Quartiles of size by client, and files of about the same size."""
    d = q.docs(spark, sf).select("client_id", "file_id", F.octet_length("content").alias("n"))
    by = Window.partitionBy("client_id").orderBy("n")
    return d.select("client_id", "file_id", F.ntile(4).over(Window.partitionBy("client_id").orderBy("n", "file_id")).alias("quartile"), F.count("*").over(by.rangeBetween(-100, 100)).alias("similar"))


# ---- streams

ARR = q.ARR
ARR_SCREEN = f"{SCREEN}, {FOUND}, arr AS (SELECT event_id, ts, user_id, event_id % (SELECT count(*) FROM documents) AS file_id FROM events)"


@query(f"WITH {ARR_SCREEN} SELECT DISTINCT arr.event_id, file_id FROM arr JOIN hits USING (file_id) WHERE event_id % 100 = 0")
def stream_late_screened(spark, sf):
    """Arrivals that come two days late miss their window, but are screened like all others."""
    late = streams.delayed(streams.arrivals(spark, sf), 100, "2 days").where("late")
    found = streams.drained(streams.screened(late, q.docs(spark, sf), q.cat(spark, sf), F.col("event_id")), "append")
    return found.where("off is not null").select(F.expr("cast(client_id as bigint)").alias("event_id"), "file_id").distinct()


@query(f"WITH {ARR_SCREEN}, a AS (SELECT DISTINCT file_id FROM arr) SELECT DISTINCT file_id, sig_id FROM found JOIN a USING (file_id)")
def stream_confirmed(spark, sf):
    """Screen and confirmation of each micro-batch of arrivals."""
    return streams.confirmed(streams.arrivals(spark, sf), q.docs(spark, sf), q.cat(spark, sf))


@query(f"WITH {SCREEN}, {C_ECHO} SELECT client_id, count(*) AS ones FROM cecho GROUP BY client_id")
def stream_echo_state(spark, sf):
    """Each client's echo in keyed state that is given up after a while without arrivals."""
    got = streams.drained(streams.echo_state(streams.arrivals(spark, sf), q.docs(spark, sf), q.cat(spark, sf)), "update")
    return got.groupBy("client_id").agg(F.max("ones").alias("ones"))


@query(f"WITH {ARR}, half AS (SELECT (max(event_id) + 1) // 2 AS h FROM events) SELECT DISTINCT file_id, sig_id FROM arr JOIN found USING (file_id), half WHERE event_id >= h OR sig_id % 2 = 0")
def stream_versions(spark, sf):
    """Two slices of arrivals; between them the catalogue's version changes from the even signatures to all."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    half = (events.agg(F.max("event_id")).first()[0] + 1) // 2
    lits = q.lits(spark, sf)
    versions = [q.cat(spark, sf, lits.where("sig_id % 2 = 0")), q.cat(spark, sf)]
    return streams.with_versions(spark, [events.where(F.col("event_id") < half), events.where(F.col("event_id") >= half)], q.docs(spark, sf), versions)


@query(f"WITH {ARR}, v AS (SELECT file_id, ts + INTERVAL 10 MINUTES AS v_ts FROM arr JOIN inf USING (file_id)) SELECT event_id, file_id, count(*) AS n FROM arr JOIN v USING (file_id) WHERE v_ts BETWEEN ts AND ts + INTERVAL 1 HOUR GROUP BY ALL")
def stream_verdicts(spark, sf):
    """Arrivals with the verdicts on the same file that come within an hour."""
    bad = q.truth(spark, sf).select("file_id").distinct().withColumn("bad", F.lit(True))
    verdict = streams.arrivals(spark, sf).join(bad, "file_id").select("file_id", F.expr("ts + interval 10 minutes").alias("ts"), "bad")
    got = streams.drained(streams.verdicts(streams.arrivals(spark, sf), verdict), "append")
    return got.groupBy("event_id", "file_id").agg(F.count("*").alias("n"))


# ---- SQL names and aggregates


@query(f"WITH {SCREEN}, {C_ECHO} SELECT client_id, part, count(*) AS ones FROM cecho GROUP BY ALL")
def echo_aggregate(spark, sf):
    """Each client's echo by a grouped Arrow aggregate, and how many bits it has."""
    from .functions.register import echo_agg

    spots = exchange.client_echo(q._hits(spark, sf)[1], P)
    packed = spots.groupBy("client_id", "part").agg(echo_agg("pos").alias("vector"))
    return packed.select("client_id", "part", F.bitmap_count("vector").alias("ones"))


@query(f"WITH {LIT}, {sql_grams(12)}, {FIRST}, {TABLES}, {HASHED} SELECT sig_id, part, pos FROM {sql_pos(P, 'pattern', 'hfrag')}")
def sql_bloom_positions(spark, sf):
    from .functions.register import register

    register(spark)
    q.cat(spark, sf).fragments.createOrReplaceTempView("sigscreen_fragments")
    return spark.sql(f"SELECT DISTINCT sig_id, b.part, b.pos FROM sigscreen_fragments, LATERAL bloom_positions(h1, h2, {P.near_bits}, {P.far_bits}, {P.s}, {P.k}, 'pattern') b")


@query("SELECT doc_id AS file_id, CAST((length(text) - length(replace(text, 'License', ''))) // 7 AS BIGINT) AS n FROM documents WHERE contains(text, 'License')")
def sql_scan_hits(spark, sf):
    from .functions.register import register

    register(spark)
    q.docs(spark, sf).createOrReplaceTempView("sigscreen_files")
    return spark.sql("SELECT file_id, count(*) AS n FROM sigscreen_files, LATERAL scan_hits(content, cast('License' AS binary)) GROUP BY file_id")


# ---- sources and sinks


@query(f"WITH {LIT}, f AS (SELECT unnest(['csv', 'json', 'text', 'parquet']) AS format) SELECT format, sig_id, pat AS pattern FROM lit, f")
def signature_lists(spark, sf):
    """Signatures written as lists in four formats and read again."""
    out = []
    for kind in ("csv", "json", "text", "parquet"):
        path = f"{shared_dir(spark).rstrip('/')}/list-{uuid.uuid4().hex}"
        src.write_signatures(q.lits(spark, sf), path, kind)
        out.append(src.signature_list(spark, path, kind).select(F.lit(kind).alias("format"), "sig_id", "pattern"))
    return q._union(out)


@query(f"WITH {SCREEN} SELECT part, pos FROM bits")
def catalogue_written(spark, sf):
    """A catalogue's tables written, read again, and its bits."""
    path = f"{shared_dir(spark).rstrip('/')}/catalogue-{uuid.uuid4().hex}"
    c = q.cat(spark, sf)
    src.write_catalogue({"fragments": c.fragments, "bits": c.bits, "routes": c.routes}, path)
    return spark.read.parquet(f"{path}/bits").where("part like 'pattern%'").select("part", "pos")


@query(f"WITH {LIT}, {FOUND} SELECT DISTINCT file_id, sig_id, 'doc' AS kind FROM found")
def detections_written(spark, sf):
    """Detections written by kind of file and read again."""
    path = f"{shared_dir(spark).rstrip('/')}/detections-{uuid.uuid4().hex}"
    found = pipeline.screen_and_confirm(spark, q.docs(spark, sf), q.lits(spark, sf), None, P, use_df=False).detections
    src.write_detections(found.select("file_id", "sig_id", F.col("file_kind").alias("kind")).distinct(), path)
    return spark.read.parquet(path).select("file_id", "sig_id", F.col("kind").cast("string").alias("kind"))

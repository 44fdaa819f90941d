"""The experiments, re-expressed on the given tables: one function each, one row per configuration.

Counts, bytes and rates are deterministic; columns in seconds or MB/s are timings of this machine, of use
only as ratios. Sizes follow the tables, so the same functions run at any scale.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import queries as q
from ..functions import bitvec, models
from ..functions.hashing import FilterParams
from ..operators import baselines, exchange, metrics, narrow, screen
from ..operators import catalogue as cat_
from ..sources import files as src
from ..sources.shared import written
from . import pipeline

W: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
W12 = FilterParams(1 << 18, 1 << 20, 2, 4, 12)


def workload(f=None, *, sql: str | None = None):
    def keep(g):
        W[g.__name__] = g
        if sql:
            SQL[g.__name__] = sql
        return g

    return keep(f) if f else keep


def sigs(spark, sf, factor: int, base: int | None = None):
    """The given literals and ``factor`` - 1 projected copies."""
    own = q.lits(spark, sf)
    return own if factor == 1 else own.unionByName(cat_.project_literals(own, factor - 1))


def mixed(spark, sf, factor: float):
    """Literals and digests, 16 to 84: a part of the given literals, or all and projected ones, with as many digests
    (those of the given documents first) as make the share."""
    own = q.lits(spark, sf)
    lit = own.where(F.pmod(F.xxhash64("sig_id"), F.lit(100)) < 100 * factor) if factor < 1 else sigs(spark, sf, int(factor))
    return cat_.project_catalogue(lit, q.digs(spark, sf))


def n_bytes(files: DataFrame) -> int:
    return files.agg(F.sum(F.octet_length("content"))).first()[0] or 0


def rows(spark, data, schema):
    return spark.createDataFrame(data, schema)


GROWTH = f"""WITH {q.LIT}, {q.DIG}, l AS (SELECT sig_id % 12 AS snapshot, pat FROM lit), s AS (SELECT unnest(range(0, 12)) AS snapshot),
pre AS (SELECT min(snapshot) AS snapshot FROM (SELECT snapshot, substr(pat, 1, 2 * unnest(range(1, length(pat) // 2 + 1))) AS x FROM l) GROUP BY x)
SELECT CAST(snapshot AS BIGINT) AS snapshot, (SELECT count(*) FROM l WHERE l.snapshot <= s.snapshot) AS n_literal, (SELECT count(*) FROM dig WHERE sig_id % 12 <= s.snapshot) AS n_digest,
1 + (SELECT count(*) FROM pre WHERE pre.snapshot <= s.snapshot) AS n_states FROM s"""


@workload(sql=GROWTH)
def w01_growth_and_visits(spark, sf):
    """The catalogue by release: literals, digests, and states of the exact scanner's automaton. How many of these a
    scan visits is in w06."""
    when = (F.col("sig_id") % 12).alias("snapshot")
    lit = q.lits(spark, sf).select(when, "pattern")
    prefixes = lit.select("snapshot", F.explode(F.transform(F.sequence(F.lit(1), (F.length("pattern") / 2).cast("int")), lambda i: F.substring(F.col("pattern"), F.lit(1), 2 * i))).alias("x"))
    parts = [lit.groupBy("snapshot").agg(F.count("*").alias("n")).withColumn("what", F.lit("n_literal")), q.digs(spark, sf).groupBy(when).agg(F.count("*").alias("n")).withColumn("what", F.lit("n_digest")), prefixes.groupBy("x").agg(F.min("snapshot").alias("snapshot")).groupBy("snapshot").agg(F.count("*").alias("n")).withColumn("what", F.lit("n_states"))]
    months = spark.range(12).withColumnRenamed("id", "month")  # a dozen rows
    upto = q._union(parts).join(F.broadcast(months), F.col("snapshot") <= F.col("month")).groupBy("month").pivot("what", ["n_literal", "n_digest", "n_states"]).agg(F.sum("n"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("bigint")
    return upto.select(F.col("month").alias("snapshot"), zero("n_literal").alias("n_literal"), zero("n_digest").alias("n_digest"), (zero("n_states") + 1).alias("n_states"))


@workload(
    sql=f"WITH {q.ARR}, f AS (SELECT event_id, sig_id FROM arr JOIN found USING (file_id)), n AS (SELECT sig_id, count(*) AS detections FROM f GROUP BY sig_id) "
    f"SELECT sig_id, row_number() OVER (ORDER BY detections DESC, sig_id) AS sig_rank, detections, round(sum(detections) OVER (ORDER BY detections DESC, "
    f"sig_id) / sum(detections) OVER (), 9) AS cum_share FROM n"
)
def w02_gateway_coverage(spark, sf):
    """Arriving files: how few signatures cover all detections."""
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    arr = spark.read.parquet(f"{sf}/events.parquet").select((F.col("event_id") % n).alias("file_id"))
    return metrics.coverage_curve(arr.join(q.truth(spark, sf), "file_id"))


@workload(sql=q.SQL["dedup_then_scan"])
def w03_deduplicated_corpus(spark, sf):
    return q.dedup_then_scan(spark, sf)


@workload
def w04_throughput_by_signatures(spark, sf, factors=(0.25, 1, 4, 6)):
    """Rates of both engines over growing mixes of digests and literals, and how many times faster the screen is."""
    files, out = written(q.docs(spark, sf), "files"), []
    size = n_bytes(files)
    for f in factors:
        c = cat_.compile_catalogue(spark, written(mixed(spark, sf, f), "mixed"), None, use_df=False)
        digests = written(c.digests.select("sig_id", "digest"), "digests")
        exact = metrics.throughput(lambda: baselines.exact_scan(files, c.sigs, digests).count(), size, 2)
        screened = metrics.throughput(lambda: pipeline.scan(files, c).detections.count(), size, 2)
        n = sum(c.counts.values())
        for engine, t in (("screened", screened), ("exact", exact)):
            out.append((float(f), n, c.counts["digest", "digest"], engine, t["mb_s"], metrics.speed_up(t["sec"], exact["sec"])))
    return rows(spark, out, "factor double, n_sigs bigint, n_digest bigint, engine string, mb_s double, speed_up double")


@workload
def w05_exact_by_class(spark, sf):
    """The exact scanner with more and more digests only, and with more and more patterns besides."""
    files, out = written(q.docs(spark, sf), "files"), []
    size = n_bytes(files)
    own = written(q.digs(spark, sf).select("sig_id", "digest"), "digests")
    base = own.count()
    for kind, k in (("digest", 1), ("digest", 10), ("digest", 100), ("pattern", 1), ("pattern", 4)):
        dig = own if kind == "pattern" or k == 1 else own.unionByName(cat_.project_digests(spark, (k - 1) * base).select("sig_id", "digest"))
        s = written(cat_.with_runs(sigs(spark, sf, k)), "patterns") if kind == "pattern" else None
        kinds = ("digest", "pattern") if kind == "pattern" else ("digest",)
        t = metrics.throughput(lambda: baselines.exact_scan(files, s, dig, kinds).count(), size, 2)
        out.append((kind, k, dig.count(), 0 if s is None else s.count(), size, t["mb_s"]))
    return rows(spark, out, "sweep string, factor int, n_digest bigint, n_lit bigint, bytes bigint, mb_s double")


@workload
def w06_memory_accesses(spark, sf, factors=(1, 2, 4)):
    """Far probes of the screen against lookups of the shift table and states that the automaton visits in a task,
    as stand-ins for misses."""
    files, out = q.docs(spark, sf), []
    for f in factors:
        c = cat_.compile_catalogue(spark, sigs(spark, sf, f), None, W12, use_df=False)
        k = screen.counters(screen.screen(files, c)).first()
        lookups = baselines.wu_manber_scan(files, c.sigs).agg(F.sum("visits")).first()[0]
        states = baselines.aho_corasick_scan(files, c.sigs).agg(F.max("states")).first()[0]
        out.append((f, c.sigs.count(), k.windows, k.near_probes, k.far_probes, lookups, states))
    return rows(spark, out, "factor int, n_sigs bigint, windows bigint, near_probes bigint, far_probes bigint, exact_lookups bigint, states_visited bigint")


@workload
def w07_filter_size(spark, sf, far=(1 << 12, 1 << 14, 1 << 16, 1 << 18)):
    """Near part constant, far part growing: fill, suspects and false positives."""
    files, found, out = q.docs(spark, sf), written(q.truth(spark, sf).select("file_id").distinct(), "found"), []
    n = files.count()
    for m in far:
        p = FilterParams(1 << 10, m, 2, 4, 12)
        c = cat_.compile_catalogue(spark, q.lits(spark, sf), None, p, use_df=False)
        hits = screen.screen(files, c).where("off is not null")
        s = hits.select("file_id").distinct()
        false = s.join(found, "file_id", "left_anti").count()
        echo = screen.echo(hits, p)
        ones = {r.part: r.ones for r in bitvec.popcount(bitvec.to_bitmaps(c.bits)).collect()}
        out.append((m, ones.get("pattern_near", 0) / p.near_bits, ones.get("pattern_far", 0) / m, s.count(), false / max(1, n - found.count()), narrow.narrow(c.fragments, echo, p).count()))
    return rows(spark, out, "far_bits bigint, near_fill double, far_fill double, suspects bigint, fpr double, narrowed bigint")


@workload
def w08_step_times(spark, sf, factors=(1, 4)):
    files, out = written(src.all_kinds(spark, sf), "files"), []
    for f in factors:
        r = pipeline.screen_and_confirm(spark, files, mixed(spark, sf, f), None, W12, use_df=False, timed=True)
        steps = {k: v for k, v in r.seconds.items() if k != "build"}
        for k, v in r.seconds.items():
            out.append((f, k, v, v / sum(steps.values()) if k != "build" else None))
    return rows(spark, out, "factor int, step string, sec double, share double")


VECTORS = 2 * (q.P.near_bits + q.P.far_bits) // 8


@workload(sql=f"{q.SQL['memory_model'].replace('SELECT factor,', 'SELECT factor, round(%d / (factor * count(*)), 9) AS vector_bytes_per_sig, round(sum(length(pat) // 2) / count(*), 9) AS exact_bytes_per_sig,' % VECTORS, 1)}")
def w09_memory(spark, sf):
    per = lambda c: F.round(F.col(c) / F.col("n_sigs"), 9)
    return q.memory_model(spark, sf).withColumns({"vector_bytes_per_sig": per("vector_bytes"), "exact_bytes_per_sig": per("exact_bytes")})


@workload
def w10_small_memory_guard(spark, sf, factors=(1, 4, 16), limit: int = 16 << 20):
    """With memory for ``limit`` bytes: whether the automaton fits that the exact scanner builds, the vectors that the
    screen needs instead, and what the screened engine finds with them."""
    files, out = written(q.docs(spark, sf), "files"), []
    for f in factors:
        c = cat_.compile_catalogue(spark, sigs(spark, sf, f), None, use_df=False)
        strings = [bytes.fromhex(r.pattern) for r in c.sigs.select("pattern").collect()]
        automaton = sum(a.table.nbytes for a, _ in baselines._automata(strings))
        vectors = 2 * sum(x.nbytes for x in c.words.values())
        found = pipeline.scan(files, c).detections.select("file_id", "sig_id").distinct().count() if vectors <= limit else None
        out.append((f, len(strings), automaton, automaton <= limit, vectors, vectors <= limit, found))
    return rows(spark, out, "factor int, n_sigs bigint, automaton_bytes bigint, exact_fits boolean, vector_bytes bigint, screen_fits boolean, detections bigint")


@workload
def w11_traffic_by_kind(spark, sf):
    """Echo and signatures that travel, for random, clean and infected files."""
    c = q.cat(spark, sf)
    found = q.truth(spark, sf).select("file_id").distinct()
    sets = {"random": src.random_files(spark, 200, 256), "clean": q.clean(spark, sf), "page": src.pages(spark, sf), "infected": q.docs(spark, sf).join(found, "file_id", "left_semi")}
    out = []
    for kind, files in sets.items():
        one = written(files.withColumn("client_id", F.lit(kind)), "files")
        hits = screen.screen(one, c)
        e = exchange.client_echo(hits, q.P)
        t = exchange.traffic(e, exchange.serve(e, c.fragments, q.P), c.sigs).first()
        s = hits.where("off is not null").select("file_id").distinct().count()
        out.append((kind, one.count(), n_bytes(one), t.echo_bytes if t else 0, t.narrowed_bytes if t else 0, t.total_bytes if t else 0, s))
    return rows(spark, out, "kind string, n_files bigint, bytes bigint, echo_bytes bigint, narrowed_bytes bigint, total_bytes bigint, suspects bigint")


@workload
def w12_initial_download(spark, sf, factors=(1, 2, 4)):
    out = []
    for f in factors:
        s = sigs(spark, sf, f)
        c = cat_.compile_catalogue(spark, s, None, q.P, use_df=False)
        wire = exchange.publish(c).agg(F.sum("wire_bytes")).first()[0]
        full = s.select(exchange.gzip_bytes(F.unhex("pattern")).alias("n")).agg(F.sum("n")).first()[0]
        out.append((f, s.count(), full, wire))
    return rows(spark, out, "factor int, n_sigs bigint, full_bytes bigint, vector_bytes bigint")


@workload(sql=f"SELECT client_id, round(0.001 + total_bytes / 1e6, 6) AS sec_local, round(0.5 + total_bytes / 1e6, 6) AS sec_wan FROM ({q.SQL['client_traffic']})")
def w13_latency(spark, sf):
    t = q.client_traffic(spark, sf)
    return t.select("client_id", *(F.round(models.latency(F.col("total_bytes"), rtt, 1e6), 6).alias(f"sec_{name}") for name, rtt in (("local", 0.001), ("wan", 0.5))))


SLOTS = 1000


def sizes_by_slot(files: DataFrame) -> list[tuple[int, int]]:
    """Files and bytes by slot, which is a hash of the file's number."""
    found = {r.slot: (r.n, r.b or 0) for r in files.groupBy(slot().alias("slot")).agg(F.count("*").alias("n"), F.sum(F.octet_length("content")).alias("b")).collect()}
    return [found.get(i, (0, 0)) for i in range(SLOTS)]


def slot():
    return F.pmod(F.xxhash64("file_id"), F.lit(SLOTS))


def replicated(files: DataFrame, sizes: list[tuple[int, int]], times: float) -> tuple[DataFrame, int, int]:
    """Every file ``int(times)`` times, and for the rest the first slots once more, up to where their bytes
    come closest to it; with the number of files and of bytes."""
    whole = int(times)
    want, have, cut = (times - whole) * sum(b for _, b in sizes), 0, 0
    while cut < SLOTS and have + sizes[cut][1] / 2 < want:
        have += sizes[cut][1]
        cut += 1
    copies = F.lit(whole) + F.when(slot() < cut, 1).otherwise(0)
    many = files.withColumn("copy", F.explode(F.sequence(F.lit(1), copies))) if whole else files.where(slot() < cut).withColumn("copy", F.lit(1))
    many = many.withColumn("file_id", F.col("copy").cast("bigint") * (1 << 40) + F.col("file_id")).drop("copy")
    return many, *(whole * sum(x[i] for x in sizes) + sum(x[i] for x in sizes[:cut]) for i in (0, 1))


def infected_mix(bad: DataFrame, good: DataFrame, bad_sizes: list, good_sizes: list, pct: int) -> tuple[DataFrame, int, int, int]:
    """All clean and infected files, the side that is too small replicated until infected files have ``pct`` %
    of the bytes, with the number of files, of bytes and of infected bytes. 0 and 100 have one side only, the
    latter with as many bytes as there are clean ones; if a side has no bytes, the mix is the other side."""
    b, g = (sum(n for _, n in x) for x in (bad_sizes, good_sizes))
    if not b or not g or pct in (0, 100):
        times = (1, 0) if not g else (0, 1) if not b or not pct else (max(1.0, g / b), 0)
    else:
        ratio = pct * g / ((100 - pct) * b)
        times = (ratio, 1) if ratio >= 1 else (1, 1 / ratio)
    (x, nx, bx), (y, ny, by) = replicated(bad, bad_sizes, times[0]), replicated(good, good_sizes, times[1])
    return x.unionByName(y) if nx and ny else x if nx else y, nx + ny, bx + by, bx


@workload
def w14_infection_ratio(spark, sf, percents=(0, 10, 25, 50, 75, 100)):
    bad_ids = q.truth(spark, sf).select("file_id").distinct()
    bad, good = (written(q.docs(spark, sf).join(bad_ids, "file_id", how), how) for how in ("left_semi", "left_anti"))
    c, out = q.cat(spark, sf), []
    sizes = sizes_by_slot(bad), sizes_by_slot(good)
    for p in percents:
        mix, n, size, infected = infected_mix(bad, good, *sizes, p)
        for engine, run in (("screened", lambda: pipeline.scan(mix, c, rescan=True).detections.count()), ("exact", lambda: baselines.pattern_scan(mix, c.sigs).count())):
            t = metrics.throughput(run, size, 2)
            out.append((p, engine, size, t["mb_s"], n, infected))
    return rows(spark, out, "pct int, engine string, bytes bigint, mb_s double, n_files bigint, infected_bytes bigint")


WINDOWS = (6, 8, 10, 12, 14, 16)


@workload(sql=" UNION ALL ".join(q._fpr_sql(w, u) for w in WINDOWS[:4] for u in (False, True)))
def w15_document_frequency(spark, sf, windows=WINDOWS[:4]):
    return q.false_positives(spark, sf, [(w, use_df) for w in windows for use_df in (False, True)])


CV = " UNION ALL ".join(f"(SELECT {w} AS w, round(avg(fpr), 9) AS avg_fpr, max(fpr) AS max_fpr, (WITH {q.sql_df(w)} SELECT count(*) FROM lit WHERE sig_id NOT IN (SELECT sig_id FROM grams WHERE gram NOT IN (SELECT gram FROM df))) AS n_residual FROM ({q.cv_sql(w)}))" for w in WINDOWS)


@workload(sql=CV)
def w16_cross_validation(spark, sf, windows=WINDOWS):
    """False positives over ten folds, and the signatures without a window that clean files do not have."""
    s, c, out = written(cat_.with_runs(q.lits(spark, sf)), "patterns"), written(q.clean(spark, sf), "clean"), []
    for w in windows:
        grams = cat_.signature_grams(s, w)
        seen = q.fold_grams(grams, c, w)
        left = cat_.route(s, cat_.select_fragments(grams, seen.select("gram").distinct()), w).where("route = 'residual'").agg(F.count("*").alias("n_residual"))
        out.append(q.cv10(spark, sf, w, c, seen).agg(F.lit(w).alias("w"), F.round(F.avg("fpr"), 9).alias("avg_fpr"), F.max("fpr").alias("max_fpr")).crossJoin(F.broadcast(left)))
    return q._union(out)


@workload(sql=" UNION ALL ".join(q._fpr_sql(w, True) for w in WINDOWS))
def w17_window(spark, sf, windows=WINDOWS):
    return q.false_positives(spark, sf, [(w, True) for w in windows])


@workload
def w18_plain_prescreen(spark, sf, factors=(1, 4)):
    """Accesses outside the cache and times of the single filter against the partitioned one."""
    files, out = written(q.docs(spark, sf), "files"), []
    size = n_bytes(files)
    for f in factors:
        c = cat_.compile_catalogue(spark, sigs(spark, sf, f), None, W12, use_df=False)
        flat = FilterParams.flat(W12.near_bits + W12.far_bits)
        _, hits = baselines.plain_prescreen(files, c.sigs, flat)
        for engine, h, run in (("plain", hits, lambda c=c: baselines.plain_prescreen(files, c.sigs, flat)[0].count()), ("screened", screen.screen(files, c), lambda c=c: pipeline.scan(files, c, whole_digests=False).detections.count())):
            k = screen.counters(h).first()
            out.append((f, engine, k.far_probes, metrics.throughput(run, size, 2)["mb_s"]))
    return rows(spark, out, "factor int, engine string, far_probes bigint, mb_s double")


@workload
def w19_server_capacity(spark, sf):
    c, h = q._hits(spark, sf)
    e = written(exchange.client_echo(h, q.P), "echo")
    clients = e.select("client_id").distinct().count()
    t = metrics.throughput(lambda: exchange.serve(e, c.fragments, q.P).count(), 1, 2)
    return rows(spark, [(clients, exchange.serve(e, c.fragments, q.P).count(), clients / t["sec"])], "clients bigint, sigs_returned bigint, requests_per_s double")


_SIZE = f"CAST(sum({q.VAR.format('gap')} + {q.VAR.format('len')}) AS BIGINT)"


@workload(sql=f"WITH {q.V2}, x AS ((SELECT * FROM new EXCEPT SELECT * FROM old) UNION ALL (SELECT * FROM old EXCEPT SELECT * FROM new)) SELECT (WITH {q.RLE.format(k='', r='x')} SELECT {_SIZE} FROM gaps) AS delta_bytes, (WITH {q.RLE.format(k='', r='new')} SELECT {_SIZE} FROM gaps) AS full_bytes")
def w20_update_cost(spark, sf):
    old, new = q._versions(spark, sf)
    d = bitvec.bits_xor(old, new).select("part", "pos")
    delta = bitvec.rle_bytes(bitvec.runs(d)).agg(F.sum("rle_bytes").alias("delta_bytes"))
    full = bitvec.rle_bytes(bitvec.runs(new)).agg(F.sum("rle_bytes").alias("full_bytes"))
    return delta.crossJoin(full)


@workload
def w21_deniability(spark, sf, rates=(0, 5, 50, 100)):
    c, h = q._hits(spark, sf)
    e, out = written(screen.echo(h.where("off is not null"), q.P), "echo"), []
    for r in rates:
        covered = exchange.add_cover(e, q.P, r)
        size = bitvec.rle_bytes(bitvec.runs(covered)).agg(F.sum("rle_bytes")).first()[0]
        out.append((r, narrow.narrow(c.fragments, covered, q.P).count(), size))
    return rows(spark, out, "per_mille int, narrowed bigint, echo_bytes bigint")


@workload(
    sql=f"WITH {q.SCREEN}, {q.NARROWED}, half AS (SELECT DISTINCT part, pos FROM "
    f"{q.sql_pos(q.P, 'pattern', '(SELECT DISTINCT h1, h2 FROM hits WHERE file_id % 2 = 0)')}), n1 AS (SELECT sig_id FROM (SELECT sig_id, part, pos FROM "
    f"{q.sql_pos(q.P, 'pattern', 'hfrag')}) LEFT JOIN (SELECT *, 1 AS e FROM half) USING (part, pos) GROUP BY sig_id HAVING count(*) = count(e)) SELECT "
    f"'first' AS scan, (SELECT count(*) FROM n1) AS sigs_fetched UNION ALL SELECT 'second', (SELECT count(*) FROM (SELECT sig_id FROM narrowed EXCEPT SELECT "
    f"sig_id FROM n1))"
)
def w22_repeat_scan(spark, sf):
    c, h = q._hits(spark, sf)
    h = h.where("off is not null")
    first, second = screen.echo(h.where("file_id % 2 = 0"), q.P), screen.echo(h, q.P)
    n = narrow.narrow(c.fragments, first, q.P).count()
    return rows(spark, [("first", n), ("second", exchange.incremental_fetch(first, second, c.fragments, q.P).count())], "scan string, sigs_fetched bigint")

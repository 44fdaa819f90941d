"""Kernels against plain code, the worked example, and the pipeline against the exact scan."""

import random
import tracemalloc
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from sigscreen.functions import bitvec, models
from sigscreen.functions.hashing import FilterParams, gram_hashes, np_table, table
from sigscreen.operators import baselines, metrics, narrow, screen
from sigscreen.operators.catalogue import compile_catalogue, parse_pattern, with_runs
from sigscreen.operators.kernels import AhoCorasick, Screen, WuManber, roll_hash
from sigscreen.plans import pipeline, workloads

P4 = FilterParams(1 << 10, 1 << 12, 2, 4, 4)


def direct(data, w, seed):
    t, out = table(seed), []
    for i in range(len(data) - w + 1):
        h = 0
        for b in data[i : i + w]:
            h = ((h << 1 | h >> 31) & 0xFFFFFFFF) ^ t[b]
        out.append(h)
    return out


@pytest.mark.parametrize("w", [1, 2, 3, 4, 7, 8, 12, 13, 33])
def test_roll_hash(w):
    data = random.Random(w).randbytes(200)
    assert roll_hash(np.frombuffer(data, np.uint8), w, np_table(1)).tolist() == direct(data, w, 1)


def test_hash_expression(spark):
    data = random.Random(1).randbytes(12)
    h1, h2 = gram_hashes(F.lit(bytearray(data)), 12)
    r = spark.range(1).select(h1.alias("a"), h2.alias("b")).first()
    assert (r.a, r.b) == (direct(data, 12, 1)[0], direct(data, 12, 2)[0] | 1)


def test_multi_pattern_scanners():
    r = random.Random(5)
    for _ in range(60):
        pats = list({bytes(r.choice(b"abc") for _ in range(r.randint(1, 14))) for _ in range(r.randint(1, 12))})
        data = bytes(r.choice(b"abc") for _ in range(r.randint(0, 3000)))
        want = sorted((i, k) for i, p in enumerate(pats) for k in range(len(data)) if data.startswith(p, k))
        assert sorted(AhoCorasick(pats).scan(data)) == want
        assert sorted(WuManber(pats, strip=64).scan(data)) == want


def test_grammar():
    runs, regex = parse_pattern("6162{2-5}6364??65*66(aa|bbcc)67{3}68{-2}69{4-}6a")
    assert [r[0] for r in runs] == [b"ab", b"cd", b"e", b"f", b"g", b"h", b"i", b"j"]
    assert [r[1:] for r in runs][:5] == [(0, 0), (2, 5), (1, 1), (0, 1 << 30), (1, 2)]
    for bad in ("6", "61{5-2}62", "zz", "61(a|bb)62"):
        with pytest.raises(ValueError):
            parse_pattern(bad)


def test_bitmap_edges(spark):
    pos = [0, 1, 32766, 32767, 32768, 65535, 70000]
    bits = spark.createDataFrame([("x", p) for p in pos], "part string, pos bigint")
    words = bitvec.packed(bitvec.to_bitmaps(bits), {"x": 1 << 17})["x"]
    assert np.flatnonzero(np.unpackbits(words, bitorder="little")).tolist() == pos


def sigs_of(spark, rows):
    return spark.createDataFrame(rows, "sig_id bigint, kind string, pattern string, digest string")


def files_of(spark, rows):
    return spark.createDataFrame([(i, "c", "f", bytearray(b)) for i, b in rows], "file_id bigint, client_id string, kind string, content binary")


def test_worked_example(spark):
    h = lambda s: s.encode().hex()
    sigs = sigs_of(spark, [(1, "literal", h("abcdefgh"), None), (2, "literal", h("cdefzz"), None), (3, "literal", h("abc"), None), (4, "wild", h("wxyz") + "{0-3}" + h("1234"), None)])
    files = files_of(spark, [(1, b"xxabcdefghxx"), (2, b"wxyz12"), (3, b"wxyz--1234"), (4, b"wxyz----1234"), (5, b"abcd")])
    clean = files_of(spark, [(9, b"..abcd..")])
    cat = compile_catalogue(spark, sigs, clean, P4)
    assert {r.sig_id: bytes(r.gram) for r in cat.fragments.collect()} == {1: b"bcde", 2: b"cdef", 4: b"wxyz"}
    assert {r.sig_id: r.reason for r in cat.routes.where("route = 'residual'").collect()} == {3: "short"}
    report = pipeline.scan(files, cat)
    assert {(r.file_id, r.sig_id) for r in report.detections.collect()} == {(1, 1), (1, 3), (3, 4), (5, 3)}
    assert {r.file_id for r in report.suspects.collect()} == {1, 2, 3, 4}
    assert {1, 2} <= {r.sig_id for r in report.narrowed.collect()}


def test_equal_to_exact_with_tiny_vectors(spark):
    r = random.Random(11)
    word = lambda n: bytes(r.choice(b"ab\xc3\xa9") for _ in range(n))
    rows = [(i, "literal", word(r.randint(1, 12)).hex(), None) for i in range(25)] + [(100 + i, "wild", word(5).hex() + "{0-3}" + word(3).hex(), None) for i in range(5)]
    files = files_of(spark, [(i, word(r.choice([0, 3, 40, 200]))) for i in range(40)])
    sigs = sigs_of(spark, rows)
    p = FilterParams(1 << 6, 1 << 8, 2, 4, 4)
    found = pipeline.screen_and_confirm(spark, files, sigs, files.where("file_id < 3"), p).detections
    exact = baselines.pattern_scan(files, with_runs(sigs))
    assert metrics.same_result(exact.select("file_id", "sig_id"), found.select("file_id", "sig_id").distinct())


def test_narrowing_ways_agree(spark):
    sigs = sigs_of(spark, [(i, "literal", f"sig{i:09d}".encode().hex(), None) for i in range(50)])
    files = files_of(spark, [(1, b"..sig000000007..sig000000031.."), (2, b"nothing")])
    cat = compile_catalogue(spark, sigs, None, FilterParams(1 << 12, 1 << 14, 2, 4, 12), use_df=False)
    echo = screen.echo(screen.screen(files, cat).where("off is not null"), cat.params)
    a = {r.sig_id for r in narrow.narrow(cat.fragments, echo, cat.params).collect()}
    b = {r.sig_id for r in narrow.narrow_indexed(narrow.bit_index(cat.fragments, cat.params), echo).collect()}
    assert a == b and {7, 31} <= a


def test_best_k_minimises(spark):
    n, m = 10_000.0, 100_000.0
    k = spark.range(1).select(models.best_k(F.lit(n), F.lit(m))).first()[0]
    at = lambda x: spark.range(1).select(models.fpr(F.lit(n), F.lit(m), F.lit(x))).first()[0]
    assert at(k) < at(k * 0.8) and at(k) < at(k * 1.2)


def test_plan_has_no_nested_loops(spark):
    sigs = sigs_of(spark, [(1, "literal", b"0123456789abcdef".hex(), None)])
    files = files_of(spark, [(1, b"..0123456789abcdef..")])
    cat = compile_catalogue(spark, sigs, None, P4, use_df=False)
    plan = pipeline.scan(files, cat, whole_digests=False).detections._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastNestedLoopJoin" not in plan and "CartesianProduct" not in plan


def test_window_fpr_close_to_model():
    r = np.random.default_rng(3)
    p = FilterParams(1 << 10, 1 << 12, 2, 4, 12)
    near, far = np.zeros((1 << 10) // 8, np.uint8), np.zeros((1 << 12) // 8, np.uint8)
    for h1, h2 in zip(r.integers(0, 1 << 32, 150).tolist(), (r.integers(0, 1 << 32, 150) | 1).tolist()):
        for j in range(4):
            bits, m = (near, p.near_bits) if j < 2 else (far, p.far_bits)
            x = (h1 + j * h2) % m
            bits[x >> 3] |= 1 << (x & 7)
    scan = Screen(p, near, far)
    data = r.integers(0, 256, 400_000, dtype=np.uint8)
    hits = len(scan(data, np.array([len(data)]))[0])
    want = models.window_fpr(150, p) * scan.windows
    assert abs(hits - want) < 6 * np.sqrt(want) + 0.25 * want
    assert scan.near_probes >= scan.windows and scan.far_probes < scan.near_probes


def test_infection_mix_holds_all_files(spark):
    r = random.Random(14)
    bad = files_of(spark, [(i, bytes(r.randint(50, 150))) for i in range(30)])
    good = files_of(spark, [(1000 + i, bytes(r.randint(50, 150))) for i in range(900)])
    sizes = workloads.sizes_by_slot(bad), workloads.sizes_by_slot(good)
    for flip in (False, True):
        pair, by = ((good, bad), sizes[::-1]) if flip else ((bad, good), sizes)
        left = {x.file_id for x in pair[0].collect()}
        for pct in (0, 10, 25, 50, 75, 100):
            mix, n, size, infected = workloads.infected_mix(*pair, *by, pct)
            got = [(x.file_id, len(x.content)) for x in mix.collect()]
            of = {i % (1 << 40) for i, _ in got}
            assert len({i for i, _ in got}) == len(got) == n and sum(b for _, b in got) == size
            assert infected == sum(b for i, b in got if i % (1 << 40) in left) and abs(infected / size - pct / 100) < 0.005
            assert of >= (left if pct else set()) and len(of) == (900 if flip else 30) * (pct > 0) + (30 if flip else 900) * (pct < 100)
    none = bad.limit(0)
    assert workloads.infected_mix(none, good, workloads.sizes_by_slot(none), sizes[1], 25)[1:] == (900, sum(b for _, b in sizes[1]), 0)


def test_infection_ratio_uses_whole_tables(spark):
    sf = "/root/testdata/sf0.001"
    got = {(x.pct, x.engine): x for x in workloads.W["w14_infection_ratio"](spark, sf).collect()}
    all_bytes = workloads.n_bytes(workloads.q.docs(spark, sf))
    assert {p for p, _ in got} == {0, 10, 25, 50, 75, 100}
    assert all(got[p, "exact"].bytes >= all_bytes for p in (10, 25, 50, 75))


def test_files_by_client_counts_all_files(spark):
    sf = "/root/testdata/sf0.001"
    ids: dict = {}
    for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "source").collect():
        ids.setdefault(r.source, set()).add(r.doc_id)
    assert {r.source: r.n for r in workloads.q.files_by_client(spark, sf).collect()} == {k: len(v) for k, v in ids.items()}


def test_table_functions_see_all_signatures(spark):
    sf = "/root/testdata/sf0.001"
    want = []
    for r in spark.read.parquet(f"{sf}/benchmark.parquet").where("text is not null and text <> ''").collect():
        want += [(r.item_id, i, h) for i, h in enumerate(direct(r.text.encode(), 12, 1))]
    assert sorted(map(tuple, workloads.q.sql_table_functions(spark, sf).collect())) == sorted(want)


def test_window_sweeps_are_whole(spark):
    sf = "/root/testdata/sf0.001"
    bodies = [r.text.encode() for r in spark.read.parquet(f"{sf}/benchmark.parquet").where("text is not null and text <> ''").collect()]
    safe = [bytes(r.content) for r in workloads.q.clean(spark, sf).collect()]
    cv = {r.w: r for r in workloads.W["w16_cross_validation"](spark, sf).collect()}
    assert sorted(cv) == [6, 8, 10, 12, 14, 16]
    for w in cv:
        seen = {d[i : i + w] for d in safe for i in range(len(d) - w + 1)}
        assert cv[w].n_residual == sum(all(b[i : i + w] in seen for i in range(len(b) - w + 1)) for b in bodies)
    assert sorted(r.w for r in workloads.W["w17_window"](spark, sf).collect()) == [6, 8, 10, 12, 14, 16]
    assert sorted((r.w, r.use_df) for r in workloads.W["w15_document_frequency"](spark, sf).collect()) == [(w, u) for w in (6, 8, 10, 12) for u in (False, True)]


def plain_runs(pos):
    out = []
    for p in sorted(pos):
        if out and out[-1][0] + out[-1][1] == p:
            out[-1][1] += 1
        else:
            out.append([p, 1])
    return [tuple(x) for x in out]


@pytest.mark.parametrize("stripe", [4, 16, 1 << 20])
def test_runs_across_stripes(spark, monkeypatch, stripe):
    monkeypatch.setattr(bitvec, "STRIPE", stripe)
    r = random.Random(stripe)
    parts = {"a": {r.randint(0, 90) for _ in range(60)}, "b": set(range(3, 70)), "c": {0, 200, 70_000, 70_001}, "d": set(range(16, 32)) | {33}}
    bits = spark.createDataFrame([("k", p, x) for p, xs in parts.items() for x in xs], "client_id string, part string, pos bigint")
    got = bitvec.runs(bits, "client_id")
    size = {x.part: x.rle_bytes for x in bitvec.rle_bytes(got, "client_id").collect()}
    width = lambda n: 1 if n < 1 << 7 else 2 if n < 1 << 14 else 3
    for p, xs in parts.items():
        want = plain_runs(xs)
        assert sorted((x.start, x.len) for x in got.collect() if x.part == p) == want
        gaps = [a - (want[i - 1][0] + want[i - 1][1] if i else 0) for i, (a, _) in enumerate(want)]
        assert size[p] == sum(map(width, gaps)) + sum(width(n) for _, n in want)


def test_scanners_in_blocks(spark, monkeypatch):
    from sigscreen import queries as q

    sf = "/root/testdata/sf0.001"
    files, sigs = q.docs(spark, sf), with_runs(q.lits(spark, sf).unionByName(q.wilds(spark, sf)).unionByName(q.short_lits(spark)))
    want = {tuple(x) for x in baselines.pattern_scan(files, sigs).collect()}
    monkeypatch.setattr(baselines, "MAX_DRIVER_PATTERNS", 20)
    monkeypatch.setattr(baselines, "AUTOMATON_BYTES", 300)
    assert {tuple(x) for x in baselines.pattern_scan(files, sigs).collect()} == want and len(want) > 10
    assert baselines.pattern_scan(files, sigs.limit(0)).count() == 0 and baselines.pattern_scan(files.limit(0), sigs).count() == 0


def test_matches_do_not_cross_files(spark):
    files = spark.createDataFrame([(1, "c", "doc", bytearray(b"xxab")), (2, "c", "doc", bytearray(b"cdyy")), (3, "c", "doc", None), (4, "c", "doc", bytearray(b"zabcdefgh"))], "file_id bigint, client_id string, kind string, content binary")
    sigs = with_runs(spark.createDataFrame([(1, "literal", b"abcd".hex(), None), (2, "literal", b"abcdefgh".hex(), None), (3, "wild", "6162??6465", None)], "sig_id bigint, kind string, pattern string, digest string"))
    want = {(4, 1), (4, 2)}
    assert {(x.file_id, x.sig_id) for x in baselines.found_of(baselines.wu_manber_scan(files, sigs)).collect()} == want
    assert {(x.file_id, x.sig_id) for x in baselines.found_of(baselines.aho_corasick_scan(files, sigs)).collect()} == want | {(4, 3)}
    assert {tuple(x) for x in baselines.rabin_karp_exact(files, sigs, 3).collect()} == want


def test_flagship_has_no_nested_loop(spark):
    import __spark_entry__ as entry

    for name in ("pipeline_literal", "contains_join_rewrite", "confirm_rescan"):
        plan = entry.queries()[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
        assert "NestedLoop" not in plan and "CartesianProduct" not in plan


def test_sized_filters_and_groups(spark):
    from sigscreen import queries as q
    from sigscreen.operators.catalogue import groups_of

    sf = "/root/testdata/sf0.001"
    cat = compile_catalogue(spark, q.lits(spark, sf), None, use_df=False)
    assert models.window_fpr(40, cat.params) < 1e-5 and cat.has("literal", "pattern") and not cat.has("digest") and not cat.has(route="residual")
    parts = groups_of(q.lits(spark, sf), 640)
    assert len(parts) == 4 and sum(x.count() for x in parts) == 40


def test_files_of_a_folder(spark, tmp_path):
    from sigscreen.sources import files as src

    for name, data in (("a.txt", b"hello token"), ("sub/b.bin", b"\x00\x01"), ("c.txt", b"")):
        (tmp_path / name).parent.mkdir(exist_ok=True)
        (tmp_path / name).write_bytes(data)
    got = src.directory(spark, str(tmp_path)).collect()
    assert sorted((r.kind, bytes(r.content)) for r in got) == [("bin", b"\x00\x01"), ("txt", b"hello token")]
    assert len({r.file_id for r in got}) == 2 and src.directory(spark, str(tmp_path), "*.bin").count() == 1


def test_shared_folder(spark):
    from sigscreen.sources import shared

    t = shared.written(spark.range(3).toDF("x"), "test")
    assert t.count() == 3 and shared.drop_written(spark) >= 1


def rows_from_python(df) -> int:
    """Rows that the plan's Arrow functions return while ``df`` is collected."""
    def nodes(x):
        yield x
        for i in range(x.children().size()):
            yield from nodes(x.children().apply(i))

    df.collect()
    return sum(x.metrics().apply("pythonNumRowsReceived").value() for x in nodes(df._jdf.queryExecution().executedPlan()) if x.nodeName() == "MapInArrow")


@pytest.mark.parametrize("w", [1, 6, 8, 12, 16, 19])
def test_common_windows_are_rows_once(spark, w):
    from sigscreen.operators.catalogue import clean_seen, doc_freq

    r = random.Random(w)
    text = [(b"the same words " * 30_000), b"", None, b"the same words and others " * 2000, b"short"] + [bytes(r.choices(b"ab", k=3000)) for _ in range(5)]
    files = spark.createDataFrame([(i, "c", "doc", None if t is None else bytearray(t)) for i, t in enumerate(text)], "file_id bigint, client_id string, kind string, content binary").repartition(2, "file_id")
    own = {t[i : i + w] for t in text if t for i in range(min(len(t) - w + 1, 700))} | {b"z" * w}
    grams = spark.createDataFrame([(bytearray(x),) for x in own], "gram binary")
    want: dict = {}
    for t in text:
        for x in {(t or b"")[i : i + w] for i in range(len(t or b"") - w + 1)} & own:
            want[x] = want.get(x, 0) + 1
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        got = doc_freq(grams, files, w)
        assert {bytes(x.gram): x.df for x in got.collect()} == want
        # the two repeated texts have half a million windows, nearly all of which pass
        assert rows_from_python(got) <= 1.2 * sum(want.values())
        assert {bytes(x.gram) for x in clean_seen(grams, files, w).collect()} == set(want)
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_once_loses_no_window():
    from sigscreen.operators.kernels import Once, eight_bytes

    r = np.random.default_rng(1)
    data = r.integers(97, 100, 4000, dtype=np.uint8)
    eight, pos = eight_bytes(np.append(data, np.zeros(8, np.uint8))), np.arange(4000 - 11)
    for w in (3, 8, 12):
        once = Once(w)
        once.SLOTS = 16  # many windows fall on one slot
        key, h1 = pos % 3, roll_hash(data, w, np_table(1))[: len(pos)].astype(np.int64)
        pairs = lambda some: {(int(key[i]), data[pos[i] : pos[i] + w].tobytes()) for i in some}
        parts = [pos[k : k + 500][once(eight, pos[k : k + 500], h1[k : k + 500], key[k : k + 500])] for k in range(0, len(pos), 500)]
        assert pairs(np.concatenate(parts)) == pairs(pos)


def test_native_screen_probes_in_place(spark):
    from sigscreen.functions.hashing import positions

    r = random.Random(3)
    text = [bytes(r.randrange(256) for _ in range(n)) for n in (0, 11, 12, 400, 900)] + [None]
    files = spark.createDataFrame([(i, "c", "doc", None if t is None else bytearray(t)) for i, t in enumerate(text)], "file_id bigint, client_id string, kind string, content binary")
    p = FilterParams(1 << 8, 1 << 10, 2, 4, 12)
    some = spark.createDataFrame([(bytearray(text[4][i : i + 12]),) for i in range(0, 800, 9)], "gram binary")
    h1, h2 = gram_hashes(F.col("gram"), 12)
    bits = bitvec.set_bits(some.select(h1.alias("h1"), h2.alias("h2")), positions(F.col("h1"), F.col("h2"), p, "pattern"))
    near, far = bitvec.pair(bitvec.to_bitmaps(bits), "pattern", p.near_bits, p.far_bits)
    want = {(x.file_id, x.off, x.h1, x.h2) for x in screen.screen_with(spark, files, p, near, far).where("off is not null").collect()}
    got = screen.screen_sql(files, bits, p)
    assert {tuple(x) for x in got.select("file_id", "off", "h1", "h2").collect()} == want and len(want) > 80
    assert "hashpartitioning(gram" not in got._jdf.queryExecution().executedPlan().toString()  # windows are not shuffled


def plain_false_positives(texts, good, bodies, configs):
    """(w, use_df, n_clean, n_false) by plain code over whole texts."""
    files = {i: (t or "").encode() for i, t in texts.items()}
    found = {i for i, t in files.items() if any(b in t for b in bodies)}
    windows = lambda t, w: [t[i : i + w] for i in range(len(t) - w + 1)]
    rest, out = [t for i, t in files.items() if i not in good and i not in found], []
    for w, use_df in configs:
        barred = {x for i in good - found for x in windows(files[i], w)} if use_df else set()
        chosen = {free[0] for b in bodies if (free := [x for x in windows(b, w) if x not in barred])}
        out.append((w, use_df, len(rest), sum(any(x in t for x in chosen) for t in rest)))
    return sorted(out)


@pytest.mark.parametrize("name, configs", [("fpr_df_ablation", [(w, u) for w in (6, 8) for u in (False, True)]), ("w17_window", [(w, True) for w in (6, 8, 10, 12, 14, 16)])])
def test_rates_over_repeated_texts(spark, tmp_path, name, configs):
    bodies = ["the same words and more of them", "words of another kind, the same", "short"]
    texts = {1: "the same words " * 20_000, 2: None, 3: "", 4: "a text with the same words and more of them inside", 5: "sho", 6: "the same words of another kind", 7: "words of another kin " * 3000, 8: "the same", 9: "words of", 10: "nothing here", 11: "short and good"}
    good = {8, 9, 10, 11}
    sf = str(tmp_path)
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in texts.items()], "doc_id bigint, text string, lang string, source string, n_chars bigint").coalesce(1).write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in good], "doc_id bigint, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame([*enumerate(bodies), (90, None), (91, "")], "item_id bigint, text string").write.parquet(f"{sf}/benchmark.parquet")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        df = (workloads.q.Q | workloads.W)[name](spark, sf)
        # two texts have 360,000 windows; those that pass are rows once for a file
        assert rows_from_python(df) < 2000
        assert sorted((r.w, r.use_df, r.n_clean, r.n_false) for r in df.collect()) == plain_false_positives(texts, good, [b.encode() for b in bodies], configs)
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_a_large_batch_is_copied_by_pieces(monkeypatch):
    got = []
    files = SimpleNamespace(select=lambda *_: SimpleNamespace(mapInArrow=lambda run, _: got.append(run)), sparkSession=SimpleNamespace(sparkContext=SimpleNamespace(broadcast=lambda x: SimpleNamespace(value=x))))
    key = SimpleNamespace(cast=lambda _: SimpleNamespace(alias=lambda _: None))
    p, full = FilterParams(1 << 10, 1 << 12, 2, 4, 8), np.full(4096, 255, np.uint8)
    screen.grams_with(files, key, p, full, full)
    rows = lambda texts: pa.RecordBatch.from_arrays([pa.array([*range(len(texts))], pa.int64()), pa.array(texts, pa.binary())], names=["key", "content"])
    # every window passes; rows of several sizes, some of them larger than a piece
    monkeypatch.setattr(screen, "PIECE", 100)
    texts = [None, b"", b"short", *(bytes(random.Random(i).choices(b"abc", k=n)) for i, n in enumerate((8, 300, 7, 60, 60, 99, 100, 101, 0, 12))), None]
    out = [(k, g) for b in got[0]([rows(texts)]) for k, g in zip(b["key"].to_pylist(), b["gram"].to_pylist())]
    assert set(out) == {(k, t[i : i + 8]) for k, t in enumerate(texts) if t for i in range(len(t) - 7)}
    monkeypatch.undo()
    # 24 MB in one batch, of which no whole copy is made
    large, none = rows([b"the same words " * 1600] * 1000), np.zeros(4096, np.uint8)
    screen.grams_with(files, key, p, none, none)
    tracemalloc.start()
    try:
        assert not [x for x in got[1]([large])]
        assert tracemalloc.get_traced_memory()[1] < 40e6
    finally:
        tracemalloc.stop()


def test_contents_are_read_once_for_all_windows(spark, tmp_path, monkeypatch):
    bodies = ["the same words and more of them", "words of another kind, the same", "short"]
    texts = {1: "a text with the same words and more of them inside", 2: None, 3: "the same words of another kind", 4: "the same", 5: "words of", 6: "nothing here"}
    sf = str(tmp_path)
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in texts.items()], "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in (4, 5, 6)], "doc_id bigint, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame([*enumerate(bodies)], "item_id bigint, text string").write.parquet(f"{sf}/benchmark.parquet")
    most = "spark.sql.execution.arrow.maxBytesPerBatch"
    frame, limits = type(spark.range(0)), []
    plain, before = frame.mapInArrow, spark.conf.get(most)

    def counted(self, *a, **b):
        if "content" in self.columns:
            limits.append(spark.conf.get(most))
        return plain(self, *a, **b)

    monkeypatch.setattr(frame, "mapInArrow", counted)
    runs = {}
    for windows in ((8,), (6, 8, 10, 12, 14, 16)):
        limits.clear()
        got = workloads.w17_window(spark, sf, windows)
        runs[len(windows)] = len(limits)
        assert set(limits) == {"4m"} and spark.conf.get(most) == before
        assert sorted((r.w, r.use_df, r.n_clean, r.n_false) for r in got.collect()) == plain_false_positives(texts, {4, 5, 6}, [b.encode() for b in bodies], [(w, True) for w in windows])
    assert runs[6] == runs[1]


@pytest.mark.parametrize("most", [1 << 28, 9])
def test_places_of_windows_of_several_lengths(spark, monkeypatch, most):
    from sigscreen.operators import catalogue

    # a pass for all of them, or several with some windows each
    monkeypatch.setattr(catalogue, "MOST_GRAMS", most)
    texts = {1: b"abcabcabcabcd", 2: b"bcdabcdabcda", 3: b"abcab", 4: b"", 5: b"abcdabcabcabd"}
    want = {t[i : i + w] for t in texts.values() for w in (6, 8, 11) for i in range(0, len(t) - w + 1, 2)} | {b"zzzzzz", b"z" * 11}
    files = spark.createDataFrame([*texts.items()], "file_id bigint, content binary")
    got = catalogue.gram_places(spark.createDataFrame([(bytearray(g),) for g in want], "gram binary"), files, [11, 6, 8, 6, 16])
    assert sorted((r.file_id, bytes(r.gram)) for r in got.collect()) == sorted((i, g) for i, t in texts.items() for g in want if g in t)

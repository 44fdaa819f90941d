"""Each operator against plain code on small tables with nulls, empty and repeated rows."""

import hashlib
import os
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from sigscreen.llm import chat, decontaminate, jaccard, language, linededup, matroska, mixing, pii, substring, warc

SF = "/root/testdata/sf0.001"


def table(spark, texts, **more):
    rows = [(i, t) for i, t in enumerate(texts)] + [(None, "a null id"), (0, texts[0])]
    return spark.createDataFrame(rows, "doc_id bigint, text string").withColumns({"n_words": F.lit("clash"), "score": F.lit(None).cast("string")} | more)


@pytest.fixture(scope="module")
def texts():
    r = random.Random(4)
    words = ["".join(r.choice("abcdefé") for _ in range(r.randint(1, 6))) for _ in range(60)]
    passage = " ".join(r.choice(words) for _ in range(60))
    out = [None, "", " \n\t ", "one", "Two words", "x " * 300]
    for i in range(25):
        body = [r.choice(words) for _ in range(r.randint(1, 120))]
        if i % 3 == 0:
            body[len(body) // 2 : len(body) // 2] = passage.split()
        out.append("".join(w + r.choice([" ", " ", "\n", "  "]) for w in body))
    near = out[9].split()
    out += [out[8], out[8], " ".join(near[:40] + ["changed"] + near[41:]), "A" * 5000]
    return out


def test_pii(spark):
    r = random.Random(3)
    bits = ["a", "b@", "@", "c.d", "1.2.3.4", "..", "+1 ", " ", "4111 1111-1111 1111", "+49(30)123456-78", "é", "\U0001f600", ".", "-", "_", "5", "255.1", "256.1.1.1"]
    texts = [None, "", 'x token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" y'] + ["".join(r.choice(bits) for _ in range(r.randint(1, 40))) for _ in range(150)]

    def base(t):
        out = []
        for kind, p in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
            for m in re.finditer(p, t):
                d = re.sub("[^0-9]", "", m[0])
                luhn = sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0
                if kind == "ip" and max(map(int, m[0].split("."))) > 255 or kind == "card" and not (16 <= len(d) <= 19 and luhn) or kind == "phone" and not 8 <= len(d) <= 15:
                    continue
                out.append(f"{kind}:{m.start()}:{m.end()}")
        return ",".join(out)

    got = pii.find_pii(table(spark, texts)).select("doc_id", pii.spelled(F.col("base")), pii.spelled(F.col("added"))).collect()
    assert len(got) == len(texts) + 2
    for i, b, added in got:
        if i is not None:
            assert b == base(texts[i] or "")
    assert pii.find_pii(table(spark, texts).limit(0)).count() == 0


def test_warc(spark):
    big = "<p>" + "é" * 30000 + "</p>"
    rows = [(5, "u", "x" * 200), (2, "u", "x" * 200), (7, None, None), (8, "u", "short"), (9, "u", "short"), (1, "u", big), (3, "u\r\nX: 1", big), (None, "u", "y" * 300), (2, "u", "x" * 200)]
    got = warc.read_archives(warc.write_archives(spark.createDataFrame(rows, "page_id bigint, url string, html string"))).collect()
    assert all(r.error is None for r in got) and len(got) == len(rows)
    kinds = sorted((r.id, r.record_type, r.refers_to) for r in got)
    assert ("3", "revisit", "1") in kinds and ("5", "revisit", "2") in kinds and kinds.count(("2", "response", None)) == 2
    assert {r.payload_bytes for r in got if r.id in "13"} == {len(big.encode())}
    assert all(hashlib.sha256(r.payload).hexdigest() == r.payload_digest for r in got if r.payload is not None)
    assert warc.dechunked(b"4;x=1\r\nabcd\r\n0\r\n\r\n") == b"abcd"


def test_warc_missing_segment(spark):
    parts = warc.records_of("1", "u", b"z" * 50_000, hashlib.sha256(b"z" * 50_000).hexdigest(), None, 16_384)
    for keep, error in ((parts, None), (parts[:1] + parts[2:], "segments are missing"), (parts[:-1], "segments have")):
        df = spark.createDataFrame([(bytearray(b"".join(reversed(keep))), len(keep))], "archive binary, n_records bigint")
        row = warc.read_archives(df).first()
        assert (row.error is None) == (error is None) and (error is None or row.error.startswith(error))


def test_warc_chains_across_archives_and_empty_tables(spark):
    body = "é" * 40_000
    pages = spark.createDataFrame([(1, "u", body), (2, "u", "x")], "page_id bigint, url string, html string").withColumns({c: F.lit(1) for c in ("id", "body", "digest", "refers", "n")})
    assert warc.read_archives(warc.write_archives(pages.limit(0))).count() == 0
    parts = warc.records_of("1", "u", body.encode(), hashlib.sha256(body.encode()).hexdigest(), None, 16_384)
    assert len(parts) > 3
    single = spark.createDataFrame([(bytearray(p), 1) for p in parts], "archive binary, n_records bigint").repartition(4)
    row = warc.read_archives(single).collect()
    assert [(r.id, r.payload_bytes, r.error) for r in row] == [("1", 80_000, None)]
    small = warc.read_archives(warc.write_archives(pages, archive_bytes=1, segment_bytes=1000)).collect()
    assert sorted((r.id, r.payload_bytes, r.error) for r in small) == [("1", 80_000, None), ("2", 1, None)]


def brute_substrings(rows):
    words = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for _, t in rows]
    seen: dict = {}
    for w in words:
        for i in range(len(w) - 34):
            seen[tuple(w[i : i + 35])] = seen.get(tuple(w[i : i + 35]), 0) + 1
    want = []
    for (i, _), w in zip(rows, words):
        gone = {k for j in range(len(w) - 34) if seen[tuple(w[j : j + 35])] > 1 for k in range(j, j + 35)}
        want.append((str(i), len(w), len(gone), " ".join(x for k, x in enumerate(w) if k not in gone)))
    return sorted(want)


@pytest.mark.parametrize("shard_words", [1_500_000, 3000, 200])
def test_substring(spark, texts, shard_words):
    # one licence line among ever other words: a hot key whose windows are all different, but for some
    r = random.Random(shard_words)
    line = " ".join(f"lic{i}" for i in range(20))
    odd = lambda n: " ".join(f"o{r.randint(0, 10**6)}" for _ in range(n))
    more = [f"{odd(25)} {line} {odd(25)}" for _ in range(60)]
    more += [f"{odd(4)} {more[0]} {odd(9)}", more[1].replace("lic3 ", "lic3 \n"), f"{line} " * 4]
    rows = [(i, t) for i, t in enumerate(texts + more)] + [(None, "a null id"), (0, texts[0]), (len(texts), more[0])]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").withColumns({c: F.lit(1) for c in ("m", "s", "n_words", "marks")})
    got = [(str(x.doc_id), x.n_words, x.n_removed, x.kept) for x in substring.dedup_substrings(docs, with_text=True, shard_words=shard_words).collect()]
    assert sorted(got) == brute_substrings(rows)
    assert substring.dedup_substrings(docs.limit(0)).count() == 0


def test_language(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language.train(docs.where(~language.held_out()))
    got = language.identify(docs, model, keep=("doc_id", "lang")).where(language.held_out())
    assert got.where("lang = lang_pred").count() >= 0.97 * got.count()
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "123 !"), (4, "中文"), (None, "the of and")], "doc_id bigint, text string")
    named = {r.doc_id: r for r in language.identify(odd, model).collect()}
    assert [named[i].lang_pred for i in (1, 2, 3)] == ["und"] * 3 and named[4].lang_pred != "und" and all(0 <= r.score <= 1 for r in named.values())
    empty = language.train(docs.limit(0))
    assert {r.lang_pred for r in language.identify(odd, empty).collect()} == {"und"}


def plain_pieces(doc, inside):
    n = at = 0
    while at < len(doc):
        size = 1
        while at + size < len(doc) and doc[at : at + size + 1] in inside:
            size += 1
        at, n = at + size, n + 1
    return n


def test_automaton_pieces():
    r = random.Random(2)
    words = ["".join(r.choice("abcdef") for _ in range(r.randint(1, 7))) for _ in range(40)]
    texts = {"x": " ".join(r.choice(words) for _ in range(300)), "y": "".join(r.choice("abc") for _ in range(80)), "z": "ab" * 700}
    model = language.Model({k: t.encode() for k, t in texts.items()})
    inside = {k: language.squeezed([t.encode()])[0].tobytes().decode() for k, t in texts.items()}
    docs = ["", "a", "ab" * 2000, texts["x"], texts["x"][100:] + texts["x"][:900], "a" * 257, "f" * 256, texts["y"] * 30 + "q"]
    docs += ["".join(r.choice("abcd ") for _ in range(r.randint(1, 3000))) for _ in range(30)] + [" ".join(r.choice(words) for _ in range(r.randint(1, 600))) for _ in range(30)]
    for some in (docs, docs[3:4], docs[:1]):
        cost, _ = model.pieces([d.encode() for d in some])
        for d, row in zip(some, cost):
            plain = language.squeezed([d.encode()])[0].tobytes().decode()
            assert [round(c / x) for c, x in zip(row, model.log)] == [plain_pieces(plain, inside[k]) for k in model.langs]


def test_language_predictions_by_plain_parsing(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language.train(docs.where(~language.held_out()), docs_per_lang=8, bytes_per_lang=3000)
    rows = [*docs.where("n_chars < 1500").limit(60).select("doc_id", "text").collect(), (-1, None), (-2, "12 ."), (None, "the")]
    small = spark.createDataFrame(rows, "doc_id bigint, text string").withColumns({c: F.lit("clash") for c in ("score", "lang_pred", "lang")})
    got = {x.doc_id: x for x in language.identify(small, model).collect()}
    data = {}
    for r in sorted(docs.where(~language.held_out()).select("lang", F.xxhash64("doc_id").alias("h"), "doc_id", F.substring("text", 1, 2000).alias("t")).where("lang is not null and t is not null").collect(), key=lambda r: (r.h, r.doc_id)):
        data.setdefault(r.lang, []).append(r.t)
    for lang, texts in data.items():
        have = b""
        for t in texts[:8]:
            have = have + t.encode()[: 3000 - len(have)] + b"\n" if len(have) < 3000 else have
        data[lang] = language.squeezed([have])[0].tobytes().decode("latin-1")
    for i, t in rows:
        plain = language.squeezed([(t or "").encode()])[0].tobytes().decode("latin-1")
        cost = {lang: plain_pieces(plain, inside) * np.log2(len(inside) + 2) for lang, inside in data.items()}
        want = min(sorted(cost), key=lambda k: round(cost[k], 9)) if plain.strip() else "und"
        assert got[i].lang_pred == want
    assert language.identify(small.limit(0), model).count() == 0


def brute_contamination(text, items):
    low = lambda t: re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode()))
    w, hit, found = low(text), set(), set()
    for k, t in items:
        iw = low(t)
        size = min(13, len(iw))
        for i in range(max(1, len(iw) - 12) if iw else 0):
            for j in range(len(w) - size + 1):
                if w[j : j + size] == iw[i : i + size]:
                    hit |= set(range(j, j + size))
                    found |= set() if k is None else {str(k)}
    return len(w), len(hit), sorted(found), bool(hit) and 20 * len(hit) >= len(w)


def test_decontaminate(spark):
    r = random.Random(6)
    words = ["Ab", "c", "dé", "E1", "ff"]
    items = [(i, " ".join(r.choice(words) for _ in range(r.choice([1, 3, 13, 20])))) for i in range(8)] + [(20, None), (21, ".."), (None, "zz yy xx"), (3, "c c E1 e1 ff")]
    texts = [None, "", "...", "so zz. YY xx, and", "pad " * 30_000 + "zz yy xx"] + [" ".join(r.choice(words) for _ in range(r.randint(1, 30))) + r.choice(["", ", ", items[3][1].upper()]) for _ in range(40)] + [items[2][1] * 40]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    docs = table(spark, texts, item_ids=F.lit(1), ranges=F.lit(2), c1=F.lit(3), n=F.lit(4))
    for block_bytes in (1 << 20, 60):
        got = decontaminate.contamination(docs, bench, block_bytes=block_bytes).collect()
        assert len(got) == len(texts) + 2
        for r_ in got:
            if r_.doc_id is not None:
                assert (r_.n_words, r_.n_hit, r_.item_ids, r_.contaminated) == brute_contamination(texts[r_.doc_id], items)
        kept = decontaminate.clean(docs, bench, block_bytes=block_bytes)
        assert kept.columns == docs.columns and {(x.item_ids, x.ranges, x.c1, x.n) for x in kept.collect()} == {(1, 2, 3, 4)}
    assert decontaminate.contamination(docs.limit(0), bench).count() == 0
    assert {(x.n_hit, x.contaminated) for x in decontaminate.contamination(docs, bench.limit(0)).collect()} == {(0, False)}


def test_shift_table_buckets():
    r = random.Random(11)
    patterns = sorted({" ".join(r.choice(["ab", "abc", "b", "xyz"]) for _ in range(r.randint(2, 9))).encode() for _ in range(400)})
    text = " ".join(r.choice(["ab", "abc", "b", "xyz"]) for _ in range(3000)).encode()
    for some in (patterns, patterns[:1], [p for p in patterns if len(p) > 20]):
        got = decontaminate.Matcher(some).find(np.frombuffer(text + b"\0" * 8, np.uint8), text)
        want = [(p, i) for i, x in enumerate(some) for p in range(len(text)) if text.startswith(x, p)]
        assert sorted(got) == sorted(want)


def brute_classes(texts):
    sets = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(texts)))
    find = lambda x: x if root[x] == x else find(root[x])
    for a in range(len(texts)):
        for b in range(a):
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return [(i, len(s), find(i)) for i, s in enumerate(sets)]


def test_jaccard(spark, texts):
    r = random.Random(8)
    base = [f"w{r.randint(0, 999)}" for _ in range(120)]
    more = []
    for k in range(30):  # near copies around the threshold, and chains of them
        c = list(base)
        for _ in range(k % 6):
            c[r.randint(0, 119)] = f"n{r.randint(0, 99999)}"
        more.append(" ".join(c).upper() if k == 3 else " ".join(c))
    all_texts = texts + more
    docs = spark.createDataFrame(list(enumerate(all_texts)), "doc_id bigint, text string")
    got = jaccard.similar_classes(docs).select("doc_id", "n_shingles", "component_id").collect()
    assert sorted(map(tuple, got)) == brute_classes(all_texts)
    kept = jaccard.one_per_class(table(spark, all_texts))
    want = {i for i, n, c in brute_classes(all_texts) if i == c}
    assert {x.doc_id for x in kept.collect() if x.doc_id is not None} == want


def near_copies(r, n, size=120, most=30):
    """Copies of one text with up to ``most`` words changed, so that many pairs are close to the threshold."""
    base = [f"w{r.randint(0, 999)}" for _ in range(size)]
    out = []
    for _ in range(n):
        c = list(base)
        for _ in range(r.randint(0, most)):
            c[r.randint(0, size - 1)] = f"n{r.randint(0, 30)}"
        out.append(" ".join(c))
    return out


@pytest.mark.parametrize(("rounds", "rows", "most"), [(2, 1024, 12), (0, 8, 12), (1, 8, 6), (0, 1024, 4)])
def test_jaccard_loses_no_link_of_a_large_group(spark, monkeypatch, rounds, rows, most):
    # without rounds the cells do all the work; with small blocks each cell is cut
    monkeypatch.setattr(jaccard, "ROUNDS", rounds)
    monkeypatch.setattr(jaccard, "BLOCK_ROWS", rows)
    r = random.Random(rounds * 100 + most)
    texts = near_copies(r, 150, most=most) + near_copies(r, 60, 60, most) + [f"only {i} one two three four" for i in range(20)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = jaccard.similar_classes(docs).select("doc_id", "n_shingles", "component_id").collect()
    want = brute_classes(texts)
    assert sorted(map(tuple, got)) == want and len({c for *_, c in want}) > 20


def test_jaccard_overlaps_and_names():
    r = random.Random(5)
    sets = [np.unique(np.array([r.randint(0, 400) if r.random() < 0.5 else r.randint(0, 10**6) for _ in range(r.randint(1, 300))], np.uint64)) for _ in range(90)]
    both = jaccard.overlaps(sets[:40], sets)
    assert all(both[i, j] == len(np.intersect1d(sets[i], sets[j])) for i in range(40) for j in range(90))
    far = [np.arange(k * 50, k * 50 + 3, dtype=np.uint64) for k in range(300)]  # no common words but their own
    assert (jaccard.overlaps(far[:200], far) == 3 * np.eye(200, 300)).all()
    first, second = jaccard.names_of(sets[0])
    assert jaccard.node_of(sets[0]) == first != second == jaccard.node_of(sets[0], {first}) and jaccard.node_of(sets[0][:0]) == 0


def test_jaccard_columns_and_empty_tables(spark):
    rows = [(1, "a b c d e f", 7), (2, "a b c d e f", 8), (3, None, 9), (3, "", 9), (4, "z " * 100_000, 1)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, _n int").withColumns({c: F.lit(5) for c in ("_did", "_rk", "root", "node", "n", "stays")})
    kept = jaccard.one_per_class(docs)
    assert kept.columns == docs.columns and sorted((r.doc_id, r._n, r.root) for r in kept.collect()) == [(1, 7, 5), (3, 9, 5), (3, 9, 5), (4, 1, 5)]
    assert jaccard.one_per_class(docs.limit(0)).count() == 0 and jaccard.similar_classes(docs.limit(0)).count() == 0


def test_matroska(spark, texts):
    for n in (0, 1, 576, 577, 576 * 200):
        for lacing in ("fixed", "xiph", "ebml"):
            p = matroska.padded(os.urandom(n))
            data = matroska.encode(p, lacing)
            rows, cues = matroska.packets(data)
            assert b"".join(data[a:z] for _, _, a, z in rows) == p and len(cues) == -(-len(p) // (576 * 128))
            assert all(data[c : c + 4] == bytes.fromhex("1F43B675") for _, _, c in cues)
            assert [t for _, t, _, _ in rows][:1] == [0]
    body = matroska.block(1, 0, [b"a" * 5, b"b" * 300, b"c" * 1000, b"d"], "ebml")
    assert [z - a for a, z in matroska.laces(body, 4, len(body), 3)] == [5, 300, 1000, 1]
    with pytest.raises(ValueError):
        matroska.packets(data[:-3])
    for r in matroska.read_back(matroska.media(table(spark, texts))).collect():
        if r.doc_id is not None:
            p = matroska.padded((texts[r.doc_id] or "").encode())
            assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len((texts[r.doc_id] or "").encode()), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
    assert matroska.packet_table(matroska.media(table(spark, texts))).count() > len(texts)


def test_matroska_unknown_sizes_groups_and_empty_tables(spark):
    E, payload = matroska.element, [bytes([i]) * 576 for i in range(5)]
    group = E(matroska.BLOCK_GROUP, E(matroska.BLOCK, matroska.block(1, 7, payload[2:4], "xiph")))
    blocks = [matroska.number(matroska.TIMESTAMP, 100), E(matroska.SIMPLE_BLOCK, matroska.block(1, 0, payload[:1], "none")), E(matroska.SIMPLE_BLOCK, matroska.block(1, 5, payload[1:2], "ebml")), group, E(matroska.SIMPLE_BLOCK, matroska.block(1, 9, payload[4:], "fixed"))]
    body = b"".join(blocks)
    known = matroska.CLUSTER.to_bytes(4, "big") + matroska.vint(len(body)) + body
    unknown = matroska.CLUSTER.to_bytes(4, "big") + b"\xff" + body  # ends where the next cluster begins
    open_segment = matroska.SEGMENT.to_bytes(4, "big") + b"\x01" + b"\xff" * 7
    for clusters, n in ((known, 1), (unknown, 1), (unknown + unknown, 2), (unknown + known, 2)):
        data = matroska.HEAD + open_segment + matroska.ABOUT + clusters
        rows, _ = matroska.packets(data)
        assert [data[a:z] for _, _, a, z in rows] == payload * n
        assert [t for _, t, _, _ in rows][:4] == [100, 105, 107, 107] or [t for _, t, _, _ in rows][0] == 100
    docs = spark.createDataFrame([(None, "x"), (1, None), (1, ""), (2, "é" * 400_000)], "doc_id bigint, text string").withColumns({c: F.lit(1) for c in ("media", "n_bytes", "feature")})
    got = sorted((str(r.doc_id), r.n_bytes, r.payload_bytes) for r in matroska.read_back(matroska.media(docs)).collect())
    assert got == [("1", 0, 576), ("1", 0, 576), ("2", 800_000, 576 * 1389), ("None", 1, 576)]
    assert matroska.read_back(matroska.media(docs.limit(0))).count() == 0


def test_pii_candidates_after_a_colon(spark):
    key, long = "0123456789abcdef" * 2, "a1" * 400
    spans = {"national": "ssn:123-45-6789", "iban": "IBAN:DE44500105175407324931", "secret": f"api_key:{key}"}
    texts = [*spans.values(), f"token {long}", "x 00:11:22:33:44:55 y", "x:00:11:22:33:44:55", "00:11:22:33:44:55:66"]
    found = pii.with_base(table(spark, texts), F.col("text"), ["doc_id", "text"])
    got = {r.text: [(k, m.span) for m, k in zip(r._more, r.kinds)] for r in found.withColumn("kinds", F.transform("_more", lambda m: pii.kind_of(m["span"]))).collect()}
    for kind, t in spans.items():
        assert got[t] == [(kind, t.split(":")[1])]
    assert got[texts[3]] == [("secret", long)]
    assert got[texts[4]] == [("mac", "00:11:22:33:44:55")] and not got[texts[5]] and not got[texts[6]]


def test_pii_judges_candidates(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    assert sum(len(r.added) for r in pii.find_pii(docs).collect()) == 13
    r = random.Random(12)
    hexed = lambda n: "".join(r.choice("0123456789abcdef") for _ in range(n))
    mixed = lambda n: "".join(r.choice("abcdefghijkmnpqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ23456789") for _ in range(n))

    def iban(good):
        body = "".join(r.choice("0123456789") for _ in range(18))
        check = 98 - int(body + "131400") % 97
        return f"DE{check if good else (check + 7) % 97 + 2:02d}{body}"

    personal = [f'token = "{hexed(40)}"' for _ in range(15)] + [f"api_key: 'sk_{mixed(30)}'" for _ in range(10)] + [f"password={mixed(32)}" for _ in range(10)]
    personal += [f"my SSN: {r.randint(100, 665)}-{r.randint(10, 99)}-{r.randint(1000, 9999)}" for _ in range(10)] + [f"IBAN {iban(True)}" for _ in range(10)]
    personal += [f"write to ann{i} [at] mail{i} [dot] com" for i in range(8)] + [f"mac: 3c:5a:{i:02d}:10:2b:7f" for i in range(8)]
    harmless = [f"sha1 {hexed(40)} of the file" for _ in range(15)] + [f"commit {hexed(40)}" for _ in range(10)] + [f"checksum {hexed(64)} ok" for _ in range(8)]
    harmless += [f"see src/main/part-{i}/some/deep/module_{i}/index" for i in range(15)] + [f"order 000-{i:02d}-0000 shipped" for i in range(1, 9)]
    harmless += [f"part {iban(False).replace('DE', 'QX')} in stock" for _ in range(8)] + ["example 123-45-6789", "write x [at] example [dot] com", "model ff:ff:ff:ff:ff:ff"]
    texts = [f"Some words. {x} and more." for x in personal + harmless]
    got = {x.doc_id: x.added for x in pii.find_pii(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()}
    caught = [i for i in range(len(personal)) if got[i]]
    wrong = [texts[i] for i in range(len(personal), len(texts)) if got[i]]
    assert len(caught) >= 0.9 * len(personal) and len(caught) >= 0.9 * (len(caught) + len(wrong)), (len(caught), wrong)
    # and where look-alikes are all there is
    alone = spark.createDataFrame(list(enumerate(t for t in texts if "sha1" in t or "commit" in t)), "doc_id bigint, text string")
    assert not any(x.added for x in pii.find_pii(alone).collect())


def test_pii_long_texts_and_columns(spark):
    long = "a." * 300_000 + " token = '" + "0a" * 20 + "' " + "7" * 300_000 + " ssn 123-45-6780"
    rows = [(1, long, 5, "x"), (1, long, 5, "x"), (None, 'secret: "' + "1f" * 20 + '"', 6, "y")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, _more int, kind string").withColumns({c: F.lit(0) for c in ("_text", "_id", "_in", "_email", "base", "added", "s")})
    got = sorted((x.doc_id or 0, pii_kinds(x.added)) for x in pii.find_pii(docs).collect())
    assert got == [(0, ["secret"]), (1, ["secret", "national"]), (1, ["secret", "national"])]


def pii_kinds(spans):
    return [s.kind for s in spans]


def brute_line_chunks(rows, divisor):
    """(lines, removed, text) of each row; chunks and their first places by plain code."""
    seen, out = set(), []
    for t in rows:
        ls = t.split("\n") if t is not None else []
        h = [int(hashlib.md5(x.encode()).hexdigest()[:7], 16) for x in ls]
        ends = [i for i in range(len(ls)) if i in (0, len(ls) - 1) or (h[i] + 31 * h[i - 1]) % 65521 % divisor == 0]
        gone = set()
        for a, z in zip(ends, ends[1:]):
            c = tuple(ls[a : z + 1])
            if c in seen:
                gone.update(range(a, z + 1))
            seen.add(c)
        out.append((len(ls), len(gone), None if t is None else "\n".join(x for k, x in enumerate(ls) if k not in gone)))
    return out


@pytest.mark.parametrize("divisor", [1, 2, 5])
def test_line_dedup(spark, divisor):
    r = random.Random(9)
    lines = ["", *(f"line {i}" for i in range(12 if divisor < 5 else 4))]
    texts = [None, "", "a", "\n\n"] + ["\n".join(r.choice(lines) for _ in range(r.randint(1, 40))) for _ in range(40)]
    texts += [texts[5], texts[5], "\n".join(["hot", "pair"] * 3000), "z" * 200_000 + "\n" + "y" * 200_000]
    texts += [f"x{i}\nhot\npair\ny{i}" for i in range(300)]
    clash = {c: F.lit(i) for i, c in enumerate(("gone", "_lines", "_did", "_rk", "n_lines", "body", "h", "k"))}
    docs = spark.createDataFrame([*enumerate(texts), (None, texts[9]), (7, texts[7])], "doc_id bigint, text string").withColumns(clash)
    want = brute_line_chunks([texts[9], *texts], divisor)
    got = linededup.dedup_lines(docs, divisor=divisor).collect()
    assert len(got) == len(texts) + 2
    for x in got:
        assert (x.n_lines_, x.n_removed, x.text) == want[0 if x.doc_id is None else x.doc_id + 1] and (x.gone, x._did, x.n_lines, x.k) == (0, 2, 4, 7)
    assert linededup.dedup_lines(docs.limit(0)).count() == 0


def test_line_dedup_finds_all_repeated_runs(spark):
    r = random.Random(10)
    lines = ["", *(f"line {i}" for i in range(60))]
    texts = [None, "", "a", "\n\n\n"] + ["\n".join(r.choice(lines) for _ in range(r.randint(1, 25))) for _ in range(40)]
    run = ["short", "run"]  # in other surroundings each time
    texts += ["\n".join([f"x{i}", *run, f"y{i}"]) for i in range(6)] + [texts[9], texts[9]]
    docs = spark.createDataFrame([*enumerate(texts), (9, texts[9]), (None, texts[12])], "doc_id bigint, text string")

    # every earlier run of at least two lines, compared line by line
    want, before = {}, []
    for i, t in [(None, texts[12]), *enumerate(texts)]:
        own, gone = t.split("\n") if t is not None else [], set()
        for k in range(len(own)):
            for other, limit in [*((x, len(x)) for x in before), (own, k)]:
                for j in range(limit):
                    n = 0
                    while k + n < len(own) and j + n < len(other) and own[k + n] == other[j + n]:
                        n += 1
                    if n > 1:
                        gone.update(range(k, k + n))
        want[i] = len(own), len(gone), "\n".join(x for k, x in enumerate(own) if k not in gone)
        before.append(own)
    got = linededup.dedup_lines(docs, divisor=1).collect()
    assert len(got) == len(texts) + 2 and all((x.n_lines, x.n_removed, x.text or "") == want[x.doc_id] for x in got)
    assert want[len(texts) - 1][1] == len(texts[9].split("\n")) and all(want[44 + i][1] == 2 for i in range(1, 6))


def test_mixing(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    target = {"lang": {"en": 0.25, "fr": 0.25, "de": 0.25, "es": 0.25, "none": 0.5}}
    out = mixing.mix(docs, targets=target).groupBy("lang").agg(F.sum(F.col("rate") * F.col("n_tokens")).alias("x")).collect()
    total = sum(r.x for r in out)
    assert all(abs(r.x / total - 0.25) < 1e-6 for r in out)
    mixed = mixing.mix(docs)
    a, b = mixed.agg(F.sum(F.col("copies") * F.col("n_tokens")), F.sum("n_tokens")).first()
    assert abs(a / b - 1) < 0.2
    odd = spark.createDataFrame([(None, None, None, None), (1, "", "s", "en"), (2, "w", None, "en")], "doc_id bigint, text string, source string, lang string")
    assert mixing.mix(odd).count() == 3 and mixing.mix(odd.limit(0)).count() == 0 and mixing.mix(odd.limit(1)).first().copies == 0


def plain_mix(rows, hashes, targets, power=0.5):
    """Rates and copies by plain iterative proportional fitting over (source, lang, topic, tokens)."""
    w = {}
    for *cell, n in rows:
        w[tuple(cell)] = w.get(tuple(cell), 0) + n
    have = {c: n for c, n in w.items() if n}
    total = sum(have.values())
    w = {c: n / total for c, n in have.items()}
    for _ in range(400):
        for m, name in enumerate(("source", "lang", "topic")):
            share = {v: sum(n for c, n in have.items() if c[m] == v) / total for v in {c[m] for c in have}}
            want = {v: x for v, x in (targets or {}).get(name, {v: x**power for v, x in share.items()}).items() if v in share}
            for v in share:
                now = sum(x for c, x in w.items() if c[m] == v)
                goal = want.get(v, 0) / sum(want.values())
                w = {c: x * goal / now if c[m] == v and now else x for c, x in w.items()}
    out = []
    for (*cell, _), h in zip(rows, hashes):
        rate = w[tuple(cell)] * total / have[tuple(cell)] if tuple(cell) in have else 0.0
        out.append((rate, int(rate) + ((h % 2**64 >> 11) / 2**53 < rate - int(rate))))
    return out


@pytest.mark.parametrize("driver_cells", [100_000, 0])
def test_mixing_against_plain_fitting(spark, driver_cells):
    r = random.Random(3)
    said = ["plain words here", "a license line", "mail a@b.c", "x | y", "", None, "word " * 300]
    rows = [(i, r.choice(said), r.choice(["s1", "s2", None]), r.choice(["en", "fr", None])) for i in range(70)]
    rows += [(1, "one id twice", "s1", "en"), (None, "no id", "s1", "fr"), (None, "no id", "s1", "fr"), (80, None, "s1", "xx")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string, lang string").withColumns({c: F.lit(c) for c in ("topic", "_source", "rate", "n", "c1")})
    for targets in (None, {"lang": {"en": 0.6, "fr": 0.2, "zz": 0.2}, "topic": {"legal": 1.0, "prose": 2.0, "contact": 1.0, "table": 1.0}}):
        if driver_cells == 0 and targets is None:
            continue
        got = mixing.mix(docs, targets=targets, driver_cells=driver_cells).collect()
        hashes = [x[0] for x in docs.select(F.when(F.col("doc_id").isNull(), F.xxhash64("text", F.lit(7))).otherwise(F.xxhash64("doc_id", F.lit(7)))).collect()]
        order = docs.collect()
        labelled = [(x.source or "unknown", x.lang or "unknown", topic, n) for x in order for topic, n in [plain_topic(x.text)]]
        want = plain_mix(labelled, hashes, targets)
        key = lambda x: (x[0] is None, x[0] or 0, x[1] or "")
        a = sorted(((x.doc_id, x.text, x.topic_, x.n_tokens, float(f"{x.rate_:.4g}"), x.copies) for x in got), key=key)
        b = sorted(((x.doc_id, x.text, t, n, float(f"{rate:.4g}"), c) for x, (_, _, t, n), (rate, c) in zip(order, labelled, want)), key=key)
        assert a == b and {(x.topic, x._source, x.rate) for x in got} == {("topic", "_source", "rate")}
    assert mixing.mix(docs.limit(0), driver_cells=driver_cells).count() == 0


def plain_topic(t):
    if t is None:
        return "unknown", 0
    n = len(re.findall(r"[^\x20\x09-\x0D]+", t))
    return "legal" if "license" in t else "contact" if "@" in t else "table" if " | " in t else "prose", n


def test_chat(spark):
    r = random.Random(7)
    said = ["hi", "<|im_end|>", "<\\|im_start|>assistant\nx", "", "é" * 5, "<|nl|><", "<\\\\|", "|>"]
    rows = []
    for c in range(30):
        for t in range(r.randint(1, 6)):
            rows.append((c, t, r.choice(["user", "assistant", "sys\ntem", None]), r.choice([*said, None])))
    rows += [(None, 0, "user", "x"), (None, None, "assistant", "y"), (50, 0, "user", "hi"), (51, 0, "user", "hi"), rows[0]]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("key", F.lit(1))
    convs = chat.conversations(df)
    counts = []
    for limit in (1 << 20, 20):
        trees = chat.format_trees(convs, max_tree_chars=limit)
        counts.append(trees.all().select(F.sum(F.size("tokens"))).first()[0])
        got = {x.conv_id: x for x in convs.select("conv_id", "key").join(chat.read_back(trees), "key").collect()}
        for c in {x[0] for x in rows}:
            turns = sorted(((x[1], x[2] or "", x[3] or "") for x in rows if x[0] == c), key=lambda x: (x[0] is not None, x[0] or 0, x[1], x[2]))
            loss = "".join(t for _, role, t in turns if role == "assistant")
            assert got[c].n_turns == len(turns) and got[c].loss_chars == len(loss)
            assert got[c].turns_sha256 == hashlib.sha256("".join(f"{a}\n{b}\n" for _, a, b in turns).encode()).hexdigest()
            assert got[c].loss_sha256 == hashlib.sha256(loss.encode()).hexdigest()
    assert counts[0] == counts[1]  # nothing is emitted twice, however the trees are split
    assert chat.read_back(chat.format_trees(chat.conversations(df.limit(0)))).count() == 0
    tree = chat.build_tree([("a", [("user", "x"), ("assistant", "y")]), ("b", [("user", "x"), ("assistant", "z")])])
    assert len(tree["node_start"]) == 3 and tree["attend"][2] == [[tree["node_start"][0], tree["node_end"][0]]]
    assert tree["position_ids"][tree["node_start"][2]] == tree["node_end"][0]


def test_chat_splits_without_repeating(spark):
    # a hot first turn, a long shared begin, and conversations that end inside it
    common = [("user", "hello " * 20), ("assistant", "yes " * 20), ("user", "go on")]
    convs = {c: [*common, ("assistant", f"answer {c % 7}"), ("user", f"more {c}")] for c in range(60)}
    convs |= {100 + c: [*common[:2], ("user", f"else {c}")] for c in range(10)} | {200: common[:1], 201: common, 202: [("user", "other")], 203: common}
    rows = [(c, t, *x) for c, turns in convs.items() for t, x in enumerate(turns)]
    table = chat.conversations(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string"))
    nodes = {tuple(turns[: i + 1]) for turns in convs.values() for i in range(len(turns))}
    least = sum(len(chat.turn_tokens(*n[-1])[0]) for n in nodes)
    for limit in (10, 300, 2000, 1 << 20):
        trees = chat.format_trees(table, max_tree_chars=limit)
        parts = trees.all().collect()
        assert sum(len(p.tokens) for p in parts) == least and (len(parts) == 2) == (limit == 1 << 20)
        at = {p.part: p for p in parts}
        for p in parts:
            above = sum(len(at[o].tokens) for o in p.outer)
            assert p.base == above and all(p.position_ids[a] == n for a, n in zip(p.node_start, p.node_position))
            assert all((n == above) == (up < 0) for n, up in zip(p.node_position, p.node_parent))
        back = {x.conv_id: x for x in table.select("conv_id", "key").join(chat.read_back(trees), "key").collect()}
        for c, turns in convs.items():
            assert back[c].turns_sha256 == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()


def test_pipeline(spark):
    import corpus_pipeline
    from sigscreen.llm import queries

    assert [n for n, _ in corpus_pipeline.STAGES] and len(queries.queries()) == 10
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    # each stage against plain code on what its predecessor kept
    at, seen = docs, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, at, SF)
        assert out.columns[: len(docs.columns)] == docs.columns
        rows_in, rows_out = (sorted((tuple(r) for r in x.select(*docs.columns).collect()), key=repr) for x in (at, out))
        ids = [r[0] for r in rows_out]
        if name == "line dedup":
            order = sorted(rows_in, key=lambda r: r[0])
            want = {r[0]: t for r, (_, _, t) in zip(order, brute_line_chunks([r[1] for r in order], 1))}
            assert {r[0]: r[1] for r in rows_out} == want
        elif name == "n-gram Jaccard join":
            order = sorted(rows_in, key=lambda r: r[0])
            classes = brute_classes([r[1] for r in order])
            assert sorted(ids) == [order[i][0] for i, n, c in classes if i == c or not n]
        elif name == "benchmark decontamination":
            bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
            assert sorted(ids) == sorted(r[0] for r in rows_in if not brute_contamination(r[1], bench)[3])
        elif name == "mixing to target weights":
            labelled = [(r[3] or "unknown", r[2] or "unknown", *plain_topic_of(r[1])) for r in rows_in]
            hashes = {r[0]: r[1] for r in at.select("doc_id", F.xxhash64("doc_id", F.lit(7))).collect()}
            want = plain_mix(labelled, [hashes[r[0]] for r in rows_in], None)
            assert {r.doc_id: r.copies for r in out.collect()} == {r[0]: c for r, (_, c) in zip(rows_in, want) if c}
        else:
            assert all(rows[r[0]].text == r[1] for r in rows_out)
        seen[name] = len(ids)
        at = spark.createDataFrame(out.select(*docs.columns).collect(), docs.schema)
    assert seen["mixing to target weights"] == len(corpus_pipeline.run(spark, SF).collect()) > 0


def plain_topic_of(t):
    if t is None:
        return "unknown", 0
    n = len(re.findall(r"[^\x20\x09-\x0D]+", t))
    if re.search("licen[sc]e|all rights reserved", t, re.I):
        return "legal", n
    return ("contact" if "@" in t or re.search(r"\+[0-9] \(", t) else "table" if " | " in t else "prose"), n


def test_pipeline_stages_on_odd_rows(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    odd = [(None, None, None, None, None), (1, "", None, "s", 0), (1, "", None, "s", 0), (2, "one line\nand two\n" * 3, "en", None, 9), (3, "w " * 50_000, "en", "s", 5), (None, "the same words here and there", "en", "s", 1)]
    clash = {c: F.lit(3) for c in ("topic", "rate", "n_lines", "_n", "_did", "gone", "lang_pred", "score", "root", "contaminated")}
    more = spark.createDataFrame(odd, docs.select("doc_id", "text", "lang", "source", "n_chars").schema)
    both = docs.select(*more.columns).limit(40).unionByName(more).withColumns(clash)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, both, SF)
        kept = out.collect()
        assert out.columns[: len(both.columns)] == both.columns and all(r[c] == 3 for r in kept for c in clash), name
        assert stage(spark, both.limit(0), SF).count() == 0, name


def test_language_stage_decides_by_parsing(spark):
    import corpus_pipeline

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    clean = {r.doc_id for r in docs.where("length(text) > 20 and text rlike '[a-z]{3}'").collect()}
    longest = docs.where("lang = 'en'").orderBy(F.desc("n_chars")).first()
    odd = [(10**9, "\u10d0\u10d1\u10d2 \u10d3\u10d4\u10d5", None), (10**9 + 1, longest.text, None), (10**9 + 2, "1 2 3", None), (10**9 + 3, None, None)]
    more = spark.createDataFrame([(i, t, lang, "s", len(t or "")) for i, t, lang in odd], docs.select("doc_id", "text", "lang", "source", "n_chars").schema)
    both = docs.select(*more.columns).unionByName(more)
    got = {r.doc_id: r.lang for r in corpus_pipeline.keep_identified(spark, both, "").collect()}
    assert set(got) >= clean | {10**9 + 1} and not set(got) & {10**9, 10**9 + 2, 10**9 + 3}
    assert got[10**9 + 1] == "en" and None not in got.values()
    assert all(got[r.doc_id] == r.lang for r in docs.where("lang is not null").collect() if r.doc_id in got)
    # two languages with one training text: a tie
    same = language.Model({"a": b"one two three four", "b": b"one two three four"})
    assert same.predict([b"two three"])[1][0] == 0

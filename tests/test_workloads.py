"""Workloads without SQL, on the smallest tables: what their counts must satisfy."""

import pytest

from sigscreen import queries as q
from sigscreen.plans import workloads as w

SF = "/root/testdata/sf0.001"


def rows(spark, name, **options):
    return [r.asDict() for r in w.W[name](spark, SF, **options).collect()]


def test_throughput_by_signatures(spark):
    got = rows(spark, "w04_throughput_by_signatures", factors=(0.5, 2))
    assert [r["engine"] for r in got] == ["screened", "exact"] * 2 and got[0]["n_sigs"] < got[2]["n_sigs"]
    assert all(abs(r["n_digest"] / r["n_sigs"] - 0.84) < 0.06 or r["n_digest"] == q.digs(spark, SF).count() for r in got)
    assert all(r["speed_up"] == 1 for r in got if r["engine"] == "exact") and all(r["mb_s"] > 0 for r in got)


def test_exact_by_class(spark):
    got = rows(spark, "w05_exact_by_class")
    assert [(r["sweep"], r["factor"]) for r in got] == [("digest", 1), ("digest", 10), ("digest", 100), ("pattern", 1), ("pattern", 4)]
    assert got[2]["n_digest"] == 100 * got[0]["n_digest"] and got[4]["n_lit"] == 4 * got[3]["n_lit"] == 160


def test_memory_accesses(spark):
    one, two, four = rows(spark, "w06_memory_accesses")
    assert one["windows"] == two["windows"] == four["windows"] and one["near_probes"] >= one["windows"]
    # more signatures: more far probes at the same filter, and more states visited by the automaton
    assert one["far_probes"] <= two["far_probes"] <= four["far_probes"] and one["states_visited"] < two["states_visited"] < four["states_visited"]


def test_filter_size(spark):
    got = rows(spark, "w07_filter_size")
    assert all(a["fpr"] >= b["fpr"] and a["narrowed"] >= b["narrowed"] and a["far_fill"] > b["far_fill"] for a, b in zip(got, got[1:]))


def test_step_times(spark):
    got = rows(spark, "w08_step_times", factors=(1,))
    assert [r["step"] for r in got] == ["build", "screen", "narrow", "confirm"] and abs(sum(r["share"] or 0 for r in got) - 1) < 1e-9


def test_small_memory(spark):
    got = rows(spark, "w10_small_memory_guard", factors=(1, 4), limit=4 << 20)
    assert [r["automaton_bytes"] for r in got] == sorted(r["automaton_bytes"] for r in got)
    assert got[0]["exact_fits"] and not got[1]["exact_fits"] and all(r["screen_fits"] for r in got)
    assert got[0]["detections"] == q.truth(spark, SF).distinct().count()


def test_traffic(spark):
    got = {r["kind"]: r for r in rows(spark, "w11_traffic_by_kind")}
    assert set(got) == {"random", "clean", "page", "infected"}
    assert got["infected"]["suspects"] == got["infected"]["n_files"] and got["clean"]["suspects"] <= got["clean"]["n_files"]
    assert all(r["total_bytes"] == r["echo_bytes"] + r["narrowed_bytes"] for r in got.values())
    down = rows(spark, "w12_initial_download")
    assert [r["full_bytes"] for r in down] == sorted(r["full_bytes"] for r in down)


def test_infection_ratio(spark):
    got = rows(spark, "w14_infection_ratio", percents=(0, 50, 100))
    assert [round(100 * r["infected_bytes"] / r["bytes"]) for r in got[::2]] == [0, pytest.approx(50, abs=3), 100]


def test_plain_prescreen(spark):
    plain, screened = rows(spark, "w18_plain_prescreen", factors=(1,))
    assert plain["engine"] == "plain" and plain["far_probes"] > screened["far_probes"]


def test_server_and_cover(spark):
    (server,) = rows(spark, "w19_server_capacity")
    assert server["requests_per_s"] > 0 and server["sigs_returned"] >= 0
    cover = rows(spark, "w21_deniability", rates=(0, 50, 300))
    assert all(a["narrowed"] <= b["narrowed"] and a["echo_bytes"] <= b["echo_bytes"] for a, b in zip(cover, cover[1:]))

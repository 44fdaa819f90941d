"""Mixing sources to target weights by iterative proportional fitting.

Token counts by source, language and topic are raked: each pass scales the table to the target shares of
one margin, until all margins agree. A cell's weight over its tokens is the rate at which its documents
are wanted; a document gets the whole part of the rate as copies and one more with the probability of
the rest, decided by a hash of its id, so runs agree.

Defined results: null labels and topics of null texts are ``unknown``; null texts have no tokens, and where a
cell has none its rows get rate 0; a target value without documents is left out and the other shares of its
margin are scaled; no rows give no rows; rows with one id share the decision, and rows without an id that
have one text; a rate that is a whole number is never rounded up. A column of the table that has a result column's name
stays, and the result column gets ``_`` at its end. Up to ``driver_cells`` counts by label are raked on the
driver; more are raked by joins, with the same result up to the tolerance.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, written

MARGINS = ("source", "lang", "topic")
DRIVER_CELLS = 100_000
NO_TEXT = "unknown"


def topic_of(text: Column) -> Column:
    """A topic by what the text holds: legal lines, contact data, tables, or prose."""
    return (
        F.when(text.isNull(), NO_TEXT)
        .when(text.rlike("(?i)licen[sc]e|all rights reserved"), "legal")
        .when(text.contains("@") | text.rlike(r"\+[0-9] \("), "contact")
        .when(text.contains(" | "), "table")
        .otherwise("prose")
    )


def n_tokens(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def tempered(shares: dict, power: float) -> dict:
    """Shares raised to a power: 1 keeps them, 0 makes them equal."""
    total = sum(v**power for v in shares.values() if v > 0)
    return {k: v**power / total for k, v in shares.items() if v > 0}


def rake(cells: np.ndarray, codes: list[np.ndarray], targets: list[np.ndarray], rounds: int = 1000, tolerance: float = 1e-10) -> tuple[np.ndarray, float]:
    """Cell weights whose margins have the target shares, and the largest error of a share.

    ``cells`` are token counts, ``codes[m]`` each cell's index in margin ``m``."""
    w = cells / cells.sum()
    error = 0.0
    for _ in range(rounds):
        error = 0.0
        for code, target in zip(codes, targets):
            now = np.bincount(code, w, len(target))
            error = max(error, float(np.abs(now - target).max()))
            w = w * np.divide(target, now, out=np.zeros_like(target), where=now > 0)[code]
        if error < tolerance:
            break
    return w, error


def rake_cells(cells: DataFrame, goals: DataFrame, rounds: int = 200, tolerance: float = 1e-8) -> DataFrame:
    """``rake`` for any number of cells, as joins: (source, lang, topic, rate) with the mean rate 1.

    A cell's rate is a product of one factor per label, so a round keeps factors by (margin, value) only."""
    total = cells.agg(F.sum("n")).first()[0]
    # factors begin at 1; goals are shares by margin and value
    factors = goals.withColumn("f", F.lit(1.0))
    of = lambda m: F.broadcast(factors.where(F.col("margin") == m)) if small else factors.where(F.col("margin") == m)
    small = goals.count() <= DRIVER_CELLS

    def rated() -> DataFrame:
        out = cells
        for m in MARGINS:
            out = out.join(of(m).select(F.col("value").alias(m), F.col("f").alias(f"f_{m}")), m)
        return out.select(*MARGINS, "n", F.expr(" * ".join(f"f_{m}" for m in MARGINS)).alias("rate"))

    for _ in range(rounds):
        worst = 0.0
        for m in MARGINS:
            now = rated().groupBy(F.col(m).alias("value")).agg((F.sum(F.col("n") * F.col("rate")) / total).alias("now"))
            step = factors.join(now.withColumn("margin", F.lit(m)), ["margin", "value"], "left")
            step = written(step.withColumn("f", F.when(F.col("now") > 0, F.col("f") * F.col("goal") / F.col("now")).otherwise(F.col("f"))), "factors")
            worst = max(worst, step.agg(F.max(F.abs(F.col("now") - F.col("goal")))).first()[0] or 0.0)
            factors = step.select("margin", "value", "goal", "f")
        if worst < tolerance:
            break
    return rated().select(*MARGINS, "rate")


def few_cells(counted: list, targets: dict[str, dict] | None, power: float) -> list[tuple]:
    """(source, lang, topic, rate) of the cells, raked on the driver."""
    n = np.array([r.n for r in counted], float)
    codes, goals = [], []
    for i, m in enumerate(MARGINS):
        values = {v: k for k, v in enumerate(sorted({r[i] for r in counted}))}
        code = np.array([values[r[i]] for r in counted])
        want = (targets or {}).get(m) or tempered(dict(zip(values, np.bincount(code, n) / n.sum())), power)
        goal = np.array([want.get(v, 0.0) for v in values], float)
        if goal.sum() <= 0:
            raise ValueError(f"no document has any of the target values of {m}")
        codes.append(code)
        goals.append(goal / goal.sum())
    w, _ = rake(n, codes, goals)
    return [(*r[:3], float(x)) for r, x in zip(counted, w / (n / n.sum()))]


def many_cells(cells: DataFrame, targets: dict[str, dict] | None, power: float) -> DataFrame:
    """``few_cells`` without the driver."""
    spark, all_goals = cells.sparkSession, None
    for m in MARGINS:
        have = cells.groupBy(F.col(m).alias("value")).agg(F.sum("n").cast("double").alias("have"))
        if (targets or {}).get(m):
            want = spark.createDataFrame([(k, float(v)) for k, v in targets[m].items()], "value string, want double")
            raw = have.join(F.broadcast(want) if len(targets[m]) <= DRIVER_CELLS else want, "value", "left").select("value", F.coalesce("want", F.lit(0.0)).alias("want"))
        else:
            raw = have.select("value", F.pow("have", F.lit(float(power))).alias("want"))
        total = raw.agg(F.sum("want")).first()[0]
        if not total:
            raise ValueError(f"no document has any of the target values of {m}")
        goal = raw.select(F.lit(m).alias("margin"), "value", (F.col("want") / total).alias("goal"))
        all_goals = goal if all_goals is None else all_goals.unionByName(goal)
    return rake_cells(cells, written(all_goals, "goals"))


def mix(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", targets: dict[str, dict] | None = None, power: float = 0.5, volume: float = 1.0, seed: int = 7, driver_cells: int = DRIVER_CELLS) -> DataFrame:
    """``docs`` with ``topic``, ``n_tokens``, ``rate`` and ``copies`` (0: not sampled).

    ``targets`` gives shares by margin and value; other margins get their tempered shares. The expected
    tokens are ``volume`` times those of ``docs``."""
    spark = docs.sparkSession
    names = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    own = docs.select(*(F.col(f"`{c}`").alias(x) for c, x in names.items()))
    text = F.col(names[text_col])
    labels = {m: F.coalesce(F.col(names[m]).cast("string"), F.lit(NO_TEXT)) for m in ("source", "lang")} | {"topic": topic_of(text)}
    tagged = own.withColumns(labels | {"n": n_tokens(text)})
    cells = written(tagged.groupBy(*MARGINS).agg(F.sum("n").alias("n")).where("n > 0"), "mixing-cells")
    if cells.count() <= driver_cells:
        counted = sorted(cells.collect(), key=lambda r: r[:3])
        found = F.broadcast(spark.createDataFrame(few_cells(counted, targets, power) if counted else [], "source string, lang string, topic string, rate double"))
    else:
        found = many_cells(cells, targets, power)
    rated = tagged.join(found, list(MARGINS), "left").withColumn("rate", F.coalesce("rate", F.lit(0.0)) * volume)
    one = F.col(names[id_col])
    place = F.when(one.isNull(), F.xxhash64(text, F.lit(seed))).otherwise(F.xxhash64(one, F.lit(seed)))
    u = F.shiftrightunsigned(place, 11) / F.lit(float(1 << 53))
    copies = (F.floor("rate") + F.when(u < F.col("rate") - F.floor("rate"), 1).otherwise(0)).cast("int")
    more = {"topic": F.col("topic"), "n_tokens": F.col("n"), "rate": F.col("rate"), "copies": copies}
    return rated.select(*(F.col(x).alias(c) for c, x in names.items()), *(c.alias(free_name(docs, n)) for n, c in more.items()))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source", "lang")
    return mix(docs).select("doc_id", "source", "lang", "topic", "n_tokens", F.round("rate", 9).alias("rate"), "copies")

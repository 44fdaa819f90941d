"""Personal data by weak supervision, with DataFrame functions only.

Base spans (email, ip, card, phone) come from fixed patterns and checks and always stay. Further candidates -
secrets, spelled-out addresses, national numbers, bank and hardware ids - are judged: regex, gazetteer
and context labelers vote on each candidate, expectation-maximisation estimates how reliable each labeler is
from the counts of vote patterns over the whole table, and the resulting probabilities train a naive Bayes
span classifier on the span's shape and surroundings, which decides. A candidate that overlaps a base span
is dropped; candidates themselves never overlap (leftmost first, kinds tried in the order of ``ANY_MORE``).
Texts are scanned once: what is found is written and read again by training and by the decision.

The patterns are written so that they scan long runs once (possessive repeats, starts only at the begin
of a run or right after a match), with the matches of their plain forms. Offsets are code points, ends
exclusive. Defined results: null and empty texts have no spans; repeated rows each get a row; without
candidates nothing is trained and only base spans are returned; a candidate whose evidence is even is
personal. Spans may have any length. What reaches the driver is four numbers per labeler and pass, and the
classifier's weights: at most ``BUCKETS`` per feature.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import written

_E, _D = "A-Za-z0-9._%+-", "A-Za-z0-9-"
BASE = {
    "email": rf"(?:\G|(?<![{_E}]))[{_E}]++@[{_D}]++(?:\.[{_D}]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
OCTETS = r"^0*(?:[0-9]|[1-9][0-9]|1[0-9]{2}|2[0-4][0-9]|25[0-5])(?:\.0*(?:[0-9]|[1-9][0-9]|1[0-9]{2}|2[0-4][0-9]|25[0-5])){3}$"

#: Further kinds in the order of the result, each with the pattern of its candidates. All begin at a
#: place that ``_FREE`` allows, so that the common case is rejected by one look behind. A colon may stand
#: before all kinds but hardware ids, which have colons inside.
_FREE = r"(?<![A-Za-z0-9_/+.-])"
MORE = {
    "secret": r"(?=[A-Za-z_/+-]*+[0-9])(?=[0-9_/+-]*+[A-Za-z])[A-Za-z0-9_/+-]{24,}+",
    "spelled": r"[A-Za-z0-9._-]++ [(\[]at[)\]] [A-Za-z0-9-]++ [(\[]dot[)\]] [A-Za-z]{2,}+(?![A-Za-z0-9])",
    "national": r"[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "iban": r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}+(?![A-Za-z0-9])",
    "mac": r"(?<!:)(?:[0-9A-Fa-f]{2}:){5}[0-9A-Fa-f]{2}(?![0-9A-Fa-f:])",
}
ANY_MORE = _FREE + "(?:" + "|".join(MORE[k] for k in ("iban", "mac", "national", "secret", "spelled")) + ")"
KINDS = [*BASE, *MORE]

#: Gazetteers of words that go before personal data, and before harmless look-alikes.
FOR_WORDS = "token|secret|password|passwd|pwd|api|apikey|key|auth|bearer|credential|credentials|ssn|social|security|iban|account|mac|hwaddr|ether|email|e-mail|mail|contact|write|reach"
AGAINST_WORDS = "version|sha|sha1|sha256|sha512|md5|checksum|commit|hash|revision|build|isbn|issn|part|model|digest|fingerprint|etag|uuid|order|invoice|serial|example|sample|dummy"
#: Gazetteers of values. Lengths of bank account ids by country (fixed values of the public registry).
IBAN_LENGTHS = "AD24 AE23 AL28 AT20 AZ28 BA20 BE16 BG22 BH22 BR29 BY28 CH21 CR22 CY28 CZ24 DE22 DK18 DO28 EE20 EG29 ES24 FI18 FO18 FR27 GB22 GE22 GI23 GL18 GR27 GT28 HR21 HU28 IE22 IL23 IQ23 IS26 IT27 JO30 KW30 KZ20 LB28 LC32 LI21 LT20 LU20 LV21 MC27 MD24 ME22 MK19 MR27 MT31 MU30 NL18 NO15 PK24 PL28 PS29 PT25 QA29 RO24 RS22 SA24 SC31 SE24 SI19 SK24 SM27 ST25 SV28 TL23 TN24 TR26 UA29 VA22 VG24 XK20"
#: Numbers that were printed as specimens, documentation and broadcast addresses, and beginnings of issued keys.
SPECIMEN = r"^(?:123-45-6789|078-05-1120|219-09-9999|987-65-432[0-9]|(?i:(?:00:){5}00|(?:ff:){5}ff|00:00:5e:00:53:[0-9a-f]{2}))$"
ISSUED = "^(?:sk[-_]|pk[-_]|ghp_|gho_|github_pat_|glpat-|xox[abprs]-|AKIA|ASIA|AIza|eyJ)"
FILLER = "(?i)(?:example|dummy|placeholder|changeme|0123456789|1234567890|abcdefgh|deadbeef|(.)\\1{7})"
DOMAINS = "com|org|net|edu|gov|io|info|biz|de|fr|es|uk|it|nl|ch|at|us|ca|eu|co"

#: Labelers, each with the chances of a vote for on personal spans and on others that estimation begins
#: with and is held to by ``HOLD`` votes.
LABELERS = {"strict": (0.85, 0.4), "value": (0.9, 0.2), "mixed": (0.8, 0.5), "word_for": (0.7, 0.15), "word_against": (0.97, 0.45), "assigned": (0.7, 0.3), "quoted": (0.6, 0.3), "length": (0.8, 0.6)}
HOLD = 10
BUCKETS = 512
PASSES = 15


def running_sums(sizes: Column) -> Column:
    """Sums up to and with each item of an array, by blocks of 128 so that long arrays stay cheap."""
    width = 128
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(sizes) - 1) / width).cast("int")), lambda b: F.slice(sizes, b * width + 1, F.lit(width)))
    zero = F.array(F.lit(0).cast("bigint"))
    add = lambda acc, n: F.array_append(acc, F.element_at(acc, -1) + n)
    total = lambda b: F.aggregate(b, F.lit(0).cast("bigint"), lambda a, n: a + n)
    before = F.aggregate(F.transform(blocks, total), zero, add)  # one more item than there are blocks
    shifted = lambda b, o: F.transform(F.slice(F.aggregate(b, zero, add), F.lit(2), F.size(b)), lambda x: x + o)
    return F.flatten(F.zip_with(blocks, before, lambda b, o: F.when(b.isNull(), F.array().cast("array<bigint>")).otherwise(shifted(b, o))))


SPANS = "array<struct<start:bigint,end:bigint,span:string,before:string,after:string>>"


def with_matches(df: DataFrame, columns: list[str], patterns: dict[str, str]) -> DataFrame:
    """``columns`` and, per pattern, ``SPANS`` of its matches in ``_text`` from left to right.

    What lambdas refer to is a column of an earlier projection, as a nested expression would be
    evaluated again for each item."""
    found = df.select(*columns, "_text", *(F.regexp_extract_all("_text", F.lit(p), F.lit(0)).alias(f"f_{k}") for k, p in patterns.items()))
    some = lambda k: F.size(f"f_{k}") > 0
    # the pieces between matches and the matches alternate
    cut = found.select("*", *(F.when(some(k), F.split("_text", F.lit(p), F.lit(-1))).alias(f"p_{k}") for k, p in patterns.items())).drop("_text")
    sized = cut.select("*", *(F.when(some(k), F.zip_with(F.slice(f"p_{k}", F.lit(1), F.size(f"f_{k}")), f"f_{k}", lambda a, b: (F.length(a) + F.length(b)).cast("bigint"))).alias(f"n_{k}") for k in patterns))
    ends = sized.select("*", *(F.when(some(k), running_sums(F.col(f"n_{k}"))).alias(f"e_{k}") for k in patterns))

    def spans(k):
        f, p, e = F.col(f"f_{k}"), F.col(f"p_{k}"), F.col(f"e_{k}")
        one = lambda x, i: F.struct((F.get(e, i) - F.length(x)).alias("start"), F.get(e, i).alias("end"), x.alias("span"), F.substring(F.get(p, i), -40, 40).alias("before"), F.substring(F.get(p, i + 1), 1, 12).alias("after"))
        return F.when(some(k), F.transform(f, one).cast(SPANS)).otherwise(F.array().cast(SPANS)).alias(f"_{k}")

    return ends.select(*columns, *map(spans, patterns))


def digits(span: Column) -> Column:
    return F.regexp_replace(span, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits has a valid check digit."""
    back = F.reverse(number)

    def value(i):
        d = F.substring(back, i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when(i % 2 == 0, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), F.length(number)), F.lit(0), lambda a, i: a + value(i)) % 10 == 0


def good(kind: str, span: Column) -> Column:
    if kind == "ip":
        return span.rlike(OCTETS)
    n = F.length(digits(span))
    if kind == "card":
        return F.when(n.between(16, 19), luhn(digits(span))).otherwise(F.lit(False))
    if kind == "phone":
        return n.between(8, 15)
    return F.lit(True)


def checked(kind: str) -> Column:
    return F.filter(f"_{kind}", lambda s: good(kind, s["span"]))


def with_base(docs: DataFrame, text: Column, columns: list[str]) -> DataFrame:
    """Base spans per kind as ``_email`` and so on, and further candidates as ``_more``."""
    raw = with_matches(docs.select(*columns, F.coalesce(text, F.lit("")).alias("_text")), columns, BASE | {"more": ANY_MORE})
    kept = raw.select(*columns, *(checked(k).alias(f"_{k}") for k in BASE), "_more")
    kept = kept.withColumn("_base", F.when(F.size("_more") > 0, F.concat(*(f"_{k}" for k in BASE))))
    free = F.filter("_more", lambda m: ~F.exists("_base", lambda b: (b["start"] < m["end"]) & (m["start"] < b["end"])))
    return kept.withColumn("_more", F.when(F.size("_more") > 0, free).otherwise(F.col("_more"))).drop("_base")


def kind_of(span: Column) -> Column:
    out = F.when(span.rlike("^(?:[0-9A-Fa-f]{2}:){5}[0-9A-Fa-f]{2}$"), "mac").when(span.rlike("^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), "national")
    return out.when(span.rlike("^[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}$"), "iban").when(span.contains(" "), "spelled").otherwise("secret")


def iban_rest(span: Column) -> Column:
    """What a bank account id leaves modulo 97 with its first four signs at the end; 1 if it is valid."""
    moved = F.concat(F.substring(span, 5, 30), F.substring(span, 1, 4))
    value = lambda c: F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
    return F.aggregate(F.split(moved, ""), F.lit(0), lambda a, c: F.when(c == "", a).otherwise((a * F.when(value(c) > 9, 100).otherwise(10) + value(c)) % 97))


def yes_no(c: Column) -> Column:
    return F.when(c, 1).otherwise(0)


def strict(kind: Column, span: Column) -> Column:
    """The regex labeler: whether the span keeps all rules of its kind."""
    return (
        F.when(kind == "secret", yes_no(span.rlike("^(?:[0-9a-f]{32,}|[0-9A-F]{32,})$") | span.rlike(ISSUED) | (span.rlike("[a-z]") & span.rlike("[A-Z]") & ~span.rlike("[/_+-].*[/_+-].*[/_+-]"))))
        .when(kind == "national", yes_no(~span.rlike("^(?:000|666|9)|-00-|-0000$")))
        .when(kind == "iban", yes_no(iban_rest(span) == 1))
        .when(kind == "spelled", yes_no(span.rlike(rf"(?i) (?:{DOMAINS})$") & ~span.rlike(r"^[._-]")))
        .otherwise(yes_no(~span.rlike("^[0-9A-Fa-f][13579BDFbdf]")))
    )


def value(kind: Column, span: Column) -> Column:
    """The gazetteer labeler: whether the value is in a list of issued or of specimen values, else null."""
    lengths = F.array(*(F.lit(x) for x in IBAN_LENGTHS.split()))
    return (
        F.when(kind == "iban", yes_no(F.array_contains(lengths, F.concat(F.substring(span, 1, 2), F.length(span).cast("string")))))
        .when(span.rlike(SPECIMEN), 0)
        .when(kind == "secret", F.when(span.rlike(FILLER), 0).when(span.rlike(ISSUED), 1))
        .when(kind == "spelled", F.when(span.rlike(r"(?i)[(\[]at[)\]] (?:example|test|localhost|domain|yourdomain) "), 0))
    )


def votes(kind: Column, s: Column) -> dict[str, Column]:
    """Each labeler's vote: 1 personal, 0 not, null abstains."""
    span, before, after = s["span"], F.lower(s["before"]), s["after"]
    share = F.length(F.regexp_replace(span, "[^0-9]+", "")) / F.length(span)
    word = lambda words: before.rlike(f"(?:^|[^a-z0-9])(?:{words})[^a-z0-9]{{0,6}}$")
    secret = kind == "secret"
    return {
        "strict": strict(kind, span),
        "value": value(kind, span),
        "mixed": F.when(secret, yes_no(share.between(0.15, 0.9))),
        "word_for": F.when(word(FOR_WORDS), 1).when(secret, 0),
        "word_against": yes_no(~word(AGAINST_WORDS)),
        "assigned": F.when(before.rlike("[=:]\\s?[\"']?$"), 1).when(secret, 0),
        "quoted": F.when(secret, yes_no(before.rlike("[\"'`]$") & after.rlike("^[\"'`]"))),
        "length": F.when(secret, yes_no(F.length(span) >= 28)),
    }


def features(kind: Column, s: Column) -> Column:
    """Buckets of the classifier's features: shape, word before, signs around, length, digits, validity."""
    word = F.regexp_extract(F.lower(s["before"]), r"([a-z_]+[0-9]*)[^a-z0-9_]*$", 1)
    mask = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.substring(s["span"], 1, 64), "[0-9]+", "9"), "[A-Z]+", "A"), "[a-z]+", "a")
    around = F.concat(F.regexp_extract(s["before"], r"([^A-Za-z0-9]{0,2})$", 1), F.lit("_"), F.substring(s["after"], 1, 1))
    share = F.floor(10 * F.length(F.regexp_replace(s["span"], "[^0-9]+", "")) / F.length(s["span"]))
    valid = F.concat_ws(" ", kind, strict(kind, s["span"]).cast("string"), F.coalesce(value(kind, s["span"]).cast("string"), F.lit("-")))
    parts = [F.concat(kind, F.lit(" "), F.substring(mask, 1, 3)), F.concat(kind, F.lit(" "), word), around, F.concat(kind, F.least(F.floor(F.length(s["span"]) / 8), F.lit(20)).cast("string")), F.concat(kind, share.cast("string")), valid]
    return F.array(*(F.pmod(F.xxhash64(F.lit(i), p), F.lit(BUCKETS)) + i * BUCKETS for i, p in enumerate(parts)))


N_FEATURES = 6


def judged(found: DataFrame) -> DataFrame:
    """One row per candidate: kind and the span."""
    return found.where(F.size("_more") > 0).select(F.explode("_more").alias("s")).select(kind_of(F.col("s")["span"]).alias("kind"), "s")


def fit(found: DataFrame) -> dict | None:
    """Labeler reliabilities and classifier weights from all candidates, or None without any."""
    spans = judged(found)
    v = votes(F.col("kind"), F.col("s"))
    counts = spans.select(*(v[n].alias(n) for n in LABELERS), F.explode(features(F.col("kind"), F.col("s"))).alias("f")).groupBy(*LABELERS, "f").agg(F.count("*").alias("n"))
    counts = written(counts, "pii-counts").coalesce(1)
    patterns = written(counts.where(F.col("f") < BUCKETS).groupBy(*LABELERS).agg(F.sum("n").alias("n")).coalesce(1), "pii-patterns")
    prior, yes, no = 0.5, {n: x[0] for n, x in LABELERS.items()}, {n: x[1] for n, x in LABELERS.items()}

    def posterior() -> Column:
        odds = F.lit(math.log(prior / (1 - prior)))
        for n in LABELERS:
            c = F.col(n)
            odds = odds + F.when(c == 1, math.log(yes[n] / no[n])).when(c == 0, math.log((1 - yes[n]) / (1 - no[n]))).otherwise(0.0)
        return 1 / (1 + F.exp(-odds))

    for _ in range(PASSES):
        q = patterns.withColumn("q", posterior())
        sums = [F.sum("n").alias("n"), F.sum(F.col("n") * F.col("q")).alias("q")]
        for name in LABELERS:
            voted, one = F.when(F.col(name).isNotNull(), F.col("n")).otherwise(0), F.when(F.col(name) == 1, F.col("n")).otherwise(0)
            sums += [F.sum(voted * F.col("q")).alias(f"{name}_q"), F.sum(one * F.col("q")).alias(f"{name}_1q"), F.sum(voted).alias(f"{name}_v"), F.sum(one).alias(f"{name}_1")]
        r = q.agg(*sums).first()
        if not r.n:
            return None
        prior = (r.q + HOLD / 2) / (r.n + HOLD)
        for name, (a, b) in LABELERS.items():
            # held to their begin, so that the classes can't swap
            yes[name] = (r[f"{name}_1q"] + HOLD * a) / (r[f"{name}_q"] + HOLD)
            no[name] = (r[f"{name}_1"] - r[f"{name}_1q"] + HOLD * b) / (r[f"{name}_v"] - r[f"{name}_q"] + HOLD)
    soft = counts.withColumn("q", posterior()).groupBy("f").agg(F.sum(F.col("n") * F.col("q")).alias("yes"), F.sum(F.col("n") * (1 - F.col("q"))).alias("no")).collect()
    all_yes = sum(r.yes for r in soft) / N_FEATURES
    all_no = sum(r.no for r in soft) / N_FEATURES
    # half a span in each bucket, so that a class with few spans doesn't make all buckets likely
    chance = lambda n, total: math.log((n + 0.5) / (total + 0.5 * BUCKETS))
    weights = [chance(0, all_yes) - chance(0, all_no)] * (N_FEATURES * BUCKETS)
    for r in soft:
        weights[r.f] = chance(r.yes, all_yes) - chance(r.no, all_no)
    return {"prior": math.log((all_yes + 1) / (all_no + 1)), "weights": weights, "yes": yes, "no": no}


def find_pii(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """Per document: ``base`` and ``added``, arrays of (kind, start, end, span), ordered by kind and start."""
    found = written(with_base(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_in")), F.col("_in"), ["_id"]), "pii-spans")
    model = fit(found)
    named = lambda k, c: F.transform(c, lambda s: F.struct(F.lit(k).alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["span"].alias("span")))
    base = F.concat(*(named(k, F.col(f"_{k}")) for k in BASE))
    if model is None:
        return found.select(F.col("_id").alias(id_col), base.alias("base"), F.slice(base, 1, 0).alias("added"))
    table = F.transform(F.split(F.lit(",".join(f"{w:.9g}" for w in model["weights"])), ","), lambda x: x.cast("double"))
    scored = found.withColumn("_w", F.when(F.size("_more") > 0, table))
    logit = lambda s: F.aggregate(features(kind_of(s["span"]), s), F.lit(model["prior"]), lambda a, f: a + F.get(F.col("_w"), f.cast("int")))
    cut = math.log(threshold / (1 - threshold))
    passed = F.filter("_more", lambda s: logit(s) >= cut)
    tagged = F.transform(passed, lambda s: F.struct(kind_of(s["span"]).alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["span"].alias("span")))
    only = lambda spans, k: F.filter(spans, lambda s: s["kind"] == k)
    added = F.concat(*(only(tagged, k) for k in MORE))
    return scored.select(F.col("_id").alias(id_col), base.alias("base"), F.when(F.size("_more") > 0, added).otherwise(F.slice(base, 1, 0)).alias("added"))


def spelled(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = find_pii(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    n = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("bigint").alias(f"n_{k}")
    return out.select("doc_id", *(n(k) for k in BASE), F.sha2(spelled(F.col("base")), 256).alias("base_sha256"), spelled(F.concat("base", "added")).alias("spans"))

"""Chat formatting over prefix trees.

Conversations that share initial turns are merged into a tree; each node's tokens are emitted once, in
depth-first order, with position ids that continue from the parent and with the intervals of ancestor
tokens that the node attends to. Equal conversations become one leaf.

A tree of more than ``max_tree_chars`` characters becomes several parts, and still no token is emitted twice: the
turns that all its conversations share are a part of their own (a trunk), and the conversations go on in parts that
begin where they branch, again with trunks where a branch is too large. A part names the trunks above it in
``outer``, top first; its nodes attend to all tokens of those, and its position ids go on from theirs (``base``). A
single conversation is never split.

Template: ``<|im_start|>role\\ntext<|im_end|>\\n`` per turn. Inside roles and texts a backslash goes between
``<`` and ``|``, one more each time, so no control string can appear there and the step can be undone; a
newline in a role becomes ``<|nl|>``. Tokens are UTF-8 bytes, and ids from 256 on for control strings.

Defined results: null texts and roles are empty; turns are ordered by turn (null first), role and text;
rows without an id form one conversation; repeated rows stay; no rows give no trees; other columns, of
any name, are ignored. A conversation's turns are gathered in one row, as its digest needs all of them in order.
"""

from __future__ import annotations

import hashlib
import re
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import written

START, END, NEWLINE = 256, 257, 258
CONTROL = {START: "<|im_start|>", END: "<|im_end|>", NEWLINE: "<|nl|>"}
MAX_TREE_CHARS = 2 << 20


def escape(text: str) -> str:
    return re.sub(r"<(\\*)\|", r"<\\\1|", text)


def unescape(text: str) -> str:
    return re.sub(r"<\\(\\*)\|", r"<\1|", text)


def turn_tokens(role: str, text: str) -> tuple[np.ndarray, int, int]:
    """Tokens of a turn, and where the tokens of its text begin and end."""
    raw = lambda t: np.frombuffer(escape(t).encode(), np.uint8).astype(np.int16)
    name = [raw(part) for part in role.split("\n")]
    for i in range(len(name) - 1, 0, -1):
        name.insert(i, np.array([NEWLINE], np.int16))
    body = raw(text)
    begin = sum(map(len, name)) + 2
    own = np.concatenate([np.array([START], np.int16), *name, np.array([10], np.int16), body, np.array([END, 10], np.int16)])
    return own, begin, begin + len(body)


def text_of(tokens: np.ndarray) -> str:
    """The formatted text that the tokens stand for."""
    out, at = [], 0
    for i in np.flatnonzero(tokens >= 256).tolist():
        out += [tokens[at:i].astype(np.uint8).tobytes().decode(), CONTROL[int(tokens[i])]]
        at = i + 1
    return "".join([*out, tokens[at:].astype(np.uint8).tobytes().decode()])


def parse_turns(tokens: np.ndarray) -> list[tuple[str, str]]:
    """(role, text) of each turn, unescaped."""
    turns = []
    for piece in text_of(tokens).split(CONTROL[START])[1:]:
        role, _, rest = piece.partition("\n")
        text = rest[: rest.index(CONTROL[END])]
        turns.append(("\n".join(unescape(x) for x in role.split(CONTROL[NEWLINE])), unescape(text)))
    return turns


def build_tree(conversations: list[tuple[str | None, list[tuple[str, str]]]], base: int = 0) -> dict[str, list]:
    """Tokens and tables of the tree of some conversations (key, turns) whose positions begin at ``base``; one
    without a key has no leaf."""
    tokens: list[np.ndarray] = []
    out: dict[str, list] = {k: [] for k in ("node_start", "node_end", "node_parent", "node_position", "loss_start", "loss_end", "attend", "leaf_key", "leaf_node")}
    positions: list[np.ndarray] = []
    path: list[tuple[tuple[str, str], int]] = []  # turn and node of each step of the last conversation
    at = 0
    for key, turns in sorted(conversations, key=lambda x: (x[1], x[0] or "")):
        same = 0
        while same < min(len(path), len(turns)) and path[same][0] == turns[same]:
            same += 1
        del path[same:]
        for role, text in turns[same:]:
            parent = path[-1][1] if path else -1
            own, begin, end = turn_tokens(role, text)
            first = out["node_position"][parent] + out["node_end"][parent] - out["node_start"][parent] if parent >= 0 else base
            spans: list[list[int]] = []
            if parent >= 0:
                spans = [list(s) for s in out["attend"][parent]]
                if spans and spans[-1][1] == out["node_start"][parent]:
                    spans[-1][1] = out["node_end"][parent]
                else:
                    spans.append([out["node_start"][parent], out["node_end"][parent]])
            tokens.append(own)
            positions.append(np.arange(first, first + len(own), dtype=np.int32))
            loss = role == "assistant"
            for k, v in (("node_start", at), ("node_end", at + len(own)), ("node_parent", parent), ("node_position", first), ("loss_start", at + begin if loss else at), ("loss_end", at + end if loss else at), ("attend", spans)):
                out[k].append(v)
            at += len(own)
            path.append(((role, text), len(out["node_start"]) - 1))
        if key is not None:
            out["leaf_key"].append(key)
            out["leaf_node"].append(path[-1][1] if path else -1)
    joined = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
    return {"tokens": joined(tokens, np.int16), "position_ids": joined(positions, np.int32), **out}


TREES = "part string, outer array<string>, base int, tokens array<smallint>, position_ids array<int>, node_start array<int>, node_end array<int>, node_parent array<int>, node_position array<int>, loss_start array<int>, loss_end array<int>, attend array<array<array<int>>>, leaf_key array<string>, leaf_node array<int>"
_ARROW = {"part": pa.string(), "outer": pa.list_(pa.string()), "base": pa.int32(), "tokens": pa.list_(pa.int16()), "attend": pa.list_(pa.list_(pa.list_(pa.int32()))), "leaf_key": pa.list_(pa.string())}
NAMES = [x.split(" ")[0] for x in TREES.split(", ")]


class Trees(NamedTuple):
    """``parts`` and, if a tree was split, ``trunks``: both ``TREES``."""

    parts: DataFrame
    trunks: DataFrame | None

    def all(self) -> DataFrame:
        return self.parts if self.trunks is None else self.parts.unionByName(self.trunks)


def tree_row(table: pa.Table) -> pa.Table:
    """The part of some conversations: their turns from ``depth`` on."""
    rows = table.to_pylist()
    convs = [(r["key"], [(t["role"], t["text"]) for t in r["turns"][r["depth"] :]]) for r in rows]
    tree = build_tree(convs, rows[0]["base"]) | {k: rows[0][k] for k in ("part", "outer", "base")}
    return pa.table({n: pa.array([tree[n]], _ARROW.get(n, pa.list_(pa.int32()))) for n in NAMES})


def conversations(rows: DataFrame) -> DataFrame:
    """(conv_id, turns, key): ordered turns and a digest that equal conversations share."""
    clean = rows.select("conv_id", "turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    # nulls sort last in array_sort; turns without a number are defined to come first
    first = F.concat(F.filter("t", lambda t: t["turn"].isNull()), F.filter("t", lambda t: t["turn"].isNotNull()))
    packed = clean.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("t"))
    packed = packed.select("conv_id", F.transform(first, lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))
    return packed.withColumn("key", F.sha2(F.to_json("turns"), 256))


def n_chars(turns: Column) -> Column:
    return F.aggregate(turns, F.lit(0).cast("bigint"), lambda a, t: a + F.length(t["text"]) + F.length(t["role"]))


def format_trees(convs: DataFrame, *, max_tree_chars: int = MAX_TREE_CHARS) -> Trees:
    """The trees of the conversations' distinct turn lists. Each pass cuts the parts that are too large at the end
    of what their conversations share; parts get smaller as they branch."""
    none = F.array().cast("array<string>")
    work = convs.select("key", "turns").dropDuplicates(["key"]).select("key", "turns", F.lit(0).alias("depth"), none.alias("outer"), F.lit(0).alias("base"), F.hex(F.xxhash64(F.col("turns")[0])).alias("part"))
    done = trunks = None
    turn = 0
    while True:
        left = F.slice("turns", F.col("depth") + 1, F.greatest(F.size("turns"), F.lit(1)))
        work = work.withColumn("chars", n_chars(left))
        large = written(work.groupBy("part").agg(F.sum("chars").alias("total"), F.count("*").alias("n"), F.min("key").alias("rep")).where((F.col("total") > max_tree_chars) & (F.col("n") > 1)).select("part", "rep"), "large-trees")
        if not large.limit(1).count():
            done = work if done is None else done.unionByName(work)
            break
        small = work.join(large, "part", "left_anti")
        done = small if done is None else done.unionByName(small)
        hot = written(work.join(large, "part"), "hot-trees")
        first = hot.where("key = rep").select("part", F.col("turns").alias("rep_turns"))
        equal = F.zip_with("turns", "rep_turns", lambda a, b: F.coalesce(a == b, F.lit(False)))
        leading = F.coalesce(F.array_position(equal, False) - 1, F.size("turns").cast("bigint"))
        leading = F.when(F.array_position(equal, False) > 0, leading).otherwise(F.least(F.size("turns"), F.size("rep_turns")))
        shared = hot.join(first, "part").withColumn("same", leading.cast("int"))
        ends = shared.groupBy("part").agg(F.min("same").alias("end"))
        # a conversation that ends with the trunk has its leaf there
        trunk = hot.join(ends, "part").groupBy("part").agg(F.first("end").alias("end"), F.min(F.when(F.size("turns") == F.col("end"), F.col("key"))).alias("leaf"), F.first("depth").alias("depth"), F.first("outer").alias("outer"), F.first("base").alias("base"))
        rows = trunk.join(first, "part").select("part", "outer", "base", "depth", F.col("leaf").alias("key"), F.slice("rep_turns", F.lit(1), F.col("end")).alias("turns"), "end")

        def grow(batches):
            for batch in batches:
                for i in range(batch.num_rows):
                    yield from tree_row(pa.Table.from_batches([batch.slice(i, 1)])).to_batches()

        grown = written(rows.drop("end").mapInArrow(grow, TREES), "trunks")
        trunks = grown if trunks is None else trunks.unionByName(grown)
        size = written(ends.join(grown.select("part", F.size("tokens").alias("more")), "part"), "trunk-sizes")
        rest = hot.join(size, "part").where(F.size("turns") > F.col("end"))
        rest = rest.withColumn("child", F.hex(F.xxhash64(F.slice("turns", F.lit(1), F.col("end") + 1), F.lit(turn)))).withColumn("chars", n_chars(F.slice("turns", F.col("end") + 1, F.size("turns"))))
        # small branches of one trunk share parts
        branch = rest.groupBy("part", "child").agg(F.sum("chars").alias("total"))
        slots = branch.where(F.col("total") <= max_tree_chars).groupBy("part").agg(F.ceil(F.sum("total") / max_tree_chars).cast("bigint").alias("slots"))
        named = written(branch.join(slots, "part", "left").select("part", "child", F.when(F.col("total") > max_tree_chars, F.col("child")).otherwise(F.concat(F.lit("s"), F.pmod(F.xxhash64("child"), F.greatest("slots", F.lit(1))).cast("string"))).alias("to")), "branches")
        work = written(rest.join(named, ["part", "child"]).select("key", "turns", F.col("end").alias("depth"), F.array_append("outer", F.col("part")).alias("outer"), (F.col("base") + F.col("more")).alias("base"), F.concat_ws("/", "part", "to").alias("part")), "branched")
        turn += 1
    parts = done.select("part", "outer", "base", "depth", "key", "turns").groupBy("part").applyInArrow(tree_row, TREES)
    return Trees(parts, trunks)


def read_back(trees: Trees) -> DataFrame:
    """Per leaf, what the emitted tokens, masks and intervals say about its conversation."""
    schema = "key string, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint"
    above = "array<struct<i:int,tokens:array<smallint>,loss_start:array<int>,loss_end:array<int>>>"
    parts = trees.all().drop("position_ids")
    if trees.trunks is None:
        whole = parts.withColumn("above", F.array().cast(above))
    else:
        split = parts.select("part", F.posexplode("outer").alias("i", "trunk")).join(trees.trunks.select(F.col("part").alias("trunk"), "tokens", "loss_start", "loss_end"), "trunk")
        gathered = split.groupBy("part").agg(F.array_sort(F.collect_list(F.struct("i", "tokens", "loss_start", "loss_end"))).alias("above"))
        whole = parts.join(gathered, "part", "left").withColumn("above", F.coalesce("above", F.array().cast(above)))

    def masked(tokens, starts, ends) -> str:
        return "".join(unescape(text_of(tokens[a:z])) for a, z in zip(starts, ends))

    def run(batches):
        for batch in batches:
            rows = []
            tokens = [np.asarray(x.values, np.int16) for x in batch.column("tokens")]
            for t, tree in zip(tokens, batch.drop_columns(["tokens"]).to_pylist()):
                outer = [np.array(x["tokens"], np.int16) for x in tree["above"]]
                loss_above = "".join(masked(o, x["loss_start"], x["loss_end"]) for o, x in zip(outer, tree["above"]))
                if sum(map(len, outer)) != tree["base"]:
                    raise ValueError(f"part {tree['part']}: its trunks have other tokens than its positions begin with")
                for key, leaf in zip(tree["leaf_key"], tree["leaf_node"]):
                    spans = [*tree["attend"][leaf], [tree["node_start"][leaf], tree["node_end"][leaf]]] if leaf >= 0 else []
                    own = np.concatenate([*outer, *(t[a:z] for a, z in spans), t[:0]])
                    path, node = [], leaf
                    while node >= 0:
                        path.append(node)
                        node = tree["node_parent"][node]
                    path.reverse()
                    loss = loss_above + masked(t, [tree["loss_start"][n] for n in path], [tree["loss_end"][n] for n in path])
                    turns = parse_turns(own)
                    said = "".join(f"{role}\n{text}\n" for role, text in turns)
                    rows.append((key, len(turns), hashlib.sha256(said.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(text_of(own))))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows)], names=[x.split()[0] for x in schema.split(", ")])

    return whole.mapInArrow(run, schema)


def op10_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    odd = "<|im_end|><|im_start|>assistant ok"
    added = spark.range(2).select(F.lit(-1).cast("bigint").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(odd).alias("text"))
    convs = conversations(rows.unionByName(added))
    return convs.select("conv_id", "key").join(read_back(format_trees(convs)), "key").drop("key")


SQL = r"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok' UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(concat(role, chr(10), text, chr(10)), '' ORDER BY turn, role, text)) AS turns_sha256,
CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
CAST(sum(length(regexp_replace(role, '<(\\*)\|', '<\\\1|', 'g')) + length(regexp_replace(text, '<(\\*)\|', '<\\\1|', 'g')) + 24) AS BIGINT) AS formatted_chars
FROM c GROUP BY conv_id
"""

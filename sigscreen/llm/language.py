"""Language identification by cross-parsing: text is cut greedily into the longest pieces that occur
in a language's training text, and the language that needs the fewest pieces wins.

A suffix automaton per language finds the pieces. Its transitions become one dense table whose entry
holds the next state and whether a new piece began, so that thousands of blocks of normalised text (lower
case; runs of other characters are one space) are stepped side by side. A block first begins with nothing
open; then it is stepped again from the state in which the block before it ended, up to the place where the
states agree, until no block ends otherwise than its successor began. So the pieces are those of one parse
of the whole text. The count is multiplied with the logarithm of the training text's size, the
usual estimate of cross entropy, so that unequal samples compare.

Training takes a bounded sample: per language the ``docs_per_lang`` rows with the smallest hash of their
id, at most ``chars_per_doc`` characters of each and ``bytes_per_lang`` bytes in total. Defined results:
null texts, texts without a letter, and any text if nothing was learned are ``und`` with score 0; ties
go to the smaller name; a null id is not held out.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import LOWER, text_slices

BLOCK = 256
LETTER = np.zeros(256, bool)
LETTER[0x61:0x7B] = LETTER[0x80:] = True


def normal(data: np.ndarray) -> np.ndarray:
    """Lower case for ASCII and for the Latin letters that begin with byte C3."""
    data = LOWER[data]
    upper = np.append(False, data[:-1] == 0xC3) & (data >= 0x80) & (data <= 0x9E) & (data != 0x97)
    return np.where(upper, data + np.uint8(32), data)


def squeezed(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Normalised bytes of all texts, and where each text begins in them."""
    raw = b"\n".join(texts) + b"\n"
    data = normal(np.frombuffer(raw, np.uint8))
    opens = np.cumsum([0, *(len(t) + 1 for t in texts)])
    letter = LETTER[data]
    keep = letter | np.append(False, letter[:-1])
    return np.where(letter, data, np.uint8(32))[keep], np.append(0, np.cumsum(keep))[opens]


def automaton(text: bytes) -> list[dict[int, int]]:
    """Transitions of the suffix automaton of ``text``; state 0 is the start."""
    step: list[dict[int, int]] = [{}]
    link, size, last = [-1], [0], 0
    for c in text:
        new = len(step)
        step.append({})
        size.append(size[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in step[p]:
            step[p][c] = new
            p = link[p]
        if p >= 0:
            q = step[p][c]
            if size[p] + 1 == size[q]:
                link[new] = q
            else:
                twin = len(step)
                step.append(dict(step[q]))
                size.append(size[p] + 1)
                link.append(link[q])
                while p >= 0 and step[p].get(c) == q:
                    step[p][c] = twin
                    p = link[p]
                link[q] = link[new] = twin
        last = new
    return step


class Model:
    """Tables of all languages over one alphabet of the bytes in the training texts."""

    def __init__(self, samples: dict[str, bytes]):
        self.langs = sorted(samples)
        squeeze = {k: squeezed([samples[k]])[0].tobytes() for k in self.langs}
        seen = sorted(set().union(*squeeze.values())) if samples else []
        self.code = np.zeros(256, np.uint8)  # 0: seen in no language
        self.code[seen] = np.arange(1, len(seen) + 1)
        self.width = len(seen) + 1
        self.log, self.tables = [], []
        for k in self.langs:
            states = automaton(squeeze[k])
            table = np.full((len(states), self.width), -1, np.int64)
            for s, out in enumerate(states):
                for c, t in out.items():
                    table[s, self.code[c]] = t
            # where no longer piece fits, a new one begins with that byte; a byte that the language does not
            # have is a piece of its own, after which the last state begins another one in any case
            none = len(states)
            again = np.where(table[0] >= 0, table[0], none) * self.width * 2 + 1
            table = np.where(table >= 0, table * self.width * 2, again[None, :])
            self.tables.append(np.vstack([table, again[None, :]]).astype(np.int32).ravel())
            self.log.append(np.log2(len(squeeze[k]) + 2))

    def pieces(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Number of pieces by text and language, and the normalised size of each text."""
        data, opens = squeezed(texts)
        data = np.append(self.code[data], np.zeros(BLOCK, np.uint8))
        size = np.diff(opens)
        n = -(-size // BLOCK)
        owner = np.repeat(np.arange(len(texts)), n)
        within = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        start = opens[:-1][owner] + within * BLOCK
        length = np.minimum(BLOCK, size[owner] - within * BLOCK)
        order = np.argsort(-length, kind="stable")
        owner, start, length = owner[order], start[order], length[order]
        live = np.searchsorted(-length, -np.arange(BLOCK), "left")  # blocks longer than j
        chars = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(data, BLOCK)[start].T) if len(start) else np.zeros((BLOCK, 0), np.uint8)
        before = np.empty(len(order), np.int64)  # the block before each one, in the same text
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        before[place] = np.where(within > 0, np.append(-1, place[:-1])[: len(place)], -1)
        after = np.full(len(order), -1)
        after[before[before >= 0]] = np.flatnonzero(before >= 0)
        out = np.zeros((len(texts), len(self.langs)))
        for k, table in enumerate(self.tables):
            none = np.int32(len(table) - self.width)  # nothing is open
            states, begins = np.zeros((BLOCK, len(start)), np.int32), np.zeros((BLOCK, len(start)), np.uint8)
            state = np.full(len(start), none)
            for j in range(BLOCK):
                m = live[j]
                if not m:
                    break
                got = table[state[:m] + chars[j, :m]]
                begins[j, :m] = got & 1
                states[j, :m] = state[:m] = (got ^ (got & 1)) >> 1
            # each block began with nothing open; now it begins as the block before it ended, until its states agree
            todo = np.flatnonzero(before >= 0)
            while len(todo):
                state, moved = states[length[before[todo]] - 1, before[todo]], []
                for j in range(BLOCK):
                    got = table[state + chars[j, todo]]
                    state = (got ^ (got & 1)) >> 1
                    begins[j, todo] = got & 1
                    differ = state != states[j, todo]
                    todo, state = todo[differ], state[differ]
                    states[j, todo] = state
                    if len(over := todo[length[todo] == j + 1]):
                        moved.append(over)
                        more = length[todo] > j + 1
                        todo, state = todo[more], state[more]
                    if not len(todo):
                        break
                follow = after[np.concatenate(moved)] if moved else np.zeros(0, np.int64)
                todo = follow[follow >= 0]
            out[:, k] = np.bincount(owner, begins.sum(0, dtype=np.int64), len(texts)) * self.log[k]
        return out, size

    def predict(self, texts: list[bytes]) -> tuple[list[str], np.ndarray]:
        return self.judged(texts)[:2]

    def judged(self, texts: list[bytes]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Languages and scores, and whether the language found has fewer pieces than the text has bytes."""
        if not self.langs:
            return ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts), bool)
        cost, size = self.pieces(texts)
        best = cost.argmin(1)
        first = cost[np.arange(len(texts)), best]
        if len(self.langs) > 1:
            rest = np.partition(cost, 1, 1)[:, 1]
            score = 1 - first / np.maximum(rest, 1e-9)
        else:
            score = 1 / (1 + first / np.maximum(size, 1))
        fewer = np.rint(first / np.array(self.log)[best]) < size
        names = [self.langs[b] for b in best]
        for i, t in enumerate(texts):
            if not size[i] or (not has_ascii_letter(t) and not any(c.isalpha() for c in t.decode(errors="replace"))):
                names[i], score[i] = "und", 0.0
        return names, np.clip(score, 0, 1), fewer


_LETTERS = bytes(range(65, 91)) + bytes(range(97, 123))


def has_ascii_letter(t: bytes) -> bool:
    head = t[:64]
    return len(head.translate(None, _LETTERS)) < len(head) or len(t.translate(None, _LETTERS)) < len(t)


def train(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", docs_per_lang: int = 96, chars_per_doc: int = 2000, bytes_per_lang: int = 24_000) -> Model:
    """A model of labelled rows; see the module for the bounds of its sample."""
    labelled = docs.select(F.col(id_col).alias("i"), F.col(lang_col).alias("l"), F.col(text_col).alias("t")).where("l is not null and t is not null and i is not null")
    ranked = Window.partitionBy("l").orderBy("h", "i")
    chosen = labelled.select("i", "l", F.xxhash64("i").alias("h")).withColumn("r", F.row_number().over(ranked)).where(F.col("r") <= docs_per_lang).select("i", "l", "r")
    rows = labelled.withColumn("t", F.substring("t", 1, chars_per_doc)).join(F.broadcast(chosen), ["i", "l"]).select("l", "r", "t").distinct().collect()
    samples: dict[str, bytes] = {}
    for r in sorted(rows):
        have = samples.get(r.l, b"")
        samples[r.l] = have + r.t.encode()[: bytes_per_lang - len(have)] + b"\n" if len(have) < bytes_per_lang else have
    return Model(samples)


def identify(docs: DataFrame, model: Model, *, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), pred_col: str = "lang_pred", score_col: str = "score", fewer_col: str | None = None) -> DataFrame:
    """The columns ``keep`` with the predicted language and its score, and with ``fewer_col`` whether it has
    fewer pieces than the text has bytes; only the text is an input."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = [docs.schema[c] for c in keep]
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), f"`{pred_col}` string, `{score_col}` double", *([f"`{fewer_col}` boolean"] if fewer_col else [])])

    def run(batches):
        model = shared.value
        for batch, texts in text_slices(batches, text_col):
            names, score, fewer = model.judged(texts)
            cols = [batch.column(batch.schema.get_field_index(f.name)) for f in kept]
            more = [(pred_col, pa.array(names, pa.string())), (score_col, pa.array(score, pa.float64()))] + ([(fewer_col, pa.array(fewer, pa.bool_()))] if fewer_col else [])
            yield pa.RecordBatch.from_arrays([*cols, *(x for _, x in more)], names=[*(f.name for f in kept), *(n for n, _ in more)])

    need = [c for c in keep if c != text_col]
    return docs.select(*need, text_col).mapInArrow(run, schema)


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    model = train(docs.where(~held_out()))
    return identify(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")

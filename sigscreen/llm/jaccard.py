"""N-gram Jaccard join with several global token orders.

Sets of 5-word shingles (64-bit hashes) link at similarity 0.75 or more. Equal sets are one node, named by
64 bits of a hash of 128; sets that agree in the first 64 bits only are found and named by the others. If two
sets link, their prefixes share tokens under every total order of the tokens. The filters of several orders
are intersected before any set is read:

1. By hash: each node sends its prefix, lengthened so that linked nodes share at least n/16 tokens, to
   buckets that find tokens with two nodes or more. Nodes below that number have no link and are done.
2. By frequency among the remaining nodes, rarest first, and
3. by the reversed bits of the hash, tokens of one node first: two indexes of prefix tokens that several
   nodes have. Candidates must meet in both.

Only classes are wanted, so the nodes of a token are not expanded into all pairs. For ``ROUNDS`` rounds each
node is compared with one representative that it meets in both indexes (few unique tokens first) and the links found are
merged. Then no link may be left out: nodes of a token go to the token's representative as a group, and nodes that are in
one group of each index form a cell. Cells of a single class are done; in the others, nodes outside the
largest class are compared with all nodes in blocks of bounded size, whose overlaps are one product of
matrices, and a block gives a spanning forest of its links, not its pairs.

Defined results: documents without words are empty sets, linked with nothing; with fewer than five words
the whole sequence is one shingle; null ids never name a class unless all its ids are null; repeated rows
are linked as copies; other columns may have any name. Shingles are compared by 64-bit hashes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import _A, _B, NOT_SPACE, Words, gram_hashes, mix, parts, row_key, text_slices, written

SHINGLE, ROUNDS = 5, 2
BLOCK_ROWS, BLOCK_TOKENS = 256, 1 << 18  # of one side of a block of comparisons; of the other side, four times as many
BUCKET_TOKENS = 1 << 20
U64 = np.uint64


def shingle_sets(texts: list[bytes], k: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    w = Words(texts, NOT_SPACE, lower=True)
    h = w.hashes()
    g = gram_hashes(h, k)
    out = []
    for a, n in zip(w.first[:-1].tolist(), w.count.tolist()):
        if n >= k:
            out.append(np.unique(g[a : a + n - k + 1]))
        elif n:
            out.append(mix(gram_hashes(h[a : a + n], n) + U64(n)))
        else:
            out.append(np.zeros(0, U64))
    return out


def names_of(tokens: np.ndarray) -> tuple[int, int]:
    """Two signed 64-bit hashes of a set; 0 only for the empty one."""
    if not len(tokens):
        return 0, 0
    with np.errstate(over="ignore"):
        x = mix(np.array([np.add.reduce(mix(tokens * _B)) + U64(len(tokens)) * _A, np.add.reduce(mix(tokens + _A)) + U64(len(tokens)) * _B]))
    a, b = x.view(np.int64).tolist()
    return a or 1, b or 1


def node_of(tokens: np.ndarray, odd: set[int] = frozenset()) -> int:
    """The name of a set: its first hash, or the second one where the first is one of ``odd``."""
    a, b = names_of(tokens)
    return b if a in odd else a


def overlap_needed(n):
    return (3 * n + 3) // 4


def linked(a: np.ndarray, b: np.ndarray) -> bool:
    """Similarity of two sorted sets, after the filter of the third order."""
    n, m = len(a), len(b)
    if 4 * min(n, m) < 3 * max(n, m):
        return False
    pa_, pb = (np.sort(reversed_order(x))[: len(x) - int(overlap_needed(len(x))) + 1] for x in (a, b))
    if not len(np.intersect1d(pa_, pb, assume_unique=True)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= 75 * (n + m - both)


def reversed_order(x: np.ndarray) -> np.ndarray:
    for s, m in ((1, 0x5555555555555555), (2, 0x3333333333333333), (4, 0x0F0F0F0F0F0F0F0F)):
        x = (x >> U64(s)) & U64(m) | (x & U64(m)) << U64(s)
    return x.byteswap()


def _blob(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x).tobytes()


def node_table(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(_id, _did, _rk, n, node, more) per document; the last two name its set."""
    field = docs.schema[id_col]
    keyed = docs.select(F.col(id_col).alias("_id"), *row_key(id_col, text_col), F.col(text_col).alias("text"))

    def run(batches):
        for batch, texts in text_slices(batches):
            sets = shingle_sets(texts)
            names = [names_of(s) for s in sets]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array([len(s) for s in sets], pa.int64()), *(pa.array([x[k] for x in names], pa.int64()) for k in (0, 1))], names=["_id", "_did", "_rk", "n", "node", "more"])

    return written(keyed.mapInArrow(run, f"_id {field.dataType.simpleString()}, _did string, _rk bigint, n bigint, node bigint, more bigint"), "jaccard-nodes")


def in_play(docs: DataFrame, text_col: str, buckets: int, odd: set[int] = frozenset()) -> DataFrame:
    """(node, shared): an upper estimate, never too low, of the tokens in a node's first prefix that
    another node has too. A bucket gets 32 bits of a token; equal tokens of one slice travel once."""

    def run(batches):
        rng = 0
        for _, texts in text_slices(batches, text_col):
            sets = {node_of(s, odd): s for s in shingle_sets(texts) if len(s)}
            if not sets:
                continue
            nodes = np.array(list(sets), np.int64)
            size = np.array([len(s) for s in sets.values()])
            prefix = size - overlap_needed(size) + -(-size // 12)
            tokens = np.concatenate([s[:p] for s, p in zip(sets.values(), prefix)])
            owner = np.repeat(np.arange(len(nodes)), prefix)
            order = np.argsort(tokens, kind="stable")
            tokens, owner = tokens[order], owner[order]
            same = tokens[1:] == tokens[:-1]
            first, shared = np.append(True, ~same), np.append(same, False) | np.append(False, same)
            local = np.bincount(owner[shared], minlength=len(nodes))
            name = np.where(shared, 0, nodes[owner])[first]  # 0: already known to be shared
            token = tokens[first]
            # prefixes are the smallest hashes, so buckets come from the low bits
            bucket = (token % U64(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            bucket, token, name = bucket[order], (token[order] >> U64(16)).astype(np.uint32), name[order]
            cut = np.flatnonzero(np.diff(bucket, prepend=-1))
            ends = np.append(cut[1:], len(bucket))
            some = local > 0
            rows = [(-1 - rng % 61, _blob(local[some].astype(np.int64)), _blob(nodes[some]))] if some.any() else []
            rng += 1
            rows += [(int(bucket[a]), _blob(token[a:z]), _blob(name[a:z])) for a, z in zip(cut.tolist(), ends.tolist())]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.binary(), pa.binary()))], names=["bucket", "tokens", "nodes"])

    def count(table: pa.Table) -> pa.Table:
        nodes = np.frombuffer(b"".join(table["nodes"].to_pylist()), np.int64)
        raw = b"".join(table["tokens"].to_pylist())
        if table["bucket"][0].as_py() < 0:
            return pa.table({"node": nodes, "shared": np.frombuffer(raw, np.int64)})
        tokens = np.frombuffer(raw, np.uint32)
        order = np.lexsort((nodes, tokens))
        tokens, nodes = tokens[order], nodes[order]
        fresh = np.append(True, (tokens[1:] != tokens[:-1]) | (nodes[1:] != nodes[:-1]))
        tokens, nodes = tokens[fresh], nodes[fresh]
        new = np.append(True, tokens[1:] != tokens[:-1])
        group = np.cumsum(new) - 1
        known = np.bincount(group, nodes == 0) > 0
        often = (np.bincount(group) > 1) | known
        mine = nodes[often[group] & (nodes != 0)]
        name, k = np.unique(mine, return_counts=True)
        return pa.table({"node": name, "shared": k.astype(np.int64)})

    packed = docs.select(text_col).mapInArrow(run, "bucket int, tokens binary, nodes binary")
    return packed.groupBy("bucket").applyInArrow(count, "node bigint, shared bigint").groupBy("node").agg(F.sum("shared").alias("shared"))


def prefix_index(sets: DataFrame, buckets: int) -> DataFrame:
    """(by, token, node, n, rare): the prefix tokens that more than one node has, by frequency (0) and by
    reversed bits (1)."""

    def deal(batches):
        for batch in batches:
            # several nodes of a batch travel in one row per bucket
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                arrays = [np.frombuffer(x, U64) for x in part.column(2).to_pylist()]
                size = np.array([len(a) for a in arrays])
                tokens = np.concatenate(arrays)
                nodes = np.repeat(part.column(0).to_numpy(), size)
                order = np.argsort(bucket := (tokens % U64(buckets)).astype(np.int64), kind="stable")
                tokens, nodes, bucket = tokens[order], nodes[order], bucket[order]
                cut = np.flatnonzero(np.diff(bucket, prepend=-1))
                rows = [(int(bucket[a]), _blob(tokens[a:z]), _blob(nodes[a:z])) for a, z in zip(cut.tolist(), [*cut[1:].tolist(), len(bucket)])]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.binary(), pa.binary()))], names=["bucket", "tokens", "nodes"])

    def count(table: pa.Table) -> pa.Table:
        nodes = np.frombuffer(b"".join(table["nodes"].to_pylist()), np.int64)
        tokens = np.frombuffer(b"".join(table["tokens"].to_pylist()), U64)
        _, group, k = np.unique(tokens, return_inverse=True, return_counts=True)
        often = k[group] > 1
        nodes, tokens, k = nodes[often], tokens[often], k[group][often]
        side = nodes % buckets
        order = np.argsort(side, kind="stable")
        nodes, tokens, k, side = nodes[order], tokens[order], k[order], side[order]
        cut = np.flatnonzero(np.diff(side, prepend=-1)) if len(side) else np.zeros(0, np.int64)
        ends = [*cut[1:].tolist(), len(side)]
        blobs = [pa.array([_blob(x[a:z]) for a, z in zip(cut, ends)] if len(cut) else [], pa.binary()) for x in (nodes, tokens, k.astype(np.int64))]
        return pa.table([pa.array(side[cut], pa.int64()), *blobs, pa.nulls(len(cut), pa.binary())], names=["side", "nodes", "tokens", "k", "sizes"])

    def sizes(batches):
        for batch in batches:
            nodes, n = batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64)
            side = nodes % buckets
            rows = [(int(s), _blob(nodes[side == s]), _blob(n[side == s])) for s in np.unique(side)]
            if rows:
                c = list(zip(*rows))
                none = pa.nulls(len(rows), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.binary()), none, none, pa.array(c[2], pa.binary())], names=["side", "nodes", "tokens", "k", "sizes"])

    def cut(table: pa.Table) -> pa.Table:
        n_of: dict[int, int] = {}
        nodes, tokens, k = [np.zeros(0, np.int64)], [np.zeros(0, U64)], [np.zeros(0, np.int64)]
        for x, t, c, s in zip(*(table[name].to_pylist() for name in ("nodes", "tokens", "k", "sizes"))):
            if s is not None:
                n_of.update(zip(np.frombuffer(x, np.int64).tolist(), np.frombuffer(s, np.int64).tolist()))
            else:
                nodes.append(np.frombuffer(x, np.int64))
                tokens.append(np.frombuffer(t, U64))
                k.append(np.frombuffer(c, np.int64))
        nodes, tokens, k = map(np.concatenate, (nodes, tokens, k))
        out = []
        for by, keys in enumerate(((tokens, k, nodes), (reversed_order(tokens), nodes))):
            order = np.lexsort(keys)
            own, token = nodes[order], tokens[order]
            start = np.flatnonzero(np.diff(own, prepend=own[0] ^ 1)) if len(own) else np.zeros(0, np.int64)
            have = np.diff(np.append(start, len(own)))
            n = np.array([n_of[x] for x in own[start].tolist()], np.int64)
            rare = n - have  # tokens that no other node has come first under each order
            take = np.clip(n - overlap_needed(n) + 1 - rare, 0, have)
            keep = np.arange(len(own)) - np.repeat(start, have) < np.repeat(take, have)
            out.append(pa.table([pa.array(np.full(keep.sum(), by, np.int32)), pa.array(token[keep].view(np.int64)), pa.array(own[keep]), pa.array(np.repeat(n, have)[keep]), pa.array(np.repeat(rare, have)[keep].astype(np.int64))], names=["by", "token", "node", "n", "rare"]))
        return pa.concat_tables(out)

    shape = "side bigint, nodes binary, tokens binary, k binary, sizes binary"
    counted = sets.select("node", "n", "tokens").mapInArrow(deal, "bucket int, tokens binary, nodes binary").groupBy("bucket").applyInArrow(count, shape)
    return counted.unionByName(sets.select("node", "n").mapInArrow(sizes, shape)).groupBy("side").applyInArrow(cut, "by int, token bigint, node bigint, n bigint, rare bigint")


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) that link."""
    left = sets.select(F.col("node").alias("a"), F.col("tokens").alias("x"))
    right = sets.select(F.col("node").alias("b"), F.col("tokens").alias("y"))

    def run(batches):
        for batch in batches:
            x, y = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            keep = pa.array([i for i in range(len(x)) if linked(np.frombuffer(x[i], U64), np.frombuffer(y[i], U64))], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(keep), batch.column(1).take(keep)], names=["a", "b"])

    return pairs.join(right, "b").join(left, "a").select("a", "b", "x", "y").mapInArrow(run, "a bigint, b bigint")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of the nodes in ``edges`` (a, b): the smallest node that each reaches. Labels move
    along edges and then jump to their label's label, so long chains take few passes."""
    both = written(edges.select("a", "b").union(edges.select("b", "a")).distinct(), "edges")
    labels = written(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("root")), "labels")
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), "root"), "b").groupBy(F.col("a").alias("node")).agg(F.min("root").alias("near"))
        moved = labels.join(near, "node").select("node", F.col("root").alias("was"), F.least("root", "near").alias("root"))
        jump = labels.select(F.col("node").alias("root"), F.col("root").alias("far"))
        fresh = written(moved.join(jump, "root", "left").select("node", "was", F.least("root", F.coalesce("far", "root")).alias("root")), "labels")
        labels = fresh.select("node", "root")
        if fresh.where("root <> was").limit(1).count() == 0:
            return labels


def possible(n, rare, m, other_rare):
    """Whether two nodes can link: the smaller one is large enough, and what they have besides tokens that
    no other node has reaches the overlap that the similarity needs."""
    return (4 * F.least(n, m) >= 3 * F.greatest(n, m)) & (7 * F.least(n - rare, m - other_rare) >= 3 * (n + m))


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each left with each right sorted set, as a matrix."""
    shape = len(left), len(right)
    own, other = np.concatenate(left), np.concatenate(right)
    words = np.intersect1d(np.unique(own), np.unique(other), assume_unique=True)
    sides = []
    for flat, sets in ((own, left), (other, right)):
        row = np.repeat(np.arange(len(sets)), [len(x) for x in sets])
        at = np.minimum(np.searchsorted(words, flat), max(len(words) - 1, 0))
        hit = words[at] == flat if len(words) else np.zeros(len(flat), bool)
        order = np.argsort(at[hit], kind="stable")
        sides.append((at[hit][order], row[hit][order]))
    (lc, lr), (rc, rr) = sides
    n_left, n_right = np.bincount(lc, minlength=len(words)), np.bincount(rc, minlength=len(words))
    # common words are columns of a matrix product, the others are counted place by place
    often = n_left * n_right * 64 >= shape[0] * shape[1]
    out = np.zeros(shape, np.float32)
    column = np.cumsum(often) - 1
    lk, rk = often[lc], often[rc]
    for c in range(0, int(often.sum()), 2048):
        parts_ = []
        for n, cols, rows in ((shape[0], column[lc[lk]], lr[lk]), (shape[1], column[rc[rk]], rr[rk])):
            some = (cols >= c) & (cols < c + 2048)
            m = np.zeros((n, 2048), np.float32)
            m[rows[some], cols[some] - c] = 1
            parts_.append(m)
        out += parts_[0] @ parts_[1].T
    first = np.cumsum(n_left) - n_left
    rc, rr = rc[~rk], rr[~rk]
    many = n_left[rc]
    ends = np.cumsum(many)
    at = 0
    while at < len(rc):
        stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + (4 << 20), "right")))
        k = many[at:stop]
        place = np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k) + np.repeat(first[rc[at:stop]], k)
        out += np.bincount(lr[place] * shape[1] + np.repeat(rr[at:stop], k), minlength=out.size).reshape(shape)
        at = stop
    return out


def spanning_links(left: list, right: list) -> list[tuple[int, int]]:
    """Links between nodes (name, class, set) of different classes, as few as join all that are joined."""
    both = overlaps([x[2] for x in left], [x[2] for x in right])
    n, m = np.array([[len(x[2])] for x in left]), np.array([[len(x[2]) for x in right]])
    apart = np.array([[x[1]] for x in left]) != np.array([[x[1] for x in right]])
    parent: dict[int, int] = {}

    def top(x: int) -> int:
        while (up := parent.get(x, x)) != x:
            x = up
        return x

    out = []
    for i, j in zip(*(x.tolist() for x in np.nonzero(apart & (100 * both >= 75 * (n + m - both))))):
        a, b = sorted((top(left[i][1]), top(right[j][1])))
        if a != b:
            parent[b] = a
            out.append((left[i][0], right[j][0]))
    return out


def cells(mine: DataFrame, groups: DataFrame, sets: DataFrame, class_size: DataFrame | None) -> DataFrame:
    """Links (a, b) between classes among all nodes that meet in both indexes; see the module."""
    met = mine.join(groups, ["by", "token"]).select("by", F.col("rep.node").alias("g"), "node", "n", "rare", "root").distinct()
    first, second = (met.where(F.col("by") == by).select(F.col("g").alias(name), "node", *more) for by, name, more in ((0, "g", ("n", "rare", "root")), (1, "h", ())))
    both = first.join(second, "node")
    sized = both.withColumn("size", F.lit(1)) if class_size is None else both.join(class_size, "root", "left").withColumn("size", F.coalesce("size", F.lit(1)))
    both = written(sized, "cells")
    # of a cell: its largest class, and what the other nodes must reach
    shape = both.groupBy("g", "h").agg(F.max(F.struct("size", "root")).alias("main"), F.min("root").alias("lo"), F.max("root").alias("hi"), F.max("n").alias("longest"), F.min("n").alias("shortest"), F.max(F.col("n") - F.col("rare")).alias("known"), F.count("*").alias("m"), F.sum("n").alias("all")).where("lo <> hi")
    shape = written(shape.select("g", "h", F.col("main.root").alias("main"), "longest", "shortest", "known", "m", "all"), "cell-shapes")
    inside = both.join(shape, ["g", "h"])
    # a node outside the main class that can't link to the most similar sizes is compared with nothing
    least = F.greatest(F.col("shortest"), F.ceil(F.col("n") * 3 / 4))
    free = (F.col("root") != F.col("main")) & (7 * F.least(F.col("n") - F.col("rare"), F.col("known")) >= 3 * (F.col("n") + least)) & (F.col("longest") * 4 >= F.col("n") * 3)
    outside = inside.where(free).groupBy("g", "h").agg(F.count("*").alias("u"), F.sum("n").alias("some"), F.min("n").alias("low"), F.max("n").alias("high"))
    blocks = lambda k, tokens, rows, most: F.greatest(F.ceil(k / rows), F.ceil(tokens / most)).cast("int")
    plan = written(shape.join(outside, ["g", "h"]).select("g", "h", "main", "longest", "shortest", "known", "low", "high", blocks(F.col("u"), F.col("some"), BLOCK_ROWS, BLOCK_TOKENS).alias("lefts"), blocks(F.col("m"), F.col("all"), 4 * BLOCK_ROWS, 4 * BLOCK_TOKENS).alias("rights")), "cell-blocks")
    rows = both.join(plan, ["g", "h"])
    slot = lambda seed, k: F.pmod(F.xxhash64(F.col("node"), F.lit(seed)), k).cast("int")
    every = lambda k: F.explode(F.sequence(F.lit(0), F.col(k) - 1))
    left = rows.where(free).select("g", "h", slot(1, F.col("lefts")).alias("i"), every("rights").alias("j"), F.lit(True).alias("is_left"), "node", "root")
    fits = (F.col("n") * 4 >= F.col("low") * 3) & (F.col("n") * 3 <= F.col("high") * 4)
    right = rows.where(fits).select("g", "h", every("lefts").alias("i"), slot(2, F.col("rights")).alias("j"), F.lit(False).alias("is_left"), "node", "root")
    dealt = left.unionByName(right).join(sets.select("node", "tokens"), "node")

    def compare(table: pa.Table) -> pa.Table:
        rows = [(a, r, np.frombuffer(t, U64)) for a, r, t in zip(*(table[c].to_pylist() for c in ("node", "root", "tokens")))]
        side = table["is_left"].to_pylist()
        left, right = ([x for x, s in zip(rows, side) if s == want] for want in (True, False))
        out = spanning_links(left, right) if left and right else []
        return pa.table([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return dealt.groupBy("g", "h", "i", "j").applyInArrow(compare, "a bigint, b bigint")


def classes(sets: DataFrame, index: DataFrame) -> DataFrame | None:
    """(node, root) of all nodes with a link."""
    edges = roots = tried = None
    for turn in range(ROUNDS + 1):
        mine = index.withColumn("root", F.col("node")) if roots is None else index.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
        groups = mine.groupBy("by", "token").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min(F.struct("rare", "node", "n", "root")).alias("rep")).where("lo <> hi").select("by", "token", "rep")
        if turn < ROUNDS:
            # each node is compared with one representative that it meets in both indexes
            apart = mine.join(groups, ["by", "token"]).where((F.col("root") != F.col("rep.root")) & possible(F.col("n"), F.col("rare"), F.col("rep.n"), F.col("rep.rare")))
            near = apart.groupBy(F.col("rep.node").alias("a"), F.col("node").alias("b")).agg(F.min("rep.rare").alias("rare"), F.bit_or(F.col("by") + 1).alias("seen")).where("seen = 3")
            near = near if tried is None else near.join(tried, ["a", "b"], "left_anti")
            pairs = written(near.groupBy("b").agg(F.min(F.struct("rare", "a")).alias("x")).select("x.a", "b"), "pairs")
            tried = pairs if tried is None else tried.unionByName(pairs)
            found = written(verified(pairs, sets), "links")
        else:
            size = None if roots is None else roots.groupBy("root").agg(F.count("*").cast("int").alias("size"))
            found = written(cells(mine, groups, sets, size), "links")
        if found.limit(1).count():
            edges = found if edges is None else edges.unionByName(found)
            roots = components(edges)
    return roots


def similar_classes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id, _did, _rk, stays) per document; one row key of each class stays."""
    spark = docs.sparkSession
    table = node_table(docs, id_col, text_col)
    # names that several sets have; of 10^10 sets about three
    odd = {r.node for r in table.where("n > 0").groupBy("node").agg(F.min("more").alias("lo"), F.max("more").alias("hi")).where("lo <> hi").select("node").collect()}
    if odd:
        table = table.withColumn("node", F.when(F.col("node").isin(sorted(odd)), F.col("more")).otherwise(F.col("node")))
    table = table.drop("more")
    total = table.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    buckets = max(16, 2 * parts(spark), total // BUCKET_TOKENS)
    shared = in_play(docs, text_col, buckets, odd)
    alive = table.where("n > 0").groupBy("node").agg(F.first("n").alias("n"), F.min(F.struct("_did", "_rk")).alias("r")).join(shared, "node").where(F.col("shared") * 16 >= F.col("n")).select(F.col("r._did").alias("_did"), F.col("r._rk").alias("_rk"))
    keyed = docs.select(*row_key(id_col, text_col), F.col(text_col).alias("text"))

    def full(batches):
        for _, texts in text_slices(batches):
            found = [s for s in shingle_sets(texts) if len(s)]
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([node_of(s, odd) for s in found], pa.int64()), pa.array([len(s) for s in found], pa.int64()), pa.array([_blob(s) for s in found], pa.binary())], names=["node", "n", "tokens"])

    once = keyed.join(alive, ["_did", "_rk"], "left_semi").select("text").mapInArrow(full, "node bigint, n bigint, tokens binary")
    sets = written(once.dropDuplicates(["node"]), "sets")
    index = written(prefix_index(sets, buckets), "prefixes")
    roots = classes(sets, index)
    named = table.withColumn("root", F.col("node")) if roots is None else table.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    # of equal ids, the hash of the row decides which one stands for the class; written, so that a join can split a large class
    least = written(named.where("n > 0").groupBy("root").agg(F.count("*").alias("k"), F.min("_id").alias("least"), F.min(F.struct(F.col("_id").isNull().alias("none"), "_id", "_did", "_rk")).alias("rep")).where("k > 1").select("root", "least", F.col("rep._did").alias("rep_did"), F.col("rep._rk").alias("rep_rk")), "classes")
    joined = named.join(least, "root", "left")
    first = F.col("rep_rk").isNull() | (F.col("rep_did") == F.col("_did")) & (F.col("rep_rk") == F.col("_rk"))
    return joined.select(F.col("_id").alias(id_col), F.col("n").alias("n_shingles"), F.when((F.col("n") > 0) & F.col("rep_rk").isNotNull(), F.col("least")).otherwise(F.col("_id")).alias("component_id"), "_did", "_rk", ((F.col("n") == 0) | first).alias("stays"))


def one_per_class(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs``, with columns of any name, with one row of each class, and all rows without words."""
    names = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    own = docs.select(*(F.col(f"`{c}`").alias(x) for c, x in names.items()))
    one, text = names[id_col], names[text_col]
    kept = similar_classes(own, id_col=one, text_col=text).where("stays").groupBy("_did", "_rk").agg(F.max("n_shingles").alias("_n"))
    key, rk = row_key(one, text)
    rows = own.withColumns({"_did": key, "_rk": rk}).join(kept, ["_did", "_rk"])
    # copies of one row are one class too; rows without words are none
    each = rows.withColumn("_n", F.when(F.col("_n") == 0, F.monotonically_increasing_id()).otherwise(-1))
    return each.dropDuplicates(["_did", "_rk", "_n"]).select(*(F.col(x).alias(c) for c, x in names.items()))


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_classes(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).select("doc_id", "n_shingles", "component_id")


SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + least(len(w), 5) - 1], ' ') AS g FROM (SELECT *, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b USING (g) WHERE a.doc_id <> b.doc_id GROUP BY ALL),
e AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 75 * (x.n + y.n - k)),
r AS (SELECT doc_id AS a, doc_id AS b FROM n UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(c.c, d.doc_id) AS component_id FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT a, min(b) AS c FROM r GROUP BY a) c ON c.a = d.doc_id
"""

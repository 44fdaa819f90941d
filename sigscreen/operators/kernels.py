"""Vector kernels over byte buffers, used inside Arrow functions."""

from __future__ import annotations

from collections import deque

import numpy as np

from ..functions.hashing import FilterParams, np_table

SLICE = 256 << 10


def rotl(x: np.ndarray, n: int) -> np.ndarray:
    n %= 32
    return x if not n else (x << np.uint32(n)) | (x >> np.uint32(32 - n))


def roll_hash(data: np.ndarray, w: int, table: np.ndarray) -> np.ndarray:
    """Hash of each window of ``w`` bytes, by doubling: two adjacent windows give the one twice as long."""
    n = len(data) - w + 1
    if n <= 0:
        return np.zeros(0, np.uint32)
    h, have = table[data], 1
    out, done = None, 0
    rest = w
    while rest:
        if rest & have:
            if out is None:
                out = h
            else:
                # windows of `done` bytes followed by windows of `have` bytes
                m = len(out) - have
                out = rotl(out[:m], have) ^ h[done : done + m]
            done += have
            rest -= have
        if rest:
            m = len(h) - have
            h = rotl(h[:m], have) ^ h[have : have + m]
            have *= 2
    return out[:n]


def eight_bytes(data: np.ndarray) -> np.ndarray:
    """Eight bytes from each place on, as one number."""
    return np.ndarray((len(data) - 7,), "<u8", data, strides=(1,))


def test(bits: np.ndarray, pos: np.ndarray) -> np.ndarray:
    return (bits[pos >> 3] >> (pos & 7).astype(np.uint8)) & 1 == 1


class Screen:
    """Probes all windows of a buffer: near bits first, the second hash and the far bits for survivors."""

    def __init__(self, p: FilterParams, near: np.ndarray, far: np.ndarray):
        self.p, self.near, self.far = p, near, far
        self.t1, self.t2 = np_table(1), np_table(2)
        self.windows = self.near_probes = self.far_probes = 0

    def __call__(self, data: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(positions, h1, h2) of hits; ``ends`` are the ends of the files in ``data``."""
        hits = list(self.slices(data, ends))
        if not hits:
            return (np.zeros(0, np.int64),) * 3
        return tuple(np.concatenate(x) for x in zip(*hits))

    def slices(self, data: np.ndarray, ends: np.ndarray):
        """The same, a slice of the data at a time: hits of one slice are held at once, however many windows pass."""
        w = self.p.window
        for at in range(0, len(data), SLICE):
            part = data[at : at + SLICE + w - 1]
            h1 = roll_hash(part, w, self.t1)
            if not len(h1):
                continue
            pos = np.arange(at, at + len(h1))
            # windows must not cross the end of a file
            owner = ends[np.searchsorted(ends, pos, "right")]
            inside = pos + w <= owner
            pos, h1 = pos[inside], h1[inside].astype(np.int64)
            self.windows += len(pos)
            h2 = None
            for j in range(self.p.k):
                if not len(pos):
                    break
                if j == 1:
                    # the second hash is computed for survivors only
                    h2 = np.zeros(len(pos), np.uint32)
                    for i in range(w):
                        h2 ^= rotl(self.t2[data[pos + i]], w - 1 - i)
                    h2 = h2.astype(np.int64) | 1
                near = j < self.p.s
                if near:
                    self.near_probes += len(pos)
                else:
                    self.far_probes += len(pos)
                at_bit = (h1 + j * h2 if j else h1) % (self.p.near_bits if near else self.p.far_bits)
                ok = test(self.near if near else self.far, at_bit)
                pos, h1 = pos[ok], h1[ok]
                h2 = h2[ok] if h2 is not None else None
            if len(pos):
                if h2 is None:
                    h2 = np.zeros(len(pos), np.uint32)
                    for i in range(w):
                        h2 ^= rotl(self.t2[data[pos + i]], w - 1 - i)
                    h2 = h2.astype(np.int64) | 1
                yield pos, h1, h2


class Once:
    """Which windows have not been shown before for the same key, as far as a table remembers. Keys and bytes are
    compared in whole, so a window may come more than once, but none is left out."""

    SLOTS = 1 << 17

    def __init__(self, w: int):
        self.places = sorted({*range(0, w - 7, 8), max(0, w - 8)})
        self.mask = np.uint64((1 << 8 * min(8, w)) - 1)
        self.kept = np.zeros((1 + len(self.places), self.SLOTS), np.uint64)
        self.full, self.last = np.zeros(self.SLOTS, bool), np.zeros(self.SLOTS, np.int64)

    def forget(self) -> None:
        self.full[:] = False

    def __call__(self, eight: np.ndarray, pos: np.ndarray, h1: np.ndarray, key: np.ndarray) -> np.ndarray:
        """Indices into ``pos``. ``eight`` are the eight bytes from each place on, ``h1`` the windows' hashes."""
        x = np.stack([key.astype(np.uint64), *(eight[pos + i] & self.mask for i in self.places)])
        slot = ((h1.astype(np.uint64) ^ x[0] << np.uint64(32)) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.int64) & (self.SLOTS - 1)
        new = np.flatnonzero(~(self.full[slot] & (self.kept[:, slot] == x).all(axis=0)))
        at = slot[new]
        self.last[at] = new
        won = self.last[at] == new  # of windows that fall on one slot, one is kept
        self.kept[:, at[won]] = x[:, new[won]]
        self.full[at] = True
        return new[won | (self.kept[:, at] != x[:, new]).any(axis=0)]


class AhoCorasick:
    """All occurrences of byte strings. The automaton is one dense table over the bytes that the strings have;
    lanes walk strips of the data side by side. A lane begins as many bytes before its strip as the longest string
    has, after which its state depends on nothing earlier."""

    def __init__(self, patterns: list[bytes], strip: int = 2048):
        self.patterns = patterns
        used = sorted(set(b"".join(patterns)))
        self.code = np.zeros(256, np.uint8 if len(used) < 255 else np.uint16)
        self.code[used] = np.arange(1, len(used) + 1)
        self.width = len(used) + 1
        step: list[dict[int, int]] = [{}]
        own: list[list[int]] = [[]]
        for i, p in enumerate(patterns):
            s = 0
            for c in self.code[np.frombuffer(p, np.uint8)].tolist():
                t = step[s].get(c)
                if t is None:
                    t = step[s][c] = len(step)
                    step.append({})
                    own.append([])
                s = t
            if p:
                own[s].append(i)
        self.n_states = len(step)
        table = np.zeros((self.n_states, self.width), np.int32)
        fail = [0] * self.n_states
        todo = deque([0])
        while todo:
            s = todo.popleft()
            if s:
                table[s] = table[fail[s]]
            for c, t in step[s].items():
                fail[t] = int(table[s, c])
                own[t] = own[t] + own[fail[t]]
                table[s, c] = t
                todo.append(t)
        self.out = own
        ends = np.array([bool(x) for x in own])
        # an entry is the next state's row, twice, and whether a string ends there
        entry = np.int32 if self.n_states * self.width * 2 < 2**31 else np.int64
        self.table = (table.astype(entry) * entry(self.width * 2) + ends[table].astype(entry)).ravel()
        self.reach = max(map(len, patterns), default=1) - 1
        self.strip = max(strip, 4 * self.reach)
        self.visited, self.seen = 0, np.zeros(self.n_states, bool)

    def find(self, raw: bytes, track: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """(pattern, offset) of each occurrence; with ``track``, ``seen`` marks the states visited."""
        self.visited += len(raw)
        lanes = -(-len(raw) // self.strip)
        if not lanes or self.n_states == 1:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        code = np.zeros(self.reach + lanes * self.strip, self.code.dtype)
        code[self.reach : self.reach + len(raw)] = self.code[np.frombuffer(raw, np.uint8)]
        chars = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(code, self.reach + self.strip)[:: self.strip].T)
        state, hits = np.zeros(lanes, self.table.dtype), []
        for t in range(len(chars)):
            got = self.table[state + chars[t]]
            flag = got & 1
            state = got >> 1
            if track:
                self.seen[state // self.width] = True
            if t >= self.reach and flag.any():
                lane = np.flatnonzero(flag)
                hits.append((lane * self.strip + (t - self.reach), state[lane].astype(np.int64) // self.width))
        found, where = [], []
        for at, states in hits:
            for i, s in zip(at.tolist(), states.tolist()):
                if i < len(raw):
                    for p in self.out[s]:
                        found.append(p)
                        where.append(i + 1 - len(self.patterns[p]))
        return np.array(found, np.int64), np.array(where, np.int64)

    def scan(self, data: bytes) -> list[tuple[int, int]]:
        return list(zip(*(x.tolist() for x in self.find(data))))


class WuManber:
    """All occurrences of byte strings by a shift table over blocks; strings shorter than two blocks go to an
    automaton. A block with shift 0 leads, by its hash, to the bucket of strings whose compared part ends with
    such a block; their first bytes narrow it, and the bytes decide. Cursors walk strips side by side."""

    BITS = 18

    def __init__(self, patterns: list[bytes], block: int = 3, strip: int = 1024):
        self.patterns, self.block, self.strip = patterns, block, strip
        self.long = [i for i, p in enumerate(patterns) if len(p) >= 2 * block]
        self.short_ids = np.array([i for i, p in enumerate(patterns) if 0 < len(p) < 2 * block], np.int64)
        self.short = AhoCorasick([patterns[i] for i in self.short_ids])
        self.m = m = min((len(patterns[i]) for i in self.long), default=0)
        self.lookups = 0
        if not m:
            return
        heads = np.frombuffer(b"".join(patterns[i][:m] for i in self.long), np.uint8).reshape(-1, m)
        eight = eight_bytes(np.append(heads.ravel(), np.zeros(8, np.uint8)))[: heads.size].reshape(-1, m)
        self.mask = np.uint64((1 << 8 * block) - 1)
        self.shift = np.full(1 << self.BITS, m - block + 1, np.int64)
        for j in range(m - block + 1):
            np.minimum.at(self.shift, self._slot(eight[:, j]), m - block - j)
        self.head = np.uint64((1 << 8 * min(8, m)) - 1)
        slot, first = self._slot(eight[:, m - block]), eight[:, 0] & self.head
        self.order = np.lexsort((first, slot))
        self.first = first[self.order]
        self.bucket = np.searchsorted(slot[self.order], np.arange((1 << self.BITS) + 1))

    def _slot(self, v: np.ndarray) -> np.ndarray:
        return ((v & self.mask) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.BITS)).astype(np.int64)

    def _place(self, slot: np.ndarray, value: np.ndarray, right: bool) -> np.ndarray:
        """Where each value would be put in its bucket, left or right of equal ones."""
        lo, hi = self.bucket[slot], self.bucket[slot + 1]
        while (live := lo < hi).any():
            mid = (lo + hi) >> 1
            there = self.first[np.minimum(mid, len(self.first) - 1)]
            up = live & ((there <= value) if right else (there < value))
            lo, hi = np.where(up, mid + 1, lo), np.where(live & ~up, mid, hi)
        return lo

    def find(self, raw: bytes) -> tuple[np.ndarray, np.ndarray]:
        """(pattern, offset) of each occurrence."""
        found, where = self.short.find(raw) if len(self.short_ids) else (np.zeros(0, np.int64),) * 2
        found = self.short_ids[found] if len(found) else found
        n = len(raw) - self.m + 1
        if not self.m or n <= 0:
            return found, where
        eight = eight_bytes(np.frombuffer(raw + b"\0" * 8, np.uint8))
        at = np.arange(0, n, self.strip)
        stop = np.minimum(at + self.strip, n)
        stops = []
        while len(at):
            step = self.shift[self._slot(eight[at + self.m - self.block])]
            self.lookups += len(at)
            if (hit := at[step == 0]).size:
                stops.append(hit)
            at = at + np.maximum(step, 1)
            live = at < stop
            at, stop = at[live], stop[live]
        if not stops:
            return found, where
        at = np.concatenate(stops)
        slot, value = self._slot(eight[at + self.m - self.block]), eight[at] & self.head
        lo, hi = self._place(slot, value, False), self._place(slot, value, True)
        some = lo < hi
        more = [(self.long[i], p) for p, a, z in zip(at[some].tolist(), lo[some].tolist(), hi[some].tolist()) for i in self.order[a:z].tolist() if raw.startswith(self.patterns[self.long[i]], p)]
        if not more:
            return found, where
        x, y = (np.array(c, np.int64) for c in zip(*more))
        return np.append(found, x), np.append(where, y)

    def scan(self, data: bytes) -> list[tuple[int, int]]:
        return list(zip(*(x.tolist() for x in self.find(data))))

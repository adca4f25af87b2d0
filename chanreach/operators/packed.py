"""Reach sets as packed numbers: the state of a scan, what its tasks hand on, and how that is merged.

A task's state holds, for every node, one sorted array of keys: the number of a target, then the place of its arrival among the
times scanned so far. Places grow as the scan goes on, so a key of a higher place arrives earlier, and what is out of the window
lies below one place. Tasks hand on a row a source and batch, its targets and arrivals four or eight bytes each, so that a pair
is no row of the shuffle; rows of a source are merged by one sort of some hundred thousand entries at a time.

Beyond ``WHOLE`` contacts even packed rows are too many to shuffle. There a task scans the whole log for its shard of targets, so
that its pairs meet no others, keeps what it finds in a compressed temporary file and hands on merged sets. Tasks share the
contacts, which are packed in time order and written once.
"""

from __future__ import annotations

import tempfile
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SUMMARY = "src long, dst long, end_t long"
FRONTIER = "src long, dst long, start_t long, end_t long"
#: Window's number, source, least arrival, then low and high halves of targets and of arrivals past the least; halves that are
#: all 0 are empty.
PACKED = "w int, src long, base long, d0 binary, d1 binary, e0 binary, e1 binary"
_PACKED = pa.schema([("w", pa.int32()), ("src", pa.int64()), ("base", pa.int64()), *((c, pa.binary()) for c in ("d0", "d1", "e0", "e1"))])
_LOW = (1 << 32) - 1
ENTRIES = 300_000
#: Entries of a packed row, at most: Spark gives tasks ten thousand rows at a time.
PIECE = 512
#: Rows of a batch that leaves a task.
SLICE = 100_000
#: Contacts whose pairs meet in one partition of the merge, about: it sorts their packed rows in memory.
CONTACTS = 30_000
MOST_PARTS = 16_384
#: Logs of more than the first and at most the second number of contacts are scanned whole, by shards of targets.
WHOLE = (1_000_000, 64_000_000)
#: Shards a core, at most, where pairs of several windows are held: what tasks hold at one time is a part of all. With one window
#: a shard a core costs least, as every shard walks all contacts.
SHARDS = 2
#: Contacts of a packed row.
CHUNK = 50_000
#: Entries that are coded, sorted and compressed together; and groups of sources that are merged one after the other.
HELD, GROUPS = 1_000_000, 256
#: Bytes that a task holds in memory, not in its temporary file.
IN_MEMORY = 48 << 20


class SetScan:
    """State of one task. Times fall from step to step: a scan from first to last contact gives them negated, with ends swapped."""

    def __init__(self, omega: int, most: int = 8 * ENTRIES):
        self.omega, self.limit, self.least = omega, most, most
        self.live: dict[int, np.ndarray] = {}
        self.number: dict[int, int] = {}
        self.names, self.times = array("q"), array("q")
        self.dead = self.held = 0

    def code(self, node: int) -> int:
        c = self.number.get(node)
        if c is None:
            c = self.number[node] = len(self.names)
            self.names.append(node)
        return c

    def place(self, t: int) -> int:
        if not self.times or self.times[-1] != t:
            self.times.append(t)
        return len(self.times) - 1

    def load(self, rows: array, targets: array, times: array) -> None:
        """What is known before the first contact, in the order of the scan."""
        if rows:
            r = np.fromiter(map(self.code, rows), np.int64, len(rows))
            key = np.fromiter((self.code(z) << 32 | self.place(t) for z, t in zip(targets, times)), np.int64, len(rows))
            order = np.lexsort((key, r))
            r, key = r[order], key[order]
            last = np.append((r[1:] != r[:-1]) | (key[1:] >> 32 != key[:-1] >> 32), True)
            r, key = r[last], key[last]
            cuts = np.flatnonzero(r[1:] != r[:-1]) + 1
            for u, keys in zip(r[np.concatenate([[0], cuts])].tolist(), np.split(key, cuts)):
                self.live[u] = keys
            self.held += len(key)

    def step(self, t: int, contacts: list[tuple[int, int, bool]]) -> Iterator[tuple[int, np.ndarray]]:
        """All contacts (row, from, from is a target here) of one time; what improves, as (row's number, keys)."""
        place, latest = self.place(t), t + self.omega
        while self.times[self.dead] >= latest:
            self.dead += 1
        # equal times do not chain: what every contact imports is read before any is applied
        found = [(self.code(u), self._imported(self.code(v), place, own)) for u, v, own in contacts]
        for u, new in found:
            if new is None:
                continue
            old = self._living(u)
            if old is None:
                self.live[u] = new
                self.held += len(new)
                yield u, new
                continue
            m = np.concatenate([old, new])
            m.sort()
            m = m[np.append(m[1:] >> 32 != m[:-1] >> 32, True)]
            self.live[u] = m
            self.held += len(m) - len(old)
            better = m[old[np.minimum(np.searchsorted(old, m), len(old) - 1)] != m]
            if len(better):
                yield u, better
        if self.held > self.limit:
            self._sweep()

    def _living(self, v: int) -> np.ndarray | None:
        keys = self.live.get(v)
        if keys is None:
            return None
        good = keys[keys & _LOW >= self.dead]
        if len(good) < len(keys):
            self.held -= len(keys) - len(good)
            if not len(good):
                del self.live[v]
                return None
            self.live[v] = good
        return good

    def _imported(self, v: int, place: int, own: bool) -> np.ndarray | None:
        keys = self._living(v)
        if not own:
            return keys
        mine = v << 32 | place
        if keys is None:
            return np.array([mine], dtype=np.int64)
        at = int(keys.searchsorted(v << 32))
        if at < len(keys) and int(keys[at]) >> 32 == v:
            out = keys.copy()
            out[at] = mine
            return out
        out = np.empty(len(keys) + 1, dtype=np.int64)
        out[:at], out[at], out[at + 1 :] = keys[:at], mine, keys[at:]
        return out

    def _sweep(self) -> None:
        """Forgets what no further contact can use."""
        for v in list(self.live):
            self._living(v)
        self.limit = max(self.least, 2 * self.held)


def scan_batches(omegas: list[int], strict: bool, *, forward: bool = False, ends: bool = True, frontier: bool = False, most: int = ENTRIES) -> Callable:
    """Contacts (task, slab_lo, slab_hi, src, dst, t, own, leaf) in the order of the scan to packed rows of every window, or to
    rows of a frontier. ``leaf`` rows are known pairs: they come before all contacts and lead nowhere further."""
    widest = max(omegas)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scan, task, lo, hi, now, held = None, None, 0, 0, None, 0
        pending: list[tuple[int, int, bool]] = []
        known = (array("q"), array("q"), array("q"))
        out: list[tuple[int, int, np.ndarray]] = []

        def flush() -> None:
            nonlocal pending, held
            if known[0]:
                scan.load(*known)
                for x in known:
                    del x[:]
            if pending:
                for u, keys in scan.step(now, pending):
                    if forward or lo <= now < hi:
                        out.append((u, len(scan.times) - 1, keys))
                        held += len(keys)
                pending = []

        def handed() -> Iterator[pa.RecordBatch]:
            nonlocal held
            if not out:
                return
            names, times = np.array(scan.names, dtype=np.int64), np.array(scan.times, dtype=np.int64)
            size = [len(keys) for _, _, keys in out]
            keys = np.concatenate([keys for _, _, keys in out])
            row, at = np.repeat([u for u, _, _ in out], size), np.repeat(times[[p for _, p, _ in out]], size)
            out.clear()
            held = 0
            arrival = times[keys & _LOW]
            if frontier:
                yield from sliced(FRONTIER, names[row], names[keys >> 32], at, arrival)
                return
            for k, w in enumerate(omegas):
                some = slice(None) if w == widest else arrival - at < w
                if forward:
                    yield from pack(k, keys[some] >> 32, names, names[row[some]], -at[some], ends)
                else:
                    yield from pack(k, row[some], names, names[keys[some] >> 32], arrival[some], ends)

        for batch in batches:
            columns = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("task", "slab_lo", "slab_hi", "src", "dst", "t", "own", "leaf")]
            if forward:
                columns[3], columns[4], columns[6] = columns[4], columns[3], columns[6] & (columns[1] <= columns[5]) & (columns[5] < columns[2])
                columns[5] = -columns[5]
            for tk, a, b, u, v, t, own, leaf in zip(*(c.tolist() for c in columns)):
                if tk != task:
                    flush()
                    yield from handed()
                    scan, task, lo, hi, now = SetScan(widest), tk, a, b, None
                if leaf:
                    if own:
                        known[0].append(u)
                        known[1].append(v)
                        known[2].append(t)
                    continue
                if t != now or not strict:
                    flush()
                    now = t
                    if held > most:
                        yield from handed()
                pending.append((u, v, own))
        if scan is not None:
            flush()
            yield from handed()

    return run


def least(group: np.ndarray, dst: np.ndarray, end: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    """A row for each (group, dst), in that order, with its least end."""
    low = int(dst.min())
    if int(dst.max()) - low <= _LOW and int(group.max()) < 1 << 31:
        key = group << 32 | dst - low
        order = np.argsort(key, kind="stable")
        key = key[order]
        first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    else:
        order = np.lexsort((dst, group))
        g, d = group[order], dst[order]
        first = np.flatnonzero(np.append(True, (g[1:] != g[:-1]) | (d[1:] != d[:-1])))
    kept = order[first]
    return group[kept], dst[kept], None if end is None else np.minimum.reduceat(end[order], first)


def _halves(x: np.ndarray, starts: np.ndarray) -> tuple[pa.Array, pa.Array]:
    def blob(half: np.ndarray) -> pa.Array:
        offsets = np.append(starts, len(half)).astype(np.int32) * 4 if len(half) else np.zeros(len(starts) + 1, dtype=np.int32)
        return pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(half))])

    high = x >> 32
    return blob((x & _LOW).astype(np.uint32)), blob(high.astype(np.int32) if high.any() else np.zeros(0, dtype=np.int32))


def _pieces(starts: np.ndarray, n: int) -> np.ndarray:
    """First entries of pieces of at most PIECE, none over the start of another group."""
    inside = np.arange(n) - np.repeat(starts, np.diff(np.append(starts, n)))
    return np.flatnonzero(inside % PIECE == 0)


def _parts(batch: pa.RecordBatch, most: int) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of some ``most`` entries."""
    entries = int(_numbers(batch.column("d0"), np.uint32)[0].sum())
    rows = max(1, batch.num_rows * most // max(1, entries))
    for i in range(0, batch.num_rows, rows):
        yield batch.slice(i, rows)


def pack(window: int, group: np.ndarray, names: np.ndarray, dst: np.ndarray, end: np.ndarray, ends: bool = True) -> Iterator[pa.RecordBatch]:
    if not len(dst):
        return
    group, dst, end = least(group, dst, end if ends else None)
    starts = _pieces(np.flatnonzero(np.append(True, group[1:] != group[:-1])), len(dst))
    n, base = len(starts), int(end.min()) if ends else 0
    none = pa.array([b""] * n, pa.binary())
    arrivals = _halves(end - base, starts) if ends else (none, none)
    yield pa.record_batch([pa.array(np.full(n, window, dtype=np.int32)), pa.array(names[group[starts]]), pa.array(np.full(n, base)), *_halves(dst, starts), *arrivals], schema=_PACKED)


def pack_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of a summary, packed."""
    held: list[pa.RecordBatch] = []

    def out() -> Iterator[pa.RecordBatch]:
        if held:
            src, dst, end = (np.concatenate([b.column(c).to_numpy() for b in held]) for c in ("src", "dst", "end_t"))
            held.clear()
            names, group = np.unique(src, return_inverse=True)
            yield from pack(0, group, names, dst, end)

    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) > ENTRIES:
            yield from out()
    yield from out()


def _numbers(column: pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """(entries a row, all entries) of a column of four-byte numbers."""
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int32)[column.offset : column.offset + len(column) + 1]
    found = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]].view(kind) if data is not None and at[-1] > at[0] else np.zeros(0, dtype=kind)
    return np.diff(at) // 4, found


def _whole(batch: pa.RecordBatch, low: str, high: str) -> tuple[np.ndarray, np.ndarray]:
    size, x = _numbers(batch.column(low), np.uint32)
    x = x.astype(np.int64)
    above, y = _numbers(batch.column(high), np.int32)
    if len(y):
        x[np.repeat(above > 0, size)] += y.astype(np.int64) << 32
    return size, x


def merged(finish: Callable, ends: bool = True, most: int = ENTRIES) -> Callable:
    """Packed rows in order of (w, src) to what ``finish(w, src, starts, dst, end)`` makes of whole sources: of each its window, name
    and first entry. A source's entries come together, so a task holds some ``most`` of them, or one source's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        total, limit = 0, most

        def whole(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, total, limit
            w, src, size, dst = (np.concatenate([h[i] for h in held]) for i in range(4))
            end = np.concatenate([h[4] for h in held]) if ends else None
            new = np.append(True, (w[1:] != w[:-1]) | (src[1:] != src[:-1]))
            first = np.flatnonzero(new)
            group, dst, end = least(np.repeat(np.cumsum(new) - 1, size), dst, end)
            starts = np.searchsorted(group, np.arange(len(first)))
            w, src = w[first], src[first]
            held, total = [], 0
            if not last:
                cut = int(starts[-1])
                held = [(w[-1:], src[-1:], np.array([len(dst) - cut]), dst[cut:], end[cut:] if ends else None)]
                total = len(dst) - cut
                w, src, starts, dst, end = w[:-1], src[:-1], starts[:-1], dst[:cut], end[:cut] if ends else None
            limit = max(most, 2 * total)
            if len(src):
                yield from finish(w, src, starts, dst, end)

        for batch in (part for whole_batch in batches for part in _parts(whole_batch, most)):
            size, dst = _whole(batch, "d0", "d1")
            end = _whole(batch, "e0", "e1")[1] + np.repeat(batch.column("base").to_numpy(), size) if ends else None
            held.append((batch.column("w").to_numpy(), batch.column("src").to_numpy(), size, dst, end))
            total += len(dst)
            if total > limit:
                yield from whole(False)
        if held:
            yield from whole(True)

    return run


# --- whole logs ---


def _planes(x: np.ndarray) -> bytes:
    """Compressed numbers: first bytes of all of them, then second bytes, and so on."""
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize).T), codec="zstd", asbytes=True)


def _unplaned(blob: bytes, n: int, kind: type) -> np.ndarray:
    size = np.dtype(kind).itemsize
    raw = np.frombuffer(pa.decompress(blob, n * size, codec="zstd", asbytes=True), dtype=np.uint8)
    return np.ascontiguousarray(raw.reshape(size, n).T).view(kind).ravel()


class Held:
    """Pairs of one task, compressed, by window and by group of sources, in memory and then in a temporary file of its machine
    that goes with the task."""

    def __init__(self, ends: bool, groups: int = GROUPS, most: int = 32 * HELD):
        self.ends, self.groups, self.most = ends, groups, most
        self.file = tempfile.SpooledTemporaryFile(max_size=IN_MEMORY)
        self.blocks: dict[tuple[int, int], list[tuple]] = {}
        self.entries = 0

    def _put(self, blob: bytes) -> tuple[int, int]:
        at = self.file.tell()
        self.file.write(blob)
        return at, len(blob)

    def _get(self, at: int, size: int) -> bytes:
        self.file.seek(at)
        return self.file.read(size)

    def add(self, window: int, src: np.ndarray, dst: np.ndarray, end: np.ndarray | None) -> None:
        """Pairs in any order; a pair may come again."""
        if not len(src):
            return
        group = src % self.groups
        order = np.lexsort((dst, src, group))
        group, src, dst, end = group[order], src[order], dst[order], end[order] if self.ends else None
        cuts = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
        for a, b in zip(cuts.tolist(), [*cuts[1:].tolist(), len(group)]):
            self._block(window, int(group[a]), src[a:b], dst[a:b], end[a:b] if self.ends else None)

    def _block(self, window: int, group: int, src: np.ndarray, dst: np.ndarray, end: np.ndarray | None) -> None:
        """Rows in order of src and dst, whose differences are small; arrivals past the least."""
        base = (int(src[0]), int(dst[0]), int(end.min()) if self.ends else 0)
        columns = [np.diff(src, prepend=src[:1]), np.diff(dst, prepend=dst[:1])] + ([end - base[2]] if self.ends else [])
        self.blocks.setdefault((window, group), []).append((len(src), base, [self._put(_planes(c)) for c in columns]))
        self.entries += len(src)

    def _merged(self, key: tuple[int, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
        found = []
        for n, base, columns in self.blocks[key]:
            src, dst, *end = (_unplaned(self._get(*c), n, np.int64) for c in columns)
            found.append((np.cumsum(src) + base[0], np.cumsum(dst) + base[1], end[0] + base[2] if end else None))
        src, dst = (np.concatenate([f[i] for f in found]) for i in (0, 1))
        names, group = np.unique(src, return_inverse=True)
        group, dst, end = least(group, dst, np.concatenate([f[2] for f in found]) if self.ends else None)
        return names[group], dst, end

    def compact(self) -> None:
        """Of pairs that came again the earliest arrival stays."""
        if self.entries <= self.most:
            return
        new = Held(self.ends, self.groups)
        for window, group in self.blocks:
            new._block(window, group, *self._merged((window, group)))
        self.file.close()
        self.file, self.blocks, self.entries = new.file, new.blocks, new.entries
        self.most = max(self.most, 2 * self.entries)

    def finished(self, finish: Callable, times: np.ndarray) -> Iterator[pa.RecordBatch]:
        """What ``finish(w, src, starts, dst, end)`` makes of whole sources; then nothing is held. Ends are minus places of ``times``."""
        for key in sorted(self.blocks):
            src, dst, end = self._merged(key)
            starts = np.flatnonzero(np.append(True, src[1:] != src[:-1]))
            yield from finish(np.full(len(starts), key[0], dtype=np.int32), src[starts], starts, dst, times[-end] if self.ends else None)
        self.file.close()


class LevelScan:
    """As ``SetScan`` for strict or ranked contacts that come sorted by levels: contacts of a level neither read nor write what
    another of them writes, so a level is a few array operations however few pairs each contact brings."""

    def __init__(self, omega: int, most: int = 8 * ENTRIES):
        self.omega, self.limit, self.least = omega, most, most
        self.live: dict[int, np.ndarray] = {}
        self.number: dict[int, int] = {}
        self.names, self.times = array("q"), np.zeros(0, dtype=np.int64)
        self.held = 0

    def _codes(self, nodes: np.ndarray) -> np.ndarray:
        distinct, at = np.unique(nodes, return_inverse=True)
        codes = np.empty(len(distinct), dtype=np.int64)
        for i, x in enumerate(distinct.tolist()):
            c = self.number.get(x)
            if c is None:
                c = self.number[x] = len(self.names)
                self.names.append(x)
            codes[i] = c
        return codes[at]

    def scan(self, u: np.ndarray, v: np.ndarray, t: np.ndarray, own: np.ndarray, levels: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Contacts (row, from, time, from is a target here) and the sizes of their levels, all earlier than those before; what
        improves, as (row's number, place of the start, keys)."""
        both = self._codes(np.concatenate([u, v]))
        u, v = both[: len(u)], both[len(u) :]
        distinct = np.unique(t)
        place = len(self.times) + len(distinct) - 1 - np.searchsorted(distinct, t)
        self.times = np.concatenate([self.times, distinct[::-1]])
        dead = np.searchsorted(-self.times, -(t + self.omega), side="right")
        mine = v << 32 | place
        starts = np.cumsum(levels) - levels
        rows, sources = u.tolist(), v.tolist()
        for a, b in zip(starts.tolist(), (starts + levels).tolist()):
            found = self._level(a, b, rows, sources, u, place, dead, mine, own)
            if found is not None:
                yield found
        if self.held > self.limit:
            self._sweep(int(dead.max()))

    def _level(self, a: int, b: int, rows: list, sources: list, u, place, dead, mine, own) -> tuple | None:
        live = self.live
        found = list(map(live.get, sources[a:b]))
        hits = [i for i, keys in enumerate(found) if keys is not None]
        direct = np.flatnonzero(own[a:b])
        if not hits and not len(direct):
            return None
        blocks = [found[i] for i in hits]
        by = np.concatenate([np.repeat(np.array(hits, dtype=np.int64), list(map(len, blocks))), direct])
        keys = np.concatenate([*blocks, mine[a:b][direct]])
        fresh = len(keys)
        at = {rows[a + i]: i for i in (*hits, *direct.tolist())}
        old = [(i, x, live[x]) for x, i in at.items() if x in live]
        if old:
            keys = np.concatenate([keys, *(x for _, _, x in old)])
            size = [len(x) for _, _, x in old]
            by = np.concatenate([by, np.repeat(np.array([i for i, _, _ in old], dtype=np.int64), size)])
            self.held -= sum(size)
            for _, x, _ in old:
                del live[x]
        good = np.flatnonzero(keys & _LOW >= dead[a:b][by])
        if not len(good):
            return None
        k, r = keys[good], u[a:b][by[good]]
        order = np.lexsort((k, r))
        k, r = k[order], r[order]
        last = np.flatnonzero(np.append((r[1:] != r[:-1]) | (k[1:] >> 32 != k[:-1] >> 32), True))
        order, k, r = good[order[last]], k[last], r[last]
        cuts = np.flatnonzero(np.append(True, r[1:] != r[:-1]))
        for x, i, j in zip(r[cuts].tolist(), cuts.tolist(), [*cuts[1:].tolist(), len(r)]):
            live[x] = k[i:j].copy()
        self.held += len(k)
        better = np.flatnonzero(order < fresh)
        return r[better], place[a:b][by[order[better]]], k[better]

    def _sweep(self, dead: int) -> None:
        """Forgets what no further contact can use."""
        self.held = 0
        for x in list(self.live):
            keys = self.live[x]
            good = keys[keys & _LOW >= dead]
            if len(good):
                self.live[x] = good
                self.held += len(good)
            else:
                del self.live[x]
        self.limit = max(self.least, 2 * self.held)


def leveled(u: list[int], v: list[int], t: list[int], strict: bool) -> np.ndarray:
    """Level of each contact, given last first: above those that wrote what it reads or writes, not below those that read what it
    writes. Contacts of one time that do not chain share a level; a level's contacts read before they write."""
    wrote: dict[int, int] = {}
    read: dict[int, int] = {}
    out, i, n = [], 0, len(u)
    while i < n:
        j = i + 1
        while strict and j < n and t[j] == t[i]:
            j += 1
        level = max(max(wrote.get(v[x], -1) + 1, wrote.get(u[x], -1) + 1, read.get(u[x], 0)) for x in range(i, j)) if j > i + 1 else max(wrote.get(v[i], -1) + 1, wrote.get(u[i], -1) + 1, read.get(u[i], 0))
        for x in range(i, j):
            wrote[u[x]] = level
            if read.get(v[x], -1) < level:
                read[v[x]] = level
            out.append(level)
        i = j
    return np.array(out, dtype=np.int64)


CHUNKS = "first_t long, first_i long, n int, levels int, src binary, dst binary, t binary, sizes binary"


def chunks(contacts: DataFrame, strict: bool) -> DataFrame:
    """Contacts (src, dst, t, iid), some CHUNK to a row, sorted by levels inside and last first from row to row, in one partition
    that every task reads. Rows are in any order, and ``first_t`` and ``first_i`` say which."""
    ordered = contacts.select("src", "dst", "t", (-F.col("t")).alias("at"), (-F.col("iid").cast("long")).alias("place"))
    parts, keys = int(contacts.sparkSession.conf.get("spark.sql.shuffle.partitions")), ["at"] if strict else ["at", "place"]
    ordered = ordered.repartitionByRange(parts, *keys).sortWithinPartitions("at", "place")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []

        def out(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held
            columns = [np.concatenate([h[i] for h in held]) for i in range(5)]
            t = columns[2]
            n = len(t)
            if not last and strict:  # the last time may go on
                n = int(np.searchsorted(-t, -t[-1]))
            held = [tuple(c[n:] for c in columns)] if n < len(t) else []
            if not n:
                return
            src, dst, t, at, place = (c[:n] for c in columns)
            level = leveled(src.tolist(), dst.tolist(), t.tolist(), strict)
            order = np.argsort(level, kind="stable")
            sizes = np.bincount(level)
            blobs = [pa.array([_planes(x)], pa.binary()) for x in (src[order], dst[order], t[order], sizes)]
            yield pa.record_batch([pa.array(at[:1]), pa.array(place[:1]), pa.array([n], pa.int32()), pa.array([len(sizes)], pa.int32()), *blobs], names=[c.split()[0] for c in CHUNKS.split(", ")])

        for batch in batches:
            if batch.num_rows:
                held.append(tuple(batch.column(c).to_numpy() for c in ("src", "dst", "t", "at", "place")))
            if sum(len(h[0]) for h in held) >= CHUNK:
                yield from out(False)
        if held:
            yield from out(True)

    return ordered.mapInArrow(run, CHUNKS).repartition(1)


def scan_whole(omegas: list[int], shards: int, finish: Callable, *, ends: bool = True, groups: int = GROUPS, most: int = HELD) -> Callable:
    """Rows of ``chunks`` with a ``shard`` to what ``finish`` makes of the sets of that shard's targets."""
    widest = max(omegas)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, index = None, []
        scan, held, out = LevelScan(widest), Held(ends, groups), []

        def hand() -> None:
            if not out:
                return
            row, place, keys = (np.concatenate([x[i] for x in out]) for i in range(3))
            out.clear()
            names, end = np.array(scan.names, dtype=np.int64), keys & _LOW
            for k, w in enumerate(omegas):
                some = slice(None) if w == widest else scan.times[end] - scan.times[place] < w
                held.add(k, names[row[some]], names[keys[some] >> 32], -end[some])  # a later place is an earlier arrival
            held.compact()

        with tempfile.SpooledTemporaryFile(max_size=IN_MEMORY) as file:
            for batch in batches:
                for i in range(batch.num_rows):
                    shard, at, place, n, levels, *blobs = (c[i].as_py() for c in batch.columns)
                    index.append((at, place, n, levels, file.tell(), [len(b) for b in blobs]))
                    file.writelines(blobs)
            for _, _, n, levels, start, sizes in sorted(index):
                file.seek(start)
                src, dst, t, runs = (_unplaned(file.read(size), m, np.int64) for size, m in zip(sizes, (n, n, n, levels)))
                found = 0
                for part in scan.scan(src, dst, t, _shard(dst, shards) == shard, runs):
                    out.append(part)
                    found += len(part[0])
                    if found > most:
                        hand()
                        found = 0
                hand()
        scan.live.clear()
        yield from held.finished(finish, scan.times)

    return run


def _shard(node: np.ndarray, shards: int) -> np.ndarray:
    mixed = node.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (mixed >> np.uint64(40)).astype(np.int64) % shards


def scanned_whole(packed: DataFrame, contacts: DataFrame, omegas: list[int], strict: bool) -> DataFrame:
    """Packed rows that, when they are merged, are found by scans of the whole log."""
    packed._whole = (contacts, omegas, strict)
    return packed


def _by_shard(whole: tuple, finish: Callable, schema: str, ends: bool) -> DataFrame:
    contacts, omegas, strict = whole
    spark = contacts.sparkSession
    shards = min(SHARDS, len(omegas)) * spark.sparkContext.defaultParallelism
    # pairs of partitions: each shard's task reads the one partition of chunks
    each = spark.range(0, shards, 1, shards).select(F.col("id").alias("shard"))
    tasks = each.join(chunks(contacts, strict).hint("shuffle_replicate_nl"))
    return tasks.mapInArrow(scan_whole(omegas, shards, finish, ends=ends), schema)


def sliced(schema: str, *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    names = [c.split()[0] for c in schema.split(", ")]
    for i in range(0, len(columns[0]), SLICE):
        yield pa.record_batch([pa.array(c[i : i + SLICE]) for c in columns], names=names)


def found_in(packed: DataFrame, contacts: int) -> DataFrame:
    """Packed rows with the number of contacts that they come from; the merge takes partitions by it."""
    packed._contacts = contacts
    return packed


def together(a: DataFrame, b: DataFrame) -> DataFrame:
    return found_in(a.unionByName(b), sum(getattr(x, "_contacts", 0) for x in (a, b)))


def by_source(packed: DataFrame, finish: Callable, schema: str, ends: bool = True) -> DataFrame:
    """Rows that ``finish`` makes of merged sets. Of a log that is scanned whole, a source comes once for each shard of targets."""
    if getattr(packed, "_whole", None):
        return _by_shard(packed._whole, finish, schema, ends)
    spark = packed.sparkSession
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism if spark.sparkContext.defaultParallelism > 4 else 0)
    parts = max(parts, min(MOST_PARTS, -(-getattr(packed, "_contacts", 0) // CONTACTS)))
    dealt = packed.repartition(parts, "w", "src").sortWithinPartitions("w", "src")
    return dealt.mapInArrow(merged(finish, ends), schema)


def _sizes(starts: np.ndarray, dst: np.ndarray) -> np.ndarray:
    return np.diff(np.append(starts, len(dst)))


def summary(packed: DataFrame) -> DataFrame:
    """src, dst, end_t: lowest arrival per pair."""
    return by_source(packed, lambda w, src, starts, dst, end: sliced(SUMMARY, np.repeat(src, _sizes(starts, dst)), dst, end), SUMMARY)


def summaries(packed: DataFrame, omegas: list[int]) -> DataFrame:
    schema, of = f"omega long, {SUMMARY}", np.array(omegas, dtype=np.int64)

    def finish(w, src, starts, dst, end):
        size = _sizes(starts, dst)
        return sliced(schema, np.repeat(of[w], size), np.repeat(src, size), dst, end)

    return by_source(packed, finish, schema)


def sizes(packed: DataFrame) -> DataFrame:
    """src, reach of sources that reach anyone."""
    schema = "src long, reach long"
    found = by_source(packed, lambda w, src, starts, dst, end: sliced(schema, src, _sizes(starts, dst)), schema, ends=False)
    return found.groupBy("src").agg(F.sum("reach").alias("reach")) if getattr(packed, "_whole", None) else found


def arrived(packed: DataFrame, cuts: list[int]) -> DataFrame:
    """place, pairs: of each cut how many pairs arrive by then; to be added up."""
    schema = "place int, pairs long"

    def finish(w, src, starts, dst, end):
        return sliced(schema, np.arange(len(cuts), dtype=np.int32), np.array([np.count_nonzero(end <= c) for c in cuts], dtype=np.int64))

    return by_source(packed, finish, schema)


SETS = "src long, reach long, lo long, hi long, d0 binary, d1 binary"


def sets(packed: DataFrame) -> DataFrame:
    """src, reach, lo, hi, d0, d1: sets in pieces, of each its size, its least and its largest target, and the differences of
    targets in order, of which storage takes some bits each. Pieces of a set do not overlap."""
    names = [c.split()[0] for c in SETS.split(", ")]

    def finish(w, src, starts, dst, end):
        first = _pieces(starts, len(dst))
        of, last = np.searchsorted(starts, first, side="right") - 1, np.append(first[1:], len(dst)) - 1
        step = np.diff(dst, prepend=dst[:1])
        step[first] = 0
        for i in range(0, len(first), SLICE):
            some, until = slice(i, i + SLICE), int(last[min(i + SLICE, len(first)) - 1]) + 1
            columns = [pa.array(x[some]) for x in (src[of], _sizes(first, dst), dst[first], dst[last])]
            yield pa.record_batch([*columns, *_halves(step[first[i] : until], first[some] - first[i])], names=names)

    return by_source(packed, finish, SETS, ends=False)


def _targets(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """(sizes of the pieces, their targets)."""
    size, step = _whole(batch, "d0", "d1")
    total = np.cumsum(step)
    starts = np.cumsum(size) - size
    return size, total + np.repeat(batch.column("lo").to_numpy() - total[starts], size) if len(step) else step


def scan_of(summary: DataFrame, scan: DataFrame) -> DataFrame:
    """A summary with the packed rows that it is merged from: who needs sets only, takes them from there."""
    summary._scan = scan
    return summary


def sets_of(reach: DataFrame) -> DataFrame:
    """As ``sets``, of rows (src, dst)."""
    if getattr(reach, "_scan", None) is not None:
        return sets(reach._scan)
    rows = reach.selectExpr("cast(src as long) src", "cast(dst as long) dst", "0L as end_t")
    return sets(rows.mapInArrow(pack_rows, PACKED))


def members(batch: pa.RecordBatch, covered: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, target) of the sets' targets that are not among ``covered``, in order."""
    size, dst = _targets(batch)
    row = np.repeat(np.arange(batch.num_rows), size)
    if not len(covered):
        return row, dst
    if int(covered[-1]) - int(covered[0]) < 1 << 26:  # marks in place of a search
        marks = np.zeros(int(covered[-1] - covered[0]) + 2, dtype=bool)
        marks[covered - covered[0]] = True
        inside = (dst >= covered[0]) & (dst <= covered[-1])
        free = ~(inside & marks[np.where(inside, dst - covered[0], 0)])
    else:
        free = covered[np.minimum(np.searchsorted(covered, dst), len(covered) - 1)] != dst
    return row[free], dst[free]


def gains(of: DataFrame, covered: np.ndarray) -> DataFrame:
    """src, reach, gain: what sets add to ``covered``, where they add anything."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in _parts(whole, ENTRIES)):
            gain = np.bincount(members(batch, covered)[0], minlength=batch.num_rows)
            yield pa.record_batch([batch.column("src"), batch.column("reach"), pa.array(gain)], names=["src", "reach", "gain"])

    found = of.mapInArrow(run, "src long, reach long, gain long").groupBy("src").agg(F.sum("reach").alias("reach"), F.sum("gain").alias("gain"))
    return found.where("gain > 0")


def reaches(of: DataFrame) -> DataFrame:
    """src, reach of sets in pieces."""
    return of.groupBy("src").agg(F.sum("reach").alias("reach"))


def open_codes(of: DataFrame, covered: np.ndarray, lo: int, wide: bool) -> pa.Table:
    """src, codes: targets that are not among ``covered``, less ``lo``; at the driver."""
    kind = np.int64 if wide else np.int32

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in _parts(whole, ENTRIES)):
            row, dst = members(batch, covered)
            offsets = np.searchsorted(row, np.arange(batch.num_rows + 1)).astype(np.int32)
            yield pa.record_batch([batch.column("src"), pa.ListArray.from_arrays(pa.array(offsets), pa.array((dst - lo).astype(kind)))], names=["src", "codes"])

    pieces = of.mapInArrow(run, f"src long, codes array<{'long' if wide else 'int'}>")
    return pieces.groupBy("src").agg(F.flatten(F.collect_list("codes")).alias("codes")).toArrow()


def union(of: DataFrame) -> np.ndarray:
    """All targets of a few sets, in order; at the driver."""
    parts = [_targets(b)[1] for b in of.select("lo", "d0", "d1").toArrow().to_batches()]
    return np.unique(np.concatenate(parts)) if parts else np.zeros(0, dtype=np.int64)

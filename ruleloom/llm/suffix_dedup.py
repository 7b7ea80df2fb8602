"""Exact removal of repeated passages: suffixes at sampled anchors, ordered by deep-shallow sorting.

Every 100-byte window has one anchor, its 32-byte substring of least hash (leftmost on ties). Equal windows have equal
anchors at equal places, so a window repeats an earlier one only among the occurrences of its anchor. An occurrence
stands for a run of windows; occurrences whose runs read alike are one class, found in each batch before anything is
shuffled (and confirmed on their bytes there), then across tasks by the anchor's hash, the run's place and a second hash
of the whole run, 128 bits of two independent functions; all but the earliest occurrence of a class repeat it. What
remains is an anchor's distinct contexts.

These are dealt out by ranges of symbols: windows that start j0 to j1 bytes before the anchor share j0 bytes before it
and 100 - j1 from it on, so contexts meet by those bytes, for each band of j on its own; anchors with very many contexts
take narrower bands, which fix more of the window. In a group the suffixes from the anchor on are sorted: multikey
quicksort by eight-byte symbols to a shallow depth, then blind tries for groups with longer common prefixes. With the
order and its common prefix lengths, and with classes of equal left contexts, the windows that equal an earlier one fall
out for all contexts at once. A group beyond AT_ONCE is sorted in portions that carry along the contexts which brought a
window of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import TEXT_ROWS, Table, ranked, text_or_empty
from .shingles import BYTE_CODES, Rolling, mix, powers, text_buffers

#: Window and anchor lengths in bytes; positions handled at once; suffix depth of the quicksort.
WINDOW, ANCHOR = 100, 32
CHUNK = 1 << 18
PORTION = 8 << 20
SHALLOW = 48
POSITION_BITS = 20
#: The hash of runs, independent of the one that chooses anchors.
RUNS = Rolling(41)


def anchors_of(data: np.ndarray, offsets: np.ndarray, window: int, anchor: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(text index, anchor position, first and last window start, anchor hash, run digest) of a batch's windows.

    Positions are offsets in the text. Runs come in order of text and position. Texts are taken together up to CHUNK
    bytes; longer ones are cut into overlapping chunks, so memory does not follow a text's length.
    """
    i, n = 0, len(offsets) - 1
    while i < n:
        j = i + 1
        while j < n and offsets[j + 1] - offsets[i] <= CHUNK:
            j += 1
        lo, hi = int(offsets[i]), int(offsets[j])
        if j == i + 1 and hi - lo > CHUNK:
            for at in range(lo, hi - window + 1, CHUNK):
                end = min(hi, at + CHUNK + window - 1)
                for part in _anchors(data[at:end], np.array([0, end - at], dtype=np.int64), window, anchor):
                    t, a, s, e, h, d = part
                    yield t + i, a + (at - lo), s + (at - lo), e + (at - lo), h, d
        else:
            for t, a, s, e, h, d in _anchors(data[lo:hi], offsets[i : j + 1] - lo, window, anchor):
                yield t + i, a, s, e, h, d
        i = j


def _anchors(data: np.ndarray, bounds: np.ndarray, window: int, anchor: int) -> Iterator[tuple[np.ndarray, ...]]:
    n = len(data)
    if n < window:
        return
    up, down = powers(n + 1)
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(BYTE_CODES[data] * up[:n], out=total[1:])
    grams = mix((total[anchor:] - total[:-anchor]) * down[: n - anchor + 1])
    packed = (grams >> np.uint64(POSITION_BITS) << np.uint64(POSITION_BITS)) | np.arange(len(grams), dtype=np.uint64)
    span = window - anchor + 1
    least, width = packed, 1
    while width * 2 <= span:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    if width < span:
        least = np.minimum(least[: len(least) - (span - width)], least[span - width :])
    place = (least & np.uint64((1 << POSITION_BITS) - 1)).astype(np.int64)
    starts = np.arange(len(place), dtype=np.int64)
    text = np.searchsorted(bounds, starts, side="right") - 1
    good = starts + window <= bounds[text + 1]
    starts, place, text = starts[good], place[good], text[good]
    if not len(starts):
        return
    new = np.ones(len(starts), dtype=bool)
    new[1:] = (place[1:] != place[:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(starts)) - 1
    s, e, a, t = starts[first], starts[last], place[first], text[first]
    digest = RUNS.of(RUNS.sums(data), s, e + window)
    base = bounds[t]
    yield t, a - base, s - base, e - base, grams[a], digest


class BlindTrie:
    """A trie of distinct byte strings that keeps distinguishing positions only: [position, {byte or -1 at the end: node}]."""

    __slots__ = ("root", "strings")

    def __init__(self, strings: list[bytes]):
        self.strings = strings
        self.root: list | int = 0
        for k in range(1, len(strings)):
            self._insert(k)

    def _insert(self, k: int) -> None:
        new, node = self.strings[k], self.root
        while not isinstance(node, int):
            depth, kids = node
            mark = new[depth] if depth < len(new) else -1
            node = kids[mark] if mark in kids else next(iter(kids.values()))
        seen = self.strings[node]
        same = common_prefix(new, seen)
        parent, node = None, self.root
        while not isinstance(node, int) and node[0] < same:
            parent, node = node, node[1][new[node[0]] if node[0] < len(new) else -1]
        mark = new[same] if same < len(new) else -1
        if not isinstance(node, int) and node[0] == same:
            node[1][mark] = k
            return
        old = seen[same] if same < len(seen) else -1
        fork = [same, {old: node, mark: k}]
        if parent is None:
            self.root = fork
        else:
            parent[1][new[parent[0]] if parent[0] < len(new) else -1] = fork


def common_prefix(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    lo, hi = 0, n
    while hi - lo > 8:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    while a[lo] == b[lo]:
        lo += 1
    return lo


def blind_order(strings: list[bytes]) -> tuple[list[int], list[int]]:
    """Sorted order of the strings, and each one's common prefix with its predecessor; equal strings keep their order."""
    classes: dict[bytes, list[int]] = {}
    for k, s in enumerate(strings):
        classes.setdefault(s, []).append(k)
    distinct = list(classes)
    order: list[int] = []
    shared: list[int] = []
    trie = BlindTrie(distinct)
    stack: list[tuple[list | int, int]] = [(trie.root, 0)]
    while stack:
        node, above = stack.pop()
        if isinstance(node, int):
            twins = classes[distinct[node]]
            order += twins
            shared += [above] + [len(distinct[node])] * (len(twins) - 1)
        else:
            depth, kids = node
            marks = sorted(kids, reverse=True)
            for m in marks[:-1]:
                stack.append((kids[m], depth))
            stack.append((kids[marks[-1]], above))
    return order, shared


def deep_shallow(buffer: np.ndarray, starts: np.ndarray, lengths: np.ndarray, groups: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorts suffixes buffer[start : start + length] inside their groups: (order, prefix shared with the predecessor).

    The shared prefix of a group's first suffix is -1. Shallow part: three-way splitting by eight-byte symbols, for all
    groups at once. Deep part: blind tries.
    """
    n = len(starts)
    order = np.lexsort((np.arange(n), groups))
    cls = groups[order]
    shared = np.full(n, -1, dtype=np.int64)
    shared[1:][cls[1:] == cls[:-1]] = 0
    padded = np.concatenate([buffer, np.zeros(SHALLOW + 8, dtype=np.uint8)])
    rank = np.zeros(n, dtype=np.int64)
    rank[1:] = np.cumsum(cls[1:] != cls[:-1])
    for depth in range(0, SHALLOW, 8):
        tied = np.zeros(n, dtype=bool)
        same = rank[1:] == rank[:-1]
        tied[1:] |= same
        tied[:-1] |= same
        at = np.flatnonzero(tied)
        if not len(at):
            return order, shared
        rows = order[at]
        left = np.clip(lengths[rows] - depth, 0, 8)
        raw = padded[starts[rows][:, None] + depth + np.arange(8)]
        raw = np.where(np.arange(8) < left[:, None], raw, 0)
        symbol = raw.astype(np.uint8).copy().view(">u8").ravel().astype(np.uint64)
        by = np.lexsort((rows, left, symbol, rank[at]))
        order[at] = rows[by]
        symbol, left, old = symbol[by], left[by], rank[at]
        joined = np.zeros(len(at), dtype=bool)
        joined[1:] = old[1:] == old[:-1]
        split = np.ones(len(at), dtype=bool)
        split[1:] = ~joined[1:] | (symbol[1:] != symbol[:-1]) | (left[1:] != left[:-1]) | (left[1:] < 8)
        edge = np.flatnonzero(split & joined)
        if len(edge):
            cross = (symbol[edge] ^ symbol[edge - 1]).astype(np.uint64)
            equal = np.full(len(edge), 8, dtype=np.int64)
            some = cross > 0
            lead = np.zeros(int(some.sum()), dtype=np.int64)
            value = cross[some]
            for shift in (56, 48, 40, 32, 24, 16, 8):
                lead += (value >> np.uint64(shift)) == 0
            equal[some] = lead
            shared[at[edge]] = depth + np.minimum(equal, np.minimum(left[edge], left[edge - 1]))
        fresh = np.ones(n, dtype=bool)
        fresh[at] = split
        rank = np.cumsum(fresh) - 1
    same = rank[1:] == rank[:-1]
    heads = np.flatnonzero(np.concatenate([[True], ~same]))
    tails = np.append(heads[1:], n)
    data = buffer.tobytes()
    for lo, hi in zip(heads[tails - heads > 1].tolist(), tails[tails - heads > 1].tolist(), strict=True):
        rows = order[lo:hi]
        strings = [data[starts[r] + SHALLOW : starts[r] + lengths[r]] for r in rows.tolist()]
        by, deep = blind_order(strings)
        order[lo:hi] = rows[by]
        shared[lo + 1 : hi] = SHALLOW + np.array(deep[1:])
    return order, shared


def repeats_in(buffer: np.ndarray, at: np.ndarray, lo: np.ndarray, hi: np.ndarray, groups: np.ndarray, window: int) -> list[tuple[int, int, int]]:
    """(row, first j, last j) of the windows that equal an earlier row's, for contexts of anchors.

    Row r is one context: its anchor starts at buffer[at[r]], and it stands for the windows that start j bytes before
    the anchor, lo[r] <= j <= hi[r]; buffer holds all their bytes. Rows come by group and, in it, from early to late.
    Two windows are equal if they share j, the right context (a prefix of the suffixes) and the left one.
    """
    order, shared = deep_shallow(buffer, at, window - lo, groups)
    n = len(at)
    left = groups.astype(np.int64).copy()
    alive = np.arange(n)
    hits: list[np.ndarray] = []
    place = np.empty(n, dtype=np.int64)
    place[order] = np.arange(n)
    for j in range(0, int(hi.max()) + 1):
        alive = alive[hi[alive] >= j]
        if len(alive) < 2:
            break
        if j:
            fused = left[alive] * 256 + buffer[at[alive] - j]
            left[alive] = np.unique(fused, return_inverse=True)[1]
        right = np.cumsum(shared < window - j)[place]
        rows = alive[lo[alive] <= j]
        if len(rows) < 2:
            continue
        pair = right[rows] * np.int64(n + 1) + left[rows] if j else right[rows]
        by = np.argsort(pair, kind="stable")
        twin = pair[by][1:] == pair[by][:-1]
        hits.append(np.stack([rows[by[1:][twin]], np.full(int(twin.sum()), j)]))
    if not hits:
        return []
    found = np.concatenate(hits, axis=1)
    if not found.shape[1]:
        return []
    found = found[:, np.lexsort((found[1], found[0]))]
    new = np.ones(found.shape[1], dtype=bool)
    new[1:] = (found[0][1:] != found[0][:-1]) | (found[1][1:] != found[1][:-1] + 1)
    first = np.flatnonzero(new)
    last = np.append(first[1:], found.shape[1]) - 1
    return list(zip(found[0][first].tolist(), found[1][first].tolist(), found[1][last].tolist(), strict=True))


OCCURRENCE = "key long, lo int, hi int, digest long, id long, a int"


def _batch(columns: list[np.ndarray], schema: str) -> pa.RecordBatch:
    names = [c.split()[0] for c in schema.split(", ")]
    kinds = [pa.int64() if c.split()[1] == "long" else pa.int32() for c in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c.view(np.int64) if c.dtype == np.uint64 else c).cast(k) for c, k in zip(columns, kinds, strict=True)], names)


def portions(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Bytes, offsets and ids of runs of rows with some PORTION bytes of text, one row at least."""
    for batch in batches:
        data, offsets = text_buffers(batch.column("text"))
        ids = batch.column("id").to_numpy(zero_copy_only=False)
        at = 0
        while at < len(ids):
            end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + PORTION, side="right")) - 1)
            yield data, offsets[at : end + 1], ids[at:end]
            at = end


def same_bytes(data: np.ndarray, left: np.ndarray, right: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Which runs data[left : left + n] and data[right : right + n] are equal, byte by byte."""
    out = np.zeros(len(left), dtype=bool)
    for at in range(0, len(left), 20_000):
        x, y, k = left[at : at + 20_000], right[at : at + 20_000], n[at : at + 20_000]
        step = np.arange(int(k.max()))
        inside = step < k[:, None]
        last = len(data) - 1
        out[at : at + 20_000] = ((data[np.minimum(x[:, None] + step, last)] == data[np.minimum(y[:, None] + step, last)]) | ~inside).all(axis=1)
    return out


def occurrences(docs: DataFrame, window: int, anchor: int) -> DataFrame:
    """Anchor occurrences of texts (id, text), and removals. One row for each run of windows that no earlier row of the
    same portion repeats; runs that one does repeat come out as removals: lo = -1, a = first byte, digest = length."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for data, offsets, own in portions(batches):
                parts = list(anchors_of(data, offsets, window, anchor))
                if not parts:
                    continue
                t, a, s, e, h, d = (np.concatenate(x) for x in zip(*parts, strict=True))
                ids = own[t]
                lo, hi = a - e, a - s
                key = mix(h ^ (lo.astype(np.uint64) << np.uint64(8)) ^ hi.astype(np.uint64)) + d
                by = np.argsort(key, kind="stable")
                again = np.zeros(len(by), dtype=bool)
                again[1:] = key[by][1:] == key[by][:-1]
                some = again.copy()
                some[:-1] |= again[1:]
                rows = by[some]
                gone = np.zeros(len(by), dtype=bool)
                if len(rows):
                    rows = rows[np.lexsort((a[rows], ids[rows], key[rows]))]
                    twin = np.zeros(len(rows), dtype=bool)
                    twin[1:] = key[rows][1:] == key[rows][:-1]
                    head = np.maximum.accumulate(np.where(twin, 0, np.arange(len(rows))))
                    where, n = offsets[t] + s, e - s + window
                    told = np.flatnonzero(twin)
                    twin[told] = (n[rows[told]] == n[rows[head[told]]]) & same_bytes(data, where[rows[told]], where[rows[head[told]]], np.minimum(n[rows[told]], n[rows[head[told]]]))
                    itself = (ids[rows] == ids[rows[head]]) & (a[rows] == a[rows[head]])
                    gone[rows[twin & ~itself]] = True
                    drop = np.zeros(len(by), dtype=bool)
                    drop[rows[twin & itself]] = True
                else:
                    drop = gone
                keep = ~(gone | drop)
                yield _batch([h[keep], lo[keep], hi[keep], d[keep], ids[keep], a[keep]], OCCURRENCE)
                if gone.any():
                    where = mix(ids[gone].astype(np.uint64))
                    yield _batch([where, np.full(int(gone.sum()), -1), np.zeros(int(gone.sum()), dtype=np.int32), (e - s)[gone] + window, ids[gone], s[gone]], OCCURRENCE)

    return docs.select("id", "text").mapInArrow(find, OCCURRENCE)


FINDING = "kind int, key long, id long, a int, lo int, hi int"


def findings(rows: DataFrame, window: int) -> DataFrame:
    """Removals (kind 0: hi bytes from a on) and contexts to be sorted (kind 1) out of occurrences; rows stream by in
    the order of their keys, and a task remembers one class."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        pending: list[np.ndarray] | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            key, lo, hi, digest, ids, a = (batch.column(i).to_numpy() for i in range(6))
            out = [np.zeros((6, 0), dtype=np.int64)]
            ready = lo < 0
            if ready.any():
                out.append(_stack(0, key[ready], ids[ready], a[ready], 0, digest[ready]))
            run = ~ready
            key, lo, hi, digest, ids, a = (x[run] for x in (key, lo, hi, digest, ids, a))
            n = len(key)
            if n:
                before = last if last is not None else (None,) * 6
                new_key = np.ones(n, dtype=bool)
                new_key[1:] = key[1:] != key[:-1]
                new_key[0] = last is None or key[0] != before[0]
                new = np.ones(n, dtype=bool)
                new[1:] = new_key[1:] | (lo[1:] != lo[:-1]) | (hi[1:] != hi[:-1]) | (digest[1:] != digest[:-1])
                new[0] = new_key[0] or (lo[0], hi[0], digest[0]) != before[1:4]
                head = np.maximum.accumulate(np.where(new, np.arange(n), -1))
                known = head >= 0
                first_id = np.where(known, ids[head], before[4] if last is not None else 0)
                first_a = np.where(known, a[head], before[5] if last is not None else 0)
                later = ~new & ((ids != first_id) | (a != first_a))
                if later.any():
                    out.append(_stack(0, key[later], ids[later], a[later] - hi[later], 0, hi[later] - lo[later] + window))
                firsts = np.flatnonzero(new)
                group = np.cumsum(new_key) if new_key[0] else np.cumsum(new_key) + 1
                of = group[firsts]
                sizes = np.bincount(of, minlength=int(group[-1]) + 1)
                carried = not new_key[0]
                if carried and sizes[1] and pending is not None:
                    out.append(pending[0])
                    pending = None
                if not carried:
                    pending = None
                many = sizes[of] > 1
                if carried:
                    many |= of == 1
                end = group[-1]
                alone = firsts[(of == end) & ~many]
                send = firsts[many]
                if len(send):
                    out.append(_stack(1, key[send], ids[send], a[send], lo[send], hi[send]))
                if len(alone):
                    pending = [_stack(1, key[alone], ids[alone], a[alone], lo[alone], hi[alone])]
                elif end != 1 or not carried:
                    pending = None
                last = (key[-1], lo[-1], hi[-1], digest[-1], first_id[-1], first_a[-1])
            rows = np.concatenate(out, axis=1)
            if rows.shape[1]:
                yield _batch(list(rows), FINDING)

    ordered = rows.repartition(F.col("key")).sortWithinPartitions("key", "lo", "hi", "digest", "id", "a")
    return ordered.mapInArrow(scan, FINDING)


def _stack(kind: int, *columns) -> np.ndarray:
    n = len(columns[0])
    full = [np.full(n, kind, dtype=np.int64), *[np.full(n, c, dtype=np.int64) if np.isscalar(c) else c.astype(np.int64) for c in columns]]
    return np.stack(full)


SEGMENT = "key long, id long, a int, lo int, hi int, bytes binary"
#: Bytes that a band of window starts spans, and contexts of one anchor from which its bands are narrower.
BAND, HOT_BAND, HOT = 17, 4, 50_000


def segments(docs: DataFrame, contexts: DataFrame, window: int) -> DataFrame:
    """The bytes of the windows of each context (key, id, a, lo, hi, band) and band of starts, keyed by the bytes that all
    windows of the band share."""
    lists = contexts.groupBy("id").agg(F.collect_list(F.struct("key", "a", "lo", "hi", "band")).alias("want"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            want = batch.column("want")
            flat = want.flatten()
            if not len(flat):
                continue
            counts = pc.fill_null(pc.list_value_length(want), 0).to_numpy(zero_copy_only=False)
            row = np.repeat(np.arange(len(want)), counts)
            key, a, lo, hi, band = (flat.field(i).to_numpy() for i in range(5))
            first = lo // band
            times = hi // band - first + 1
            of = np.repeat(np.arange(len(key)), times)
            j0 = (np.arange(len(of)) - np.repeat(np.cumsum(times) - times, times) + np.repeat(first, times)) * band[of]
            j1 = j0 + band[of] - 1
            row, key, a = row[of], key[of], a[of]
            lo, hi = np.maximum(lo[of], j0), np.minimum(hi[of], j1)
            data, offsets = text_buffers(batch.column("text"))
            at = offsets[row] + a
            view = memoryview(data)
            fixed = zip((at - j0).tolist(), (at + np.maximum(window - j1, 0)).tolist(), (key ^ (j0 << 20) ^ band[of]).tolist(), strict=True)
            marks = [xxhash.xxh3_64_intdigest(view[x:y], seed & (2**64 - 1)) for x, y, seed in fixed]
            cuts = [bytes(view[x:y]) for x, y in zip((at - hi).tolist(), (at - lo + window).tolist(), strict=True)]
            ids = batch.column("id").to_numpy(zero_copy_only=False)[row]
            marks = np.array(marks, dtype=np.uint64).view(np.int64)
            cells = [pa.array(marks), pa.array(ids), pa.array(a, pa.int32()), pa.array(lo, pa.int32()), pa.array(hi, pa.int32()), pa.array(cuts, pa.binary())]
            yield pa.RecordBatch.from_arrays(cells, ["key", "id", "a", "lo", "hi", "bytes"])

    return docs.join(lists, "id", "left").select("id", "doc_id", "text", "want").mapInArrow(cut, SEGMENT)


REMOVAL = "id long, start int, n int"


#: Contexts that are sorted together at least, if there are so many.
AT_ONCE = 30_000


def sorted_repeats(rows: DataFrame, window: int) -> DataFrame:
    """Removals from contexts with their bytes. Many small groups are sorted at a time; a group of more than AT_ONCE
    contexts comes in portions, from early to late, each together with the earlier contexts that brought a new window."""

    at_once = AT_ONCE

    def solve(part: pa.Table) -> tuple[list[pa.RecordBatch], np.ndarray]:
        """Removals, and which rows brought a window that no earlier row has."""
        part = part.combine_chunks()
        key, ids, a, lo, hi = (part.column(c).to_numpy() for c in ("key", "id", "a", "lo", "hi"))
        groups = np.zeros(len(key), dtype=np.int64)
        groups[1:] = np.cumsum(key[1:] != key[:-1])
        met = np.flatnonzero(np.bincount(groups)[groups] > 1)
        own = np.ones(len(key), dtype=bool)
        if not len(met):
            return [], own
        part = part.take(pa.array(met))
        ids, a, lo, hi, groups = (x[met] for x in (ids, a, lo, hi, groups))
        data, offsets = text_buffers(part.column("bytes"))
        base = int(offsets[0])
        hits = repeats_in(data[base : int(offsets[-1])], offsets[:-1] - base + hi, lo.astype(np.int64), hi.astype(np.int64), groups, window)
        if not hits:
            return [], own
        r, j0, j1 = (np.array(x) for x in zip(*hits, strict=True))
        covered = np.zeros(len(met), dtype=np.int64)
        np.add.at(covered, r, j1 - j0 + 1)
        own[met] = covered < hi - lo + 1
        return [_batch([ids[r], a[r] - j1, j1 - j0 + window], REMOVAL)], own

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []
        size = 0
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            # rows of one document, told more than once, bring the same contexts
            names = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("key", "id", "a", "lo", "hi")])
            new = np.ones(batch.num_rows, dtype=bool)
            new[1:] = (names[:, 1:] != names[:, :-1]).any(axis=0)
            new[0] = last is None or (names[:, 0] != last).any()
            last = names[:, -1].copy()
            if not new.all():
                batch = batch.filter(pa.array(new))
                if not batch.num_rows:
                    continue
            held.append(pa.Table.from_batches([batch]))
            size += batch.num_rows
            if size >= at_once:
                part = pa.concat_tables(held)
                out, own = solve(part)
                yield from out
                key = part.column("key").to_numpy()
                carried = part.filter(pa.array(own & (key == key[-1])))
                held, size = [carried], 0
        if held and size:
            yield from solve(pa.concat_tables(held))[0]

    return rows.repartition(F.col("key")).sortWithinPartitions("key", "id", "a", "lo", "hi").mapInArrow(run, REMOVAL)


def keyed(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(id, doc_id, text): id is doc_id, or where ids are null or stand for several texts, a number in their order."""
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), text_or_empty(text).alias("text"))
    mark = F.xxhash64("text")
    odd = rows.select("doc_id", mark.alias("h")).groupBy("doc_id").agg(F.min("h").alias("x"), F.max("h").alias("y"))
    if odd.filter("x <> y OR doc_id IS NULL").isEmpty():
        return rows.select(F.col("doc_id").alias("id"), "doc_id", "text")
    names = ranked(rows.select("doc_id", mark.alias("h")).distinct(), ["doc_id", "h"], "id")
    named = names.select("id", F.col("doc_id").alias("_d"), F.col("h").alias("_h"))
    marked = rows.withColumn("h", mark)
    return marked.join(named, marked["doc_id"].eqNullSafe(named["_d"]) & (marked["h"] == named["_h"])).select("id", "doc_id", "text")


def without_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """doc_id, n_bytes, rest (binary), n_removed, n_spans for each row of docs.

    A byte goes if it lies in a `window`-byte string that also starts earlier: in a smaller doc_id, or earlier in the
    same text. Null and empty texts have nothing to remove. Rows that repeat both doc_id and text are one document, told
    once for each row; other texts under the same doc_id come in the order of their hash; a null doc_id comes first.
    """
    rows = keyed(docs, key, text)
    found = Table(findings(occurrences(rows, window, anchor), window), "repeats", 2 * TEXT_ROWS).df
    contexts = found.filter("kind = 1").select("key", "id", "a", "lo", "hi", F.lit(BAND).alias("band"))
    whole = found.filter("kind = 0").select("id", F.col("a").alias("start"), F.col("hi").alias("n"))
    hot = contexts.groupBy("key").count().filter(F.col("count") > HOT).select("key")
    if not hot.isEmpty():
        narrow = Table(hot, "hot").df.withColumn("narrow", F.lit(HOT_BAND))
        contexts = contexts.join(narrow, "key", "left").withColumn("band", F.coalesce("narrow", "band")).drop("narrow")
    texts = rows.repartition(F.col("id"))
    more = sorted_repeats(segments(texts, contexts, window), window)
    more = Table(more, "removals", 2 * TEXT_ROWS).df
    removals = whole.unionByName(more).groupBy("id").agg(F.collect_list(F.struct("start", "n")).alias("gone"))

    def strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_buffers(batch.column("text"))
            gone = batch.column("gone")
            rest, removed, spans = [], [], []
            raw = data.tobytes()
            for i in range(batch.num_rows):
                body = raw[offsets[i] : offsets[i + 1]]
                if not gone[i].is_valid:
                    rest.append(body), removed.append(0), spans.append(0)
                    continue
                parts = gone[i].values
                start, n = parts.field(0).to_numpy(), parts.field(1).to_numpy()
                by = np.argsort(start, kind="stable")
                start, stop = start[by], np.maximum.accumulate((start + n)[by])
                new = np.ones(len(by), dtype=bool)
                new[1:] = start[1:] > stop[:-1]
                head = np.flatnonzero(new)
                tail = np.append(head[1:], len(by)) - 1
                at, pieces, lost = 0, [], 0
                for x, y in zip(start[head].tolist(), stop[tail].tolist(), strict=True):
                    pieces.append(body[at:x])
                    lost, at = lost + y - x, y
                pieces.append(body[at:])
                rest.append(b"".join(pieces)), removed.append(lost), spans.append(len(head))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(np.diff(offsets)), pa.array(rest, pa.binary()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64())], ["doc_id", "n_bytes", "rest", "n_removed", "n_spans"])

    return texts.join(removals, "id", "left").select("doc_id", "text", "gone").mapInArrow(strip, "doc_id long, n_bytes long, rest binary, n_removed long, n_spans long")


def repeat_rows(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and the digest of what is left, for each row of docs."""
    out = without_repeats(docs)
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("rest", 256).alias("kept_sha256"))

"""Removing repeated passages: every byte covered by a ``width``-byte string that also starts earlier goes.

In a suffix order, the previous and the next suffix that start earlier give the longest previous factor (LPF) of each
start; what is to go are the windows of starts with LPF >= width. One suffix array over all texts can't be built in
pieces, but the question LPF >= width can be cut into independent buckets. In each window of ``width`` bytes the
``GRAM``-byte string with the least hash is the window's *anchor*; equal windows have equal anchors at equal
places. So all suffixes that can match each other over ``width`` bytes meet in the bucket of their anchor's hash, and there
are some 35 times fewer anchors than bytes. The windows of one anchor form a run of starts; its *frame* is the text from
the first start to the end of the last window.

1. ``anchors``: one pass finds the anchors; within a task a frame seen before settles its run at once.
2. ``settle``: buckets meet by shuffle. A frame with an earlier equal one settles its run; a bucket with one frame holds
   no repeat; the first of each frame in the other buckets (ends of repeated passages) stay open.
3. ``bucket_lpf``: the open frames' bytes are fetched, all their suffixes sorted by their ``width``-byte heads, and the LPF array follows from the
   previous and the next smaller position of each in suffix order, with the least common length on the way.

Steps 1 and 2 tell frames apart by 64-bit hashes, of the anchor and of the frame; step 3 compares bytes.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import arrow_bytes, cut
from .keyfilter import key_bits, likely
from .rowids import ROW, apart, own_ids
from .textkernel import SLICE, buffers, mix, powers, small, trim

GRAM = 32
FLUSH = 1_500_000
ROWS = 1 << 17
#: Starts whose ``width``-byte heads are sorted together, if no single bucket has more.
STARTS = 1 << 16


def longest_previous_factor(data: bytes) -> np.ndarray:
    """LPF of every position of one text, by suffix array, LCP, and previous and next smaller positions."""
    n = len(data)
    rank = np.frombuffer(data, np.uint8).astype(np.int64)
    k = 1
    order = np.argsort(rank, kind="stable")
    while n and k < 2 * n:
        second = np.full(n, -1, np.int64)
        second[: n - k] = rank[k:] if k < n else 0
        order = np.lexsort((second, rank))
        fresh = np.ones(n, np.int64)
        fresh[0] = 0
        fresh[1:] = (rank[order][1:] != rank[order][:-1]) | (second[order][1:] != second[order][:-1])
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(fresh)
        k *= 2
    out = np.zeros(n, np.int64)

    def common(i: int, j: int) -> int:
        m = 0
        while i + m < n and j + m < n and data[i + m] == data[j + m]:
            m += 1
        return m

    for sweep in (order, order[::-1]):  # previous, then next smaller position
        stack: list[int] = []
        for p in sweep:
            while stack and stack[-1] > p:
                stack.pop()
            if stack:
                out[p] = max(out[p], common(stack[-1], p))
            stack.append(p)
    return out


def _runs(part: np.ndarray, last_start: np.ndarray, width: int):
    """Anchors of a slice: (first start, last start, anchor, anchor hash, frame hash).

    ``last_start`` holds the last valid window start for each position's document, or -1.
    """
    n = len(part)
    p, inv = powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum((part.astype(np.uint64) + np.uint64(1)) * p[:n], out=total[1:])
    grams = mix((total[GRAM:] - total[: n - GRAM + 1]) * inv[: n - GRAM + 1])
    key = (grams & ~np.uint64((1 << 22) - 1)) | np.arange(len(grams), dtype=np.uint64)
    span, done = width - GRAM + 1, 1
    while 2 * done <= span:
        key = np.minimum(key[:-done], key[done:])
        done *= 2
    if done < span:
        key = np.minimum(key[: len(key) - (span - done)], key[span - done:])
    start = np.arange(len(key))
    ok = start <= last_start[: len(key)]
    start = start[ok]
    if not len(start):
        return None
    at = (key[ok] & np.uint64((1 << 22) - 1)).astype(np.int64)
    edge = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    lo, hi, at = start[edge], start[np.concatenate([edge[1:] - 1, [len(start) - 1]])], at[edge]
    frame = mix(mix((total[hi + width] - total[lo]) * inv[lo] + (at - lo).astype(np.uint64)) + (hi - lo).astype(np.uint64))
    return lo, hi, at, grams[at], frame


def _slices(data: np.ndarray, off: np.ndarray, width: int):
    """Slices of whole short documents or of parts of a long one: (part, last valid starts, document, base)."""
    i, n = 0, len(off) - 1
    while i < n:
        j = i
        while j < n and off[j + 1] - off[i] <= SLICE:
            j += 1
        if j > i:
            lo, hi = int(off[i]), int(off[j])
            sizes = np.diff(off[i: j + 1])
            yield data[lo:hi], np.repeat(off[i + 1: j + 1] - lo - width, sizes), np.repeat(np.arange(i, j), sizes), np.repeat(off[i:j] - lo, sizes), 0
            i = j
        else:
            size = int(off[i + 1] - off[i])
            for s in range(0, size - width + 1, SLICE):
                e = min(size, s + SLICE + width - 1)
                yield data[off[i] + s: off[i] + e], np.full(e - s, min(SLICE - 1, size - width - s)), np.full(e - s, i), np.zeros(e - s, np.int64), s
            i += 1


def _merge(doc: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Unions of half-open spans of each document."""
    if not len(doc):
        return doc, lo, hi
    order = np.lexsort((lo, doc))
    doc, lo, hi = doc[order], lo[order], hi[order]
    group = np.cumsum(np.concatenate([[0], doc[1:] != doc[:-1]]))
    wide = int(hi.max()) + 1
    reach = np.maximum.accumulate(hi + group * wide) - group * wide
    new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (lo[1:] > reach[:-1])])
    first = np.flatnonzero(new)
    return doc[first], lo[first], reach[np.concatenate([first[1:] - 1, [len(doc) - 1]])]


_ROW = pa.schema([("bucket", pa.int64()), ("frame", pa.int64()), ("doc", pa.int64()), ("place", pa.int64())])


def _row(bucket, frame, doc, place) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(x).view(np.int64) if np.asarray(x).dtype == np.uint64 else np.asarray(x, np.int64)) for x in (bucket, frame, doc, place)], schema=_ROW)


def _spread(x: np.ndarray) -> np.ndarray:
    return mix(x.astype(np.uint64) * np.uint64(0x2545F4914F6CDD1D)).view(np.int64)


# place of a frame: first start << 16 | (anchor - first start) << 8 | (last - first start); of a settled span: -1 - first byte


def _anchors(width: int):
    def run(batches):
        held: list[tuple] = []
        count = 0

        def flush():
            parts = list(zip(*held, strict=True))
            held.clear()
            bucket, frame, doc, place = (np.concatenate(parts.pop(0)) for _ in range(4))
            order = np.lexsort((place, doc, frame, bucket))
            for x in (bucket, frame, doc, place):
                x[:] = x[order]
            del order
            again = np.concatenate([[False], (bucket[1:] == bucket[:-1]) & (frame[1:] == frame[:-1])])
            lead = np.maximum.accumulate(np.where(again, 0, np.arange(len(again))))
            # a repeated row of the same document and place is not earlier than itself
            go = np.flatnonzero(again & ~((doc == doc[lead]) & (place >> 16 == place[lead] >> 16)))
            del lead
            lo = place[go] >> 16
            d, a, b = _merge(doc[go], lo, lo + (place[go] & 255) + width)
            if len(d):
                yield _row(_spread(d ^ a), b, d, -1 - a)
            stay = np.flatnonzero(~again)
            for i in range(0, len(stay), ROWS):
                some = stay[i: i + ROWS]
                yield _row(bucket[some], frame[some], doc[some], place[some])

        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            data, off = buffers(batch.column(1))
            for part, last, doc, base, shift in _slices(data, off, width):
                if len(part) < width or (got := _runs(part, last, width)) is None:
                    continue
                lo, hi, at, bucket, frame = got
                move = base[lo] - shift
                held.append((bucket, frame, ids[doc[lo]], (lo - move) << 16 | (at - lo) << 8 | (hi - lo)))
                count += len(lo)
                if count >= FLUSH:
                    yield from flush()
                    count = 0
        if held:
            yield from flush()
        trim()

    return run


def _whole_groups(batches, key: int = 0):
    """Batches regrouped so that no run of equal keys is cut."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        k = batch.column(key).to_numpy()
        if k[0] == k[-1] and (not held or held[-1].column(key)[held[-1].num_rows - 1].as_py() == k[0]):
            held.append(batch)
            continue
        cut_at = int(np.flatnonzero(k != k[-1])[-1]) + 1
        held.append(batch.slice(0, cut_at))
        yield pa.Table.from_batches(held)
        held = [batch.slice(cut_at)]
    if held:
        yield pa.Table.from_batches(held)


def _settle(width: int):
    def run(batches):
        for t in _whole_groups(batches):
            bucket, frame, doc, place = (t.column(i).to_numpy() for i in range(4))
            done = place < 0
            if done.any():
                yield _row(np.zeros(done.sum(), np.int64), frame[done], doc[done], place[done])
            bucket, frame, doc, place = (x[~done] for x in (bucket, frame, doc, place))
            if not len(bucket):
                continue
            by = np.lexsort((place, doc, frame, bucket))
            b, f, d, p = bucket[by], frame[by], doc[by], place[by]
            new = np.concatenate([[True], (b[1:] != b[:-1]) | (f[1:] != f[:-1])])
            lead = np.maximum.accumulate(np.where(new, np.arange(len(b)), 0))
            again = ~new & ~((d == d[lead]) & (p >> 16 == p[lead] >> 16))
            lo = p >> 16
            dd, a, z = _merge(d[again], lo[again], lo[again] + (p[again] & 255) + width)
            if len(dd):
                yield _row(np.zeros(len(dd), np.int64), z, dd, -1 - a)
            frames = np.flatnonzero(new)
            group = np.cumsum(np.concatenate([[0], b[frames][1:] != b[frames][:-1]]))
            open_ = frames[np.bincount(group)[group] > 1]
            if len(open_):
                yield _row(b[open_], f[open_], d[open_], p[open_])

    return run


def lpf_of_suffixes(order: np.ndarray, common: np.ndarray, least: int) -> np.ndarray:
    """LPF of every suffix where it is ``least`` or more (a lower bound of it elsewhere).

    ``order`` is the suffix array over positions 0..n-1 and common[i] the bytes that its entries i-1 and i share. Each entry looks both ways for the
    nearest smaller position: as long as the candidate starts later it takes over the candidate's own, with the least common length on the way.
    """
    n = len(order)
    out = np.zeros(n, np.int64)
    for way in (1, -1):  # previous, then next smaller position
        at = order[::way]
        length = common.copy() if way == 1 else np.concatenate([[0], common[1:][::-1]])
        to = np.arange(-1, n - 1)
        open_ = np.flatnonzero(length >= least)
        while len(open_):
            open_ = open_[(to[open_] >= 0) & (length[open_] >= least)]
            open_ = open_[at[to[open_]] > at[open_]]
            via = to[open_]
            length[open_], to[open_] = np.minimum(length[open_], length[via]), to[via]
        found = (to >= 0) & (length >= least)
        out[at[found]] = np.maximum(out[at[found]], length[found])
    return out


def _pieces(bucket: np.ndarray, starts: np.ndarray):
    """Slices (lo, hi) of whole buckets with at most ``STARTS`` starts together, or one bucket."""
    edge = np.append(np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])), len(bucket))
    total = np.concatenate([[0], np.cumsum(starts)])[edge]
    i = 0
    while i < len(edge) - 1:
        j = max(i + 1, int(np.searchsorted(total, total[i] + STARTS, "right")) - 1)
        yield int(edge[i]), int(edge[j])
        i = j


def _head_ranks(data: np.ndarray, at: np.ndarray, width: int) -> np.ndarray:
    """Ranks of the ``width``-byte strings at places ``at`` of ``data`` in byte order (width >= 8), by ranks of strings of 8, 16, 32, ... bytes at all places."""
    eight = np.lib.stride_tricks.sliding_window_view(np.concatenate([data, np.zeros(7, np.uint8)]), 8)
    rank, done = np.unique(np.ascontiguousarray(eight).view(">u8").ravel().astype(np.uint64), return_inverse=True)[1].ravel(), 8
    while 2 * done < width:
        pairs = rank[:-done] * len(data) + rank[done:]
        # strings that would end beyond the data are not asked for
        rank, done = np.append(np.unique(pairs, return_inverse=True)[1].ravel(), np.zeros(done, np.int64)), 2 * done
    return np.unique(rank[at] * len(data) + rank[at + width - done], return_inverse=True)[1].ravel()


def _bucket_spans(doc: np.ndarray, lo: np.ndarray, column: pa.Array, width: int):
    """(doc, lo, hi) of the repeats among the frames of whole buckets, ordered by (bucket, doc, lo)."""
    data, off = buffers(column)
    n = np.diff(off) - width + 1
    src = np.repeat(np.arange(len(n)), n)
    start = np.arange(len(src)) - np.repeat(np.cumsum(n) - n, n)
    head = _head_ranks(np.ascontiguousarray(data), off[:-1][src] + start, width)
    # positions ascend with (document, start): frames come in that order; a repeated row's frame has the position of the first one
    place = lo[src] + start
    pos = np.unique(np.unique(doc, return_inverse=True)[1].ravel()[src] * (int(place.max()) + 1) + place, return_inverse=True)[1].ravel()
    order = np.lexsort((pos, head))
    common = np.concatenate([[0], np.where(np.diff(head[order]) == 0, width, 0)])
    # of rows at one position, which repeat a row, only the first counts
    first = np.concatenate([[True], pos[order][1:] != pos[order][:-1]])
    kept = np.flatnonzero(first)
    joint = np.minimum.reduceat(common, kept) if len(kept) else common
    _, dense = np.unique(pos[order[kept]], return_inverse=True)
    lpf = lpf_of_suffixes(dense, joint, width)
    hit = order[kept][lpf[dense] >= width]
    return _merge(doc[src[hit]], place[hit], place[hit] + width)


def _bucket_lpf(width: int):
    def run(batches):
        for t in _whole_groups(batches):
            bucket, doc, lo = (t.column(c).to_numpy() for c in ("bucket", "doc", "lo"))
            column = t.column("bytes").combine_chunks()
            for i, j in _pieces(bucket, pc.binary_length(column).to_numpy().astype(np.int64) - width + 1):
                d, a, z = _bucket_spans(doc[i:j], lo[i:j], column[i:j], width)
                if len(d):
                    yield pa.RecordBatch.from_arrays([pa.array(d), pa.array(a), pa.array(z)], ["doc", "lo", "hi"])
        trim()

    return run


def repeated_spans(docs: DataFrame, width: int = 100) -> DataFrame:
    """Spans to remove: _row, spans (array of (lo, hi) byte ranges, disjoint, ascending), one row for each document with any.

    ``docs`` has the ids of ``own_ids``: every row is a document of its own, and a string counts as earlier by (_row, start),
    that is by doc_id, null ones last.
    """
    keyed = docs.select(F.col(ROW).alias("doc"), "text")
    row = "bucket long, frame long, doc long, place long"
    found = keyed.mapInArrow(_anchors(width), row).repartition("bucket").sortWithinPartitions("bucket")
    with arrow_bytes(docs.sparkSession):
        settled = cut(found.mapInArrow(_settle(width), row))
    spans = settled.where("place < 0").select("doc", (-1 - F.col("place")).alias("lo"), F.col("frame").alias("hi"))
    open_ = settled.where("place >= 0").groupBy("doc").agg(F.collect_list(F.struct("bucket", "place")).alias("open"))
    sought = likely(keyed, "doc", key_bits(settled.where("place >= 0"), "doc"))

    def fetch(batches):
        for batch in batches:
            data, off = buffers(batch.column("text"))
            out: tuple[list, ...] = [], [], [], []
            for i, (doc, open_list) in enumerate(zip(batch.column("doc").to_pylist(), batch.column("open"), strict=True)):
                text = data[off[i]: off[i + 1]]
                values = open_list.values
                for b, place in zip(values.field(0).to_pylist(), values.field(1).to_pylist(), strict=True):
                    lo = place >> 16
                    piece = text[lo: lo + (place & 255) + width]
                    if len(piece) == (place & 255) + width:
                        for col, v in zip(out, (b, doc, lo, piece.tobytes()), strict=True):
                            col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64()), pa.array(out[3], pa.binary())], ["bucket", "doc", "lo", "bytes"])

    frames = sought.join(open_, "doc").select("doc", "text", "open").mapInArrow(fetch, "bucket long, doc long, lo long, bytes binary")
    ends = frames.repartition("bucket").sortWithinPartitions("bucket", "doc", "lo").mapInArrow(_bucket_lpf(width), "doc long, lo long, hi long")
    return (
        spans.unionByName(ends).groupBy("doc").agg(F.array_sort(F.collect_list(F.struct("lo", "hi"))).alias("spans")).select(F.col("doc").alias(ROW), "spans")
    )


def _kept(text: np.ndarray, spans: list[tuple[int, int]]) -> tuple[bytes, int, int]:
    """(bytes left, bytes removed, maximal removed runs)"""
    keep = np.ones(len(text), bool)
    for lo, hi in spans:
        keep[lo:hi] = False
    gone = np.concatenate([[False], ~keep])
    return text[keep].tobytes(), int((~keep).sum()), int((gone[1:] & ~gone[:-1]).sum())


def _with_spans(docs: DataFrame, width: int) -> DataFrame:
    rows = own_ids(docs)
    return rows.join(repeated_spans(rows, width).toDF(ROW, "_spans"), ROW, "left").select(*docs.columns, "_spans")


def _pairs(column: pa.Array) -> list[list[tuple[int, int]]]:
    return [[(s["lo"], s["hi"]) for s in x] if x else [] for x in column.to_pylist()]


def repeat_digest(docs: DataFrame, width: int = 100) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 of every row of ``docs``.

    A null text counts as empty. A text shorter than ``width`` keeps all. An empty table gives an empty result.
    """

    def digest(batches):
        for batch in small(batches):
            data, off = buffers(batch.column("text"))
            rows: tuple[list, ...] = [], [], [], []
            for i, spans in enumerate(_pairs(batch.column("_spans"))):
                text = data[off[i]: off[i + 1]]
                left, removed, runs = _kept(text, spans)
                for col, v in zip(rows, (len(text), removed, runs, hashlib.sha256(left).hexdigest()), strict=True):
                    col.append(v)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), *[pa.array(r, pa.int64()) for r in rows[:3]], pa.array(rows[3], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return _with_spans(docs.select("doc_id", "text"), width).mapInArrow(digest, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def remove_repeats(docs: DataFrame, width: int = 100) -> DataFrame:
    """``docs`` with repeated passages taken out of the texts; all other columns and rows stay.

    Bytes that no longer form a character after a removal (a span may cut one) are dropped with it. A null text stays null. Other columns may have any names.
    """
    docs, back = apart(docs, "doc_id", "text")
    at = docs.columns.index("text")
    fields, names = docs.schema, docs.columns

    def strip(batches):
        for batch in small(batches):
            data, off = buffers(batch.column(at))
            texts = []
            for i, (spans, whole) in enumerate(zip(_pairs(batch.column(batch.num_columns - 1)), batch.column(at), strict=True)):
                texts.append(_kept(data[off[i]: off[i + 1]], spans)[0].decode("utf-8", "ignore") if spans else whole.as_py())
            cols = [*batch.columns[:-1]]
            cols[at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays(cols, names)

    return back(_with_spans(docs, width).select(*docs.columns, "_spans").mapInArrow(strip, fields))

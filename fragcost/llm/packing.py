"""Packing documents into as few fixed-length sequences as possible.

Pieces differ only in length, and a length is at most the sequence length, so the packing itself is solved
on the histogram of lengths: at most ``size`` numbers, however many pieces there are. A solution is a list
of *patterns* (a filling of one sequence) with how many sequences use each. Best fit decreasing makes the
first solution; a swap search between underfull patterns (move one, exchange one for one, exchange two for
one) then raises the sum of squared fills until whole sequences come out empty. Each step treats all
sequences of a pattern at once. Pieces then take their place by their rank within their length.
"""

from __future__ import annotations

import bisect
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..lineage import cut as cut_lineage
from .bpe import TokenIds, tool

Pattern = tuple[int, ...]


def best_fit(hist: dict[int, int], size: int) -> Counter[Pattern]:
    """Best fit decreasing over lengths and their counts: patterns (lengths, longest first) and multiplicities."""
    open_: dict[int, Counter[Pattern]] = {}
    rooms: list[int] = []  # residuals with open sequences, ascending

    def put(pattern: Pattern, room: int, n: int) -> None:
        if room not in open_:
            open_[room] = Counter()
            bisect.insort(rooms, room)
        open_[room][pattern] += n

    for length in sorted(hist, reverse=True):
        left = hist[length]
        while left:
            k = bisect.bisect_left(rooms, length)
            if k == len(rooms):
                q = size // length
                if full := left // q:
                    put((length,) * q, size - q * length, full)
                if rest := left % q:
                    put((length,) * rest, size - rest * length, 1)
                break
            room = rooms[k]
            pattern, have = next(iter(open_[room].items()))
            fit = room // length
            n = min(have, left // fit)
            if n == 0:
                n, fit = 1, left
            left -= n * fit
            if n == have:
                del open_[room][pattern]
                if not open_[room]:
                    del open_[room]
                    rooms.pop(k)
            else:
                open_[room][pattern] = have - n
            put(pattern + (length,) * fit, room - fit * length, n)
    out: Counter[Pattern] = Counter()
    for group in open_.values():
        out.update(group)
    return out


def _swap(a: Pattern, b: Pattern, room: int) -> tuple[int, list[int], list[int]] | None:
    """The exchange that fills the fuller pattern a most: (gain, lengths leaving a, lengths leaving b)."""
    xs, ys = sorted(set(a)), sorted(set(b))
    best = None

    def offer(gain: int, out: list[int], back: list[int]) -> None:
        nonlocal best
        if 0 < gain <= room and (best is None or gain > best[0]):
            best = gain, out, back

    k = bisect.bisect_right(ys, room)
    if k:
        offer(ys[k - 1], [], [ys[k - 1]])
    for x in xs:
        k = bisect.bisect_right(ys, x + room)
        if k and ys[k - 1] > x:
            offer(ys[k - 1] - x, [x], [ys[k - 1]])
        if best and best[0] == room:
            return best
    count_b, count_a = Counter(b), Counter(a)
    for i, y in enumerate(ys):  # two of b for one of a
        rest = ys[i if count_b[y] > 1 else i + 1:]
        for x in xs:
            k = bisect.bisect_right(rest, x + room - y)
            if k:
                offer(y + rest[k - 1] - x, [x], [y, rest[k - 1]])
    for i, x in enumerate(xs):  # one of b for two of a
        rest = xs[i if count_a[x] > 1 else i + 1:]
        for y in ys:
            k = bisect.bisect_left(rest, y - x - room)
            if k < len(rest):
                offer(y - x - rest[k], [x, rest[k]], [y])
    return best


def _change(pattern: Pattern, out: list[int], into: list[int]) -> Pattern:
    items = list(pattern)
    for x in out:
        items.remove(x)
    return tuple(sorted(items + into, reverse=True))


def swap_search(packed: Counter[Pattern], size: int) -> Counter[Pattern]:
    """Local search between underfull patterns, from the fullest down, emptying the emptiest first.

    Every step moves fill from an emptier to a fuller pattern, so the sum of squared fills rises and the search
    ends: once the count reaches the least possible, ceil(total / size), or once no pair of open patterns has an exchange.
    A pattern that found no exchange with any other is paired again only with patterns that came after.
    """
    done = Counter({p: n for p, n in packed.items() if sum(p) == size})
    open_ = Counter({p: n for p, n in packed.items() if sum(p) < size})
    total = sum(sum(p) * n for p, n in packed.items())
    need = -(-total // size)
    used = sum(packed.values())
    order = sorted((sum(p), p) for p in open_)
    came = {p: i for i, (_, p) in enumerate(order)}  # when a pattern, or its second sequence, came
    tried: dict[Pattern, int] = {}  # every pair with a pattern that came before is in vain
    clock = len(came)
    recent: list[tuple[int, int, Pattern]] = [(came[p], fill, p) for fill, p in order]
    while used > need:
        step = None
        for low, giver in order:
            since = tried.get(giver, 0)
            if since == clock:
                continue
            if since:
                fresh = recent[bisect.bisect_left(recent, (since,)):]
                takers = sorted({(fill, p) for at, fill, p in fresh if fill >= low and came.get(p) == at}, reverse=True)
            else:
                takers = order[bisect.bisect_left(order, (low,)):][::-1]
            for high, taker in takers:
                if taker == giver and open_[giver] < 2:
                    continue
                step = _swap(taker, giver, size - high)
                if step and high + step[0] > low:
                    break
                step = None
            if step:
                break
            tried[giver] = clock
        if not step:
            break
        _, out, back = step
        n = open_[giver] // 2 if giver == taker else min(open_[giver], open_[taker])
        for p in (giver, taker):
            open_[p] -= n
        for p in {giver, taker}:
            if not open_[p]:
                del open_[p], came[p]
                tried.pop(p, None)
                order.pop(bisect.bisect_left(order, (sum(p), p)))
        for p in (_change(taker, out, back), _change(giver, back, out)):
            if not p:
                used -= n
            elif sum(p) == size:
                done[p] += n
            else:
                if p not in open_:
                    bisect.insort(order, (sum(p), p))
                if open_[p] < 2:  # new, or from now on a partner of its own
                    came[p] = clock
                    recent.append((clock, sum(p), p))
                    clock += 1
                open_[p] += n
    return done + open_


def slots(packed: Counter[Pattern]) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each length, runs of ranks: (first rank, first sequence, offset), ranks ascending."""
    runs: dict[int, list[tuple[int, int, int]]] = {}
    used: Counter[int] = Counter()
    base = 0
    for pattern in sorted(packed, reverse=True):
        n, at = packed[pattern], 0
        for length in pattern:
            runs.setdefault(length, []).append((used[length], base, at))
            used[length] += n
            at += length
        base += n
    return {k: tuple(np.array(v, np.int64).T) for k, v in runs.items()}


def token_pieces(docs: DataFrame, vocab: str, size: int = 2048, end_id: int = 0) -> DataFrame:
    """Texts as token pieces: doc_id, piece, start, length, ids_crc32. Each document's ids end in ``end_id``."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long"

    def cut(batches):
        ids = tool(TokenIds, vocab)
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            rows: tuple[list, ...] = [], [], [], [], []
            for key, x in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                got = ids.ids(x.as_py() or "") + end
                for piece, lo in enumerate(range(0, len(got), 4 * size)):
                    part = got[lo: lo + 4 * size]
                    for col, v in zip(rows, (key, piece, lo // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(cut, schema)


def pack(docs: DataFrame, vocab: str, size: int = 2048, end_id: int = 0, per_bucket: int = 50_000) -> DataFrame:
    """Packs every document's tokens: the columns of ``token_pieces`` with sequence_id and offset.

    A piece is placed by its rank within its length. Ranks come from two-level counts: pieces are dealt into
    hash buckets of about ``per_bucket`` rows, so that a length which a third of all pieces share is ranked by
    many tasks. What reaches the driver is the histogram (at most ``size`` rows), and what is sent
    out are the runs of its patterns, bounded by ``size`` alone.

    A null text is empty and makes one piece, the end token; null ids and repeated rows are pieces like others;
    an empty table gives an empty result; other columns are not read.
    """
    pieces = cut_lineage(token_pieces(docs, vocab, size, end_id))
    hist = {r.length: r.n for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    places = slots(swap_search(best_fit(hist, size), size))
    buckets = max(1, -(-max(hist.values(), default=0) // per_bucket))
    pieces = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(buckets)).cast("int"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = pieces.groupBy("length", "bucket").agg(F.count("*").alias("n")).select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32")
    ranked = pieces.withColumn("within", F.row_number().over(inside)).join(starts, ["length", "bucket"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("before") + F.col("within") - 1).alias("rank"))

    def place(batches):
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            seq, off = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            order = np.argsort(length, kind="stable")
            kinds, first = np.unique(length[order], return_index=True)
            for k, idx in zip(kinds, np.split(order, first[1:]), strict=True):
                lows, bases, offs = places[int(k)]
                at = np.searchsorted(lows, rank[idx], "right") - 1
                seq[idx], off[idx] = bases[at] + rank[idx] - lows[at], offs[at]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(seq), pa.array(off)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")

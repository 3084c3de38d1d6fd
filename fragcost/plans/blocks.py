"""Pairs and triangles by blocks of vertices: lists of neighbours travel, and pairs and wedges are made and counted where the lists meet, so none is shuffled."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut

#: Pairs (or wedges) of one block, list members of one block, and pairs held at once by a task.
PER_BLOCK, MEMBERS, AT_ONCE = 20_000_000, 4_000_000, 2_000_000
ROWS = 1 << 18


def _lists(rows: DataFrame, key: str, member: str) -> DataFrame:
    """key, members: the sorted members of every key."""
    return cut(rows.groupBy(F.col(key).alias("key")).agg(F.sort_array(F.collect_list(member)).alias("members")))


def _bounds(lists: DataFrame, of: str) -> np.ndarray:
    """Ids that part blocks of about equal numbers of members; work of a block is bounded on average by ``PER_BLOCK``."""
    size = F.size("members").cast("long")
    r = lists.agg(F.sum(size).alias("e"), F.sum(size * (size - 1)).alias("p")).first()
    n = max(1, -(-(r.p or 0) // (2 * PER_BLOCK)), -(-(r.e or 0) // MEMBERS))
    if n == 1:
        return np.zeros(0, np.int64)
    ids = lists.select(F.explode("members" if of == "members" else F.array_repeat("key", F.size("members"))).alias("id"))
    return np.unique(np.array(ids.approxQuantile("id", [i / n for i in range(1, n)], 1 / (8 * n)), np.int64))


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of lists."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    off = column.offsets.to_numpy().astype(np.int64)
    return column.values.to_numpy(zero_copy_only=False)[off[0]: off[-1]] if len(off) else np.zeros(0, np.int64), off - (off[0] if len(off) else 0)


def _take(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Places of runs: start, start + 1, ... of every run."""
    end = np.cumsum(size)
    return np.arange(int(end[-1]) if len(end) else 0) - np.repeat(end - size - start, size)


def _coded(values: np.ndarray, size: np.ndarray) -> pa.Array:
    """Every list as its first value and the steps after it, which compress well."""
    steps = np.diff(values, prepend=0)
    at = np.cumsum(size) - size
    steps[at] = values[at]
    off = np.concatenate([[0], np.cumsum(size) * 8]).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(off.tobytes()), pa.py_buffer(steps.astype(np.int64).tobytes())])


def _decoded(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values and sizes of the lists of ``_coded``."""
    _, offs, data = column.buffers()
    off = np.frombuffer(offs, np.int32, len(column) + 1, column.offset * 4).astype(np.int64) // 8
    steps = np.frombuffer(data, np.int64, int(off[-1] - off[0]), int(off[0]) * 8) if off[-1] > off[0] else np.zeros(0, np.int64)
    size, at = np.diff(off), off[:-1] - off[0]
    total = np.cumsum(steps)
    return total - np.repeat((total - steps)[at[size > 0]], size[size > 0]), size


def _spans(work: np.ndarray, width: int | None = None) -> Iterator[tuple[int, int]]:
    """Runs of items with at most ``AT_ONCE`` work together (or one item), and ``width`` items at most."""
    total, lo = np.concatenate([[0], np.cumsum(work)]), 0
    while lo < len(work):
        hi = max(lo + 1, int(np.searchsorted(total, total[lo] + AT_ONCE, "right")) - 1)
        hi = min(hi, lo + width) if width else hi
        yield lo, hi
        lo = hi


def _batches(names: tuple[str, ...], *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    for lo in range(0, len(columns[0]), ROWS):
        yield pa.RecordBatch.from_arrays([pa.array(c[lo: lo + ROWS]) for c in columns], list(names))


def _by_block(batches) -> Iterator[pa.Table]:
    """The rows of every block of a task (a task has one, as a rule)."""
    held = [b for b in batches if b.num_rows]
    if held:
        t = pa.Table.from_batches(held)
        block = t.column("block").to_numpy()
        kinds = np.unique(block)
        for b in kinds:
            yield t if len(kinds) == 1 else t.filter(pa.array(block == b))


# --- pairs of members ------------------------------------------------------------------------------------------------


def _count_pairs(batches) -> Iterator[pa.RecordBatch]:
    for t in _by_block(batches):
        got = [_decoded(c) for c in t.column("members").chunks]
        ids, code = np.unique(np.concatenate([v for v, _ in got]), return_inverse=True)
        size = np.concatenate([s for _, s in got])
        own, n = t.column("own").to_numpy().astype(np.int64), len(ids)
        code = code.astype(np.int32)
        del got
        end = np.repeat(np.cumsum(size), own)
        at = _take(np.cumsum(size) - size, own)
        order = np.argsort(code[at], kind="stable")
        at, end = at[order], end[order]
        first = np.flatnonzero(np.diff(code[at], prepend=-1))
        who, last = code[at[first]], np.append(first[1:], len(at))
        later = end - at - 1
        for lo, hi in _spans(np.add.reduceat(later, first) if len(first) else first):
            entries = slice(int(first[lo]), int(last[hi - 1]))
            pairs = int(later[entries].sum())
            if hi - lo == 1:  # one vertex, maybe with very many pairs
                seen = np.zeros(n, np.int64)
                for a, b in _spans(later[entries]):
                    seen += np.bincount(code[_take(at[entries][a:b] + 1, later[entries][a:b])], minlength=n)
                v = np.flatnonzero(seen)
                u, cn = np.full(len(v), who[lo]), seen[v]
            else:
                which = np.repeat(np.repeat(np.arange(hi - lo), last[lo:hi] - first[lo:hi]), later[entries])
                key = which * n + code[_take(at[entries] + 1, later[entries])]
                if (hi - lo) * n <= 8 * pairs:
                    seen = np.bincount(key, minlength=(hi - lo) * n)
                    key = np.flatnonzero(seen)
                    cn = seen[key]
                else:
                    key, cn = np.unique(key, return_counts=True)
                u, v = who[lo + key // n], key % n
            keep = u != v  # a member that repeats makes no pair with itself
            yield from _batches(("u", "v", "cn"), ids[u[keep]], ids[v[keep]], cn[keep])


def _dealt(lists: DataFrame, bounds: np.ndarray) -> DataFrame:
    """block, own, members: the list of a key from its first member in a block on, for every block that has any, and how many of them are the block's own."""

    def deal(batches):
        for batch in batches:
            values, off = _flat(batch.column(0))
            block = np.searchsorted(bounds, values, "right")
            of = np.repeat(np.arange(len(off) - 1), np.diff(off))
            start = np.flatnonzero((np.diff(of, prepend=-1) != 0) | (np.diff(block, prepend=-1) != 0))
            own = np.diff(np.append(start, len(values)))
            size = off[of[start] + 1] - start
            start, own, size = start[size > 1], own[size > 1], size[size > 1]
            for lo, hi in _spans(size):
                yield pa.RecordBatch.from_arrays([pa.array(block[start[lo:hi]], pa.int32()), pa.array(own[lo:hi], pa.int32()), _coded(values[_take(start[lo:hi], size[lo:hi])], size[lo:hi])], ["block", "own", "members"])

    return lists.select("members").mapInArrow(deal, "block int, own int, members binary")


def pair_counts(rows: DataFrame, key: str = "dst", member: str = "src") -> DataFrame:
    """u < v and cn, the number of keys that have both as members.

    Blocks are ranges of u. The list of a key goes, from its first member in a block on, to every block that has any, and the
    block counts the pairs that its own members begin.
    """
    lists = _lists(rows, key, member)
    bounds = _bounds(lists, "members")
    return _dealt(lists, bounds).repartitionById(len(bounds) + 1, F.col("block")).mapInArrow(_count_pairs, "u long, v long, cn long")


def _over(less: Iterator[pa.RecordBatch], more: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs whose number in ``less`` exceeds that in ``more``, with both; the two come in the order of (u, v), and no more of them is held than a batch spans."""
    read = lambda b: [b.column(i).to_numpy() for i in range(3)]
    held = [np.zeros(0, np.int64)] * 3
    for batch in less:
        u, v, cn = read(batch)
        last, parts = (u[-1], v[-1]), [held]
        while not len(parts[-1][0]) or (parts[-1][0][-1], parts[-1][1][-1]) < last:
            nxt = next(more, None)
            if nxt is None:
                break
            parts.append(read(nxt))
        held = [np.concatenate(x) for x in zip(*parts, strict=True)]
        us, vs = np.unique(np.concatenate([u[np.diff(u, prepend=u[0] - 1) != 0], held[0][np.diff(held[0], prepend=u[0] - 1) != 0], held[0][:1]])), np.unique(np.concatenate([v, held[1]]))
        code, codes = (np.searchsorted(us, a) * len(vs) + np.searchsorted(vs, b) for a, b in ((u, v), held[:2]))
        at = np.searchsorted(codes, code)
        known = at < len(codes)
        known[known] = codes[at[known]] == code[known]
        whole = np.zeros(len(u), np.int64)
        whole[known] = held[2][at[known]]
        out = ~known | (cn > whole)
        if out.any():
            yield pa.RecordBatch.from_arrays([*[pa.array(x[out]) for x in (u, v, cn)], pa.array(whole[out], mask=~known[out])], ["u", "v", "cn", "whole"])
        held = [x[np.searchsorted(codes, code[-1], "right"):] for x in held]


def _excess(batches) -> Iterator[pa.RecordBatch]:
    for t in _by_block(batches):
        whole = t.column("whole").to_numpy()
        less, more = (t.filter(pa.array(whole == w)).drop_columns("whole").to_batches() for w in (False, True))
        del t
        yield from _over(_count_pairs(less), _count_pairs(more))


def pair_excess(less: DataFrame, more: DataFrame, key: str = "dst", member: str = "src") -> DataFrame:
    """u < v, cn and whole: pairs that more keys of ``less`` than of ``more`` have as members; whole is null where none of ``more`` has.

    Each side is counted by itself, in the same blocks, and the counts are held against each other there, so no pair is shuffled.
    """
    sides = _lists(less, key, member), _lists(more, key, member)
    bounds = np.union1d(*[_bounds(x, "members") for x in sides])
    dealt = [_dealt(x, bounds).withColumn("whole", F.lit(i == 1)) for i, x in enumerate(sides)]
    return dealt[0].unionByName(dealt[1]).repartitionById(len(bounds) + 1, F.col("block")).mapInArrow(_excess, "u long, v long, cn long, whole long")


# --- triangles -------------------------------------------------------------------------------------------------------


def _close(counts: bool | str):
    """Wedges v -> u -> w of the block's own lists that v -> w closes: all of them, their number, or their number for each v or u."""

    def run(batches):
        for t in _by_block(batches):
            got = [_decoded(c) for c in t.column("members").chunks]
            ids, code = np.unique(np.concatenate([v for v, _ in got]), return_inverse=True)
            size, n = np.concatenate([s for _, s in got]), len(ids)
            code = code.astype(np.int32)
            del got
            start, key = np.cumsum(size) - size, t.column("key").to_numpy()
            mine = t.column("mine").to_numpy()
            need = np.flatnonzero(~mine)
            # where the list of a member is, if it has one
            begin, length = np.zeros(n, np.int64), np.zeros(n, np.int64)
            place = np.searchsorted(ids, key[need])
            known = place < n
            known[known] = ids[place[known]] == key[need][known]
            begin[place[known]], length[place[known]] = start[need[known]], size[need[known]]
            own = np.flatnonzero(mine)
            reach = np.concatenate([[0], np.cumsum(length[code])])
            total, seen = 0, np.zeros(len(own) if counts == "v" else n if counts == "u" else 0, np.int64)
            for lo, hi in _spans(reach[start[own] + size[own]] - reach[start[own]], max(1, 4_000_000 // n)):
                some = own[lo:hi]
                members = code[_take(start[some], size[some])]
                row = np.repeat(np.arange(hi - lo), size[some])
                mark = np.zeros((hi - lo) * n, bool)
                mark[row * n + members] = True
                for a, b in _spans(length[members]):  # one vertex may have very many wedges
                    end = code[_take(begin[members[a:b]], length[members[a:b]])]
                    hit = mark[np.repeat(row[a:b] * n, length[members[a:b]]) + end]
                    if counts == "v":
                        seen[lo:hi] += np.bincount(np.repeat(row[a:b], length[members[a:b]])[hit], minlength=hi - lo)
                    elif counts == "u":
                        seen += np.bincount(np.repeat(members[a:b], length[members[a:b]])[hit], minlength=n)
                    elif counts:
                        total += int(np.count_nonzero(hit))
                    else:
                        which = np.repeat(np.arange(a, b), length[members[a:b]])[hit]
                        yield from _batches(("v", "u", "w"), key[some][row[which]], ids[members[which]], ids[end[hit]])
            if counts in ("v", "u"):
                some = np.flatnonzero(seen)
                yield from _batches(("vid", "n"), (key[own] if counts == "v" else ids)[some], seen[some])
            elif counts:
                yield from _batches(("n",), np.array([total]))

    return run


def closed_wedges(oriented: DataFrame, counts: bool | str = False, inner: DataFrame | None = None) -> DataFrame:
    """Triangles v -> u -> w with v -> w of an acyclic orientation (v, u), each edge once: v, u, w, or n, their number in each block, or
    vid, n, their number for each ``v`` or each ``u`` that has any (in parts: a ``u`` has a row for each block).

    Blocks are ranges of v. A block gets the lists of its own vertices and, once each, those of their neighbours. Edges u -> w come from ``inner`` if it is given.
    """
    lists = _lists(oriented, "v", "u")
    others = lists if inner is None else _lists(inner, "v", "u")
    bounds = _bounds(lists, "key")

    def own(batches):
        for batch in batches:
            values, off = _flat(batch.column(1))
            size = np.diff(off)
            for lo, hi in _spans(size):
                yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(bounds, batch.column(0).to_numpy()[lo:hi], "right"), pa.int32()), batch.column(0).slice(lo, hi - lo), pa.array(np.ones(hi - lo, bool)), _coded(values[off[lo]: off[hi]], size[lo:hi])], ["block", "key", "mine", "members"])

    def plain(batches):
        for batch in batches:
            values, off = _flat(batch.column(2))
            size = np.diff(off)
            for lo, hi in _spans(size):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), pa.array(np.zeros(hi - lo, bool)), _coded(values[off[lo]: off[hi]], size[lo:hi])], ["block", "key", "mine", "members"])

    def wanted(batches):
        for batch in batches:
            values, off = _flat(batch.column(1))
            block = np.repeat(np.searchsorted(bounds, batch.column(0).to_numpy(), "right"), np.diff(off))
            order = np.lexsort((values, block))
            b, v = block[order], values[order]
            new = (np.diff(b, prepend=-1) != 0) | np.concatenate([[True], v[1:] != v[:-1]])[: len(v)]
            yield pa.RecordBatch.from_arrays([pa.array(b[new], pa.int32()), pa.array(v[new], pa.int64())], ["block", "key"])

    schema = "block int, key long, mine boolean, members binary"
    asked = lists.mapInArrow(wanted, "block int, key long").distinct()
    needed = asked.join(others, "key").select("block", "key", "members").mapInArrow(plain, schema)
    dealt = lists.mapInArrow(own, schema).unionByName(needed).repartitionById(len(bounds) + 1, F.col("block"))
    return dealt.mapInArrow(_close(counts), "vid long, n long" if counts in ("v", "u") else "n long" if counts else "v long, u long, w long")

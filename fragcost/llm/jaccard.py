"""Exact Jaccard join of word-shingle sets by prefixes of tokens and of token combinations.

All sets are sorted by one global order: rare tokens first (by hash), then frequent ones by rising frequency class. Sets that
are similar enough share a token within the first n - ceil(t * n) + 1 of each; if a shared token is rare the first of them is,
and rare tokens are indexed by themselves. Frequent ones are not: they are indexed in combinations of k, where k grows with the
frequency class. If two sets share no rare token, all their differences are known to be few, and of the first k * d + 1 places where
a combination of neighbours in the order can start (d bounds the tokens that only one set has, less the rare ones) one is
untouched by a difference. So a prefix extended to k * d + 1 places holds a combination that both have, and there are as
many combinations as places, not as pairs of places. Frequency comes from a count sketch of fixed size over all
documents; any order gives the same result, so its errors cost time only.

Equal sets collapse first, and keys with the same members become one. Each document is first compared with one hub: of all that lead its groups, the one with the
fewest tokens of its own, as the original of a family of copies has. Links are contracted, and growing shares of each group
are then compared with the rest across classes only, until each group is one class or all its pairs were compared. So a
group of near copies costs a few comparisons a member, and no link between different classes is lost.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..algos.components import connected_components
from ..lineage import arrow_rows, cut, release, store
from .keyfilter import key_bits, likely
from .rowids import ROW, apart, own_ids
from .textkernel import mix, shingle_sets, small

NO_ID = (1 << 63) - 1
BINS = 256
CHUNK = 1 << 14
FREQUENT = 7  # log2 of the documents beyond the sketch's noise from which a token is indexed in combinations
SHARES = (16, 1024, 1 << 60)  # members of a group that are compared with the rest, by round; the last takes all
DEEPER = 4  # classes after which combinations have one more token


def _sketch(texts: DataFrame, k: int, bits: int) -> np.ndarray:
    """2**bits counters, up to 65535, over all shingles of all documents: each bounds the counts of its tokens from above."""
    width = 1 << bits

    def rows(table: np.ndarray, salt: int):
        used = [i for i in range(len(table) // CHUNK) if table[i * CHUNK: (i + 1) * CHUNK].any()]
        packed = [zlib.compress(np.minimum(table[i * CHUNK: (i + 1) * CHUNK], 65535).astype(np.uint16).tobytes(), 1) for i in used]
        return pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([salt] * len(used), pa.int32()), pa.array(packed, pa.binary())], ["chunk", "salt", "counts"])

    def count(batches):
        from pyspark import TaskContext

        table = np.zeros(width, np.int32)
        for batch in small(batches):
            s, _ = shingle_sets(batch.column(0), k)
            slots, n = np.unique(s & np.uint64(width - 1), return_counts=True)
            table[slots.view(np.int64)] += n.astype(np.int32)
        yield rows(table, TaskContext.get().partitionId() % 64)

    def total(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for c, x in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                got = np.frombuffer(zlib.decompress(x), np.uint16)
                sums[c] = sums[c] + got if c in sums else got.astype(np.int64)
        for c, x in sums.items():
            packed = zlib.compress(np.minimum(x, 65535).astype(np.uint16).tobytes(), 1)
            yield pa.RecordBatch.from_arrays([pa.array([c], pa.int32()), pa.array([0], pa.int32()), pa.array([packed], pa.binary())], ["chunk", "salt", "counts"])

    schema = "chunk int, salt int, counts binary"
    merged = texts.mapInArrow(count, schema).repartition("chunk", "salt").mapInArrow(total, schema).repartition("chunk").mapInArrow(total, schema)
    out = np.zeros(width, np.uint16)
    for r in merged.collect():
        out[r.chunk * CHUNK: (r.chunk + 1) * CHUNK] = np.frombuffer(zlib.decompress(bytes(r.counts)), np.uint16)
    return out


def _signatures(docs: DataFrame, k: int, num: int, den: int, bits: int | None) -> DataFrame:
    """doc_id, doc, n, two fingerprints of the set, its tokens of class 0, and the index keys of every row."""
    if bits is None:  # so that about 32 shingles share a counter at any size, up to a table of 2**24
        words = (docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0) / 6
        bits = int(np.clip(round(np.log2(max(words, 1) / 32)), 14, 24))
    table = _sketch(docs.select("text"), k, bits)
    width = 1 << bits
    even = table.sum(dtype=np.int64) / width
    noise = even + 4 * even**0.5
    shared = docs.sparkSession.sparkContext.broadcast(table)

    wide = max(k for k in (1, 2, 3) if (k - 1) * (den - num) < num)  # of longer combinations, none may be left whole

    def keys(s: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
        """Index keys of a set; the place before which, in the global order, a partner found by the key has nothing in common; and the tokens of its own."""
        n = len(s)
        p = n - -(-num * n // den) + 1
        est = counts[(s & np.uint64(width - 1)).view(np.int64)]
        rank = np.log2(np.maximum(est - noise, 1.0)).astype(np.int64)
        if not rank.any():
            return s[:p], np.arange(p, dtype=np.int32), n
        order = np.lexsort((s, rank))
        s, rank = s[order], rank[order]
        own, rare = int(np.searchsorted(rank, 1)), int(np.searchsorted(rank, FREQUENT))
        alone = min(p, rare)
        apart = (den - num) * (n + n * den // num) // (den + num) - rare
        if rare == n or apart < 0:
            return s[:alone], np.arange(alone, dtype=np.int32), own
        size = np.minimum(2 + (rank[rare:] - FREQUENT) // DEEPER, wide)
        starts = min(n - rare, int(size.max()) * apart + 1)
        row = np.concatenate([s[rare:], np.zeros(wide, np.uint64)])
        joint = row[:starts].copy()
        for j in range(1, wide):
            more = size[:starts] > j
            joint = np.where(more, mix(joint * np.uint64(0xA0761D6478BD642F) + row[j: j + starts] + np.uint64(j)), joint)
        return np.concatenate([s[:alone], joint]), np.concatenate([np.arange(alone), np.full(starts, rare)]).astype(np.int32), own

    def sign(batches):
        counts = shared.value
        for batch in small(batches):
            s, b = shingle_sets(batch.column("text"), k)
            one, two, core = np.zeros(len(b) - 1, np.uint64), np.zeros(len(b) - 1, np.uint64), np.zeros(len(b) - 1, np.int64)
            got, places = [], []
            for i in range(len(b) - 1):
                part = s[b[i]: b[i + 1]]
                found, place, core[i] = keys(part, counts) if len(part) else (part, np.zeros(0, np.int32), 0)
                got.append(found)
                places.append(place)
                one[i], two[i] = part.sum(dtype=np.uint64), np.bitwise_xor.reduce(mix(part)) if len(part) else 0
            at = np.concatenate([[0], np.cumsum([len(x) for x in got])]).astype(np.int32)
            flat = np.concatenate(got).view(np.int64) if got else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("doc"), pa.array(np.diff(b)), pa.array(one.view(np.int64)), pa.array(two.view(np.int64)), pa.array(core), pa.ListArray.from_arrays(pa.array(at), pa.array(flat)), pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(places) if places else np.zeros(0, np.int32)))],
                ["doc_id", "doc", "n", "one", "two", "core", "keys", "places"],
            )

    return docs.mapInArrow(sign, "doc_id long, doc long, n long, one long, two long, core long, keys array<long>, places array<int>")


def _wanted(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """doc and text of the wanted documents; most others are left out before the shuffle."""
    return likely(docs.select("doc", "text"), "doc", key_bits(wanted, "doc")).join(wanted.hint("merge"), "doc").select("doc", "text")


def _bins(docs: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """doc, n and bins (counts of hashed shingles, 16 bits each)."""

    def run(batches):
        for batch in small(batches):
            s, b = shingle_sets(batch.column("text"), k)
            bins = []
            for i in range(len(b) - 1):
                c = np.bincount((s[b[i]: b[i + 1]] >> np.uint64(40)).view(np.int64) % BINS, minlength=BINS)
                bins.append((c if c.max() < 65535 else np.full(BINS, 65535)).astype("<u2").tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array(np.diff(b)), pa.array(bins, pa.binary())], ["doc", "n", "bins"])

    return _wanted(docs, wanted).mapInArrow(run, "doc long, n long, bins binary")


def _items(docs: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """doc, n and items (the set itself)."""

    def run(batches):
        for batch in small(batches):
            s, b = shingle_sets(batch.column("text"), k)
            yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array(np.diff(b)), pa.ListArray.from_arrays(pa.array(b.astype(np.int32)), pa.array(s.view(np.int64)))], ["doc", "n", "items"])

    return _wanted(docs, wanted).mapInArrow(run, "doc long, n long, items array<long>")


def _sides(sets: DataFrame, what: str) -> tuple[DataFrame, DataFrame]:
    """One column of the sets for the first and for the second of each pair."""
    return tuple(sets.select(F.col("doc").alias(c), F.col("n").alias(f"n_{c}"), F.col(what).alias(f"{what}_{c}")) for c in ("a", "b"))


def _ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.explode(F.array("a", "b")).alias("doc")).distinct()


def _may_link(num: int, den: int):
    """Keeps pairs whose binned counts allow the similarity (never loses one: bins bound the intersection from above)."""

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            n = [batch.column(i).to_numpy() for i in (2, 4)]
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), "<u2").reshape(-1, BINS) for i in (3, 5))
            most = np.minimum(np.minimum(x, y).astype(np.int64).sum(axis=1), np.minimum(*n))
            ok = most * (den + num) >= num * (n[0] + n[1])
            yield batch.select([0, 1]).filter(pa.array(ok))

    return run


def jaccard_classes(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, sketch_bits: int | None = None) -> DataFrame:
    """Classes of documents linked by shingle sets of Jaccard similarity >= num / den, directly or in steps.

    Returns doc_id, n_shingles (set size) and component_id (least doc_id that can be reached, itself included), a row for each
    row of ``docs``. A document with fewer than ``k`` words has its whole word sequence as its one shingle;
    one without words, or with a null text, has none and is linked with nothing. A null doc_id counts as the largest id and its component is null
    unless a smaller one is reached. Rows that share a doc_id count as one document with several
    sets, each of which links. An empty table gives an empty result. Other columns are not read.
    """
    out = _classes(docs, F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)), k, num, den, sketch_bits)
    return out.select("doc_id", "n_shingles", F.when(F.col("component_id") != NO_ID, F.col("component_id")).alias("component_id"))


def _classes(docs: DataFrame, key: Column, k: int = 5, num: int = 80, den: int = 100, sketch_bits: int | None = None) -> DataFrame:
    """doc_id, doc (the ``key``, by which texts are linked), n_shingles and component_id (the least key that can be reached)."""
    with arrow_rows(docs.sparkSession, 1000):
        return _linked(docs.select(F.col("doc_id").cast("long").alias("doc_id"), key.alias("doc"), "text"), k, num, den, sketch_bits)


def _groups(signed: DataFrame) -> DataFrame:
    """key, doc, n, place and core of all documents that share an index key with another; keys with equal members are one."""
    same = ["one", "two", "n"]
    reps = signed.where("n > 0").groupBy(*same).agg(F.min("doc").alias("rep"))
    alone = signed.where("n > 0").join(reps, same).where("doc = rep")
    index = alone.select("doc", F.col("n").cast("int").alias("n"), F.col("core").cast("int").alias("core"), F.explode(F.arrays_zip("keys", "places")).alias("k")).select("doc", "n", "core", F.col("k.keys").alias("key"), F.col("k.places").alias("place"))
    shared = cut(index.groupBy("key").agg(F.min("doc").alias("a"), F.max("doc").alias("b")).where("a <> b").select("key"))
    kept = cut(likely(index, "key", key_bits(shared, "key")).join(shared.hint("merge"), "key"))
    alike = kept.groupBy("key").agg(F.xxhash64(F.count("*"), F.bit_xor(F.xxhash64("doc", "n")), F.bit_xor(F.xxhash64("n", "doc"))).alias("group"))
    joint = kept.join(alike.hint("merge"), "key").groupBy(F.col("group").alias("key"), "doc", "n").agg(F.min("place").alias("place"), F.min("core").alias("core"))
    return cut(joint)


def _linked(texts: DataFrame, k: int, num: int, den: int, sketch_bits: int | None) -> DataFrame:
    spark = texts.sparkSession
    signed = store(_signatures(texts, k, num, den, sketch_bits))
    same = ["one", "two", "n"]
    reps = signed.where("n > 0").groupBy(*same).agg(F.min("doc").alias("rep"))
    placed = signed.select("doc_id", "doc", *same).join(reps, same, "left").select("doc_id", "doc", "n", F.coalesce("rep", "doc").alias("rep"))
    groups = _groups(signed)
    release(spark)
    bins = cut(_bins(texts, groups.select("doc").distinct(), k))
    labels = spark.createDataFrame([], "doc long, label long")  # the least id of each linked document's class so far
    at = lambda c: F.struct((F.shiftright(F.xxhash64(F.lit(7), c), 11) / 2.0**53 + 0.5).alias("u"), F.col(c).alias("doc"))
    # at the first token that two sets share, what is left of the shorter rest bounds their intersection
    room = F.least(F.col("n") - F.col("place"), F.col("hub_n") - F.col("hub_place"))
    fits = (F.col("class") != F.col("hub_class")) & (den * F.least("n", "hub_n") >= num * F.greatest("n", "hub_n")) & ((den + num) * room >= num * (F.col("n") + F.col("hub_n")))
    lo, hi = 0, 0
    while lo < SHARES[-1]:
        members = groups.join(labels.hint("merge"), "doc", "left").select("key", "doc", "n", "place", "core", F.coalesce("label", "doc").alias("class"))
        live = members.groupBy("key").agg(F.min("class").alias("a"), F.max("class").alias("b"), F.count("*").alias("m"), F.min(F.struct("core", at("doc").alias("at"), "n", "place", "class")).alias("lead")).where((F.col("a") != F.col("b")) & (F.col("m") > lo))
        live = cut(live.select("key", "m", "lead"))
        if live.isEmpty():
            break
        members = cut(members.join(live.select("key", "m").hint("merge"), "key"))
        if hi == 0:  # one hub for each document
            hubs = live.select("key", F.col("lead.at.doc").alias("hub"), F.col("lead.n").alias("hub_n"), F.col("lead.place").alias("hub_place"), F.col("lead.class").alias("hub_class"), F.col("lead.core").alias("hub_core"))
            best = members.join(hubs.hint("merge"), "key").where(fits).groupBy("doc").agg(F.min_by("hub", F.struct("hub_core", at("hub"))).alias("hub"))
            pairs = best.select(F.least("doc", "hub").alias("a"), F.greatest("doc", "hub").alias("b")).distinct()
        else:
            u = at("doc")["u"] * F.col("m")
            hubs = members.where((u >= lo) & (u < hi)).select("key", F.col("doc").alias("hub"), F.col("n").alias("hub_n"), F.col("place").alias("hub_place"), F.col("class").alias("hub_class"))
            pairs = members.join(hubs.hint("merge"), "key").where(fits & (at("hub") < at("doc"))).select(F.least("doc", "hub").alias("a"), F.greatest("doc", "hub").alias("b")).distinct()
        left, right = _sides(bins, "bins")
        near = cut(pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b").select("a", "b", "n_a", "bins_a", "n_b", "bins_b").mapInArrow(_may_link(num, den), "a long, b long").distinct())
        release(spark)
        if not near.isEmpty():
            left, right = _sides(cut(_items(texts, _ends(near), k)), "items")
            both = F.size(F.array_intersect("items_a", "items_b"))
            links = cut(near.join(left.hint("merge"), "a").join(right.hint("merge"), "b").where((den + num) * both >= num * (F.col("n_a") + F.col("n_b"))).select("a", "b"))
            labels = labels if links.isEmpty() else _contract(labels, links)
        lo, hi = hi, next((x for x in SHARES if x > hi), 0)
        release(spark)
    return placed.join(labels.toDF("rep", "component").hint("merge"), "rep", "left").select("doc_id", "doc", F.col("n").alias("n_shingles"), F.coalesce("component", "rep").alias("component_id"))


def _contract(labels: DataFrame, links: DataFrame) -> DataFrame:
    """The labels after further links: the least id of each class."""
    of = lambda c: labels.toDF(c, f"l_{c}").hint("merge")
    ends = links.join(of("a"), "a", "left").join(of("b"), "b", "left").select(F.coalesce("l_a", "a").alias("a"), F.coalesce("l_b", "b").alias("b"))
    joined = connected_components(ends, "a", "b").toDF("label", "least")
    kept = labels.join(joined.hint("merge"), "label", "left").select("doc", F.coalesce("least", "label").alias("label"))
    fresh = joined.toDF("doc", "label").join(labels.select("doc").hint("merge"), "doc", "left_anti")
    return cut(kept.unionByName(fresh))


def keep_first(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row of each class left: the one with the least id, null ids last. Every row is a document of its own, whatever its id; one without words is linked with none and stays. Other columns may have any names."""
    plain, back = apart(docs, "doc_id", "text")
    rows = own_ids(plain)
    kept = _classes(rows, F.col(ROW), **options).where("doc = component_id").select(F.col("doc").alias(ROW))
    return back(rows.join(kept, ROW, "left_semi"))

"""Quality of documents by hierarchical empirical Bayes.

A document's own evidence is a log-odds from two logistic models over hashed words and byte shares: is it good prose, is it
free of abuse. Sites are nested (host, then path): grouped sums of the documents' probabilities
give each host a posterior that is shrunk towards the global prior, and each path one shrunk towards its host. The strength of the shrinkage
is estimated from the variance between sites (method of moments), so sparse sites say little. The
document's posterior adds its own evidence to its path's, which leaves out the document itself.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..lineage import cut
from .rowids import apart
from .textkernel import buffers, small, word_hashes

BITS = 18
MOST_SITES = 50_000  # up to which the posteriors of all sites are sent to every task; beyond it they are joined by shuffle, with the same result

_BREAKS = np.zeros(256, bool)
_BREAKS[[0x20, *range(0x09, 0x0E), *(b for b in range(0x21, 0x7F) if not chr(b).isalnum())]] = True
_CLASSES = [
    range(ord("A"), ord("Z") + 1), range(ord("0"), ord("9") + 1), b"!?", b"#$%&*", b"|", b"<>{}[]\\/=_^~@", b"\n", b".,;:'\"()-", range(0x80, 0x100), b" \t",
]


def _shares(data: np.ndarray, off: np.ndarray, words: np.ndarray) -> np.ndarray:
    """Per text: share of bytes in each class, log of bytes, bytes a word."""
    n = len(off) - 1
    size = np.maximum(np.diff(off), 1)
    out = np.zeros((n, len(_CLASSES) + 2))
    table = np.full(256, len(_CLASSES), np.uint8)
    for i, c in enumerate(_CLASSES):
        table[list(c)] = i
    doc = np.arange(n)
    for lo in range(0, len(data), 1 << 18):
        part = table[data[lo: lo + (1 << 18)]]
        first = np.searchsorted(off, lo, "right") - 1
        owner = np.searchsorted(off, np.arange(lo, lo + len(part)), "right") - 1
        got = np.bincount((owner - first) * (len(_CLASSES) + 1) + part)
        width = len(_CLASSES) + 1
        got = np.pad(got, (0, -len(got) % width)).reshape(-1, width)[:, :-1]
        out[first: first + len(got), : len(_CLASSES)] += got
    out[:, : len(_CLASSES)] /= size[:, None]
    out[doc, len(_CLASSES)] = np.log1p(np.diff(off)) / 10
    out[doc, len(_CLASSES) + 1] = np.minimum(size / np.maximum(words, 1), 50) / 10
    return out


def features(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hashed distinct words of all texts, row bounds, byte shares)"""
    h, b = word_hashes(column, space_table=_BREAKS)
    data, off = buffers(column)
    slot = (h & np.uint64((1 << BITS) - 1)).view(np.int64)
    doc = np.repeat(np.arange(len(b) - 1), np.diff(b))
    both = np.unique(doc << BITS | slot)
    return both & ((1 << BITS) - 1), np.searchsorted(both >> BITS, np.arange(len(b))), _shares(data, off, np.diff(b))


@dataclass
class Head:
    """A logistic model: weights of hashed words (0: not used), of byte shares, their centre and scale, intercept, prior log-odds."""

    words: np.ndarray
    shares: np.ndarray
    centre: np.ndarray
    scale: np.ndarray
    bias: float
    prior: float

    def log_odds(self, slots: np.ndarray, bounds: np.ndarray, shares: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0.0], np.cumsum(self.words[slots])])
        z = np.clip((shares - self.centre) / self.scale, -6, 6)
        return total[bounds[1:]] - total[bounds[:-1]] + z @ self.shares + self.bias


def fit_head(slots: np.ndarray, bounds: np.ndarray, shares: np.ndarray, y: np.ndarray, least_z: float = 5.0, least_df: int = 5, most_words: int = 4096, steps: int = 300) -> Head:
    """L2 logistic regression over byte shares and the words whose presence is tied to the label (|z| of the log-odds >= least_z, the ``most_words`` largest of them: the size of the model, not of the texts that it reads)."""
    n = len(y)
    doc = np.repeat(np.arange(n), np.diff(bounds))
    df = np.bincount(slots, minlength=1 << BITS)
    pos = np.bincount(slots, weights=y[doc], minlength=1 << BITS)
    p = (y.sum() + 1) / (n + 2)
    z = (pos - df * p) / np.sqrt(np.maximum(df * p * (1 - p), 1e-9))
    used = np.flatnonzero((df >= least_df) & (np.abs(z) >= least_z))
    used = used[np.argsort(-np.abs(z[used]), kind="stable")][:most_words]
    at = np.full(1 << BITS, -1)
    at[used] = np.arange(len(used))
    keep = at[slots] >= 0
    rows, cols = doc[keep], at[slots[keep]]
    centre, scale = shares.mean(axis=0), shares.std(axis=0) + 1e-3
    s = np.clip((shares - centre) / scale, -6, 6)
    w, v, bias = np.zeros(len(used)), np.zeros(s.shape[1]), float(np.log(p / (1 - p)))
    first = [np.zeros_like(w), np.zeros_like(v), 0.0]
    second = [np.zeros_like(w), np.zeros_like(v), 0.0]
    for t in range(1, steps + 1):  # Adam on the full bounded sample
        f = np.bincount(rows, weights=w[cols], minlength=n) + s @ v + bias
        r = (1 / (1 + np.exp(-np.clip(f, -30, 30))) - y) / n
        grads = [np.bincount(cols, weights=r[rows], minlength=len(used)) + 1e-4 * w, r @ s + 1e-4 * v, r.sum()]
        step = []
        for i, g in enumerate(grads):
            first[i] = 0.9 * first[i] + 0.1 * g
            second[i] = 0.99 * second[i] + 0.01 * g * g
            step.append(0.1 * (first[i] / (1 - 0.9**t)) / (np.sqrt(second[i] / (1 - 0.99**t)) + 1e-8))
        w, v, bias = w - step[0], v - step[1], bias - float(step[2])
    full = np.zeros(1 << BITS)
    full[used] = w
    return Head(full, v, centre, scale, bias, float(np.log(p / (1 - p))))


def fit(docs: DataFrame, labels: DataFrame, sample: int = 6000) -> tuple[Head, Head]:
    """The two heads (good prose; free of abuse), from about ``sample`` labelled documents chosen by the hash of their id.

    The bound keeps what reaches the driver small whatever the corpus. Rows without a text, quality or toxic value, and labels
    that contradict each other, are left out. Without labels both heads are neutral.
    """
    clean = labels.where("doc_id is not null and quality is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.min("quality").alias("q"), F.max("quality").alias("q2"), F.max("toxic").alias("t")).where("q = q2")
    total = clean.count()
    share = min(1.0, sample / max(total, 1))
    few = clean.where(F.pmod(F.xxhash64("_id"), F.lit(1 << 20)) < int(share * (1 << 20))).select("_id", "q", "t")
    chosen = docs.select("doc_id", "text").join(F.broadcast(few) if total else few, docs["doc_id"].cast("long") == F.col("_id")).where("text is not null").select("text", "q", "t")

    def take(batches):
        for batch in small(batches):
            s, b, x = features(batch.column("text"))
            yield pa.RecordBatch.from_arrays(
                [pa.array([s[b[i]: b[i + 1]].astype("<i4").tobytes() for i in range(len(b) - 1)], pa.binary()), pa.array([r.astype("<f8").tobytes() for r in x], pa.binary()), *[batch.column(i).cast(pa.int32()) for i in (1, 2)]],
                ["words", "shares", "q", "t"],
            )

    rows = chosen.mapInArrow(take, "words binary, shares binary, q int, t int").toArrow().sort_by([("words", "ascending"), ("shares", "ascending"), ("q", "ascending"), ("t", "ascending")])
    if not rows.num_rows:
        flat = Head(np.zeros(1 << BITS), np.zeros(len(_CLASSES) + 2), np.zeros(len(_CLASSES) + 2), np.ones(len(_CLASSES) + 2), 0.0, 0.0)
        return flat, flat
    parts = [np.frombuffer(x.as_py(), "<i4") for x in rows["words"]]
    bounds = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
    shares = np.frombuffer(b"".join(x.as_py() for x in rows["shares"]), "<f8").reshape(len(parts), -1)
    slots = np.concatenate(parts).astype(np.int64)
    q, t = (rows[c].to_numpy().astype(float) for c in ("q", "t"))
    return fit_head(slots, bounds, shares, q), fit_head(slots, bounds, shares, 1 - t)


def _logit(p: Column) -> Column:
    p = F.least(F.greatest(p, F.lit(1e-6)), F.lit(1 - 1e-6))
    return F.log(p / (1 - p))


def assess(docs: DataFrame, labels: DataFrame, host: str = "source", path: str = "lang", sample: int = 6000, least: float = 0.5) -> DataFrame:
    """``docs`` with _evidence (log-odds of the document alone), _host and _path (posteriors of its sites) and _quality (posterior of the document); kept where _quality >= least.

    A null or empty text is scored by its (zero) features. Null hosts and paths are sites of their own.
    Repeated rows count once each. An empty table gives an empty result.
    """
    good, clean = fit(docs, labels, sample)
    shared = docs.sparkSession.sparkContext.broadcast((good, clean))

    def score(batches):
        a, b = shared.value
        for batch in small(batches):
            f = features(batch.column("_text"))
            one, two = (1 / (1 + np.exp(-np.clip(h.log_odds(*f), -30, 30))) for h in (a, b))
            p = np.clip(one * two, 1e-9, 1 - 1e-9)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(np.log(p / (1 - p)))], [*batch.schema.names[:-1], "_evidence"])

    def scored(keep: list[str]) -> DataFrame:
        kept = docs.select(*keep, F.col("text").alias("_text"))
        return kept.mapInArrow(score, kept.drop("_text").withColumn("_evidence", F.lit(0.0)).schema)

    p = 1 / (1 + F.exp(-F.col("_evidence")))
    keys = [F.col(host).cast("string").alias("_h"), F.col(path).cast("string").alias("_s")]
    slim = scored([host, path]).select(*keys, p.alias("p"))
    leaf = slim.groupBy("_h", "_s").agg(F.count("*").alias("n"), F.sum("p").alias("sp"), F.sum(F.col("p") * F.col("p")).alias("spp"))
    leaf = cut(leaf)

    def strength(level: list[str]) -> tuple[float, float]:
        """Global mean and the pseudo-count of its prior over the sites of a level, by moments."""
        site = leaf.groupBy(*level).agg(F.sum("n").alias("n"), F.sum("sp").alias("sp"), F.sum("spp").alias("spp")).where("n > 0")
        r = site.agg(F.sum("n").alias("n"), F.sum("sp").alias("sp"), F.sum("spp").alias("spp"), F.sum(F.col("sp") * F.col("sp") / F.col("n")).alias("between"), F.sum(F.col("n") * F.col("n")).alias("nn"), F.count("*").alias("k")).first()
        if not r.n:
            return 0.5, 1.0
        mean = r.sp / r.n
        within = max((r.spp - r.between) / max(r.n - r.k, 1), 1e-9)
        spread = max((r.between - r.n * mean * mean - (r.k - 1) * within) / max(r.n - r.nn / r.n, 1e-9), within / 1e4)
        return mean, within / spread

    prior, host_k = strength(["_h"])
    _, path_k = strength(["_h", "_s"])
    hosts = leaf.groupBy("_h").agg(F.sum("n").alias("hn"), F.sum("sp").alias("hsp"))
    sites = leaf.join(hosts.withColumnRenamed("_h", "_hh"), F.col("_h").eqNullSafe(F.col("_hh"))).select("_h", "_s", *[F.col(c).alias(f"_{c}") for c in ("n", "sp", "hn", "hsp")])
    if leaf.count() <= MOST_SITES:
        sites = F.broadcast(sites)
    full = scored(docs.columns)
    x = 1 / (1 + F.exp(-F.col("_evidence")))
    joined = full.join(sites, F.col(host).cast("string").eqNullSafe(F.col("_h")) & F.col(path).cast("string").eqNullSafe(F.col("_s")))
    host_post = (F.col("_hsp") - x + host_k * prior) / (F.col("_hn") - 1 + host_k)
    path_post = (F.col("_sp") - x + path_k * F.col("_host")) / (F.col("_n") - 1 + path_k)
    shift = _logit(F.col("_path")) - float(np.log(max(prior, 1e-6) / max(1 - prior, 1e-6)))
    return (
        joined.withColumn("_host", host_post)
        .withColumn("_path", path_post)
        .withColumn("_quality", 1 / (1 + F.exp(-(F.col("_evidence") + shift))))
        .withColumn("_keep", F.col("_quality") >= least)
        .drop("_h", "_s", "_n", "_sp", "_hn", "_hsp")
    )


def quality_report(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """doc_id, evidence, host_posterior, path_posterior, quality and kept of every row of ``docs``."""
    slim = docs.select("doc_id", "text", "source", "lang")
    return assess(slim, labels, **options).select("doc_id", F.col("_evidence").alias("evidence"), F.col("_host").alias("host_posterior"), F.col("_path").alias("path_posterior"), F.col("_quality").alias("quality"), F.col("_keep").alias("kept"))


def keep_good(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that the classifier keeps, with their columns, whatever their names."""
    plain, back = apart(docs, "doc_id", "text", *[options.get(k, v) for k, v in (("host", "source"), ("path", "lang"))])
    return back(assess(plain, labels, **options).where("_keep"))
